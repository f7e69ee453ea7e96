"""Worked examples and invariants (FX1-FX6 of FIXTURES.md).

The three-pattern example keeps its conclusion (which two are grouped); the equal divergences stated with it do not
hold for smoothed two-outcome divergences, so the unequal values are asserted.
"""

import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from profilefold.operators import deptree, divergence, grouping, mining, profiles, quality, restore, workloads
from profilefold.operators.clusters import merge_loop
from profilefold.sources import baskets as B


@pytest.fixture(scope="module")
def table1(spark):
    found = B.from_types(spark, [("acd", 100), ("bcd", 100), ("abcd", 800)])
    frequent = mining.frequent(found, 0.5).cache()
    return found, frequent, workloads.numbered(mining.closed(frequent)).cache()


def names(found, rows):
    letter = {r["item_id"]: r["item"] for r in found.items.collect()}
    return {"".join(sorted(letter[i] for i in r["items"])) for r in rows.collect()}


def test_frequent_closed_maximal(table1):
    found, frequent, closed = table1
    assert frequent.count() == 15 and mining.frequent(found, 0.5, engine="fpgrowth").count() == 15
    assert names(found, closed) == {"cd", "acd", "bcd", "abcd"} and names(found, mining.maximal(frequent)) == {"abcd"}
    back = {tuple(r["items"]): r["n"] for r in mining.expand_closed(closed).collect()}
    assert back == {tuple(r["items"]): r["n"] for r in frequent.collect()}


def test_threshold_is_strict_and_exact():
    assert B.threshold(0.1, 1000) == 101 and B.threshold(0.1, 1000, strict=False) == 100 and B.threshold(0.004, 14743) == 59
    with pytest.raises(ValueError):
        B.threshold(1.5, 10)


def test_profile_and_estimates(spark, table1):
    found, _, closed = table1
    one = profiles.build(found.types, found.total, closed.select("items", F.lit(0).alias("gid")))
    item = {r["item"]: r["item_id"] for r in found.items.collect()}
    theta = {(r["i"], r["j"]): r["p"] for r in one.theta.collect()}
    got = {a + b: theta[tuple(sorted((item[a], item[b])))] for a, b in itertools.combinations_with_replacement("abcd", 2)}
    want = {"aa": 0.9, "bb": 0.9, "cc": 1, "dd": 1, "ab": 0.8, "ac": 0.9, "ad": 0.9, "bc": 0.9, "bd": 0.9, "cd": 1}
    assert got == pytest.approx(want) and one.heads.first()["rho"] == 1
    ask = spark.createDataFrame([(0, sorted(item[c] for c in "abcd"))], "pid int, items array<int>")
    value = lambda method, rows=ask, **o: restore.estimate(rows, one, method, **o).first()["s_hat"]
    assert value("indep") == pytest.approx(0.81)
    for method in ("tree", "tree_sequential", "tree_local"):
        assert value(method) == pytest.approx(0.8)
    for text, expected in (("abcd", 0.8), ("adb", 0.81), ("abd", 0.8)):
        given = spark.createDataFrame([(0, [item[c] for c in text])], "pid int, items array<int>")
        assert value("chain", given, order="given") == pytest.approx(expected)
    mi = {(r["i"], r["j"]): r["mi"] for r in deptree.mi(one.theta).collect()}
    pair = tuple(sorted((item["a"], item["b"])))
    assert mi[pair] == pytest.approx(0.011134, abs=1e-6) and all(abs(v) < 1e-12 for k, v in mi.items() if k != pair)


def test_three_patterns(spark):
    rows = [(0, [1, 2, 3, 4], 100), (1, [1, 2, 5, 6], 500), (2, [1, 2], 600)]
    patterns = spark.createDataFrame([(p, i, n, n / 1000) for p, i, n in rows], "pid int, items array<int>, n bigint, sup double")
    bg = spark.createDataFrame([(i, j, 0.3 if i == j else 0.09) for i in range(1, 7) for j in range(i, 7)], "i int, j int, u double")
    want = {1: (88.7004, 34.6234), 2: (21.3067, 11.4536), 3: (64.3152, 34.6234)}
    for combo, (first, second) in want.items():
        got = {(r["gp"], r["gq"]): (r["kl"], r["gap"]) for r in divergence.pairwise(profiles.singletons(patterns), bg, combo).collect()}
        assert got[0, 1][0] == pytest.approx(first, abs=1e-4) and got[0, 2][0] == pytest.approx(second, abs=1e-4) and got[1, 2][0] == pytest.approx(second, abs=1e-4)
        assert [round(got[k][1], 4) for k in ((0, 1), (0, 2), (1, 2))] == [0.8, 0.8333, 0.1667]
    u = np.full((6, 6), 0.09)
    np.fill_diagonal(u, 0.3)
    chi = np.zeros((3, 6), bool)
    for p, items, _ in rows:
        chi[p, [i - 1 for i in items]] = True
    steps = merge_loop(chi, np.array([0.1, 0.5, 0.6]), u, None, 2)
    assert steps[0][1:3] == (1, 2)


def test_tree_equals_brute_force():
    rng = random.Random(5)
    for _ in range(20):
        d = rng.randint(2, 6)
        data = np.array([[rng.random() < 0.5 for _ in range(d)] for _ in range(60)])
        single = {i: data[:, i].mean() for i in range(d)}
        pair = {(i, j): (data[:, i] & data[:, j]).mean() for i in range(d) for j in range(i + 1, d)}
        edges = [(rng.random(), i, j) for i, j in pair]
        trees = [deptree.spanning(list(range(d)), edges, m) for m in ("kruskal", "prim")]
        assert sum(e[2] for e in trees[0]) == pytest.approx(sum(e[2] for e in trees[1]))
        nodes = [(c, p) for c, p, _, _ in deptree.rooted(list(range(d)), trees[0])]
        asked = np.array(list(itertools.product([0, 1], repeat=d)), np.int8)
        got = restore._all_present(nodes, single, pair, asked, {i: i for i in range(d)})
        total = np.zeros(len(asked))
        for state in itertools.product([0, 1], repeat=d):
            p = 1.0
            for c, parent in nodes:
                if parent is None:
                    p *= single[c] if state[c] else 1 - single[c]
                else:
                    q, both = single[parent], pair[min(c, parent), max(c, parent)]
                    on = both / q if state[parent] and q else (single[c] - both) / (1 - q) if not state[parent] and q < 1 else 0
                    p *= on if state[c] else 1 - on
            total += p * np.array([all(s >= a for s, a in zip(state, row)) for row in asked])
        assert got == pytest.approx(total)


def test_engines_and_limits(spark, table1):
    found, _, closed = table1
    arrow = grouping.agglomerate(found, closed, 1).orderBy("step").collect()
    queries = grouping.agglomerate(found, closed, 1, engine="dataframe").orderBy("step").collect()
    assert [(r["left_id"], r["right_id"]) for r in arrow] == [(r["left_id"], r["right_id"]) for r in queries]
    assert [r["rho"] for r in arrow] == pytest.approx([r["rho"] for r in queries])
    assert grouping.agglomerate(found, closed, 4).count() == 0
    own = closed.select("pid", F.col("pid").alias("gid"))
    rows = workloads.errors(found, closed, own, "chain", rule="own")
    assert quality.restoration_error(rows).first()["j"] == pytest.approx(0)
    with pytest.raises(ValueError):
        grouping.agglomerate(found, closed, 9)
    with pytest.raises(ValueError):
        grouping.agglomerate(found, closed, 2, lam=0.0)


def test_merge_is_exact_on_disjoint_transactions(spark):
    found = B.from_types(spark, [("ab", 30), ("a", 10)])
    two = spark.createDataFrame([([1], 0)], "items array<int>, gid int")
    built = profiles.build(found.types, found.total, two)
    assert profiles.merge_approx(built, spark.createDataFrame([(0, 9)], "gid int, new int")).theta.first()["p"] == 1.0


def test_blocked_with_one_block_is_the_loop(spark, table1):
    found, _, closed = table1
    a = grouping.agglomerate(found, closed, 2, engine="blocked", blocks=1).collect()
    assert sorted(map(tuple, a)) == sorted(map(tuple, grouping.agglomerate(found, closed, 2).collect()))
    assert grouping.agglomerate(found, closed, 1, engine="blocked", blocks=2).count() == 3


def test_empty_patterns_and_unknown_items(spark, table1):
    found, _, closed = table1
    one = profiles.build(found.types, found.total, closed.select("items", F.lit(0).alias("gid")))
    ask = spark.createDataFrame([(0, [99], 0.1)], "pid int, items array<int>, sup double")
    row = restore.restored(ask, restore.pick(restore.estimate(ask, one, "chain"))).first()
    assert row["s_hat"] is None
    none = closed.limit(0)
    assert mining.closed(none).count() == 0 and profiles.build(found.types, found.total, none.select("items", F.lit(0).alias("gid"))).theta.count() == 0


def plain_merges(live, new, K, u, weights, data, exact, lam=0.01):
    """Merges of live (chi, rho, theta, cover by id) down to K clusters, combination 3; live is changed in place."""
    s, ratio = lambda x, y: lam * y + (1 - lam) * x, lambda a, b: a * np.log(a / b) if a > 1e-15 else 0.0

    def kl(p, q):
        out, d = 0.0, len(u)
        cells = lambda t, i, j: (t[i, j], t[i, i] - t[i, j], t[j, j] - t[i, j], 1 - t[i, i] - t[j, j] + t[i, j])
        for i, j in itertools.combinations(range(d), 2):
            if any(c[0][i] and c[0][j] for c in (p, q)):
                out += sum(ratio(s(a, c), s(b, c)) for a, b, c in zip(cells(p[2], i, j), cells(q[2], i, j), cells(u, i, j)))
        for c in (p, q):
            if c[0].sum() == 1:
                i = int(np.flatnonzero(c[0])[0])
                a, b = s(p[2][i, i], u[i, i]), s(q[2][i, i], u[i, i])
                out += ratio(a, b) + ratio(1 - a, 1 - b)
        return round(max(out, 0), 9)

    steps = []
    while len(live) > K:
        d, _, a, b = min((kl(live[a], live[b]), round(abs(live[a][1] - live[b][1]) / max(live[a][1], live[b][1]), 9), a, b) for a in live for b in live if a < b)
        (ca, ra, ta, va), (cb, rb, tb, vb) = live.pop(a), live.pop(b)
        chi, cover = ca | cb, va | vb
        theta = (ra * ta + rb * tb) / (ra + rb)
        if exact:
            w = weights * cover
            theta = (data * w[:, None]).T @ data / w.sum() * np.outer(chi, chi)
        live[new] = (chi, (weights @ cover) / weights.sum(), theta, cover)
        steps.append((a, b, new, d, live[new][1]))
        new += 1
    return steps


@pytest.mark.parametrize("merge", ["approx", "exact"])
def test_blocks_keep_their_models(spark, merge):
    rng = random.Random(12)
    bag = {}
    for _ in range(400):
        key = "".join(c for c, p in zip("abcdef", (0.8, 0.7, 0.65, 0.6, 0.55, 0.5)) if rng.random() < p)
        bag[key or "a"] = bag.get(key or "a", 0) + 1
    found = B.from_types(spark, sorted(bag.items()))
    patterns = workloads.numbered(mining.closed(mining.frequent(found, 0.2))).cache()
    kept, K = {r["pid"]: r for r in patterns.collect()}, 3
    m, ids = len(kept), sorted({i for r in kept.values() for i in r["items"]})
    types = found.types.collect()
    data = np.array([[i in r["items"] for i in ids] for r in types], float)
    weights = np.array([r["w"] for r in types], float)
    u = (data * weights[:, None]).T @ data / weights.sum()
    live, steps = {}, []
    for b in range(2):
        own = {}
        for p in (p for p in range(m) if kept[p]["items"][0] % 2 == b):
            chi = np.array([i in kept[p]["items"] for i in ids])
            own[p] = (chi, kept[p]["sup"], np.outer(chi, chi).astype(float), data[:, chi].all(1))
        if own:
            steps += plain_merges(own, m + len(steps), max(1, int(np.ceil(len(own) * max(K * 4 / m, 0.05)))), u, weights, data, merge == "exact")
            live |= own
    assert len(live) > K and len(steps) > 5
    steps += plain_merges(live, m + len(steps), K, u, weights, data, merge == "exact")
    got = grouping.agglomerate(found, patterns, K, merge=merge, engine="blocked", blocks=2).orderBy("step").collect()
    assert [(r["left_id"], r["right_id"], r["new_id"]) for r in got] == [x[:3] for x in steps]
    assert [(r["kl"], r["rho"]) for r in got] == [pytest.approx(x[3:], abs=1e-6) for x in steps]


def test_unions_count_all_types(spark, monkeypatch):
    monkeypatch.setattr(grouping, "PACKED", 8, raising=False)
    rng = random.Random(2)
    sets = [c for n in range(1, 6) for c in itertools.combinations("abcde", n)]
    found = B.from_types(spark, [("".join(c), rng.randint(1, 90)) for c in sets])
    patterns = workloads.numbered(mining.frequent(found, 0.2)).cache()
    types = [(set(r["items"]), r["w"]) for r in found.types.collect()]
    under = {r["pid"]: [set(r["items"])] for r in patterns.collect()}
    for merge in ("approx", "exact"):
        united, steps = dict(under), grouping.agglomerate(found, patterns, 1, tie="overlap", merge=merge).orderBy("step").collect()
        assert len(steps) == len(under) - 1
        for r in steps:
            united[r["new_id"]] = united[r["left_id"]] + united[r["right_id"]]
            hit = [[any(s <= t for s in united[r[c]]) for t, _ in types] for c in ("left_id", "right_id")]
            share = lambda test: sum(w for a, b, (_, w) in zip(*hit, types) if test(a, b)) / found.total
            either, both = share(lambda a, b: a or b), share(lambda a, b: a and b)
            assert r["rho"] == pytest.approx(either) and r["gap"] == pytest.approx(1 - both / either, abs=1e-8)
