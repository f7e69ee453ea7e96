"""Queries without a DuckDB statement against plain restatements on their own data; readers, models, measures."""

import itertools
import os

import numpy as np
import pytest
from pyspark.sql import functions as F

from profilefold import summary
from profilefold.operators import baselines, coverage, deptree, explore, grouping, mining, profiles, quality, restore, workloads
from profilefold.plans import cost, queries
from profilefold.plans.staging import ranked
from profilefold.sources import baskets as B
from tests.test_grouping import plain_distance, plain_loop

DATA = "/root/testdata/sf0.001"
here = pytest.mark.skipif(not os.path.isdir(DATA), reason="tables are not here")


@pytest.fixture(scope="module")
def typed(spark):
    """The type workload as the queries see it: item sets by pid, background, 0/1 rows and weights."""
    found, patterns = queries._prepared(spark, DATA, "type")
    rows = patterns.orderBy("pid").collect()
    types = found.types.collect()
    data = np.array([[i in r["items"] for i in range(1, 7)] for r in types])
    weights = np.array([r["w"] for r in types], float)
    u = (data * weights[:, None]).T @ data.astype(float) / found.total
    return [[i - 1 for i in r["items"]] for r in rows], u, data, weights, found.total


def groups_of(steps, m, K):
    up, new = {}, m
    for a, b, new, *_ in steps[: m - K]:
        up[a] = up[b] = new
    out = {}
    for p in range(m):
        k = p
        while k in up:
            k = up[k]
        out.setdefault(k, set()).add(p)
    return {frozenset(v) for v in out.values()}


@here
@pytest.mark.parametrize("name, options", [("pairs", {}), ("combo1", {"combo": 1}), ("combo2", {"combo": 2}), ("single", {"combo": "single"}), ("overlap_ties", {"tie": "overlap"}), ("exact_merge", {"merge": "exact"}), ("js", {"measure": "js"}), ("reverse", {"direction": "high_low"}), ("sketch", {})])
def test_grouping_queries(spark, typed, name, options):
    sets, u, data, weights, _ = typed
    want = groups_of(plain_loop(sets, u, data, weights, 5, **options), len(sets), 5)
    place = {" ".join(str(i + 1) for i in s): k for k, s in enumerate(sets)}
    got = {}
    for r in queries.queries()[f"agglomerate_{name}"](spark, DATA).collect():
        got.setdefault(r["gid"], set()).add(place[r["items"]])
    assert {frozenset(v) for v in got.values()} == want


@here
def test_kmeans_query(spark, typed):
    sets, u, data, weights, total = typed
    chi = np.array([[i in s for i in range(6)] for s in sets])
    n = np.array([weights[data[:, c].all(1)].sum() for c in chi])
    models = [(c, n[k] / total, np.outer(c, c).astype(float), None) for k, c in enumerate(chi)]
    seeds = sorted(range(len(sets)), key=lambda k: (-n[k], k))[:5]
    member = {p: g + 1 for g, p in enumerate(seeds)}
    for _ in range(100):
        centres = {}
        for g in set(member.values()):
            own = [p for p, x in member.items() if x == g]
            mass = sum(models[p][1] for p in own)
            centres[g] = (np.any([models[p][0] for p in own], axis=0), mass, sum(models[p][1] * models[p][2] for p in own) / mass, None)
        now = {p: min((round(plain_distance(models[p], c, u, 3, "kl"), 9), g) for g, c in centres.items())[1] for p in range(len(sets))}
        if now == member:
            break
        member = now
    place = {" ".join(str(i + 1) for i in s): k for k, s in enumerate(sets)}
    assert {place[r["items"]]: r["gid"] for r in queries.kmeans_type(spark, DATA).collect()} == member


@here
def test_dendrogram_walks(spark, typed):
    sets, u, data, weights, _ = typed
    steps = plain_loop(sets, u, data, weights, 1)
    tree = queries.dendrogram_type(spark, DATA).orderBy("step").collect()
    assert [(r["left_id"], r["right_id"], r["new_id"]) for r in tree] == [s[:3] for s in steps]
    under = {k: {k} for k in range(len(sets))}
    for a, b, new, *_ in steps:
        under[new] = under[a] | under[b]
    top = steps[-1]
    assert {r["node"] for r in queries.dendrogram_children(spark, DATA).collect()} == set(top[:2])
    assert {r["node"] for r in queries.dendrogram_leaves(spark, DATA).collect()} == under[top[2] - 1]
    up = {x: s[2] for s in steps for x in s[:2]}
    path, k = [0], 0
    while k in up:
        k = up[k]
        path.append(k)
    assert [r["node"] for r in queries.dendrogram_path(spark, DATA).orderBy("depth").collect()] == path


@here
def test_sweep_equals_errors_one_by_one(spark):
    """All cuts rebuilt in one pass give the same errors as each cut by itself, and the hybrid query agrees."""
    known = found, patterns = queries._prepared(spark, DATA, "type")
    got = {(r["method"], r["K"]): r["j"] for r in workloads.compare(spark, DATA, "type", [5, 10], known=known).collect()}
    assert set(got) == set(itertools.product(workloads.METHODS, (5, 10)))
    background = profiles.background(found.types, found.total)
    for kind, methods in (("single", ("indep", "hybrid")), (3, ("chain", "tree"))):
        cuts = grouping.cuts(grouping.agglomerate(found, patterns, 5, combo=kind), patterns, [5]).cache()
        for method in methods:
            rows = workloads.errors(found, patterns, cuts.select("pid", "gid"), "chain" if method == "hybrid" else method, background)
            assert quality.restoration_error(rows).first()["j"] == pytest.approx(got[method, 5])
    assert queries.hybrid_type(spark, DATA).first()["j"] == pytest.approx(got["hybrid", 5])


def test_direction_hardly_matters(spark):
    """Which argument comes first changes distances, not the groups of well separated patterns."""
    found = B.from_types(spark, [("abc", 300), ("ab", 40), ("def", 260), ("de", 50), ("abcdef", 5)])
    patterns = workloads.numbered(mining.closed(mining.frequent(found, 0.3))).cache()
    cut = lambda d: sorted(map(tuple, grouping.cuts(grouping.agglomerate(found, patterns, 2, direction=d), patterns, [2]).collect()))
    assert cut("low_high") == cut("high_low")


def test_readers(spark, tmp_path):
    (tmp_path / "t.txt").write_text("a b a\n\nc\n b  c\n")
    got = {}
    for r in B.read_text(spark, str(tmp_path / "t.txt")).collect():
        got.setdefault(r["tid"], set()).add(r["item"])
    assert sorted(map(sorted, got.values())) == [["a", "b"], ["b", "c"], ["c"]]
    (tmp_path / "t.csv").write_text("who,what\n1,x\n1,x\n2,\n2,y\n")
    assert sorted(map(tuple, B.read_csv(spark, str(tmp_path / "t.csv"), "who", "what").collect())) == [("1", "x"), ("2", "y")]
    (tmp_path / "t.json").write_text('{"tid": 1, "items": ["x", "y", "x", null]}\n{"tid": 2, "items": []}\n')
    assert sorted(map(tuple, B.read_json(spark, str(tmp_path / "t.json")).collect())) == [(1, "x"), (1, "y")]


def test_words_of_repeated_ids(spark):
    rows = spark.createDataFrame([(1, "one two"), (1, "two three"), (2, "two"), (3, None)], "id int, text string")
    found = B.from_words(rows, "id", F.col("text"), 0.3)
    name = {r["item_id"]: (r["item"], r["n"]) for r in found.items.collect()}
    assert found.total == 3 and set(name.values()) == {("one", 1), ("two", 2), ("three", 1)}
    assert sorted(sorted(name[i][0] for i in r["items"]) for r in found.types.collect()) == [["one", "three", "two"], ["two"]]


def test_ranked_over_many_partitions(spark):
    rows = spark.range(1000).select(F.pmod(F.xxhash64("id"), F.lit(50)).alias("a"), "id").repartition(7)
    got = ranked(rows, [F.desc("a"), F.col("id")], "place").collect()
    want = sorted(((r["a"], r["id"]) for r in got), key=lambda x: (-x[0], x[1]))
    assert {(r["a"], r["id"]): r["place"] for r in got} == {x: k + 1 for k, x in enumerate(want)}
    assert ranked(rows.limit(0), [F.col("a"), F.col("id")], "place").count() == 0


def test_union_sizes_and_overlap(spark, monkeypatch):
    rng = np.random.default_rng(2)
    found = B.from_types(spark, [("".join(c for c in "abcdef" if rng.random() < 0.6) or "a", int(rng.integers(1, 9))) for _ in range(60)])
    patterns = workloads.numbered(mining.frequent(found, 0.2)).cache()
    groups = patterns.select("items", (F.col("pid") % 4).alias("gid"))
    members = coverage.union(found.types, groups).cache()
    size = lambda mode: {r["gid"]: r["n"] for r in coverage.union_size(members, mode).collect()}
    assert size("exact") == size("bitmap") == size("sketch")  # sketches of so few are exact
    monkeypatch.setattr(coverage, "few", lambda *_: False)
    shuffled = coverage.union(found.types, groups)
    assert sorted((r["gid"], r["type_id"]) for r in shuffled.collect()) == sorted((r["gid"], r["type_id"]) for r in members.collect())
    types = [(set(r["items"]), r["w"]) for r in found.types.collect()]
    sets = [tuple(r["items"]) for r in patterns.collect()]
    weight = lambda *own: sum(w for t, w in types if all(set(s) <= t for s in own))
    want = {(p, q): weight(p, q) / (weight(p) + weight(q) - weight(p, q)) for p in sets for q in sets if p < q and weight(p, q)}
    for tile in (coverage.TILE, 5):
        got = {(tuple(r["p"]), tuple(r["q"])): r["jaccard"] for r in coverage.overlap(found.types, patterns, tile).collect()}
        assert got == pytest.approx(want)


def test_model(spark, tmp_path):
    rng = np.random.default_rng(4)
    found = B.from_types(spark, [("".join(c for c, p in zip("abcdef", (0.9, 0.8, 0.7, 0.5, 0.5, 0.4)) if rng.random() < p) or "a", 1) for _ in range(200)])
    model = summary.Summariser(xi=0.25, K=3).fit(found)
    assert model.heads.count() == 3 and model.assignment.count() == model.patterns.count()
    back = summary.SummaryModel.load(spark, model.save(str(tmp_path / "model")))
    assert (back.total, back.K, back.lam) == (model.total, 3, 0.01)
    for method, pick in (("indep", "max"), ("chain", "max"), ("tree", "max"), ("tree_local", "max"), ("chain", "similar"), ("chain", "own")):
        one, two = ({r["pid"]: r["s_hat"] for r in m.estimate(model.patterns, method, pick).collect()} for m in (model, back))
        assert one == pytest.approx(two) and all(v is not None for v in one.values())
    with pytest.raises(ValueError):
        model.cut(2)
    finer = model.cut(model.patterns.count())
    own = finer.estimate(finer.patterns, "chain", "own").join(finer.patterns.select("pid", "sup"), "pid")
    assert quality.restoration_error(own.select(F.col("sup").alias("s_true"), "s_hat")).first()["j"] == pytest.approx(0)
    assert model.support("a") == pytest.approx(found.items.filter("item = 'a'").first()["u"]) and model.support("a", "nowhere") is None
    assert "m_theta" in model.register("m")
    spark.udf.register("tree_marginal", summary.tree_marginal(model))
    asked = model.estimate(model.patterns, "tree", "own").join(model.patterns.select("pid", "items"), "pid").join(model.heads.select("gid", "rho"), "gid")
    asked.createOrReplaceTempView("asked")
    assert spark.sql("SELECT max(abs(s_hat - rho * tree_marginal(gid, items))) AS e FROM asked").first()["e"] < 1e-9
    assert sorted(tuple(r["subset"]) for r in spark.sql("SELECT s.subset FROM VALUES (array(1, 2, 3)) t(x), LATERAL profilefold_subsets(t.x, 2) s").collect()) == [(1,), (1, 2), (1, 3), (2,), (2, 3), (3,)]
    assert model.hybrid().count() == model.patterns.count()
    for bad in ({"xi": 2, "K": 1}, {"xi": 0.1, "K": 0}, {"xi": 0.1, "K": 2, "lam": 1.0}, {"xi": 0.1, "K": 2, "combo": 7}):
        with pytest.raises(ValueError):
            summary.Summariser(**bad)


def test_greedy_covering(spark):
    patterns = spark.createDataFrame([([1],), ([2],), ([1, 2],), ([3],), ([2, 3],), ([4],)], "items array<int>").withColumns({"len": F.size("items"), "n": F.lit(1)})
    got = baselines.covering_sets(patterns, 5).orderBy("rank").collect()
    assert [(r["items"], r["gain"]) for r in got] == [([1, 2], 3), ([2, 3], 2), ([4], 1)] and got[-1]["covered"] == 1.0
    assert baselines.score_covering(patterns, patterns.filter("len = 2")).first()["covered"] == 5


def test_costs_are_measured(spark):
    rows, spent = cost.measured(spark, lambda: spark.range(10_000).repartition(5).groupBy((F.col("id") % 7).alias("k")).count().collect())
    assert len(rows) == 7 and spent["shuffled_mb"] > 0 and spent["sec"] > 0


def test_trees_of_both_methods_and_edges(spark):
    heads = spark.createDataFrame([(1, [1]), (2, [1, 2])], "gid int, chi array<int>")
    theta = spark.createDataFrame([(1, 1, 1, 1.0), (2, 1, 1, 1.0), (2, 1, 2, 0.0), (2, 2, 2, 0.0)], "gid int, i int, j int, p double")
    for method in ("kruskal", "prim"):
        rows = {(r["gid"], r["child"]): r["parent"] for r in deptree.fit(heads, deptree.mi(theta), method).collect()}
        assert rows == {(1, 1): None, (2, 1): None, (2, 2): 1}
    asked = spark.createDataFrame([(0, [1, 2]), (1, [2])], "pid int, items array<int>")
    built = profiles.Profiles(heads.withColumns({"rho": F.lit(0.5), "n": F.lit(1), "members": F.lit(1)}), theta)
    background = theta.filter("gid = 2").select("i", "j", F.col("p").alias("u"))
    for method in restore.METHODS:
        assert all(r["s_hat"] == 0 for r in restore.estimate(asked, built, method, background).collect())
    with pytest.raises(ValueError):
        restore.estimate(asked, built, "guess")
    assert explore.children(spark.createDataFrame([(0, 1, 2, 5, 0.1, 0.2, 0.3)], grouping.DENDROGRAM), 5).count() == 2


def test_closed_with_twins(spark):
    rng = np.random.default_rng(6)
    rows = ["".join(c + {"a": "xy", "c": "z"}.get(c, "") for c in "abcd" if rng.random() < 0.6) or "b" for _ in range(80)]
    found = B.from_types(spark, [(r, 1) for r in rows])
    got = {(tuple(r["items"]), r["len"], r["n"]) for r in mining.closed_mined(found, 0.1).collect()}
    assert got == {(tuple(r["items"]), r["len"], r["n"]) for r in mining.closed(mining.frequent(found, 0.1)).collect()} and any(k > 4 for _, k, _ in got)


def test_profile_engines_agree(spark, monkeypatch):
    rng = np.random.default_rng(8)
    found = B.from_types(spark, [("".join(c for c in "abcdefgh" if rng.random() < 0.5) or "a", int(rng.integers(1, 9))) for _ in range(90)])
    patterns = workloads.numbered(mining.frequent(found, 0.12)).cache()
    groups = patterns.select("items", (F.col("pid") % 7).cast("bigint").alias("gid")).unionByName(patterns.select("items", (F.col("pid") % 2 + 100).cast("bigint").alias("gid"))).cache()
    shown = lambda p: (sorted(map(str, p.heads.collect())), sorted(map(str, p.theta.collect())))
    want = shown(profiles.build(found.types, found.total, groups, "sql"))
    assert shown(profiles.build(found.types, found.total, groups)) == want and len(want[0]) == 9
    monkeypatch.setattr(profiles, "SLICE", 50)
    assert shown(profiles.build(found.types, found.total, groups)) == want
    monkeypatch.setattr(profiles, "WIDE", 3)
    assert shown(profiles.build(found.types, found.total, groups)) == want
    assert profiles.build(found.types.limit(0), found.total, groups).heads.count() == 0
    with pytest.raises(ValueError):
        profiles.build(found.types, found.total, groups, "guess")
