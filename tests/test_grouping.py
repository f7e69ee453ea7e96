"""The merge loop against a plain restatement, for every option; engines against each other on the queries' data."""

import itertools

import numpy as np
import pytest

from profilefold.operators import grouping, mining, workloads
from profilefold.operators.clusters import Covers, Models, Sketches, merge_loop, rows_of_distances
from profilefold.sources import baskets as B

LAM = 0.01


def plain_distance(p, q, u, combo, measure):
    """Divergence of cluster p = (items, share, theta, cover) from q over the combination's terms, one by one."""
    (cp, _, tp, _), (cq, _, tq, _) = p, q
    s = lambda x, y: LAM * y + (1 - LAM) * x
    ratio = lambda a, b: a * np.log(a / b) if a > 1e-15 else 0.0

    def apart(xs, ys):
        if measure == "js":
            return sum(ratio(x, (x + y) / 2) + ratio(y, (x + y) / 2) for x, y in zip(xs, ys)) / 2
        return sum(ratio(x, y) for x, y in zip(xs, ys))

    def pair(i, j):
        cell = lambda t: (t[i, j], t[i, i] - t[i, j], t[j, j] - t[i, j], 1 - t[i, i] - t[j, j] + t[i, j])
        return apart(*([s(a, c) for a, c in zip(cell(t), cell(u))] for t in (tp, tq)))

    def alone(i):
        a, b = s(tp[i, i], u[i, i]), s(tq[i, i], u[i, i])
        return apart((a, 1 - a), (b, 1 - b))

    d, common, union = len(u), cp & cq, cp | cq
    pairs = list(itertools.combinations(range(d), 2))
    inside = lambda c: [(i, j) for i, j in pairs if c[i] and c[j]]
    if combo == 1:
        return sum(pair(*x) for x in inside(union))
    if combo == 2:
        many = common.sum() > 1
        return sum(pair(*x) for x in inside(common) if many) + sum(alone(i) for i in range(d) if union[i] and not (many and common[i]))
    if combo == 3:
        return sum(pair(*x) for x in set(inside(cp)) | set(inside(cq))) + sum(alone(int(np.flatnonzero(c)[0])) for c in (cp, cq) if c.sum() == 1)
    return sum(alone(i) for i in range(d) if union[i])


def plain_loop(sets, u, data, weights, K, combo=3, tie="gap", merge="approx", direction="low_high", measure="kl"):
    """(left, right, new, kl, gap, rho): every pair is looked at in every step."""
    d, total, live, known = len(u), weights.sum(), {}, {}
    for k, own in enumerate(sets):
        chi = np.zeros(d, bool)
        chi[list(own)] = True
        cover = data[:, chi].all(1)
        live[k] = (chi, weights[cover].sum() / total, np.outer(chi, chi).astype(float), cover)
    steps, new = [], len(sets)
    while len(live) > K:
        found = []
        for a, b in itertools.combinations(sorted(live), 2):
            p, q = (a, b) if direction == "low_high" else (b, a)
            if (a, b) not in known:  # clusters do not change, so neither do their distances
                known[a, b] = round(max(plain_distance(live[p], live[q], u, combo, measure), 0), 9)
            kl = known[a, b]
            x, y = live[a][3], live[b][3]
            second = {"gap": abs(live[a][1] - live[b][1]) / max(live[a][1], live[b][1]), "overlap": 1 - weights[x & y].sum() / weights[x | y].sum(), "none": 0.0}[tie]
            found.append((kl, round(second, 9), a, b))
        kl, second, a, b = min(found)
        (ca, ra, ta, va), (cb, rb, tb, vb) = live.pop(a), live.pop(b)
        chi, cover, theta = ca | cb, va | vb, (ra * ta + rb * tb) / (ra + rb)
        if merge == "exact":
            w = weights * cover
            theta = (data * w[:, None]).T @ data / w.sum() * np.outer(chi, chi)
        live[new] = (chi, weights[cover].sum() / total, theta, cover)
        steps.append((a, b, new, kl, second, live[new][1]))
        new += 1
    return steps


@pytest.fixture(scope="module")
def sample(spark):
    rng = np.random.default_rng(5)
    seen = rng.random((260, 7)) < np.array([0.85, 0.75, 0.7, 0.62, 0.55, 0.5, 0.45])
    rows = [("".join(np.array(list("abcdefg"))[r]) or "a", int(w)) for r, w in zip(seen, rng.integers(1, 4, len(seen)))]
    found = B.from_types(spark, rows)
    found = B.Baskets(found.types.cache(), found.items, found.total)
    patterns = workloads.numbered(mining.closed(mining.frequent(found, 0.28))).cache()
    return found, patterns


def numbers(found, patterns):
    kept = patterns.orderBy("pid").collect()
    ids = sorted({i for r in kept for i in r["items"]})
    types = found.types.collect()
    data = np.array([[i in r["items"] for i in ids] for r in types])
    weights = np.array([r["w"] for r in types], float)
    u = (data * weights[:, None]).T @ data.astype(float) / found.total
    return [[ids.index(i) for i in r["items"]] for r in kept], u, data, weights


CASES = [
    *((c, t, "approx", d, m) for c in (1, 2, 3, "single") for t in ("gap", "none") for d in ("low_high", "high_low") for m in ("kl", "js")),
    *((c, "overlap", "approx", "low_high", "kl") for c in (3, "single")), *((c, t, "exact", d, "kl") for c in (2, 3) for t in ("gap", "overlap") for d in ("low_high", "high_low")),
]


@pytest.mark.parametrize("combo, tie, merge, direction, measure", CASES)
def test_loop_equals_plain_loop(sample, combo, tie, merge, direction, measure):
    sets, u, data, weights = numbers(*sample)
    sets = sets[:: max(1, len(sets) // 16)]
    want = plain_loop(sets, u, data, weights, 2, combo, tie, merge, direction, measure)
    chi = np.zeros((len(sets), len(u)), bool)
    for r, own in enumerate(sets):
        chi[r, own] = True
    cover = np.array([data[:, c].all(1) for c in chi])
    covers = Covers(np.packbits(cover, axis=1), weights, weights.sum())

    def rebuild(slot, own):
        w = weights * np.unpackbits(covers.bits[slot])[: len(weights)]
        return (data[:, own] * w[:, None]).T @ data[:, own].astype(float) / w.sum()

    got = merge_loop(chi, cover @ weights / weights.sum(), u, covers, 2, combo, LAM, tie, direction, measure, rebuild=rebuild if merge == "exact" else None)
    assert [g[1:4] for g in got] == [w[:3] for w in want]
    assert [g[4:] for g in got] == [pytest.approx(w[3:], abs=1e-7) for w in want]


def test_distances_of_merged_models():
    """Random models, not only single patterns: every combination, measure and argument order, pair by pair."""
    rng = np.random.default_rng(9)
    d, m = 8, 12
    data = rng.random((300, d)) < 0.5
    u = (data.T.astype(float) @ data) / 300
    chi = rng.random((m, d)) < 0.45
    chi[np.arange(m), rng.integers(0, d, m)] = True
    theta, full = [], []
    for k, c in enumerate(chi):
        own = data[rng.random(300) < 0.3].astype(float)
        t = own.T @ own / len(own) * np.outer(c, c) if k % 3 else np.outer(c, c).astype(float)
        theta.append(t[np.ix_(c, c)])
        full.append((c, 0.5, t, None))
    for combo, measure, direction in itertools.product((1, 2, 3, "single"), ("kl", "js"), ("low_high", "high_low")):
        for k, row in rows_of_distances(chi, u, LAM, combo, direction, measure, range(m - 1), theta):
            pick = lambda a, b: (full[a], full[b]) if direction == "low_high" else (full[b], full[a])  # noqa: B023, E731
            assert row == pytest.approx([max(0, plain_distance(*pick(k, o), u, combo, measure)) for o in range(k + 1, m)], abs=2e-8)
    model = Models(chi, u, LAM, theta)
    for k in range(0, m, 2):
        model.drop(k)
    assert model.pairs.n <= 2 * sum(len(t) * (len(t) - 1) // 2 for t in theta[1::2]) + 1


def test_sketches_estimate_unions():
    rng = np.random.default_rng(1)
    h = np.sort(rng.integers(0, 2**64, 60_000, np.uint64))
    w = rng.integers(1, 5, len(h)).astype(float)
    sets = [np.sort(rng.choice(len(h), n, replace=False)) for n in (40, 900, 20_000, 30_000)]
    total = w.sum()
    known = Sketches([h[s][:1024] for s in sets], [w[s][:1024] for s in sets], total, 1024)
    assert known.apart(2, 3) == pytest.approx(1 - w[np.intersect1d(sets[2], sets[3])].sum() / w[np.union1d(sets[2], sets[3])].sum(), abs=0.05)
    assert known.join(0, 1) == pytest.approx(w[np.union1d(sets[0], sets[1])].sum() / total)
    assert known.join(2, 3) == pytest.approx(w[np.union1d(sets[2], sets[3])].sum() / total, rel=0.1)


def steps_of(frame):
    return [tuple(r) for r in frame.orderBy("step").collect()]


def close(got, want):
    assert [g[:4] for g in got] == [w[:4] for w in want]
    assert [g[4:] for g in got] == [pytest.approx(w[4:], abs=1e-6) for w in want]


def test_engines_agree(spark, sample, monkeypatch):
    found, patterns = sample
    sets, u, data, weights = numbers(found, patterns)
    want = [(k, *s) for k, s in enumerate(plain_loop(sets, u, data, weights, 3))]
    whole = steps_of(grouping.agglomerate(found, patterns, 3))
    close(whole, want)
    monkeypatch.setattr(grouping, "SPREAD", 1)  # first distances by a job
    monkeypatch.setattr(grouping, "PACKED", 8)
    close(steps_of(grouping.agglomerate(found, patterns, 3)), want)
    close(steps_of(grouping.agglomerate(found, patterns, 3, engine="blocked", blocks=1)), want)
    close(steps_of(grouping.agglomerate(found, patterns, 3, union="sketch")), want)  # fewer types than a sketch holds
    blocked = steps_of(grouping.agglomerate(found, patterns, 3, engine="blocked", blocks=3))
    assert len(blocked) == len(want) and blocked == steps_of(grouping.agglomerate(found, patterns, 3, engine="blocked", blocks=3, union="sketch"))


@pytest.mark.parametrize("options", [{"measure": "js", "direction": "high_low"}, {"merge": "exact", "tie": "none"}, {"combo": "single", "union": "sum"}, {"stop": 6.0}])
def test_query_engine_honours_options(spark, sample, options):
    found, patterns = sample
    few = workloads.numbered(patterns.filter("pid % 9 = 1").drop("pid")).cache()
    K = few.count() - 2
    close(steps_of(grouping.agglomerate(found, few, K, engine="dataframe", **options)), steps_of(grouping.agglomerate(found, few, K, **options)))


def test_unknown_options_are_refused(sample):
    for bad in ({"tie": "x"}, {"merge": "x"}, {"measure": "x"}, {"direction": "x"}, {"engine": "x"}, {"combo": 4}, {"union": "x"}, {"engine": "dataframe", "tie": "overlap"}, {"merge": "exact", "union": "sum"}):
        with pytest.raises(ValueError):
            grouping.agglomerate(*sample, 2, **bad)
