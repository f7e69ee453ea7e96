"""Weights of pairs and patterns by matrices against plain counts; attribute rows against the plain join."""

import datetime
import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from profilefold.operators import coverage, grouping, profiles, workloads
from profilefold.sources import baskets as B

DATA = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def types(spark):
    rng = random.Random(4)
    sets = {tuple(sorted(rng.sample(range(3, 40, 3), rng.randint(0, 9)))) for _ in range(300)}
    rows = [(k, list(s), rng.choice([1, 7, 2**40])) for k, s in enumerate(sorted(sets))]
    return rows, spark.createDataFrame(rows, "type_id bigint, items array<int>, w bigint").repartition(3)


@pytest.mark.parametrize("wide, numbers", [(4096, 1 << 21), (4096, 64), (5, 1 << 21)])
def test_pattern_weights(spark, types, monkeypatch, wide, numbers):
    monkeypatch.setattr(coverage, "WIDE", wide)
    monkeypatch.setattr(coverage, "SLICE", numbers)
    rows, df = types
    asked = [list(c) for k in (1, 2, 3, 4) for c in itertools.combinations([3, 6, 9, 15, 24, 36, 50], k)]
    want = {tuple(c): sum(w for _, s, w in rows if set(c) <= set(s)) for c in asked}
    got = {tuple(r["items"]): r["n"] for r in coverage.weights(df, spark.createDataFrame([(c,) for c in asked], "items array<int>")).collect()}
    assert got == {c: n for c, n in want.items() if n}
    assert coverage.weights(df, spark.createDataFrame([], "items array<int>")).count() == 0 and coverage.weights(df.limit(0), df.filter("size(items) > 0")).count() == 0


@pytest.mark.parametrize("wide, numbers", [(4096, 1 << 21), (4096, 64), (5, 1 << 21)])
def test_pair_weights(types, monkeypatch, wide, numbers):
    monkeypatch.setattr(coverage, "WIDE", wide)
    monkeypatch.setattr(coverage, "SLICE", numbers)
    rows, df = types
    want = {}
    for _, s, w in rows:
        for i, j in itertools.combinations_with_replacement(s, 2):
            want[i, j] = want.get((i, j), 0) + w
    assert {(r["i"], r["j"]): r["n"] for r in coverage.pair_weights(df).collect()} == want
    assert {(r["i"], r["j"]): r["u"] for r in profiles.background(df, 10).collect()} == {k: n / 10 for k, n in want.items()}
    assert coverage.pair_weights(df.limit(0)).count() == 0


@pytest.mark.parametrize("way", ["one number", "four numbers", "equal hashes"])
def test_attribute_rows_by_any_way(spark, tmp_path, monkeypatch, way):
    """The plain join's rows as well where numbers do not fit into one, or hashes do not tell combinations apart."""
    if way == "four numbers":
        monkeypatch.setattr(workloads, "ONE_NUMBER", 0)
    if way == "equal hashes":
        monkeypatch.setattr(workloads.F, "xxhash64", lambda *columns: F.lit(7).cast("bigint"))
    test_attribute_rows(spark, tmp_path)


def test_weighted_rows_are_coded_alike(spark, monkeypatch):
    """Token arrays meet a dictionary that is sent or joined with the same result; nulls, rows without a known item and empty rows."""
    rows = [(["b", "a", "c"], 5), (["c"], 1), (["a", None, "x"], 4), ([], 3), (None, 2), (["b", "c", "a"], 2), (["y"], 1)]
    df = spark.createDataFrame(rows, "tokens array<string>, w bigint").repartition(3)
    monkeypatch.setattr(B, "few", lambda *_: True, raising=False)
    sent = B.encode_weighted(df, 0.2)
    monkeypatch.setattr(B, "few", lambda *_: False)
    joined = B.encode_weighted(df, 0.2)
    seen = lambda b: {tuple(r["items"]): (r["type_id"], r["w"]) for r in b.types.collect()}
    assert "MapInArrow" in sent.types._jdf.queryExecution().toString() and seen(sent) == seen(joined) and len(seen(sent)) == 3
    assert sent.types.dtypes == joined.types.dtypes and B.encode_weighted(df.limit(0), 0.2).types.count() == 0


@pytest.mark.parametrize("blocks", [1, 3])
def test_packed_types(spark, types, monkeypatch, blocks):
    monkeypatch.setattr(grouping, "PACKED", 16)
    rows, df = types
    patterns = spark.createDataFrame([([3, 9],), ([6, 15],), ([24],), ([10**6],)], "items array<int>")
    ids = [3, 6, 9, 15, 24, 10**6]
    used = {b: {i for p in ([3, 9], [6, 15], [24], [10**6]) if p[0] % blocks == b for i in p} for b in range(blocks)}
    want = {}
    for _, s, w in rows:
        own = set(s) & set(ids)
        for b in {i % blocks for i in own}:
            if used[b]:
                key = b, tuple(sorted(own & used[b] if blocks > 1 else own))
                want[key] = want.get(key, 0) + w
    got = {}
    for r in grouping._packed(df, ids, patterns, blocks).collect():
        bits, w = np.unpackbits(np.frombuffer(r["bits"], np.uint8).reshape(len(ids), -1), axis=1), np.frombuffer(r["w"])
        assert bits.shape[1] == len(w) <= 16
        for k in np.flatnonzero(w):
            key = r["block"], tuple(np.array(ids)[bits[:, k] > 0].tolist())
            assert key not in got
            got[key] = w[k]
    assert got == want


def test_combinations_share_what_they_read_alike(spark, monkeypatch):
    """Types are packed, and background and profiles built, once for the three; errors are those of each by itself."""
    known, calls = workloads.prepared(spark, DATA, "entities"), []
    for module, name in ((profiles, "background"), (profiles, "build"), (grouping, "_packed"), (grouping, "merge_loop")):
        monkeypatch.setattr(module, name, lambda *a, _f=getattr(module, name), _n=name, **o: calls.append(_n) or _f(*a, **o))
    made, agglomerate = [], grouping.agglomerate
    monkeypatch.setattr(grouping, "agglomerate", lambda *a, **o: made.append(o["combo"]) or agglomerate(*a, **o))
    got = {(r["combo"], r["K"]): (r["patterns"], round(r["j"], 12)) for r in workloads.combinations(spark, DATA, "entities", [5, 9], known=known).collect()}
    assert made == [1, 2, 3] and [calls.count(x) for x in ("background", "build", "_packed")] == [1, 1, 1]
    alone = {(c, r["K"]): (r["patterns"], round(r["j"], 12)) for c in (1, 2, 3) for r in workloads.compare(spark, DATA, "entities", [5, 9], ("chain",), c, known=known).collect()}
    assert got == alone and len(got) == 6 and len(set(got.values())) > 2


def test_groups_of_the_same_patterns_are_summed_once(spark, types):
    """Profiles are those of the joins where groups of several cuts are equal."""
    rows, df = types
    groups = spark.createDataFrame([([3, 9], 1), ([6], 1), ([3, 9], 2), ([6], 2), ([3, 9], 7), ([24], 7), ([6], 9)], "items array<int>, gid bigint")
    a, b = (profiles.build(df, 10**6, groups, engine) for engine in ("matrix", "sql"))
    for x in ("heads", "theta"):
        assert sorted(map(str, getattr(a, x).collect())) == sorted(map(str, getattr(b, x).select(getattr(a, x).columns).collect()))


def test_attribute_rows(spark, tmp_path):
    """Nulls in any column, keys that repeat and keys without a partner count as in the plain join; nothing is joined twice."""
    rng, day = random.Random(6), datetime.datetime
    some = lambda *x: rng.choice([None, *x])
    tables = {
        "nation": ([(k, some(0, 1)) for k in range(4)], "n_nationkey int, n_regionkey int"),
        "customer": ([(rng.choice([k, k - 1]), some(0, 1, 2, 9), some(-1.0, 0.0, 5.0), some("A", "B")) for k in range(30)], "c_custkey bigint, c_nationkey int, c_acctbal double, c_mktsegment string"),
        "part": ([(rng.choice([k, k - 1]), some("t1", "t2", ""), some(1, 12, 25)) for k in range(20)], "p_partkey bigint, p_type string, p_size int"),
        "orders": ([(rng.choice([k, k - 1]), some(*range(32)), some("F", "O"), some(day(1995, 1, 1), day(1996, 5, 1)), some("1", "2")) for k in range(80)], "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_orderdate timestamp, o_orderpriority string"),
        "lineitem": ([(some(*range(82)), some(*range(22)), some(0.0, 0.05), some(0.01, 0.07), some(3.0, 12.0), some(100.0, 30000.0), some("R", "N"), some("F", "O"), some(day(1995, 2, 1), day(1997, 5, 1))) for _ in range(600)],
                     "l_orderkey bigint, l_partkey bigint, l_discount double, l_tax double, l_quantity double, l_extendedprice double, l_returnflag string, l_linestatus string, l_shipdate timestamp"),
    }
    for name, (rows, schema) in tables.items():
        spark.createDataFrame(rows, schema).write.parquet(f"{tmp_path}/{name}.parquet")
    t = {n: spark.read.parquet(f"{tmp_path}/{n}.parquet") for n in tables}
    plain = (
        t["lineitem"].join(t["orders"], F.expr("l_orderkey = o_orderkey")).join(t["customer"], F.expr("o_custkey = c_custkey")).join(t["nation"], F.expr("c_nationkey = n_nationkey"))
        .join(t["part"], F.expr("l_partkey = p_partkey"))
    )
    texts = {
        "flag": "l_returnflag", "line": "l_linestatus", "status": "o_orderstatus", "priority": "o_orderpriority", "segment": "c_mktsegment", "region": "n_regionkey", "type": "p_type",
        "discount": "floor(l_discount / 0.03D)", "tax": "floor(l_tax / 0.03D)", "quantity": "floor(l_quantity / 10D)", "price": "floor(l_extendedprice / 20000D)", "size": "floor(p_size / 10D)",
        "shipped": "year(l_shipdate)", "ordered": "year(o_orderdate)", "balance": "CASE WHEN c_acctbal < 0 THEN 'neg' ELSE 'pos' END",
    }
    want = B.from_attributes(plain, [F.expr(f"concat('{n}=', cast({x} AS string))") for n, x in texts.items()])
    seen = lambda df: {tuple(r["tokens"]): r["w"] for r in df.collect()}
    assert plain.count() > 100 and seen(workloads.attr_rows(spark, str(tmp_path))) == seen(want)
    files = workloads.attrs(spark, str(tmp_path)).types.inputFiles()
    assert files and not any("lineitem" in f for f in files)
