"""Profiles of pattern groups: master pattern, share of transactions, single and pair probabilities."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from profilefold.functions.smoothing import joint
from profilefold.operators import coverage
from profilefold.plans.sizes import few, small
from profilefold.plans.staging import staged

#: Items of patterns up to which types are held as rows of a matrix, and numbers in one slice of it.
WIDE, SLICE = 4096, 1 << 22


@dataclass
class Profiles:
    """heads: gid, chi, n, rho, members. theta: gid, i, j, n, p with i <= j; i = j holds the single."""

    heads: DataFrame
    theta: DataFrame


def master(groups: DataFrame) -> DataFrame:
    """gid, chi, members from (items, gid). Items are made distinct before they are gathered."""
    chi = groups.select("gid", F.explode("items").alias("i")).distinct().groupBy("gid").agg(F.array_sort(F.collect_list("i")).alias("chi"))
    return chi.join(groups.groupBy("gid").agg(F.count("*").alias("members")), "gid")


def build(types: DataFrame, total: int, groups: DataFrame, engine: str = "matrix") -> Profiles:
    """Exact profiles of groups (items, gid) in one pass over the types.

    matrix: tasks hold patterns against slices of their types as 0/1 matrices and add up each group's pairs; no type
    moves, and a task sends at most groups x |chi|^2 sums. sql: types meet patterns by joins, are cut to the master
    pattern before pairs are formed, and pairs are summed map-side; taken as well where there are more patterns than
    may be broadcast or more items than WIDE.
    """
    if engine not in ("matrix", "sql"):
        raise ValueError("engine is matrix or sql")
    chi = master(groups)
    if engine == "matrix" and few(groups):
        sums = _summed(types, groups)
        if sums is not None:
            size = sums.filter("i IS NULL").select("gid", "n")
            return _finished(chi, size, sums.filter("i IS NOT NULL"), total)
    members = coverage.union(types, groups)
    cut = members.join(small(chi.select("gid", "chi")), "gid").select("gid", "w", F.array_intersect("items", "chi").alias("own"))
    cut = cut.groupBy("gid", "own").agg(F.sum("w").alias("w"))
    pairs = F.flatten(F.transform("own", lambda x: F.transform(F.filter("own", lambda y: y >= x), lambda y: F.struct(x.alias("i"), y.alias("j")))))
    sums = cut.select("gid", "w", F.explode(pairs).alias("c")).groupBy("gid", F.col("c.i").alias("i"), F.col("c.j").alias("j")).agg(F.sum("w").alias("n"))
    size = cut.groupBy("gid").agg(F.sum("w").alias("n"))
    return _finished(chi, size, sums, total)


def _finished(chi: DataFrame, size: DataFrame, sums: DataFrame, total: int) -> Profiles:
    heads = chi.join(size, "gid").select("gid", "chi", "n", (F.col("n") / float(total)).alias("rho"), "members")
    # Pairs that never occur together are kept as 0, so that every pair of the master pattern has a row.
    grid = heads.select("gid", F.col("n").alias("size"), F.explode(F.flatten(F.transform("chi", lambda x: F.transform(F.filter("chi", lambda y: y >= x), lambda y: F.struct(x.alias("i"), y.alias("j")))))).alias("c")).select("gid", "size", F.col("c.i").alias("i"), F.col("c.j").alias("j"))
    theta = grid.join(sums, ["gid", "i", "j"], "left").select("gid", "i", "j", F.coalesce("n", F.lit(0)).alias("n"), (F.coalesce("n", F.lit(0)) / F.col("size")).alias("p"))
    return Profiles(heads, theta)


def _summed(types: DataFrame, groups: DataFrame) -> DataFrame | None:
    """gid, i, j, n: weight of a group's transactions, by pair (i <= j) of its master pattern and in all (i null).

    None where patterns have more than WIDE different items.
    """
    spark = types.sparkSession
    named = staged(groups.select("gid").distinct(), "gids")
    gids = [r["gid"] for r in named.orderBy("gid").collect()]
    rows = groups.select("gid", "items").collect()
    ids = sorted({i for r in rows for i in r["items"]})
    if len(ids) > WIDE:
        return None
    place, number = {v: k for k, v in enumerate(ids)}, {g: k for k, g in enumerate(gids)}
    sets = sorted({tuple(r["items"]) for r in rows})
    at = {s: k for k, s in enumerate(sets)}
    own: list[set[int]] = [set() for _ in gids]
    for r in rows:
        own[number[r["gid"]]].add(at[tuple(r["items"])])
    # Groups of the same patterns, as two cuts of a dendrogram have many, are summed once.
    alike: dict[tuple[int, ...], list] = {}
    for g, x in zip(gids, own):
        alike.setdefault(tuple(sorted(x)), []).append(g)
    shared = spark.sparkContext.broadcast((ids, sets, [np.array(x) for x in alike]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, sets, own = shared.value
        known = np.array(ids, np.int64)
        held = np.zeros((len(sets), len(ids)), np.float32)
        for k, s in enumerate(sets):
            held[k, [place[i] for i in s]] = 1
        length = held.sum(1)
        chis = [np.flatnonzero(held[x].any(0)) for x in own]
        sums, size = [np.zeros((len(c), len(c))) for c in chis], np.zeros(len(own))
        step = max(1, SLICE // max(len(sets), len(ids), 1))
        for batch in batches:
            items, weights = batch.column("items"), batch.column("w").to_numpy().astype(float)
            flat, ends = items.flatten().to_numpy().astype(np.int64), items.offsets.to_numpy()
            slot = np.minimum(np.searchsorted(known, flat), len(known) - 1) if len(known) else np.zeros(len(flat), int)
            used = known[slot] == flat if len(known) else np.zeros(len(flat), bool)
            line = np.repeat(np.arange(batch.num_rows), np.diff(ends))
            for a in range(0, batch.num_rows, step):
                w = weights[a : a + step]
                x = np.zeros((len(w), len(ids)), np.float32)
                cut = slice(ends[a] - ends[0], ends[min(a + step, batch.num_rows)] - ends[0])
                x[line[cut][used[cut]] - a, slot[cut][used[cut]]] = 1
                cover = held @ x.T >= length[:, None]
                x = np.ascontiguousarray(x.T)
                for k, patterns in enumerate(own):
                    hit = np.flatnonzero(cover[patterns].any(0))
                    if len(hit):
                        part = x[chis[k]][:, hit].astype(float)
                        sums[k] += (part * w[hit]) @ part.T
                        size[k] += w[hit].sum()
        for k, (c, n) in enumerate(zip(chis, sums)):
            i, j = np.nonzero(np.triu(n))
            rows = {"k": [k] * (len(i) + 1), "i": [*known[c[i]].tolist(), None], "j": [*known[c[j]].tolist(), None], "n": [*np.rint(n[i, j]).astype(np.int64).tolist(), round(size[k])]}
            yield pa.RecordBatch.from_pydict(rows, pa.schema([("k", pa.int32()), ("i", pa.int32()), ("j", pa.int32()), ("n", pa.int64())]))

    numbered = spark.createDataFrame([(k, g) for k, same in enumerate(alike.values()) for g in same], T.StructType([T.StructField("k", T.IntegerType()), T.StructField("gid", groups.schema["gid"].dataType)]))
    parts = types.select("items", "w").mapInArrow(run, "k int, i int, j int, n bigint")
    return staged(parts.groupBy("k", "i", "j").agg(F.sum("n").alias("n")).filter("n > 0"), "sums").join(F.broadcast(numbered), "k").select("gid", "i", "j", "n")


refresh = build


def singletons(patterns: DataFrame, gid: str = "pid") -> Profiles:
    """One profile for each pattern, without a scan: its transactions hold all its items."""
    heads = patterns.select(F.col(gid).alias("gid"), F.col("items").alias("chi"), "n", F.col("sup").alias("rho"), F.lit(1).cast("bigint").alias("members"))
    pairs = F.flatten(F.transform("chi", lambda x: F.transform(F.filter("chi", lambda y: y >= x), lambda y: F.struct(x.alias("i"), y.alias("j")))))
    theta = heads.select("gid", "n", F.explode(pairs).alias("c")).select("gid", F.col("c.i").alias("i"), F.col("c.j").alias("j"), "n", F.lit(1.0).alias("p"))
    return Profiles(heads, theta)


def merge_approx(profiles: Profiles, into: DataFrame) -> Profiles:
    """Merged profiles without a scan: probabilities weigh by the groups' shares, missing ones count as 0.

    into: (gid, new). The merged share is only bounded by its parts; heads carry that as rho_low and rho_high.
    """
    heads = profiles.heads.join(small(into), "gid")
    weight = heads.groupBy("new").agg(F.sum("rho").alias("total"))
    merged = heads.groupBy("new").agg(
        F.max("n").alias("n"), F.max("rho").alias("rho_low"), F.least(F.lit(1.0), F.sum("rho")).alias("rho_high"), F.sum("members").alias("members")
    )
    chi = heads.select("new", F.explode("chi").alias("i")).distinct().groupBy("new").agg(F.array_sort(F.collect_list("i")).alias("chi"))
    theta = (
        profiles.theta.join(small(heads.select("gid", "new", "rho")), "gid").groupBy("new", "i", "j").agg(F.sum(F.col("p") * F.col("rho")).alias("mass"))
        .join(small(weight), "new").select(F.col("new").alias("gid"), "i", "j", (F.col("mass") / F.col("total")).alias("p"))
    )
    return Profiles(merged.join(chi, "new").withColumnRenamed("new", "gid"), theta)


def merge_exact(types: DataFrame, total: int, groups: DataFrame, into: DataFrame) -> Profiles:
    """Merged profiles rebuilt from the transactions. groups: (items, gid); into: (gid, new)."""
    return build(types, total, groups.join(small(into), "gid").select("items", F.col("new").alias("gid")))


def joints(theta: DataFrame) -> DataFrame:
    """gid, i, j, p_i, p_j, p11, p10, p01, p00 for every pair i < j."""
    single = theta.filter("i = j")
    a = single.select("gid", "i", F.col("p").alias("p_i"))
    b = single.select("gid", F.col("i").alias("j"), F.col("p").alias("p_j"))
    pairs = theta.filter("i < j").select("gid", "i", "j", F.col("p").alias("p_ij")).join(small(a), ["gid", "i"]).join(small(b), ["gid", "j"])
    return pairs.withColumn("c", joint(F.col("p_i"), F.col("p_j"), F.col("p_ij"))).select("gid", "i", "j", "p_i", "p_j", "c.*")


def background(types: DataFrame, total: int) -> DataFrame:
    """i, j, u for i <= j: how often items and pairs occur at all; pairs that never do have no row."""
    return coverage.pair_weights(types).select("i", "j", (F.col("n") / float(total)).alias("u"))
