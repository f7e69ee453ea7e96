"""Baselines: independence profiles, the hybrid of both, covering sets, top-k and condensed pattern sets."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from profilefold.operators import coverage, grouping, mining, profiles, restore
from profilefold.plans.staging import staged
from profilefold.sources.baskets import Baskets


def independence_groups(baskets: Baskets, patterns: DataFrame, K: int, **options) -> DataFrame:
    """pid, gid: the same loop on single-item divergence only."""
    dendrogram = grouping.agglomerate(baskets, patterns, K, combo="single", **options)
    return grouping.cuts(dendrogram, patterns, [K]).select("pid", "gid")


def independence(baskets: Baskets, patterns: DataFrame, groups: DataFrame) -> DataFrame:
    """pid, gid, s_hat by the independence product, on groups (pid, gid)."""
    built = profiles.build(baskets.types, baskets.total, patterns.join(groups, "pid").select("items", "gid"))
    return restore.pick(restore.estimate(patterns, built, "indep"))


def hybrid(baskets: Baskets, patterns: DataFrame, groups: DataFrame, method: str = "chain") -> DataFrame:
    """The baseline's groups, with pairwise models rebuilt from the data and a pairwise estimate."""
    built = profiles.build(baskets.types, baskets.total, patterns.join(groups, "pid").select("items", "gid"))
    return restore.pick(restore.estimate(patterns, built, method))


def covering_sets(patterns: DataFrame, k: int) -> DataFrame:
    """The k sets that greedily cover the most patterns: rank, items, gain, covered (share of all patterns so far).

    Candidates are the maximal patterns; patterns carry no support here. Which candidate holds which pattern is found
    once, by the pattern's last item; a step counts what is left for each candidate and drops what the best one holds
    (ties: the set that comes first).
    """
    spark = patterns.sparkSession
    sets = patterns.select("items").distinct()
    total = sets.count()
    left = staged(coverage.contains(mining.maximal(patterns).select(F.col("items").alias("type_id"), "items", F.lit(1).alias("w")), sets).select(F.col("type_id").alias("top"), "items"), "covering")
    out = []
    for rank in range(k):
        best = left.groupBy("top").agg(F.count("*").cast("int").alias("gain")).orderBy(F.desc("gain"), "top").first()
        if best is None:
            break
        own = left.filter(F.col("top") == F.lit(np.array(best["top"], np.int32))).select("items")
        left = staged(left.join(own, "items", "left_anti"), "covering")
        out.append((rank + 1, best["top"], best["gain"], 0.0))
    rows, so_far = [], 0
    for rank, top, gain, _ in out:
        so_far += gain
        rows.append((rank, top, gain, so_far / total))
    return spark.createDataFrame(rows, "rank int, items array<int>, gain int, covered double")


def score_covering(patterns: DataFrame, sets: DataFrame) -> DataFrame:
    """patterns, covered: how many patterns are subsets of a chosen set."""
    chosen = sets.select(F.xxhash64("items").alias("type_id"), "items", F.lit(1).alias("w"))
    hit = coverage.contains(chosen, patterns.select("items")).select("items").distinct()
    return patterns.agg(F.count("*").alias("patterns")).crossJoin(F.broadcast(hit.agg(F.count("*").alias("covered"))))


def condensation(patterns: DataFrame) -> DataFrame:
    """How far closed and maximal sets shorten the list of patterns."""
    n = lambda df, name: df.agg(F.count("*").alias(name))
    both = n(patterns, "frequent").crossJoin(F.broadcast(n(mining.closed(patterns), "closed"))).crossJoin(F.broadcast(n(mining.maximal(patterns), "maximal")))
    return both.withColumns({"closed_ratio": F.col("closed") / F.col("frequent"), "maximal_ratio": F.col("maximal") / F.col("frequent")})
