"""Frequent, closed and maximal patterns; lossless expansion; top-k; rules."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from profilefold.operators.coverage import contains, pair_weights, weights
from profilefold.plans.sizes import small
from profilefold.plans.staging import staged
from profilefold.sources.baskets import Baskets, threshold


def support(baskets: Baskets, patterns: DataFrame) -> DataFrame:
    """patterns (items) with exact n and sup; patterns that occur nowhere have 0."""
    counted = contains(baskets.types, patterns).groupBy("items").agg(F.sum("w").alias("n"))
    n = F.coalesce("n", F.lit(0))
    return patterns.select("items").distinct().join(counted, "items", "left").select("items", F.size("items").alias("len"), n.alias("n"), (n / float(baskets.total)).alias("sup"))


def _shape(rows: DataFrame, total: int) -> DataFrame:
    return rows.select("items", F.size("items").alias("len"), F.col("n").cast("bigint").alias("n"), (F.col("n") / float(max(total, 1))).alias("sup"))


def _without(items: str, at: str) -> F.Column:
    return F.filter(items, lambda x, i: i != F.col(at))


def frequent(baskets: Baskets, xi: float, max_len: int | None = None, strict: bool = True, engine: str = "levelwise", pairs: DataFrame | None = None) -> DataFrame:
    """items, len, n, sup of every pattern with support above xi (at least xi if not strict), up to max_len items.

    pairs: coverage.pair_weights of the types if they are known.
    """
    least = threshold(xi, baskets.total, strict)
    if engine == "fpgrowth":
        return _fpgrowth(baskets, least, max_len)
    if engine != "levelwise":
        raise ValueError("engine is levelwise or fpgrowth")
    types = staged(baskets.types, "types")
    pairs = staged((pair_weights(types) if pairs is None else pairs).filter(F.col("n") >= least), "pairs")
    level = staged(_shape(pairs.filter("i = j").select(F.array("i").alias("items"), "n"), baskets.total), "level")
    found, k = level, 1
    while (max_len is None or k < max_len) and not level.isEmpty():
        k += 1
        if k == 2:
            # Pairs are counted as they occur; no candidates are made up.
            level = staged(_shape(pairs.filter("i < j").select(F.array("i", "j").alias("items"), "n"), baskets.total), "level")
            found = found.unionByName(level)
            continue
        head, last = F.slice("items", 1, k - 2), F.element_at("items", -1)
        stems = level.select("items", head.alias("head"), last.alias("last"))
        other = stems.select(F.col("head").alias("head2"), F.col("last").alias("last2"))
        joined = stems.join(other, (F.col("head") == F.col("head2")) & (F.col("last") < F.col("last2"))).select(F.array_append("items", F.col("last2")).alias("items"))
        parts = joined.select("items", F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("at")).select("items", _without("items", "at").alias("part"))
        known = level.select(F.col("items").alias("part"))
        joined = staged(parts.join(known, "part", "left_semi").groupBy("items").agg(F.count("*").alias("parts")).filter(F.col("parts") == k).select("items"), "candidates")
        counted = weights(types, joined).filter(F.col("n") >= least)
        level = staged(_shape(counted, baskets.total), "level")
        found = found.unionByName(level)
    return found


def _fpgrowth(baskets: Baskets, least: int, max_len: int | None) -> DataFrame:
    """MLlib knows no weights: types are unfolded to their transactions on the executors."""
    from pyspark.ml.fpm import FPGrowth

    rows = baskets.types.select("items", F.explode(F.sequence(F.lit(1), F.col("w"))).alias("_k")).select("items")
    n = rows.count()
    model = FPGrowth(itemsCol="items", minSupport=min(1.0, max(0.0, (least - 0.5) / max(n, 1)))).fit(rows)
    out = model.freqItemsets.select(F.array_sort("items").alias("items"), F.col("freq").alias("n")).filter(F.col("n") >= least)
    return _shape(out if max_len is None else out.filter(F.size("items") <= max_len), baskets.total)


def _extended(patterns: DataFrame) -> DataFrame:
    """(items, n, longer) for each pattern and each pattern with one item more in the same set."""
    longer = patterns.filter("len > 1").select(F.col("items").alias("longer"), F.col("n").alias("n2"), F.explode(F.sequence(F.lit(0), F.col("len") - 1)).alias("at"))
    return longer.select("n2", F.filter("longer", lambda x, i: i != F.col("at")).alias("items"))


def closed(patterns: DataFrame, max_len: int | None = None) -> DataFrame:
    """Patterns without an equally frequent pattern of one item more. Mine one item deeper than max_len and cap here."""
    out = patterns.join(_extended(patterns).select("items", F.col("n2").alias("n")).distinct(), ["items", "n"], "left_anti").select(patterns.columns)
    return out if max_len is None else out.filter(F.col("len") <= max_len)


def closed_mined(baskets: Baskets, xi: float, strict: bool = True) -> DataFrame:
    """Closed patterns, mined on one item for each set of items that always occur together (twins).

    A closed pattern holds all of a set of twins or none, so leaving all but one out loses nothing; the subsets that
    twins would make are never listed.
    """
    pairs = staged(pair_weights(baskets.types), "pairs")
    alone = small(pairs.filter("i = j").select("i", "n"))
    first, second = alone.select("i", F.col("n").alias("n_i")), alone.select(F.col("i").alias("j"), F.col("n").alias("n_j"))
    twins = pairs.filter("i < j").join(first, "i").join(second, "j").filter("n = n_i AND n = n_j").groupBy("j").agg(F.min("i").alias("rep")).collect()
    if not twins:
        return closed(frequent(baskets, xi, strict=strict, pairs=pairs))
    left_out = F.lit(np.array(sorted(r["j"] for r in twins), np.int32))
    pairs = pairs.filter(~F.array_contains(left_out, F.col("i")) & ~F.array_contains(left_out, F.col("j")))
    few = Baskets(baskets.types.withColumn("items", F.array_except("items", left_out)), baskets.items, baskets.total)
    members: dict[int, list[int]] = {}
    for r in twins:
        members.setdefault(r["rep"], [r["rep"]]).append(r["j"])
    known = baskets.types.sparkSession.createDataFrame(list(members.items()), "i int, members array<int>")
    long = closed(frequent(few, xi, strict=strict, pairs=pairs)).withColumn("i", F.explode("items")).join(small(known), "i", "left")
    whole = long.groupBy("items", "n").agg(F.array_sort(F.flatten(F.collect_list(F.coalesce("members", F.array("i"))))).alias("whole"))
    return _shape(whole.select(F.col("whole").alias("items"), "n"), baskets.total)


def maximal(patterns: DataFrame) -> DataFrame:
    """Patterns without a frequent pattern of one item more."""
    return patterns.join(_extended(patterns).select("items").distinct(), "items", "left_anti").select(patterns.columns)


def subsets(items: str | F.Column) -> F.Column:
    """All non-empty subsets of an array, each in the array's order; the array doubles the result with every item."""
    none = F.array(F.array().cast("array<int>"))
    grown = F.aggregate(items, none, lambda found, x: F.concat(found, F.transform(found, lambda s: F.array_append(s, x))))
    return F.filter(grown, lambda s: F.size(s) > 0)


def expand_closed(closed_patterns: DataFrame) -> DataFrame:
    """All frequent patterns and supports from the closed ones: a pattern's support is the largest of its closed supersets'.

    Patterns lose one item at a time, longest first, and equal ones are summed up in each round, so that no row holds
    more than one pattern.
    """
    longest = closed_patterns.agg(F.max(F.size("items"))).first()[0] or 0
    best = lambda df: df.groupBy("items").agg(F.max("n").alias("n"), F.max("sup").alias("sup"))
    level, found = None, None
    for k in range(longest, 0, -1):
        level_rows = closed_patterns.filter(F.size("items") == k).select("items", "n", "sup")
        if level is not None:
            shorter = level.withColumn("at", F.explode(F.sequence(F.lit(0), F.lit(k)))).select(F.filter("items", lambda x, i: i != F.col("at")).alias("items"), "n", "sup")
            level_rows = level_rows.unionByName(shorter)
        level = staged(best(level_rows), "expanded")
        found = level if found is None else found.unionByName(level)
    if found is None:
        found = closed_patterns.select("items", "n", "sup")
    return found.select("items", F.size("items").alias("len"), "n", "sup")


def compared(first: DataFrame, second: DataFrame) -> DataFrame:
    """items and kind of every pattern of two sets: in both, only in the first, or only in the second."""
    a, b = first.select("items").distinct(), second.select("items").distinct()
    kinds = ((a.intersect(b), "both"), (a.exceptAll(b), "first"), (b.exceptAll(a), "second"))
    parts = [rows.withColumn("kind", F.lit(kind)) for rows, kind in kinds]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


def topk(patterns: DataFrame, k: int, min_len: int = 1) -> DataFrame:
    """The k most frequent patterns of at least min_len items; ties by length, then items."""
    return patterns.filter(F.col("len") >= min_len).orderBy(F.desc("n"), "len", "items").limit(k)


def rules(patterns: DataFrame, total: int, min_confidence: float) -> DataFrame:
    """body => head (one item) with confidence >= min_confidence, and its lift."""
    parts = patterns.filter("len > 1").select("items", "n", F.explode(F.sequence(F.lit(0), F.col("len") - 1)).alias("at"))
    split = parts.select("n", F.filter("items", lambda x, i: i != F.col("at")).alias("body"), F.get("items", F.col("at")).alias("head"))
    known = patterns.select(F.col("items").alias("body"), F.col("n").alias("n_body"))
    heads = patterns.filter("len = 1").select(F.get("items", F.lit(0)).alias("head"), F.col("n").alias("n_head"))
    return (
        split.join(known, "body").join(small(heads), "head")
        .select("body", "head", "n", (F.col("n") / F.col("n_body")).alias("confidence"), (F.col("n") * float(total) / (F.col("n_body") * F.col("n_head"))).alias("lift"))
        .filter(F.col("confidence") >= min_confidence)
    )
