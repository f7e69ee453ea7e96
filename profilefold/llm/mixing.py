"""Mixing sources to target weights by pivotal dependent rounding over a reduction tree."""

from __future__ import annotations

import random

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import stored, table

#: Columns that a mix adds.
ADDED = ("size", "source_size", "target", "copies", "taken")
#: Fixed weights, given to the sources in code-point order, repeating.
WEIGHTS = (5, 2, 1)


def targets(sizes: dict[str | None, int], share: float = 1.5, most: float = 2.0, weights: tuple[float, ...] = WEIGHTS) -> dict[str | None, float]:
    """Words to take from each source: ``share`` of all words by weight; what lies above ``most`` times a source's size is reshared."""
    order = sorted(sizes, key=lambda k: (k is None, k or ""))
    weight = {k: weights[i % len(weights)] for i, k in enumerate(order)}
    left, active, out = share * sum(sizes.values()), list(order), {}
    while active:
        total = sum(weight[k] for k in active)
        above = [k for k in active if left * weight[k] / total > most * sizes[k]]
        if not above:
            out |= {k: left * weight[k] / total for k in active}
            break
        out |= {k: most * sizes[k] for k in above}
        left -= sum(out[k] for k in above)
        active = [k for k in active if k not in above]
    return out


def pivot(p: list[float], size: list[int], rng: random.Random) -> int | None:
    """Round p in place so that sum(p * size) stays; at most one entry stays fractional, whose index is returned.

    Two open entries meet: mass in words moves from one to the other until one is 0 or 1, in a direction drawn
    so that both expectations stay.
    """
    tiny, a = 1e-12, None
    for b in range(len(p)):
        if not tiny < p[b] < 1 - tiny:
            p[b] = round(p[b])
            continue
        if a is None:
            a = b
            continue
        ratio = size[b] / size[a]
        up, down = min(1 - p[a], p[b] * ratio), min(p[a], (1 - p[b]) * ratio)
        move = up if rng.random() * (up + down) < down else -down
        p[a] += move
        p[b] -= move / ratio
        for k in (a, b):
            if not tiny < p[k] < 1 - tiny:
                p[k] = round(p[k])
        a = next((k for k in (a, b) if tiny < p[k] < 1 - tiny), None)
    return a


def _round(units: DataFrame, level: int, seed: int, last: bool) -> DataFrame:
    """One level of the tree: each (source, bucket) is rounded by one task; ``open`` marks its residual."""

    def run(g: pd.DataFrame) -> pd.DataFrame:
        g = g.sort_values(["h", "doc_id"], na_position="last").reset_index(drop=True)
        rng = random.Random(f"{seed}:{level}:{g['k'].iloc[0]}:{g['bucket'].iloc[0]}")
        p, w = g["p"].tolist(), [int(x) for x in g["words"]]
        rest = pivot(p, w, rng)
        if rest is not None and last:
            p[rest] = float(rng.random() < p[rest])
            rest = None
        g["p"] = p
        g["open"] = False
        if rest is not None:
            g.loc[rest, "open"] = True
        return g

    return units.groupBy("k", "bucket").applyInPandas(run, "k int, bucket bigint, doc_id bigint, h bigint, words bigint, p double, open boolean")


def mix(docs: DataFrame, seed: int = 7, leaf: int = 4096, fan: int = 256, share: float = 1.5, most: float = 2.0) -> DataFrame:
    """The rows of docs with size, source_size, target, copies and taken = copies * size (such columns of docs are replaced).

    Rows that agree in source, doc_id and text are one unit and get the same copies; a unit counts all its
    words. Units of a source start with the same expected copies (target / source size); the whole part is
    taken, the fraction is rounded. Leaves hold about ``leaf`` units by hash, residuals of ``fan`` leaves meet
    in a node of the next level, to the root of each source. Random draws come from ``seed`` and the node, and
    units meet in hash order, so reruns agree under any partitioning. A null text has size 0; a null source is
    a source, last in order; an empty table gives an empty mix. The driver sees one row for each source.
    """
    spark = docs.sparkSession
    size = F.coalesce(F.regexp_count("text", F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("bigint")
    # The columns of docs travel under numbers, so that no name of theirs meets one of these; unused ones are pruned.
    keyed = docs.select(*[F.col(f"`{c}`").alias(f"_in{i}") for i, c in enumerate(docs.columns)], "source", F.col("doc_id").cast("bigint").alias("doc_id"), size.alias("size"), F.xxhash64("text", F.lit(seed)).alias("h"))
    units = stored(keyed.groupBy("source", "doc_id", "h", "size").agg(F.count("*").alias("m")), "units")
    per = units.groupBy("source").agg(F.sum(F.col("size") * F.col("m")).alias("words"), F.count("*").alias("units")).collect()
    sizes = {r["source"]: r["words"] for r in per}
    goal = targets(sizes, share, most)
    order = sorted(sizes, key=lambda k: (k is None, k or ""))
    count = {r["source"]: r["units"] for r in per}
    rows = [(k, i, sizes[k], goal.get(k, 0.0), goal.get(k, 0.0) / sizes[k] if sizes[k] else 0.0, -(-count[k] // leaf)) for i, k in enumerate(order)]
    plan = spark.createDataFrame(rows, "source string, k int, source_size bigint, target double, rate double, leaves bigint")
    known = units.join(F.broadcast(plan), units["source"].eqNullSafe(plan["source"])).drop(plan["source"])
    whole = F.floor(F.col("rate") + 1e-12)
    level = known.filter("size > 0").select(
        "k", F.pmod(F.xxhash64("doc_id", "h", F.lit(seed + 1)), F.col("leaves")).alias("bucket"), "doc_id", "h",
        (F.col("size") * F.col("m")).alias("words"), F.greatest(F.col("rate") - whole, F.lit(0.0)).alias("p"),
    )
    done, widest, depth = None, max((r[5] for r in rows), default=1), 0
    while True:
        rounded = _round(level, depth, seed, last=widest <= 1)
        rounded = stored(rounded, "rounded") if widest > 1 else rounded
        part = rounded.filter(~F.col("open")).select("k", "doc_id", "h", F.col("p").cast("int").alias("extra"))
        done = part if done is None else done.unionByName(part)
        if widest <= 1:
            break
        level = rounded.filter("open").select("k", F.floor(F.col("bucket") / fan).alias("bucket"), "doc_id", "h", "words", "p")
        widest, depth = -(-widest // fan), depth + 1
    here = keyed.join(F.broadcast(plan), keyed["source"].eqNullSafe(plan["source"])).drop(plan["source"])
    mixed = (
        here.join(done.withColumnsRenamed({"doc_id": "_d", "h": "_h", "k": "_k"}), F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("h") == F.col("_h")) & (F.col("k") == F.col("_k")), "left")
        .withColumn("copies", F.when(F.col("size") > 0, whole + F.coalesce("extra", F.lit(0))).otherwise(0).cast("bigint"))
        .withColumn("taken", F.col("copies") * F.col("size"))
    )
    return mixed.select(*[F.col(f"_in{i}").alias(c) for i, c in enumerate(docs.columns) if c not in ADDED], *ADDED)


def op6_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    """mix() of documents. A null text has size 0 and is not taken; a null source is a source; rows equal in id, source and text get equal copies."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    return mix(docs).select("doc_id", "size", "source_size", "target", "taken", "copies")
