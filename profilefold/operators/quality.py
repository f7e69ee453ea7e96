"""Measures: restoration error and its spread, ratios, compression."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def relative_error() -> F.Column:
    return F.abs(F.col("s_hat") - F.col("s_true")) / F.col("s_true")


def restoration_error(rows: DataFrame, *by: str) -> DataFrame:
    """J: the mean relative error over the patterns (columns s_true, s_hat), for each value of ``by``."""
    return rows.groupBy(*by).agg(F.count("*").alias("patterns"), F.avg(relative_error()).alias("j"))


def error_spread(rows: DataFrame, *by: str) -> DataFrame:
    """Exact quantiles, the largest error and the signed mean."""
    e = relative_error()
    return rows.groupBy(*by).agg(
        F.percentile(e, F.lit(0.5)).alias("p50"), F.percentile(e, F.lit(0.95)).alias("p95"), F.max(e).alias("worst"), F.avg((F.col("s_hat") - F.col("s_true")) / F.col("s_true")).alias("bias")
    )


def error_ratio(rows: DataFrame, method: str, other: str, *by: str) -> DataFrame:
    """J of one method over J of another (column method)."""
    j = restoration_error(rows, "method", *by)
    a, b = (j.filter(F.col("method") == m).select(*by, F.col("j").alias(m)) for m in (method, other))
    both = a.join(b, list(by)) if by else a.crossJoin(F.broadcast(b))
    return both.withColumn("ratio", F.col(method) / F.col(other))


def rollup_error(rows: DataFrame, *by: str) -> DataFrame:
    return rows.rollup(*by).agg(F.count("*").alias("patterns"), F.avg(relative_error()).alias("j"))


def cube_error(rows: DataFrame, *by: str) -> DataFrame:
    return rows.cube(*by).agg(F.count("*").alias("patterns"), F.avg(relative_error()).alias("j"))


def compression(patterns: int, heads: DataFrame) -> DataFrame:
    """profiles, patterns, ratio and the number of parameters kept (single: d, pairwise: d(d+1)/2 for each profile)."""
    d = F.size("chi").cast("bigint")
    return heads.agg(
        F.count("*").alias("profiles"), F.lit(patterns).cast("bigint").alias("patterns"), (F.lit(float(patterns)) / F.count("*")).alias("ratio"),
        F.sum(d).alias("singles"), F.sum((d * (d + 1) / 2).cast("bigint")).alias("parameters"),
    )
