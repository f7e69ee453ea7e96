"""Transactions: built from rows, attributes or files; item dictionary; weighted types."""

from __future__ import annotations

import math
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from profilefold.plans.sizes import few, small
from profilefold.plans.staging import ranked, staged

TYPES_SCHEMA = T.StructType([T.StructField("type_id", T.LongType()), T.StructField("items", T.ArrayType(T.IntegerType())), T.StructField("w", T.LongType())])


def threshold(xi: float, total: int, strict: bool = True) -> int:
    """Least count that is frequent: above xi of all, or at least xi if not strict. Exact for decimal xi."""
    if not 0 <= xi <= 1:
        raise ValueError("xi must lie in [0, 1]")
    share = math.floor(round(xi * 10**9)) * total
    whole, rest = divmod(share, 10**9)
    return whole + 1 if strict or rest else max(whole, 1)


def long_form(rows: DataFrame, tid: str | Column, token: str | Column) -> DataFrame:
    """Distinct (tid, item) pairs; null tokens are dropped."""
    return rows.select((F.col(tid) if isinstance(tid, str) else tid).alias("tid"), (F.col(token) if isinstance(token, str) else token).cast("string").alias("item")).filter("item is not null").distinct()


def token_set(tokens: Column) -> Column:
    """An array's tokens, sorted and distinct, without nulls."""
    return F.array_sort(F.array_distinct(F.filter(tokens, lambda x: x.isNotNull())))


def from_attributes(rows: DataFrame, tokens: Sequence[Column]) -> DataFrame:
    """One weighted transaction for each distinct combination of attribute tokens: (tokens ARRAY<STRING>, w). Map-side only until the count."""
    return rows.select(token_set(F.array(*tokens)).alias("tokens")).groupBy("tokens").agg(F.count("*").alias("w"))


def tokens(text: Column) -> Column:
    """Lower-case words: runs of letters. The same split is used in the DuckDB statements."""
    return F.filter(F.array_distinct(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}]+")), lambda w: w != "")


class Baskets:
    """Weighted transaction types over frequent items, with their dictionary.

    types: type_id, items (sorted ARRAY<INT>), w. items: item_id, item, n, u. total: number of transactions,
    those without a frequent item included.
    """

    def __init__(self, types: DataFrame, items: DataFrame, total: int):
        self.types, self.items, self.total = types, items, total


def dictionary(counts: DataFrame, total: int, least: int = 1) -> DataFrame:
    """item_id, item, n, u for items with n >= least; ids by falling count, then name, whatever their number."""
    placed = ranked(counts.filter(F.col("n") >= least), [F.desc("n"), F.col("item")], "item_id")
    return placed.select(F.col("item_id").cast("int").alias("item_id"), "item", "n", (F.col("n") / F.lit(float(max(total, 1)))).alias("u"))


def compact(tx: DataFrame) -> DataFrame:
    """Weighted types of transactions (items, and w if there): equal item sets become one row."""
    weight = F.sum("w") if "w" in tx.columns else F.count("*")
    return tx.groupBy("items").agg(weight.cast("bigint").alias("w")).select(F.xxhash64("items").alias("type_id"), "items", "w")


def encode(long: DataFrame, total: int, xi: float = 0.0, strict: bool = True) -> Baskets:
    """Baskets from long form (tid, item): infrequent items are dropped before anything is gathered."""
    counts = long.groupBy("item").agg(F.count("*").alias("n"))
    items = dictionary(counts, total, threshold(xi, total, strict) if xi else 1)
    coded = long.join(small(items.select("item", "item_id")), "item").groupBy("tid").agg(F.array_sort(F.collect_list("item_id")).alias("items"))
    return Baskets(compact(coded), items, total)


def _coded(combos: DataFrame, items: DataFrame) -> DataFrame:
    """items (sorted ids), w of weighted token arrays, by a dictionary that is sent to every task; rows are not taken apart."""
    known = items.select("item", "item_id").toArrow()
    shared = combos.sparkSession.sparkContext.broadcast((known.column("item").to_pylist(), known.column("item_id").to_numpy().astype(np.int64)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, ids = pa.array(shared.value[0], pa.string()), shared.value[1]
        for batch in batches:
            tokens = batch.column("tokens")
            at = pc.index_in(tokens.flatten(), value_set=names, skip_nulls=True)
            held = at.is_valid().to_numpy(zero_copy_only=False)
            line = np.repeat(np.arange(batch.num_rows), np.diff(tokens.offsets.to_numpy()) * tokens.is_valid().to_numpy(zero_copy_only=False))[held]
            own = ids[at.drop_null().to_numpy().astype(np.int64)]
            order = np.lexsort((own, line))
            used, sizes = np.unique(line, return_counts=True)
            lists = pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(sizes)).astype(np.int32)), pa.array(own[order].astype(np.int32)))
            yield pa.RecordBatch.from_arrays([lists, batch.column("w").take(pa.array(used))], ["items", "w"])

    return combos.select("tokens", F.col("w").cast("bigint").alias("w")).mapInArrow(run, "items array<int>, w bigint")


def encode_weighted(combos: DataFrame, xi: float = 0.0, strict: bool = True) -> Baskets:
    """Baskets from weighted token arrays (tokens, w); no row is ever exploded to find its items again."""
    total = combos.agg(F.sum("w")).first()[0] or 0
    counts = combos.select(F.explode("tokens").alias("item"), "w").groupBy("item").agg(F.sum("w").alias("n"))
    items = dictionary(counts, total, threshold(xi, total, strict) if xi else 1)
    if few(items):
        return Baskets(compact(_coded(combos, items)), items, total)
    coded = (
        combos.withColumn("row", F.xxhash64("tokens")).select("row", "w", F.explode("tokens").alias("item")).join(small(items.select("item", "item_id")), "item")
        .groupBy("row", "w").agg(F.array_sort(F.collect_list("item_id")).alias("items"))
    )
    return Baskets(compact(coded), items, total)


def from_rows(rows: DataFrame, tid: str | Column, token: str | Column, xi: float = 0.0, strict: bool = True) -> Baskets:
    total = rows.select((F.col(tid) if isinstance(tid, str) else tid).alias("tid")).distinct().count()
    return encode(long_form(rows, tid, token), total, xi, strict)


def from_words(rows: DataFrame, tid: str | Column, text: Column, xi: float, strict: bool = True) -> Baskets:
    """One transaction for each id, of the words of all its rows; infrequent words are dropped before the group."""
    words = rows.select((F.col(tid) if isinstance(tid, str) else tid).alias("tid"), tokens(text).alias("ws"))
    total = words.select("tid").distinct().count()
    return encode(words.select("tid", F.explode("ws").alias("item")).distinct(), total, xi, strict)


def from_types(spark: SparkSession, rows: Sequence[tuple[Sequence[str], int]]) -> Baskets:
    """Baskets from a few literal (items, weight) rows, as in worked examples; rows of equal items are summed."""
    summed: dict[tuple[str, ...], int] = {}
    for items, w in rows:
        key = tuple(sorted(set(items)))
        summed[key] = summed.get(key, 0) + w
    return encode_weighted(spark.createDataFrame([(list(k), w) for k, w in summed.items()], "tokens array<string>, w bigint"))


def read_text(spark: SparkSession, path: str, separator: str = r"\s+") -> DataFrame:
    """(tid, item) from text files of one transaction per line. Lines are numbered once, in a staged table."""
    lines = staged(spark.read.text(path).select(F.monotonically_increasing_id().alias("tid"), F.split(F.trim("value"), separator).alias("items")), "lines")
    return lines.select("tid", F.explode("items").alias("item")).filter("item <> ''").distinct()


def read_csv(spark: SparkSession, path: str, tid: str, item: str) -> DataFrame:
    return spark.read.csv(path, header=True, schema=f"{tid} string, {item} string").select(F.col(tid).alias("tid"), F.col(item).alias("item")).dropna().distinct()


def read_json(spark: SparkSession, path: str) -> DataFrame:
    """(tid, item) from JSON lines with fields tid and items."""
    rows = spark.read.schema("tid bigint, items array<string>").json(path)
    return rows.select("tid", F.explode("items").alias("item")).filter("item is not null").distinct()
