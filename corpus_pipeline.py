"""A corpus pipeline of five operators: language, near-duplicates, benchmark leaks, secrets, mixing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; run() writes each result to the shared folder
and reads it back as the next stage's docs. All stages but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from profilefold.functions.shipping import ship
from profilefold.llm import decontaminate, jaccard, language_id, mixing, secrets
from profilefold.llm.common import fold, fresh, stored, table

#: No SQL can express the learned and random stages; tests hold each against a brute-force version.
ORACLE_SQL = None


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str, least: float = 0.3) -> DataFrame:
    """Drops what has no language: null and letterless texts (`und`) and predictions hardly better than chance."""
    ship(spark)
    model = language_id.train(docs.filter(fold("doc_id") != 1))
    pred, score = fresh(docs, "_lang"), fresh(docs, "_score")
    return language_id.predict(docs, model, pred, score).filter((F.col(pred) != language_id.UNKNOWN) & (F.col(score) >= least)).select(docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each component of the join of five-word shingles at 0.8 stays: the one with the smallest doc_id.

    Rows without doc_id lose against rows that have one; of rows that repeat id and text one stays. Rows are told apart
    by id and text, so a copy takes no other row of its id with it.
    """
    ship(spark)
    key, other, copy = (fresh(docs, c) for c in ("_key", "_lost", "_copy"))
    keyed = docs.withColumn(key, F.xxhash64("text"))
    lost = jaccard.copies(keyed.select("doc_id", "text", F.col(key).alias("key")), k=5, percent=80).select(F.col("doc_id").alias(other), F.col("key").alias(copy))
    kept = keyed.join(jaccard.bounded(stored(lost, "lost")), F.col("doc_id").eqNullSafe(F.col(other)) & (F.col(key) == F.col(copy)), "left_anti")
    if not keyed.groupBy("doc_id", key).agg(F.count("*").alias("n")).filter("n > 1").isEmpty():
        kept = kept.dropDuplicates(["doc_id", key])
    return kept.select(docs.columns)


def drop_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents in which a benchmark item is tiled to the operator's threshold."""
    ship(spark)
    return decontaminate.without_leaks(docs, table(spark, sf_dir, "benchmark"))


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document stays; secrets in its text are replaced by a mark. Formats are learned from public ones and from docs."""
    ship(spark)
    return secrets.redact(docs, secrets.labelled() | secrets.labelled_in(docs))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the mix takes, with the number of copies and the words taken (columns of these names are replaced)."""
    ship(spark)
    return mixing.mix(docs).filter("copies > 0")


STAGES = [
    ("language_id", identify_language),
    ("ngram_jaccard", drop_near_duplicates),
    ("decontamination", drop_benchmark_leaks),
    ("secret_scan", redact_secrets),
    ("mix_sources", mix_sources),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
