"""What the training-data operators share: tables, shared scratch tables, folds and components."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir of the session.

    Only where the session names none (tests in local mode) a temporary folder is set.
    """
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found
    context = spark.sparkContext
    found = context.getCheckpointDir()
    if not found:
        context.setCheckpointDir(tempfile.mkdtemp(prefix="profilefold-"))
        found = context.getCheckpointDir()
    return found


def _delete(spark: SparkSession, path: str) -> None:
    try:
        jvm = spark.sparkContext._jvm
        where = jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
    except Exception:  # noqa: BLE001 - the session has ended; the folder is the cluster's to clear
        return


def scratch_path(spark: SparkSession, tag: str) -> str:
    """A fresh folder below the shared one; all of the session's go when Python ends."""
    root = f"{shared_dir(spark)}/profilefold-{spark.sparkContext.applicationId}"
    if not getattr(scratch_path, "known", None) == root:
        scratch_path.known = root
        atexit.register(_delete, spark, root)
    return f"{root}/{tag}-{uuid.uuid4().hex}"


def stored(df: DataFrame, tag: str) -> DataFrame:
    """Write df once to the shared folder and read it back: lineage is cut, and a lost executor loses nothing."""
    spark = df.sparkSession
    path = scratch_path(spark, tag)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def fresh(df: DataFrame, name: str) -> str:
    """``name``, lengthened until no column of df has it."""
    while name.lower() in map(str.lower, df.columns):
        name += "_"
    return name


def fold(doc_id: Column | str) -> Column:
    """crc32 of the id as text, modulo 3. A null id counts as empty text (remainder 0)."""
    key = F.col(doc_id) if isinstance(doc_id, str) else doc_id
    return F.crc32(F.coalesce(key.cast("string"), F.lit("")).cast("binary")) % 3


def components(nodes: DataFrame, links: DataFrame) -> DataFrame:
    """Smallest id reachable over undirected links.

    nodes: one row per id, column ``id``. links: columns ``a``, ``b`` (any order, repeats allowed).
    Returns ``id, component``. Alternates neighbour minima with pointer jumping, so that chains halve
    in each round; each round is written to the shared folder. Only the count of changes reaches the driver.
    """
    both = stored(
        links.filter("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "links"
    )
    label = stored(
        both.groupBy(F.col("b").alias("id")).agg(F.min("a").alias("label"))
        .unionByName(both.select(F.col("a").alias("id"), F.col("a").alias("label")))
        .groupBy("id").agg(F.min("label").alias("label")),
        "labels",
    )
    while True:
        seen = label.withColumnRenamed("id", "node")
        low = (
            both.join(seen, F.col("a") == F.col("node")).select(F.col("b").alias("id"), "label")
            .unionByName(both.join(seen, F.col("b") == F.col("node")).select(F.col("a").alias("id"), "label"))
            .groupBy("id").agg(F.min("label").alias("near"))
        )
        stepped = label.join(low, "id").select("id", "label", F.least("label", "near").alias("next"))
        jump = label.select(F.col("id").alias("via"), F.col("label").alias("far"))
        moved = stored(
            stepped.join(jump, F.col("next") == F.col("via"), "left")
            .select("id", F.least("next", F.coalesce("far", "next")).alias("label"), F.col("label").alias("before")),
            "labels",
        )
        label = moved.select("id", "label")
        if moved.filter("label <> before").isEmpty():
            break
    return nodes.select("id").join(label, "id", "left").select("id", F.coalesce("label", "id").alias("component"))
