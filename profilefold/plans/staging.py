"""Intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session; a temporary folder only where none is set (local tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="profilefold-"))
        found = spark.sparkContext.getCheckpointDir()
    return found


_roots: set[str] = set()


def _delete(spark: SparkSession, path: str) -> None:
    try:
        where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
    except Exception:  # noqa: BLE001 - the session has ended; the folder is the cluster's to clear
        return


def staged(df: DataFrame, tag: str) -> DataFrame:
    """Write df once and read it back: later plans start from files that outlive any executor.

    All of a session's tables lie below one folder, which goes when Python ends.
    """
    spark = df.sparkSession
    root = f"{shared_dir(spark)}/profilefold-{spark.sparkContext.applicationId}"
    if root not in _roots:
        _roots.add(root)
        atexit.register(_delete, spark, root)
    path = f"{root}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def ranked(df: DataFrame, order: list[Column], name: str, first: int = 1) -> DataFrame:
    """df with ``name``, its place in the given order (which must be total), counted from ``first``.

    Rows are sorted by range over many tasks; what a task's rows are shifted by is a sum over one count for each task.
    """
    rows = staged(df.orderBy(*order).withColumn("_m", F.monotonically_increasing_id()), "ranked")
    part = F.shiftright("_m", 33)
    sizes = rows.groupBy(part.alias("_p")).agg(F.count("*").alias("_n"))
    before = sizes.select("_p", (F.sum("_n").over(Window.orderBy("_p")) - F.col("_n")).alias("_before"))
    placed = rows.withColumn("_p", part).join(F.broadcast(before), "_p")
    return placed.withColumn(name, F.col("_before") + F.col("_m").bitwiseAND((1 << 33) - 1) + first).drop("_m", "_p", "_before")
