"""Hands this package's code to executors that cannot import it from their own disk."""

from __future__ import annotations

import os
import shutil
import tempfile

from pyspark.sql import SparkSession

_sent: set[str] = set()
#: Bytes of one Arrow batch between Spark and its Python workers. Both hold a few of them for each task, off the heap.
BATCH_BYTES = 4 << 20
_BATCH = "spark.sql.execution.arrow.maxBytesPerBatch"


def ship(spark: SparkSession) -> None:
    """Once for each application: a zip of the package goes to the executors through Spark's file server.

    Arrow batches of the session are bounded by bytes, since rows may be long; a smaller setting is left alone.
    """
    held = spark.conf.get(_BATCH)
    if not 0 < int(held.rstrip("bB")) <= BATCH_BYTES:
        spark.conf.set(_BATCH, str(BATCH_BYTES))
    app = spark.sparkContext.applicationId
    if app in _sent:
        return
    _sent.add(app)
    root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    folder = tempfile.mkdtemp(prefix="profilefold-zip-")
    tree = os.path.join(folder, "tree")
    shutil.copytree(os.path.join(root, "profilefold"), os.path.join(tree, "profilefold"), ignore=shutil.ignore_patterns("__pycache__"))
    spark.sparkContext.addPyFile(shutil.make_archive(os.path.join(folder, "profilefold"), "zip", tree))
