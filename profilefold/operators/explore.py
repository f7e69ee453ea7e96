"""Top-down walks through a dendrogram."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def children(dendrogram: DataFrame, node: int) -> DataFrame:
    return dendrogram.filter(F.col("new_id") == node).select(F.explode(F.array("left_id", "right_id")).alias("node"), "kl", "gap")


def path(dendrogram: DataFrame, pid: int) -> DataFrame:
    """The clusters from a pattern up to the top: depth, node."""
    dendrogram.createOrReplaceTempView("profilefold_dendrogram")
    return dendrogram.sparkSession.sql(f"""
        WITH RECURSIVE up(depth, node) AS (
          SELECT 0, {int(pid)} UNION ALL
          SELECT depth + 1, d.new_id FROM up JOIN profilefold_dendrogram d ON d.left_id = up.node OR d.right_id = up.node)
        SELECT depth, node FROM up""")


def leaves(dendrogram: DataFrame, node: int) -> DataFrame:
    """The patterns below a cluster."""
    dendrogram.createOrReplaceTempView("profilefold_dendrogram")
    return dendrogram.sparkSession.sql(f"""
        WITH RECURSIVE down(node) AS (
          SELECT {int(node)} UNION ALL
          SELECT explode(array(d.left_id, d.right_id)) FROM down JOIN profilefold_dendrogram d ON d.new_id = down.node)
        SELECT node FROM down WHERE node NOT IN (SELECT new_id FROM profilefold_dendrogram)""")
