"""Checks before a side of a join is broadcast."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rows up to which a side is sent to every executor; beyond, the join is shuffled.
BROADCAST_ROWS = 500_000


def few(df: DataFrame, rows: int = BROADCAST_ROWS) -> bool:
    """Whether df has at most ``rows`` rows. Counts no further than that."""
    return df.limit(rows + 1).count() <= rows


def small(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """df, marked for broadcast only if it has at most ``rows`` rows."""
    return F.broadcast(df) if few(df, rows) else df
