"""Broadcasts behind a check of their size."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rows, of a few numbers each, that every executor may hold.
MOST = 1_000_000


def small(df: DataFrame, most: int = MOST) -> DataFrame:
    """``df`` marked for a broadcast if it has at most ``most`` rows, else as it is, to be joined by a shuffle."""
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df
