"""Joins of a frontier with what stays put, chosen by measured size."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rows of a frontier that are broadcast at most: 24 bytes each, so some 5 MB.
BROADCAST_ROWS = 200_000


def small(df: DataFrame, rows: int) -> DataFrame:
    """df, marked for broadcast if its counted rows are few; else it is shuffled."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df
