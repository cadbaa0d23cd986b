"""Broadcast only what has been counted; beyond the bound the join is a shuffle."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Bytes of a counted side that may be sent to every executor.
BROADCAST_BYTES = 32 << 20


def bounded(df: DataFrame, n_rows: int, row_bytes: int, limit: int = BROADCAST_BYTES) -> tuple[DataFrame, bool]:
    """df with a broadcast hint if n_rows counted rows fit into the limit, and whether it has one."""
    fits = n_rows * row_bytes <= limit
    return (F.broadcast(df) if fits else df), fits


def stated(df: DataFrame, limit: int = 100_000) -> tuple[DataFrame, int]:
    """A stated set, such as queries, after counting it; beyond the limit it has to come in blocks."""
    n = df.count()
    if n > limit:
        raise ValueError(f"{n} rows: give them in blocks of {limit}")
    return df, n
