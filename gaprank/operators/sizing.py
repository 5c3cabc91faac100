"""What may be sent to every worker: tables whose bytes have been counted."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Bytes of a table that is broadcast, and what a row takes in a hashed relation beside its strings.
BROADCAST_BYTES, ROW_BYTES = 256 << 20, 96


def bytes_of(df: DataFrame, strings: tuple[str, ...]) -> int:
    """Bytes of a table's rows: a fixed share for each row, and its string columns. One aggregate."""
    text = reduce(lambda a, b: a + b, (F.coalesce(F.octet_length(c), F.lit(0)) for c in strings), F.lit(ROW_BYTES)).cast("long")
    return df.agg(F.coalesce(F.sum(text), F.lit(0))).first()[0]


def sent(df: DataFrame, strings: tuple[str, ...], limit: int | None = None) -> DataFrame:
    """df with a broadcast hint if its bytes stay within the limit; else as it is, to be joined by a shuffle."""
    return F.broadcast(df) if bytes_of(df, strings) <= (BROADCAST_BYTES if limit is None else limit) else df
