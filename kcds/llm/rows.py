"""What tells the rows of a table apart, and joins against sets of them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Rows that a broadcast may hold; beyond it a join shuffles.
BROADCAST_ROWS = 200_000


def row_identity(docs: DataFrame, text_col: str = "text") -> Column:
    """A 128-bit name of a whole row, never null; rows with equal names agree in every column."""
    others = [docs[c] for c in docs.columns if c != text_col]
    rest = F.to_json(F.struct(*others)) if others else F.lit("")
    return F.unhex(F.md5(F.concat(F.coalesce(F.md5(docs[text_col].cast("string")), F.lit("-")), rest)))


def few(df: DataFrame) -> DataFrame:
    """df marked for broadcast while its counted rows stay within BROADCAST_ROWS; beyond that the join shuffles."""
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df
