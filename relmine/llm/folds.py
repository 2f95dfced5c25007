"""Bounded, repeatable samples of rows to learn from."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def held_out(id_col: str = "doc_id") -> Column:
    """Rows that nothing is learned from: crc32 of the id as text leaves 1 when divided by 3."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 3 == 1, F.lit(False))


def bounded(rows: DataFrame, most: int, id_col: str = "doc_id") -> DataFrame:
    """At most ``most`` rows, those whose ids hash least (ties: by all columns): one top-k, the same rows at each run."""
    return rows.orderBy(F.xxhash64(F.col(id_col).cast("long")), id_col, *[c for c in rows.columns if c != id_col]).limit(most)
