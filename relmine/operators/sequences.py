"""Data-sequences (sid, time, item), pattern arrays and their wide form.

A pattern is two arrays of one length: ``items`` and ``enos``, element numbers that start at 1 and never
fall; items ascend inside an element.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmine.functions.session import cut, small


def clean(rows: DataFrame) -> DataFrame:
    return rows.select("sid", "time", "item").dropna().distinct()


def singles(d: DataFrame) -> DataFrame:
    """(item, support): data-sequences that hold the item."""
    return d.select("sid", "item").distinct().groupBy("item").agg(F.count("*").alias("support"))


def keep_frequent(d: DataFrame, f1: DataFrame) -> DataFrame:
    return d.join(small(f1.select("item"), f1), "item", "left_semi").select("sid", "time", "item")


def extend(d: DataFrame, ancestors: DataFrame) -> DataFrame:
    """Every item's ancestors at the item's time."""
    up = d.join(small(ancestors), d["item"] == F.col("descendant")).select("sid", "time", F.col("ancestor").alias("item"))
    return d.select("sid", "time", "item").union(up).distinct()


def layout(d: DataFrame) -> DataFrame:
    """(sid, item, times): one row for each item of a data-sequence, dealt by sid once for all passes."""
    return cut(d.groupBy("sid", "item").agg(F.array_sort(F.collect_set("time")).alias("times")).repartition("sid"))


#: Data-sequences of a chunk, about.
CHUNK = 1 << 12


def chunks(d: DataFrame, groups: int | None = None) -> DataFrame:
    """(chunk, items, edge, sids, times): one row for some data-sequences, dealt by a hash of the sid once for all passes.  An item's
    list of (sid, time), in this order, is the slice between its edges; sids are numbered inside the chunk."""
    n = d.select("sid").distinct().count() if groups is None else groups
    parts = max(d.sparkSession.sparkContext.defaultParallelism, -(-n // CHUNK))

    def packed(table: pa.Table) -> pa.Table:
        sid = np.unique(table["sid"].to_numpy(zero_copy_only=False), return_inverse=True)[1]
        item, time = table["item"].to_numpy(), table["time"].to_numpy().astype(np.int64)
        order = np.lexsort((time, sid, item))
        item, sid, time = item[order], sid[order].astype(np.int64), time[order]
        items, first = np.unique(item, return_index=True)
        edge = np.append(first, len(item)).astype(np.int64)
        own = (table["chunk"][0].as_py(), items.astype(np.int32).tobytes(), edge.tobytes(), sid.tobytes(), time.tobytes())
        return pa.table({c: pa.array([v], pa.int32() if c == "chunk" else pa.binary()) for c, v in zip(("chunk", "items", "edge", "sids", "times"), own, strict=True)})

    rows = d.select(F.pmod(F.xxhash64(F.col("sid")), F.lit(parts)).cast("int").alias("chunk"), "sid", F.col("time").cast("long"), F.col("item").cast("int"))
    return cut(rows.groupBy("chunk").applyInArrow(packed, "chunk int, items binary, edge binary, sids binary, times binary"))


def to_wide(patterns: DataFrame, k: int, support: bool = True) -> DataFrame:
    """item1, eno1, ..., itemk, enok, len[, support]; shorter patterns are padded with nulls."""
    columns = []
    for j in range(k):
        columns += [F.get("items", F.lit(j)).alias(f"item{j + 1}"), F.get("enos", F.lit(j)).alias(f"eno{j + 1}")]
    return patterns.select(*columns, F.size("items").alias("len"), *(["support"] if support else []))
