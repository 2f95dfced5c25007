"""Items of any atomic type as dense integers, in the items' order."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmine.functions.session import cut, small


def fit(items: DataFrame, column: str = "item") -> DataFrame:
    """(code, item) for the distinct values of a column; codes ascend with the items from 1.

    Range-partitioned and sorted in parallel; a code is the partition's offset plus the place in it, so no
    single task sees all items.  Offsets are as many as partitions."""
    ordered = items.select(F.col(column).alias("item")).where("item is not null").distinct().repartitionByRange("item").sortWithinPartitions("item")
    placed = cut(ordered.select("item", F.spark_partition_id().alias("part"), F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1).alias("place")))
    sizes = {r.part: r.n for r in placed.groupBy("part").agg(F.count("*").alias("n")).collect()}
    offset, rows = 1, []
    for part in sorted(sizes):
        rows.append((part, offset))
        offset += sizes[part]
    offsets = items.sparkSession.createDataFrame(rows, "part int, start long")
    return placed.join(F.broadcast(offsets), "part").select((F.col("start") + F.col("place")).cast("int").alias("code"), "item")


def apply(df: DataFrame, book: DataFrame, *columns: str) -> DataFrame:
    """df with these columns' items replaced by codes; items that the dictionary lacks are dropped."""
    for c in columns:
        df = df.join(small(book.select(F.col("code").alias("_code"), F.col("item").alias("_item")), book), F.col(c) == F.col("_item")).withColumn(c, F.col("_code")).drop("_code", "_item")
    return df


def decode(patterns: DataFrame, book: DataFrame, column: str = "items", order: bool = True) -> DataFrame:
    """patterns with an array of codes turned back into items, sorted unless order is False."""
    rows = patterns.withColumn("_id", F.monotonically_increasing_id())
    rows = cut(rows)
    names = rows.select("_id", F.posexplode(column).alias("_place", "code")).join(small(book), "code")
    named = names.groupBy("_id").agg(F.array_sort(F.collect_list(F.struct("_place", "item"))).alias("_names"))
    named = named.select("_id", F.transform("_names", lambda x: x["item"]).alias("_names"))
    out = rows.join(named, "_id").withColumn(column, F.array_sort("_names") if order else F.col("_names"))
    return out.drop("_id", "_names")
