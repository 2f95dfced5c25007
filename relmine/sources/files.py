"""Reading edge lists, baskets and sequences from files and memory, and writing results."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SHAPES = {"baskets": ("tid", "item"), "taxonomy": ("parent", "child"), "sequences": ("sid", "time", "item")}


def load(spark: SparkSession, path: str, shape: str, kind: str = "parquet", columns: dict[str, str] | None = None, **options) -> DataFrame:
    """A file or folder as one of SHAPES; ``columns`` maps its columns' names to ours."""
    rows = spark.read.format(kind).options(**({"header": True} if kind == "csv" else {}), **options).load(path)
    return adapt(rows, shape, columns)


def adapt(rows: DataFrame, shape: str, columns: dict[str, str] | None = None) -> DataFrame:
    """Any rows as one of SHAPES: named columns, without nulls, distinct."""
    columns = columns or {}
    back = {v: k for k, v in columns.items()}
    picked = rows.select(*[F.col(back.get(c, c)).alias(c) for c in SHAPES[shape]])
    return picked.dropna().distinct()


def from_rows(spark: SparkSession, rows: Iterable[tuple], shape: str, kinds: str) -> DataFrame:
    """Rows in memory; kinds such as "tid long, item string"."""
    return adapt(spark.createDataFrame(list(rows), kinds), shape)


def write_passes(frequent: DataFrame, path: str, column: str = "items") -> None:
    """One folder a size, ``k=...``, so a pass can be read alone."""
    frequent.withColumn("k", F.size(column)).write.partitionBy("k").mode("overwrite").parquet(path)


def write_bucketed(df: DataFrame, table: str, key: str = "tid", buckets: int = 64) -> None:
    """A catalogue table bucketed by the key: later joins and groupings on it need no shuffle."""
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(table)
