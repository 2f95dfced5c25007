"""What the engine needs from a Spark session."""

from __future__ import annotations

import os
import tempfile
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: A side is broadcast when it is known to have at most so many bytes; beyond it, or where that isn't known, Spark decides.
BROADCAST_BYTES = 48 << 20
#: Seconds of a write after which the files of its shuffles are worth freeing at once.
LONG_WRITE = 3


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """Use the shared folder the cluster names in spark.checkpoint.dir; name one only in a single process, as in tests."""
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isDefined():
        return
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not (sc.master == "local" or sc.master.startswith("local[")):
        raise ValueError("name a folder that all executors share in spark.checkpoint.dir")
    sc.setCheckpointDir(named or os.path.join(tempfile.gettempdir(), "relmine-checkpoints"))


def cut(df: DataFrame) -> DataFrame:
    """df with its lineage cut: written to the shared checkpoint folder, so a lost executor loses nothing.

    Shuffles below it are of no more use, but Spark deletes their files only after a collection of the driver's heap,
    so one is asked for after a long write."""
    ensure_checkpoint_dir(df.sparkSession)
    began = time.monotonic()
    done = df.checkpoint()
    if time.monotonic() - began > LONG_WRITE:
        df.sparkSession._jvm.System.gc()
    done._relmine_size = None  # written: its size can be measured without computing it again
    return done


def cut_where_it_is(df: DataFrame) -> DataFrame:
    """cut, with joins on several columns done where rows are dealt by one of them already.  Spark by default
    shuffles by all columns of such a join; a hash of one of them brings the same rows together."""
    spark, key = df.sparkSession, "spark.sql.requireAllClusterKeysForCoPartition"
    before = spark.conf.get(key)
    spark.conf.set(key, "false")
    try:
        return cut(df)
    finally:
        spark.conf.set(key, before)


def _width(field: T.StructField):
    """Bytes of a column's value, about."""
    c = F.col(f"`{field.name}`")
    if isinstance(field.dataType, (T.StringType, T.BinaryType)):
        return F.coalesce(F.octet_length(c), F.lit(0)) + 16
    if isinstance(field.dataType, (T.ArrayType, T.MapType)):
        return F.greatest(F.size(c), F.lit(0)) * 8 + 24
    return F.lit(8)


def size_of(df: DataFrame) -> tuple[int, int] | None:
    """Rows and bytes of a frame that ``cut`` has written, measured once from what was written; None for any other."""
    if not hasattr(df, "_relmine_size"):
        return None
    if df._relmine_size is None:
        width = sum((_width(f) for f in df.schema.fields), F.lit(8))
        seen = df.agg(F.count("*").alias("n"), F.coalesce(F.sum(width.cast("long")), F.lit(0)).alias("b")).first()
        df._relmine_size = (seen.n, seen.b)
    return df._relmine_size


def rows_of(df: DataFrame) -> int:
    return (size_of(df) or (df.count(),))[0]


def small(df: DataFrame, of: DataFrame | None = None, limit: int = BROADCAST_BYTES) -> DataFrame:
    """df with a broadcast hint if it, or the written frame ``of`` that has at least its rows and width, is known to
    be within ``limit`` bytes.  Nothing is computed for that but the size of what is written already."""
    known = size_of(df if of is None else of)
    return F.broadcast(df) if known is not None and known[1] <= limit else df
