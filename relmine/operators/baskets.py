"""Transactions as rows (tid, item), and their extension by ancestors."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmine.functions.session import cut, small


def clean(rows: DataFrame) -> DataFrame:
    """Distinct (tid, item) without nulls."""
    return rows.select("tid", "item").where("tid is not null and item is not null").distinct()


def extend(t: DataFrame, ancestors: DataFrame, materialise: bool = False) -> DataFrame:
    """(tid, item) with all ancestors, each once.  Stored for reuse by all passes if materialise,
    else recomputed inside each plan that uses it."""
    lifted = t.join(small(ancestors), t["item"] == F.col("descendant")).select("tid", F.col("ancestor").alias("item"))
    out = t.select("tid", "item").union(lifted).distinct()
    return cut(out) if materialise else out


def extended(t: DataFrame, ancestors: DataFrame) -> DataFrame:
    """(tid, basket): as gathered(extend(t, ancestors)), but a row's ancestors travel with it as one array, so only as many
    rows as t has are shuffled."""
    up = ancestors.groupBy("descendant").agg(F.collect_set("ancestor").alias("up"))
    own = t.join(small(up, ancestors), t["item"] == F.col("descendant"), "left").select("tid", F.concat(F.array(t["item"]), F.coalesce("up", F.array().cast("array<int>"))).alias("own"))
    return own.groupBy("tid").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("own")))).alias("basket"))


def apart(packed: DataFrame) -> DataFrame:
    """(tid, item) of baskets; rows of a transaction stay together, where packed has them."""
    return packed.select("tid", F.explode("basket").alias("item"))


def singles(t: DataFrame) -> DataFrame:
    """(item, support) over rows that are distinct in (tid, item)."""
    return t.groupBy("item").agg(F.count("*").alias("support"))


def keep_frequent(t: DataFrame, frequent: DataFrame) -> DataFrame:
    """Rows whose item is frequent."""
    return t.join(small(frequent.select("item"), frequent), "item", "left_semi").select("tid", "item")


def gathered(t: DataFrame) -> DataFrame:
    """(tid, basket): one row per transaction with its items in order."""
    return t.groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("basket"))


def sampled(t: DataFrame, one_in: int = 10) -> DataFrame:
    """All rows of about one transaction in so many, always the same ones."""
    return t.where(F.pmod(F.xxhash64("tid", F.lit(11)), F.lit(one_in)) == 0)


def profile(t: DataFrame) -> DataFrame:
    """One row: records, transactions, items, mean and greatest basket size."""
    sizes = t.groupBy("tid").agg(F.count("*").alias("n")).agg(F.sum("n").alias("n_rows"), F.count("*").alias("n_tids"), F.max("n").alias("max_size"))
    return sizes.crossJoin(t.agg(F.count_distinct("item").alias("n_items"))).select("n_rows", "n_tids", "n_items", "max_size", F.round(F.col("n_rows") / F.col("n_tids"), 6).alias("mean_size"))


def combo_volume(t: DataFrame, k: int) -> DataFrame:
    """How many k-item combinations the baskets hold, from their sizes alone."""
    n = F.col("n").cast("decimal(38,0)")
    ways = F.lit(1).cast("decimal(38,0)")
    for i in range(k):
        ways = (ways * (n - i)).cast("decimal(38,0)")
    divisor = 1
    for i in range(2, k + 1):
        divisor *= i
    sizes = t.groupBy("tid").agg(F.count("*").alias("n")).where(F.col("n") >= k)
    return sizes.agg(F.coalesce((F.sum(ways) / divisor).cast("bigint"), F.lit(0).cast("bigint")).alias("combinations"))
