"""Candidate itemsets: ``items`` is an ascending array."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmine.functions.session import small


def pairs(f1: DataFrame, ancestors: DataFrame | None = None) -> DataFrame:
    """All x < y of the frequent items, without pairs of an item and its ancestor; with ancestors None
    such pairs stay in."""
    x, y = f1.select(F.col("item").alias("x")), f1.select(F.col("item").alias("y"))
    both = x.join(small(y, f1), F.col("x") < F.col("y"))
    if ancestors is not None:
        kin = ancestors.select(F.least("ancestor", "descendant").alias("x"), F.greatest("ancestor", "descendant").alias("y")).distinct()
        both = both.join(small(kin, ancestors), ["x", "y"], "left_anti")
    return both.select(F.array("x", "y").alias("items"))


def grow(f_prev: DataFrame, k: int, method: str = "explode") -> DataFrame:
    """Candidates of size k from the frequent sets of size k - 1 (``items``), all of whose subsets of
    that size are frequent.  Methods: kway (a semi-join for each subset) and explode (one shuffle)."""
    rows = f_prev.select("items")
    key, last = F.slice("items", 1, k - 2), F.element_at("items", -1)
    left = rows.select(key.alias("key"), last.alias("a"))
    right = rows.select(key.alias("key"), last.alias("b"))
    joined = left.join(right, "key").where("a < b").select(F.concat("key", F.array("a", "b")).alias("items"))
    if k < 3:
        return joined
    known = rows.select(F.col("items").alias("part"))
    without = lambda j: F.concat(F.slice("items", 1, j), F.slice("items", j + 2, k))
    if method == "kway":
        for j in range(k - 2):
            joined = joined.withColumn("part", without(j)).join(known, "part", "left_semi").drop("part")
        return joined
    parts = joined.select("items", F.explode(F.array(*[without(j) for j in range(k - 2)])).alias("part"))
    return parts.join(known, "part", "left_semi").groupBy("items").agg(F.count("*").alias("n")).where(F.col("n") == k - 2).select("items")
