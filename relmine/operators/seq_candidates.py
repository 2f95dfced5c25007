"""Candidate sequences of k items."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmine.functions.session import small


def pairs(f1: DataFrame) -> DataFrame:
    """Every ordered pair as two elements (an item may follow itself), and x < y as one element."""
    x, y = f1.select(F.col("item").alias("x")), f1.select(F.col("item").alias("y"))
    both = x.crossJoin(small(y, f1))  # frequent items only
    two = both.select(F.array("x", "y").alias("items"), F.array(F.lit(1), F.lit(2)).alias("enos"))
    one = both.where("x < y").select(F.array("x", "y").alias("items"), F.array(F.lit(1), F.lit(1)).alias("enos"))
    return two.union(one)


def droppable(j: int, k: int, all_drops: bool):
    """May the item at place j go without breaking the order of elements?  Yes in the first and last
    element and where its element keeps another item."""
    if all_drops or j in (0, k - 1):
        return F.lit(True)
    e = F.col("enos")
    shares = (e[j] == e[j - 1]) | (e[j] == e[j + 1])
    return shares | (e[j] == 1) | (e[j] == e[k - 1])


def without(j: int, k: int):
    """The pattern without place j, elements numbered from 1 again."""
    e = F.col("enos")
    items = F.concat(F.slice("items", 1, j), F.slice("items", j + 2, k))
    rest = F.concat(F.slice("enos", 1, j), F.slice("enos", j + 2, k))
    alone = F.lit(True)
    if j > 0:
        alone = alone & (e[j] != e[j - 1])
    if j < k - 1:
        alone = alone & (e[j] != e[j + 1])
    at = e[j]
    renumbered = F.transform(rest, lambda x: F.when(alone & (x > at), x - 1).otherwise(x))
    return F.struct(items.alias("items"), renumbered.alias("enos"))


def grow(f_prev: DataFrame, k: int, max_gap: int | None, prune: str = "explode") -> DataFrame:
    """Join patterns whose tail is another's head, then drop candidates with a contiguous part that is not
    frequent (kway: a join for each place; explode: one shuffle; none).  Without a greatest gap every
    part must be frequent."""
    p = f_prev.select("items", "enos")
    tail, head = without(0, k - 1), without(k - 2, k - 1)
    left = p.select(tail.alias("key"), F.col("items").alias("i1"), F.col("enos").alias("e1"))
    right = p.select(head.alias("key"), F.element_at("items", -1).alias("last"), (F.element_at("enos", -1) - F.element_at("enos", -2)).alias("step"))
    joined = left.join(right, "key").select(F.concat("i1", F.array("last")).alias("items"), F.concat("e1", F.array(F.element_at("e1", -1) + F.col("step"))).alias("enos"))
    if prune == "none":
        return joined
    free = max_gap is None
    known = p.select(F.struct("items", "enos").alias("part"), F.lit(1).alias("known"))
    if prune == "kway":
        for j in range(1, k - 1):
            joined = joined.withColumn("part", without(j, k)).join(known, "part", "left").where(F.col("known").isNotNull() | ~droppable(j, k, free)).select("items", "enos")
        return joined
    parts = F.array(*[F.when(droppable(j, k, free), without(j, k)) for j in range(1, k - 1)])
    rows = joined.select("items", "enos", F.explode_outer(F.filter(parts, lambda x: x.isNotNull())).alias("part"))
    missing = rows.where("part is not null").join(known, "part", "left_anti").select("items", "enos").distinct()
    return joined.join(missing, ["items", "enos"], "left_anti")
