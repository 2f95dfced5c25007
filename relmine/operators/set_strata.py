"""Counting a pass's candidates in turns that use the taxonomy: a set with an item's parent in its place has at least
the set's support, so sets below an infrequent one need no counting.  Results are those of counting all at once."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmine.functions.params import above
from relmine.functions.session import cut, rows_of


def raised(cands: DataFrame, tax: DataFrame) -> DataFrame:
    """(items, parent): candidates and those candidates that have one item's direct parent instead of it."""
    edges = tax.select(F.col("child").alias("item"), F.col("parent").alias("up")).dropna().distinct()
    one = cands.select("items", F.explode("items").alias("item")).join(edges, "item")
    up = F.array_sort(F.array_distinct(F.concat(F.filter("items", lambda x: x != F.col("item")), F.array("up"))))
    known = cands.select(F.col("items").alias("parent"))
    return one.select("items", up.alias("parent")).where(F.size("parent") == F.size("items")).distinct().join(known, "parent", "left_semi").select("items", "parent")


def by_depth(cands: DataFrame, tax: DataFrame, count: Callable[[DataFrame], DataFrame], minsup: int, strict: bool = True) -> DataFrame:
    """(items, support) of the frequent candidates: those without parents among the candidates first, then level by level
    those whose parents all proved frequent."""
    over = cut(raised(cands, tax))
    left, found = cands.select("items"), None
    while True:
        waiting = over.join(left, "items", "left_semi").join(left.select(F.col("items").alias("parent")), "parent", "left_semi")
        ready = cut(left.join(waiting.select("items"), "items", "left_anti"))
        if not rows_of(ready):
            return count(cands.limit(0)) if found is None else found
        good = cut(above(count(ready), "support", minsup, strict).select("items", "support"))
        found = good if found is None else found.union(good)
        bad = ready.join(good, "items", "left_anti")
        fallen = over.join(bad.select(F.col("items").alias("parent")), "parent", "left_semi").select("items")
        # what lies below a fallen set falls in later turns, with the parent that it waits for
        left = cut(left.join(ready, "items", "left_anti").join(fallen, "items", "left_anti"))
        over = cut(over.join(left, "items", "left_semi"))


def by_estimate(cands: DataFrame, tax: DataFrame, count: Callable[[DataFrame], DataFrame], sampled: DataFrame, share: float, minsup: int, strict: bool = True, margin: float = 0.9) -> DataFrame:
    """(items, support) of the frequent candidates.  Counted first are those that a sample (``sampled``: their support in it, ``share``: its part of
    the transactions) makes at least ``margin`` of the threshold likely, and those right below them; of the rest only what
    has no infrequent parent."""
    over = cut(raised(cands, tax))
    likely = cut(sampled.where(F.col("support") >= margin * share * minsup).select("items"))
    roofless = over.join(likely.select(F.col("items").alias("parent")), "parent", "left_anti").select("items")
    first = cut(likely.union(cands.select("items").join(roofless, "items", "left_anti")).distinct())
    good = cut(above(count(first), "support", minsup, strict).select("items", "support"))
    bad = first.join(good, "items", "left_anti").select(F.col("items").alias("parent"))
    rest = cands.select("items").join(first, "items", "left_anti")
    rest = cut(rest.join(over.join(bad, "parent", "left_semi").select("items"), "items", "left_anti"))
    if not rows_of(rest):
        return good
    return good.union(above(count(rest), "support", minsup, strict).select("items", "support"))
