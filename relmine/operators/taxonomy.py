"""Is-a hierarchies as edge tables (parent, child): closure, checks and profile."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relmine.functions.session import cut, rows_of, small


#: Steps that Spark's recursive statement is let take; deeper hierarchies raise an error.
CTE_DEPTH = 95


class CycleError(ValueError):
    """An item is its own ancestor."""


def _edges(tax: DataFrame) -> DataFrame:
    return tax.select("parent", "child").where("parent is not null and child is not null").distinct()


def _reject_cycles(pairs: DataFrame) -> None:
    if own := pairs.where("ancestor = descendant").head():
        raise CycleError(f"{own.ancestor} is its own ancestor")


def close(tax: DataFrame, method: str = "loop", max_depth: int = 100) -> DataFrame:
    """(ancestor, descendant): every pair joined by a path, once.  Methods give equal results.

    loop grows the newest paths by one edge a round; doubling joins the closure with itself, for deep
    hierarchies; cte is one recursive statement, within Spark's limit on the depth of recursion."""
    edges = cut(_edges(tax))
    if method == "cte":
        return _close_cte(edges, max_depth)
    known = edges.select(F.col("parent").alias("ancestor"), F.col("child").alias("descendant"))
    _reject_cycles(known)
    step = small(edges.select(F.col("parent").alias("descendant"), "child"), edges)
    new = known
    for _ in range(max_depth):
        right = step if method == "loop" else known.select(F.col("ancestor").alias("descendant"), F.col("descendant").alias("child"))
        left = new if method == "loop" else known
        reached = left.join(right, "descendant").select("ancestor", F.col("child").alias("descendant")).distinct()
        new = cut(reached.join(known, ["ancestor", "descendant"], "left_anti"))
        if not rows_of(new):
            return cut(known) if method == "loop" else known
        _reject_cycles(new)
        known = known.union(new) if method == "loop" else cut(known.union(new))
    raise CycleError(f"no end within {max_depth} levels")


@contextmanager
def _unlimited_rows(spark: SparkSession) -> Iterator[None]:
    """No bound on the rows of a recursive statement; by default Spark ends it with an error beyond a million."""
    key = "spark.sql.cteRecursionRowLimit"
    before = spark.conf.get(key)
    spark.conf.set(key, "-1")
    try:
        yield
    finally:
        spark.conf.set(key, before)


def _close_cte(edges: DataFrame, max_depth: int) -> DataFrame:
    spark = edges.sparkSession
    edges.createOrReplaceTempView("relmine_edges")
    found = spark.sql(f"""
        with recursive reached(ancestor, descendant, steps) as (
            select parent, child, 1 from relmine_edges
            union all
            select r.ancestor, e.child, r.steps + 1 from reached r join relmine_edges e on r.descendant = e.parent
            where r.steps < {min(max_depth, CTE_DEPTH)})
        select ancestor, descendant, max(steps) as steps from reached group by ancestor, descendant""")
    with _unlimited_rows(spark):
        found = cut(found)
    _reject_cycles(found.select("ancestor", "descendant"))
    deepest = found.agg(F.max("steps")).first()[0]
    if deepest is not None and deepest >= min(max_depth, CTE_DEPTH):
        raise RecursionError(f"paths of {deepest} steps and more: the recursive statement stops there, use loop or doubling")
    return cut(found.select("ancestor", "descendant"))


def check_acyclic(tax: DataFrame) -> None:
    close(tax)


def roots(tax: DataFrame) -> DataFrame:
    e = _edges(tax)
    return e.select(F.col("parent").alias("item")).distinct().join(e.select(F.col("child").alias("item")), "item", "left_anti")


def leaves(tax: DataFrame) -> DataFrame:
    e = _edges(tax)
    return e.select(F.col("child").alias("item")).distinct().join(e.select(F.col("parent").alias("item")), "item", "left_anti")


def depths(tax: DataFrame, max_depth: int = 100) -> DataFrame:
    """(item, depth): edges on the longest path from a root."""
    edges = cut(_edges(tax))
    level = roots(edges).select("item", F.lit(0).alias("depth"))
    best, frontier = level, level
    for _ in range(max_depth):
        frontier = cut(frontier.join(edges, F.col("item") == F.col("parent")).groupBy(F.col("child").alias("item")).agg((F.max("depth") + 1).alias("depth")))
        if frontier.isEmpty():
            return best.groupBy("item").agg(F.max("depth").alias("depth"))
        best = best.union(frontier)
    raise CycleError(f"no end within {max_depth} levels")


def profile(tax: DataFrame) -> DataFrame:
    """One row: edges, items, leaves, roots, depth, greatest number of parents, mean number of children."""
    e = cut(_edges(tax))
    items = e.select(F.col("parent").alias("item")).union(e.select("child")).distinct().agg(F.count("*").alias("n_items"))
    up = e.groupBy("child").agg(F.count("*").alias("n")).agg(F.max("n").alias("max_parents"))
    down = e.groupBy("parent").agg(F.count("*").alias("n")).agg(F.count("*").alias("n_interior"), F.sum("n").alias("n_edges"))
    parts = [down, items, leaves(e).agg(F.count("*").alias("n_leaves")), roots(e).agg(F.count("*").alias("n_roots")), depths(e).agg(F.max("depth").alias("max_depth")), up]
    out = parts[0]
    for p in parts[1:]:
        out = out.crossJoin(p)  # one row each
    return out.select("n_edges", "n_items", "n_leaves", "n_roots", F.col("max_depth").cast("int").alias("max_depth"), "max_parents", F.round(F.col("n_edges") / F.col("n_interior"), 6).alias("mean_children"))
