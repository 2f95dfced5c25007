"""Connected components of a graph given as pairs of ids."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmine.llm.exchange import ensure_checkpoint_dir

#: Up to so many distinct pairs (4 MB) are joined up in one task; more go through rounds.
IN_ONE_TASK = 1 << 18


def joined_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(node, component) of all pairs (u, v) of the batches."""
    pairs = [np.stack([b[c].to_numpy() for c in ("u", "v")]) for b in batches]
    node, at = np.unique(np.concatenate([np.zeros((2, 0), np.int64), *pairs], axis=1), return_inverse=True)
    u, v = at.reshape(2, -1)
    root = np.arange(len(node))
    while (root[u] != root[v]).any():
        x, y = root[u], root[v]
        np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
        while (root[root] != root).any():
            root = root[root]
    for i in range(0, len(node), 10_000):
        yield pa.RecordBatch.from_arrays([pa.array(node[i : i + 10_000]), pa.array(node[root[i : i + 10_000]])], ["node", "component"])


def connected(pairs: DataFrame) -> DataFrame:
    """(node, component): component is the least id that can be reached; nodes without pairs are
    left out.  ``pairs`` has two columns of ids; loops and repeats are allowed.

    Up to IN_ONE_TASK distinct pairs of longs are joined up in one task: a round costs the driver a dozen stages, whatever
    their size.  More take rounds of large and small stars: each node's neighbours are moved to the least of them, first
    from the greater side, then from the smaller, until nothing moves.  Minima are combined before
    the shuffle, so a node with very many neighbours costs a row for each task.  Each round ends in a checkpoint.
    """
    ensure_checkpoint_dir(pairs.sparkSession)
    a, b = pairs.columns
    edges = pairs.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u <> v").distinct().checkpoint()
    if {kind for _, kind in edges.dtypes} == {"bigint"} and edges.count() <= IN_ONE_TASK:
        return edges.repartition(1).mapInArrow(joined_up, "node long, component long")
    mark = None
    while True:
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("w")).select("u", F.least("u", "w").alias("m"))
        # large star: neighbours above u go to the least of u and its neighbours
        large = edges.select(F.col("v").alias("u"), F.col("u").alias("x")).join(least, "u").select(F.col("x").alias("u"), F.col("m").alias("v")).distinct()
        # small star: u and its lesser neighbours go to the least of them
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u")
        moved = small.select("u", F.col("m").alias("v")).union(small.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))).distinct().checkpoint()
        seen = moved.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        edges = moved
        if tuple(seen) == mark:
            break
        mark = tuple(seen)
    roots = edges.select(F.col("v").alias("node")).distinct().select("node", F.col("node").alias("component"))
    return edges.select(F.col("u").alias("node"), F.col("v").alias("component")).union(roots)
