"""Choice of a counter for a pass from sizes known before it."""

from __future__ import annotations

from dataclasses import dataclass
from math import comb

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Seconds for a million rows (combinations, prefix rows, 64-bit words) of each counter, from bench.py's --sweep on 8 cores.
WEIGHTS = {"combos": 0.11, "horizontal": 0.06, "in_process": 0.35, "cascade": 0.25, "lists": 0.004, "chain": 0.5}


@dataclass(frozen=True)
class Stats:
    """Histogram of basket sizes (size -> transactions) after the frequent filter, candidates, and the sum of the
    supports of the sets they were made of."""

    sizes: dict[int, int]
    candidates: int
    prefix_support: int

    @property
    def groups(self) -> int:
        return sum(self.sizes.values())


def size_histogram(t: DataFrame) -> dict[int, int]:
    """Basket sizes and how many transactions have them: as many rows as sizes."""
    sizes = t.groupBy("tid").agg(F.count("*").alias("n")).groupBy("n").agg(F.count("*").alias("c"))
    return {r.n: r.c for r in sizes.collect()}


def costs(stats: Stats, k: int) -> dict[str, float]:
    """Estimated seconds: combinations emitted, prefix occurrences joined, or words of lists intersected."""
    emitted = sum(comb(n, k) * c for n, c in stats.sizes.items())
    words = -(-stats.groups // 64)
    rows = {
        "combos": emitted, "horizontal": emitted, "in_process": min(emitted, stats.prefix_support + stats.groups),
        "cascade": stats.prefix_support, "lists": stats.candidates * words, "chain": stats.prefix_support * k,
    }
    return {name: n * WEIGHTS[name] / 1e6 for name, n in rows.items()}


def choose(stats: Stats, k: int) -> str:
    """The counter with the least estimated cost; ties go to the first by name."""
    return min(sorted(costs(stats, k).items()), key=lambda x: x[1])[0]


def choose_pairs(f1: int, groups: int, square: int = 1 << 11) -> str:
    """For the second pass, from the number of frequent items alone: bit matrices where they are few, else the pairs inside each transaction by a join."""
    return "lists" if f1 <= square else "direct"
