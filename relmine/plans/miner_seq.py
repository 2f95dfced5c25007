"""Level-wise mining of time-constrained sequences."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmine.functions.params import SeqParams, above, absolute
from relmine.functions.session import cut, rows_of
from relmine.operators import seq_candidates, seq_counters, sequences
from relmine.plans.metrics import Report
from relmine.plans.miner_sets import MineResult

COUNTERS = {
    "chain": seq_counters.chain,
    "cascade_early": lambda c, d, k, p: seq_counters.cascade(c, d, k, p, "early"),
    "cascade_final": lambda c, d, k, p: seq_counters.cascade(c, d, k, p, "final"),
    "combos": seq_counters.combos,
}
LIST_COUNTERS = {"slists_udf": (sequences.chunks, seq_counters.slists_udf), "slists_native": (sequences.layout, seq_counters.slists_native)}


def mine_sequences(d: DataFrame, params: SeqParams, counter: str = "slists_udf", ancestors: DataFrame | None = None) -> MineResult:
    """(items, enos, support) of all patterns above the support.

    counter: a name in COUNTERS (over rows) or LIST_COUNTERS (over lists of times that are laid out by data-sequences
    once).  With ancestors every row counts for the item's ancestors too."""
    report = Report()
    with report.timed("prepare"):
        d = sequences.clean(d)
        d = cut(sequences.extend(d, ancestors) if ancestors is not None else d)
        n = d.select("sid").distinct().count()
        minsup = absolute(params.minsup, n)
    with report.timed("count", 1) as entry:
        f1 = cut(above(sequences.singles(d), "support", minsup, params.strict))
        entry.frequent = rows_of(f1)
    rows = sequences.keep_frequent(d, f1)
    with report.timed("lists"):
        lay, count = LIST_COUNTERS[counter] if counter in LIST_COUNTERS else (lambda r: cut(r.repartition("sid")), COUNTERS[counter])
        rows = lay(rows)
    previous = f1.select(F.array("item").alias("items"), F.array(F.lit(1)).alias("enos"), "support")
    frequent, k = previous, 2
    while entry.frequent and k <= params.max_k:
        with report.timed("count", k) as entry:
            cands = cut(seq_candidates.pairs(f1) if k == 2 else seq_candidates.grow(previous, k, params.max_gap, params.prune))
            entry.candidates = rows_of(cands)
            if not entry.candidates:
                break
            previous = cut(above(count(cands, rows, k, params), "support", minsup, params.strict))
            entry.frequent = rows_of(previous)
        if entry.frequent:
            frequent = frequent.unionByName(previous)
        k += 1
    return MineResult(frequent, n, report)
