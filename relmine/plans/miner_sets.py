"""Level-wise mining of itemsets over a taxonomy."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmine.functions.params import SetParams, above, absolute
from relmine.functions.session import cut, rows_of
from relmine.operators import baskets, set_candidates, set_counters, set_strata, taxonomy, tidlists
from relmine.plans import planner
from relmine.plans.metrics import Report

COUNTERS = {"chain": set_counters.chain, "cascade": set_counters.cascade, "combos": set_counters.combos, "combos_udtf": set_counters.combos_udtf, "combos_partial": set_counters.combos_partial, "combos_pruned": set_counters.combos_pruned, "two_groupings": set_counters.two_groupings, "three_way": set_counters.three_way}
PACKED = {"horizontal": set_counters.combos_horizontal, "in_process": set_counters.in_process}
LISTS = ("lists", "lists_union", "lists_gather", "lists_array", "lists_bitmap", "lists_shared", "lists_plain")
#: How a pass counts its candidates: all at once, by depth in the taxonomy, or those first that a sample finds frequent.
ORDERS = ("together", "stratified", "estimated")


@dataclass
class MineResult:
    """frequent: (items, support) of all sizes; n_groups: transactions; report: time and sizes of each pass."""

    frequent: DataFrame
    n_groups: int
    report: Report


class Inputs:
    """What the counters of one run read; made when the first of them asks for it."""

    def __init__(self, t: DataFrame, tax: DataFrame | None, params: SetParams, counter: str):
        self.params, self.counter = params, counter
        self.t = cut(baskets.clean(t))
        self.tax = tax
        self.ancestors = taxonomy.close(tax) if tax is not None else None
        self.kin = self.ancestors if params.prune_ancestors else None
        if counter in LISTS and counter != "lists_gather":
            self.lists  # noqa: B018 - lists of all items come before the first pass, which reads their lengths

    @cached_property
    def star(self) -> DataFrame:
        return self.t if self.ancestors is None else baskets.extend(self.t, self.ancestors, self.params.materialise)

    @cached_property
    def n(self) -> int:
        return tidlists.groups(self.lists) if "lists" in self.__dict__ else self.t.select("tid").distinct().count()

    @cached_property
    def minsup(self) -> int:
        return absolute(self.params.minsup, self.n)

    @cached_property
    def f1(self) -> DataFrame:
        counted = tidlists.supports(self.lists) if "lists" in self.__dict__ else baskets.singles(self.star)
        return cut(above(counted, "support", self.minsup, self.params.strict))

    @cached_property
    def rows(self) -> DataFrame:
        own = baskets.keep_frequent(self.star, self.f1)
        return cut(own) if self.params.materialise else own

    @cached_property
    def packed(self) -> DataFrame:
        return cut(baskets.gathered(self.rows))

    @cached_property
    def lists(self) -> DataFrame:
        form = {"lists_array": "array", "lists_bitmap": "bitmap"}.get(self.counter, "mixed")
        if self.counter == "lists_gather":
            return cut(tidlists.build(self.rows, None, None, "gather", form, groups=self.n))
        return cut(tidlists.build(self.t, self.ancestors, None, "union", form))

    @cached_property
    def sizes(self) -> dict[int, int]:
        return planner.size_histogram(self.rows)

    def pairs(self, name: str) -> DataFrame:
        """The second pass without a table of candidates."""
        if name in LISTS:
            return set_counters.without_kin(tidlists.pairs(self.lists, self.f1), self.kin)
        return set_counters.pass2_direct(self.rows, self.f1, self.kin)

    def counted(self, name: str, cands: DataFrame, k: int) -> DataFrame:
        if name in LISTS:
            return tidlists.count(cands, self.lists, k, name != "lists_plain")
        if name in PACKED:
            found = PACKED[name](cands, self.packed, k)
            return set_counters.combos_horizontal(cands, self.packed, k) if found is None else found
        return COUNTERS[name](cands, self.rows, k)


def mine_itemsets(t: DataFrame, tax: DataFrame | None, params: SetParams, counter: str = "lists", order: str = "together") -> MineResult:
    """All itemsets above the support, without sets that hold an item and its ancestor.

    counter: lists (by bucket, ancestors united inside, prefixes shared; so lists_union and lists_shared; lists_gather from the extended transactions, lists_array and
    lists_bitmap in one form, lists_plain without shared prefixes), horizontal, in_process, direct (second pass without candidates, then lists),
    auto (chosen for each pass by estimated cost), or a name in COUNTERS.  The second pass of lists, direct and auto has no table of candidates.
    order: one of ORDERS.  Passes go on until one is empty; each is one query (several for the other orders) whose
    result is written to the checkpoint folder; the driver sees counts only."""
    if order not in ORDERS:
        raise ValueError(f"order is one of {ORDERS}")
    if counter not in (*COUNTERS, *PACKED, *LISTS, "direct", "auto"):
        raise ValueError(f"no counter {counter}")
    report = Report()
    with report.timed("prepare"):
        own = Inputs(t, tax, params, counter)
        own.minsup  # noqa: B018
    with report.timed("count", 1) as entry:
        previous = own.f1
        entry.frequent = rows_of(previous)
    frequent, k = [previous.select(F.array("item").alias("items"), "support")], 2
    while entry.frequent and k <= params.max_k:
        with report.timed("count", k) as entry:
            if k == 2 and order == "together" and (counter in ("direct", "auto") or counter in LISTS):
                name = counter
                if counter == "auto":
                    name = planner.choose_pairs(entry_count := rows_of(own.f1), own.n)
                    entry.candidates = entry_count * (entry_count - 1) // 2
                entry.counter, counted = name, own.pairs(name)
            else:
                cands = cut(set_candidates.pairs(previous, own.kin) if k == 2 else set_candidates.grow(previous, k, params.growth))
                entry.candidates = rows_of(cands)
                if entry.candidates == 0:
                    break
                name = "lists" if counter == "direct" else counter
                if counter == "auto":
                    held = previous.agg(F.sum("support")).first()[0]
                    name = planner.choose(planner.Stats(own.sizes, entry.candidates, held), k)
                entry.counter = name
                count = lambda c, name=name, k=k: own.counted(name, c, k)
                if order == "together" or own.tax is None:
                    counted = count(cands)
                elif order == "stratified":
                    counted = set_strata.by_depth(cands, own.tax, count, own.minsup, params.strict)
                else:
                    part = baskets.sampled(own.rows)
                    counted = set_strata.by_estimate(cands, own.tax, count, set_counters.combos(cands, part, k), part.select("tid").distinct().count() / max(1, own.n), own.minsup, params.strict)
            previous = cut(above(counted, "support", own.minsup, params.strict).select("items", "support"))
            entry.frequent = rows_of(previous)
        if entry.frequent:
            frequent.append(previous)
        k += 1
    out = frequent[0]
    for f in frequent[1:]:
        out = out.unionByName(f)
    return MineResult(out, own.n, report)
