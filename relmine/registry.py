"""Queries and oracles of the mining engine, by name."""

from __future__ import annotations

import functools
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from relmine import oracles as o
from relmine.functions.params import SeqParams, SetParams, above
from relmine.functions.session import small
from relmine.operators import baskets, rules, seq_candidates, seq_counters, sequences, set_candidates, set_counters, taxonomy, tidlists
from relmine.plans import baselines, miner_seq, miner_sets
from relmine.plans.prepared import forget, names, seqs, sets
from relmine.sources import tables
from relmine.streaming import monitor

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def _afresh(query: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    """query, reading its tables itself: what an earlier query prepared isn't taken over, as files may have changed since."""

    @functools.wraps(query)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        forget()
        return query(spark, sf_dir)

    return run


def _add(name: str, query: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = _afresh(query)
    if sql:
        ORACLES[name] = sql


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Frequent pairs of parts and their groups, by bitmaps of transactions."""
    return QUERIES["sets_f2_lists_bitmap"](spark, sf_dir)


# --- taxonomies ---------------------------------------------------------------------------------

_add("tax_edges", tables.part_taxonomy, o.base("part", "select parent, child from tax", False))
for _m in ("loop", "cte", "doubling"):
    _add(f"tax_closure_{_m}", lambda s, d, m=_m: taxonomy.close(tables.part_taxonomy(s, d), m), o.base("part", "select ancestor, descendant from anc"))
_add("tax_closure_trie", lambda s, d: taxonomy.close(tables.trie_taxonomy(s, d)), o.base("trie", "select ancestor, descendant from anc"))
_add("tax_closure_geo", lambda s, d: taxonomy.close(tables.geo_taxonomy(s, d)), o.base("geo", "select ancestor, descendant from anc"))
_add("tax_roots", lambda s, d: taxonomy.roots(tables.part_taxonomy(s, d)), o.base("part", "select distinct parent as item from tax where parent not in (select child from tax)", False))
_add("tax_leaves", lambda s, d: taxonomy.leaves(tables.part_taxonomy(s, d)), o.base("part", "select distinct child as item from tax where child not in (select parent from tax)", False))
_add("tax_profile", lambda s, d: taxonomy.profile(tables.part_taxonomy(s, d)), o.base("part", """,
    paths as (
        select parent as root, child as item, 1 as steps from tax where parent not in (select child from tax)
        union select root, x.child, steps + 1 from paths join tax x on item = x.parent)
    select count(*) as n_edges, (select count(*) from (select parent from tax union select child from tax)) as n_items,
        (select count(distinct child) from tax where child not in (select parent from tax)) as n_leaves,
        (select count(distinct parent) from tax where parent not in (select child from tax)) as n_roots,
        (select max(steps)::integer from paths) as max_depth, (select max(c) from (select count(*) as c from tax group by child)) as max_parents,
        round(count(*) / count(distinct parent), 6) as mean_children from tax""", False))

# --- baskets ------------------------------------------------------------------------------------

_PROFILE = """, sizes as (select tid, count(*) as n from t group by tid)
    select (select count(*) from t) as n_rows, count(*) as n_tids, (select count(distinct item) from t) as n_items, max(n) as max_size,
        round(sum(n)::double / count(*), 6) as mean_size from sizes"""
_add("basket_profile", lambda s, d: baskets.profile(tables.part_baskets(s, d)), o.base("part", _PROFILE, False))
for _n, _k in (("lineitem", "part"), ("geo", "geo"), ("docs", "docs"), ("trie", "trie")):
    def _extended(s, d, k=_k):
        x = sets(s, d, k)
        return baskets.extend(x.t_named, taxonomy.close(x.tax_named))
    _add(f"extend_{_n}", _extended, o.base(_k, "select tid, item from tstar"))


def _extended_twice(s: SparkSession, d: str) -> DataFrame:
    x = sets(s, d, "geo")
    anc = taxonomy.close(x.tax_named)
    return baskets.extend(baskets.extend(x.t_named, anc), anc)


_add("extend_idempotent", _extended_twice, o.base("geo", "select tid, item from tstar"))
for _n, _star in (("plain", False), ("extended", True)):
    def _volume(s, d, star=_star):
        x = sets(s, d)
        rows = x.star if star else x.t
        return baskets.combo_volume(rows, 2).select(F.lit(2).alias("k"), "combinations").union(baskets.combo_volume(rows, 3).select(F.lit(3).alias("k"), "combinations"))
    _rows = "tstar" if _star else "t"
    _add(f"combo_volume_{_n}", _volume, o.base("part", f""", sizes as (select count(*) as n from {_rows} group by tid)
        select 2 as k, (sum(n * (n - 1)) // 2)::bigint as combinations from sizes
        union all select 3, (sum(n * (n - 1) * (n - 2)) // 6)::bigint from sizes"""))

# --- itemsets: first and second pass at 10 per cent -----------------------------------------------

_P2, _P3 = 10, 20


def _level(s: SparkSession, d: str, pct: int, name: str = "part"):
    return sets(s, d, name).level(f"0.{pct:02d}")


def _named(df: DataFrame, s: SparkSession, d: str, k: int, name: str = "part") -> DataFrame:
    return names(df, sets(s, d, name).book, k)


_add("sets_f1", lambda s, d: _level(s, d, _P2).f1.join(sets(s, d).book.withColumnRenamed("item", "name"), F.col("item") == F.col("code")).select(F.col("name").alias("item"), "support"), o.levels("part", _P2, "select item, support from f1"))
_PAIRS = "select a.item as item1, b.item as item2 from f1 a join f1 b on a.item < b.item"
_add("sets_c2", lambda s, d: _named(_level(s, d, _P2).c2, s, d, 2), o.levels("part", _P2, _PAIRS + " where (a.item, b.item) not in (select (i1, i2) from kin)"))
_add("sets_c2_unpruned", lambda s, d: _named(set_candidates.pairs(_level(s, d, _P2).f1), s, d, 2), o.levels("part", _P2, _PAIRS))
_F2 = o.levels("part", _P2, "select i1 as item1, i2 as item2, support from f2")
_PASS2 = {
    "chain": lambda x: set_counters.chain(x.c2, x.rows, 2),
    "cascade": lambda x: set_counters.cascade(x.c2, x.rows, 2),
    "combos_udtf": lambda x: set_counters.combos_udtf(x.c2, x.rows, 2),
    "combos_native": lambda x: set_counters.combos(x.c2, x.rows, 2),
    "partial": lambda x: set_counters.combos_partial(x.c2, x.rows, 2),
    "pruned": lambda x: set_counters.combos_pruned(x.c2, x.rows, 2),
    "horizontal": lambda x: set_counters.combos_horizontal(x.c2, x.packed, 2),
    "direct": lambda x: set_counters.pass2_direct(x.rows, x.f1, x.of.ancestors),
    "direct_combos": lambda x: set_counters.pass2_direct(x.rows, x.f1, x.of.ancestors, "combos"),
    "lists_array": lambda x: tidlists.count(x.c2, tidlists.build(x.of.t, x.of.ancestors, x.minsup, "gather", "array", groups=x.of.n), 2),
    "lists_bitmap": lambda x: tidlists.count(x.c2, tidlists.build(x.of.t, x.of.ancestors, x.minsup, "gather", "bitmap", groups=x.of.n), 2),
    "lists_union": lambda x: tidlists.count(x.c2, x.of.lists, 2),
    "lists_union_array": lambda x: tidlists.count(x.c2, tidlists.build(x.of.t, x.of.ancestors, None, "union", "array", groups=x.of.n), 2),
    "lists_plain": lambda x: tidlists.count(x.c2, x.of.lists, 2, False),
    "lists_pairs": lambda x: set_counters.without_kin(tidlists.pairs(x.of.lists, x.f1), x.of.ancestors),
    "two_groupings": lambda x: set_counters.two_groupings(x.c2, x.rows, 2),
    "three_way": lambda x: set_counters.three_way(x.c2, x.rows, 2),
    "in_process": lambda x: set_counters.in_process(x.c2, x.packed, 2),
}
for _n, _f in _PASS2.items():
    def _second(s, d, f=_f):
        x = _level(s, d, _P2)
        return _named(above(f(x), "support", x.minsup).select("items", "support"), s, d, 2)
    _add(f"sets_f2_{_n}", _second, _F2)
_add("sets_f2_unpruned", lambda s, d: _named(above(set_counters.pass2_direct(_level(s, d, _P2).rows, _level(s, d, _P2).f1), "support", _level(s, d, _P2).minsup), s, d, 2),
     o.levels("part", _P2, "select a.item as item1, b.item as item2, count(*) as support from frequent_rows a join frequent_rows b on a.tid = b.tid and a.item < b.item group by 1, 2 having count(*) > (select minsup from bound)"))

# --- third pass at 20 per cent --------------------------------------------------------------------

for _m in ("kway", "explode"):
    _add(f"sets_c3_{_m}", lambda s, d, m=_m: _named(set_candidates.grow(_level(s, d, _P3).f2, 3, m), s, d, 3), o.levels("part", _P3, "select i1 as item1, i2 as item2, i3 as item3 from c3"))
_F3 = o.levels("part", _P3, "select i1 as item1, i2 as item2, i3 as item3, support from f3")
_PASS3 = {
    "chain": lambda x: set_counters.chain(x.c3, x.rows, 3),
    "cascade": lambda x: set_counters.cascade(x.c3, x.rows, 3),
    "lists_bitmap": lambda x: tidlists.count(x.c3, tidlists.build(x.rows, None, form="bitmap", groups=x.of.n), 3, False),
    "lists_shared": lambda x: tidlists.count(x.c3, x.of.lists, 3),
    "lists_shared_array": lambda x: tidlists.count(x.c3, tidlists.build(x.rows, None, form="array", groups=x.of.n), 3),
    "combos_native": lambda x: set_counters.combos(x.c3, x.rows, 3),
    "pruned": lambda x: set_counters.combos_pruned(x.c3, x.rows, 3),
    "two_groupings": lambda x: set_counters.two_groupings(x.c3, x.rows, 3),
    "three_way": lambda x: set_counters.three_way(x.c3, x.rows, 3),
    "in_process": lambda x: set_counters.in_process(x.c3, x.packed, 3),
}
for _n, _f in _PASS3.items():
    def _third(s, d, f=_f):
        x = _level(s, d, _P3)
        return _named(above(f(x), "support", x.minsup).select("items", "support"), s, d, 3)
    _add(f"sets_f3_{_n}", _third, _F3)

# --- whole runs and rules: passes go on until one is empty -------------------------------------------


def _spelled(frequent: DataFrame, book: DataFrame) -> DataFrame:
    """(k, pattern, support): items by '|'; those of a sequence by ',' inside an element and '|' between elements."""
    key = ["items", "enos"] if "enos" in frequent.columns else ["items"]
    long = frequent.select(*key, "support", F.posexplode("items").alias("place", "code")).join(small(book.select("code", "item"), book), "code")
    own = long.groupBy(*key, "support").agg(F.array_sort(F.collect_list(F.struct("place", "item"))).alias("own"))
    between = lambda i: F.when(F.get("enos", i) == F.get("enos", i - 1), ",").otherwise("|") if len(key) > 1 else F.lit("|")
    told = F.transform("own", lambda x, i: F.when(i == 0, x["item"]).otherwise(F.concat(between(i), x["item"])))
    return own.select(F.size("items").alias("k"), F.array_join(told, "").alias("pattern"), "support")


def _mined(s: SparkSession, d: str, name: str, pct: int, counter: str, order: str = "together", **options) -> DataFrame:
    x = sets(s, d, name)
    return miner_sets.mine_itemsets(x.t, x.tax, SetParams(f"0.{pct:02d}", **options), counter, order).frequent


def _all(name: str, pct: int, counter: str = "lists", order: str = "together", **options):
    return lambda s, d: _spelled(_mined(s, d, name, pct, counter, order, **options), sets(s, d, name).book)


_ALL = o.levels("part", _P3, o.all_sets(), o.DEPTH)
for _n, _c in (("", "lists"), ("_gather", "lists_gather"), ("_plain", "lists_plain"), ("_auto", "auto"), ("_direct", "direct"), ("_horizontal", "horizontal"), ("_in_process", "in_process")):
    _add(f"sets_all{_n}", _all("part", _P3, _c), _ALL)
for _n in ("stratified", "estimated"):
    _add(f"sets_all_{_n}", _all("part", _P3, "lists", _n), _ALL)
_add("sets_all_pipelined", _all("part", _P3, "cascade", materialise=False), _ALL)
for _k, _pct in (("trie", 10), ("geo", 5)):
    _add(f"sets_all_{_k}", _all(_k, _pct), o.levels(_k, _pct, o.all_sets(), o.DEPTH))
for _n in ("fpgrowth", "cursor", "file_cache"):
    _add(f"{_n}_check" if _n == "fpgrowth" else f"baseline_{_n}", lambda s, d, n=_n: _spelled(getattr(baselines, n)(sets(s, d).star, sets(s, d).ancestors, _level(s, d, _P3).minsup), sets(s, d).book), _ALL)


def _words2(s: SparkSession, d: str) -> DataFrame:
    x = _level(s, d, 30, "docs")
    return _named(x.f2, s, d, 2, "docs")


_add("sets_f2_docs", _words2, o.levels("docs", 30, "select i1 as item1, i2 as item2, support from f2"))


def _rules(s: SparkSession, d: str, special: bool = False) -> DataFrame:
    x = sets(s, d)
    r = rules.generate(_mined(s, d, "part", _P3, "lists"), x.n, 0.5, x.ancestors, special)
    book = small(x.book.select("code", "item"), x.book)
    keyed = r.select(F.xxhash64(F.size("antecedent"), "antecedent", "consequent").alias("id"), "*")
    for side in ("antecedent", "consequent"):
        own = keyed.select("id", F.explode(side).alias("code")).join(book, "code").groupBy("id").agg(F.array_join(F.array_sort(F.collect_list("item")), "|").alias(side))
        keyed = keyed.drop(side).join(own, "id")
    return keyed.select("antecedent", "consequent", "n_both", *[F.round(c, 6).alias(c) for c in ("support", "confidence", "lift")])


def _rule_sql(select: str, more: str = "") -> str:
    """All splits of all frequent sets, by the bits of a number for each."""
    side = lambda bit: f"[x for x, i in s if (m >> (i - 1)) & 1 = {bit}]"
    return o.levels("part", _P3, f""",
    known as ({o.listed_sets()}),
    sides as (select {side(1)} as a, {side(0)} as c, support as n_both from known, unnest(range(1, (1 << len(s)) - 1)) u(m) where len(s) > 1 {more}),
    rated as (
        select a, c, n_both, n_both / (select count(distinct tid) from t)::double as support,
            n_both / x.support::double as confidence, n_both::double * (select count(distinct tid) from t) / x.support / y.support as lift
        from sides join known x on x.s = a join known y on y.s = c),
    good as (
        select array_to_string(a, '|') as antecedent, array_to_string(c, '|') as consequent, n_both, round(support, 6) as support,
            round(confidence, 6) as confidence, round(lift, 6) as lift from rated where confidence >= 0.5)
    {select}""", o.DEPTH)


_MORE = "union all select [ancestor], [descendant], f1.support from anc join f1 on descendant = item semi join (select item as ancestor from f1) using (ancestor)"
_add("rules", _rules, _rule_sql("select * from good"))
_add("rules_specialise", lambda s, d: _rules(s, d, True), _rule_sql("select * from good", _MORE))
_BY = "select len(string_split(antecedent, '|'))::integer as n_antecedent, len(string_split(consequent, '|'))::integer as n_consequent, count(*) as n_rules, max(n_both) as most_both from good group by 1, 2"
_add("rules_by_level", lambda s, d: _rules(s, d).groupBy(F.size(F.split("antecedent", r"\|")).alias("n_antecedent"), F.size(F.split("consequent", r"\|")).alias("n_consequent")).agg(F.count("*").alias("n_rules"), F.max("n_both").alias("most_both")), _rule_sql(_BY))

# --- sequences -------------------------------------------------------------------------------------

_W7, _W8, _W9, _W10, _W11, _W12 = ("type", 50, 0, 0, 180), ("type", 40, 7, 0, 90), ("brand", 20, 7, 0, 180), ("noun", 60, 7, 30, 365), ("events", 45, 3600, 600, 43200), ("dialogue", 20, 0, 0, 1)


def _seq(s: SparkSession, d: str, w: tuple):
    return seqs(s, d, w[0]).level(f"0.{w[1]:02d}", *w[2:])


def _pattern(df: DataFrame, s: SparkSession, d: str, w: tuple, k: int, support: bool = True) -> DataFrame:
    wide = names(df, seqs(s, d, w[0]).book, k)
    enos = [F.get("enos", F.lit(j)).alias(f"eno{j + 1}") for j in range(k)]
    return wide.select(*[x for j in range(k) for x in (f"item{j + 1}", enos[j])], *(["support"] if support else []))


for _n, _k in (("orders", "type"), ("events", "events"), ("dialogue", "dialogue")):
    _add(f"seq_input_{_n}", lambda s, d, k=_k: seqs(s, d, k).named.select("sid", "time", "item"), f"with {o.SEQ[_k]} select sid, time, item from d")
_add("seq_f1", lambda s, d: _seq(s, d, _W7).f1.join(seqs(s, d, "type").book.withColumnRenamed("item", "name"), F.col("item") == F.col("code")).select(F.col("name").alias("item"), "support"), o.seq(*_W7, "select item, support from f1"))
_add("seq_c2", lambda s, d: _pattern(_seq(s, d, _W7).c2, s, d, _W7, 2, False), o.seq(*_W7, "select i1 as item1, 1::integer as eno1, i2 as item2, (1 + s1)::integer as eno2 from c2"))
_SEQ_COUNTERS = {
    "chain": lambda x, c, k: seq_counters.chain(c, x.rows, k, x.p),
    "cascade_final": lambda x, c, k: seq_counters.cascade(c, x.rows, k, x.p, "final"),
    "cascade_early": lambda x, c, k: seq_counters.cascade(c, x.rows, k, x.p, "early"),
    "slists_udf": lambda x, c, k: seq_counters.slists_udf(c, x.chunks, k, x.p),
    "slists_native": lambda x, c, k: seq_counters.slists_native(c, x.lists, k, x.p),
    "combos": lambda x, c, k: seq_counters.combos(c, x.rows, k, x.p),
}
for _n, _f in _SEQ_COUNTERS.items():
    for _tag, _w in (("", _W7), ("_sliding", _W8)):
        def _second_seq(s, d, f=_f, w=_w):
            x = _seq(s, d, w)
            return _pattern(above(f(x, x.c2, 2), "support", x.p.minsup), s, d, w, 2)
        _add(f"seq_f2{_tag}_{_n}", _second_seq, o.seq(*_w, o.SEQ2))
    if _n == "combos":
        continue
    for _tag, _w in (("", _W7), ("_sliding", _W8)) if _n in ("cascade_early", "slists_native") else (("", _W7),):
        def _third_seq(s, d, f=_f, w=_w):
            x = _seq(s, d, w)
            return _pattern(above(f(x, x.c3, 3), "support", x.p.minsup), s, d, w, 3)
        _add(f"seq_f3{_tag}_{_n}", _third_seq, o.seq(*_w, o.SEQ3))
_add("seq_f2_brand", lambda s, d: _pattern(_seq(s, d, _W9).f2, s, d, _W9, 2), o.seq(*_W9, o.SEQ2))
_SEQC3 = "select i1 as item1, 1::integer as eno1, i2 as item2, (1 + s1)::integer as eno2, i3 as item3, (1 + s1 + s2)::integer as eno3 from "
for _m in ("kway", "explode", "none"):
    _add("seq_c3_noprune" if _m == "none" else f"seq_c3_{_m}", lambda s, d, m=_m: _pattern(seq_candidates.grow(_seq(s, d, _W9).f2, 3, _W9[4], m), s, d, _W9, 3, False), o.seq(*_W9, _SEQC3 + ("joined3" if _m == "none" else "c3")))


def _frequent_seq(s: SparkSession, d: str, w: tuple, counter: str) -> DataFrame:
    return miner_seq.mine_sequences(seqs(s, d, w[0]).d, SeqParams(f"0.{w[1]:02d}", *w[2:]), counter).frequent


def _all_seq(w: tuple, counter: str = "slists_udf"):
    return lambda s, d: _spelled(_frequent_seq(s, d, w, counter), seqs(s, d, w[0]).book)


def _wide_seq(w: tuple, counter: str, upto: int):
    """Items and element numbers as columns, padded to ``upto`` items; longer patterns raise an error."""
    def run(s, d):
        found = _frequent_seq(s, d, w, counter)
        if (longest := found.agg(F.max(F.size("items"))).first()[0] or 0) > upto:
            raise ValueError(f"patterns of {longest} items don't fit {upto} columns")
        df, book = sequences.to_wide(found, upto), seqs(s, d, w[0]).book
        columns = df.columns
        for j in range(1, upto + 1):
            own = small(book.select(F.col("code").alias(f"item{j}"), F.col("item").alias("_n")), book)
            df = df.join(own, f"item{j}", "left").drop(f"item{j}").withColumnRenamed("_n", f"item{j}").withColumn(f"eno{j}", F.col(f"eno{j}").cast("string"))
        return df.select(*columns)
    return run


# The statements go one size beyond the longest pattern of the tables they are compared on.
_FREE, _KINDS = ("type", 95, 0, 0, None), ("kinds", 85, 0, 0, 1)
_add("seq_wide", _wide_seq(_W7, "cascade_early", 4), o.seq(*_W7, o.wide_sequences(4), 4))
for _n, _w, _c, _upto in (("events", _W11, "slists_udf", 4), ("dialogue", _W12, "chain", 8), ("min_gap", _W10, "slists_udf", 3), ("sliding", _W8, "slists_udf", 5), ("sliding_native", _W8, "slists_native", 5), ("unconstrained", _FREE, "cascade_early", 4), ("taxonomy", _KINDS, "slists_udf", 7)):
    _add(f"seq_{_n}", _all_seq(_w, _c), o.seq(*_w, o.all_sequences(_upto), _upto))
_add("prefixspan_check", lambda s, d: _spelled(baselines.prefix_span(seqs(s, d, "type").d, _seq(s, d, _FREE).p.minsup), seqs(s, d, "type").book), o.seq(*_FREE, o.all_sequences(4), 4))

# --- surrounding operators ---------------------------------------------------------------------------


_add("top_patterns_per_k", lambda s, d: QUERIES["sets_all"](s, d).withColumn("place", F.row_number().over(Window.partitionBy("k").orderBy(F.desc("support"), "pattern"))).where("place <= 5"), o.levels("part", _P3, f""", rows_ as ({o.all_sets()})
    select k, pattern, support, place::integer as place from (
        select *, row_number() over (partition by k order by support desc, pattern) as place from rows_) where place <= 5""", o.DEPTH))
for _m in ("rollup", "cube"):
    def _by_level(s, d, m=_m):
        f2 = _named(_level(s, d, _P2).f2, s, d, 2).select(F.substring("item1", 1, 1).alias("l1"), F.substring("item2", 1, 1).alias("l2"), "support")
        found = getattr(f2, m)("l1", "l2").agg(F.count("*").alias("n"), F.sum("support").alias("total"), F.grouping_id().alias("level"))
        return found.select(F.coalesce("l1", F.lit("*")).alias("l1"), F.coalesce("l2", F.lit("*")).alias("l2"), "n", "total", F.col("level").cast("long").alias("level"))
    _add(f"support_{_m}", _by_level, o.levels("part", _P2, f""", k as (select substr(i1, 1, 1) as l1, substr(i2, 1, 1) as l2, support from f2)
        select coalesce(l1, '*') as l1, coalesce(l2, '*') as l2, count(*) as n, sum(support)::bigint as total, grouping_id(l1, l2)::bigint as level from k group by {_m} (l1, l2)"""))


def _gaps(s: SparkSession, d: str) -> DataFrame:
    own = Window.partitionBy("sid", "item").orderBy("time")
    rows = seqs(s, d, "type").named.withColumn("gap", F.col("time") - F.lag("time").over(own)).where("gap is not null")
    return rows.groupBy("item").agg(F.count("*").alias("n"), F.min("gap").alias("least"), F.max("gap").alias("most"), F.round(F.sum("gap") / F.count("*"), 6).alias("mean"))


_add("gap_profile", _gaps, f"""with {o.SEQ["type"]}, g as (select item, time - lag(time) over (partition by sid, item order by time) as gap from d)
    select item, count(*) as n, min(gap) as least, max(gap) as most, round(sum(gap)::double / count(*), 6) as mean from g where gap is not null group by item""")
_add("anti_never_bought", lambda s, d: tables.read(s, d, "part").select("p_partkey", "p_name").join(tables.read(s, d, "lineitem").where("l_quantity > 49").select(F.col("l_partkey").alias("p_partkey")), "p_partkey", "left_anti"),
     "select p_partkey, p_name from part where p_partkey not in (select l_partkey from lineitem where l_quantity > 49)")
_add("semi_frequent_rows", lambda s, d: baskets.keep_frequent(sets(s, d).star, _level(s, d, _P2).f1).groupBy("tid").agg(F.count("*").alias("n")), o.levels("part", _P2, "select tid, count(*) as n from frequent_rows group by tid"))


def _intervals(s: SparkSession, d: str) -> DataFrame:
    rows = tables.read(s, d, "orders").select("o_custkey", "o_orderkey", "o_orderdate")
    later = rows.select("o_custkey", F.col("o_orderkey").alias("next_key"), F.col("o_orderdate").alias("next_date"))
    gap = F.datediff("next_date", "o_orderdate")
    return rows.join(later, "o_custkey").where((gap > 0) & (gap <= 30)).select("o_custkey", "o_orderkey", "next_key", gap.cast("long").alias("days"))


_add("interval_pairs", _intervals, """select a.o_custkey, a.o_orderkey, b.o_orderkey as next_key, datediff('day', a.o_orderdate::date, b.o_orderdate::date) as days
    from orders a join orders b on a.o_custkey = b.o_custkey where datediff('day', a.o_orderdate::date, b.o_orderdate::date) between 1 and 30""")


def _next_event(s: SparkSession, d: str) -> DataFrame:
    own = Window.partitionBy("user_id").orderBy("ts", "event_id")
    rows = tables.read(s, d, "events").select("user_id", "event_id", "event_type", F.coalesce(F.lead("event_id").over(own), F.lit(-1)).alias("next_id"), F.lead("event_type").over(own).alias("next_type"))
    return rows.where("event_type = 'error'").drop("event_type")


_add("asof_next_event", _next_event, """select user_id, event_id, next_id, next_type from (
    select user_id, event_id, event_type, coalesce(lead(event_id) over w, -1) as next_id, lead(event_type) over w as next_type from events window w as (partition by user_id order by ts, event_id)) where event_type = 'error'""")
_add("except_pairs", lambda s, d: _named(set_candidates.pairs(_level(s, d, _P2).f1).exceptAll(_level(s, d, _P2).c2), s, d, 2), o.levels("part", _P2, _PAIRS + " where (a.item, b.item) in (select (i1, i2) from kin)"))
_add("intersect_items", lambda s, d: sets(s, d).t_named.select("item").intersect(taxonomy.leaves(sets(s, d).tax_named)), o.base("part", "select distinct item from t where item in (select child from tax) and item not in (select parent from tax)", False))
_add("union_sources", lambda s, d: sets(s, d).t_named.select("tid", "item").union(sets(s, d, "geo").t_named.select("tid", "item")).groupBy(F.substring("item", 1, 1).alias("kind")).agg(F.count("*").alias("n"), F.count_distinct("item").alias("n_items")),
     "with t as (select distinct l_orderkey as tid, 'P:' || l_partkey as item from lineitem union select distinct l_orderkey, 'S:' || l_suppkey from lineitem) select substr(item, 1, 1) as kind, count(*) as n, count(distinct item) as n_items from t group by 1")
_add("json_items", lambda s, d: tables.read(s, d, "events").select("user_id", F.get_json_object("props", "$.k").alias("item")).where("item is not null").groupBy("item").agg(F.count_distinct("user_id").alias("support")),
     "select json_extract_string(props, '$.k') as item, count(distinct user_id) as support from events where json_extract_string(props, '$.k') is not null group by 1")
_add("date_ticks", lambda s, d: tables.read(s, d, "events").select(F.floor(tables.seconds("ts") / 3600).cast("long").alias("hour"), "event_type").groupBy("hour", "event_type").agg(F.count("*").alias("n")),
     "select (epoch(date_trunc('second', ts))::bigint // 3600)::bigint as hour, event_type, count(*) as n from events group by 1, 2")
_add("host_items", lambda s, d: tables.read(s, d, "pages").select("page_id", F.lower(F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1)).alias("item")).groupBy("item").agg(F.count_distinct("page_id").alias("support")),
     "select lower(regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)) as item, count(distinct page_id) as support from pages group by 1")
_add("stream_window_support", monitor.window_support_query, "select epoch(time_bucket(interval '1 day', ts))::bigint as day_start, event_type as item, count(*) as n_events, count(distinct user_id) as support from events group by 1, 2")
