import re
from itertools import combinations

import numpy as np
import pytest

from relmine.functions import encode
from relmine.functions.params import SetParams, above, absolute
from relmine.functions.session import cut
from relmine.operators import baskets, rules, set_candidates, set_counters, taxonomy, tidlists
from relmine.plans import baselines, miner_sets, planner


def tax(spark, edges):
    return spark.createDataFrame(edges, "parent int, child int")


def closure(edges):
    known = set(edges)
    while True:
        more = known | {(a, d) for a, b in known for c, d in edges if b == c}
        if more == known:
            return known
        known = more


EDGES = [(10, 1), (10, 2), (11, 2), (11, 3), (12, 10), (12, 11), (20, 4)]


@pytest.mark.parametrize("method", ["loop", "cte", "doubling"])
def test_closure_is_a_set_on_diamonds(spark, method):
    found = [tuple(r) for r in taxonomy.close(tax(spark, EDGES), method).collect()]
    assert sorted(found) == sorted(closure(EDGES))


@pytest.mark.parametrize("method", ["loop", "cte", "doubling"])
def test_cycles_are_named(spark, method):
    with pytest.raises(taxonomy.CycleError):
        taxonomy.close(tax(spark, [(1, 2), (2, 1)]), method)


def test_empty_taxonomy(spark):
    assert taxonomy.close(tax(spark, [])).count() == 0


def data(seed, n=60, items=6):
    r = np.random.default_rng(seed)
    return sorted({(t, int(x)) for t in range(n) for x in r.choice([1, 2, 3, 4, 5], r.integers(1, items))})


def brute(rows, edges, minsup, prune=True):
    anc = closure(edges) if edges else set()
    star = {}
    for t, x in rows:
        star.setdefault(t, set()).update({x} | {a for a, d in anc if d == x})
    found = {}
    universe = sorted(set().union(*star.values())) if star else []
    for k in range(1, len(universe) + 1):
        for c in combinations(universe, k):
            if prune and any((a, b) in anc or (b, a) in anc for a, b in combinations(c, 2)):
                continue
            n = sum(set(c) <= b for b in star.values())
            if n > minsup:
                found[c] = n
    return found


def brute_sized(rows, k):
    by, found = {}, {}
    for t, x in rows:
        by.setdefault(t, set()).add(x)
    for own in by.values():
        for c in combinations(sorted(own), k):
            found[c] = found.get(c, 0) + 1
    return found


@pytest.mark.parametrize("counter", ["lists", "lists_gather", "lists_array", "lists_bitmap", "lists_plain", "horizontal", "in_process", "direct", "auto", "chain", "cascade", "combos", "combos_partial", "combos_pruned", "two_groupings", "three_way"])
def test_every_counter_finds_what_enumeration_finds(spark, counter):
    rows = data(3)
    r = miner_sets.mine_itemsets(spark.createDataFrame(rows, "tid long, item int"), tax(spark, EDGES), SetParams(18), counter)
    assert {tuple(x["items"]): x["support"] for x in r.frequent.collect()} == brute(rows, EDGES, 18)


@pytest.mark.parametrize("order", ["stratified", "estimated"])
def test_candidates_counted_in_turns(spark, order):
    rows = data(3)
    r = miner_sets.mine_itemsets(spark.createDataFrame(rows, "tid long, item int"), tax(spark, EDGES), SetParams(18), "cascade", order)
    assert {tuple(x["items"]): x["support"] for x in r.frequent.collect()} == brute(rows, EDGES, 18)


@pytest.mark.parametrize("square", [0, 1 << 11])
def test_pairs_of_lists_in_both_ways(spark, monkeypatch, square):
    monkeypatch.setattr(tidlists, "SQUARE", square)
    rows = data(8)
    t = spark.createDataFrame(rows, "tid long, item int")
    got = {tuple(x["items"]): x["support"] for x in tidlists.pairs(tidlists.build(t, None, form="mixed"), baskets.singles(t)).collect()}
    assert got == {k: n for k, n in brute(rows, [], 0).items() if len(k) == 2}


def test_giant_transactions_are_paired_by_parts(spark):
    rows = data(4)
    t = spark.createDataFrame(rows, "tid long, item int")
    got = {tuple(x["items"]): x["support"] for x in set_counters.pass2_direct(t, baskets.singles(t), giant=3).collect()}
    assert got == {k: n for k, n in brute(rows, [], 0).items() if len(k) == 2}


def test_a_recursive_statement_that_was_cut_off_says_so(spark):
    deep = tax(spark, [(i, i + 1) for i in range(8)])
    with pytest.raises(RecursionError):
        taxonomy.close(deep, "cte", 5)
    assert taxonomy.close(deep, "cte", 12).count() == taxonomy.close(deep, "loop").count() == 36


def test_a_recursive_statement_has_no_bound_on_rows(spark):
    edges, key = tax(spark, [(i, i + 1) for i in range(30)]), "spark.sql.cteRecursionRowLimit"
    before = spark.conf.get(key)
    spark.conf.set(key, "100")
    try:
        assert taxonomy.close(edges, "cte").count() == 465
        assert spark.conf.get(key) == "100"
    finally:
        spark.conf.set(key, before)


def test_lists_are_counted_where_they_are(spark):
    t = spark.createDataFrame(data(1), "tid long, item int")
    c = spark.createDataFrame([([1, 2],), ([2, 3],)], "items array<int>")
    plan = tidlists.count(c, tidlists.build(t, None).checkpoint(), 2)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning(items") == 1 and "Join" not in plan and plan.count("Exchange") == 1


def test_growth_methods_and_unpruned(spark):
    rows = data(5)
    t = spark.createDataFrame(rows, "tid long, item int")
    for growth in ("kway", "explode"):
        r = miner_sets.mine_itemsets(t, tax(spark, EDGES), SetParams("0.3", growth=growth, prune_ancestors=False), "cascade")
        assert {tuple(x["items"]): x["support"] for x in r.frequent.collect()} == brute(rows, EDGES, 18, prune=False)


def test_strict_and_exact_thresholds(spark):
    assert absolute("0.29", 100) == 29 and absolute(0.29, 100) == 29 and absolute(7, 3) == 7
    df = spark.createDataFrame([(1, 5), (2, 6)], "item int, support long")
    assert above(df, "support", 5).count() == 1 and above(df, "support", 5, strict=False).count() == 2


def test_nulls_and_empty_baskets(spark):
    t = spark.createDataFrame([(1, 1), (1, None), (None, 2), (1, 1)], "tid long, item int")
    assert [tuple(r) for r in baskets.clean(t).collect()] == [(1, 1)]
    r = miner_sets.mine_itemsets(t.limit(0), None, SetParams(0), "lists")
    assert r.frequent.count() == 0


def test_bitmaps_count_over_bucket_ends(spark):
    ids = [0, 1, 32767, 32768, 32769, 65536, 100000]
    t = spark.createDataFrame([(i, x) for i in ids for x in (1, 2)] + [(7, 1)], "tid long, item int")
    lists = tidlists.build(t, None)
    assert {r.item: r.support for r in tidlists.supports(lists).collect()} == {1: 8, 2: 7}
    c = spark.createDataFrame([([1, 2],)], "items array<int>")
    assert tidlists.count(c, lists, 2).first().support == 7


def test_interior_items_in_transactions_keep_their_own_list(spark):
    t, anc = spark.createDataFrame([(1, 10), (2, 1)], "tid long, item int"), taxonomy.close(tax(spark, [(10, 1)]))
    for form in ("bitmap", "array", "mixed"):
        got = {r.item: r.support for r in tidlists.supports(tidlists.build(t, anc, None, "union", form)).collect()}
        assert got == {10: 2, 1: 1}


def test_worked_rule(spark):
    # 20 transactions: one holds drink and snack, one the drink alone
    t = spark.createDataFrame([(1, 1), (1, 2), (2, 1)] + [(i, 9) for i in range(3, 21)], "tid long, item int")
    f = miner_sets.mine_itemsets(t, None, SetParams(0), "cascade").frequent
    r = [x for x in rules.generate(f, 20, 0.0).collect() if x.antecedent == [1] and x.consequent == [2]][0]
    assert (r.support, r.confidence) == (0.05, 0.5)


def test_candidates_drop_kin(spark):
    f1 = spark.createDataFrame([(1,), (2,), (10,)], "item int")
    anc = taxonomy.close(tax(spark, [(10, 1)]))
    assert sorted(r["items"] for r in set_candidates.pairs(f1, anc).collect()) == [[1, 2], [2, 10]]


def test_native_counters_stay_in_the_jvm(spark):
    t = spark.createDataFrame(data(1), "tid long, item int")
    c = spark.createDataFrame([([1, 2],), ([2, 3],)], "items array<int>")
    for f in (set_counters.chain, set_counters.cascade, set_counters.combos, set_counters.two_groupings):
        plan = f(c, t, 2)._jdf.queryExecution().executedPlan().toString()
        assert "Python" not in plan and "CartesianProduct" not in plan


@pytest.mark.parametrize("counter", ["chain", "cascade", "three_way", "two_groupings"])
def test_occurrences_stay_with_their_transaction(spark, counter):
    t, sets = spark.createDataFrame(data(1), "tid long, item int"), list(combinations(range(1, 6), 3))
    c = cut(spark.createDataFrame([(list(x),) for x in sets], "items array<int>"))
    threshold = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        found = getattr(set_counters, counter)(c, cut(t), 3)
        plan = found._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", threshold)
    keys = [re.sub(r"#\w+", "", x).split(", ")[:-1] for x in re.findall(r"Exchange hashpartitioning\(([^)]*)\)", plan)]
    assert not [x for x in keys if "tid" in x and x not in (["tid"], ["tid", "word"])]
    assert {tuple(x["items"]): x["support"] for x in found.collect()} == {k: n for k, n in brute(data(1), [], 0).items() if len(k) == 3}


def test_more_candidates_than_a_word_has_bits(spark):
    rows = sorted({(t, int(x)) for t in range(40) for x in np.random.default_rng(t).choice(np.arange(1, 14), 8)})
    c = cut(spark.createDataFrame([(list(x),) for x in combinations(range(1, 14), 3)], "items array<int>"))
    got = {tuple(x["items"]): x["support"] for x in set_counters.two_groupings(c, spark.createDataFrame(rows, "tid long, item int"), 3).collect()}
    assert got == brute_sized(rows, 3)


@pytest.mark.parametrize("baseline", ["cursor", "file_cache"])
def test_baselines_take_any_number_of_rows(spark, baseline):
    n = 5_000_100
    star = spark.range(n).selectExpr("id as tid", "cast(1 + id % 2 as int) as item").union(spark.range(6).selectExpr("id as tid", "cast(3 as int)"))
    anc = spark.createDataFrame([(3, 1)], "ancestor int, descendant int")
    got = {tuple(x["items"]): x["support"] for x in getattr(baselines, baseline)(star, anc, 2).collect()}
    assert got == {(1,): n // 2, (2,): n // 2, (3,): 6, (2, 3): 3}


def test_dictionary_codes_are_dense_and_ordered(spark):
    items = spark.createDataFrame([(x,) for x in ("b", "a", "é", "c", "a", None)], "item string")
    book = sorted((r.code, r.item) for r in encode.fit(items).collect())
    assert book == [(1, "a"), (2, "b"), (3, "c"), (4, "é")]


def test_planner_prefers_lists_to_exploding_combinations():
    stats = planner.Stats({40: 1000}, candidates=50, prefix_support=20_000)
    assert planner.choose(stats, 3) == "lists"
