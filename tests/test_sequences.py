import re
from itertools import product

import numpy as np
import pytest

from relmine.functions import containment as c
from relmine.functions.params import SeqParams
from relmine.functions.session import cut
from relmine.operators import seq_candidates, seq_counters, sequences
from relmine.plans import miner_seq

CASES = [(0, 0, None), (0, 0, 4), (2, 0, 5), (2, 1, 6), (3, 2, None)]


def data(seed, sids=12, rows=7, items=3):
    r = np.random.default_rng(seed)
    return sorted({(s, int(r.integers(0, 12)), int(r.integers(1, items + 1))) for s in range(sids) for _ in range(rows)})


def patterns(items, k):
    """All patterns of k items, items ascending inside an element."""
    for seq in product(items, repeat=k):
        for steps in product((0, 1), repeat=k - 1):
            if all(s or a < b for s, a, b in zip(steps, seq[:-1], seq[1:], strict=True)):
                yield seq, tuple(1 + sum(steps[:i]) for i in range(k))


def brute(rows, p, upto):
    by = {}
    for s, t, i in rows:
        by.setdefault(s, {}).setdefault(i, []).append(t)
    found = {}
    for k in range(1, upto + 1):
        for seq, enos in patterns(sorted({r[2] for r in rows}), k):
            n = sum(any(c.contains(enos, times, p.window, p.min_gap, p.max_gap) for times in product(*[own.get(i, []) for i in seq])) for own in by.values())
            if n > p.minsup:
                found[(seq, enos)] = n
    return found


@pytest.mark.parametrize("counter", ["chain", "cascade_early", "cascade_final", "slists_udf", "slists_native", "combos"])
def test_every_counter_finds_what_enumeration_finds(spark, counter):
    for seed, (w, low, high) in enumerate(CASES[1:4]):
        rows, p = data(seed), SeqParams(4, w, low, high, max_k=3)
        r = miner_seq.mine_sequences(spark.createDataFrame(rows, "sid long, time long, item int"), p, counter)
        assert {(tuple(x["items"]), tuple(x["enos"])): x["support"] for x in r.frequent.collect()} == brute(rows, p, 3)


@pytest.mark.parametrize("counter", ["chain", "cascade_early", "cascade_final"])
def test_only_rows_are_shuffled(spark, monkeypatch, counter):
    plans, whole = [], seq_counters.cut_where_it_is

    def planned(df):
        plans.append(df)
        return whole(df)

    monkeypatch.setattr(seq_counters, "cut_where_it_is", planned)
    d, p = cut(spark.createDataFrame(data(2), "sid long, time long, item int")), SeqParams(0, 2, 0, 5)
    c = cut(spark.createDataFrame([([1, 2, 3], [1, 1, 2]), ([1, 2, 1], [1, 2, 3]), ([2, 2, 3], [1, 2, 2])], "items array<int>, enos array<int>"))
    settings = {"spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.requireAllClusterKeysForCoPartition": "false"}
    before = {k: spark.conf.get(k) for k in settings}
    try:
        for k, v in settings.items():
            spark.conf.set(k, v)
        found = {(tuple(x["items"]), tuple(x["enos"])): x["support"] for x in miner_seq.COUNTERS[counter](c, d, 3, p).collect()}
        plan = plans[0]._jdf.queryExecution().executedPlan().toString()
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
    keys = [re.sub(r"#\w+", "", x).split(", ")[:-1] for x in re.findall(r"Exchange hashpartitioning\(([^)]*)\)", plan)]
    assert ["sid"] in keys and not [x for x in keys if "sid" in x and x != ["sid"]] and "Join" in plan and "SortMergeJoin" not in plan
    assert found == {x: n for x, n in brute(data(2), p, 3).items() if x in {((1, 2, 3), (1, 1, 2)), ((1, 2, 1), (1, 2, 3)), ((2, 2, 3), (1, 2, 2))}}


@pytest.mark.parametrize("prune", ["kway", "explode", "none"])
def test_prunes_lose_nothing(spark, prune):
    for high in (None, 4):
        rows, p = data(9), SeqParams(4, 1, 0, high, max_k=4, prune=prune)
        r = miner_seq.mine_sequences(spark.createDataFrame(rows, "sid long, time long, item int"), p, "cascade_early")
        assert {(tuple(x["items"]), tuple(x["enos"])): x["support"] for x in r.frequent.collect()} == brute(rows, p, 4)


def test_three_forms_of_containment_agree():
    r = np.random.default_rng(0)
    for _ in range(5000):
        k = int(r.integers(1, 6))
        enos = np.cumsum(np.concatenate(([1], r.integers(0, 2, k - 1)))).tolist()
        times = r.integers(0, 12, k).tolist()
        w, low, high = CASES[int(r.integers(0, len(CASES)))]
        pairwise = c.contains(enos, times, w, low, high)
        assert pairwise == c.contains_spans(enos, times, w, low, high) == c.contains_lists(enos, [[t] for t in times], w, low, high)


def test_numbers_of_pair_candidates(spark):
    for n in (1, 6, 25):
        f1 = spark.range(n).selectExpr("cast(id as int) as item")
        assert seq_candidates.pairs(f1).count() == n * n + n * (n - 1) // 2


def test_wide_form_is_padded(spark):
    p = spark.createDataFrame([([1, 2, 3], [1, 1, 2], 4)], "items array<int>, enos array<int>, support long")
    assert tuple(sequences.to_wide(p, 5, support=False).first()) == (1, 1, 2, 1, 3, 2, None, None, None, None, 3)


def test_window_takes_items_in_either_order(spark):
    d = spark.createDataFrame([(1, 5, 1), (1, 3, 2)], "sid long, time long, item int")
    for counter in ("chain", "cascade_early", "slists_native", "combos"):
        r = miner_seq.mine_sequences(d, SeqParams(0, 2, 0, None, max_k=2), counter).frequent
        assert {(tuple(x["items"]), tuple(x["enos"])) for x in r.collect() if len(x["items"]) == 2} == {((1, 2), (1, 1)), ((2, 1), (1, 2))}


def test_edges_of_gaps_and_bad_parameters(spark):
    assert not c.contains([1, 2], [0, 3], 0, 3, 10) and c.contains([1, 2], [0, 10], 0, 3, 10) and not c.contains([1, 2], [0, 11], 0, 3, 10)
    with pytest.raises(ValueError):
        SeqParams(1, window=-1)


def test_items_count_for_their_ancestors(spark):
    d = spark.createDataFrame([(1, 1, 1), (2, 1, 2)], "sid long, time long, item int")
    anc = spark.createDataFrame([(9, 1), (9, 2)], "ancestor int, descendant int")
    r = miner_seq.mine_sequences(d, SeqParams(1, max_k=1), "chain", anc).frequent
    assert [tuple(x["items"]) for x in r.collect()] == [(9,)]
