"""Support of candidate sequences: data-sequences that hold them, counted in interchangeable ways.

Each counter takes candidates (items, enos), rows (sid, time, item) or their layout, k and the parameters, and
gives (items, enos, support) for candidates that occur.

Rows are dealt by sid once, and all joins on them are done where they are: what candidates make of rows is
neither shuffled nor sorted.
"""

from __future__ import annotations

from itertools import chain as chain_of_all
from itertools import islice, permutations
from math import perm

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from relmine.functions import containment
from relmine.functions.params import SeqParams
from relmine.functions.session import cut, cut_where_it_is, rows_of, small

_KEY = ["items", "enos"]


def _counted(found: DataFrame) -> DataFrame:
    return found.select(*_KEY, "sid").distinct().groupBy(*_KEY).agg(F.count("*").alias("support"))


#: Rows that are dealt to a task; it holds a hash table of them, and states of their data-sequences.
DEALT = 1 << 16


def _dealt(d: DataFrame) -> DataFrame:
    parts = max(int(d.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-rows_of(d) // DEALT))
    return d.select("sid", "time", "item").repartition(parts, "sid")


def _wide(cands: DataFrame, k: int, *more) -> DataFrame:
    return cands.select(*_KEY, *more, *[F.col("items")[j].alias(f"i{j}") for j in range(k)], *[F.col("enos")[j].alias(f"e{j}") for j in range(k)])


def chain(cands: DataFrame, d: DataFrame, k: int, p: SeqParams) -> DataFrame:
    """k joins on sid, then all conditions at once, each data-sequence counted once."""
    d, trie = _dealt(d), prefix_numbers(cands, k)
    wide = _wide(trie, k, F.col(f"p{k}").alias("p")).drop(*_KEY)
    found = d.select("sid", F.col("item").alias("i0"), F.col("time").alias("t0")).join(small(wide, trie), "i0")
    for j in range(1, k):
        found = found.join(d.select("sid", F.col("item").alias(f"i{j}"), F.col("time").alias(f"t{j}")).hint("shuffle_hash"), ["sid", f"i{j}"])
    return cut_where_it_is(_by_number(found.where(containment.pred_columns(k, p.window, p.min_gap, p.max_gap)), trie, k))


def prefix_numbers(cands: DataFrame, k: int) -> DataFrame:
    """cands with p1 ... pk: the number of each of a candidate's prefixes, the least row number among the candidates that share it."""
    numbered = cands.select(*_KEY, F.monotonically_increasing_id().alias("row"))
    prefix = lambda level: Window.partitionBy(F.slice("items", 1, level), F.slice("enos", 1, level))
    return cut(numbered.select(*_KEY, *[F.min("row").over(prefix(level)).alias(f"p{level}") for level in range(1, k)], F.col("row").alias(f"p{k}")))


def _step(trie: DataFrame, level: int) -> DataFrame:
    """(p, item, same, q): from a prefix to those one item longer; same: the item joins the prefix's last element."""
    same = F.col("enos")[level - 1] == F.col("enos")[level - 2]
    step = trie.select(F.col(f"p{level - 1}").alias("p"), F.col("items")[level - 1].alias("item"), same.alias("same"), F.col(f"p{level}").alias("q")).distinct()
    return small(step, trie)


def _first(trie: DataFrame) -> DataFrame:
    return small(trie.select(F.col("items")[0].alias("item"), F.col("p1").alias("p")).distinct(), trie)


def _by_number(found: DataFrame, trie: DataFrame, k: int) -> DataFrame:
    """(items, enos, support) from (p, sid)."""
    counted = found.select("p", "sid").distinct().groupBy("p").agg(F.count("*").alias("support"))
    return counted.join(small(trie.select(*_KEY, F.col(f"p{k}").alias("p")), trie), "p").select(*_KEY, "support")


def _fits(new_start, new_end, start, end, p: SeqParams):
    ok = new_end > end + p.min_gap
    return ok if p.max_gap is None else ok & (new_start <= start + p.max_gap)


def _held_on(met: DataFrame, p: SeqParams) -> DataFrame:
    """Rows of states and a ``time`` that may be taken up."""
    t, same = F.col("time"), F.col("same")
    start, end = F.least("cs", "time"), F.greatest("ce", "time")
    joins = (end - start <= p.window) & (F.col("pe").isNull() | _fits(t, t, F.col("ps"), F.col("pe"), p))
    opens = _fits(t, t, F.col("cs"), F.col("ce"), p)
    return met.where(F.when(same, joins).otherwise(opens))


def _advanced(met: DataFrame, p: SeqParams) -> DataFrame:
    """States (p, sid, ps, pe, cs, ce) after ``time`` was taken up: what can't be continued goes, equal states are merged.

    Without a greatest gap nothing asks for ps, and of states that differ in pe alone the least can do all that the others can."""
    t, same = F.col("time"), F.col("same")
    start, end = F.least("cs", "time"), F.greatest("ce", "time")
    spans = {"ps": F.when(same, F.col("ps")).otherwise(F.col("cs")), "pe": F.when(same, F.col("pe")).otherwise(F.col("ce")), "cs": F.when(same, start).otherwise(t), "ce": F.when(same, end).otherwise(t)}
    state = _held_on(met, p).select(F.col("q").alias("p"), "sid", *[c.alias(name) for name, c in spans.items()])
    if p.max_gap is not None:
        return state.distinct()
    return state.groupBy("p", "sid", "cs", "ce").agg(F.min("pe").alias("pe")).select("p", "sid", F.lit(None).cast("long").alias("ps"), "pe", "cs", "ce")


def _begun(rows: DataFrame) -> DataFrame:
    none = F.lit(None).cast("long")
    return rows.select("p", "sid", none.alias("ps"), none.alias("pe"), F.col("time").alias("cs"), F.col("time").alias("ce"))


def cascade(cands: DataFrame, d: DataFrame, k: int, p: SeqParams, predicates: str = "early") -> DataFrame:
    """One join a level, shared by all candidates with a prefix; prefixes go by their numbers.

    early: rows carry the spans of the element before and of the current one; what can't be continued goes at
    once and equal states are merged.  final: rows carry all times and are tested at the end."""
    d, trie = _dealt(d), prefix_numbers(cands, k)
    first = d.join(_first(trie), "item")
    if predicates == "early":
        state = _begun(first)
        for level in range(2, k + 1):
            met = state.join(_step(trie, level), "p").join(d.hint("shuffle_hash"), ["sid", "item"])
            state = _advanced(met, p) if level < k else _held_on(met, p).select(F.col("q").alias("p"), "sid")
        return cut_where_it_is(_by_number(state, trie, k))
    times = [f"t{j}" for j in range(k)]
    state = first.select("p", "sid", F.col("time").alias("t0"))
    for level in range(2, k + 1):
        step, enos = _step(trie, level), []
        if level == k:
            enos = [F.col("enos")[j].alias(f"e{j}") for j in range(k)]
            step = small(trie.select(F.col(f"p{k - 1}").alias("p"), F.col("items")[k - 1].alias("item"), F.col(f"p{k}").alias("q"), *enos), trie)
        own = d.select("sid", "item", F.col("time").alias(times[level - 1])).hint("shuffle_hash")
        met = state.join(step, "p").join(own, ["sid", "item"])
        state = met.select(F.col("q").alias("p"), "sid", *times[:level], *[f"e{j}" for j in range(len(enos))])
    return cut_where_it_is(_by_number(state.where(containment.pred_columns(k, p.window, p.min_gap, p.max_gap)), trie, k))


def slists_native(cands: DataFrame, lists: DataFrame, k: int, p: SeqParams) -> DataFrame:
    """Lists (sid, item, times) met prefix by prefix, without Python: a list is joined whole, and only then taken apart into
    the states that can be continued."""
    trie = prefix_numbers(cands, k)
    apart = lambda rows: rows.withColumn("time", F.explode("times")).drop("times")
    state = _begun(apart(lists.join(_first(trie), "item")))
    for level in range(2, k + 1):
        state = _advanced(apart(state.join(_step(trie, level), "p").join(lists, ["sid", "item"])), p)
    return _by_number(state, trie, k)


def _within(sid: np.ndarray, state: np.ndarray, other_sid: np.ndarray, time: np.ndarray, same: bool, p: SeqParams) -> tuple[np.ndarray, np.ndarray]:
    """The states that an item's (sid, time) list leads to from states (columns ps, pe, cs, ce; both sorted by sid)."""
    begin, end = np.searchsorted(other_sid, sid, "left"), np.searchsorted(other_sid, sid, "right")
    many = end - begin
    at = np.repeat(begin - np.concatenate(([0], np.cumsum(many)[:-1])), many) + np.arange(many.sum())
    t, s, own = time[at], np.repeat(state, many, axis=0), np.repeat(sid, many)
    far = np.iinfo(np.int64).max if p.max_gap is None else p.max_gap
    if same:
        low, high = np.minimum(s[:, 2], t), np.maximum(s[:, 3], t)
        ok = high - low <= p.window
        if s.shape[1] and len(s):
            ok &= (s[:, 1] == NEVER) | ((t - s[:, 1] > p.min_gap) & (t - s[:, 0] <= far))
        new = np.stack([s[:, 0], s[:, 1], low, high], 1)
    else:
        ok = (t - s[:, 3] > p.min_gap) & (t - s[:, 2] <= far)
        new = np.stack([s[:, 2], s[:, 3], t, t], 1)
    own, new = own[ok], new[ok]
    order = np.lexsort((new[:, 3], new[:, 2], new[:, 1], new[:, 0], own))
    own, new = own[order], new[order]
    keep = np.ones(len(own), bool)
    keep[1:] = (own[1:] != own[:-1]) | (new[1:] != new[:-1]).any(1)
    return own[keep], new[keep]


#: The end of an element that isn't there.
NEVER = -(1 << 62)


def slists_udf(cands: DataFrame, chunks: DataFrame, k: int, p: SeqParams, most: int = 1 << 20) -> DataFrame:
    """A function over whole lists: chunks hold the lists (sid, time) of all items of some data-sequences, and every task
    intersects and counts all candidates inside its chunks, a shared prefix once.  Candidates go out in blocks of ``most``; only counts are shuffled."""
    spark = chunks.sparkSession
    blocks = max(1, -(-rows_of(cands) // most))
    found = None
    for block in range(blocks):
        part = cands if blocks == 1 else cands.where(F.pmod(F.xxhash64(*_KEY), F.lit(blocks)) == block)
        got = part.select(*_KEY).toArrow()  # about `most` patterns
        matrix = lambda c, got=got: np.asarray(got[c].combine_chunks().flatten()).astype(np.int32).reshape(-1, k) if got.num_rows else np.zeros((0, k), np.int32)
        items, enos = matrix("items"), matrix("enos")
        order = np.lexsort(np.stack([c for j in range(k - 1, -1, -1) for c in (enos[:, j], items[:, j])])) if len(items) else np.zeros(0, np.int64)
        shared = spark.sparkContext.broadcast((items[order], enos[order]))

        def run(batches, shared=shared):
            items, enos = shared.value
            total = np.zeros(len(items), np.int64)
            for b in batches:
                for row in zip(*(b[c] for c in ("items", "edge", "sids", "times")), strict=True):
                    own, edge, sids, times = (np.frombuffer(x.as_py(), kind) for x, kind in zip(row, (np.int32, np.int64, np.int64, np.int64), strict=True))
                    total += _held(items, enos, own, edge, sids, times, p)
            at = np.flatnonzero(total)
            flat = lambda m: pa.ListArray.from_arrays(pa.array(np.arange(0, k * len(at) + 1, k, dtype=np.int32)), pa.array(m[at].ravel(), pa.int32()))
            yield pa.RecordBatch.from_arrays([flat(items), flat(enos), pa.array(total[at], pa.int64())], [*_KEY, "n"])

        counted = chunks.mapInArrow(run, "items array<int>, enos array<int>, n long").groupBy(*_KEY).agg(F.sum("n").alias("support"))
        found = counted if found is None else found.union(counted)
    return found


def _held(items: np.ndarray, enos: np.ndarray, own: np.ndarray, edge: np.ndarray, sids: np.ndarray, times: np.ndarray, p: SeqParams) -> np.ndarray:
    """How many of a chunk's data-sequences hold each pattern (rows of items and enos, sorted)."""
    out = np.zeros(len(items), np.int64)
    at = np.searchsorted(own, items) if len(own) else np.zeros(items.shape, np.int64)
    known = own[np.minimum(at, max(len(own) - 1, 0))] == items if len(own) else np.zeros(items.shape, bool)
    stack: list[tuple] = []
    for row in np.flatnonzero(known.all(1)).tolist():
        path = list(zip(items[row].tolist(), enos[row].tolist(), strict=True))
        keep = 0
        while keep < len(stack) and stack[keep][0] == path[keep]:
            keep += 1
        del stack[keep:]
        for j in range(keep, len(path)):
            span = slice(edge[at[row, j]], edge[at[row, j] + 1])
            if j == 0:
                time = times[span]
                state = np.stack([np.full(len(time), NEVER), np.full(len(time), NEVER), time, time], 1)
                stack.append((path[0], sids[span], state))
            else:
                _, sid, state = stack[-1]
                stack.append((path[j], *_within(sid, state, sids[span], times[span], path[j][1] == path[j - 1][1], p)))
        sid = stack[-1][1]
        out[row] = int((sid[1:] != sid[:-1]).sum()) + (len(sid) > 0)
    return out


class TooManyCombinations(RuntimeError):
    """A data-sequence has more arrangements than may be emitted."""


#: Arrangements handed on at a time.
BATCH = 1 << 16


def combos(cands: DataFrame, d: DataFrame, k: int, p: SeqParams, max_emit: int = 50_000_000) -> DataFrame:
    """Emit every arrangement of k rows of a data-sequence, in batches, keep candidates, test the conditions.

    A data-sequence of n rows has n! / (n - k)! of them; more than max_emit raise an error."""
    chars = "sid long, " + ", ".join([f"i{j} int, t{j} long" for j in range(k)])
    names = ["sid", *(f"{c}{j}" for j in range(k) for c in "it")]

    def arrangements(batches):
        for b in batches:
            for sid, rows in zip(b["sid"].to_pylist(), b["rows"], strict=True):
                n = len(rows)
                if perm(n, k) > max_emit:
                    raise TooManyCombinations(f"{n} rows have more than {max_emit} arrangements of {k}")
                items, times = (rows.values.field(c).to_numpy() for c in ("item", "time"))
                made = permutations(range(n), k)
                while len(place := np.fromiter(chain_of_all.from_iterable(islice(made, BATCH)), np.int64).reshape(-1, k)):
                    own = [pa.array(np.full(len(place), sid), pa.int64())]
                    for j in range(k):
                        own += [pa.array(items[place[:, j]], pa.int32()), pa.array(times[place[:, j]], pa.int64())]
                    yield pa.RecordBatch.from_arrays(own, names)

    rows = F.collect_list(F.struct(F.col("time").cast("long").alias("time"), F.col("item").cast("int").alias("item")))
    made = d.groupBy(F.col("sid").cast("long").alias("sid")).agg(rows.alias("rows")).mapInArrow(arrangements, chars)
    found = made.join(small(_wide(cands, k), cands), [f"i{j}" for j in range(k)])
    return _counted(found.where(containment.pred_columns(k, p.window, p.min_gap, p.max_gap)))
