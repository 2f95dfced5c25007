"""Inverted occurrence lists, laid out by buckets of transactions.

Transactions are dealt into buckets by a hash of the tid, and one row holds a bucket: its items, and for each
item the places of its transactions inside the bucket, as a bitmap or, where that is shorter, as a sorted
array.  A row has at most as many places as the bucket has (tid, item) pairs, so a node that every transaction
holds is a few KB in each of many rows.  Lists are shuffled once, when they are made (and then only the
transactions as they come, if ancestors are united inside the bucket); every pass reads the rows where they are, counts all candidates
inside each bucket, and adds counts up: no list is ever sent to another task.  Candidates go to the tasks in blocks of bounded size.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmine.functions.params import above
from relmine.functions.session import BROADCAST_BYTES, size_of
from relmine.operators import baskets

#: Transactions of a bucket, about; candidates handed out at a time; items up to which pairs are counted in a square matrix.
BUCKET, CANDIDATES, SQUARE = 1 << 14, 1 << 20, 1 << 11
SCHEMA = "bucket int, n int, items binary, sizes binary, dense binary, places binary"
_NAMES = [x.split()[0] for x in SCHEMA.split(", ")]
_KINDS = [pa.int32(), pa.int32(), pa.binary(), pa.binary(), pa.binary(), pa.binary()]


class Bucket:
    """One bucket's lists, read from its row: items ascend; dense ones have a row of ``bits``, others a slice of ``places``."""

    def __init__(self, n: int, items: bytes, sizes: bytes, dense: bytes, places: bytes):
        self.n, self.words = n, -(-n // 64)
        self.items, self.sizes = np.frombuffer(items, np.int32), np.frombuffer(sizes, np.int32)
        thin = is_thin(self.sizes, n) if len(dense) or len(places) else np.zeros(0, bool)
        if len(dense) == 0:
            thin = np.ones(len(self.items), bool)
        elif len(places) == 0:
            thin = np.zeros(len(self.items), bool)
        self.bits = np.frombuffer(dense, np.uint64).reshape(-1, self.words) if len(dense) else np.zeros((0, self.words), np.uint64)
        self.places = np.frombuffer(places, np.uint32)
        self.row = np.where(thin, -1, np.cumsum(~thin) - 1)
        self.begin = np.concatenate(([0], np.cumsum(np.where(thin, self.sizes, 0))))

    def at(self, items: np.ndarray) -> np.ndarray:
        """Where the items' lists are; -1 for items that the bucket lacks."""
        if not len(self.items):
            return np.full(items.shape, -1)
        i = np.minimum(np.searchsorted(self.items, items), len(self.items) - 1)
        return np.where(self.items[i] == items, i, -1)

    def bitmap(self, i: int) -> np.ndarray:
        if self.row[i] >= 0:
            return self.bits[self.row[i]]
        held = np.zeros(self.words * 64, bool)
        held[self.places[self.begin[i] : self.begin[i + 1]]] = True
        return np.packbits(held, bitorder="little").view(np.uint64)

    def meet(self, base: np.ndarray, lists: np.ndarray) -> np.ndarray:
        """How many places the bitmap ``base`` has in common with each of these lists."""
        out = np.zeros(len(lists), np.int64)
        row = self.row[lists]
        dense = row >= 0
        if dense.any():
            out[dense] = np.bitwise_count(self.bits[row[dense]] & base).sum(1)
        if not dense.all():
            held = np.unpackbits(base.view(np.uint8), bitorder="little").view(bool)
            for j in np.flatnonzero(~dense):
                i = lists[j]
                out[j] = held[self.places[self.begin[i] : self.begin[i + 1]]].sum()
        return out

    def baskets(self) -> tuple[np.ndarray, np.ndarray]:
        """(place, index of item) of all pairs, by place and item."""
        place, item = [self.places.astype(np.int64)], [np.repeat(np.arange(len(self.items)), np.where(self.row < 0, self.sizes, 0))]
        for i in np.flatnonzero(self.row >= 0):
            own = np.flatnonzero(np.unpackbits(self.bits[self.row[i]].view(np.uint8), bitorder="little"))
            place.append(own)
            item.append(np.full(len(own), i))
        place, item = np.concatenate(place), np.concatenate(item)
        order = np.lexsort((item, place))
        return place[order], item[order]


def is_thin(sizes: np.ndarray, n: int) -> np.ndarray:
    """Lists that are shorter as arrays of 4-byte places than as bitmaps."""
    return 4 * sizes.astype(np.int64) < 8 * -(-n // 64)


def _read(batch: pa.RecordBatch) -> Iterator[Bucket]:
    for n, *rest in zip(*(batch[c] for c in _NAMES[1:]), strict=True):
        yield Bucket(n.as_py(), *(x.as_py() for x in rest))


def _pack(bucket: int, item: np.ndarray, place: np.ndarray, n: int, form: str) -> pa.Table:
    """A bucket's row from its distinct (item, place) pairs, sorted."""
    first = np.flatnonzero(np.concatenate(([True], item[1:] != item[:-1]))) if len(item) else np.zeros(0, np.int64)
    items, sizes = item[first], np.diff(np.append(first, len(item)))
    thin = is_thin(sizes, n) if form == "mixed" else np.full(len(items), form == "array")
    of = np.repeat(thin, sizes)
    row = np.repeat(np.cumsum(~thin) - 1, sizes)[~of]
    held = np.zeros((int((~thin).sum()), -(-n // 64) * 64), bool)
    held[row, place[~of]] = True
    dense = np.packbits(held, axis=1, bitorder="little").tobytes()
    own = (bucket, n, items.astype(np.int32).tobytes(), sizes.astype(np.int32).tobytes(), dense, place[of].astype(np.uint32).tobytes())
    return pa.table({c: pa.array([v], k) for c, v, k in zip(_NAMES, own, _KINDS, strict=True)})


def bucket_count(t: DataFrame, n: int) -> int:
    """Buckets of about BUCKET transactions, and no fewer than cores."""
    return max(t.sparkSession.sparkContext.defaultParallelism, -(-n // BUCKET))


def build(t: DataFrame, ancestors: DataFrame | None, minsup: int | None = None, method: str = "gather", form: str = "mixed", strict: bool = True, groups: int | None = None) -> DataFrame:
    """One row (SCHEMA) for each bucket, with lists of leaves and interior nodes.

    gather: from the extended transactions, frequent items only where minsup is given.  union: transactions are dealt as they come, and
    inside the bucket every item's list is united into its ancestors' (with the node's own list).  form: mixed, bitmap
    or array.  groups: the number of transactions, counted if it isn't given."""
    groups = t.select("tid").distinct().count() if groups is None else groups
    lifted = None
    if ancestors is not None and method == "union" and (size_of(ancestors) or (0, 0))[1] <= BROADCAST_BYTES:
        pairs = ancestors.select(F.col("descendant").cast("int").alias("d"), F.col("ancestor").cast("int").alias("a")).toArrow()
        d, a = pairs["d"].to_numpy(), pairs["a"].to_numpy()
        order = np.argsort(d, kind="stable")
        lifted = t.sparkSession.sparkContext.broadcast((d[order], a[order]))
    elif ancestors is not None:  # by a join, where the closure is too large to hand out
        t = baskets.extend(t, ancestors)
    if minsup is not None and lifted is None:
        t = baskets.keep_frequent(t, above(baskets.singles(t), "support", minsup, strict))
    buckets = bucket_count(t, groups)

    def gathered(table: pa.Table) -> pa.Table:
        tids, place = np.unique(table["tid"].to_numpy(), return_inverse=True)
        item = table["item"].to_numpy().astype(np.int64)
        if lifted is not None:
            d, a = lifted.value
            begin, end = np.searchsorted(d, item, "left"), np.searchsorted(d, item, "right")
            many = end - begin
            at = np.repeat(begin - np.concatenate(([0], np.cumsum(many)[:-1])), many) + np.arange(many.sum())
            item, place = np.concatenate((item, a[at])), np.concatenate((place, np.repeat(place, many)))
        item, place = np.divmod(np.unique(item * len(tids) + place), len(tids))
        return _pack(table["bucket"][0].as_py(), item, place, len(tids), form)

    rows = t.select(F.pmod(F.xxhash64(F.col("tid")), F.lit(buckets)).cast("int").alias("bucket"), F.col("tid").cast("long"), F.col("item").cast("int"))
    return rows.groupBy("bucket").applyInArrow(gathered, SCHEMA)


def groups(lists: DataFrame) -> int:
    """Transactions that have an item."""
    return lists.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]


def supports(lists: DataFrame) -> DataFrame:
    """(item, support) from the lists' lengths, added up in each task first."""

    def run(batches):
        items, sizes = [np.zeros(0, np.int32)], [np.zeros(0, np.int64)]
        for b in batches:
            for row in _read(b):
                items.append(row.items)
                sizes.append(row.sizes.astype(np.int64))
            own, at = np.unique(np.concatenate(items), return_inverse=True)
            items, sizes = [own], [np.bincount(at, np.concatenate(sizes), len(own)).astype(np.int64)]
        yield pa.RecordBatch.from_arrays([pa.array(items[0], pa.int32()), pa.array(sizes[0], pa.int64())], ["item", "n"])

    return lists.mapInArrow(run, "item int, n long").groupBy("item").agg(F.sum("n").alias("support"))


def _met(row: Bucket, cands: np.ndarray, shared: bool) -> np.ndarray:
    """How many of a bucket's transactions hold each candidate (rows of ``cands``, sorted)."""
    k = cands.shape[1]
    at = row.at(cands)
    out = np.zeros(len(cands), np.int64)
    whole = np.flatnonzero((at >= 0).all(1))
    if not len(whole):
        return out
    own = at[whole]
    if not shared:
        for j, lists in zip(whole, own, strict=True):
            base = row.bitmap(lists[0])
            for i in lists[1:-1]:
                base = base & row.bitmap(i)
            out[j] = row.meet(base, lists[-1:])[0]
        return out
    new = np.concatenate(([True], (own[1:, :-1] != own[:-1, :-1]).any(1)))
    edge = np.append(np.flatnonzero(new), len(own))
    stack: list[tuple[int, np.ndarray]] = []
    for a, b in zip(edge[:-1], edge[1:], strict=True):
        prefix = own[a, : k - 1]
        keep = 0
        while keep < len(stack) and stack[keep][0] == prefix[keep]:
            keep += 1
        del stack[keep:]
        for i in prefix[keep:]:
            bits = row.bitmap(i)
            stack.append((i, bits if not stack else stack[-1][1] & bits))
        out[whole[a:b]] = row.meet(stack[-1][1], own[a:b, -1])
    return out


def count(cands: DataFrame, lists: DataFrame, k: int, share_prefix: bool = True) -> DataFrame:
    """(items, support): a candidate's lists intersected inside every bucket.  With share_prefix the intersection
    of a prefix is made once for all candidates that start with it; without, anew for each."""
    spark = lists.sparkSession
    many = (size_of(cands) or (cands.count(), 0))[0]
    blocks = max(1, -(-many // CANDIDATES))
    found = None
    for block in range(blocks):
        part = cands if blocks == 1 else cands.where(F.pmod(F.xxhash64("items"), F.lit(blocks)) == block)
        got = part.select("items").toArrow()["items"].combine_chunks()  # about CANDIDATES
        own = np.asarray(got.flatten()).astype(np.int32).reshape(-1, k) if len(got) else np.zeros((0, k), np.int32)
        own = own[np.lexsort(own.T[::-1])]
        shared = spark.sparkContext.broadcast(own)

        def run(batches, shared=shared):
            total = np.zeros(len(shared.value), np.int64)
            for b in batches:
                for row in _read(b):
                    total += _met(row, shared.value, share_prefix)
            at = np.flatnonzero(total)
            flat = pa.ListArray.from_arrays(pa.array(np.arange(0, k * len(at) + 1, k, dtype=np.int32)), pa.array(shared.value[at].ravel(), pa.int32()))
            yield pa.RecordBatch.from_arrays([flat, pa.array(total[at], pa.int64())], ["items", "n"])

        counted = lists.mapInArrow(run, "items array<int>, n long").groupBy("items").agg(F.sum("n").alias("support"))
        found = counted if found is None else found.union(counted)
    return found


def pairs(lists: DataFrame, f1: DataFrame) -> DataFrame:
    """(items, support) of all pairs of frequent items that occur, without a table of candidates: products of bit matrices where the
    frequent items are few, else the pairs that each transaction holds, added up before they leave a task."""
    known = np.sort(f1.select(F.col("item").cast("int").alias("item")).toArrow()["item"].to_numpy())  # frequent single items
    shared = lists.sparkSession.sparkContext.broadcast(known)
    square = len(known) <= SQUARE

    def emitted(key: np.ndarray, n: np.ndarray) -> pa.RecordBatch:
        x, y = np.divmod(key, len(shared.value))
        flat = pa.ListArray.from_arrays(pa.array(np.arange(0, 2 * len(key) + 1, 2, dtype=np.int32)), pa.array(shared.value[np.stack([x, y], 1)].ravel(), pa.int32()))
        return pa.RecordBatch.from_arrays([flat, pa.array(n, pa.int64())], ["items", "n"])

    def by_matrix(batches):
        size = len(shared.value)
        total = np.zeros((size, size), np.int64)
        for b in batches:
            for row in _read(b):
                at = row.at(shared.value)
                have = np.flatnonzero(at >= 0)
                if not len(have):
                    continue
                bits = np.stack([row.bitmap(i) for i in at[have]]).view(np.uint8)
                both = np.zeros((len(have), len(have)), np.float32)
                for c in range(0, bits.shape[1], 512):
                    x = np.unpackbits(bits[:, c : c + 512], axis=1).astype(np.float32)
                    both += x @ x.T  # below 2**24: exact
                total[np.ix_(have, have)] += both.astype(np.int64)
        key = np.flatnonzero(np.triu(total, 1))
        yield emitted(key, total.ravel()[key])

    def by_transaction(batches):
        for b in batches:
            for row in _read(b):
                place, item = row.baskets()
                code = np.searchsorted(shared.value, row.items)
                code = np.where(shared.value[np.minimum(code, len(shared.value) - 1)] == row.items, code, -1)[item]
                place, code = place[code >= 0], code[code >= 0]
                edge = np.flatnonzero(np.concatenate(([True], place[1:] != place[:-1], [True]))) if len(place) else np.zeros(1, np.int64)
                size = np.diff(edge)
                held_keys, held_n, waiting = [], [], 0
                for d in range(1, int(size.max(initial=0))):  # pairs d places apart in a basket
                    left = np.flatnonzero(np.arange(len(code)) + d < np.repeat(edge[1:], size))
                    key, n = np.unique(code[left].astype(np.int64) * len(shared.value) + code[left + d], return_counts=True)
                    held_keys.append(key)
                    held_n.append(n)
                    waiting += len(key)
                    if waiting > 1 << 20:
                        key, at = np.unique(np.concatenate(held_keys), return_inverse=True)
                        yield emitted(key, np.bincount(at, np.concatenate(held_n)).astype(np.int64))
                        held_keys, held_n, waiting = [], [], 0
                if held_keys:
                    key, at = np.unique(np.concatenate(held_keys), return_inverse=True)
                    yield emitted(key, np.bincount(at, np.concatenate(held_n)).astype(np.int64))

    return lists.mapInArrow(by_matrix if square else by_transaction, "items array<int>, n long").groupBy("items").agg(F.sum("n").alias("support"))
