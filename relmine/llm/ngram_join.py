"""Set-similarity self-join on word n-grams with token-combination prefixes.

A document is the set of its distinct n-word shingles (with fewer words, all of them as one).  Two
documents link when ``100 * |both| >= threshold * |either|``, and components of links are returned.

1. *Frequencies.*  Chunks of documents ask for the document frequency of every shingle they hold
   (packed, a few bytes a shingle) and are told its order of magnitude.
2. *Prefixes.*  Shingles are ordered by that magnitude, rare ones first.  A set of n shingles can
   lose n - ceil(threshold * n / 100) of them to a partner, so the first that many plus one hold a
   common shingle.  Shingles that no other document has need no index entry; other rare ones are indexed
   singly; frequent classes are indexed by combinations of k, and the prefix is extended to make up
   for it: a class is dealt into parts by hash, a part with x prefix shingles yields C(x, k)
   combinations and only x - k + 1 towards the prefix.  The number of parts follows the set's size
   band, and sets near a band's edge index for both bands, so partners always agree on one.
3. *Links.*  Equal sets are one class.  Classes that share index entries form clusters; a cluster is dealt
   into blocks, and each pair of blocks is compared in one task by exact matrix products, which sends on only
   links that span components.  Clusters too large for that are compared under each index entry with one
   pivot a round and then, where still apart, pair by pair.  No link between different sets is lost.

Comparisons intersect the sets of 64-bit shingle hashes.  Sets of no shingles (null, empty, blank
texts) link with nothing; rows with a null id get a null component.  Rows are judged each by its own text: rows that
repeat an id are returned each, with the component of that row's text, and link nothing by their id alone.
An empty table gives an empty table; docs' other columns don't matter.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmine.llm import components, exchange, vec

#: Frequency classes from this document frequency on are indexed by so many shingles at once.
CLASSES = ((64, 2), (4096, 3))
#: Clusters up to this many classes are compared by blocks of so many sets or bytes, in products of so many columns.
CLUSTER, BLOCK_SETS, BLOCK_BYTES, COLUMNS = 1 << 15, 1024, 8 << 20, 1024
#: Rounds with a pivot before all pairs that are left, in larger clusters.
PIVOT_ROUNDS = 3
_SCHEMA = "id long, n long, a long, b long, node long, entries array<long>, keys binary"


def shingle_sets(texts: list[bytes | None], n: int, lower: bool) -> tuple[np.ndarray, np.ndarray]:
    """Shingle hashes, sorted and distinct in each text, and where each text's begin."""
    vec.give_back()
    keys, sizes = [], []
    for s in vec.parts(texts):
        w = vec.Words(texts[s], lower)
        count = np.diff(w.ptr)
        g = vec.grams(w.h, n)
        own = np.flatnonzero(np.arange(n, len(w.h) + 1) <= w.limit()[: len(g)])
        h, of = g[own], w.owner()[own]
        short = np.flatnonzero((count > 0) & (count < n))
        if len(short):
            whole = np.array([vec.grams(w.h[w.ptr[i] : w.ptr[i + 1]], int(count[i]))[0] for i in short], vec.U)
            h, of = np.concatenate((h, whole)), np.concatenate((of, short))
        order = np.lexsort((h, of))
        h, of = h[order], of[order]
        keep = np.ones(len(h), bool)
        keep[1:] = (h[1:] != h[:-1]) | (of[1:] != of[:-1])
        keys.append(h[keep])
        sizes.append(np.bincount(of[keep], minlength=len(count)))
    flat = np.concatenate([np.zeros(0, vec.U), *keys])
    return flat, np.concatenate(([0], np.cumsum(np.concatenate([np.zeros(0, np.int64), *sizes])))).astype(np.int64)


def _band(n: int) -> int:
    return max(n, 1).bit_length() - 1


def index_entries(keys: np.ndarray, magnitude: np.ndarray, threshold: int) -> np.ndarray:
    """Index entries of one set: keys are its shingles, magnitude the binary logarithm of their frequency."""
    n = len(keys)
    need = n - -(-threshold * n // 100) + 1
    order = np.lexsort((keys, magnitude))
    keys, magnitude = keys[order], magnitude[order]
    size = np.ones(n, np.int64)
    for least, k in CLASSES:
        size[magnitude >= least.bit_length() - 1] = k
    found: list[np.ndarray] = []
    for band in range(_band(-(-threshold * n // 100)), _band(100 * n // threshold) + 1):
        k_of = size if band >= 4 else np.ones(n, np.int64)
        parts = max(1, (1 << band) // 16)
        part = np.where(k_of > 1, (vec.mix(keys + vec.U(band)) % vec.U(parts)).astype(np.int64) + parts * k_of, -1)
        seen: dict[int, int] = {}
        got = end = 0
        for end in range(1, n + 1):
            p = int(part[end - 1])
            if p < 0:
                got += 1
            else:
                seen[p] = seen.get(p, 0) + 1
                got += seen[p] >= k_of[end - 1]
            if got >= need:
                break
        found.append(keys[:end][(part[:end] < 0) & (magnitude[:end] > 0)])
        for p in seen:
            own = keys[:end][part[:end] == p]
            k = p // parts
            pairs = np.array(list(combinations(range(len(own)), k)), np.int64).reshape(-1, k)
            mixed = np.full(len(pairs), band + 1, vec.U)
            for j in range(k):
                mixed = vec.mix(mixed * vec.U(0x9E3779B97F4A7C15) + own[pairs[:, j]])
            found.append(mixed)
    return np.unique(np.concatenate(found))


def indexed_sets(docs: DataFrame, n: int, threshold: int, lower: bool, id_col: str, text: str) -> DataFrame:
    """(id, n, a, b, node, entries, keys): set size, 128-bit hash of the set and a number made of both, index entries, and for
    documents with entries the set itself."""
    chunks = exchange.chunk_count(docs, text)
    laid = exchange.chunked(docs, chunks, id_col, text)
    bits = min(64, (chunks * exchange.CHUNK_BYTES).bit_length() + 5)
    shift = vec.U(64 - bits)

    def distinct(table: pa.Table):
        flat, ptr = shingle_sets(vec.byte_list(table["text"]), n, lower)
        keys, at, count = np.unique(flat >> shift, return_inverse=True, return_counts=True)
        return flat, ptr, keys, at, count

    def request(table: pa.Table) -> pa.Table:
        *_, keys, _, count = distinct(table)
        chunk, few = table["chunk"][0].as_py(), np.minimum(count, 255).astype(np.uint8)
        return exchange.pack([(r, chunk, 0, exchange.squeeze(keys[s]), few[s].tobytes()) for r, s in exchange.cut(keys << shift, chunks)])

    def count(table: pa.Table) -> pa.Table:
        asked = [exchange.expand(x) for x in table["keys"].to_pylist()]
        keys = np.concatenate(asked)
        few = np.concatenate([np.frombuffer(x, np.uint8) for x in table["extra"].to_pylist()]).astype(np.int64)
        order = np.argsort(keys, kind="stable")
        at = keys[order]
        edge = np.concatenate(([0], np.flatnonzero(np.diff(at)) + 1))
        total = np.add.reduceat(few[order], edge)
        magnitude = np.empty(len(keys), np.uint8)
        magnitude[order] = np.repeat(np.log2(total).astype(np.uint8), np.diff([*edge, len(at)]))
        told = np.split(magnitude, np.cumsum([len(x) for x in asked])[:-1])
        return exchange.pack([(table["range"][0].as_py(), c, 0, b"", m.tobytes()) for c, m in zip(table["chunk"].to_pylist(), told, strict=True)])

    def index(table: pa.Table, answer: pa.Table) -> pa.Table:
        if not table.num_rows:
            return pa.table({k: pa.array([], t) for k, t in (("id", pa.int64()), ("n", pa.int64()), ("a", pa.int64()), ("b", pa.int64()), ("node", pa.int64()), ("entries", pa.list_(pa.int64())), ("keys", pa.binary()))})
        flat, ptr, _, at, _ = distinct(table)
        magnitude = exchange.joined(answer, "extra", np.uint8)[at] if len(flat) else np.zeros(0, np.uint8)
        size = np.diff(ptr)
        alone = vec.per_text(magnitude == 0, ptr)
        mixed = [np.concatenate((np.zeros(1, vec.U), np.cumsum(vec.mix(flat + vec.U(salt)), dtype=vec.U))) for salt in (1, 2)]
        a, b = ((m[ptr[1:]] - m[ptr[:-1]]).view(np.int64) for m in mixed)
        node = vec.mix(vec.mix(a.view(vec.U) + size.astype(vec.U)) ^ b.view(vec.U)).view(np.int64)
        entries, sets = [], []
        for i in range(len(size)):
            need = size[i] - -(-threshold * size[i] // 100) + 1
            own = slice(ptr[i], ptr[i + 1])
            found = index_entries(flat[own], magnitude[own], threshold) if size[i] and alone[i] < need else np.zeros(0, vec.U)
            entries.append(found.view(np.int64).tolist())
            sets.append(flat[own].tobytes() if len(found) else None)
        return pa.table({"id": table["id"], "n": pa.array(size, pa.int64()), "a": pa.array(a), "b": pa.array(b), "node": pa.array(node), "entries": pa.array(entries, pa.list_(pa.int64())), "keys": pa.array(sets, pa.binary())})

    asked = laid.groupBy("chunk").applyInArrow(request, exchange.ASK)
    answers = asked.groupBy("range").applyInArrow(count, exchange.ASK)
    return laid.groupBy("chunk").cogroup(answers.groupBy("chunk")).applyInArrow(index, _SCHEMA)


def _linked(pairs: DataFrame, sets: DataFrame, threshold: int) -> DataFrame:
    """(x, y, linked) for pairs of class ids: the exact test on the sets."""

    def test(batches):
        for b in batches:
            last, left = None, None
            linked = []
            for x, kx, ky in zip(b["x"].to_pylist(), b["kx"], b["ky"], strict=True):
                if x != last:
                    last, left = x, np.frombuffer(kx.as_py(), np.uint64)
                right = np.frombuffer(ky.as_py(), np.uint64)
                small, big = (left, right) if len(left) <= len(right) else (right, left)
                both = int(vec.isin(small, big).sum())
                linked.append(100 * both >= threshold * (len(left) + len(right) - both))
            yield pa.RecordBatch.from_arrays([b["x"], b["y"], pa.array(linked, pa.bool_())], ["x", "y", "linked"])

    right = pairs.join(sets.select(F.col("node").alias("y"), F.col("keys").alias("ky")), "y")
    both = right.join(sets.select(F.col("node").alias("x"), F.col("keys").alias("kx")), "x")
    return both.select("x", "y", "kx", "ky").mapInArrow(test, "x long, y long, linked boolean")


def _links_by_pivots(held: DataFrame, threshold: int) -> DataFrame | None:
    """Links (x, y) that span the components of very large clusters: under each index entry documents
    are compared with one pivot a round; entries whose documents are still apart are then compared by blocks."""
    entries = held.select("node", "n", F.explode("entries").alias("entry"))
    fits = F.least("n", "m") * 100 >= F.greatest("n", "m") * threshold
    links = labels = tried = None
    for turn in range(PIVOT_ROUNDS + 1):
        at = entries.withColumn("component", F.col("node")) if labels is None else entries.join(labels, "node", "left").withColumn("component", F.coalesce("component", "node"))
        order = F.xxhash64("node", F.lit(turn)) if turn else F.col("node")
        pivot = F.struct(order.alias("order"), "node", "n", "component")
        open_ = at.groupBy("entry").agg(F.min(pivot).alias("p"), F.min("component").alias("low"), F.max("component").alias("high")).where("low < high")
        if turn == PIVOT_ROUNDS:
            rest = at.join(open_.select("entry"), "entry", "left_semi").select(F.col("entry").alias("cluster"), "node")
            more = _links_by_blocks(_placed(rest.join(held.select("node", "keys"), "node")), threshold).checkpoint()
            return more if links is None else links.union(more)
        met = at.join(open_.select("entry", F.col("p.node").alias("other"), F.col("p.n").alias("m"), F.col("p.component").alias("theirs")), "entry")
        met = met.where((F.col("component") != F.col("theirs")) & fits)
        pairs = met.select(F.least("node", "other").alias("x"), F.greatest("node", "other").alias("y")).distinct()
        if tried is not None:
            pairs = pairs.join(tried, ["x", "y"], "left_anti")
        judged = _linked(pairs, held, threshold).checkpoint()
        seen = judged.agg(F.count("*").alias("n"), F.count_if("linked").alias("linked")).first()
        if seen.n:
            tried = judged.select("x", "y") if tried is None else tried.union(judged.select("x", "y"))
        if seen.linked:
            good = judged.where("linked").select("x", "y")
            links = good if links is None else links.union(good)
            labels = components.connected(links)
    return links


def _distinct_links(sets: list[np.ndarray], left: np.ndarray, right: np.ndarray, threshold: int) -> list[tuple[int, int]]:
    """Links between the sets at ``left`` and those at ``right`` that span their components: exact
    intersections, by products of 0/1 matrices over slices of the shingles that occur twice or more."""
    rows = np.concatenate((left, right)) if left is not right else left
    own = [sets[i] for i in rows]
    size = np.array([len(x) for x in own])
    both = np.zeros((len(left), len(right)), np.float32)
    _, code, count = np.unique(np.concatenate(own), return_inverse=True, return_counts=True)
    shared = count >= 2
    column = np.cumsum(shared) - 1
    of = np.repeat(np.arange(len(own)), size)
    keep = shared[code]
    of, col = of[keep], column[code[keep]]
    order = np.argsort(col, kind="stable")
    of, col = of[order], col[order]
    for begin in range(0, int(shared.sum()), COLUMNS):
        at = slice(*np.searchsorted(col, (begin, begin + COLUMNS)))
        m = np.zeros((len(own), COLUMNS), np.float32)
        m[of[at], col[at] - begin] = 1
        both += m[: len(left)] @ (m[len(left) :] if left is not right else m).T
    n = size[: len(left)].astype(np.float64)
    m = size[len(left) :].astype(np.float64) if left is not right else n
    x, y = np.nonzero(100 * both.astype(np.float64) >= threshold * (n[:, None] + m[None, :] - both))
    root = {}

    def find(v: int) -> int:
        while root.setdefault(v, v) != v:
            root[v] = root[root[v]]
            v = root[v]
        return v

    found = []
    for a, b in zip(left[x].tolist(), right[y].tolist(), strict=True):
        p, q = find(a), find(b)
        if p != q:
            root[max(p, q)] = min(p, q)
            found.append((a, b))
    return found


def _links_by_blocks(placed: DataFrame, threshold: int) -> DataFrame:
    """Links (x, y) that span the components of clusters.  placed: (cluster, blocks, bin, node, keys).

    A cluster is dealt into blocks of bounded count and bytes; every pair of blocks is compared in one
    task, which sends on at most as many links as it has documents.  Clusters of one block share bins."""
    own = F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int")
    spread = placed.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    spread = spread.select("bin", F.when(F.col("blocks") > 1, F.col("cluster")).otherwise(F.lit(-1)).alias("alone"), F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "cluster", "node", "keys")

    def compare(table: pa.Table) -> pa.Table:
        vec.give_back()
        cluster, node, block = (table[c].to_numpy() for c in ("cluster", "node", "own"))
        sets = [np.frombuffer(x, np.uint64) for x in table["keys"].to_pylist()]
        i, j = table["i"][0].as_py(), table["j"][0].as_py()
        order = np.argsort(cluster, kind="stable")
        links = []
        for part in np.split(order, np.flatnonzero(np.diff(cluster[order])) + 1):
            if i == j:
                links += _distinct_links(sets, part, part, threshold) if len(part) > 1 else []
            elif (block[part] == i).any() and (block[part] == j).any():
                links += _distinct_links(sets, part[block[part] == i], part[block[part] == j], threshold)
        x, y = (np.array([e[k] for e in links], np.int64) for k in (0, 1))
        return pa.table({"x": node[x] if len(x) else pa.array([], pa.int64()), "y": node[y] if len(y) else pa.array([], pa.int64())})

    return spread.groupBy("bin", "alone", "i", "j").applyInArrow(compare, "x long, y long")


def _links(held: DataFrame, threshold: int) -> DataFrame | None:
    """Links (x, y) between classes that span the components.

    Classes that share an index entry, directly or through others, are a cluster; links lie inside clusters.
    Clusters of up to CLUSTER classes are compared by blocks, larger ones entry by entry."""
    entries = held.select("node", F.explode("entries").alias("entry"))
    least = entries.groupBy("entry").agg(F.min("node").alias("first"), F.max("node").alias("last")).where("first < last").select("entry", "first")
    stars = entries.join(least, "entry").where(F.col("node") != F.col("first")).select("first", "node").distinct()
    clusters = components.connected(stars).withColumnRenamed("component", "cluster")
    members = held.join(clusters, "node").checkpoint()
    told = members.groupBy("cluster").agg(F.count("*").alias("c")).agg(F.max("c").alias("most")).first()
    if told.most is None:
        return None
    if told.most <= CLUSTER:
        return _links_by_blocks(_placed(members), threshold).checkpoint()
    sizes = members.groupBy("cluster").agg(F.count("*").alias("c"))
    small = members.join(sizes.where(F.col("c") <= CLUSTER).select("cluster"), "cluster", "left_semi")
    large = members.join(sizes.where(F.col("c") > CLUSTER).select("cluster"), "cluster", "left_semi")
    found = _links_by_blocks(_placed(small), threshold).checkpoint()
    more = _links_by_pivots(large.select("node", "n", "entries", "keys").checkpoint(), threshold)
    return found if more is None else found.union(more)


def _placed(members: DataFrame) -> DataFrame:
    """(cluster, blocks, bin, node, keys) from (cluster, node, keys): into how many blocks each cluster is dealt."""
    size = F.octet_length("keys").cast("long")
    shape = members.groupBy("cluster").agg(F.count("*").alias("c"), F.sum(size).alias("bytes"))
    total = shape.agg(F.sum("bytes").alias("bytes")).first().bytes or 0
    bins = max(1, -(-total // BLOCK_BYTES), min(members.sparkSession.sparkContext.defaultParallelism, total >> 18))
    blocks = F.greatest(F.ceil(F.col("c") / BLOCK_SETS), F.ceil(F.col("bytes") / BLOCK_BYTES)).cast("int")
    placed = members.join(shape.where("c > 1").select("cluster", blocks.alias("blocks")), "cluster")
    return placed.select("cluster", "blocks", F.pmod(F.xxhash64("cluster"), F.lit(bins)).alias("bin"), "node", "keys")


def similar(docs: DataFrame, n: int = 5, threshold: int = 80, lower: bool = True, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, n_shingles, component_id) for every row; threshold in percent, 50 to 100."""
    if not 50 <= threshold <= 100:
        raise ValueError("threshold must be from 50 to 100 percent")
    exchange.ensure_checkpoint_dir(docs.sparkSession)
    exchange.bound_batches(docs.sparkSession)
    base = indexed_sets(docs.where(F.col(id_col).isNotNull()), n, threshold, lower, id_col, text).checkpoint()
    key = ["n", "a", "b"]
    # a class is known by its own number, as an id may have several texts
    classes = base.groupBy(*key).agg(F.min("id").alias("first"), F.count("*").alias("rows"), F.min("node").alias("node"))
    held = base.where(F.size("entries") > 0).groupBy(*key).agg(F.min("node").alias("node"), F.first("entries").alias("entries"), F.first("keys").alias("keys")).select("node", "n", "entries", "keys").checkpoint()
    links = _links(held, threshold)
    total = base.count()
    if links is None:
        named = classes.select(*key, F.col("first").alias("component"), "rows")
    else:
        labels = components.connected(links)
        members = classes.join(labels, "node", "left").checkpoint()
        least = members.where("component is not null").groupBy("component").agg(F.min("first").alias("least"), F.count("*").alias("classes"))
        linked = exchange.joined_evenly(members.where("component is not null").drop("node"), least, ["component"], "classes", total)
        alone = members.where("component is null").select(*key, F.col("first").alias("component"), "rows")
        named = linked.select(*key, F.col("least").alias("component"), "rows").union(alone)
    found = exchange.joined_evenly(base.select("id", *key), named, key, "rows", total).select(
        F.col("id").alias(id_col), F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("component")).otherwise(F.col("id")).alias("component_id"))

    def sizes(batches):
        for b in batches:
            got = np.diff(shingle_sets(vec.byte_list(b["text"]), n, lower)[1])
            yield pa.RecordBatch.from_arrays([pa.nulls(len(got), pa.int64()), pa.array(got, pa.int64()), pa.nulls(len(got), pa.int64())], [id_col, "n_shingles", "component_id"])

    nameless = docs.where(F.col(id_col).isNull()).select(F.col(text).cast("string").alias("text"))
    return found.union(nameless.mapInArrow(sizes, found.schema))
