"""Corpus-wide questions about hashed keys, asked and answered in packed blocks.

A *chunk* holds some documents (by hash of the id).  A pass over a chunk asks about the sorted
distinct keys it holds: they leave as one binary per (chunk, key range), so each key costs a few
bytes in the shuffle, and a key that is hot costs one entry per chunk however often it occurs.
The answers go back per chunk.  Lost tasks repeat with the same result: everything is a function of ids and texts.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relmine.functions.session import ensure_checkpoint_dir  # noqa: F401

CHUNK_BYTES = 5 << 20
BATCH_ROWS = 1000
ASK = "range int, chunk int, level int, keys binary, extra binary"


def fresh(name: str, taken: list[str]) -> str:
    """A column name that none of ``taken`` has, whatever its case."""
    used = {c.lower() for c in taken}
    while name.lower() in used:
        name = "_" + name
    return name


def bound_batches(spark: SparkSession, rows: int = BATCH_ROWS) -> None:
    """At most so many rows in an Arrow batch of this session, so that executors hold few texts at once."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(name)) <= rows:
        spark.conf.set(name, str(rows))


def joined_evenly(left: DataFrame, right: DataFrame, keys: list[str], rows: str, total: int) -> DataFrame:
    """left with the columns of right, which has each key once and in ``rows`` how many rows of left have it.  Keys of more than
    1 / 100,000 of left's ``total`` rows (and 2**17) are broadcast, so none is brought together in one task, and at most
    100,000 are."""
    many = max(1 << 17, total // 100_000)
    plain = right.drop(rows)
    hot = F.broadcast(plain.join(right.where(F.col(rows) > many).select(*keys), keys, "left_semi")) if total > many else None
    if hot is None:
        return left.join(plain, keys)
    cold = left.join(F.broadcast(right.where(F.col(rows) > many).select(*keys)), keys, "left_anti")
    return left.join(hot, keys).unionByName(cold.join(plain, keys))


def chunk_count(docs: DataFrame, text: str = "text", chunk_bytes: int = CHUNK_BYTES) -> int:
    """Chunks of about chunk_bytes of text, less where that would leave cores idle; one aggregation
    over the table."""
    size = docs.agg(F.sum(F.octet_length(text) + 32)).first()[0] or 0
    few = min(docs.sparkSession.sparkContext.defaultParallelism, -(-size // (1 << 18)))
    return int(max(1, few, -(-size // chunk_bytes)))


def chunked(docs: DataFrame, chunks: int, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(chunk, id, text), to be grouped by chunk; null ids are kept out by the callers."""
    return docs.select(
        F.pmod(F.xxhash64(F.col(id_col).cast("long"), F.lit(7)), F.lit(chunks)).cast("int").alias("chunk"),
        F.col(id_col).cast("long").alias("id"),
        F.col(text).cast("string").alias("text"),
    )


def range_of(keys: np.ndarray, ranges: int) -> np.ndarray:
    """Key ranges by the high 32 bits, so that sorted keys have sorted ranges."""
    return (((keys >> np.uint64(32)) * np.uint64(ranges)) >> np.uint64(32)).astype(np.int32)


def cut(keys: np.ndarray, ranges: int) -> Iterator[tuple[int, slice]]:
    """Slices of sorted keys by range."""
    if len(keys):
        at = range_of(keys, ranges)
        edge = np.concatenate(([0], np.flatnonzero(np.diff(at)) + 1, [len(keys)]))
        for a, b in zip(edge[:-1], edge[1:], strict=True):
            yield int(at[a]), slice(a, b)


def pack(rows: list[tuple]) -> pa.Table:
    kinds = (pa.int32(), pa.int32(), pa.int32(), pa.binary(), pa.binary())
    columns = list(zip(*rows, strict=True)) if rows else [[]] * 5
    return pa.table({n: pa.array(c, k) for n, c, k in zip(("range", "chunk", "level", "keys", "extra"), columns, kinds, strict=True)})


def ask(docs: DataFrame, keyed: Callable[[pa.Table], tuple[np.ndarray, np.ndarray | None]], ranges: int, level: int, answers: DataFrame | None = None, known: Callable | None = None) -> DataFrame:
    """Requests of every chunk.  keyed(table[, answer keys]) gives sorted distinct keys and what goes with each."""

    def rows(chunk: int, keys: np.ndarray, extra: np.ndarray | None) -> pa.Table:
        return pack([(r, chunk, level, keys[s].tobytes(), None if extra is None else extra[s].tobytes()) for r, s in cut(keys, ranges)])

    if answers is None:
        def first(table: pa.Table) -> pa.Table:
            return rows(table["chunk"][0].as_py(), *keyed(table))

        return docs.groupBy("chunk").applyInArrow(first, ASK)

    def later(table: pa.Table, answer: pa.Table) -> pa.Table:
        if not table.num_rows:
            return pack([])
        return rows(table["chunk"][0].as_py(), *keyed(table, joined(answer)))

    return docs.groupBy("chunk").cogroup(answers.groupBy("chunk")).applyInArrow(later, ASK)


def joined(answer: pa.Table, column: str = "keys", kind: type = np.uint64) -> np.ndarray:
    """The keys of all of a chunk's answers, sorted: ranges ascend with the keys."""
    order = np.argsort(answer["range"].to_numpy(), kind="stable")
    blobs = answer[column].to_pylist()
    return np.concatenate([np.zeros(0, kind), *(np.frombuffer(blobs[i], kind) for i in order)])


def reply(requests: DataFrame, judge: Callable[[np.ndarray, np.ndarray, list, int], list[tuple[np.ndarray, np.ndarray | None]]]) -> DataFrame:
    """Answers of every key range.  judge(keys, which chunk's request each is from, extras, number of
    requests) gives, for each request, the keys that the chunk hears about and what goes with them."""

    def of_range(table: pa.Table) -> pa.Table:
        asked = [np.frombuffer(b, np.uint64) for b in table["keys"].to_pylist()]
        source = np.repeat(np.arange(len(asked)), [len(x) for x in asked])
        told = judge(np.concatenate(asked), source, table["extra"].to_pylist(), len(asked))
        r, level = table["range"][0].as_py(), table["level"][0].as_py()
        return pack([(r, c, level, k.tobytes(), None if e is None else e.tobytes()) for c, (k, e) in zip(table["chunk"].to_pylist(), told, strict=True) if len(k)])

    return requests.groupBy("range").applyInArrow(of_range, ASK)


def squeeze(keys: np.ndarray) -> bytes:
    """Sorted distinct keys as a first value and the byte planes of the differences, which the
    shuffle's own compression shrinks to little more than their entropy."""
    if not len(keys):
        return b""
    gap = np.diff(keys)
    wide = 8 if len(gap) and int(gap.max()) >> 32 else 4
    planes = gap.astype(f"<u{wide}").view(np.uint8).reshape(-1, wide).T
    return keys[:1].tobytes() + bytes([wide]) + np.ascontiguousarray(planes).tobytes()


def expand(blob: bytes) -> np.ndarray:
    if not blob:
        return np.zeros(0, np.uint64)
    wide = blob[8]
    planes = np.frombuffer(blob, np.uint8, offset=9).reshape(wide, -1)
    gap = np.ascontiguousarray(planes.T).view(f"<u{wide}").ravel().astype(np.uint64)
    return np.cumsum(np.concatenate((np.frombuffer(blob, np.uint64, 1), gap)), dtype=np.uint64)
