"""Substring deduplication by level-wise doubling.

A window is ``width`` consecutive words of one text.  A word goes if a window that covers it
also starts in a text with a smaller id.  Windows are found by levels of doubling length: at
length 4 each window stands on one sub-window, the one of least hash among its 4-word
sub-windows, so that equal windows stand on equal sub-windows while texts send about a fifth
of their positions; only windows whose sub-window occurs in two or more texts are extended to
8 words (a fixed sub-window that covers the first), and those repeated there to the full width.

Keys are 64-bit hashes; the number of false repeats to expect is below n**2 / 2**64 for n
windows that survive level 8.

Nulls and texts under ``width`` words lose nothing; equal texts all but the smallest id lose
every word; rows with a null id are returned unchanged in count and lose nothing.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmine.llm import exchange, vec

BASE = 4


def _least(v: np.ndarray, span: int) -> np.ndarray:
    """For each i, the leftmost position of the least of v[i : i + span]."""
    best, at, have = v, np.arange(len(v)), 1
    while have < span:
        step = min(have, span - have)
        left, right = best[:-step], best[step:]
        later = right < left
        best = np.where(later, right, left)
        at = np.where(later, at[step:], at[:-step])
        have += step
    return at


class _Chunk:
    """Windows of a chunk's texts, in slices."""

    def __init__(self, table: pa.Table, width: int):
        self.ids = table["id"].to_numpy()
        self.texts = vec.byte_list(table["text"])
        self.width = width

    def slices(self):
        for s in vec.parts(self.texts):
            w = vec.Words(self.texts[s])
            n = len(w.h) - self.width + 1
            keep = np.flatnonzero(np.arange(self.width, len(w.h) + 1) <= w.limit()[: max(n, 0)]) if n > 0 else np.zeros(0, np.int64)
            yield w, keep, s

    def keys(self, w: vec.Words, starts: np.ndarray, level: int) -> np.ndarray:
        if not len(starts):
            return np.zeros(0, vec.U)
        if level >= self.width:
            return vec.grams(w.h, self.width)[starts]
        small = min(BASE, self.width)
        h = vec.grams(w.h, small)
        at = _least(h, self.width - small + 1)[starts]
        if level <= small:
            return h[at]
        return vec.grams(w.h, level)[starts + np.minimum(at - starts, self.width - level)]

    def owners(self, w: vec.Words, starts: np.ndarray, s: slice) -> np.ndarray:
        return self.ids[s][w.owner()[starts]]


def _within(keys: np.ndarray, known: np.ndarray) -> np.ndarray:
    if not len(known):
        return np.zeros(len(keys), bool)
    return known[np.minimum(np.searchsorted(known, keys), len(known) - 1)] == keys


def _first_ids(keys: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted distinct keys, the least and the greatest id of each."""
    if not len(keys):
        return keys, ids, ids
    order = np.argsort(keys, kind="stable")
    keys, ids = keys[order], ids[order]
    edge = np.concatenate(([0], np.flatnonzero(np.diff(keys)) + 1))
    return keys[edge], np.minimum.reduceat(ids, edge), np.maximum.reduceat(ids, edge)


def repeated_spans(docs: DataFrame, width: int = 13, id_col: str = "doc_id", text: str = "text") -> tuple[DataFrame, DataFrame]:
    """The documents in chunks, and for each chunk the windows it must drop: those that start in a
    smaller id of another chunk (what repeats inside a chunk, the chunk itself sees)."""
    whole = docs.where(F.col(id_col).isNotNull())
    chunks = exchange.chunk_count(whole, text)
    laid = exchange.chunked(whole, chunks, id_col, text)
    levels = [x for x in (BASE, 2 * BASE, 4 * BASE, 8 * BASE, 16 * BASE) if x < width]

    def request(level: int, before: int | None):
        def keyed(table: pa.Table, known: np.ndarray | None = None):
            chunk, found, ids = _Chunk(table, width), [], []
            for w, starts, s in chunk.slices():
                if before is not None:
                    starts = starts[_within(chunk.keys(w, starts, before), known)]
                found.append(chunk.keys(w, starts, level))
                ids.append(chunk.owners(w, starts, s))
            keys, least, most = _first_ids(np.concatenate(found), np.concatenate(ids))
            return keys, least if level >= width else (least != most)

        return keyed

    def repeated(keys, source, extras, n):
        several = np.concatenate([np.frombuffer(x, bool) for x in extras])
        order = np.argsort(keys, kind="stable")
        at = keys[order]
        edge = np.concatenate(([0], np.flatnonzero(np.diff(at)) + 1, [len(at)]))
        many = (np.diff(edge) > 1) | np.logical_or.reduceat(several[order], edge[:-1])
        hit = np.empty(len(keys), bool)
        hit[order] = np.repeat(many, np.diff(edge))
        return [(keys[m], None) for m in (hit & (source == i) for i in range(n))]

    def earlier(keys, source, extras, n):
        ids = np.concatenate([np.frombuffer(x, np.int64) for x in extras])
        distinct, least, _ = _first_ids(keys, ids)
        hit = ids > least[np.searchsorted(distinct, keys)]
        return [(keys[m], None) for m in (hit & (source == i) for i in range(n))]

    answers, before = None, None
    for level in [*levels, width]:
        asked = exchange.ask(laid, request(level, before), chunks, level, answers)
        answers = exchange.reply(asked, earlier if level >= width else repeated)
        before = level
    return laid, answers


def remove_repeats(docs: DataFrame, width: int = 13, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, n_words, n_removed, kept): kept has the remaining words joined by one space."""
    laid, answers = repeated_spans(docs, width, id_col, text)

    def strip(table: pa.Table, answer: pa.Table) -> pa.Table:
        out = {"doc_id": [], "n_words": [], "n_removed": [], "kept": []}
        if table.num_rows:
            chunk, known = _Chunk(table, width), exchange.joined(answer)
            kept = [(w, starts, s, chunk.keys(w, starts, width)) for w, starts, s in chunk.slices()]
            distinct, least, _ = _first_ids(np.concatenate([k for *_, k in kept]), np.concatenate([chunk.owners(w, st, s) for w, st, s, _ in kept]))
            for w, starts, s, keys in kept:
                gone = _within(keys, known)
                if len(keys):
                    gone |= chunk.owners(w, starts, s) > least[np.searchsorted(distinct, keys)]
                mark = np.zeros(len(w.h) + 1, np.int64)
                np.add.at(mark, starts[gone], 1)
                np.add.at(mark, starts[gone] + width, -1)
                drop = np.cumsum(mark[:-1]) > 0
                for i, (a, b) in enumerate(zip(w.ptr[:-1], w.ptr[1:], strict=True)):
                    words = (chunk.texts[s][i] or b"").split()
                    lost = int(drop[a:b].sum())
                    if lost:
                        words = [words[j] for j in np.flatnonzero(~drop[a:b])]
                    out["doc_id"].append(int(chunk.ids[s][i]))
                    out["n_words"].append(int(b - a))
                    out["n_removed"].append(lost)
                    out["kept"].append(b" ".join(words))
        return pa.table({"doc_id": pa.array(out["doc_id"], pa.int64()), "n_words": pa.array(out["n_words"], pa.int64()), "n_removed": pa.array(out["n_removed"], pa.int64()), "kept": pa.array(out["kept"], pa.binary()).cast(pa.string())})

    found = laid.groupBy("chunk").cogroup(answers.groupBy("chunk")).applyInArrow(strip, "doc_id long, n_words long, n_removed long, kept string")

    def nameless(batches):
        for b in batches:
            words = [(t or b"").split() for t in vec.byte_list(b["text"])]
            n = pa.array([len(x) for x in words], pa.int64())
            kept = pa.array([b" ".join(x) for x in words], pa.binary()).cast(pa.string())
            yield pa.RecordBatch.from_arrays([pa.nulls(len(words), pa.int64()), n, pa.array([0] * len(words), pa.int64()), kept], ["doc_id", "n_words", "n_removed", "kept"])

    rest = docs.where(F.col(id_col).isNull()).select(F.col(text).cast("string").alias("text"))
    return found.union(rest.mapInArrow(nameless, found.schema)).withColumnRenamed("doc_id", id_col)
