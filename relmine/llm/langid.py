"""Language proportions of mixed texts by expectation-maximisation.

Training counts hashed byte n-grams of lower-cased letters for each language over every labelled
text; counts are added up in blocks, so no task or driver holds more than one table of
``languages * buckets``.  A text is a mixture: every word comes from one language, with that
language's n-gram likelihood.  EM estimates the proportions for nested language sets (by the
proportions of the full set), and the set with the best likelihood minus ``penalty * size * log(words)``
is taken; its largest language is the prediction, that proportion the score.

A null text, or one without a letter, gives ``und`` with score 0, as does everything where
nothing was learned.  Ties go to the language that sorts first.  Texts count whole, however long.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmine.llm import vec

BUCKETS, BLOCKS, ORDERS = 1 << 16, 16, (2, 3, 4)
#: Most languages of a model: its size, and so the broadcast, is bounded by this.
MOST_LANGUAGES = 256
_LETTERS = np.arange(256, dtype=np.uint8)
_LETTERS[65:91] += 32
_LETTERS[[b for b in range(128) if not chr(b).isalpha()]] = 32


@dataclass(frozen=True)
class Model:
    names: tuple[str, ...]
    table: np.ndarray  # (buckets, languages), log-likelihoods


def _units(texts: list[bytes | None]) -> tuple[list[np.ndarray], np.ndarray, np.ndarray, np.ndarray]:
    """For each order the n-grams' buckets in text order, the first n-gram of every word, the text of
    every word, and the number of words of every text."""
    raw = np.frombuffer(b"   " + b"   ".join(t or b"" for t in texts) + b"     ", np.uint8)
    sizes = np.fromiter((len(t or b"") + 3 for t in texts), np.int64, len(texts))
    low = _LETTERS[raw]
    letter = low != 32
    start = np.flatnonzero(letter[1:] & ~letter[:-1]) + 1
    doc = np.searchsorted(np.cumsum(sizes) + 3, start, side="right")
    word = np.cumsum(letter & ~np.concatenate(([False], letter[:-1]))) - 1
    x = low.astype(np.uint32)
    begins = np.flatnonzero(letter[: len(x) - 5] | letter[1 : len(x) - 4])  # with the space before a word
    of = np.where(letter[begins], word[begins], word[begins + 1])
    first = np.flatnonzero(np.concatenate(([True], of[1:] != of[:-1]))) if len(of) else of
    keys = []
    for n in ORDERS:
        h = np.full(len(begins), n, np.uint32)
        for j in range(n):
            h = h * np.uint32(16777619) + x[begins + j]
        h ^= h >> np.uint32(15)
        h *= np.uint32(0x85EBCA6B)
        keys.append(h >> np.uint32(16))
    return keys, first, doc, np.bincount(doc, minlength=len(texts))


def train(docs: DataFrame, text: str = "text", lang: str = "lang") -> Model:
    """Count all rows whose language isn't null."""

    def count(batches):
        total: dict[str, np.ndarray] = {}
        for b in batches:
            langs = np.array(b["lang"].to_pylist(), object)
            texts = vec.byte_list(b["text"])
            for name in sorted(set(langs.tolist())):
                own = [texts[i] for i in np.flatnonzero(langs == name)]
                for s in vec.parts(own):
                    total.setdefault(name, np.zeros(BUCKETS, np.int64))
                    total[name] += sum(np.bincount(x, minlength=BUCKETS) for x in _units(own[s])[0])
        names, blocks, counts = [], [], []
        for name, c in total.items():
            for i, part in enumerate(np.split(c, BLOCKS)):
                names.append(name)
                blocks.append(i)
                counts.append(part.tobytes())
        yield pa.RecordBatch.from_arrays([pa.array(names, pa.string()), pa.array(blocks, pa.int32()), pa.array(counts, pa.binary())], ["lang", "block", "counts"])

    def add(table: pa.Table) -> pa.Table:
        total = sum(np.frombuffer(x, np.int64) for x in table["counts"].to_pylist())
        return table.slice(0, 1).set_column(2, "counts", pa.array([total.tobytes()], pa.binary()))

    schema = "lang string, block int, counts binary"
    rows = docs.where(F.col(lang).isNotNull()).select(F.col(lang).cast("string").alias("lang"), F.col(text).cast("string").alias("text"))
    found = rows.mapInArrow(count, schema).groupBy("lang", "block").applyInArrow(add, schema).limit(MOST_LANGUAGES * BLOCKS + 1).collect()
    names = tuple(sorted({r.lang for r in found}))
    if len(names) > MOST_LANGUAGES:
        raise ValueError(f"more than {MOST_LANGUAGES} languages: label values that name languages are expected")
    counts = np.zeros((BUCKETS, len(names)))
    for r in found:
        at = r.block * (BUCKETS // BLOCKS)
        counts[at : at + BUCKETS // BLOCKS, names.index(r.lang)] = np.frombuffer(r.counts, np.int64)
    table = np.log((counts + 0.5) / (counts.sum(0) + 0.5 * BUCKETS)) / len(ORDERS)
    return Model(names, table.astype(np.float32))


def _mixture(like: np.ndarray, doc: np.ndarray, n: np.ndarray, used: np.ndarray, rounds: int) -> tuple[np.ndarray, np.ndarray]:
    """Proportions and log-likelihood of each text; used marks the languages a text may have."""
    edge = np.concatenate(([0], np.cumsum(n)[:-1]))
    share = (used / used.sum(1, keepdims=True)).astype(np.float32)
    for _ in range(rounds):
        part = like * share[doc]
        part /= part.sum(1, keepdims=True)
        share = np.add.reduceat(part, edge, axis=0) / n[:, None].astype(np.float32)
    fit = np.log((like * share[doc]).sum(1).astype(np.float64) + 1e-300)
    return share, np.add.reduceat(fit, edge)


def infer(texts: list[bytes | None], model: Model, penalty: float = 0.5, rounds: int = 8) -> tuple[np.ndarray, np.ndarray]:
    """Proportions (texts x languages, after the choice of the language set) and the number of words."""
    keys, first, doc, n = _units(texts)
    k = len(model.names)
    out = np.zeros((len(texts), k))
    full = np.flatnonzero(n)
    if not len(full) or not k:
        return out, n
    log = model.table.take(keys[0], axis=0)
    for more in keys[1:]:
        log += model.table.take(more, axis=0)
    log = np.add.reduceat(log, first, axis=0)
    like = np.maximum(np.exp(log - log.max(1, keepdims=True)), 1e-30).astype(np.float32)
    doc = (np.cumsum(n > 0) - 1)[doc]
    n_full = n[full]
    share, _ = _mixture(like, doc, n_full, np.ones((len(full), k)), rounds)
    order = np.argsort(-share, axis=1, kind="stable")
    rank = np.argsort(order, axis=1, kind="stable")
    best, best_fit = None, None
    open_ = np.ones(len(full), bool)
    for size in range(1, k + 1):
        rows = np.flatnonzero(open_)
        if not len(rows):
            break
        pick = open_[doc]
        remap = (np.cumsum(open_) - 1)[doc[pick]]
        got, fit = _mixture(like[pick], remap, n_full[rows], (rank[rows] < size).astype(float), rounds if size > 1 else 1)
        fit = fit - penalty * size * np.log(n_full[rows] + 1.0)
        if best is None:
            best, best_fit = got, fit
        else:
            better = fit > best_fit[rows]
            best[rows[better]], best_fit[rows[better]] = got[better], fit[better]
            open_[rows[~better]] = False  # the nested sets only grow from here
    out[full] = best
    return out, n


def has_letter(column) -> F.Column:
    return F.coalesce(column.rlike(r"\p{L}"), F.lit(False))


def predict(docs: DataFrame, model: Model, id_col: str = "doc_id", text: str = "text", penalty: float = 0.5) -> DataFrame:
    """(id, lang_pred, score, n_langs, mixture): mixture lists the chosen languages with their proportions."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        m = shared.value
        for b in batches:
            texts = vec.byte_list(b["text"])
            ok = np.array(b["letters"].to_pylist(), bool)
            for s in vec.parts(texts, 1 << 20):
                share, _ = infer(texts[s], m, penalty)
                share[~ok[s]] = 0
                best = share.argmax(1) if share.shape[1] else np.zeros(len(share), int)
                score = share.max(1) if share.shape[1] else np.zeros(len(share))
                rows = range(len(share))
                names = [m.names[best[i]] if score[i] > 0 else (m.names[0] if m.names and ok[s][i] else "und") for i in rows]
                said = [" ".join(f"{m.names[j]}:{share[i, j]:.4f}" for j in np.argsort(-share[i], kind="stable") if share[i, j] > 1e-4) for i in rows]
                yield pa.RecordBatch.from_arrays([b["id"].slice(s.start, len(share)), pa.array(names), pa.array(np.minimum(score, 1.0)), pa.array([int((share[i] > 1e-4).sum()) for i in rows], pa.int32()), pa.array(said)], ["id", "lang_pred", "score", "n_langs", "mixture"])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text).cast("string").alias("text"), has_letter(F.col(text)).alias("letters"))
    return rows.mapInArrow(run, "id long, lang_pred string, score double, n_langs int, mixture string").withColumnRenamed("id", id_col)
