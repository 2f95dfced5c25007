"""Quality classifier from weak labels.

Overlapping heuristics vote good, bad or nothing on every text.  Expectation-maximisation over the counts of
vote patterns (at most 2**11 rows, from all texts) estimates how often each heuristic votes what
for good and for bad texts, and gives each pattern a posterior.  Defects rarely occur together, so
agreement alone would take a lone alarm for an error; alarms on good texts are held to FALSE_ALARM.  A linear scorer over hashed
features (byte shapes in threes, and bands of the rates the heuristics look at) is fitted to the posteriors of
a bounded sample (``most`` distinct rows whose ids hash least) and scores every text; ``keep`` is a score of
at least ``threshold``.

Empty, null and blank texts get no vote but one for bad (too few words).  Equal texts get equal
scores, whatever their ids are.  An empty table gives an empty result.  Of docs' columns those named quality_score
and keep are replaced, all others stay.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from relmine.llm import exchange, folds, vec

MOST, DIMENSIONS = 8_000, 2048
#: Frequent function words of four languages.
FUNCTION_WORDS = "the of and to in a is that it for was on with as be by this are from or an der die und das von zu mit den im für ist auf ein eine nicht als auch le la les de des et un une que qui dans pour par sur au pas avec ne el los las en una del por con para se su al lo es".split()
HEURISTICS = ("marks", "capitals", "repeats", "bars", "words", "function_words", "sentences", "word_length", "repeated_lines", "exclamations", "prose")
#: Bytes of text looked at together.
SLICE = 1 << 19
#: A heuristic that looks for a defect fires on at most this share of good texts.
FALSE_ALARM = 0.001


def rates(texts: list[bytes | None]) -> np.ndarray:
    """One row for each text: words, mark share, capital share, share of words equal to the one before,
    share of bars, function word share, share of words that end a sentence, bytes per word, share of
    repeated lines, exclamation marks per word."""
    w = vec.Words(texts)
    low = vec.Words(texts, lower=True, between=vec.NOT_LETTER)
    edge = np.concatenate(([1], 1 + np.cumsum([len(t or b"") + 1 for t in texts])))
    b = w.buf
    letter = ~vec.NOT_LETTER[b]
    upper = ((b >= 65) & (b <= 90)) | ((b >= 0x80) & (b <= 0x9E) & (np.concatenate(([0], b[:-1])) == 0xC3))
    mark = np.isin(b, np.frombuffer(b"*$%&#|!~^=<>{}[]\\@_+", np.uint8))
    letters = np.maximum(vec.per_text(letter, edge), 1)
    n = np.diff(w.ptr)
    words, plain = np.maximum(n, 1), np.maximum(np.diff(low.ptr), 1)
    same = np.zeros(len(w.h))
    same[1:] = (w.h[1:] == w.h[:-1]) & (w.owner()[1:] == w.owner()[:-1])
    bar = (w.end - w.start == 1) & (b[w.start] == 124)
    known = vec.isin(low.h, np.sort(vec.hash_words(FUNCTION_WORDS)))
    stop = np.isin(b[w.end - 1], np.frombuffer(b".?!", np.uint8))
    lines = np.zeros(len(texts))
    for i, t in enumerate(texts):
        if t and b"\n" in t:
            own = [x for x in t.split(b"\n") if x.strip()]
            lines[i] = 1 - len(set(own)) / max(1, len(own))
    return np.stack([
        n, vec.per_text(mark, edge) / letters, vec.per_text(upper, edge) / letters, vec.per_text(same, w.ptr) / words, vec.per_text(bar, w.ptr) / words,
        vec.per_text(known, low.ptr) / plain, vec.per_text(stop, w.ptr) / words, letters / words, lines, vec.per_text(b == 33, edge) / words,
    ], 1).astype(np.float64)


def votes(r: np.ndarray) -> np.ndarray:
    """Votes of each heuristic: -1 for a defect it looks for, 1 from the one that looks for prose, else 0."""
    n, marks, capitals, repeats, bars, function, stops, length, lines, shouts = r.T
    long = n >= 20
    bad = (
        marks > 0.1, capitals > 0.4, long & (repeats > 0.2), long & (bars > 0.1), n < 1, (n >= 50) & (function < 0.01),
        (n >= 100) & (stops == 0), (n > 0) & ((length < 1) | (length > 40)), long & (lines > 0.6), long & (shouts > 0.5),
    )
    prose = long & (function > 0.1) & (stops > 0.01) & (stops < 0.3)
    return np.stack([*(-x.astype(np.int8) for x in bad), prose.astype(np.int8)], 1)


@dataclass(frozen=True)
class LabelModel:
    """P(vote | class) for each heuristic, and the share of good texts."""

    table: np.ndarray  # class x heuristic x vote
    good: float

    def posterior(self, v: np.ndarray) -> np.ndarray:
        at = (v + 1).astype(np.int64)
        each = np.arange(v.shape[1])
        log = np.log(self.table[:, each, at]).sum(-1) + np.log([[1 - self.good], [self.good]])
        log -= log.max(0)
        p = np.exp(log)
        return p[1] / p.sum(0)

    def accuracies(self) -> list[tuple[str, float]]:
        """Of each heuristic's votes, the share that is right."""
        prior = np.array([1 - self.good, self.good])[:, None]
        right = (prior * np.stack([self.table[0, :, 0], self.table[1, :, 2]])).sum(0)
        cast = (prior[:, :, None] * self.table[:, :, [0, 2]]).sum((0, 2))
        return list(zip(HEURISTICS, (right / np.maximum(cast, 1e-12)).tolist(), strict=True))


def estimate(patterns: np.ndarray, counts: np.ndarray, rounds: int = 50, smooth: float = 0.5) -> LabelModel:
    """EM from the start "bad where any heuristic says so"."""
    if not len(patterns):
        k = len(HEURISTICS)
        return LabelModel(np.full((2, k, 3), 1 / 3), 0.5)
    p = np.where((patterns < 0).any(1), 0.05, 0.95)
    model = None
    for _ in range(rounds):
        weight = np.stack([counts * (1 - p), counts * p])
        table = np.stack([[np.bincount(patterns[:, j] + 1, w, 3) + smooth for j in range(patterns.shape[1])] for w in weight])
        table /= table.sum(-1, keepdims=True)
        alarm = np.minimum(table[1, :, 0], FALSE_ALARM)
        table[1, :, 1:] *= ((1 - alarm) / (1 - table[1, :, 0]))[:, None]
        table[1, :, 0] = alarm
        model = LabelModel(table, float((weight[1].sum() + 1) / (counts.sum() + 2)))
        new = model.posterior(patterns)
        if np.abs(new - p).max() < 1e-6:
            break
        p = new
    return model


# Shape of a byte: lower, upper, digit, white space and long characters as classes, marks as themselves.
_SHAPE = np.arange(256, dtype=np.uint32)
_SHAPE[97:123], _SHAPE[65:91], _SHAPE[48:58], _SHAPE[128:] = 97, 65, 48, 97
_SHAPE[[9, 11, 12, 13]] = 32
_BANDS = np.array([0.005, 0.02, 0.05, 0.1, 0.2, 0.4, 0.8])


def hashed(texts: list[bytes | None]) -> np.ndarray:
    """Unit rows of hashed features."""
    raw = np.frombuffer(b"".join((t or b"") + b"\n\n\n" for t in texts), np.uint8)
    x = _SHAPE[raw]
    three = ((x[:-2] * np.uint32(0x9E3779B1) ^ x[1:-1]) * np.uint32(0x85EBCA77) ^ x[2:]) * np.uint32(0xC2B2AE3D)
    key = (three >> np.uint32(32 - 11)).astype(np.int64)
    sizes = np.array([len(t or b"") + 1 for t in texts], np.int64)
    own = np.repeat(np.tile([True, False], len(texts)), np.stack([sizes, np.full(len(texts), 2)], 1).ravel())[: len(key)]  # no three bytes of two texts
    of = np.repeat(np.arange(len(texts)), sizes)
    out = np.bincount(of * DIMENSIONS + key[own], minlength=len(texts) * DIMENSIONS).reshape(len(texts), DIMENSIONS).astype(np.float32)
    out = np.sqrt(out / sizes[:, None])
    r = rates(texts)
    band = np.searchsorted(_BANDS, r[:, 1:])
    rows = np.arange(len(texts))
    for j in range(band.shape[1]):
        at = (vec.mix(np.uint64(1000 * (j + 1)) + band[:, j].astype(vec.U)) % vec.U(DIMENSIONS)).astype(np.int64)
        out[rows, at] += 0.5
    return out / np.maximum(np.linalg.norm(out, axis=1, keepdims=True), 1e-9)


def fit_linear(x: np.ndarray, p: np.ndarray, rounds: int = 300, rate: float = 0.05, decay: float = 1e-4) -> tuple[np.ndarray, float]:
    """Logistic regression on soft labels, both classes with equal weight, by Adam on all rows."""
    share = np.clip(p.mean(), 1e-3, 1 - 1e-3)
    weight = (p * 0.5 / share + (1 - p) * 0.5 / (1 - share)).astype(np.float32)
    w, m, v = (np.zeros(x.shape[1] + 1, np.float32) for _ in range(3))
    for t in range(1, rounds + 1):
        z = x @ w[:-1] + w[-1]
        g = weight * (1 / (1 + np.exp(-z)) - p).astype(np.float32) / len(p)
        grad = np.append(x.T @ g + decay * w[:-1], g.sum()).astype(np.float32)
        m, v = 0.9 * m + 0.1 * grad, 0.99 * v + 0.01 * grad**2
        w -= rate * 4 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.99**t)) + 1e-8)
    return w[:-1], float(w[-1])


@dataclass(frozen=True)
class Model:
    label: LabelModel
    weight: np.ndarray
    bias: float


def _texts(docs: DataFrame, id_col: str, text: str) -> DataFrame:
    exchange.bound_batches(docs.sparkSession)
    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text).cast("string").alias("text"))


def patterns(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(pattern, n): how many texts got each pattern of votes; counted before anything is moved."""

    def count(batches):
        total: dict[bytes, int] = {}
        for b in vec.sliced(batches):
            texts = vec.byte_list(b["text"])
            for s in vec.parts(texts, SLICE):
                for row in votes(rates(texts[s])):
                    total[row.tobytes()] = total.get(row.tobytes(), 0) + 1
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.binary()), pa.array(list(total.values()), pa.int64())], ["pattern", "n"])

    return _texts(docs, id_col, text).select("text").mapInArrow(count, "pattern binary, n long").groupBy("pattern").agg(F.sum("n").alias("n"))


def fit(docs: DataFrame, id_col: str = "doc_id", text: str = "text", most: int = MOST) -> Model:
    """Label model from all texts, scorer from at most ``most``.  The scorer is fitted in one task: the driver sees the
    patterns and the fitted weights, and no rows of the sample."""
    found = sorted((bytes(r.pattern), r.n) for r in patterns(docs, id_col, text).collect())  # at most 2**11 rows
    seen = np.array([np.frombuffer(k, np.int8) for k, _ in found], np.int8).reshape(len(found), len(HEURISTICS))
    label = estimate(seen, np.array([n for _, n in found], float))
    marked = _texts(docs, id_col, text).where("id is not null").withColumn("mark", F.xxhash64("text"))
    sample = folds.bounded(marked.select("id", "mark").distinct(), most, "id")

    def rows(batches):
        for b in vec.sliced(batches):
            texts = vec.byte_list(b["text"])
            for s in vec.parts(texts, SLICE):
                x, v = hashed(texts[s]).astype(np.float16), votes(rates(texts[s]))
                yield pa.RecordBatch.from_arrays([b["id"].slice(s.start, len(x)), pa.array([r.tobytes() for r in x], pa.binary()), pa.array([r.tobytes() for r in v], pa.binary())], ["id", "x", "v"])

    drawn = marked.join(F.broadcast(sample), ["id", "mark"]).dropDuplicates(["id", "mark"])  # at most ``most`` rows

    def fitted(batches):
        got = [r for b in batches for r in zip(*(c.to_pylist() for c in b.columns), strict=True)]
        if got:
            got.sort()
            x = np.empty((len(got), DIMENSIONS), np.float32)
            for i, r in enumerate(got):
                x[i] = np.frombuffer(r[1], np.float16)
            w, bias = fit_linear(x, label.posterior(np.array([np.frombuffer(r[2], np.int8) for r in got])))
            yield pa.RecordBatch.from_arrays([pa.array([w.tobytes()], pa.binary()), pa.array([bias])], ["weight", "bias"])
            del got, x
            vec.give_back()

    sampled = drawn.select("id", "text").mapInArrow(rows, "id long, x binary, v binary")
    told = sampled.repartition(1).mapInArrow(fitted, "weight binary, bias double").first()
    if told is None:
        return Model(label, np.zeros(DIMENSIONS, np.float32), 0.0)
    return Model(label, np.frombuffer(told.weight, np.float32), told.bias)


def score(docs: DataFrame, model: Model, text: str = "text", threshold: float = 0.4) -> DataFrame:
    """docs with quality_score and keep; columns of these names are replaced."""
    exchange.bound_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast((model.weight, model.bias))

    kept = docs.select(*[c for c in docs.columns if c not in ("quality_score", "keep")])
    place = kept.columns.index(text)

    def scored(batches):
        w, b = shared.value
        for batch in batches:
            for at in range(0, batch.num_rows, 128):
                part = batch.slice(at, 128)
                texts = vec.byte_list(part.column(place).cast(pa.string()))
                out = np.concatenate([1 / (1 + np.exp(-((hashed(texts[s]) * w).sum(1) + b))) for s in vec.parts(texts, 1 << 18)]).astype(np.float64)
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(out), pa.array(out >= threshold)], [*part.schema.names, "quality_score", "keep"])
            vec.give_back()

    schema = T.StructType([*kept.schema.fields, T.StructField("quality_score", T.DoubleType()), T.StructField("keep", T.BooleanType())])
    return kept.mapInArrow(scored, schema)
