"""Toxicity by gradient-boosted trees over dense features, with isotonic calibration.

Features are rates per word or byte: hits of a seed lexicon and of a lexicon learned from the
labelled sample (words by smoothed log-odds), hits near a second-person word, capitals,
punctuation, marks inside words.  While trees are fitted, each half of the sample sees the lexicon
of the other half, so a word never scores the texts that put it there.  A sixth of the sample
calibrates the trees.  The sample is bounded by ``most`` (labelled rows whose ids hash least);
lexicon and trees are bounded too, so what is sent to the workers does not grow with the corpus.

Empty and null texts get the score of their (zero) features.  Without labels of both kinds every
score is the share of toxic labels (0 without labels).  Rows that repeat an id are scored each; of those that
repeat id and text one is learned from.  An empty table gives an empty table; texts count whole, however long.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmine.llm import exchange, folds, vec

#: A small seed lexicon and second-person words of four languages.
SEED = "idiot moron stupid loser scum trash pathetic worthless disgusting clown dumb fool crap imbécile connard débile abruti idiota imbécil estúpido basura tonto dummkopf arschloch trottel abschaum".split()
YOU = "you your yours yourself u ur tu te toi ton ta tes vous votre vos usted ustedes ti tus vosotros du dich dir dein deine ihr euch euer".split()

MOST, BUCKETS, WORDS, NEAR = 20_000, 1 << 20, 4096, 5


@dataclass(frozen=True)
class Lexicon:
    bucket: np.ndarray  # sorted
    weight: np.ndarray


def _marks(words: vec.Words) -> tuple[np.ndarray, ...]:
    b = words.buf
    upper = ((b >= 65) & (b <= 90)) | ((b >= 0x80) & (b <= 0x9E) & (np.concatenate(([0], b[:-1])) == 0xC3))
    letter = ~vec.NOT_LETTER[b]
    digit = (b >= 48) & (b <= 57)
    mark = ~letter & ~digit & (b > 32)
    return upper, letter, digit, mark


def features(texts: list[bytes | None], lexicon: Lexicon) -> np.ndarray:
    """One row of rates for each text."""
    plain = vec.Words(texts, lower=True, between=vec.NOT_LETTER)
    raw = vec.Words(texts)
    upper, letter, digit, mark = _marks(raw)
    edge = np.concatenate(([1], 1 + np.cumsum([len(t or b"") + 1 for t in texts])))
    chars = np.maximum(vec.per_text(letter, edge), 1)
    n = np.maximum(np.diff(plain.ptr), 1)
    seed = vec.isin(plain.h, np.sort(vec.hash_words(SEED)))
    you = vec.isin(plain.h, np.sort(vec.hash_words(YOU)))
    at = np.searchsorted(lexicon.bucket, plain.h % vec.U(BUCKETS))
    known = len(lexicon.bucket) and lexicon.bucket[np.minimum(at, len(lexicon.bucket) - 1)] == plain.h % vec.U(BUCKETS)
    weight = np.where(known, lexicon.weight[np.minimum(at, len(lexicon.weight) - 1)], 0.0) if len(lexicon.bucket) else np.zeros(len(plain.h))
    hit = seed | (weight > 0)
    reach = np.concatenate(([0], np.cumsum(you)))
    i = np.arange(len(plain.h))
    low, high = np.maximum(i - NEAR, np.repeat(plain.ptr[:-1], np.diff(plain.ptr))), np.minimum(i + NEAR + 1, plain.limit())
    close = hit & (reach[high] > reach[low])
    of = raw.owner()
    total = lambda x: np.bincount(of, weights=x, minlength=len(texts))
    m = np.maximum(np.diff(raw.ptr), 1)
    size = raw.end - raw.start
    inside = np.concatenate(([0], np.cumsum(mark | digit)))
    letters = np.concatenate(([0], np.cumsum(letter)))
    body = np.maximum(raw.end - 1, raw.start + 1)
    broken = (inside[body] > inside[np.minimum(raw.start + 1, body)]) & (letters[raw.end] - letters[raw.start] >= 2)
    shout = vec.per_text(upper, edge)
    top = np.zeros(len(texts))
    np.maximum.at(top, plain.owner(), weight)
    columns = (
        vec.per_text(seed, plain.ptr), vec.per_text(seed, plain.ptr) / n, vec.per_text(weight > 0, plain.ptr), vec.per_text(weight > 0, plain.ptr) / n,
        vec.per_text(weight, plain.ptr), vec.per_text(weight, plain.ptr) / n, top, vec.per_text(close, plain.ptr), vec.per_text(you, plain.ptr) / n,
        shout / chars, vec.per_text(mark, edge) / chars, vec.per_text(digit, edge) / chars, vec.per_text(raw.buf == 33, edge) / chars,
        total(broken) / m, total(size) / m, np.log1p(np.diff(raw.ptr)),
    )
    return np.nan_to_num(np.stack(columns, 1).astype(np.float64))


@dataclass
class Trees:
    """Boosted trees of equal depth, as arrays: tree x node."""

    base: float
    feature: np.ndarray
    cut: np.ndarray
    leaf: np.ndarray

    def raw(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.base)
        rows = np.arange(len(x))
        for f, c, leaf in zip(self.feature, self.cut, self.leaf, strict=True):
            node = np.zeros(len(x), np.int64)
            for _ in range(int(np.log2(len(leaf)))):
                node = 2 * node + 1 + (x[rows, f[node]] > c[node])
            out += leaf[node - (len(leaf) - 1)]
        return out


def boost(x: np.ndarray, y: np.ndarray, trees: int = 60, depth: int = 3, rate: float = 0.2, bins: int = 64, smooth: float = 1.0) -> Trees:
    """Logistic boosting with second-order gains over quantile bins."""
    cuts = [np.unique(np.quantile(c, np.linspace(0, 1, bins + 1)[1:-1])) for c in x.T]
    cuts = [np.unique(np.concatenate((q, [0.0]))) for q in cuts]
    width = max(len(q) for q in cuts) + 1
    code = np.stack([np.searchsorted(q, c, side="left") for q, c in zip(cuts, x.T, strict=True)], 1)
    share = min(max(y.mean(), 1e-6), 1 - 1e-6)
    base = float(np.log(share / (1 - share)))
    score = np.full(len(y), base)
    all_f, all_c, all_leaf = [], [], []
    for _ in range(trees):
        p = 1 / (1 + np.exp(-score))
        g, h = y - p, p * (1 - p)
        node = np.zeros(len(y), np.int64)
        feature, cut = np.zeros((1 << depth) - 1, np.int64), np.full((1 << depth) - 1, np.inf)
        for level in range(depth):
            first, count = (1 << level) - 1, 1 << level
            best = np.full(count, 1e-6)
            place = np.zeros(count, np.int64)
            for j, q in enumerate(cuts):
                key = (node - first) * width + code[:, j]
                gs = np.bincount(key, g, count * width).reshape(count, width).cumsum(1)
                hs = np.bincount(key, h, count * width).reshape(count, width).cumsum(1)
                gt, ht = gs[:, -1:], hs[:, -1:]
                gain = gs**2 / (hs + smooth) + (gt - gs) ** 2 / (ht - hs + smooth) - gt**2 / (ht + smooth)
                gain = gain[:, : len(q)]
                at = gain.argmax(1)
                value = gain[np.arange(count), at]
                for k in np.flatnonzero(value > best + 1e-9):
                    best[k], feature[first + k], cut[first + k], place[k] = value[k], j, q[at[k]], at[k]
            own = node - first
            node = 2 * node + 1 + (x[np.arange(len(x)), feature[node]] > cut[node])
            del own, place
        leaf_at = node - ((1 << depth) - 1)
        top = np.bincount(leaf_at, g, 1 << depth)
        leaf = rate * top / (np.bincount(leaf_at, h, 1 << depth) + smooth)
        score += leaf[leaf_at]
        all_f.append(feature)
        all_c.append(cut)
        all_leaf.append(leaf)
    return Trees(base, np.array(all_f), np.array(all_c), np.array(all_leaf))


def isotonic(score: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pool adjacent violators: scores and the non-decreasing values fitted at them."""
    order = np.argsort(score, kind="stable")
    s, v = score[order], y[order].astype(float)
    at, first = np.unique(s, return_index=True)
    blocks: list[list[float]] = []
    for a, total, n in zip(at, np.add.reduceat(v, first), np.diff([*first, len(s)]), strict=True):
        blocks.append([total, n, a, a])
        while len(blocks) > 1 and blocks[-2][0] * blocks[-1][1] >= blocks[-1][0] * blocks[-2][1]:
            last = blocks.pop()
            blocks[-1] = [blocks[-1][0] + last[0], blocks[-1][1] + last[1], blocks[-1][2], last[3]]
    xs = np.array([e for b in blocks for e in (b[2], b[3])])
    ys = np.array([b[0] / b[1] for b in blocks for _ in (0, 1)])
    return xs, ys


@dataclass
class Model:
    lexicon: Lexicon
    trees: Trees | None
    xs: np.ndarray = field(default_factory=lambda: np.zeros(0))
    ys: np.ndarray = field(default_factory=lambda: np.zeros(0))
    share: float = 0.0

    def score(self, texts: list[bytes | None]) -> np.ndarray:
        if self.trees is None:
            return np.full(len(texts), self.share)
        return np.clip(np.interp(self.trees.raw(features(texts, self.lexicon)), self.xs, self.ys), 0.0, 1.0)


def _rows(docs: DataFrame, id_col: str, text: str) -> DataFrame:
    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text).cast("string").alias("text"))


def learn_lexicon(rows: DataFrame, words: int = WORDS, least: int = 3) -> Lexicon:
    """Words whose texts are toxic far more often than others, from (text, label): counts over hash
    buckets, each text counted once for a bucket."""

    def count(batches):
        counts = np.zeros((2, BUCKETS), np.int32)
        for b in batches:
            texts, label = vec.byte_list(b["text"]), np.array(b["label"].to_pylist(), np.int64)
            for s in vec.parts(texts):
                w = vec.Words(texts[s], lower=True, between=vec.NOT_LETTER)
                pair = np.unique(w.owner().astype(vec.U) * vec.U(BUCKETS) + w.h % vec.U(BUCKETS))
                of, key = (pair // vec.U(BUCKETS)).astype(np.int64), (pair % vec.U(BUCKETS)).astype(np.int64)
                for v in (0, 1):
                    counts[v] += np.bincount(key[label[s][of] == v], minlength=BUCKETS).astype(np.int32)
        at = np.flatnonzero(counts.any(0))
        for i in range(0, len(at), 50_000):
            own = at[i : i + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array(own.astype(np.int32)), pa.array(counts[0, own].astype(np.int64)), pa.array(counts[1, own].astype(np.int64))], ["bucket", "clean", "toxic"])

    n = {r.label: r.n for r in rows.groupBy("label").agg(F.count("*").alias("n")).collect()}
    if not n.get(0) or not n.get(1):
        return Lexicon(np.zeros(0, vec.U), np.zeros(0))
    odds = F.log((F.col("toxic") + 0.5) / (n[1] + 1)) - F.log((F.col("clean") + 0.5) / (n[0] + 1))
    found = rows.select("text", "label").mapInArrow(count, "bucket int, clean long, toxic long").groupBy("bucket").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic"))
    found = found.where(F.col("toxic") >= least).withColumn("odds", odds).where("odds > 1.5").orderBy(F.desc("odds"), "bucket").limit(words).collect()
    pairs = sorted((r.bucket, r.odds) for r in found)
    return Lexicon(np.array([p[0] for p in pairs], vec.U), np.array([p[1] for p in pairs]))


def fit(docs: DataFrame, labels: DataFrame, label: str = "toxic", id_col: str = "doc_id", text: str = "text", most: int = MOST) -> Model:
    """Learn from at most ``most`` labelled rows; labels holds (id, label 0 or 1)."""
    sample = folds.bounded(labels.where(F.col(label).isin(0, 1) & F.col(id_col).isNotNull()).groupBy(id_col).agg(F.max(label).alias(label)), most, id_col)
    sample = sample.select(F.col(id_col).cast("long").alias("id"), F.col(label).cast("int").alias("label"))
    met = _rows(docs, id_col, text).join(F.broadcast(sample), "id").withColumn("mark", F.xxhash64("text"))  # at most `most` pairs of numbers
    drawn = folds.bounded(met.select("id", "mark").distinct(), most, "id")  # more than one text of an id: still at most `most` rows
    exchange.ensure_checkpoint_dir(docs.sparkSession)
    rows = met.join(F.broadcast(drawn), ["id", "mark"]).dropDuplicates(["id", "mark"]).checkpoint()
    part = F.pmod(F.xxhash64("id", F.lit(3)), F.lit(6))
    lexicon, halves = learn_lexicon(rows), [learn_lexicon(rows.where(part % 2 == i)) for i in (1, 0)]

    def dense(batches):
        for b in batches:
            texts, own = vec.byte_list(b["text"]), np.array(b["part"].to_pylist(), np.int64) % 2
            for s in vec.parts(texts):
                x = np.where((own[s] == 0)[:, None], features(texts[s], halves[0]), features(texts[s], halves[1]))
                yield pa.RecordBatch.from_arrays([pa.array([r.tobytes() for r in x], pa.binary()), b["label"].slice(s.start, len(x)), b["part"].slice(s.start, len(x))], ["x", "label", "part"])

    found = rows.select("text", "label", part.cast("int").alias("part")).mapInArrow(dense, "x binary, label int, part int").collect()
    if not found:
        return Model(lexicon, None)
    found.sort(key=lambda r: (r.part, r.label, bytes(r.x)))
    x = np.array([np.frombuffer(r.x) for r in found]).reshape(len(found), -1)
    y, p = np.array([r.label for r in found], float), np.array([r.part for r in found])
    own, rest = p != 5, p == 5
    if len(set(y[own].tolist())) < 2 or len(set(y[rest].tolist())) < 2:
        return Model(lexicon, None, share=float(y.mean()) if len(y) else 0.0)
    trees = boost(x[own], y[own])
    xs, ys = isotonic(trees.raw(x[rest]), y[rest])
    return Model(lexicon, trees, xs, ys)


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, score) for every row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for b in batches:
            texts = vec.byte_list(b["text"])
            for s in vec.parts(texts):
                got = shared.value.score(texts[s])
                yield pa.RecordBatch.from_arrays([b["id"].slice(s.start, len(got)), pa.array(got, pa.float64())], ["id", "score"])

    return _rows(docs, id_col, text).mapInArrow(run, "id long, score double").withColumnRenamed("id", id_col)
