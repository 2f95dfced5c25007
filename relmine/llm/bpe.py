"""Byte-level BPE over whole texts, by overlapping chunks.

A text is cut into chunks of ``CHUNK`` characters that reach ``OVERLAP`` into the next one, and every chunk is
pre-tokenised whole and by itself.  A chunk starts at an arbitrary place, so its first pre-tokens may be
wrong; they are right again from the first end of a pre-token that both chunks see between a character that is
not white space and one that is (no pre-token of the pattern holds such a change, and a match depends on
nothing before it).  The text is cut there, and the pieces between such places are encoded one by one.  Where an
overlap shows no such place, the chunks stay one piece, so the result never depends on sizes.

Texts of more than ``GROUP`` chunks are dealt to tasks by groups of chunks, each with an overlap into the next
group; a group encodes its pieces, and hands on only the text at a seam where nothing resynchronises.  Shorter texts have
all their chunks in one task.

Null texts count as empty: no ids.  Rows that repeat an id and text are encoded each.  Decoding
concatenates the ids' bytes, which may be cut inside a character when ids are; it returns bytes.  An empty table gives
an empty table; other columns of docs don't matter.
"""

from __future__ import annotations

import base64
from collections.abc import Callable
from hashlib import sha256

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmine.llm import exchange, vec

CHUNK, OVERLAP, GROUP = 1 << 12, 1 << 8, 16
#: Ids turned to text and bytes together for digests.
DIGEST = 1 << 14
_loaded: dict = {}


def coder(path: str, pattern: str):
    """The encoder for a rank file, loaded once in each worker process."""
    if (path, pattern) not in _loaded:
        import tiktoken

        with open(path, "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in lines if line.strip())}
        _loaded[path, pattern] = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
    return _loaded[path, pattern]


def _finder(pattern: str):
    if pattern not in _loaded:
        import regex

        _loaded[pattern] = regex.compile(pattern)
    return _loaded[pattern]


def token_ends(text: str, begin: int, end: int, pattern: str) -> np.ndarray:
    """Where the pre-tokens of the chunk text[begin:end] end, but for the chunk's own end."""
    own = text[begin:end]
    tokens = _finder(pattern).findall(own)
    ends = np.fromiter(map(len, tokens), np.int64, len(tokens)).cumsum()
    if len(ends) and ends[-1] != len(own):  # a pattern that leaves characters out
        ends = np.array([m.end() for m in _finder(pattern).finditer(own)])
    return begin + ends[(ends > 0) & (ends < len(own))]


def settled(text: str, ends: np.ndarray, low: int, high: int) -> list[int]:
    """The ends from low to high that stand before white space and behind something else."""
    return [x for x in ends[slice(*np.searchsorted(ends, (low, high)))].tolist() if text[x].isspace() and not text[x - 1].isspace()]


def seams(text: str, pattern: str, chunk: int = CHUNK, overlap: int = OVERLAP) -> tuple[list[np.ndarray], list[int]]:
    """Ends of the pre-tokens of every chunk, and the first settled place that neighbouring chunks agree on in each overlap."""
    found, cuts = [], []
    for begin in range(0, max(len(text), 1), chunk):
        own = token_ends(text, begin, min(len(text), begin + chunk + overlap), pattern)
        if found:
            both = set(settled(text, found[-1], begin, begin + overlap)).intersection(settled(text, own, begin, begin + overlap))
            cuts += [min(both)] if both else []
        found.append(own)
    return found, cuts


def encode_part(text: str, core: int, first: bool, last: bool, encode: Callable[[str], np.ndarray], pattern: str, chunk: int = CHUNK, overlap: int = OVERLAP) -> tuple[np.ndarray, str, str, bool]:
    """Ids of a group of chunks, of ``core`` characters and an overlap, and what it can't settle by itself: the text before
    its first and behind its last settled place, and whether it has no such place at all."""
    if first and last and len(text) <= chunk:
        return encode(text), "", "", False
    found, cuts = seams(text, pattern, chunk, overlap)
    within = lambda low, high: sorted({x for own in found for x in settled(text, own, low, high)})
    begins = 0 if first else next(iter(within(1, overlap) or within(overlap, core)), None)
    ends = len(text) if last else next(iter(within(core + 1, core + overlap)), None)
    if begins is None:  # up to the next group's first settled place, if both see one, the text goes on as it is
        return np.zeros(0, np.int32), text[: core if ends is None or last else ends], "", ends is None or last
    front = "" if begins < overlap else text[:begins]
    start, stop, rest = begins, ends, ""
    if stop is None:
        stop = max([start, *within(start, core + 1)])
        rest = text[stop:core]
    edge = [start, *(x for x in cuts if start < x < stop), stop]
    return np.concatenate([np.zeros(0, np.int32), *(encode(text[a:b]) for a, b in zip(edge[:-1], edge[1:], strict=True))]).astype(np.int32), front, rest, False


def _library(path: str, pattern: str) -> Callable[[str], np.ndarray]:
    enc = coder(path, pattern)
    return lambda text: enc.encode_to_numpy(text, disallowed_special=()).astype(np.int32)


def encode_text(text: str | None, path: str, pattern: str, chunk: int = CHUNK, overlap: int = OVERLAP) -> np.ndarray:
    """Ids of a text by its chunks, in this process."""
    return encode_part(text or "", len(text or ""), True, True, _library(path, pattern), pattern, chunk, overlap)[0]


def join_parts(parts: list[tuple[np.ndarray, str, str, bool]], encode: Callable[[str], np.ndarray]) -> np.ndarray:
    """Ids of a text from those of its groups, in order; text that no group could settle is encoded here."""
    out, pending = [np.zeros(0, np.int32)], ""
    for ids, front, rest, through in parts:
        pending += front
        if not through:
            out += [encode(pending), ids] if pending else [ids]
            pending = rest
    return np.concatenate([*out, encode(pending)] if pending else out).astype(np.int32)


def _lists(ids: list[np.ndarray]) -> pa.Array:
    ends = np.concatenate(([0], np.cumsum([len(x) for x in ids]))).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([np.zeros(0, np.int32), *ids]), pa.int32()))


_PARTS = "id long, key binary, place int, copies long, core int, last boolean, text string"
_DONE = "id long, key binary, place int, copies long, ids binary, front string, rest string, through boolean"


def _dealt(rows: DataFrame, size: int, overlap: int) -> DataFrame:
    """Groups of chunks of every text (_PARTS), each once for a task that has the row, and how often it has it (place -1)."""
    names = [x.split()[0] for x in _PARTS.split(", ")]
    kinds = [pa.int64(), pa.binary(), pa.int32(), pa.int64(), pa.int32(), pa.bool_(), pa.string()]
    table = lambda own: pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*own, strict=True), kinds, strict=True)], names)

    def run(batches):
        copies: dict[tuple, int] = {}
        for b in batches:
            for i, cell in zip(b["id"].to_pylist(), b["text"], strict=True):
                text = cell.as_py()
                key = (i, sha256(text.encode()).digest()[:16])
                copies[key] = copies.get(key, 0) + 1
                if copies[key] == 1:
                    for at in range(0, len(text), size):
                        yield table([(*key, at // size, 0, min(size, len(text) - at), at + size >= len(text), text[at : at + size + overlap])])
        if copies:
            yield table([(*key, -1, n, 0, True, "") for key, n in copies.items()])

    return rows.mapInArrow(run, _PARTS)


def _encode_long(rows: DataFrame, path: str, pattern: str, chunk: int, overlap: int, group: int) -> DataFrame:
    names = [x.split()[0] for x in _DONE.split(", ")]
    kinds = [pa.int64(), pa.binary(), pa.int32(), pa.int64(), pa.binary(), pa.string(), pa.string(), pa.bool_()]

    def run(batches):
        for b in batches:
            encode = _library(path, pattern)
            for i, key, place, copies, core, last, text in zip(*(b[c] for c in b.schema.names), strict=True):
                text, at = text.as_py(), place.as_py()
                ids, front, rest, through = encode_part(text, core.as_py(), at == 0, last.as_py(), encode, pattern, chunk, overlap) if at >= 0 else (np.zeros(0, np.int32), "", "", False)
                own = (i.as_py(), key.as_py(), at, copies.as_py(), ids.tobytes(), front, rest, through)
                yield pa.RecordBatch.from_arrays([pa.array([c], k) for c, k in zip(own, kinds, strict=True)], names)

    def joined(table: pa.Table) -> pa.Table:
        own = {}
        for r in table.select(["place", "ids", "front", "rest", "through"]).to_pylist():
            own.setdefault(r["place"], (np.frombuffer(r["ids"], np.int32), r["front"], r["rest"], r["through"]))
        copies = sum(table["copies"].to_pylist())
        ids = join_parts([own[p] for p in sorted(own) if p >= 0], _library(path, pattern))
        return pa.table({"id": pa.array([table["id"][0].as_py()] * copies, pa.int64()), "ids": _lists([ids] * copies)})

    parts = _dealt(rows, group * chunk, overlap)
    done = parts.repartition("id", "key", "place").mapInArrow(run, _DONE)
    return done.groupBy("id", "key").applyInArrow(joined, "id long, ids array<int>")


def encode(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text: str = "text", chunk: int = CHUNK, overlap: int = OVERLAP, group: int = GROUP) -> DataFrame:
    """(id, ids array<int>) for every row of docs."""

    def run(batches):
        for b in batches:
            encode = _library(path, pattern)
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                ids = [encode_part(t or "", len(t or ""), True, True, encode, pattern, chunk, overlap)[0] for t in part["text"].to_pylist()]
                yield pa.RecordBatch.from_arrays([part["id"], _lists(ids)], ["id", "ids"])
            vec.give_back()

    exchange.bound_batches(docs.sparkSession)
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text).cast("string").alias("text"))
    long = F.coalesce(F.octet_length("text") > group * chunk, F.lit(False))
    found = rows.where(~long).mapInArrow(run, "id long, ids array<int>").union(_encode_long(rows.where(long), path, pattern, chunk, overlap, group))
    return found.withColumnRenamed("id", id_col)


def decode(tokens: DataFrame, path: str, pattern: str, id_col: str = "doc_id", ids: str = "ids") -> DataFrame:
    """(id, decoded binary): the bytes of the ids one after another."""

    def run(batches):
        for b in batches:
            enc = coder(path, pattern)
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                raw = [enc.decode_bytes(x or []) for x in part["ids"].to_pylist()]
                yield pa.RecordBatch.from_arrays([part["id"], pa.array(raw, pa.binary())], ["id", "decoded"])

    rows = tokens.select(F.col(id_col).alias("id"), F.col(ids).alias("ids"))
    return rows.mapInArrow(run, "id long, decoded binary").withColumnRenamed("id", id_col)


def digest(ids: np.ndarray, enc, names: list[str]) -> tuple[int, str, str]:
    """Number of ids, hash of them as text, hash of the bytes they stand for; a block at a time."""
    said, raw = sha256(), sha256()
    for at in range(0, len(ids), DIGEST):
        own = ids[at : at + DIGEST].tolist()
        said.update((" " * (at > 0) + " ".join(map(names.__getitem__, own))).encode())
        raw.update(enc.decode_bytes(own))
    return len(ids), said.hexdigest(), raw.hexdigest()


def digests(tokens: DataFrame, path: str, pattern: str, id_col: str = "doc_id", ids: str = "ids") -> DataFrame:
    """(id, n_tokens, ids_sha256, decoded_sha256) of encoded rows, in one pass over the ids."""
    kinds = (pa.int64(), pa.int64(), pa.string(), pa.string())

    def run(batches):
        for b in batches:
            enc = coder(path, pattern)
            names = _loaded.setdefault("names", [])
            names.extend(str(i) for i in range(len(names), enc.max_token_value + 1))
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                rows = [(i, *digest(x.values.to_numpy() if x.is_valid else np.zeros(0, np.int32), enc, names)) for i, x in zip(part["id"].to_pylist(), part["ids"], strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], ["id", "n_tokens", "ids_sha256", "decoded_sha256"])
            vec.give_back()

    rows = tokens.select(F.col(id_col).alias("id"), F.col(ids).alias("ids"))
    return rows.mapInArrow(run, "id long, n_tokens long, ids_sha256 string, decoded_sha256 string").withColumnRenamed("id", id_col)
