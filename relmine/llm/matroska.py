"""Matroska files in binary columns: reading elements and packets, and storing bytes as 8-bit sound.

The reader walks variable-length elements, descends into segments, clusters and block groups,
takes apart laced blocks (fixed, xiph and EBML lacing) and gives one row per packet with its
track, timestamp, byte range and flags, and the cue points.  Unknown sizes (all ones) reach to the
end of the parent or, for clusters, to the next element of the segment's level.  A file that is
null, empty, broken off or malformed yields the packets that are whole; nothing raises: reading ends at what is no
element, blocks outside a cluster and tracks beyond 31 bits are left out, numbers of more than 8 bytes count
as 0, timestamps are held to 64 bits, and parents are looked into 16 deep.  Rows that repeat an id are read each.
"""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import sha256

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Element ids of the format.
EBML, DOC_TYPE, SEGMENT, INFO, SCALE, DURATION = 0x1A45DFA3, 0x4282, 0x18538067, 0x1549A966, 0x2AD7B1, 0x4489
TRACKS, ENTRY, NUMBER, UID, KIND, CODEC, AUDIO, RATE, CHANNELS, DEPTH = 0x1654AE6B, 0xAE, 0xD7, 0x73C5, 0x83, 0x86, 0xE1, 0xB5, 0x9F, 0x6264
CLUSTER, TIME, SIMPLE, GROUP, BLOCK = 0x1F43B675, 0xE7, 0xA3, 0xA0, 0xA1
CUES, CUE, CUE_TIME, CUE_AT, CUE_TRACK, CUE_CLUSTER = 0x1C53BB6B, 0xBB, 0xB3, 0xB7, 0xF7, 0xF1
MUXER, WRITER, BLOCK_DURATION = 0x4D80, 0x5741, 0x9B
_PARENTS = {EBML, SEGMENT, INFO, TRACKS, ENTRY, AUDIO, CLUSTER, GROUP, CUES, CUE, CUE_AT}
_TOP = {INFO, TRACKS, CLUSTER, CUES, 0x114D9B74, 0x1254C367, 0x1043A770, 0x1941A469}
NO_LACE, XIPH, FIXED, EBML_LACE = 0, 1, 2, 3
#: Parents inside one another that are looked into.
DEEPEST = 16
_LEAST, _MOST = -(1 << 63), (1 << 63) - 1


def number(data: bytes, at: int, keep_marker: bool = False) -> tuple[int, int] | None:
    """(value, length) of the variable-length number at ``at``; value -1 for an unknown size."""
    if at >= len(data) or not data[at]:
        return None
    n = 9 - data[at].bit_length()
    if at + n > len(data):
        return None
    value = int.from_bytes(data[at : at + n], "big")
    if keep_marker:
        return value, n
    value &= (1 << 7 * n) - 1
    return (-1 if value == (1 << 7 * n) - 1 else value), n


def elements(data: bytes, at: int = 0, end: int | None = None, depth: int = 0) -> Iterator[tuple[int, int, int, int, int]]:
    """(depth, id, start of the element, start and end of its content), parents before children."""
    end = len(data) if end is None else end
    while at < end:
        name = number(data, at, True)
        size = name and name[1] <= 4 and number(data, at + name[1])
        if not size:
            return
        body = at + name[1] + size[1]
        stop = body + size[0] if size[0] >= 0 else end
        if size[0] < 0 and name[0] == CLUSTER:
            stop = _next_top(data, body, end)
        yield depth, name[0], at, body, min(stop, end)
        if name[0] in _PARENTS and depth < DEEPEST:
            yield from elements(data, body, min(stop, end), depth + 1)
        at = stop


def _next_top(data: bytes, at: int, end: int) -> int:
    """Where the next element of the segment's level begins, from inside a cluster of unknown size."""
    while at < end:
        name = number(data, at, True)
        size = name and name[1] <= 4 and number(data, at + name[1])
        if not size or size[0] < 0:
            return at if size and name[0] in _TOP else end
        if name[0] in _TOP:
            return at
        at += name[1] + size[1] + size[0]
    return end


def unlace(data: bytes, at: int, end: int, lacing: int) -> list[tuple[int, int]]:
    """Byte ranges of a block's frames; ``at`` is behind the block's header.  Broken lacing: none."""
    if lacing == NO_LACE:
        return [(at, end)]
    if at >= end:
        return []
    n, at = data[at] + 1, at + 1
    sizes: list[int] = []
    if lacing == FIXED:
        if (end - at) % n:
            return []
        sizes = [(end - at) // n] * n
    elif lacing == XIPH:
        for _ in range(n - 1):
            total = 0
            while at < end and data[at] == 255:
                total, at = total + 255, at + 1
            if at >= end:
                return []
            total, at = total + data[at], at + 1
            sizes.append(total)
        sizes.append(end - at - sum(sizes))
    else:
        for i in range(n - 1):
            got = number(data, at)
            if got is None:
                return []
            value = got[0] if got[0] >= 0 else (1 << 7 * got[1]) - 1
            sizes.append(value if i == 0 else sizes[-1] + value - ((1 << 7 * got[1] - 1) - 1))
            at += got[1]
        sizes.append(end - at - sum(sizes))
    if any(s < 0 for s in sizes) or at + sum(sizes) > end:
        return []
    edge = [at]
    for s in sizes:
        edge.append(edge[-1] + s)
    return list(zip(edge[:-1], edge[1:], strict=True))


def parse(data: bytes | None) -> dict:
    """Tracks, packets (track, timestamp in ns, start, end, key, lacing, cluster, block), cues and counts."""
    out = {"tracks": {}, "packets": [], "cues": [], "clusters": 0, "blocks": 0, "scale": 1_000_000}
    base, cue, entry, segment, place = 0, {}, {}, 0, None
    data = data or b""
    value = lambda a, b: int.from_bytes(data[a:b], "big") if b - a <= 8 else 0
    within = lambda x: min(max(x, _LEAST), _MOST)
    for _, kind, at, body, end in elements(data):
        if kind == SEGMENT:
            segment, place = body, None
        elif kind == SCALE:
            out["scale"] = value(body, end)
        elif kind == ENTRY:
            entry = {}
        elif kind == NUMBER:
            out["tracks"][value(body, end)] = entry
        elif kind == CODEC:
            entry["codec"] = data[body:end].decode("ascii", "replace")
        elif kind == RATE:
            entry["rate"] = float(np.frombuffer(data[body:end], ">f8" if end - body == 8 else ">f4")[0]) if end - body in (4, 8) else 0.0
        elif kind in (CHANNELS, DEPTH):
            entry["channels" if kind == CHANNELS else "bits"] = value(body, end)
        elif kind == CLUSTER:
            out["clusters"] += 1
            base, place = 0, at - segment
        elif kind == TIME:
            base = value(body, end)
        elif kind in (SIMPLE, BLOCK):
            track = number(data, body)
            if place is None or not track or body + track[1] + 3 > end or not 0 <= track[0] < 1 << 31:
                continue
            head = body + track[1]
            flags = data[head + 2]
            time = base + int.from_bytes(data[head : head + 2], "big", signed=True)
            for i, (a, b) in enumerate(unlace(data, head + 3, end, flags >> 1 & 3)):
                out["packets"].append((track[0], within(time * out["scale"]), a, b, bool(flags & 128), flags >> 1 & 3, place, out["blocks"], i))
            out["blocks"] += 1
        elif kind == CUE:
            cue = {}
        elif kind == CUE_TIME:
            cue["time"] = value(body, end)
        elif kind == CUE_TRACK:
            cue["track"] = value(body, end)
        elif kind == CUE_CLUSTER:
            out["cues"].append((cue.get("track", 0), within(cue.get("time", 0) * out["scale"]), within(value(body, end))))
    return out


def sized(n: int) -> bytes:
    """A size field of the least length that isn't all ones."""
    length = next(i for i in range(1, 9) if n < (1 << 7 * i) - 1)
    return (n | 1 << 7 * length).to_bytes(length, "big")


def _id(kind: int) -> bytes:
    return kind.to_bytes((kind.bit_length() + 7) // 8, "big")


def element(kind: int, *parts: bytes | int) -> bytes:
    body = b"".join(p if isinstance(p, bytes) else p.to_bytes(max(1, (p.bit_length() + 7) // 8), "big") for p in parts)
    return _id(kind) + sized(len(body)) + body


def lace(frames: list[bytes], lacing: int) -> bytes:
    """What follows a block's header."""
    if lacing == NO_LACE:
        return frames[0]
    head = bytes([len(frames) - 1])
    if lacing == XIPH:
        head += b"".join(b"\xff" * (len(f) // 255) + bytes([len(f) % 255]) for f in frames[:-1])
    elif lacing == EBML_LACE and len(frames) > 1:
        head += sized(len(frames[0]))
        for a, b in zip(frames[:-2], frames[1:-1], strict=True):
            d = len(b) - len(a)
            n = next(i for i in range(1, 9) if abs(d) < 1 << 7 * i - 1)
            head += (d + (1 << 7 * n - 1) - 1 | 1 << 7 * n).to_bytes(n, "big")
    return head + b"".join(frames)


def mux(payload: bytes, frame: int = 576, rate: int = 48_000, per_block: int = 8, per_cluster: int = 32, lacing: int = FIXED) -> bytes:
    """A file with one track of 8-bit unsigned sound, frames of ``frame`` samples, laced blocks and cues."""
    frames = [payload[i : i + frame] for i in range(0, len(payload), frame)]
    head = element(EBML, element(DOC_TYPE, b"matroska"))
    info = element(INFO, element(SCALE, 1_000_000), element(MUXER, b"relmine"), element(WRITER, b"relmine"), element(DURATION, np.array([len(payload) * 1000 / rate], ">f8").tobytes()))
    audio = element(AUDIO, element(RATE, np.array([rate], ">f8").tobytes()), element(CHANNELS, 1), element(DEPTH, 8))
    tracks = element(TRACKS, element(ENTRY, element(NUMBER, 1), element(UID, 1), element(KIND, 2), element(CODEC, b"A_PCM/INT/LIT"), audio))
    parts, cues, at = [info, tracks], [], len(info) + len(tracks)
    millis = lambda i: i * frame * 1000 // rate
    for c in range(0, len(frames), per_block * per_cluster):
        blocks = [element(TIME, millis(c))]
        for b in range(c, min(len(frames), c + per_block * per_cluster), per_block):
            own = frames[b : b + per_block]
            kind = lacing if len(own) > 1 else NO_LACE
            blocks.append(element(SIMPLE, b"\x81" + (millis(b) - millis(c)).to_bytes(2, "big", signed=True) + bytes([128 | kind << 1]) + lace(own, kind)))
        cues.append(element(CUE, element(CUE_TIME, millis(c)), element(CUE_AT, element(CUE_TRACK, 1), element(CUE_CLUSTER, at))))
        parts.append(element(CLUSTER, *blocks))
        at += len(parts[-1])
    return head + element(SEGMENT, *parts, element(CUES, *cues))


def padded(raw: bytes, unit: int = 576) -> bytes:
    """raw with bytes 255 up to a positive multiple of ``unit``."""
    return raw + b"\xff" * (-len(raw) % unit if raw else unit)


def _arrow(rows: list[tuple], names: list[str], kinds: list) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True)) if rows else [[] for _ in names]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names)


def store(docs: DataFrame, id_col: str = "doc_id", text: str = "text", unit: int = 576) -> DataFrame:
    """(id, n_bytes, media binary): each text's bytes as a sound file; a null text counts as empty."""

    def run(batches):
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                raw = [t or b"" for t in part["text"].cast(pa.binary()).to_pylist()]
                yield _arrow([(i, len(t), mux(padded(t, unit), unit)) for i, t in zip(part["id"].to_pylist(), raw, strict=True)], ["id", "n_bytes", "media"], [pa.int64(), pa.int64(), pa.binary()])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text).cast("string").alias("text"))
    return rows.mapInArrow(run, "id long, n_bytes long, media binary").withColumnRenamed("id", id_col)


PACKETS = "id long, track int, ts_ns long, byte_start long, byte_end long, key boolean, lacing int, cluster_at long, block int, lace int"


def packets(media: DataFrame, id_col: str = "doc_id", column: str = "media") -> DataFrame:
    """One row per packet of every file."""
    names, kinds = [x.split()[0] for x in PACKETS.split(", ")], [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.bool_(), pa.int32(), pa.int64(), pa.int32(), pa.int32()]

    def run(batches):
        for b in batches:
            for i, data in zip(b["id"].to_pylist(), b["media"], strict=True):
                yield _arrow([(i, *p) for p in parse(data.as_py())["packets"]], names, kinds)

    rows = media.select(F.col(id_col).cast("long").alias("id"), F.col(column).alias("media"))
    return rows.mapInArrow(run, PACKETS).withColumnRenamed("id", id_col)


def features(media: DataFrame, id_col: str = "doc_id", column: str = "media") -> DataFrame:
    """(id, n_bytes, payload binary, media_bytes, media_sha256, feature): the samples read back through
    the packet table, and counts, length and level of the sound, all in integers."""

    def run(batches):
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part, rows = b.slice(at, 256), []
                sizes = part["n_bytes"].to_pylist()
                for i, data in zip(part["id"].to_pylist(), part["media"].to_pylist(), strict=True):
                    n = sizes.pop(0)
                    found = parse(data)
                    payload = b"".join(data[p[2] : p[3]] for p in found["packets"]) if data else b""
                    x = np.frombuffer(payload, np.uint8)
                    level = int(np.abs(x.astype(np.int64) - 128).sum()) // max(1, len(x))
                    turns = int(np.count_nonzero((x[1:] < 128) != (x[:-1] < 128)))
                    last = found["packets"][-1][1] // 1_000_000 if found["packets"] else 0
                    said = f"tracks={len(found['tracks'])};clusters={found['clusters']};blocks={found['blocks']};packets={len(found['packets'])};cues={len(found['cues'])};last_ms={last};level={level};crossings={turns}"
                    rows.append((i, n, payload, len(data or b""), sha256(data or b"").hexdigest(), said))
                yield _arrow(rows, ["id", "n_bytes", "payload", "media_bytes", "media_sha256", "feature"], [pa.int64(), pa.int64(), pa.binary(), pa.int64(), pa.string(), pa.string()])

    rows = media.select(F.col(id_col).cast("long").alias("id"), "n_bytes", F.col(column).alias("media"))
    return rows.mapInArrow(run, "id long, n_bytes long, payload binary, media_bytes long, media_sha256 string, feature string").withColumnRenamed("id", id_col)


def digests(read: DataFrame, id_col: str = "doc_id", tail: int = 32) -> DataFrame:
    """Sizes and hashes from what ``features`` read back."""
    payload = F.col("payload")
    end = F.substring(payload, -tail, tail)
    return read.select(
        id_col, "n_bytes", F.octet_length(payload).cast("long").alias("payload_bytes"), F.sha2(payload, 256).alias("payload_sha256"),
        F.crc32(end).alias("tail_crc32"), "media_bytes", "media_sha256", "feature",
    )
