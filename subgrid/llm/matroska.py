"""Matroska media columns: an EBML writer, and a parser into packet tables.

A text's payload becomes an 8-bit PCM track: 192-sample frames of 24 ms at 8 kHz, laced into
simple blocks, blocks in clusters, clusters indexed by cues. The parser walks variable-length
elements of any Matroska bytes, known or unknown sizes, all four lacings, and gives every
packet its track, timestamp and byte range.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgrid.llm.common import cut, slices

# Element ids of the format.
EBML, DOC_TYPE, EBML_VERSION, READ_VERSION, MAX_ID, MAX_SIZE, DOC_VERSION, DOC_READ = 0x1A45DFA3, 0x4282, 0x4286, 0x42F7, 0x42F2, 0x42F3, 0x4287, 0x4285
SEGMENT, INFO, TIME_SCALE, MUXER, WRITER = 0x18538067, 0x1549A966, 0x2AD7B1, 0x4D80, 0x5741
TRACKS, TRACK_ENTRY, TRACK_NUMBER, TRACK_UID, TRACK_TYPE, CODEC, FRAME_TIME = 0x1654AE6B, 0xAE, 0xD7, 0x73C5, 0x83, 0x86, 0x23E383
AUDIO, RATE, CHANNELS, DEPTH = 0xE1, 0xB5, 0x9F, 0x6264
CLUSTER, TIMESTAMP, SIMPLE_BLOCK, BLOCK_GROUP, BLOCK, BLOCK_TIME, REFERENCE = 0x1F43B675, 0xE7, 0xA3, 0xA0, 0xA1, 0x9B, 0xFB
CUES, CUE_POINT, CUE_TIME, CUE_POSITIONS, CUE_TRACK, CUE_CLUSTER = 0x1C53BB6B, 0xBB, 0xB3, 0xB7, 0xF7, 0xF1

LACINGS = {"none": 0, "xiph": 2, "fixed": 4, "ebml": 6}
FRAME, FRAME_MS, LACE, BLOCKS = 192, 24, 8, 32


def vint(n: int, width: int = 0) -> bytes:
    """A variable-length size; all ones is kept for 'unknown'."""
    width = width or next(w for w in range(1, 9) if n < (1 << 7 * w) - 1)
    return (n | 1 << 7 * width).to_bytes(width, "big")


def element(ident: int, body: bytes) -> bytes:
    return ident.to_bytes((ident.bit_length() + 7) // 8, "big") + vint(len(body)) + body


def uint(ident: int, n: int) -> bytes:
    return element(ident, n.to_bytes(max(1, (n.bit_length() + 7) // 8), "big"))


def _lace(frames: list[bytes], lacing: str) -> bytes:
    sizes = [len(f) for f in frames]
    if lacing == "none":
        return b"".join(frames)
    head = bytes([len(frames) - 1])
    if lacing == "xiph":
        head += b"".join(b"\xff" * (n // 255) + bytes([n % 255]) for n in sizes[:-1])
    elif lacing == "ebml":
        head += vint(sizes[0]) if len(sizes) > 1 else b""
        for a, b in zip(sizes, sizes[1:-1], strict=False):
            w = next(w for w in range(1, 9) if abs(b - a) < 1 << (7 * w - 1))
            head += vint(b - a + (1 << (7 * w - 1)) - 1, w)
    elif len(set(sizes)) > 1:
        raise ValueError("fixed lacing needs frames of one size")
    return head + b"".join(frames)


_HEADER = element(EBML, uint(EBML_VERSION, 1) + uint(READ_VERSION, 1) + uint(MAX_ID, 4) + uint(MAX_SIZE, 8) + element(DOC_TYPE, b"matroska") + uint(DOC_VERSION, 4) + uint(DOC_READ, 2))
_INFO = element(INFO, uint(TIME_SCALE, 1_000_000) + element(MUXER, b"subgrid") + element(WRITER, b"subgrid"))
_TRACKS = element(TRACKS, element(TRACK_ENTRY, uint(TRACK_NUMBER, 1) + uint(TRACK_UID, 1) + uint(TRACK_TYPE, 2) + uint(FRAME_TIME, FRAME_MS * 1_000_000) + element(CODEC, b"A_PCM/INT/LIT") + element(AUDIO, element(RATE, struct.pack(">d", 8000.0)) + uint(CHANNELS, 1) + uint(DEPTH, 8))))


def mux(payload: bytes, lacing: str = "ebml") -> bytes:
    """Matroska bytes of a payload of whole 192-byte frames."""
    if len(payload) % FRAME or not payload:
        raise ValueError("the payload must be a positive multiple of 192 bytes")
    per = 1 if lacing == "none" else LACE
    clusters, cues = [], []
    at, span = len(_INFO) + len(_TRACKS), FRAME * per * BLOCKS
    for start in range(0, len(payload), span):
        time = start // FRAME * FRAME_MS
        blocks = []
        for b in range(start, min(start + span, len(payload)), FRAME * per):
            frames = [payload[f : f + FRAME] for f in range(b, min(b + FRAME * per, len(payload)), FRAME)]
            kind = lacing if len(frames) > 1 else "none"
            head = b"\x81" + struct.pack(">hB", b // FRAME * FRAME_MS - time, 0x80 | LACINGS[kind])
            blocks.append(element(SIMPLE_BLOCK, head + _lace(frames, kind)))
        clusters.append(element(CLUSTER, uint(TIMESTAMP, time) + b"".join(blocks)))
        cues.append(element(CUE_POINT, uint(CUE_TIME, time) + element(CUE_POSITIONS, uint(CUE_TRACK, 1) + uint(CUE_CLUSTER, at))))
        at += len(clusters[-1])
    return _HEADER + element(SEGMENT, _INFO + _TRACKS + b"".join(clusters) + element(CUES, b"".join(cues)))


@dataclass
class Media:
    """What a file holds: tracks, cues (time in ns, track, cluster offset in the segment), clusters (byte range), packets. Times are in nanoseconds, by the file's own scale."""

    time_scale: int = 1_000_000
    tracks: list[dict] = field(default_factory=list)
    cues: list[tuple[int, int, int]] = field(default_factory=list)
    clusters: list[tuple[int, int]] = field(default_factory=list)
    packets: list[tuple[int, int, int, int, bool, int]] = field(default_factory=list)  # track, ns, offset, size, keyframe, lace index


_TOP = {INFO, TRACKS, CLUSTER, CUES}


def read_vint(b: bytes, at: int, keep: bool = False) -> tuple[int, int]:
    """Value and next place; -1 for an unknown size. ``keep`` leaves the marker, as in ids."""
    if at >= len(b) or not b[at]:
        raise ValueError(f"no variable-length number at byte {at}")
    width = 9 - b[at].bit_length()
    if at + width > len(b):
        raise ValueError(f"cut short at byte {at}")
    n = int.from_bytes(b[at : at + width], "big")
    if not keep:
        n &= (1 << 7 * width) - 1
        n = -1 if n == (1 << 7 * width) - 1 else n
    return n, at + width


def elements(b: bytes, at: int, end: int, until: frozenset | set = frozenset()) -> Iterator[tuple[int, int, int]]:
    """(id, body start, body end); an element of unknown size reaches ``end`` or the next id in ``until``."""
    while at < end:
        ident, at = read_vint(b, at, True)
        size, at = read_vint(b, at)
        stop = end if size < 0 else at + size
        if stop > end:
            raise ValueError(f"element {ident:x} reaches beyond byte {end}")
        if size < 0 and ident == CLUSTER:
            stop = next((s for s in _starts(b, at, end) if s[1] in _TOP), (end, 0))[0]
        yield ident, at, stop
        at = stop


def _starts(b: bytes, at: int, end: int) -> Iterator[tuple[int, int]]:
    while at < end:
        ident, body = read_vint(b, at, True)
        yield at, ident
        size, body = read_vint(b, body)
        at = end if size < 0 else body + size


def _number(b: bytes) -> int:
    return int.from_bytes(b, "big")


def _block(b: bytes, at: int, end: int, media: Media, time: int, key: bool | None, lasts: int | None) -> None:
    """Packets of a block. ``time``: the cluster's, in the file's scale; ``key``: None to read it from the flags; ``lasts``: the block's duration in that scale, if it has one.

    Frames of a lace follow each other by the track's frame time, or else by equal shares of the block's duration; where the file gives neither, all have the block's time.
    """
    out = media.packets
    track, at = read_vint(b, at)
    relative, flags = struct.unpack_from(">hB", b, at)
    ns = (time + relative) * media.time_scale
    at += 3
    lacing, key = flags & 6, bool(flags & 0x80) if key is None else key
    if not lacing:
        out.append((track, ns, at, end - at, key, 0))
        return
    n = b[at] + 1
    at += 1
    sizes: list[int] = []
    if lacing == 2:
        for _ in range(n - 1):
            size = 0
            while b[at] == 255:
                size, at = size + 255, at + 1
            sizes.append(size + b[at])
            at += 1
    elif lacing == 6 and n > 1:
        size, at = read_vint(b, at)
        sizes.append(size)
        for _ in range(n - 2):
            width = 9 - b[at].bit_length()
            delta, at = read_vint(b, at)
            delta = (1 << 7 * width) - 1 if delta < 0 else delta
            size += delta - ((1 << (7 * width - 1)) - 1)
            sizes.append(size)
    elif lacing == 4:
        if (end - at) % n:
            raise ValueError("fixed lacing of uneven frames")
        sizes = [(end - at) // n] * (n - 1)
    last = end - at - sum(sizes)
    if last < 0 or min(sizes, default=0) < 0:
        raise ValueError("lace sizes exceed the block")
    own = next((t["frame_ns"] for t in media.tracks if t["number"] == track), 0)
    for i, size in enumerate([*sizes, last]):
        out.append((track, ns + (i * own if own else i * (lasts or 0) * media.time_scale // n), at, size, key, i))
        at += size


def demux(b: bytes) -> Media:
    """Parse whole Matroska bytes. ValueError where they break the format."""
    media, top = Media(), list(elements(b, 0, len(b)))
    if not top or top[0][0] != EBML:
        raise ValueError("no EBML header")
    if not any(i == DOC_TYPE and b[s:e] == b"matroska" for i, s, e in elements(b, *top[0][1:])):
        raise ValueError("not a matroska document")
    for ident, start, stop in top[1:]:
        if ident != SEGMENT:
            continue
        for kind, a, z in sorted(elements(b, start, stop), key=lambda x: (x[0] != INFO, x[0] != TRACKS)):  # wherever these two stand, times need them
            if kind == INFO:
                media.time_scale = next((_number(b[s:e]) for i, s, e in elements(b, a, z) if i == TIME_SCALE), media.time_scale)
            elif kind == TRACKS:
                for i, s, e in elements(b, a, z):
                    if i == TRACK_ENTRY:
                        own = {k: b[x:y] for k, x, y in elements(b, s, e)}
                        audio = {k: own[AUDIO][x:y] for k, x, y in elements(own[AUDIO], 0, len(own[AUDIO]))} if AUDIO in own else {}
                        media.tracks.append({"number": _number(own.get(TRACK_NUMBER, b"\1")), "type": _number(own.get(TRACK_TYPE, b"\0")), "frame_ns": _number(own.get(FRAME_TIME, b"\0")), "codec": own.get(CODEC, b"").decode("ascii", "replace"), "channels": _number(audio.get(CHANNELS, b"\1")), "depth": _number(audio.get(DEPTH, b"\0"))})
            elif kind == CLUSTER:
                time = 0
                media.clusters.append((a, z))
                for i, s, e in elements(b, a, z):
                    if i == TIMESTAMP:
                        time = _number(b[s:e])
                    elif i == SIMPLE_BLOCK:
                        _block(b, s, e, media, time, None, None)
                    elif i == BLOCK_GROUP:
                        parts = list(elements(b, s, e))
                        lasts = next((_number(b[x:y]) for j, x, y in parts if j == BLOCK_TIME), None)
                        for j, x, y in parts:
                            if j == BLOCK:
                                _block(b, x, y, media, time, all(k != REFERENCE for k, _, _ in parts), lasts)
            elif kind == CUES:
                for i, s, e in elements(b, a, z):
                    if i == CUE_POINT:
                        parts = list(elements(b, s, e))
                        time = next(_number(b[x:y]) for k, x, y in parts if k == CUE_TIME) * media.time_scale
                        for k, x, y in parts:
                            if k == CUE_POSITIONS:
                                place = {q: _number(b[u:v]) for q, u, v in elements(b, x, y)}
                                media.cues.append((time, place.get(CUE_TRACK, 0), place.get(CUE_CLUSTER, -1)))
    return media


def payload_of(b: bytes, media: Media, track: int = 1) -> bytes:
    return b"".join(b[p[2] : p[2] + p[3]] for p in media.packets if p[0] == track)


def padded(text: str | None) -> tuple[int, bytes]:
    raw = (text or "").encode()
    return len(raw), raw + b" " * (-len(raw) % FRAME if raw else FRAME)


def mux_texts(docs: DataFrame, lacing: str = "ebml") -> DataFrame:
    """doc_id, n_bytes, media: each text stored as Matroska bytes.

    One row per row: null and empty texts give one frame of spaces, repeated rows each a file of their own. Empty table: no rows; other columns are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            size, media, held = [], [], 0
            first = 0
            for i, text in enumerate(batch.column("text").to_pylist()):
                n, payload = padded(text)
                size.append(n)
                media.append(mux(payload, lacing))
                held += len(media[-1])
                if held > 4 << 20 or i + 1 == batch.num_rows:
                    yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(first, i + 1 - first), pa.array(size, pa.int64()), pa.array(media, pa.binary())], names=["doc_id", "n_bytes", "media"])
                    size, media, held, first = [], [], 0, i + 1

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {dict(docs.dtypes)['doc_id']}, n_bytes long, media binary")


BROKEN = (ValueError, IndexError, struct.error, KeyError, StopIteration)


def packet_table(media: DataFrame) -> DataFrame:
    """One row per packet: doc_id, packet, track, time_ns, time_ms, byte_offset, size, keyframe, lace, error.

    Bytes that don't parse give one row with ``error``; null media gives none; repeated rows are parsed each. Empty table: no rows; other columns are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["packet", "track", "time_ns", "byte_offset", "size", "keyframe", "lace", "error"]
        kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.bool_(), pa.int32(), pa.string()]
        for batch in slices(batches, 100):
            index, rows = [], []
            for i, b in enumerate(batch.column("media").to_pylist()):
                if b is None:
                    continue
                try:
                    found = [(n, *p, None) for n, p in enumerate(demux(b).packets)]
                except BROKEN as e:
                    found = [(None,) * 7 + (str(e) or type(e).__name__,)]
                rows += found
                index += [i] * len(found)
            ids = batch.column("doc_id").take(pa.array(index, pa.int64()))
            columns = list(zip(*rows, strict=True)) or [[]] * len(names)
            yield pa.RecordBatch.from_arrays([ids, *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], names=["doc_id", *names])

    found = media.select("doc_id", "media").mapInArrow(run, f"doc_id {dict(media.dtypes)['doc_id']}, packet long, track int, time_ns long, byte_offset long, size long, keyframe boolean, lace int, error string")
    return found.select("doc_id", "packet", "track", "time_ns", F.floor(F.col("time_ns") / 1_000_000).alias("time_ms"), "byte_offset", "size", "keyframe", "lace", "error")


def describe_media(media: DataFrame) -> DataFrame:
    """Digests and features read back from ``media``: doc_id, n_bytes, payload_bytes, payload_sha256, tail_crc32, media_bytes, media_sha256, feature, error.

    One row per row. Null media, and bytes that don't parse or have no track or packet, have ``error`` and null for what can't be told. Empty table: no rows; other columns are ignored.
    """

    def told(b: bytes | None) -> tuple:
        if b is None:
            return (None,) * 6 + ("no media",)
        digest = hashlib.sha256(b).hexdigest()
        try:
            m = demux(b)
            payload = payload_of(b, m)
            samples = np.frombuffer(payload, np.uint8)
            level = np.bincount(samples >> 5, minlength=8)
            ends = sum(1 for _, _, c in m.cues if c >= 0)
            length = (m.packets[-1][1] + m.tracks[0]["frame_ns"]) // 1_000_000
            feature = f"tracks={len(m.tracks)};codec={m.tracks[0]['codec']};clusters={len(m.clusters)};cues={ends};packets={len(m.packets)};ms={length};sum={int(samples.sum(dtype=np.int64))};levels={','.join(map(str, level))}"
        except BROKEN as e:
            return (None, None, None, len(b), digest, None, str(e) or type(e).__name__)
        return (len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(b), digest, feature, None)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string()]
        for batch in slices(batches):
            columns = list(zip(*map(told, batch.column("media").to_pylist()), strict=True)) or [[]] * 7
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("n_bytes"), *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], names=["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "error"])

    return media.select("doc_id", "n_bytes", "media").mapInArrow(run, f"doc_id {dict(media.dtypes)['doc_id']}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, error string")


def op4_matroska(spark, sf_dir: str) -> DataFrame:
    media = cut(mux_texts(spark.read.parquet(f"{sf_dir}/documents.parquet")), "media")
    return describe_media(media).drop("error")
