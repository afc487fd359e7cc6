"""Token ids in binary files: an adaptive context-mixing range coder over independent blocks.

Predictions of order 2, 1 and 0 each name the next id. Three adaptive distributions, chosen
by how sure order 2 is, how sure order 1 is, and none, are mixed by weights that follow their
success; the mixture drives a range coder over events: 'as order 2, 1 or 0 said', or the
size class of another id, whose remaining bits narrow the same step. Every block starts from
nothing. Its ids are cut into strands that are coded side by side, one array lane each: a strand
has its own predictions, stream and checksum, while the block's distributions and weights
learn from all strands every few steps. All is done in whole numbers, so that every machine decodes the same.
"""

from __future__ import annotations

import codecs
import os
import struct
import zlib
from collections.abc import Iterator
from itertools import chain, repeat
from operator import attrgetter

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from subgrid.llm.common import bounded_join, shared_dir, small_batches, trim, worker_cache

MAGIC, STRANDS, LEAST, BLOCK_IDS, GROUP_IDS, TEXT_BYTES = b"CMT2", 3072, 512, 8 << 20, 4 << 20, 8 << 20
EVENTS, TABLE_BITS, SURE, SCALE, EVERY = 8, 9, 8, 16, 8
#: Bits that follow each event and the smallest id of its class; events 0 to 2 are the predictions, event 3 + c is class c.
EVENT_BITS = np.array([0, 0, 0, 8, 10, 12, 16, 24], np.uint64)
EVENT_BASE = np.concatenate([[0, 0, 0], np.cumsum(1 << EVENT_BITS[3:].astype(np.int64)) - (1 << EVENT_BITS[3:].astype(np.int64))]).astype(np.int32)
EVENT_LAST = (np.uint64(1) << EVENT_BITS) - np.uint64(1)
TOP, KEEP, WORD, HIGH = np.uint64(1 << 32), np.uint64((1 << 48) - 1), np.uint64(16), np.uint64(32)
#: The least interval of each event: with a state of 2**32 and more, what is left after its bits is never nothing.
FLOOR = np.array([4] * (EVENTS - 1) + [256], np.int64)
#: What an entry (id << 3 | sureness) gains when it was wrong (first half) or right, and whether a wrong one is replaced.
_GAIN = np.array([0, 0, *(-(s + 1 >> 1) for s in range(2, SURE)), *(int(s < SURE - 1) for s in range(SURE))], np.int32)
_FRESH = np.array([s < 2 for s in range(SURE)] + [False] * SURE)


class _Mixture:
    """Distributions and weights of one block. ``below`` and ``width`` hold, for each pair of sureness and event, the interval of 2**16."""

    def __init__(self) -> None:
        self.counts = [np.full(shape, 32, np.int64) for shape in ((SURE, 1, EVENTS), (1, SURE, EVENTS), (1, 1, EVENTS))]
        self.weights = [np.full((SURE, SURE, 1), 1 << 12, np.int64) for _ in self.counts]
        self.seen: list[np.ndarray] = []
        self.tables()

    def tables(self) -> None:
        self.shares = [(c << SCALE) // c.sum(2, keepdims=True) for c in self.counts]
        mix = sum(s * w for s, w in zip(self.shares, self.weights, strict=True)) // sum(self.weights)
        mix = (mix * ((1 << SCALE) - int(FLOOR.sum())) >> SCALE) + FLOOR
        self.stops = np.cumsum(mix, 2)
        self.stops[..., -1] = 1 << SCALE
        below = np.concatenate([np.zeros((SURE, SURE, 1), np.int64), self.stops[..., :-1]], 2)
        self.below, self.width = below.reshape(-1).astype(np.uint64), (self.stops - below).reshape(-1).astype(np.uint64)
        self.stops = self.stops.reshape(-1, EVENTS).astype(np.int32)

    def learn(self, cell: np.ndarray) -> None:
        """Takes what all strands had in one step; the tables follow every few steps."""
        self.seen.append(cell)
        if len(self.seen) < EVERY:
            return
        seen = np.bincount(np.concatenate(self.seen), minlength=SURE * SURE * EVENTS).reshape(SURE, SURE, EVENTS)
        self.seen = []
        total = seen.sum(2, keepdims=True)
        for k, axes in enumerate((1, 0, (0, 1))):
            success = (seen * self.shares[k]).sum(2, keepdims=True) // np.maximum(total, 1)
            self.weights[k] = np.where(total > 0, np.maximum(self.weights[k] + (success - self.weights[k] >> 2), 16), self.weights[k])
            c = self.counts[k] + 32 * seen.sum(axes, keepdims=True)
            self.counts[k] = np.where(c.sum(2, keepdims=True) > 1 << 20, c + 1 >> 1, c)
        self.tables()


class _Strands:
    """Predictions of n strands side by side."""

    def __init__(self, n: int) -> None:
        size = 1 << TABLE_BITS
        self.t2, self.t1, self.base = np.zeros(n * size, np.int32), np.zeros(n * size, np.int32), np.arange(n, dtype=np.int64) * size
        self.p1, self.half, self.leader, self.lead = (np.zeros(n, np.int32) for _ in range(4))

    def shrink(self, n: int) -> None:
        """Only the first n strands go on: the others have ended."""
        for k in ("base", "p1", "half", "leader", "lead"):
            setattr(self, k, getattr(self, k)[:n])

    def predict(self) -> None:
        """The predicted ids are id2, id1 and leader; ``cell`` is where the pair of sureness starts in the mixture."""
        mask = (1 << TABLE_BITS) - 1
        mixed = self.p1 * np.int32(0x1F35)
        mixed += self.half
        self.at2 = self.base + ((mixed ^ mixed >> 11) & mask)
        self.at1 = self.base + ((self.p1 ^ self.p1 >> 9) & mask)
        self.e2, self.e1 = self.t2.take(self.at2), self.t1.take(self.at1)
        self.id2, self.id1 = self.e2 >> 3, self.e1 >> 3
        self.r2, self.r1 = self.e2 & 7, self.e1 & 7
        self.cell = (self.r2 << 3 | self.r1) << 3

    def learn(self, ids: np.ndarray) -> None:
        fresh = ids << 3
        for table, at, e, own, r in ((self.t2, self.at2, self.e2, self.id2, self.r2), (self.t1, self.at1, self.e1, self.id1, self.r1)):
            r += (own == ids).view(np.int8) * np.int8(SURE)
            e += _GAIN.take(r)
            np.copyto(e, fresh, where=_FRESH.take(r))
            table[at] = e
        self.lead += (self.leader == ids).view(np.int8) * np.int8(2) - np.int8(1)
        np.copyto(self.leader, ids, where=self.lead < 0)
        np.maximum(self.lead, 0, out=self.lead)
        self.half = self.p1 * np.int32(0x9E3B)
        self.p1 = ids


def _strand_sizes(n: int) -> np.ndarray:
    """How many ids each strand of a block of ``n`` has: all but the last as many."""
    size = max(LEAST, -(-n // STRANDS))
    sizes = np.full(-(-n // size), size)
    sizes[-1] = n - size * (len(sizes) - 1)
    return sizes


def encode_block(ids: np.ndarray) -> list[bytes]:
    """Streams of the strands that ``ids`` (at least one, below 2**24) is cut into."""
    sizes = _strand_sizes(len(ids))
    n, size, last = len(sizes), int(sizes[0]), int(sizes[-1])
    grid = np.zeros((n, size), np.int32)
    grid.reshape(-1)[: len(ids)] = ids
    grid = np.ascontiguousarray(grid.T)
    classes = sum(((grid >= b).view(np.int8) for b in EVENT_BASE[4:]), np.full(grid.shape, 3, np.int8))
    s, m = _Strands(n), _Mixture()
    low, span, pos = np.zeros(n, np.uint64), np.full(n, KEEP + np.uint64(1), np.uint64), np.ones(n, np.int64)
    room = size + 64
    words = np.zeros((n, room), np.int32)
    flat, first = words.reshape(-1), np.arange(n) * room
    ended = []
    for t in range(size):
        if t == last and last < size:
            ended = [(low[-1], pos[-1])]
            low, span, pos, first = low[:-1], span[:-1], pos[:-1], first[:-1]
            s.shrink(n - 1)
        if t % 16 == 0 and (full := int(pos.max(initial=0)) + 40) > room:
            wider = np.zeros((n, full + size // 2), np.int32)
            wider[:, :room] = words
            words, room = wider, wider.shape[1]
            flat, first = words.reshape(-1), np.arange(len(low)) * room
        now = grid[t, : len(low)]
        s.predict()
        said = classes[t, : len(low)].copy()
        for event, guess in ((2, s.leader), (1, s.id1), (0, s.id2)):
            np.copyto(said, np.int8(event), where=guess == now)
        cell = s.cell + said
        part = span >> WORD
        low += m.below.take(cell) * part
        part *= m.width.take(cell)
        part >>= EVENT_BITS.take(said)
        rest = now - EVENT_BASE.take(said)
        np.copyto(rest, 0, where=said < 3)
        low += rest.astype(np.uint64) * part
        span = part
        over = np.flatnonzero(low > KEEP)
        if len(over):
            flat[first[over] + pos[over] - 1] += 1
            low[over] &= KEEP
        # the next word is written for all and counts where the span is short
        flat[first + pos] = low >> HIGH
        short = span < TOP
        pos += short
        shift = short * WORD
        low <<= shift
        low &= KEEP
        span <<= shift
        k = np.flatnonzero(span < TOP)
        while len(k):
            lows = low[k]
            flat[first[k] + pos[k]] = lows >> HIGH
            pos[k] += 1
            low[k] = lows << WORD & KEEP
            span[k] <<= WORD
            k = k[span[k] < TOP]
        m.learn(cell)
        s.learn(now)
    out = []
    for i, (rest, p) in enumerate([*zip(low, pos, strict=True), *ended]):
        w = words[i, : p + 3].astype(np.int64)
        w[p:] = int(rest) >> 32, int(rest) >> 16 & 0xFFFF, int(rest) & 0xFFFF
        for j in np.flatnonzero(w > 0xFFFF)[::-1]:
            while w[j] > 0xFFFF:
                w[j] &= 0xFFFF
                j -= 1
                w[j] += 1
        out.append(w[1:].astype("<u2").tobytes())
    return out


def decode_block(streams: list[bytes], n_ids: int) -> np.ndarray:
    """Ids of a block; of damaged streams, any ids."""
    sizes = _strand_sizes(n_ids)
    n, size, last = len(sizes), int(sizes[0]), int(sizes[-1])
    room = max(len(x) // 2 for x in streams) + 4
    words = np.zeros(n * room, np.uint16)
    for i, x in enumerate(streams):
        words[i * room : i * room + len(x) // 2] = np.frombuffer(x, "<u2", len(x) // 2)
    at = np.arange(n) * room
    code = words[at].astype(np.uint64) << HIGH | words[at + 1].astype(np.uint64) << WORD | words[at + 2].astype(np.uint64)
    at += 3
    span = np.full(n, KEEP + np.uint64(1), np.uint64)
    s, m = _Strands(n), _Mixture()
    grid = np.zeros((size, n), np.int32)
    for t in range(size):
        if t == last and last < size:
            code, span, at = code[:-1], span[:-1], at[:-1]
            s.shrink(n - 1)
        s.predict()
        part = span >> WORD
        mark = np.minimum(code // part, np.uint64((1 << SCALE) - 1)).astype(np.int32)
        past = (m.stops.take(s.cell >> 3, 0) <= mark[:, None]).view(np.uint64).reshape(-1)  # eight flags of one byte
        said = (past * np.uint64(0x0101010101010101) >> np.uint64(56)).astype(np.int32)
        cell = s.cell + said
        code -= m.below.take(cell) * part
        part *= m.width.take(cell)
        part >>= EVENT_BITS.take(said)
        rest = np.minimum(code // part, EVENT_LAST.take(said))
        code -= rest * part
        span = part
        short = span < TOP
        shift = short * WORD
        code <<= shift
        code |= words.take(at, mode="clip") * short
        at += short
        span <<= shift
        k = np.flatnonzero(span < TOP)
        while len(k):
            code[k] = code[k] << WORD | words.take(at[k], mode="clip")
            at[k] += 1
            span[k] <<= WORD
            k = k[span[k] < TOP]
        ids = EVENT_BASE.take(said) + rest.astype(np.int32)
        for event, guess in ((2, s.leader), (1, s.id1), (0, s.id2)):
            np.copyto(ids, guess, where=said == event)
        grid[t, : len(ids)] = ids
        m.learn(cell)
        s.learn(ids)
    return np.ascontiguousarray(grid.T).reshape(-1)[:n_ids]


def pack(doc_ids: list[int | None], counts: list[int], ids: np.ndarray) -> bytes:
    """One file: header, document table with checksum, then blocks: (ids, strands), the strands' (stream bytes, crc32 of ids), and their streams."""
    if len(ids) and (ids.min() < 0 or ids.max() >= 1 << 24):
        raise ValueError("ids must be from 0 to below 2**24")
    table = np.array([-1 if d is None else d for d in doc_ids], "<i8").tobytes() + np.array([d is None for d in doc_ids], "u1").tobytes() + np.array(counts, "<u8").tobytes()
    parts = [MAGIC, struct.pack("<QQI", len(ids), len(doc_ids), zlib.crc32(table)), table]
    for start in range(0, len(ids), BLOCK_IDS):
        own = ids[start : start + BLOCK_IDS].astype("<u4")
        streams, stops = encode_block(own), np.cumsum(_strand_sizes(len(own)))
        checks = [zlib.crc32(x) for x in np.split(own, stops[:-1])]
        parts += [struct.pack("<II", len(own), len(streams)), np.array([[len(x), c] for x, c in zip(streams, checks, strict=True)], "<u4").tobytes(), *streams]
    return b"".join(parts)


def unpack(blob: bytes) -> tuple[list[int | None], list[int], np.ndarray]:
    """Document ids, their id counts, all ids. ValueError where a checksum or size is wrong."""
    size = len(MAGIC) + struct.calcsize("<QQI")
    if blob[:4] != MAGIC or len(blob) < size:
        raise ValueError("not a token file")
    n, docs, check = struct.unpack_from("<QQI", blob, 4)
    table = blob[size : size + 17 * docs]
    if len(table) != 17 * docs or zlib.crc32(table) != check:
        raise ValueError("the document table is damaged")
    at, parts, seen = size + len(table), [], 0
    while at < len(blob):
        if at + 8 > len(blob):
            raise ValueError("the file is cut short")
        own, strands = struct.unpack_from("<II", blob, at)
        if not own or own > min(BLOCK_IDS, n - seen) or strands != len(_strand_sizes(own)) or at + 8 + 8 * strands > len(blob):
            raise ValueError("the file's sizes don't agree")
        lengths, checks = np.frombuffer(blob, "<u4", 2 * strands, at + 8).reshape(-1, 2).T
        stops = at + 8 + 8 * strands + np.cumsum(lengths, dtype=np.int64)
        if stops[-1] > len(blob):
            raise ValueError("the file is cut short")
        ids = decode_block([blob[b - k : b] for b, k in zip(stops.tolist(), lengths.tolist(), strict=True)], own)
        raw = np.split(ids.astype("<u4"), np.cumsum(_strand_sizes(own))[:-1])
        for i, (x, crc) in enumerate(zip(raw, checks.tolist(), strict=True)):
            if zlib.crc32(x) != crc:
                raise ValueError(f"strand {i} of the block at id {seen} is damaged")
        parts.append(ids)
        seen += own
        at = int(stops[-1])
    if seen != n:
        raise ValueError("the file's sizes don't agree")
    ids = np.concatenate(parts) if parts else np.zeros(0, np.int32)
    known = np.frombuffer(table, "<i8", docs)
    null = np.frombuffer(table, "u1", docs, 8 * docs)
    return [None if z else int(d) for d, z in zip(known, null, strict=True)], np.frombuffer(table, "<u8", docs, 9 * docs).astype(int).tolist(), ids


#: Latin letters, then ASCII marks other than apostrophes and what could begin a special token. No letter here changes by NFC, and lower case has as many.
PLAIN = r"^(?P<letters>[A-Za-z\x{C0}-\x{D6}\x{D8}-\x{F6}\x{F8}-\x{FF}]+)(?P<marks>[!-&(-/:;=-@\[-`{-~]*)$"


class WordTokenizer:
    """Ids of whole texts. Texts are cut at ASCII white space, which the vocabulary's words never hold, and each distinct word is encoded once."""

    def __init__(self, path: str, keep: int = 150_000) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library, self.known, self.keep = Tokenizer.from_file(path), {}, keep
        self.flat, self.size = np.zeros(0, np.int32), np.zeros(0, np.int64)
        # the vocabulary's letters for bytes: printable ones stand for themselves, others follow from 256 on; a line end parts words
        shown = {10, *range(33, 127), *range(161, 173), *range(174, 256)}
        hidden = [b for b in range(256) if b not in shown - {10}]
        self.letters = "".join(chr(b if b in shown else 256 + hidden.index(b)) for b in range(256))

    def _ids(self, plain: list[str], others: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """For distinct strings: their rows, all rows' ids in a row, and these rows' counts. Plain ones are lower-case letters, one word each, which the vocabulary's model takes as they are."""
        names = plain + others
        row = np.fromiter(map(self.known.get, names, repeat(-1)), np.int64, len(names))
        fresh = np.flatnonzero(row < 0)
        row[fresh] = np.arange(len(fresh)) + len(self.size)
        new = [names[i] for i in fresh.tolist()]
        n = int(np.searchsorted(fresh, len(plain)))
        flat, size = [self.flat], [self.size]
        for first in range(0, n, 10_000):
            spelt = codecs.charmap_decode("\n".join(new[first : min(first + 10_000, n)]).encode(), "strict", self.letters)[0].split("\n")
            got = list(map(self.library.model.tokenize, spelt))
            size.append(np.fromiter(map(len, got), np.int64, len(got)))
            flat.append(np.fromiter(map(attrgetter("id"), chain.from_iterable(got)), np.int32, int(size[-1].sum())))
        run = getattr(self.library, "encode_batch_fast", self.library.encode_batch)
        for first in range(n, len(new), 10_000):
            lists = [e.ids for e in run(new[first : first + 10_000], add_special_tokens=False)]
            size.append(np.fromiter(map(len, lists), np.int64, len(lists)))
            flat.append(np.fromiter(chain.from_iterable(lists), np.int32, int(size[-1].sum())))
        ids, counts, held = np.concatenate(flat), np.concatenate(size), len(self.size)
        if (more := min(len(new), self.keep - held)) > 0:
            self.known.update(zip(new[:more], range(held, held + more), strict=True))
            self.size = counts[: held + more].copy()
            self.flat = ids[: int(self.size.sum())].copy()
        return row, ids, counts

    def _words(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of distinct words in a row, and their counts. Letters with marks after them are two words to the vocabulary, so these are looked up apart."""
        split = pc.extract_regex(words, PLAIN)
        letters = pc.utf8_lower(pc.struct_field(split, "letters")).dictionary_encode()
        # marks, or else the whole word where it isn't plain
        others = pc.if_else(pc.is_valid(split), pc.struct_field(split, "marks"), words).dictionary_encode()
        names = [x.dictionary.to_numpy(zero_copy_only=False).tolist() for x in (letters, others)]
        row, ids, size = self._ids(*names)
        row, size = np.append(row, len(size)), np.append(size, 0)  # the last row is no letters
        parts = np.empty((len(words), 2), np.int64)
        parts[:, 0] = row[pc.fill_null(letters.indices, len(row) - 1).to_numpy(zero_copy_only=False)]
        parts[:, 1] = row[others.indices.to_numpy(zero_copy_only=False) + len(names[0])]
        return _gather(ids, np.cumsum(size) - size, size, parts.reshape(-1)), size[parts].sum(1)

    def encode(self, texts: pa.Array, end: int) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts in a row, each with ``end`` after it, and their counts."""
        texts = texts.combine_chunks() if isinstance(texts, pa.ChunkedArray) else texts
        cut = pc.ascii_split_whitespace(pc.fill_null(texts, ""))
        word = cut.flatten().dictionary_encode()
        flat, size = self._words(word.dictionary)
        bounds = np.asarray(cut.offsets)[: len(cut) + 1].astype(np.int64) - cut.offsets[0].as_py()
        # each document's words, then the end id
        where = np.insert(word.indices.to_numpy(zero_copy_only=False), bounds[1:], len(size))
        flat, size = np.append(flat, np.int32(end)), np.append(size, 1)
        ids = _gather(flat, np.cumsum(size) - size, size, where)
        stops = np.concatenate([[0], np.cumsum(size[where])])
        return ids, np.diff(stops[np.concatenate([[0], np.cumsum(np.diff(bounds) + 1)])])


def _gather(flat: np.ndarray, first: np.ndarray, size: np.ndarray, which: np.ndarray) -> np.ndarray:
    """The stretches ``which`` of ``flat``, which start at ``first`` and are ``size`` long, in a row."""
    n = size[which]
    stop = np.cumsum(n)
    at = np.repeat(first[which] - stop + n, n)
    at += np.arange(len(at))
    return flat[at]


def _tokenizer(path: str) -> WordTokenizer:
    held = worker_cache()
    if ("tokenizer", path) not in held:
        held["tokenizer", path] = WordTokenizer(path)
    return held["tokenizer", path]


def _portions(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """Rows of several batches, about ``TEXT_BYTES`` of text: the more texts, the fewer distinct words each."""
    some: list[pa.RecordBatch] = []
    held = 0
    for batch in batches:
        for first in range(0, batch.num_rows, 1000):
            some.append(batch.slice(first, 1000))
            held += some[-1].column("text").nbytes
            if held >= TEXT_BYTES:
                yield pa.Table.from_batches(some)
                some, held = [], 0
    if some:
        yield pa.Table.from_batches(some)


def write_ids(docs: DataFrame, tokenizer_path: str, to: str, end: int = 2, group_ids: int = GROUP_IDS) -> None:
    """Encode every whole text, append ``end``, and write token files to the folder ``to``, in ascending doc_id order.

    A file is one row (part, chunk, n_docs, n_ids, file) of a Parquet table, so that Spark commits it
    whole or not at all on any store. Files hold whole documents, about ``group_ids`` ids each.
    Null texts are empty (the end id alone); null ids come first; repeated ids follow by text; an empty table writes no files.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, chunk = TaskContext.get().partitionId(), 0
        names: list = []
        counts: list[np.ndarray] = []
        held: list[np.ndarray] = []
        n = 0

        def flush() -> pa.RecordBatch:
            blob = pack(names, np.concatenate(counts).tolist(), np.concatenate(held))
            return pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([chunk], pa.int32()), pa.array([len(names)], pa.int64()), pa.array([n], pa.int64()), pa.array([blob], pa.binary())], names=["part", "chunk", "n_docs", "n_ids", "file"])

        for some in _portions(batches):
            ids, size = _tokenizer(tokenizer_path).encode(some.column("text"), end)
            names += some.column("doc_id").to_pylist()
            counts.append(size)
            held.append(ids)
            n += len(ids)
            del some
            if n >= group_ids:
                yield flush()
                names, counts, held, n, chunk = [], [], [], 0, chunk + 1
                pa.default_memory_pool().release_unused()
                trim()
        if names:
            yield flush()

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    rows = rows.repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")
    with small_batches(docs.sparkSession):
        rows.mapInArrow(run, "part int, chunk int, n_docs long, n_ids long, file binary").write.option("compression", "none").parquet(to)


def read_ids(spark, folder: str, with_ids: bool = True) -> DataFrame:
    """One row per document of the files in ``folder``: doc_id, start (ids before it), n_tokens, ids_crc32 (of little-endian unsigned 32-bit ids), ids (null without ``with_ids``)."""
    files = spark.read.schema("part int, chunk int, n_docs long, n_ids long, file binary").parquet(folder)
    parts = sorted(((r["part"], r["n"]) for r in files.groupBy("part").agg(F.sum("n_ids").alias("n")).collect()))
    before, total = [], 0
    for p, n in parts:
        before.append((p, total))
        total += n
    starts = F.broadcast(spark.createDataFrame(before, "part int, part_start long"))
    inside = Window.partitionBy("part").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    place = files.select("part", "chunk", "n_ids").withColumn("before", F.coalesce(F.sum("n_ids").over(inside), F.lit(0))).join(starts, "part")
    place = place.select("part", "chunk", (F.col("part_start") + F.col("before")).alias("file_start"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for blob, at in zip(batch.column("file"), batch.column("file_start").to_pylist(), strict=True):
                names, counts, ids = unpack(blob.as_py())
                stop = np.cumsum(counts)
                start = at + stop - counts
                raw = ids.astype("<u4")
                crc = [zlib.crc32(raw[b - n : b].tobytes()) for b, n in zip(stop.tolist(), counts, strict=True)]
                if with_ids:
                    lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], stop]), pa.int32()), pa.array(ids.astype(np.int32)))
                else:
                    lists = pa.nulls(len(names), pa.list_(pa.int32()))
                yield pa.RecordBatch.from_arrays([pa.array(names, pa.int64()), pa.array(start, pa.int64()), pa.array(counts, pa.int64()), pa.array(crc, pa.int64()), lists], names=["doc_id", "start", "n_tokens", "ids_crc32", "ids"])

    placed = bounded_join(files, place, ["part", "chunk"], "inner", 24)
    return placed.select("file", "file_start").mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long, ids array<int>")


def op3_token_files(spark, sf_dir: str) -> DataFrame:
    import uuid

    from subgrid import _tokenizer_assets

    folder = f"{shared_dir(spark).rstrip('/')}/subgrid-tokens-{uuid.uuid4().hex}"
    write_ids(spark.read.parquet(f"{sf_dir}/documents.parquet"), _tokenizer_assets.path("word_bpe_49k.json"), folder)
    return read_ids(spark, folder, with_ids=False).drop("ids")
