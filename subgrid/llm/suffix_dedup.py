"""Suffix-array dedup by prefix-free parsing, spread over a cluster.

A byte is removed if a string of ``size`` bytes that covers it also starts somewhere else in the corpus.

1. Every window of ``size`` bytes has an anchor: the smallest rolling hash of its 128-byte substrings. Equal windows
   have equal anchors, so an anchor that occurs once rules out all of its windows.
2. For anchors that occur again, the text around them goes to the task of the anchor.
3. There the texts are parsed by rolling-hash triggers into phrases that overlap by the trigger's width. The
   suffix array of the dictionary of distinct phrases and the suffix array of the parse together order
   all window starts as the corpus' suffix array would. Equal windows are then neighbours, and
   neighbours are compared byte by byte.

What a text repeats within itself is settled there. Of an anchor that occurs very often, equal stretches are settled by 128-bit hashes first and
one of each is parsed; where even these are too many for a task, their windows are counted by such hashes.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgrid.llm.common import bounded_join, cut, slices, trim

COOL_TEXT, HOT_TEXT, SETTLED = 0, 1, 2
GRAM, PIECE, CHUNK, HOT = 128, 1 << 20, 1 << 19, 1000
_RNG = np.random.default_rng(20240229)
_BYTE = _RNG.integers(0, 1 << 63, 256, np.int64).astype(np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = np.uint64(0x9E3779B97F4A7C15)


def rolling(raw: np.ndarray, width: int) -> np.ndarray:
    """Polynomial hash of every ``width``-byte substring (width a power of two), mixed; by doubling."""
    h, w, power = _BYTE[raw], 1, _BASE
    while w < width:
        h = h[:-w] * power + h[w:]
        power = np.uint64(int(power) ** 2 & (1 << 64) - 1)
        w *= 2
    h = h ^ h >> np.uint64(29)
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ h >> np.uint64(32)


def window_anchors(raw: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Anchor hash, anchor place, first and last window start, for the runs of windows of ``raw`` that share an anchor."""
    n = len(raw) - size + 1
    if n <= 0:
        z = np.zeros(0, np.int64)
        return z.astype(np.uint64), z, z, z
    h = rolling(raw, GRAM)
    span = size - GRAM + 1
    bits = np.uint64((PIECE + size).bit_length())  # for any length alike: near ties of equal windows break the same way
    key = h >> bits << bits | np.arange(len(h), dtype=np.uint64)
    # smallest key of each window: prefix and suffix minima of blocks as long as the window
    pad = -len(key) % span
    block = np.concatenate([key, np.full(pad, np.iinfo(np.uint64).max, np.uint64)]).reshape(-1, span)
    ahead = np.minimum.accumulate(block, 1).reshape(-1)
    behind = np.minimum.accumulate(block[:, ::-1], 1)[:, ::-1].reshape(-1)
    least = np.minimum(behind[:n], ahead[span - 1 : span - 1 + n])
    at = (least & ((np.uint64(1) << bits) - np.uint64(1))).astype(np.int64)
    edge = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
    last = np.concatenate([edge[1:] - 1, [n - 1]])
    return h[at[edge]], at[edge], edge, last


def text_anchors(raw: np.ndarray, size: int) -> tuple[np.ndarray, ...]:
    """As ``window_anchors``, in pieces of 1 MB, so that long texts need little memory. Runs are cut at piece borders."""
    if len(raw) <= PIECE:
        return window_anchors(raw, size)
    parts = []
    for start in range(0, len(raw) - size + 1, PIECE):
        h, at, a, b = window_anchors(raw[start : start + PIECE + size - 1], size)
        parts.append((h, at + start, a + start, b + start))
    return tuple(np.concatenate(x) for x in zip(*parts, strict=True))


def _dense(keys: np.ndarray) -> np.ndarray:
    return np.unique(keys, return_inverse=True)[1].astype(np.int64)


def _doubled(symbol: np.ndarray, room: np.ndarray, width: int) -> np.ndarray:
    """Ranks of all suffixes by prefix doubling. ``room[i]`` is how many symbols suffix i has; what lies beyond counts as less than any.

    The first ranks are of as many symbols of ``width`` bits as a 63-bit number holds.
    """
    step = 63 // width
    key = np.zeros(len(symbol), np.int64)
    padded = np.concatenate([symbol + 1, np.zeros(step, np.int64)])
    for j in range(step):
        key <<= width
        key += np.where(room > j, padded[j : j + len(symbol)], 0)
    rank, most, seen = _dense(key), int(room.max(initial=0)), 0
    while step < most:
        classes = int(rank.max(initial=0)) + 1
        if classes == seen:
            break
        seen = classes
        k = np.flatnonzero(room > step)
        ahead = np.zeros(len(rank), np.int64)
        ahead[k] = rank[k + step] + 1
        rank = _dense(rank * (classes + 1) + ahead)
        step *= 2
    return rank


def repeated_starts(texts: list[bytes], first: np.ndarray, last: np.ndarray, size: int, width: int = 8, mod: int = 24) -> list[np.ndarray]:
    """For each text, the starts from ``first`` to ``last`` whose ``size`` bytes are also at another listed start, by prefix-free parsing."""
    lengths = np.array([len(t) for t in texts], np.int64)
    raw = np.frombuffer(b"".join(t + bytes(width) for t in texts), np.uint8)
    begin = np.cumsum(lengths + width) - lengths - width
    end = begin + lengths
    # 1. triggers cut the texts into phrases that overlap by ``width`` bytes
    h = rolling(raw, width)
    trigger = np.zeros(len(raw), bool)
    trigger[: len(h)] = h % np.uint64(mod) == 0
    for k in range(width):
        trigger[end + k] = False
    trigger[begin] = True
    at = np.flatnonzero(trigger)
    text_of = np.searchsorted(begin, at, side="right") - 1
    after = np.concatenate([at[1:], [0]])
    ends_text = np.concatenate([text_of[1:] != text_of[:-1], [True]])
    after[ends_text] = end[text_of[ends_text]]
    size_of = after - at + width
    # 2. the dictionary: distinct phrases, found by hash and length
    weights = np.cumprod(np.full(int(size_of.max()), _BASE), dtype=np.uint64)
    owner = np.repeat(np.arange(len(at)), size_of)
    inside = np.arange(int(size_of.sum())) - np.repeat(np.cumsum(size_of) - size_of, size_of)
    terms = _BYTE[raw[at[owner] + inside]] * weights[inside]
    sums = np.add.reduceat(terms, np.cumsum(size_of) - size_of)
    sums = (sums ^ sums >> np.uint64(31)) * np.uint64(0x94D049BB133111EB) + size_of.astype(np.uint64)
    _, sample, phrase = np.unique(sums, return_index=True, return_inverse=True)
    del terms, owner, inside
    # 3. suffix array of the dictionary, as ranks that equal suffixes share
    own = size_of[sample]
    place = np.cumsum(own) - own
    inside = np.arange(int(own.sum())) - np.repeat(place, own)
    letters = raw[np.repeat(at[sample], own) + inside].astype(np.int64)
    in_dictionary = _doubled(letters, np.repeat(own, own) - inside, 9)
    # 4. suffix array of the parse, phrases in dictionary order
    parse = _dense(in_dictionary[place][phrase])
    left = np.searchsorted(text_of, text_of, side="right") - np.arange(len(at))
    in_parse = _doubled(parse, left, int(parse.max() + 1).bit_length())
    next_rank = np.zeros(len(at), np.int64)
    inner = np.flatnonzero(~ends_text)
    next_rank[inner] = in_parse[inner + 1] + 1
    # 5. both together order the listed starts; equal windows are neighbours
    n = last - first + 1
    which = np.repeat(np.arange(len(texts)), n)
    offset = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n) + np.repeat(first, n)
    start = begin[which] + offset
    in_phrase = np.searchsorted(at, start, side="right") - 1
    suffix = in_dictionary[place[phrase[in_phrase]] + start - at[in_phrase]]
    order = np.lexsort((next_rank[in_phrase], suffix))
    window = np.lib.stride_tricks.sliding_window_view(raw, size)
    same = np.zeros(len(order) + 1, bool)
    for a in range(1, len(order), 8192):
        rows = slice(a, min(a + 8192, len(order)))
        x, y = start[order[a - 1 : rows.stop - 1]], start[order[rows]]
        maybe = np.flatnonzero((raw[x] == raw[y]) & (raw[x + size - 1] == raw[y + size - 1]) & (raw[x + size // 2] == raw[y + size // 2]))
        same[a + maybe] = (window[x[maybe]] == window[y[maybe]]).all(1)
    hit = np.zeros(len(order), bool)
    hit[order] = same[:-1] | same[1:]
    return np.split(offset, np.cumsum(n)[:-1]) if hit.all() else [o[k] for o, k in zip(np.split(offset, np.cumsum(n)[:-1]), np.split(hit, np.cumsum(n)[:-1]), strict=True)]


def _runs(starts: np.ndarray) -> list[tuple[int, int]]:
    """Runs of consecutive starts, (first, last)."""
    if not len(starts):
        return []
    starts = np.unique(starts)
    edge = np.flatnonzero(np.diff(starts) > 1)
    return list(zip(starts[np.concatenate([[0], edge + 1])].tolist(), starts[np.concatenate([edge, [len(starts) - 1]])].tolist(), strict=True))


def find_repeats(texts: DataFrame, size: int = 400, hot: int = HOT) -> DataFrame:
    """Starts of repeated windows: rows (key, first, last) of ``texts`` (key binary, raw binary, keys distinct)."""

    def anchors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            rows, hs, firsts, lasts, ats = [], [], [], [], []
            for i, raw in enumerate(batch.column("raw").to_pylist()):
                h, at, a, b = text_anchors(np.frombuffer(raw, np.uint8), size)
                if len(h):
                    rows.append(np.full(len(h), i))
                    hs.append(h)
                    ats.append(at)
                    firsts.append(a)
                    lasts.append(b)
            if rows:
                keys = batch.column("key").take(pa.array(np.concatenate(rows)))
                yield pa.RecordBatch.from_arrays([keys, pa.array(np.concatenate(hs).view(np.int64)), *(pa.array(np.concatenate(c).astype(np.int32)) for c in (ats, firsts, lasts))], names=["key", "anchor", "at", "first", "last"])

    found = cut(texts.select("key", "raw").mapInArrow(anchors, "key binary, anchor long, at int, first int, last int"), "anchors")
    place = F.struct("key", "at")
    counts = found.groupBy("anchor").agg(F.min(place).alias("low"), F.max(place).alias("high"), F.count(F.lit(1)).alias("n"))
    again = cut(counts.where(F.col("low") != F.col("high")).select("anchor", (F.col("n") > hot).alias("hot")), "again")
    listed = cut(bounded_join(found, again, ["anchor"], "inner", 24).groupBy("key").agg(F.collect_list(F.struct("anchor", "hot", "first", "last")).alias("runs")), "listed")

    def segments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["kind", "anchor", "mark", "key", "first", "last", "segment"]
        kinds = [pa.int32(), pa.int64(), pa.binary(), pa.binary(), pa.int32(), pa.int32(), pa.binary()]
        for batch in slices(batches):
            out: list[list] = [[] for _ in names]
            held = 0
            for key, raw, runs in zip(batch.column("key").to_pylist(), batch.column("raw").to_pylist(), batch.column("runs").to_pylist(), strict=True):
                same: dict[bytes, list[dict]] = {}
                for r in runs:
                    same.setdefault(raw[r["first"] : r["last"] + size], []).append(r)
                for segment, own in same.items():
                    r = own[0]
                    rows = [(HOT_TEXT if r["hot"] else COOL_TEXT, r["anchor"], hashlib.blake2b(segment, digest_size=16).digest() if r["hot"] else None, key, r["first"], r["last"], segment)]
                    if len(own) > 1:  # repeated in its own text: settled here, and shown once to the others
                        rows += [(SETTLED, None, None, key, x["first"], x["last"], None) for x in own]
                    for row in rows:
                        for column, value in zip(out, row, strict=True):
                            column.append(value)
                    held += len(segment) + 64 * len(rows)
                if held > 8 << 20:
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], names=names)
                    out, held = [[] for _ in names], 0
            if out[0]:
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], names=names)

    around = texts.select("key", "raw").join(listed, "key")
    around = around.mapInArrow(segments, "kind int, anchor long, mark binary, key binary, first int, last int, segment binary")
    around = cut(around, "segments")

    def parsed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys: list[bytes] = []
        firsts: list[int] = []
        lasts: list[int] = []
        texts_: list[bytes] = []
        held, current = 0, None

        def flush() -> Iterator[pa.RecordBatch]:
            if not texts_:
                return
            a = np.array(firsts, np.int64)
            got = repeated_starts(texts_, np.zeros(len(a), np.int64), np.array(lasts, np.int64) - a, size)
            rows = [(k, int(f) + x, int(f) + y) for k, f, s in zip(keys, a, got, strict=True) for x, y in _runs(s)]
            columns = list(zip(*rows, strict=True)) or [[], [], []]
            trim()
            yield pa.RecordBatch.from_arrays([pa.array(columns[0], pa.binary()), pa.array(columns[1], pa.int32()), pa.array(columns[2], pa.int32())], names=["key", "first", "last"])

        for batch in batches:
            for anchor, key, f, z, seg in zip(*(batch.column(c).to_pylist() for c in ("anchor", "key", "first", "last", "segment")), strict=True):
                if anchor != current and held > CHUNK:
                    yield from flush()
                    keys, firsts, lasts, texts_, held = [], [], [], [], 0
                current = anchor
                keys.append(key)
                firsts.append(f)
                lasts.append(z)
                texts_.append(seg)
                held += len(seg)
        yield from flush()

    def windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 100):
            for key, first, segment in zip(*(batch.column(c).to_pylist() for c in ("key", "first", "segment")), strict=True):
                n = len(segment) - size + 1
                marks = [hashlib.blake2b(segment[i : i + size], digest_size=16).digest() for i in range(n)]
                yield pa.RecordBatch.from_arrays([pa.array(marks, pa.binary()), pa.array([key] * n, pa.binary()), pa.array(range(first, first + n), pa.int32())], names=["mark", "key", "first"])

    runs = "key binary, first int, last int"
    found = around.where(F.col("kind") == SETTLED).select("key", "first", "last")
    cool = around.where(F.col("kind") == COOL_TEXT).select("anchor", "key", "first", "last", "segment")
    heated = around.where(F.col("kind") == HOT_TEXT)
    place = F.struct("key", "first")
    marks = cut(heated.groupBy("anchor", "mark").agg(F.count(F.lit(1)).alias("n"), F.min(place).alias("shown")), "marks")
    if not marks.isEmpty():
        # equal stretches of a hot anchor settle each other; one of each goes on, if there are few, else its windows are counted
        twice = marks.where("n > 1").select("anchor", "mark")
        found = found.unionByName(heated.join(twice, ["anchor", "mark"], "left_semi").select("key", "first", "last"))
        many = marks.groupBy("anchor").agg((F.count(F.lit(1)) > hot).alias("many"))
        one = heated.join(marks.select("anchor", "mark", "shown"), ["anchor", "mark"]).where(place == F.col("shown")).join(many, "anchor")
        cool = cool.unionByName(one.where(~F.col("many")).select(*cool.columns))
        single = one.where("many").select("key", "first", "segment").mapInArrow(windows, "mark binary, key binary, first int")
        again = single.groupBy("mark").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("mark")
        found = found.unionByName(single.join(again, "mark", "left_semi").select("key", "first", F.col("first").alias("last")))
    cool = cool.repartition("anchor").sortWithinPartitions("anchor").mapInArrow(parsed, runs)
    return found.unionByName(cool)


def spans_of(runs: list[tuple[int, int]], size: int) -> list[tuple[int, int]]:
    """Maximal byte runs (start, stop) covered by windows that start in ``runs``."""
    out: list[list[int]] = []
    for a, b in sorted(runs):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b + size)
        else:
            out.append([a, b + size])
    return [tuple(x) for x in out]


def remove_repeats(docs: DataFrame, size: int = 400, hot: int = HOT, with_text: bool = False) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_bytes, n_removed, n_spans, kept_sha256 (and kept, binary).

    Whole texts as UTF-8; null counts as empty; matches never cross documents. Equal texts of ``size`` bytes or
    more are removed whole, and one of them stands for all in the search. Repeated rows are two documents. Empty table:
    no rows. Other columns are ignored.
    """
    raw = F.coalesce(F.col("text").cast("string"), F.lit("")).cast("binary")
    base = docs.select("doc_id", raw.alias("raw")).withColumn("key", F.unhex(F.md5("raw"))).withColumn("n_bytes", F.length("raw").cast("long"))
    long = F.col("n_bytes") >= size
    copies = cut(base.where(long).groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("kept_id")).where("n > 1"), "copies")
    n_copies = copies.count()
    marked = bounded_join(base, copies.select("key", F.lit(True).alias("copied")), ["key"], "left", 40, n_copies)
    # every text once: those with copies come from one row each
    alone = marked.where(long & F.col("copied").isNull()).select("key", "raw")
    shown = bounded_join(base.where(long), copies.select("key", "kept_id"), ["key"], "inner", 48, n_copies).where(F.col("doc_id").eqNullSafe(F.col("kept_id"))).select("key", "raw").dropDuplicates(["key"])
    found = find_repeats(alone.unionByName(shown), size, hot)
    spans = cut(found.groupBy("key").agg(F.collect_list(F.struct("first", "last")).alias("runs")), "spans")

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            out: list[list] = [[] for _ in range(4)]
            for raw_, copied, runs in zip(batch.column("raw").to_pylist(), batch.column("copied").to_pylist(), batch.column("runs").to_pylist(), strict=True):
                gone = [(0, len(raw_))] if copied else spans_of([(r["first"], r["last"]) for r in runs or []], size)
                parts, at = [], 0
                for a, b in gone:
                    parts.append(raw_[at:a])
                    at = b
                kept = b"".join([*parts, raw_[at:]])
                for column, value in zip(out, (len(raw_) - len(kept), len(gone), hashlib.sha256(kept).hexdigest(), kept if with_text else None), strict=True):
                    column.append(value)
            arrays = [pa.array(c, k) for c, k in zip(out, (pa.int64(), pa.int64(), pa.string(), pa.binary()), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("n_bytes"), *arrays], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])

    # texts with copies go whole, so only others meet their spans
    wanted = ["doc_id", "n_bytes", "raw", "copied", "runs"]
    full = marked.where(F.col("copied").isNull()).join(spans, "key", "left").select(*wanted)
    full = full.unionByName(marked.where("copied").withColumn("runs", F.lit(None).cast(spans.schema["runs"].dataType)).select(*wanted))
    done = full.mapInArrow(keep, f"doc_id {dict(docs.dtypes)['doc_id']}, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")
    return done if with_text else done.drop("kept")


def op1_suffix_dedup(spark, sf_dir: str) -> DataFrame:
    return remove_repeats(spark.read.parquet(f"{sf_dir}/documents.parquet"))


ORACLE = """
WITH d AS (SELECT doc_id, encode(coalesce(text, '')) AS h, CAST(octet_length(encode(coalesce(text, ''))) AS BIGINT) AS n FROM documents),
w AS (SELECT doc_id, p, hash(h[p + 1:p + 400]) AS k FROM (SELECT doc_id, h, unnest(range(0, n - 399)) AS p FROM d WHERE n >= 400)),
t AS (SELECT k FROM w GROUP BY k HAVING count(*) > 1),
o AS (SELECT doc_id, p, CASE WHEN p <= lag(p) OVER (PARTITION BY doc_id ORDER BY p) + 400 THEN 0 ELSE 1 END AS fresh FROM w JOIN t USING (k)),
i AS (SELECT doc_id, p, sum(fresh) OVER (PARTITION BY doc_id ORDER BY p) AS run FROM o),
r AS (SELECT doc_id, run, min(p) AS a, max(p) + 400 AS b FROM i GROUP BY doc_id, run),
s AS (SELECT doc_id, count(*) AS n_spans, sum(b - a) AS n_removed FROM r GROUP BY doc_id),
x AS (SELECT doc_id, b AS start, lead(a) OVER (PARTITION BY doc_id ORDER BY a) AS stop FROM r UNION ALL SELECT doc_id, 0, min(a) FROM r GROUP BY doc_id),
kept AS (SELECT d.doc_id, string_agg(hex(h[start + 1:coalesce(stop, n)]), '' ORDER BY start, coalesce(stop, n)) AS h FROM x JOIN d USING (doc_id) GROUP BY d.doc_id)
SELECT d.doc_id, d.n AS n_bytes, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed, CAST(coalesce(n_spans, 0) AS BIGINT) AS n_spans, sha256(coalesce(unhex(kept.h), d.h)) AS kept_sha256
FROM d LEFT JOIN s USING (doc_id) LEFT JOIN kept ON kept.doc_id = d.doc_id
"""
