"""Benchmark decontamination by a generalised suffix automaton of normalised test items.

Training tokens are streamed through the automaton of all items. Where the longest matching
length reaches the window (10 words), the last window's words are hit; an item of fewer words
counts as one window. Spans of hit words can be reported, cut out, or drop their document.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType

from subgrid.llm.automaton import SuffixAutomaton
from subgrid.llm.common import cut, slices, worker_cache
from subgrid.llm.words import TO_WORDS, words

#: Words of items in one automaton (about 200 MB); a benchmark of more is matched in several passes over the documents, with one automaton each.
BLOCK_WORDS = 300_000


class ItemMatcher:
    """Automaton of one block of items, ready to stream documents."""

    def __init__(self, items: list[tuple[str, str | None]], window: int) -> None:
        self.window = window
        self.ids: list[str] = []
        self.vocabulary: dict[bytes, int] = {}
        self.automaton = SuffixAutomaton()
        pairs, shortest = set(), window
        for item_id, text in items:
            tokens = [self.vocabulary.setdefault(w, len(self.vocabulary)) for w in words(text)]
            if tokens:
                self.ids.append(item_id)
                self.automaton.add(tokens)
                pairs.update(zip(tokens, tokens[1:], strict=False))
                shortest = min(shortest, len(tokens))
        self.automaton.close()
        self.short = any(n < window for n in self.automaton.sizes)
        self.pairs = np.array(sorted(a * len(self.vocabulary) + b for a, b in pairs), np.int64)
        self.shortest = shortest
        self.of_state: dict[int, frozenset[int]] = {}

    def stretches(self, tokens: np.ndarray) -> list[tuple[int, int]]:
        """Maximal runs in which every two neighbours stand together in some item, long enough for a window."""
        known = np.flatnonzero(tokens >= 0)
        if not len(known):
            return []
        key = tokens[:-1] * len(self.vocabulary) + tokens[1:]
        if len(self.pairs) and len(key):
            at = np.minimum(np.searchsorted(self.pairs, key), len(self.pairs) - 1)
            joined = (self.pairs[at] == key) & (tokens[:-1] >= 0) & (tokens[1:] >= 0)
        else:
            joined = np.zeros(len(key), bool)
        edge = np.flatnonzero(np.diff(np.concatenate([[False], joined, [False]]).astype(np.int8)))
        runs = [(int(a), int(b) + 1) for a, b in edge.reshape(-1, 2) if b + 1 - a >= self.shortest]
        if self.shortest == 1:
            inside = np.zeros(len(tokens), bool)
            for a, b in runs:
                inside[a:b] = True
            runs += [(int(i), int(i) + 1) for i in known if not inside[i]]
        return sorted(runs)

    def hits(self, found: list[bytes]) -> tuple[list[tuple[int, int]], set[int], int]:
        """Merged spans of hit words (end exclusive), item numbers, longest matching length."""
        tokens = np.fromiter(map(self.vocabulary.get, found, _minus_ones()), np.int64, len(found))
        spans: list[list[int]] = []
        items: set[int] = set()
        longest, a = 0, self.automaton
        for start, end in self.stretches(tokens):
            state = length = 0
            for i in range(start, end):
                state, length = a.step(state, length, int(tokens[i]))
                longest = max(longest, length)
                reach = 0
                if length >= self.window:
                    reach = self.window
                    v = a.holder(state, self.window)
                    if v not in self.of_state:
                        self.of_state[v] = frozenset(n for n, _ in a.ends(v))
                    items |= self.of_state[v]
                if self.short and state:
                    for n in a.whole(state, min(length, self.window - 1)):
                        items.add(n)
                        reach = max(reach, a.sizes[n])
                if reach:
                    if spans and spans[-1][1] >= i + 1 - reach:
                        spans[-1] = [min(spans[-1][0], i + 1 - reach), i + 1]
                    else:
                        spans.append([i + 1 - reach, i + 1])
        return _merged(spans), items, longest


def _minus_ones() -> Iterator[int]:
    while True:
        yield -1


def _merged(spans: list) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for a, b in sorted(map(tuple, spans)):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [tuple(x) for x in out]


def without_spans(text: str, spans: list[tuple[int, int]]) -> str:
    """The text without the words of ``spans`` and what stands between words of one span."""
    raw = text.encode()
    flat = raw.translate(TO_WORDS)
    starts, ends, at = [], [], 0
    for w in flat.split():
        at = flat.index(w, at)
        starts.append(at)
        at += len(w)
        ends.append(at)
    out, last = [], 0
    for a, b in spans:
        out.append(raw[last : starts[a]])
        last = ends[b - 1]
    return b"".join([*out, raw[last:]]).decode()


def item_blocks(benchmark: DataFrame, block_words: int) -> Iterator[list[tuple[str | None, str | None]]]:
    """Items as (id, text) in blocks of about ``block_words`` words, one at a time; at least one."""
    block: list[tuple] = []
    size = 0
    for row in benchmark.select(F.col("item_id").cast("string"), F.col("text").cast("string")).toLocalIterator():
        n = len(row["text"] or "") // 5 + 1
        if block and size + n > block_words:
            yield block
            block, size = [], 0
        block.append(tuple(row))
        size += n
    yield block


FOUND = "n_words long, spans array<struct<start:long,stop:long>>, items array<string>, longest int"


def _matched(docs: DataFrame, benchmark: DataFrame, window: int, block_words: int, name: str) -> DataFrame:
    """``docs`` with a struct ``name`` of FOUND. Each block of items is one pass; what a pass found goes through the shared folder to the next."""
    schema = StructType([*docs.schema.fields, StructField(name, StructType.fromDDL(FOUND))])
    width = len(docs.columns)
    table, blocks = docs, item_blocks(benchmark, block_words)
    block = next(blocks)
    while block is not None:
        held = docs.sparkSession.sparkContext.broadcast((uuid.uuid4().hex, block))

        def run(batches: Iterator[pa.RecordBatch], held=held) -> Iterator[pa.RecordBatch]:
            cache, (key, items) = worker_cache(), held.value
            if cache.get("items", (None,))[0] != key:
                cache["items"] = (key, ItemMatcher(items, window))
            matcher = cache["items"][1]
            kind = pa.struct([("n_words", pa.int64()), ("spans", pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())]))), ("items", pa.list_(pa.string())), ("longest", pa.int32())])
            for batch in slices(batches):
                texts = batch.column(batch.schema.get_field_index("text")).to_pylist()
                before = batch.column(width).to_pylist() if batch.num_columns > width else [None] * len(texts)
                rows = []
                for text, known in zip(texts, before, strict=True):
                    found = words(text)
                    spans, items_, longest = matcher.hits(found)
                    names = {matcher.ids[x] for x in items_} - {None}
                    if known:
                        spans = _merged([*spans, *((s["start"], s["stop"]) for s in known["spans"])])
                        names |= set(known["items"])
                        longest = max(longest, known["longest"])
                    rows.append({"n_words": len(found), "spans": [{"start": a, "stop": b} for a, b in spans], "items": sorted(names), "longest": longest})
                columns = [batch.column(i) for i in range(width)]
                yield pa.RecordBatch.from_arrays([*columns, pa.array(rows, kind)], names=[*batch.schema.names[:width], name])

        table = table.mapInArrow(run, schema)
        block = next(blocks, None)
        if block is not None:
            table = cut(table, "matched")
            held.destroy()
    return table


def match_items(docs: DataFrame, benchmark: DataFrame, window: int = 10, block_words: int = BLOCK_WORDS, keep_text: bool = False) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_words, n_hit, spans, items (sorted), longest, n_items, coverage.

    Null and empty texts have no words; an item without words matches nothing; repeated rows
    each get a row; repeated item texts all count, repeated item_ids once. Empty ``docs``: no rows;
    empty ``benchmark``: nothing is hit. Other columns are ignored. Items beyond ``block_words``
    words go into further automata, each streamed in a pass of its own.
    """
    found = _matched(docs.select("doc_id", "text"), benchmark, window, block_words, "found").select("doc_id", "text", "found.*")
    n_hit = F.aggregate("spans", F.lit(0).cast("long"), lambda n, s: n + s["stop"] - s["start"])
    found = found.withColumn("n_hit", n_hit).withColumn("n_items", F.size("items").cast("long"))
    found = found.withColumn("coverage", F.when(F.col("n_words") > 0, F.col("n_hit") / F.col("n_words")).otherwise(F.lit(0.0)))
    return found if keep_text else found.drop("text")


def decontaminate(docs: DataFrame, benchmark: DataFrame, window: int = 10, max_coverage: float = 0.0, mode: str = "drop", block_words: int = BLOCK_WORDS) -> DataFrame:
    """``docs`` without what matches the benchmark; same columns.

    ``mode='drop'``: documents whose hit share exceeds ``max_coverage`` go. ``mode='cut'``: hit spans are
    removed from the text, and only documents beyond ``max_coverage`` go (use 1.0 to keep all). Null and empty texts stay; repeated
    rows are judged alike; empty table: no rows; columns may have any names.
    """
    if mode not in ("drop", "cut"):
        raise ValueError(f"mode {mode}")
    names, schema = docs.columns, docs.schema
    name = next(x for x in (f"found_{i}" for i in range(len(names) + 1)) if x not in names)
    spans = F.col(f"{name}.spans")
    n_hit = F.aggregate(spans, F.lit(0).cast("long"), lambda n, s: n + s["stop"] - s["start"])
    found = _matched(docs, benchmark, window, block_words, name)
    kept = found.where((F.size(spans) == 0) | (n_hit <= F.lit(max_coverage) * F.col(f"{name}.n_words")))
    if mode == "drop":
        return kept.select(*names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            at = batch.schema.get_field_index("text")
            gone = [[(s["start"], s["stop"]) for s in x["spans"]] for x in batch.column(len(names)).to_pylist()]
            texts = [without_spans(t, g) if g else t for t, g in zip(batch.column(at).to_pylist(), gone, strict=True)]
            columns = [batch.column(i) if i != at else pa.array(texts, batch.schema.field(at).type) for i in range(len(names))]
            yield pa.RecordBatch.from_arrays(columns, names=names)

    return kept.mapInArrow(run, schema)


def op10_decontaminate(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    found = match_items(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return found.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(F.concat_ws(",", "items"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))


ORACLE = """
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM documents),
b AS (SELECT CAST(item_id AS VARCHAR) AS item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM benchmark),
win AS (SELECT DISTINCT item_id, least(len(w), 10) AS n, array_to_string(w[p:p + least(len(w), 10) - 1], ' ') AS s
        FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS p FROM b WHERE len(w) > 0)),
sizes AS (SELECT DISTINCT n FROM win),
dw AS (SELECT doc_id, n, p, array_to_string(w[p:p + n - 1], ' ') AS s
       FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS p FROM d, sizes WHERE len(w) >= n)),
hit AS (SELECT dw.doc_id, dw.p, dw.n, win.item_id FROM dw JOIN win USING (n, s)),
words AS (SELECT doc_id, count(DISTINCT q) AS n_hit FROM (SELECT DISTINCT doc_id, unnest(range(p, p + n)) AS q FROM hit) GROUP BY doc_id),
items AS (SELECT doc_id, count(DISTINCT item_id) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS ids FROM (SELECT DISTINCT doc_id, item_id FROM hit) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN words ON d.doc_id = words.doc_id LEFT JOIN items ON d.doc_id = items.doc_id
"""
