"""License scans: matching statistics against a generalised suffix automaton of licence tokens.

Phrases that stand whole in a document are counted at every place. Longer notices are found by
chaining maximal matches of a template in order, over small gaps, into a covered span.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgrid.llm.automaton import SuffixAutomaton
from subgrid.llm.common import slices
from subgrid.llm.license_texts import NOTICES
from subgrid.llm.words import words

#: Phrases whose every place counts, with their labels.
BASE_PHRASES = {
    "under the mit license": "mit",
    "apache license version 2": "apache-2",
    "cc by nc": "cc-by-nc",
}

class LicenseScanner:
    def __init__(self, phrases: dict[str, str], templates: list[tuple[str, str]], min_match: int, max_gap: int, min_cover: float) -> None:
        self.min_match, self.max_gap, self.min_cover = min_match, max_gap, min_cover
        self.vocabulary: dict[bytes, int] = {}
        self.automaton, self.labels, self.n_phrases = SuffixAutomaton(), [], len(phrases)
        for text, label in [*phrases.items(), *((t, x) for x, t in templates)]:
            self.automaton.add([self.vocabulary.setdefault(w, len(self.vocabulary)) for w in words(text)])
            self.labels.append(label)
        self.automaton.close()
        self.shortest = min(self.automaton.sizes, default=1)

    def scan(self, found: list[bytes]) -> tuple[list[int], set[str], list[tuple[int, int, str, float]]]:
        """Starts of phrases, their labels, and template spans (start, stop, label, cover)."""
        a, get = self.automaton, self.vocabulary.get
        starts: list[int] = []
        base: set[str] = set()
        maximal: dict[int, list[tuple[int, int, int]]] = defaultdict(list)
        state, length, last = 0, 0, -2
        for i, token in [(i, t) for i, t in enumerate(map(get, found)) if t is not None]:
            if i != last + 1:
                self._keep(maximal, state, length, last)
                state = length = 0
            grown = a.step(state, length, token)
            if grown[1] <= length:
                self._keep(maximal, state, length, last)
            (state, length), last = grown, i
            for n in a.whole(state, length):
                if n < self.n_phrases:
                    starts.append(i + 1 - a.sizes[n])
                    base.add(self.labels[n])
        self._keep(maximal, state, length, last)
        spans = [s for n, matches in maximal.items() for s in self._chain(n, matches)]
        return starts, base, spans

    def _keep(self, maximal: dict, state: int, length: int, last: int) -> None:
        if length >= min(self.min_match, self.shortest):
            for n, end in self.automaton.ends(state):
                if n >= self.n_phrases and length >= min(self.min_match, self.automaton.sizes[n]):
                    maximal[n].append((last + 1 - length, end + 1 - length, length))

    def _chain(self, n: int, matches: list[tuple[int, int, int]]) -> Iterator[tuple[int, int, str, float]]:
        """Matches in document and template order with small gaps, taken greedily from the left."""
        chain: list[tuple[int, int, int]] = []
        for m in [*sorted(matches), None]:
            if m is not None and chain:
                (s, t, size) = chain[-1]
                skip_doc, skip_template = m[0] - s - size, m[1] - t - size
                if -size < skip_doc <= self.max_gap and -size < skip_template <= self.max_gap and m[1] > t:
                    cut = max(0, -skip_doc, -skip_template)
                    if m[2] > cut:
                        chain.append((m[0] + cut, m[1] + cut, m[2] - cut))
                    continue
            if chain:
                cover = sum(c[2] for c in chain) / self.automaton.sizes[n]
                if cover >= self.min_cover:
                    yield chain[0][0], chain[-1][0] + chain[-1][2], self.labels[n], min(1.0, cover)
            chain = [m] if m is not None else []


SCAN_SCHEMA = "n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, spans array<struct<start:long,stop:long,label:string,cover:double>>"


def scan_licenses(docs: DataFrame, phrases: dict[str, str] | None = None, templates: list[tuple[str, str]] | None = None, min_match: int = 4, max_gap: int = 8, min_cover: float = 0.6) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score, spans.

    ``templates``: (label, notice); a label may have several, and a span is reported for each that is covered. Whole texts; null and empty texts have no words and no labels; repeated rows each get a row;
    an empty table gives none; other columns are ignored. ``score`` is 1 with a phrase, else the best template's covered share of at least ``min_cover``, else 0.
    """
    phrases, templates = phrases or BASE_PHRASES, templates if templates is not None else NOTICES

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = LicenseScanner(phrases, templates, min_match, max_gap, min_cover)
        span = pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64()), ("label", pa.string()), ("cover", pa.float64())]))
        for batch in slices(batches):
            out: list[list] = [[] for _ in range(8)]
            for text in batch.column("text").to_pylist():
                found = words(text)
                starts, base, spans = scanner.scan(found)
                spans.sort()
                row = (len(found), len(starts), min(starts, default=None), max(starts, default=None), ",".join(sorted(base)), ",".join(sorted(base | {s[2] for s in spans})), 1.0 if starts else max((s[3] for s in spans), default=0.0), [dict(zip(("start", "stop", "label", "cover"), s, strict=True)) for s in spans])
                for column, value in zip(out, row, strict=True):
                    column.append(value)
            kinds = [pa.int64()] * 4 + [pa.string()] * 2 + [pa.float64(), span]
            names = ["doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score", "spans"]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(c, k) for c, k in zip(out, kinds, strict=True))], names=names)

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {dict(docs.dtypes)['doc_id']}, {SCAN_SCHEMA}")


def op5_license_scan(spark, sf_dir: str) -> DataFrame:
    found = scan_licenses(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return found.select("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score", F.size("spans").alias("n_spans"))
