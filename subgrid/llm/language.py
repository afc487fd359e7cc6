"""Language identification by error-correcting output codes.

Every language has a codeword. One binary classifier per bit, over hashed letter n-grams, tells
languages with that bit set from the others; the codeword with the smallest loss, each bit
weighted by how well its classifier separates, is chosen. A runner-up almost as near
flags the text as ambiguous.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from subgrid.llm.common import slices

BUCKETS = 1 << 15


def is_held_out(doc_id: Column) -> Column:
    """crc32 of the id's text mod 3 is 1; a null id is not held out."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def ngrams(text: str) -> np.ndarray | None:
    """Buckets of the text's letter 1-, 2- and 3-grams in lower case, words set apart by one space; None without letters."""
    code = np.frombuffer(text.lower().encode("utf-32-le", "replace"), np.uint32)
    if not len(code):
        return None
    low = code < 128
    letter = np.where(low, (code >= 97) & (code <= 122), False)
    if not low.all():
        high, at = np.unique(code[~low], return_inverse=True)
        letter[~low] = np.array([chr(c).isalpha() for c in high])[at]
    if not letter.any():
        return None
    code = np.where(letter, code, 32).astype(np.uint32)
    keep = letter.copy()
    keep[1:] |= letter[:-1]
    code = np.concatenate([[32], code[keep], [32]]).astype(np.uint32)
    one = code[1:-1] * np.uint32(0x9E3779B1)
    two = code[:-1] * np.uint32(0x85EBCA77) ^ code[1:] * np.uint32(0x9E3779B1)
    three = code[:-2] * np.uint32(0xC2B2AE3D) ^ two[1:] * np.uint32(0x27D4EB2F)
    mixed = np.concatenate([one, two * np.uint32(0x165667B1), three * np.uint32(0x2C1B3C6D)])
    return (mixed ^ mixed >> np.uint32(15)) * np.uint32(0x9E3779B1) >> np.uint32(17)


def codewords(n: int, seed: int = 0) -> np.ndarray:
    """n codewords of +1 and -1: every split up to six languages, else the random code with the widest gaps of 64 drawn."""
    if n <= 1:
        return np.ones((n, 1))
    if n <= 6:
        splits = [s for size in range(1, n) for s in combinations(range(n), size) if 0 in s]
        return np.array([[1.0 if i in s else -1.0 for s in splits] for i in range(n)])
    rng, bits = np.random.default_rng(seed), int(np.ceil(10 * np.log2(n)))
    drawn = [rng.choice([-1.0, 1.0], (n, bits)) for _ in range(64)]
    gap = [min(np.abs(c[i] - c[j]).sum() for i, j in combinations(range(n), 2)) for c in drawn]
    best = drawn[int(np.argmax(gap))]
    return best[:, np.abs(best.sum(0)) < n]


class CodeModel:
    """Codewords, bit classifiers and bit weights."""

    def __init__(self, languages: list[str], counts: np.ndarray, smooth: float = 0.5, seed: int = 0) -> None:
        self.languages, self.code = languages, codewords(len(languages), seed)
        share = (counts + smooth) / (counts.sum(1, keepdims=True) + smooth * BUCKETS) if len(languages) else np.zeros((0, BUCKETS))
        self.weights = np.zeros((BUCKETS, self.code.shape[1] if len(languages) else 1), np.float32)
        for b in range(self.code.shape[1] if len(languages) > 1 else 0):
            yes, no = share[self.code[:, b] > 0].mean(0), share[self.code[:, b] < 0].mean(0)
            self.weights[:, b] = np.log(yes / no)
        expected = share @ self.weights  # margin of an average text of each language
        apart = np.maximum(1e-6, (self.code * expected).min(0)) if len(languages) > 1 else np.ones(1)
        self.scale = 1.0 / np.maximum(1e-3, np.abs(expected).mean(0)) if len(languages) > 1 else np.ones(1)
        self.bit_weight = apart * self.scale / (apart * self.scale).sum()

    def decode(self, margin: np.ndarray) -> tuple[int, float, float]:
        """Language number, score in 0..1, and how much nearer it is than the runner-up."""
        z = self.code * (margin * self.scale)
        loss = (np.logaddexp(0, -2 * z) * self.bit_weight).sum(1)
        p = np.exp(-6 * (loss - loss.min()))
        order = np.argsort(loss, kind="stable")
        gap = float(loss[order[1]] - loss[order[0]]) if len(loss) > 1 else 1.0
        return int(order[0]), float(p[order[0]] / p.sum()), gap

    def predict(self, text: str | None) -> tuple[str, float, float]:
        found = ngrams(text) if text else None
        if found is None or not self.languages:
            return "und", 0.0, 0.0
        i, score, gap = self.decode(self.weights[found].mean(0, dtype=np.float64))
        return self.languages[i], score, gap


def fit(docs: DataFrame, max_documents: int = 40_000, max_languages: int = 64) -> CodeModel:
    """Learn from labelled rows (non-null lang and text). Beyond ``max_documents`` rows a hash sample of about that many is read.

    Only doc_id (to sample), text and lang are used; n-gram counts are summed on the executors,
    so the driver holds languages x 32,768 numbers.
    """
    known = docs.select("doc_id", "text", "lang").where(F.col("lang").isNotNull() & F.col("text").isNotNull())
    n = known.select("lang").count()
    if n > max_documents:
        known = known.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) < int((1 << 20) * max_documents / n))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, np.ndarray] = {}
        for batch in slices(batches):
            for text, lang in zip(batch.column("text").to_pylist(), batch.column("lang").to_pylist(), strict=True):
                found = ngrams(text)
                if found is not None:
                    held.setdefault(lang, np.zeros(BUCKETS, np.int64))
                    held[lang] += np.bincount(found, minlength=BUCKETS)
        for lang, c in held.items():
            at = np.flatnonzero(c)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(at), pa.string()), pa.array(at, pa.int32()), pa.array(c[at], pa.int64())], names=["lang", "bucket", "n"])

    sums = known.select("text", "lang").mapInArrow(count, "lang string, bucket int, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n"))
    rows = sums.groupBy("lang").agg(F.collect_list(F.struct("bucket", "n")).alias("counts")).limit(max_languages + 1).collect()
    if len(rows) > max_languages:
        raise ValueError(f"more than {max_languages} languages")
    rows.sort(key=lambda r: r["lang"])
    counts = np.zeros((len(rows), BUCKETS))
    for i, r in enumerate(rows):
        for c in r["counts"]:
            counts[i, c["bucket"]] = c["n"]
    return CodeModel([r["lang"] for r in rows], counts)


def identify(docs: DataFrame, model: CodeModel, min_gap: float = 0.02, prefix: str = "") -> DataFrame:
    """The rows and columns of ``docs`` with lang_pred, lang_score, lang_ambiguous (after ``prefix``, if given).

    Null or letterless text: ``und``, 0, false. Whole texts; repeated rows alike; empty table: no rows. Columns of
    ``docs`` with the new names are replaced.
    """
    new = {f"{prefix}lang_pred": pa.string(), f"{prefix}lang_score": pa.float64(), f"{prefix}lang_ambiguous": pa.bool_()}
    docs = docs.drop(*new)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            got = [model.predict(t) for t in batch.column("text").to_pylist()]
            columns = [[g[0] for g in got], [g[1] for g in got], [g[0] != "und" and g[2] < min_gap for g in got]]
            arrays = [*batch.columns, *(pa.array(c, k) for c, k in zip(columns, new.values(), strict=True))]
            yield pa.RecordBatch.from_arrays(arrays, names=[*batch.schema.names, *new])

    schema = T.StructType(list(docs.schema.fields))
    for name, kind in zip(new, ("string", "double", "boolean"), strict=True):
        schema = schema.add(name, kind)
    return docs.mapInArrow(run, schema)


def op2_language_codes(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    model = fit(docs.where(~is_held_out(F.col("doc_id"))))
    return identify(docs.select("doc_id", "text"), model).select("doc_id", is_held_out(F.col("doc_id")).alias("held_out"), "lang_pred", F.col("lang_score").alias("score"), F.col("lang_ambiguous").alias("ambiguous"))
