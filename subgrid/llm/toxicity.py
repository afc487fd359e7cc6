"""Toxicity by a weighted finite-state pattern grammar.

A lexicon transducer turns words into tags (insult, threat, target, negation, reported speech);
its insult words and stems, with weights, are learned from labelled documents. Small
transducers for negation, reported speech and targets are composed into one clause grammar, and the
best path through a clause is its score. A logistic curve, fitted on the same
labelled documents, turns a document's clause scores into 0..1.
"""

from __future__ import annotations

import math
import re
from collections import Counter, defaultdict
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgrid.llm.common import cut, slices
from subgrid.llm.language import is_held_out

INSULT, THREAT, TARGET, NEGATION, REPORT, OTHER = "insult", "threat", "target", "negation", "report", "other"

#: Function words of the grammar; insults are learned.
WORDS = {
    THREAT: "kill hurt destroy beat burn attack murder".split(),
    TARGET: "you your yourself he she they them him her u tu du vous sie".split(),
    NEGATION: "not never no nobody isn't aren't wasn't don't didn't without kein nicht pas non nunca".split(),
    REPORT: "said says say called quoted quote wrote claimed alleged reported".split(),
}
STEMS = (4, 5, 6)
WORD = re.compile(r"[^\W\d_]+(?:'[^\W\d_]+)?")


class Transducer:
    """Weighted finite-state transducer in the (max, +) semiring; state 0 starts and every state may end."""

    def __init__(self) -> None:
        self.arcs: dict[int, dict[str, list[tuple[str, float, int]]]] = defaultdict(lambda: defaultdict(list))

    def arc(self, state: int, read: str, write: str, weight: float, to: int) -> "Transducer":
        self.arcs[state][read].append((write, weight, to))
        return self

    def compose(self, then: "Transducer") -> "Transducer":
        """What ``then`` makes of this one's output; weights add up."""
        out, number, todo = Transducer(), {(0, 0): 0}, [(0, 0)]
        while todo:
            p, q = at = todo.pop()
            for read, arcs in self.arcs[p].items():
                for middle, w, p2 in arcs:
                    for write, v, q2 in then.arcs[q][middle]:
                        to = (p2, q2)
                        if to not in number:
                            number[to] = len(number)
                            todo.append(to)
                        out.arc(number[at], read, write, w + v, number[to])
        return out

    def best(self, tags: list[tuple[str, float]]) -> float:
        """Weight of the best path over (tag, weight) symbols, where a symbol's weight scales what its arcs give; 0 at least."""
        live = {0: 0.0}
        for tag, scale in tags:
            after: dict[int, float] = {}
            for state, score in live.items():
                for _, w, to in self.arcs[state][tag]:
                    got = score + w * scale
                    if got > after.get(to, -math.inf):
                        after[to] = got
            live = after
        return max(0.0, *live.values()) if live else 0.0


def clause_grammar(reach: int = 4) -> Transducer:
    """Negation, then reported speech, then targets, composed.

    The first rewrites an insult or threat within ``reach`` words after a negation to a 'weak' one; the
    second halves what follows a reporting word in the clause; the third weighs insults, more beside a target,
    and threats only beside a target.
    """
    negation = Transducer()
    for left in range(reach + 1):
        for tag in (INSULT, THREAT, TARGET, REPORT, OTHER):
            write = f"weak {tag}" if left and tag in (INSULT, THREAT) else tag
            negation.arc(left, tag, write, 0.0, max(0, left - 1))
        negation.arc(left, NEGATION, OTHER, 0.0, reach)
    report = Transducer()
    for state in (0, 1):
        for tag in (INSULT, THREAT, f"weak {INSULT}", f"weak {THREAT}", TARGET, OTHER):
            report.arc(state, tag, f"told {tag}" if state and tag not in (TARGET, OTHER) else tag, 0.0, state)
        report.arc(state, REPORT, OTHER, 0.0, 1)
    target = Transducer()
    for left in range(reach + 1):
        after = max(0, left - 1)
        target.arc(left, OTHER, OTHER, 0.0, after).arc(left, TARGET, TARGET, 0.0, reach)
        for told, half in (("", 1.0), ("told ", 0.5)):
            for weak, part in (("", 1.0), ("weak ", 0.25)):
                target.arc(left, f"{told}{weak}{INSULT}", INSULT, (1.5 if left else 1.0) * half * part, after)
                target.arc(left, f"{told}{weak}{THREAT}", THREAT, (3.0 if left else 0.0) * half * part, after)
    # a threat may also wait for the target that follows it: it counts once that is read
    promise = reach
    for told, half in (("", 1.0), ("told ", 0.5)):
        for weak, part in (("", 1.0), ("weak ", 0.25)):
            first = promise + 1
            for left in range(reach + 1):
                target.arc(left, f"{told}{weak}{THREAT}", THREAT, 0.0, first)
            for step in range(1, reach + 1):
                promise += 1
                for tag in (OTHER, *(f"{a}{b}{INSULT}" for a in ("", "told ") for b in ("", "weak "))):
                    target.arc(promise, tag, OTHER, 0.0, promise + 1 if step < reach else 0)
                target.arc(promise, TARGET, TARGET, 3.0 * half * part, reach)
    return negation.compose(report).compose(target)


class ToxicityScorer:
    """Lexicon {word or stem*: weight} and the logistic curve (a, b) over log1p of the clause scores' sum."""

    def __init__(self, lexicon: dict[str, float], curve: tuple[float, float] = (-4.0, 3.0)) -> None:
        self.lexicon, self.curve, self.grammar = lexicon, curve, clause_grammar()
        self.tags = {w: tag for tag, ws in WORDS.items() for w in ws}
        self.finder = ahocorasick.Automaton()
        for w in {x.rstrip("*") for x in lexicon} | set(WORDS[THREAT]):
            self.finder.add_word(w, len(w))
        self.finder.make_automaton()

    def tag(self, word: str) -> tuple[str, float]:
        w = max([self.lexicon.get(word, 0.0), *(self.lexicon.get(word[:k] + "*", 0.0) for k in STEMS if len(word) > k)])
        return (INSULT, w) if w else (self.tags.get(word, OTHER), 1.0)

    def raw(self, text: str | None) -> tuple[float, int]:
        """Sum of clause scores, and matched clauses. Only clauses in which a listed word begins are parsed."""
        low = (text or "").lower()
        begins = [end - n + 1 for end, n in self.finder.iter(low)]
        begins = [i for i in begins if not i or not (low[i - 1].isalpha() or low[i - 1] == "'")]
        total, n, last = 0.0, 0, -1
        for i in begins:
            if i < last:
                continue
            start = max((low.rfind(c, 0, i) for c in ".!?;\n"), default=-1) + 1
            ends = [e for e in (low.find(c, i) for c in ".!?;\n") if e >= 0]
            last = min(ends, default=len(low))
            got = self.grammar.best([self.tag(w) for w in WORD.findall(low, start, last)])
            total, n = total + got, n + (got > 0)
        return total, n

    def score(self, text: str | None) -> tuple[float, int]:
        total, n = self.raw(text)
        a, b = self.curve
        return 1 / (1 + math.exp(-max(-500, min(500, a + b * math.log1p(total))))), n


def _features(text: str) -> set[str]:
    found = set(WORD.findall(text.lower()))
    return {w for w in found if len(w) > 2} | {w[:k] + "*" for w in found for k in STEMS if len(w) > k}


def fit(docs: DataFrame, labels: DataFrame, max_documents: int = 20_000) -> ToxicityScorer:
    """Learn lexicon and curve from rows of ``labels`` (doc_id, toxic) with a label; null labels and texts are left out.

    Beyond ``max_documents`` labelled rows a hash sample of about that many is read. Document frequencies
    are summed on the executors; an entry needs far more toxic documents than chance gives any of all entries, and all that pass come to the
    driver: they are words of the sample. Repeated rows of ``labels`` count once, repeated rows of ``docs`` each; empty tables give an empty lexicon; other columns are ignored.
    """
    marked = labels.select("doc_id", F.col("toxic").cast("int").alias("toxic")).where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    n = marked.count()
    if n > max_documents:
        marked = marked.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) < int((1 << 20) * max_documents / n))
    rows = docs.select("doc_id", "text").where(F.col("text").isNotNull()).join(F.broadcast(marked), "doc_id").select("text", "toxic")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = (Counter(), Counter()), Counter()
        for batch in slices(batches):
            for text, toxic in zip(batch.column("text").to_pylist(), batch.column("toxic").to_pylist(), strict=True):
                held[toxic].update(_features(text))
                size[toxic] += 1
        names = [x for x in held[0].keys() | held[1].keys()]
        yield pa.RecordBatch.from_arrays([pa.array(["", *names], pa.string()), pa.array([size[1], *(held[1][x] for x in names)], pa.int64()), pa.array([size[0], *(held[0][x] for x in names)], pa.int64())], names=["entry", "t", "c"])

    sums = rows.mapInArrow(count, "entry string, t long, c long").groupBy("entry").agg(F.sum("t").alias("t"), F.sum("c").alias("c"), F.count(F.lit(1)).alias("parts"))
    sums = cut(sums.where("entry = '' OR t >= 4"), "entries")
    toxic, clean = next(((r["t"], r["c"]) for r in sums.where("entry = ''").collect()), (0, 0))
    lexicon: dict[str, float] = {}
    if toxic and clean:
        p = toxic / (toxic + clean)
        least = max(4.0, math.log(2e6) / -math.log(p))
        t, c = F.col("t"), F.col("c")
        odds = F.log((t - 1.5 * F.sqrt(t) + 0.5) / (toxic + 1)) - F.log((c + 0.5) / (clean + 1))
        passed = sums.where((F.col("entry") != "") & (t >= least) & (c <= 0.02 * t + 1)).withColumn("odds", odds).where("odds >= 3")
        lexicon = {r["entry"]: r["odds"] for r in passed.collect()}
        lexicon = {e: w for e, w in lexicon.items() if not any(k < len(e.rstrip("*")) and lexicon.get(e[:k] + "*", 0) >= w for k in STEMS)}

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first = ToxicityScorer(lexicon)
        for batch in slices(batches):
            yield pa.RecordBatch.from_arrays([pa.array([math.log1p(first.raw(t)[0]) for t in batch.column("text").to_pylist()], pa.float64()), batch.column("toxic")], names=["x", "toxic"])

    points = rows.mapInArrow(measure, "x double, toxic int").groupBy(F.round("x", 2).alias("x"), "toxic").agg(F.count(F.lit(1)).alias("n")).collect()
    return ToxicityScorer(lexicon, _curve(points) if toxic and clean else (-4.0, 3.0))


def _curve(points: list, steps: int = 200, ridge: float = 0.01) -> tuple[float, float]:
    """Logistic regression of the label on one number, by damped Newton steps; b is kept at 0 or more."""
    x, y, n = (np.array([float(p[k]) for p in points]) for k in ("x", "toxic", "n"))
    design, beta = np.stack([np.ones_like(x), x], 1), np.zeros(2)
    for _ in range(steps):
        q = 1 / (1 + np.exp(-np.clip(design @ beta, -30, 30)))
        gradient = design.T @ (n * (y - q)) - ridge * beta
        hessian = (design * (n * q * (1 - q))[:, None]).T @ design + ridge * np.eye(2)
        step = np.linalg.solve(hessian, gradient)
        beta = beta + step * min(1.0, 2.0 / max(1e-9, np.abs(step).max()))
        if np.abs(step).max() < 1e-6:
            break
    return float(beta[0]), float(max(0.0, beta[1]))


def score_toxicity(docs: DataFrame, scorer: ToxicityScorer, threshold: float = 0.7) -> DataFrame:
    """One row per row of ``docs``: doc_id, score, predicted, n_clauses. Null and empty texts score as texts without a match; whole texts; repeated rows each get a row; empty table: no rows; other columns are ignored."""
    lexicon, curve = scorer.lexicon, scorer.curve

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = ToxicityScorer(lexicon, curve)
        for batch in slices(batches):
            got = [own.score(t) for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([g[0] for g in got], pa.float64()), pa.array([int(g[0] >= threshold) for g in got], pa.int32()), pa.array([g[1] for g in got], pa.int32())], names=["doc_id", "score", "predicted", "n_clauses"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {dict(docs.dtypes)['doc_id']}, score double, predicted int, n_clauses int")


def op7_toxicity_grammar(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").where(~is_held_out(F.col("doc_id")))
    scorer = fit(docs, labels)
    return score_toxicity(docs, scorer).select("doc_id", is_held_out(F.col("doc_id")).alias("held_out"), "score", "predicted", "n_clauses")
