"""Plain versions of operators and pipeline stages that SQL can't express, row by row in Python, held against the results on whole tables."""

import itertools
import math
import random
import re
import struct
import zlib
from collections import Counter, defaultdict
from fractions import Fraction

import numpy as np
import pytest
import xxhash

import corpus_pipeline
from subgrid.llm import hash_tree, language, pfair_mix, registry, toxicity
from subgrid.llm.words import words


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.fixture(scope="module")
def rows(docs):
    return [r.asDict() for r in docs.collect()]


def held_out(doc_id):
    return zlib.crc32(str(doc_id).encode()) % 3 == 1


# -- language -------------------------------------------------------------------------------------------------------------------


def plain_ngrams(text):
    """The lower-cased text with one space for what isn't letters, none before the first letter, and a space at either end: all 1-grams between the ends, 2- and 3-grams."""
    letters = "".join(c if ("a" <= c <= "z" if ord(c) < 128 else c.isalpha()) else " " for c in text.lower())
    flat = " " + re.sub(" +", " ", letters).lstrip() + " "
    return flat[1:-1], [flat[i : i + n] for n in (1, 2, 3) for i in range(len(flat) - n + 1) if n > 1 or 0 < i < len(flat) - 1]


def bucket(gram):
    c = [ord(x) for x in gram]
    one = lambda x: x * 0x9E3779B1 % 2**32
    two = lambda x, y: x * 0x85EBCA77 % 2**32 ^ one(y)
    h = one(c[0]) if len(c) == 1 else two(*c) * 0x165667B1 % 2**32 if len(c) == 2 else (c[0] * 0xC2B2AE3D % 2**32 ^ two(c[1], c[2]) * 0x27D4EB2F % 2**32) * 0x2C1B3C6D % 2**32
    return (h ^ h >> 15) * 0x9E3779B1 % 2**32 >> 17


def plain_language(rows, learn):
    """Predictions from counts in dictionaries, codewords and loss-weighted decoding, one text at a time."""
    counts = defaultdict(Counter)
    for r in rows:
        if learn(r) and r["lang"] is not None and r["text"]:
            flat, grams = plain_ngrams(r["text"])
            if flat.strip():
                counts[r["lang"]].update(map(bucket, grams))
    langs = sorted(counts)
    code = language.codewords(len(langs))
    share = np.array([[(counts[x][b] + 0.5) / (sum(counts[x].values()) + 0.5 * language.BUCKETS) for b in range(language.BUCKETS)] for x in langs])
    weight = np.stack([np.log(share[c > 0].mean(0) / share[c < 0].mean(0)) for c in code.T], 1)
    expected = share @ weight
    scale = 1 / np.maximum(1e-3, np.abs(expected).mean(0))
    own = np.maximum(1e-6, (code * expected).min(0)) * scale
    out = []
    for r in rows:
        flat, grams = plain_ngrams(r["text"] or "")
        if not flat.strip():
            out.append(("und", 0.0, 0.0))
            continue
        margin = sum(weight[bucket(g)] for g in grams) / len(grams)
        loss = [sum(w * math.log1p(math.exp(-2 * c * m * s)) for w, c, m, s in zip(own / own.sum(), code[i], margin, scale, strict=True)) for i in range(len(langs))]
        order = sorted(range(len(langs)), key=lambda i: loss[i])
        p = [math.exp(-6 * (x - min(loss))) for x in loss]
        out.append((langs[order[0]], max(p) / sum(p), loss[order[1]] - loss[order[0]]))
    return out


def test_language_equals_its_plain_version(spark, sf, rows):
    want = plain_language(rows, lambda r: not held_out(r["doc_id"]))
    got = {r["doc_id"]: r for r in language.op2_language_codes(spark, sf).collect()}
    for r, (lang, score, gap) in zip(rows, want, strict=True):
        g = got[r["doc_id"]]
        assert g["held_out"] == held_out(r["doc_id"]) and abs(g["score"] - score) < 1e-4
        assert gap < 1e-4 and lang != "und" or g["lang_pred"] == lang


# -- toxicity --------------------------------------------------------------------------------------------------------------------


def plain_lexicon(rows, labels):
    seen, size = (Counter(), Counter()), Counter()
    for r in rows:
        if r["doc_id"] in labels and r["text"] is not None:
            found = set(re.findall(r"[^\W\d_]+(?:'[^\W\d_]+)?", r["text"].lower()))
            y = labels[r["doc_id"]]
            seen[y].update({w for w in found if len(w) > 2} | {w[:k] + "*" for w in found for k in (4, 5, 6) if len(w) > k})
            size[y] += 1
    least, out = max(4.0, math.log(2e6) / -math.log(size[1] / (size[0] + size[1]))), {}
    for w, t in seen[1].items():
        c = seen[0][w]
        if t < least:
            continue
        odds = math.log((t - 1.5 * math.sqrt(t) + 0.5) / (size[1] + 1) / ((c + 0.5) / (size[0] + 1)))
        if c <= 0.02 * t + 1 and odds >= 3:
            out[w] = odds
    return {w: x for w, x in out.items() if not any(k < len(w.rstrip("*")) and out.get(w[:k] + "*", 0) >= x for k in (4, 5, 6))}


def plain_clause(tags):
    """Best weight of all paths through the clause grammar, path by path."""
    g = toxicity.clause_grammar()

    def paths(state, rest):
        if not rest:
            yield 0.0
            return
        for _, w, to in g.arcs[state][rest[0][0]]:
            yield from (w * rest[0][1] + x for x in paths(to, rest[1:]))

    return max([0.0, *paths(0, tags)])


def test_best_paths_equal_all_paths():
    rng, g = random.Random(8), toxicity.clause_grammar()
    for _ in range(300):
        tags = [(rng.choice([toxicity.INSULT, toxicity.THREAT, toxicity.TARGET, toxicity.NEGATION, toxicity.REPORT, toxicity.OTHER]), rng.choice([1.0, 2.5])) for _ in range(rng.randint(0, 8))]
        assert abs(g.best(tags) - plain_clause(tags)) < 1e-9


def test_toxicity_learns_the_plain_lexicon(spark, sf, docs, rows):
    labels = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{sf}/labels.parquet").collect() if not held_out(r["doc_id"])}
    from pyspark.sql import functions as F

    marked = spark.read.parquet(f"{sf}/labels.parquet").where(~language.is_held_out(F.col("doc_id")))
    scorer = toxicity.fit(docs, marked)
    want = plain_lexicon(rows, labels)
    assert scorer.lexicon.keys() == want.keys() and all(abs(scorer.lexicon[w] - x) < 1e-9 for w, x in want.items())
    got = {r["doc_id"]: r for r in toxicity.op7_toxicity_grammar(spark, sf).collect()}
    for r in rows:
        score, _ = scorer.score(r["text"])
        g = got[r["doc_id"]]
        assert abs(g["score"] - score) < 1e-12 and g["predicted"] == int(score >= 0.7) and g["held_out"] == held_out(r["doc_id"])


# -- sharding --------------------------------------------------------------------------------------------------------------------


def plain_shard(key, tree):
    """Descent by weighted draws, hashed as Spark's xxhash64 does."""

    def hashed(*parts):
        h = 42
        for p in parts:
            if p is not None:
                raw = p.encode() if isinstance(p, str) else struct.pack("<i" if isinstance(p, np.int32) else "<q", p)
                h = xxhash.xxh64_intdigest(raw, h)
        return h

    def draw(level, node, weights):
        return min(range(len(weights)), key=lambda i: (-math.log(((hashed(key, level, node, np.int32(i)) >> 11) + 0.5) / 2**53) / weights[i], i))

    weight = lambda x: x[1] if isinstance(x[0], int) else sum(map(weight, x))
    r = draw("region", np.int32(0), [weight(x) for x in tree.regions])
    k = draw("rack", np.int32(r), [weight(x) for x in tree.regions[r]])
    s = draw("shard", np.int32(r * 4096 + k), [weight(x) for x in tree.regions[r][k]])
    return r, k, tree.regions[r][k][s][0]


def test_shards_equal_the_plain_descent(spark, sf, rows):
    tree, grown = hash_tree.HashTree.even(40), hash_tree.HashTree.even(41)
    got = {r["doc_id"]: r for r in hash_tree.op9_hash_tree_shards(spark, sf).collect()}
    slots = defaultdict(list)
    for r in rows:
        g, raw = got[r["doc_id"]], (r["text"] or "").encode()
        assert (g["region"], g["rack"], g["shard"]) == plain_shard(r["doc_id"], tree) and g["grown_shard"] == plain_shard(r["doc_id"], grown)[2]
        assert (g["size"], g["text_crc32"], g["law"]) == (len(raw) + 16, zlib.crc32(raw), "key")
        slots[g["shard"]].append(g["slot"])
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    for key, weights in itertools.product((None, -5, 2**40), ((1.0, 2.0, 0.5), (3.0,))):
        odd = hash_tree.HashTree(((tuple(enumerate(weights)),),))
        df = spark.createDataFrame([(key, "x")], "doc_id long, text string")
        assert hash_tree.shard_documents(df, odd).first()["shard"] == plain_shard(key, odd)[2]


# -- mixing ----------------------------------------------------------------------------------------------------------------------


def plain_mixture(sizes, weights, block_rows):
    """Slot by slot: of the blocks released by now, the one with the earliest deadline; sources that have run out leave the rest to the others."""
    left = {s: -(-n // block_rows) for s, n in sizes.items() if n}
    done, base, out = dict.fromkeys(left, 0), 0, {}
    slot, phase = 0, dict.fromkeys(left, 0)
    while left:
        total = sum(Fraction(str(weights[s])) for s in left)
        w = {s: Fraction(str(weights[s])) / total for s in left}
        ready = [(math.ceil((phase[s] + 1) / w[s]), s) for s in left if math.floor(phase[s] / w[s]) <= slot - base]
        deadline, s = min(ready)
        assert deadline > slot - base
        out[s, done[s]] = slot
        done[s], phase[s], left[s], slot = done[s] + 1, phase[s] + 1, left[s] - 1, slot + 1
        if not left[s]:
            del left[s]
            base, phase = slot, dict.fromkeys(left, 0)
    return out


@pytest.mark.parametrize("weights", [None, (3, 1, 2), (0.37, 1 / 3, 0.001)])
def test_mixture_equals_the_plain_schedule(spark, weights):
    sizes = {"a": 310, "b": 95, "c": 17}
    given = dict(zip(sizes, weights, strict=True)) if weights else None
    docs = spark.createDataFrame([(i, s) for i, s in enumerate("".join(s * n for s, n in sizes.items()))], "doc_id long, source string")
    got = {(r["source"], r["block"]): r["slot"] for r in pfair_mix.mix_sources(docs, given, block_rows=4).collect()}
    assert got == plain_mixture(sizes, given or dict.fromkeys(sizes, 1), 4)


def test_mixture_of_the_table_equals_the_plain_schedule(spark, sf, rows):
    got = pfair_mix.op6_pfair_mix(spark, sf).collect()
    sizes = Counter(r["source"] for r in rows)
    assert {(r["source"], r["block"]): r["slot"] for r in got} == plain_mixture(sizes, dict.fromkeys(sizes, 1), 64)
    place = defaultdict(list)
    for r in got:
        place[r["source"]].append(r["block"] * 64 + r["slot_row"])
    assert {s: sorted(p) for s, p in place.items()} == {s: list(range(n)) for s, n in sizes.items()}


# -- stages of the pipeline ------------------------------------------------------------------------------------------------------


def ids(df):
    return sorted(r["doc_id"] for r in df.select("doc_id").collect())


def test_language_stage_equals_its_plain_version(spark, sf, docs, rows):
    want = plain_language(rows, lambda r: not held_out(r["doc_id"]))
    kept = set(ids(corpus_pipeline.identify_language(spark, docs, sf)))
    for r, (lang, _, gap) in zip(rows, want, strict=True):
        assert abs(gap - 0.02) < 1e-4 or (r["doc_id"] in kept) == (lang != "und" and gap >= 0.02)


def test_jaccard_stage_equals_its_plain_version(spark, sf, docs, rows):
    sets = {}
    for r in rows:
        w = re.findall(rb"[^\x20\x09-\x0D]+", re.sub(rb"[A-Z]", lambda m: m[0].lower(), (r["text"] or "").encode()))
        sets[r["doc_id"]] = {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()
    root = {i: i for i in sets}
    for a, b in itertools.combinations(sorted(sets), 2):
        both = len(sets[a] & sets[b])
        if both and both * 5 >= len(sets[a] | sets[b]) * 4:
            low, high = sorted((root[a], root[b]))
            root = {i: low if x == high else x for i, x in root.items()}
    assert ids(corpus_pipeline.one_of_each_group(spark, docs, sf)) == sorted(i for i, x in root.items() if i == x)


def test_benchmark_stage_equals_its_plain_version(spark, sf, docs, rows):
    windows = set()
    for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect():
        w = words(r["text"])
        windows |= {tuple(w[i : i + 10]) for i in range(max(1, len(w) - 9))} if w else set()
    sizes = {len(w) for w in windows}
    hit = lambda w: any(tuple(w[i : i + n]) in windows for n in sizes for i in range(len(w) - n + 1))
    assert ids(corpus_pipeline.without_benchmark(spark, docs, sf)) == sorted(r["doc_id"] for r in rows if not hit(words(r["text"])))


def test_mixing_and_sharding_stages_equal_their_plain_versions(spark, sf, tmp_path, docs, rows):
    corpus_pipeline.mix_sources(spark, docs, sf).write.parquet(f"file://{tmp_path}/mixed")
    mixed = spark.read.parquet(f"file://{tmp_path}/mixed")
    place = mixed.selectExpr("doc_id", "source", "_metadata.file_name AS f", "_metadata.row_index AS i").collect()
    order = [r["source"] for r in sorted(place, key=lambda r: (r["f"], r["i"]))]
    sizes = Counter(r["source"] for r in rows)
    slots = plain_mixture(sizes, dict.fromkeys(sizes, 1), 64)
    want = [s for (s, b), _ in sorted(slots.items(), key=lambda x: x[1]) for _ in range(min(64, sizes[s] - 64 * b))]
    assert order == want
    tree = hash_tree.HashTree.even(40)
    got = {r["doc_id"]: (r["shard"], r["slot"]) for r in corpus_pipeline.shard(spark, mixed, sf).collect()}
    n = Counter()
    for r in sorted(place, key=lambda r: (r["f"], r["i"])):
        s = plain_shard(r["doc_id"], tree)[2]
        assert got[r["doc_id"]] == (s, n[s])
        n[s] += 1


def test_whole_pipeline_keeps_what_its_stages_keep(spark, sf, docs):
    held = docs
    for _, stage in corpus_pipeline.STAGES[:-1]:
        held = spark.createDataFrame(stage(spark, held, sf).collect(), docs.schema)
    assert ids(registry.pipeline(spark, sf)) == ids(held)
