import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict
from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from subgrid.llm import automaton, decontaminate, hash_tree, jaccard_join, language, licenses, matroska, pfair_mix, suffix_dedup, token_files, toxicity
from subgrid.llm.common import cut
from subgrid.llm.components import components
from subgrid.llm.license_texts import NOTICES
from subgrid.llm.words import words


def table(spark, texts, **columns):
    rows = [(i, t) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, "doc_id long, text string")


# -- suffix-array dedup ------------------------------------------------------------------------------------------------


def brute_dedup(texts, size):
    counts = Counter(t[i : i + size] for t in texts for i in range(len(t) - size + 1))
    out = []
    for t in texts:
        gone = bytearray(len(t))
        for i in range(len(t) - size + 1):
            if counts[t[i : i + size]] > 1:
                gone[i : i + size] = b"\1" * size
        out.append((bytes(c for c, g in zip(t, gone, strict=True) if not g), sum(1 for i, g in enumerate(gone) if g and not (i and gone[i - 1]))))
    return out


def repetitive(seed):
    rng = random.Random(seed)
    words_ = ["".join(rng.choices("abcdé", k=rng.randint(2, 6))) for _ in range(40)]
    passage = " ".join(rng.choices(words_, k=150))
    texts = [" ".join(rng.choices(words_, k=rng.randint(0, 300))) for _ in range(25)]
    texts += [t[:200] + passage + t[200:] for t in texts[:12]] + [texts[3]] * 2 + ["same line here\n" * 90] * 2 + ["ab" * 600, "b" + "ab" * 700, "z" * 999, "", "x"]
    return texts


@pytest.mark.parametrize("hot", [2000, 2, 1])
def test_dedup_equals_brute_force(spark, hot):
    texts = repetitive(hot)
    got = {r["doc_id"]: (r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in suffix_dedup.remove_repeats(table(spark, texts), 400, hot).collect()}
    for i, (kept, spans) in enumerate(brute_dedup([t.encode() for t in texts], 400)):
        assert got[i] == (len(texts[i].encode()) - len(kept), spans, hashlib.sha256(kept).hexdigest())


def test_dedup_of_odd_rows(odd, none):
    rows = suffix_dedup.remove_repeats(odd).collect()
    assert len(rows) == 10
    assert sorted(r["n_removed"] for r in rows if r["doc_id"] in (4, 5)) == [r["n_bytes"] for r in rows if r["doc_id"] in (4, 5)]
    assert suffix_dedup.remove_repeats(none).collect() == []


# two of its 128-byte substrings, the smallest two, have hashes that agree in their first 44 bits
NEAR_TIE = (
    "jntxbqdvnztbsxuhrgmcygbsdfafiwemmvhcgqmrxmlmhppnyvgdjnpvgsdutoxctpdplhmjolyswuucphwkminujnnqlvjrxmlt"
    "hbhawfiwvjpmzdusxzsroknfufjtvwbrgxxftkdntjwdqxodoyfnswtmajpezomltnrbxcqsxzukjhtstmwqxaeotioaxjyhfhhu"
    "wvrotrkmsyyxktvmwdpxolbptcymtkuizixrumhxfxzsrgnmzdhopfeaosyrvpjrnzncimrdviuueitbrmidnvvzccftyftsirpd"
    "sexftmxxtmbxajevnexhujnpyicxccufaiueytpxjuutvxkyvpjqmvtasusqdsvhtzebmwcfhzwemafpfbpdxshyvdmffkbqfkgy"
)


@pytest.mark.parametrize("before", [600_000, 1_200_000])
def test_dedup_of_short_and_long_texts_at_near_ties(spark, before):
    filler = "".join(random.Random(before).choices("abcdefghijklmnopqrstuvwxyz", k=before))
    rows = suffix_dedup.remove_repeats(table(spark, [NEAR_TIE, filler + NEAR_TIE])).collect()
    assert sorted((r["doc_id"], r["n_removed"], r["n_spans"]) for r in rows) == [(0, 400, 1), (1, 400, 1)]


# -- language --------------------------------------------------------------------------------------------------------------


def test_language_held_out(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = language.op2_language_codes(spark, sf).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert np.mean([r["lang"] == r["lang_pred"] for r in got]) > 0.95


def test_codewords_are_apart():
    for n in (2, 4, 9, 20):
        c = language.codewords(n)
        assert min(np.abs(a - b).sum() / 2 for i, a in enumerate(c) for b in c[:i]) >= (1 if n == 2 else 3)


def test_language_of_odd_rows(odd, none):
    model = language.fit(odd)
    got = language.identify(odd, model).collect()
    assert len(got) == 10 and {r["lang_pred"] for r in got if r["text"] in (None, "", "*** 123 ###")} == {"und"}
    clashing = language.identify(odd.selectExpr("*", "1 AS lang_score"), model)
    assert clashing.columns.count("lang_score") == 1 and dict(clashing.dtypes)["lang_score"] == "double"
    empty = language.fit(none)
    assert empty.predict("words")[0] == "und" and language.identify(none, model).collect() == []


# -- token files ---------------------------------------------------------------------------------------------------------------


def test_coder_round_trip():
    rng = np.random.default_rng(0)
    for n in (0, 1, 2, 2047, 2048, 2049, 9000):
        ids = rng.integers(0, 1 << 24, n)
        ids[::2] = rng.integers(0, 5, len(ids[::2]))
        blob = token_files.pack([1, None], [n, 0], ids)
        names, counts, back = token_files.unpack(blob)
        assert names == [1, None] and counts == [n, 0] and (back == ids).all()


def test_coder_carries_and_shrinks():
    assert len(token_files.pack([0], [20_000], np.tile([5, 6, 7], 6667)[:20_000])) < 6_000
    blob = bytearray(token_files.pack([1], [3000], np.arange(3000)))
    blob[-5] ^= 1
    with pytest.raises(ValueError):
        token_files.unpack(bytes(blob))
    with pytest.raises(ValueError):
        token_files.unpack(b"nothing")


def test_coder_in_several_blocks(monkeypatch):
    monkeypatch.setattr(token_files, "BLOCK_IDS", 3000)
    monkeypatch.setattr(token_files, "STRANDS", 4)
    rng = np.random.default_rng(1)
    for n in (2999, 3000, 3001, 8191):
        ids = np.minimum(rng.zipf(1.3, n), (1 << 24) - 1)
        assert (token_files.unpack(token_files.pack([3], [n], ids))[2] == ids).all()


def test_every_damage_is_found():
    blob = token_files.pack([1, 2], [700, 500], np.arange(1200) % 97 * 501)
    for i in range(len(blob)):
        bad = bytearray(blob)
        bad[i] ^= 0x41
        try:
            found = token_files.unpack(bytes(bad))
        except ValueError:  # and nothing else
            continue
        assert (found[2] == np.arange(1200) % 97 * 501).all()  # a byte that no id needs


def test_words_of_many_batches_are_cut_once():
    from subgrid import _tokenizer_assets
    import pyarrow as pa

    path = _tokenizer_assets.path("word_bpe_49k.json")
    tokenizer = token_files.WordTokenizer(path, keep=50)
    rng = random.Random(3)
    alphabet = [chr(i) for i in range(1, 0x250)] + list("'st're ll<|endoftext|>\u0301\u0130\u212a\u3000\u00a0日本😀²Ⅷ½ ") * 4 + [" "] * 60 + list("abcXYZéÀÿß") * 10
    texts = ["".join(rng.choices(alphabet, k=rng.randint(0, 30))) for _ in range(4000)] + ["", None]
    batches = [pa.record_batch([pa.array(texts[a : a + 500], pa.string())], names=["text"]) for a in range(0, len(texts), 500)]
    portions = list(token_files._portions(iter(batches)))
    assert len(portions) == 1 and portions[0].num_rows == len(texts)
    for _ in range(2):  # the second time some words are known
        ids, size = tokenizer.encode(portions[0].column("text"), 2)
        stop = np.cumsum(size)
        for t, a, b in zip(texts, stop - size, stop, strict=True):
            assert ids[a:b].tolist() == tokenizer.library.encode(t or "", add_special_tokens=False).ids + [2]


def test_token_files_equal_the_library(spark, sf, odd, none, tmp_path):
    from subgrid import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    library = Tokenizer.from_file(path)
    extra = spark.createDataFrame([(10**9 + i, t) for i, t in enumerate(["It's <|endoftext|> déjà-vu!!", "é İstanbul ß Ⅷ ² x y", "日本語 テスト 😀!", "don't 'S we'LL 1234", None])], "doc_id long, text string")
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").unionByName(extra)
    token_files.write_ids(docs, path, f"file://{tmp_path}/t")
    got = token_files.read_ids(spark, f"file://{tmp_path}/t").orderBy("doc_id").collect()
    at = 0
    for r, d in zip(got, docs.orderBy("doc_id").collect(), strict=True):
        ids = library.encode(d["text"] or "", add_special_tokens=False).ids + [2]
        assert (r["doc_id"], r["start"], r["ids"], r["ids_crc32"]) == (d["doc_id"], at, ids, zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)
    token_files.write_ids(odd, path, f"file://{tmp_path}/o")
    assert token_files.read_ids(spark, f"file://{tmp_path}/o").count() == 10
    token_files.write_ids(none, path, f"file://{tmp_path}/n")
    assert token_files.read_ids(spark, f"file://{tmp_path}/n").count() == 0


# -- media ---------------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("lacing", list(matroska.LACINGS))
def test_media_round_trip(lacing):
    for n in (1, 7, 8, 9, 256, 257, 700):
        payload = random.Random(n).randbytes(192 * n)
        media = matroska.demux(b := matroska.mux(payload, lacing))
        assert matroska.payload_of(b, media) == payload
        assert [p[1] for p in media.packets] == [24_000_000 * i for i in range(n)]
        assert len(media.cues) == len(media.clusters)


def test_media_unknown_sizes_and_uneven_laces():
    frames = [b"a" * 300, b"b" * 3, b"c" * 700]
    blocks = [matroska.element(matroska.SIMPLE_BLOCK, b"\x81\x00\x05" + bytes([0x80 | matroska.LACINGS[k]]) + matroska._lace(frames, k)) for k in ("xiph", "ebml")]
    cluster = matroska.CLUSTER.to_bytes(4, "big") + b"\xff" + matroska.uint(matroska.TIMESTAMP, 10) + blocks[0] + matroska.element(matroska.BLOCK_GROUP, matroska.element(matroska.BLOCK, b"\x82\x00\x01\x00zz"))
    b = matroska._HEADER + matroska.SEGMENT.to_bytes(4, "big") + b"\x01" + b"\xff" * 7 + matroska._TRACKS + cluster + matroska.element(matroska.CLUSTER, matroska.uint(matroska.TIMESTAMP, 99) + blocks[1])
    media = matroska.demux(b)
    assert [b[p[2] : p[2] + p[3]] for p in media.packets] == [*frames, b"zz", *frames]
    assert [(p[0], p[1]) for p in media.packets][3] == (2, 11_000_000)


def test_media_times_follow_the_file():
    m = matroska
    info = m.element(m.INFO, m.uint(m.TIME_SCALE, 2_000_000))
    tracks = m.element(m.TRACKS, m.element(m.TRACK_ENTRY, m.uint(m.TRACK_NUMBER, 1) + m.uint(m.FRAME_TIME, 5_000_000)) + m.element(m.TRACK_ENTRY, m.uint(m.TRACK_NUMBER, 2)))
    lace = lambda track, flags: bytes([0x80 | track]) + b"\x00\x03" + bytes([flags | m.LACINGS["xiph"]]) + m._lace([b"a", b"bb", b"c"], "xiph")
    group = lambda *more: m.element(m.BLOCK_GROUP, m.element(m.BLOCK, lace(2, 0)) + b"".join(more))
    cluster = m.element(m.CLUSTER, m.uint(m.TIMESTAMP, 10) + m.element(m.SIMPLE_BLOCK, lace(1, 0)) + group(m.uint(m.BLOCK_TIME, 6)) + group(m.uint(m.REFERENCE, 1)))
    cues = m.element(m.CUES, m.element(m.CUE_POINT, m.uint(m.CUE_TIME, 10) + b"".join(m.element(m.CUE_POSITIONS, m.uint(m.CUE_TRACK, k) + m.uint(m.CUE_CLUSTER, 99)) for k in (1, 2))))
    for body in (info + tracks + cluster + cues, cues + cluster + tracks + info):
        media = m.demux(m._HEADER + m.element(m.SEGMENT, body))
        assert [(p[0], p[1], p[4]) for p in media.packets] == [(1, 26_000_000 + i * 5_000_000, False) for i in range(3)] + [(2, 26_000_000 + i * 4_000_000, True) for i in range(3)] + [(2, 26_000_000, False)] * 3
        assert media.cues == [(20_000_000, 1, 99), (20_000_000, 2, 99)]


def test_media_digests_equal_the_texts(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = {r["doc_id"]: r for r in matroska.op4_matroska(spark, sf).collect()}
    for d in docs.collect():
        raw = (d["text"] or "").encode()
        payload = raw + b" " * (-len(raw) % 192 if raw else 192)
        r, media = got[d["doc_id"]], matroska.mux(payload)
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]))
        assert (r["media_bytes"], r["media_sha256"]) == (len(media), hashlib.sha256(media).hexdigest()) and f"sum={sum(payload)};" in r["feature"]
    assert len(got) == docs.count()


def test_media_columns(spark, odd, none):
    media = matroska.mux_texts(odd)
    rows = matroska.describe_media(media).collect()
    assert len(rows) == 10
    for r in rows:
        assert r["payload_bytes"] % 192 == 0 and r["payload_bytes"] >= max(192, r["n_bytes"])
    assert matroska.packet_table(media).where("error IS NOT NULL").count() == 0
    broken = spark.createDataFrame([(1, bytearray(b"\x1a\x45junk")), (2, None)], "doc_id long, media binary")
    assert [r["doc_id"] for r in matroska.packet_table(broken).where("error IS NOT NULL").collect()] == [1]
    bad = {r["doc_id"]: r for r in matroska.describe_media(broken.selectExpr("doc_id", "1L AS n_bytes", "media")).collect()}
    assert bad[1]["error"] and bad[1]["media_bytes"] == 6 and bad[1]["payload_bytes"] is None and bad[2]["error"] == "no media"
    assert matroska.describe_media(matroska.mux_texts(none)).collect() == []


# -- automata ------------------------------------------------------------------------------------------------------------------


def test_matching_statistics_equal_brute_force():
    rng = random.Random(1)
    for _ in range(50):
        seqs = [[rng.randrange(3) for _ in range(rng.randint(1, 9))] for _ in range(3)]
        a = automaton.SuffixAutomaton()
        for s in seqs:
            a.add(s)
        a.close()
        stream = [rng.randrange(4) for _ in range(60)]
        v = n = 0
        for i, x in enumerate(stream):
            v, n = a.step(v, n, x)
            want = max(m for m in range(i + 2) if not m or any(stream[i + 1 - m : i + 1] == s[j : j + m] for s in seqs for j in range(len(s))))
            assert n == want
            assert set(a.whole(v, n)) == {k for k, s in enumerate(seqs) if stream[: i + 1][-len(s) :] == s}


def test_automaton_of_one_repeated_word_stays_small():
    import tracemalloc

    tracemalloc.start()
    m = decontaminate.ItemMatcher([("q", "word " * 100_000), ("r", "word " * 9), ("s", "other " * 12)], 10)
    _, most = tracemalloc.get_traced_memory()
    tracemalloc.stop()
    assert most < 300 << 20 and len(m.automaton.places) == 100_021
    assert m.hits([b"word"] * 12) == ([(0, 12)], {0, 1}, 12) and m.hits([b"word"] * 9) == ([(0, 9)], {1}, 9)


def brute_hits(doc, items, window):
    w, hit, found = words(doc), set(), set()
    for name, text in items:
        t = words(text)
        m = min(window, len(t))
        wins = {tuple(t[i : i + m]) for i in range(len(t) - m + 1)} if t else set()
        for i in range(len(w) - m + 1 if m else 0):
            if tuple(w[i : i + m]) in wins:
                hit |= set(range(i, i + m))
                found.add(name)
    return hit, found


def test_decontamination_equals_brute_force(spark):
    rng = random.Random(5)
    vocabulary = ["a", "b", "c", "dé", "E"]
    items = [(str(i), " ".join(rng.choices(vocabulary, k=k))) for i, k in enumerate([14, 30, 10, 3, 1, 0, 12])] + [("x", None), ("2", "a b c")]
    docs = [" ".join(rng.choices(vocabulary, k=rng.randint(0, 60))) + rng.choice(["", " " + items[1][1], " " + items[0][1] + "!"]) for _ in range(40)] + [None, ""]
    bench = spark.createDataFrame(items, "item_id string, text string")
    for items_used, b in ((items, bench), (items[:3], spark.createDataFrame(items[:3], "item_id string, text string"))):
        for r in decontaminate.match_items(table(spark, docs), b, block_words=20).collect():
            hit, found = brute_hits(docs[r["doc_id"]], items_used, 10)
            assert (r["n_hit"], set(r["items"])) == (len(hit), found)


def test_decontamination_modes(spark, odd, none):
    bench = spark.createDataFrame([("q", "one two three four five six seven eight nine ten")], "item_id string, text string")
    docs = table(spark, ["clean text stays here", "Start one, two three four five six seven eight nine TEN end."])
    assert [r["doc_id"] for r in decontaminate.decontaminate(docs, bench).collect()] == [0]
    assert decontaminate.decontaminate(docs, bench, max_coverage=1.0, mode="cut").orderBy("doc_id").collect()[1]["text"] == "Start  end."
    assert decontaminate.match_items(odd, bench).count() == 10 and decontaminate.match_items(none, bench).count() == 0
    assert decontaminate.match_items(docs, bench.limit(0)).where("n_hit > 0").count() == 0
    assert decontaminate.decontaminate(odd, bench).columns == odd.columns
    two = bench.unionByName(spark.createDataFrame([("r", "stays here")], "item_id string, text string"))
    assert decontaminate.decontaminate(docs, two, block_words=3).count() == 0
    assert [r["text"] for r in decontaminate.decontaminate(docs, two, max_coverage=1.0, mode="cut", block_words=3).orderBy("doc_id").collect()] == ["clean text ", "Start  end."]


def test_license_phrases_equal_brute_force(spark, odd, none):
    rng = random.Random(2)
    pool = "under the mit license apache version 2 cc by nc x".split()
    docs = [" ".join(rng.choices(pool, k=rng.randint(0, 80))) for _ in range(60)] + ["Licensed under the Apache License, Version 2.0.", "CC-BY-NC", None]
    for r in licenses.scan_licenses(table(spark, docs)).collect():
        w = [x.decode() for x in words(docs[r["doc_id"]])]
        places = [(i, label) for phrase, label in licenses.BASE_PHRASES.items() for i in range(len(w)) if w[i : i + len(phrase.split())] == phrase.split()]
        assert (r["n_words"], r["n_base"], r["first_word"], r["last_word"]) == (len(w), len(places), min((p[0] for p in places), default=None), max((p[0] for p in places), default=None))
        assert r["base_labels"] == ",".join(sorted({p[1] for p in places})) and set(filter(None, r["base_labels"].split(","))) <= set(r["labels"].split(","))
    assert licenses.scan_licenses(odd).count() == 10 and licenses.scan_licenses(none).count() == 0


def test_license_chains():
    s = licenses.LicenseScanner(licenses.BASE_PHRASES, NOTICES, 4, 8, 0.6)
    grant = NOTICES[0][1]
    _, _, spans = s.scan(words("before " + grant.replace("free of charge", "free, entirely free of any charge") + " after"))
    assert [x[2] for x in spans] == ["mit"] and spans[0][3] > 0.6
    assert s.scan(words("the license of this work and other software"))[2] == []


def test_whole_notices_are_told_apart(spark):
    rows = [(i, f"/* Copyright 2020 Someone. {text.upper()}. */ int main() {{}}") for i, (_, text) in enumerate(NOTICES)]
    for r in licenses.scan_licenses(spark.createDataFrame(rows, "doc_id long, text string")).collect():
        n = len(words(NOTICES[r["doc_id"]][1]))
        full = [x for x in r["spans"] if x["stop"] - x["start"] == n and x["cover"] == 1.0 and x["start"] == 3]
        assert NOTICES[r["doc_id"]][0] in {x["label"] for x in full} and r["score"] == 1.0


# -- toxicity --------------------------------------------------------------------------------------------------------------------


def test_grammar_weighs_context():
    s = toxicity.ToxicityScorer({"idiot": 4.0, "vequ*": 4.0})
    plain, aimed, negated, told = (s.raw(t)[0] for t in ("An idiot here.", "You are an idiot.", "He is not an idiot.", "She said an idiot came."))
    assert aimed > plain > told > 0 and negated < plain
    assert s.raw("vequaire dans le texte")[0] > 0 and s.raw("vequ")[0] == 0 and s.raw("idiotic")[0] == 0
    assert s.raw("I will kill you")[0] > 0 and s.raw("they kill time")[0] >= 0 and s.raw("kill the process")[0] == 0
    assert s.raw(None) == (0.0, 0)


def test_toxicity_learns(spark):
    rng = random.Random(0)
    vocabulary = ["".join(rng.choices("abcdefg", k=5)) for _ in range(300)]
    docs, labels = [], []
    for i in range(400):
        w = rng.choices(vocabulary, k=40)
        if i % 5 == 0:
            w[rng.randrange(40)] = "zorp"
        docs.append((i, " ".join(w)))
        labels.append((i, int(i % 5 == 0)))
    d, y = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int")
    scorer = toxicity.fit(d.where("doc_id < 300"), y.where("doc_id < 300"))
    got = {r["doc_id"]: r["predicted"] for r in toxicity.score_toxicity(d, scorer).collect()}
    assert all(got[i] == int(i % 5 == 0) for i in range(300, 400))


def test_toxicity_of_odd_rows(spark, odd, none):
    scorer = toxicity.fit(none, spark.createDataFrame([], "doc_id long, toxic int"))
    assert {r["predicted"] for r in toxicity.score_toxicity(odd, scorer).collect()} == {0}
    assert toxicity.score_toxicity(none, scorer).collect() == []


# -- near duplicates ------------------------------------------------------------------------------------------------------------


def brute_components(texts, k, t):
    sets = {}
    for i, x in enumerate(texts):
        w = re.findall(rb"[^\x20\x09-\x0D]+", re.sub(rb"[A-Z]", lambda m: m[0].lower(), (x or "").encode()))
        sets[i] = frozenset([tuple(w)] if 0 < len(w) < k else [tuple(w[j : j + k]) for j in range(len(w) - k + 1)])
    parent, links = list(range(len(texts))), Counter()

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in sets:
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and Fraction(both, len(sets[i] | sets[j])) >= t:
                links.update((i, j))
                a, b = root(i), root(j)
                parent[max(a, b)] = min(a, b)
    return {i: (len(s), root(i), links[i]) for i, s in sets.items()}


def variants(seed):
    rng = random.Random(seed)
    vocabulary = [f"w{i}" for i in range(300)]
    texts = []
    for _ in range(8):
        base = rng.choices(vocabulary, k=rng.randint(5, 120))
        for _ in range(rng.randint(1, 14)):
            w = list(base)
            for _ in range(rng.choice([0, 0, 1, 2, 3])):
                w[rng.randrange(len(w))] = rng.choice(vocabulary)
            texts.append(" ".join(w).upper() if rng.random() < 0.2 else " ".join(w))
    for n in range(1, 31):  # longer and shorter by a few words, at every length
        base = [f"{n}x{j}" for j in range(n)]
        texts += [" ".join(base + ["more"] * (i % 4)) if i % 2 else " ".join(base[i // 2 :]) for i in range(rng.randint(2, 5))]
    return texts + ["one", "One", "one two", "", None, " "]


@pytest.mark.parametrize(("k", "t", "crowd", "known", "bits"), [(3, "0.9", 64, 1 << 19, 1 << 27), (5, "0.8", 64, 1 << 19, 64), (3, "0.8", 1, 1 << 19, 1 << 12), (2, "0.7", 3, 10, 128), (1, "0.95", 4, 0, 64), (2, "0.5", 64, 100, 1 << 20)])
def test_components_and_links_equal_brute_force(spark, monkeypatch, k, t, crowd, known, bits):
    for name, value in (("CROWD", crowd), ("KNOWN_TOKENS", known), ("SHARED_BITS", bits), ("BLOCK_TOKENS", 2000), ("BLOCK_SETS", 40)):
        monkeypatch.setattr(jaccard_join, name, value)
    texts = variants(k)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"], r["n_links"]) for r in jaccard_join.near_duplicates(table(spark, texts), k, t).collect()}
    assert got == brute_components(texts, k, Fraction(t))


def test_one_large_cluster_in_blocks(spark, monkeypatch):
    for name, value in (("CROWD", 8), ("BLOCK_TOKENS", 3000), ("BLOCK_SETS", 30)):
        monkeypatch.setattr(jaccard_join, name, value)
    rng = random.Random(3)
    base = [f"w{i}" for i in range(90)]
    texts = [" ".join(base[rng.randint(0, 4) :] + [f"e{rng.randint(0, 5)}"] * rng.randint(0, 5)) for _ in range(400)]
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"], r["n_links"]) for r in jaccard_join.near_duplicates(table(spark, texts), 3, "0.9").collect()}
    assert got == brute_components(texts, 3, Fraction("0.9"))


def test_lists_longer_than_what_is_held(spark):
    t = Fraction("0.9")
    postings = spark.range(500_000).selectExpr("7L AS token", "100L + id % 3 AS n", "id AS `group`")
    edges = jaccard_join.candidates(postings.unionByName(postings.limit(10)), t)
    found = components(cut(edges, "test"))
    assert found.agg(F.count(F.lit(1)), F.max("component")).first() == (500_000, 0)


@pytest.mark.parametrize("most", [0, 1 << 25])
def test_components_of_a_chain_and_a_hub(spark, monkeypatch, most):
    from subgrid.llm import components as module

    monkeypatch.setattr(module, "BROADCAST_BYTES", most)
    edges = [(i, i + 1) for i in range(60)] + [(100, 101 + i) for i in range(200)] + [(500, 400), (400, 300), (7, 7)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == dict.fromkeys(range(61), 0) | dict.fromkeys(range(100, 301), 100) | dict.fromkeys((400, 500), 100)


@pytest.mark.parametrize(("k", "t", "n"), [(3, "0.9", 9), (5, "0.8", 4), (2, "0.6", 2)])
def test_one_word_more_or_less_at_the_smallest_size(spark, k, t, n):
    texts = []
    for i in range(12):
        base = [f"d{i}w{j}" for j in range(n + k - 1)]  # n shingles
        more = [base + ["more"], ["more"] + base, base][i % 3]
        texts += [" ".join(base), " ".join(more), " ".join(base[:-1]), " ".join(base[1:])]
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"], r["n_links"]) for r in jaccard_join.near_duplicates(table(spark, texts), k, t).collect()}
    assert got == brute_components(texts, k, Fraction(t))
    assert got[1][:2] == (n + 1, 0) and got[5][:2] == (n + 1, 4)


def test_near_duplicates_of_odd_rows(odd, none):
    got = jaccard_join.near_duplicates(odd, 3, "0.9").collect()
    assert len(got) == 10
    assert {(r["component_id"], r["n_links"]) for r in got if r["doc_id"] in (4, 5)} == {(4, 1)}
    assert {(r["component_id"], r["n_links"]) for r in got if r["doc_id"] == 1} == {(1, 1)}
    assert jaccard_join.near_duplicates(none).collect() == []


def test_one_of_each_judges_rows(spark):
    long = " ".join(f"w{i}" for i in range(60))
    near, other = long + " end", " ".join(f"v{i}" for i in range(60))
    rows = [(3, long, "a"), (7, long, "b"), (7, other, "c"), (None, near, "d"), (None, other + " x", "e"), (9, "", "f"), (9, None, "g"), (None, None, "h"), (3, long, "i"), (None, "alone here", "j"), (None, "alone here", "k")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, first string")
    got = sorted((r["doc_id"] or 0, r["text"] or "") for r in jaccard_join.one_of_each(docs).collect())
    assert got == sorted([(3, long), (7, other), (9, ""), (9, ""), (0, ""), (0, "alone here")])
    assert jaccard_join.one_of_each(docs).columns == docs.columns


def test_long_texts_hash_alike():
    text = (" ".join(f"w{i % 5000}" for i in range(300_000))).encode()
    raw = np.frombuffer(text, np.uint8)
    whole, n = jaccard_join._long_text(raw)
    assert n[0] == 300_000 and len(set(whole.tolist())) == 5000


# -- sharding and mixing -----------------------------------------------------------------------------------------------------------


def test_shards(spark, odd, none):
    docs = spark.range(6000).select("id").withColumnRenamed("id", "doc_id").selectExpr("doc_id", "string(doc_id) AS text")
    rows = hash_tree.shard_documents(docs, hash_tree.HashTree.even(40), hash_tree.HashTree.even(41)).collect()
    assert all(r["grown_shard"] in (r["shard"], 40) for r in rows) and 60 < sum(r["grown_shard"] == 40 for r in rows) < 260
    slots = defaultdict(list)
    for r in rows:
        slots[r["shard"]].append(r["slot"])
        assert r["text_crc32"] == zlib.crc32(str(r["doc_id"]).encode()) and r["size"] == len(str(r["doc_id"])) + 16
    assert len(slots) == 40 and all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert all(90 < len(s) < 220 for s in slots.values())
    again = {r["doc_id"]: r["shard"] for r in hash_tree.shard_documents(docs.where("doc_id % 7 = 0"), hash_tree.HashTree.even(40)).collect()}
    assert all(again[r["doc_id"]] == r["shard"] for r in rows if r["doc_id"] in again)
    assert len(hash_tree.shard_documents(odd, hash_tree.HashTree.even(3)).collect()) == 10
    assert hash_tree.shard_documents(none, hash_tree.HashTree.even(40)).collect() == []


def test_weights_move_keys_into_their_subtree_only(spark):
    docs = spark.range(4000).selectExpr("id AS doc_id")
    tree = hash_tree.HashTree.even(20)
    heavier = tree.with_weight(3, 3.0)
    for r in hash_tree.movement(docs, tree, heavier).collect():
        assert r["shard_before"] == r["shard_after"] or r["shard_after"] < 10  # the region of shard 3
    with pytest.raises(ValueError):
        tree.with_weight(3, 0.0)


def test_schedules_stay_within_a_block():
    rng = random.Random(4)
    for _ in range(30):
        share = pfair_mix.whole_weights({f"s{i}": rng.randint(1, 60) for i in range(rng.randint(1, 9))})
        plan, q, seen = pfair_mix.edf_cycle(share), sum(share.values()), Counter()
        for slot, (s, _, release, deadline) in enumerate(plan):
            assert release <= slot < deadline
            seen[s] += 1
            assert all(abs(Fraction(share[x] * (slot + 1), q) - seen[x]) < 1 for x in share)


@pytest.mark.parametrize("case", ["seven", "rare", "decimals"])
def test_mixture_keeps_its_weights_over_many_cycles(spark, case):
    weights = {"seven": {f"s{i}": 1 for i in range(7)}, "rare": {"a": 999, "b": 1}, "decimals": {"a": 0.123456789, "b": 0.3, "c": 0.0917}}[case]
    total = sum(Fraction(str(w)) for w in weights.values())
    target = {s: Fraction(str(w)) / total for s, w in weights.items()}
    rows = [(i, s) for j, s in enumerate(weights) for i in range(j * 10_000, j * 10_000 + int(2500 * target[s]) + j)]
    got = pfair_mix.mix_sources(spark.createDataFrame(rows, "doc_id long, source string"), weights, block_rows=1).collect()
    order = sorted((r["slot"], r["source"], r["phase"], r["release"], r["deadline"]) for r in got)
    assert [x[0] for x in order] == list(range(len(rows))) and sum(x[2] == 0 for x in order) > 2400
    seen = Counter()
    for slot, s, phase, release, deadline in order:
        assert release <= slot < deadline
        seen[s] += 1
        if phase == 0:
            assert all(abs(target[x] * (slot + 1) - seen[x]) < 1 for x in target)


def test_mixture(spark, odd, none):
    rows = [(i, "abc"[0 if i < 500 else 1 + i % 2]) for i in range(800)]
    docs = spark.createDataFrame(rows, "doc_id long, source string")
    got = pfair_mix.mix_sources(docs, {"a": 2, "b": 1, "c": 1}, block_rows=5).collect()
    blocks = {(r["source"], r["block"]): r["slot"] for r in got}
    assert len(got) == 800 and sorted(blocks.values()) == list(range(160))
    assert Counter(s for (s, _), slot in blocks.items() if slot < 80) == {"a": 40, "b": 20, "c": 20}
    with pytest.raises(ValueError):
        pfair_mix.mix_sources(docs, {"a": 1})
    assert pfair_mix.mix_sources(odd).count() == 10 and pfair_mix.mix_sources(none).count() == 0
    assert pfair_mix.in_mixed_order(odd).columns == odd.columns and pfair_mix.in_mixed_order(odd).count() == 10
