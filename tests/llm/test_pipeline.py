import duckdb
from pyspark.sql import functions as F

import corpus_pipeline
from subgrid.llm import decontaminate, pfair_mix, registry


def test_stages_on_real_rows(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before = docs.count()
        docs = spark.createDataFrame(stage(spark, docs, sf).toPandas(), docs.schema)
        assert 0.5 * before < docs.count() <= before, name
    assert docs.select("doc_id").distinct().count() == docs.count()
    left = corpus_pipeline.shard(spark, docs, sf)
    assert left.count() == docs.count() and corpus_pipeline.run(spark, sf).count() == docs.count()


def test_stages_on_odd_rows(spark, sf, odd, none):
    docs = odd
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, sf)
        assert docs.columns == odd.columns
    texts = [r["text"] for r in docs.collect()]
    assert len(texts) == len(set(texts)) and None not in texts
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, none, sf).count() == 0, name


def test_slots_follow_the_mixture(spark, sf, monkeypatch):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    sources = sorted(r[0] for r in docs.select("source").distinct().collect())
    monkeypatch.setattr(corpus_pipeline, "STAGES", corpus_pipeline.STAGES[3:])
    found = []
    for weights in (None, {s: 1 + 9 * i for i, s in enumerate(sources)}):
        monkeypatch.setattr(corpus_pipeline, "TARGETS", weights, raising=False)
        place = {r["doc_id"]: (r["slot"], r["slot_row"]) for r in pfair_mix.mix_sources(docs, weights).collect()}
        rows = sorted((r["shard"], r["slot"], r["doc_id"]) for r in corpus_pipeline.run(spark, sf).collect())
        assert rows == [(s, sum(x[0] == s for x in rows[:i]), d) for i, (s, _, d) in enumerate(rows)]
        assert [d for _, _, d in rows] == [d for _, _, d in sorted(rows, key=lambda x: (x[0], place[x[2]]))]
        found.append(rows)
    assert found[0] != found[1]


def test_decontamination_equals_its_sql(spark, sf):
    con = duckdb.connect()
    for t in ("documents", "benchmark"):
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    want = con.sql(decontaminate.ORACLE)
    cols = sorted(want.columns)
    got = decontaminate.op10_decontaminate(spark, sf)
    assert sorted(got.columns) == cols
    assert sorted(tuple(r) for r in got.select(*cols).collect()) == sorted(tuple(dict(zip(want.columns, r, strict=True))[c] for c in cols) for r in want.fetchall())


def test_registry(spark, sf):
    assert {f"op{n}" for n in range(1, 11)} == {q.split("_")[0] for q in registry.queries()} - {"pipeline"}
    n = spark.read.parquet(f"{sf}/documents.parquet").count()
    for name in ("op1_suffix_dedup", "op4_matroska", "op5_license_scan", "op6_pfair_mix", "op9_hash_tree_shards"):
        found = registry.queries()[name](spark, sf)
        assert found.agg(F.count(F.lit(1)), F.count_distinct("doc_id")).first() == (n, n), name
