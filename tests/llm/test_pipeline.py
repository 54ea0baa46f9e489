from __future__ import annotations

import random

import corpus_pipeline

from weighted_sketch.llm import secret_scan


def test_stages_take_effect(spark, sf, tmp_path):
    """Planted rows: a toxic text, copies, a benchmark passage and a secret; clean rows stay."""
    d = spark.read.parquet(f"{sf}/documents.parquet")
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    passage = spark.read.parquet(f"{sf}/benchmark.parquet").first().text
    rng = random.Random(3)
    clean = lambda n: " ".join("".join(rng.choice("abcdefghij") for _ in range(6)) for _ in range(n))
    base = clean(120)
    rows = [(90_001, base), (90_002, base), (90_003, base + " more"), (90_004, clean(50) + " " + passage + " " + clean(50)), (90_005, clean(60) + " token = 0123456789abcdef0123456789abcdef01234567 " + clean(60)), (90_006, clean(100)), (90_007, None), (90_008, "")]
    planted = spark.createDataFrame([(i, t, "en", "planted", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    folder = str(tmp_path)
    d.unionByName(planted).write.parquet(f"{folder}/documents.parquet")
    labels.write.parquet(f"{folder}/labels.parquet")
    spark.read.parquet(f"{sf}/benchmark.parquet").write.parquet(f"{folder}/benchmark.parquet")
    out = corpus_pipeline.run(spark, folder)
    assert out.columns[:5] == d.columns
    got = {r.doc_id: r for r in out.where("doc_id > 90000").collect()}
    assert set(got) == {90_001, 90_005, 90_006, 90_007, 90_008}
    assert "[assign]" in got[90_005].text and got[90_005].n_chars == len(got[90_005].text)
    assert got[90_006].text == rows[5][1] and got[90_007].text is None
    assert out.where("rate < 0").count() == 0
    left = secret_scan.secret_spans(out.select("doc_id", "text")).where("n_assign + n_access + n_hex > 0")
    assert left.count() == 0


def test_stage_names_and_order():
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "ngram_jaccard", "decontamination", "secrets", "mixing"]
    assert corpus_pipeline.ORACLE_SQL is None


def test_stages_handle_nulls_empty_tables_and_clashing_names(spark, sf, tmp_path):
    names = ["_runs", "_scan_text", "_kept", "_hits", "_row", "_tokens", "_posterior", "rate", "mix_rate", "node", "words"]
    fixed = "doc_id long, text string, lang string, source string, n_chars long"
    rows = [(None, None, None, None, None), (None, "some words of a text without an id", "en", "s", 34), (1, None, "en", "s", None), (2, "", "en", "s", 0), (2, "", "en", "s", 0), (3, "!?", "en", "s", 2), (4, "word " * 30_000, None, "s", 150_000), (5, "plain words that nobody minds", "en", None, 29)]
    for kind, own in (("rows", rows), ("none", [])):
        folder = f"{tmp_path}/{kind}"
        docs = spark.createDataFrame(own, fixed).selectExpr("*", *[f"1 as {n}" for n in names])
        docs.write.parquet(f"{folder}/documents.parquet")
        for other in ("labels", "benchmark"):
            t = spark.read.parquet(f"{sf}/{other}.parquet")
            (t if own else t.limit(0)).write.parquet(f"{folder}/{other}.parquet")
        kept = spark.read.parquet(f"{folder}/documents.parquet")
        for name, stage in corpus_pipeline.STAGES[:-1]:
            kept = stage(spark, kept, folder)
            assert kept.columns == docs.columns, name
            left = sorted((r.doc_id is None, r.doc_id or 0, r.text or "") for r in kept.collect())
            want = len(own) - (1 if own and name not in ("toxicity",) else 0)  # the repeated row of id 2
            assert len(left) == want, name
            kept = spark.createDataFrame(kept.collect(), docs.schema)
        out = corpus_pipeline.run(spark, folder)
        assert out.columns[: len(docs.columns)] == docs.columns and out.count() == max(0, len(own) - 1)
