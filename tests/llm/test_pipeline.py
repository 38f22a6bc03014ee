"""Each stage of the pipeline against brute force on the smallest documents."""

import re

import corpus_pipeline
from isoband.llm import jaccard_join, quality_rules
from tests_llm_brute import brute_groups, brute_runs, brute_rules


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["quality_rules", "line_runs", "jaccard_join", "mixing", "piece_lattice"]
    stages = [f for _, f in corpus_pipeline.STAGES]

    good = stages[0](spark, docs, sf).cache()
    assert good.columns == columns
    kept = {r.doc_id for r in good.collect()}
    for r in docs.collect():
        n, _, _, _, repeated = brute_rules(r.text)
        if n < 20 or 100 * repeated > 30 * n:
            assert r.doc_id not in kept
    assert kept == {r.doc_id for r in quality_rules.assess(docs).where("kept").collect()}

    clean = stages[1](spark, good, sf).cache()
    assert clean.columns == columns
    rows = sorted(good.collect(), key=lambda r: r.doc_id)
    gone = brute_runs([r.text for r in rows], 50)
    want = {}
    for r, g in zip(rows, gone):
        text = "\n".join(s for p, s in enumerate(r.text.split("\n")) if p not in g)
        if not g or re.search(r"[^\x20\x09-\x0D]", text):
            want[r.doc_id] = text
    assert {r.doc_id: r.text for r in clean.collect()} == want
    assert all(r.n_chars == len(r.text) for r in clean.collect())

    single = stages[2](spark, clean, sf).cache()
    ids = sorted(want)
    _, groups = brute_groups([want[k] for k in ids])
    assert single.columns == columns and {r.doc_id for r in single.collect()} == {ids[k] for k in set(groups)}

    mixed = stages[3](spark, single, sf).cache()
    assert mixed.columns == columns and 0 < mixed.count() <= single.count()
    pieces = stages[4](spark, mixed, sf)
    assert pieces.count() == mixed.count() and pieces.where("NOT round_trip").count() == 0


def test_run_and_odd_rows(spark, tmp_path):
    rows = [(None, None, None, None, None), (1, None, "en", "a", 0), (2, "", None, None, None), (3, "the and of " * 9 + "x", "en", "a", 1)]
    path = tmp_path / "documents.parquet"
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(str(path))
    out = corpus_pipeline.run(spark, str(tmp_path)).collect()
    # rules drop texts of fewer than 20 words and run-on repeats, so nothing but the odd row could be left
    kept = {r.doc_id for r in quality_rules.assess(spark.read.parquet(str(path))).where("kept").collect()}
    assert {r.doc_id for r in out} <= kept and len(out) <= len(kept) and all(r.round_trip for r in out)
    assert jaccard_join.similar_groups(spark, spark.read.parquet(str(path))).count() == 4
