"""The corpus pipeline stage by stage against plain Python on a small table."""

import random

import corpus_pipeline
from tilegraph.llm import quality
from tests.llm.test_dedup import slow_fingerprint, union_find
from tests.llm.test_text import graded


def test_pipeline_matches_plain_stages(spark, tmp_path):
    rng = random.Random(9)
    rows = [(i, t, rng.choice(["en", "de"]), f"src{rng.randint(0, 3)}") for i, t, _ in graded(200, 5)]
    grades = {i: g for i, _, g in graded(200, 5)}
    rows += [(1000 + i, t, lang, s) for i, t, lang, s in rows[:30]]
    spark.createDataFrame([(*r, len(r[1])) for r in rows], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, int(g == 2), int(g == 0)) for i, g in grades.items()], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality", "exact", "near", "mix", "pack"]
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    columns, seen = docs.columns, []
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        docs = stage(spark, docs, str(tmp_path))
        if k < 4:
            assert docs.columns == columns
        docs.write.parquet(f"{tmp_path}/{k}")
        docs = spark.read.parquet(f"{tmp_path}/{k}")
        seen.append([r.asDict() for r in docs.collect()])
    labels = spark.read.parquet(f"{tmp_path}/labels.parquet")
    chosen = {r["doc_id"] for r in quality.rated(spark.read.parquet(f"{tmp_path}/documents.parquet"), labels).where("selected").collect()}
    assert {r["doc_id"] for r in seen[0]} == chosen
    text = {i: t for i, t, *_ in rows}
    keep = {t: max(i for i in chosen if text[i] == t) for t in {text[i] for i in chosen}}
    assert {r["doc_id"] for r in seen[1]} == set(keep.values())
    ids = sorted(keep.values())
    f = {i: slow_fingerprint(text[i]) for i in ids}
    root = union_find(ids, [(a, b) for a in ids for b in ids if a < b and (f[a] ^ f[b]).bit_count() <= 2])
    assert {r["doc_id"] for r in seen[2]} == {i for i in ids if root[i] == i}
    assert {r["doc_id"] for r in seen[3]} <= {r["doc_id"] for r in seen[2]}
    assert {r["doc_id"] for r in seen[4]} == {r["doc_id"] for r in seen[3]}
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == len(seen[4])
