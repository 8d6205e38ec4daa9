"""The pipeline's stages against brute force over the smallest documents."""

import corpus_pipeline
from attrloom.llm import decontam
from tests.llm.test_operators import brute_components, brute_figures


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    rows = {r["doc_id"]: r for r in docs.collect()}
    kept = corpus_pipeline.quality(spark, docs, sf)
    ok = set()
    for i, r in rows.items():
        n, _, _, _, repeat = brute_figures(r["text"])
        if n >= 10 and 100 * repeat <= 20 * n:
            ok.add(i)
    assert {r["doc_id"] for r in kept.collect()} == ok and kept.columns == columns
    one = corpus_pipeline.near_copies(spark, kept, sf)
    groups = brute_components([(i, rows[i]["text"]) for i in ok])
    assert {r["doc_id"] for r in one.collect()} == {i for i, (_, c) in groups.items() if c == i} and one.columns == columns
    clean = corpus_pipeline.decontaminate(spark, one, sf)
    items = spark.read.parquet(f"{sf}/benchmark.parquet").collect()
    flat = lambda t: " ".join(t.split())
    left = {r["doc_id"] for r in clean.collect()}
    for r in one.collect():
        holds = any(flat(x["text"]) in flat(r["text"]) for x in items if len(x["text"].split()) > decontam.GRAM)
        assert not (holds and r["doc_id"] in left)
    mixed = corpus_pipeline.mix(spark, clean, sf)
    assert mixed.columns == columns and {r["doc_id"] for r in mixed.collect()} <= left
    out = corpus_pipeline.run(spark, sf)
    n = [r["count"] for r in out.groupBy("shard").count().collect()]
    assert len(n) == 8 and max(n) - min(n) <= 1 and out.columns == [*columns, "shard", "slot"]
    assert out.count() == mixed.count()
