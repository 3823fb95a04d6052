"""The pipeline's stages against brute force, each on what the one before it kept."""

import re

import corpus_pipeline
from hgsketch.llm import exact_dedup, jaccard, pii, toxicity
from hgsketch.llm.queries import ORACLES, QUERIES
from hgsketch.llm.scratch import durable


def test_stages(spark):
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, kept = docs.columns, {}
    for name, stage in corpus_pipeline.STAGES:
        before = docs
        docs = durable(stage(spark, docs, sf))
        kept[name] = docs
        if name != "packing":
            assert docs.columns == columns
    model = toxicity.fitted(spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet"))
    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    stay = {d for d, t in texts.items() if model.score(t) < 0.5}
    assert {r[0] for r in kept["toxicity"].select("doc_id").collect()} == stay
    best: dict[str, tuple] = {}
    for d in stay:
        bare = re.sub(r"[\x20\x09-\x0D]", "", texts[d] or "")
        best[bare] = min(best.get(bare, (1, 0)), (-len(texts[d] or ""), d))
    assert {r[0] for r in kept["exact_dedup"].select("doc_id").collect()} == {d for _, d in best.values()}
    near = {r["doc_id"] for r in jaccard.links(kept["exact_dedup"]).collect() if r["doc_id"] == r["component_id"]}
    assert {r[0] for r in kept["ngram_jaccard_join"].select("doc_id").collect()} == near
    clean = {r["doc_id"]: r["text"] for r in kept["pii"].collect()}
    assert set(clean) == near
    for d, t in clean.items():
        assert not pii.patterns(t)
        if not pii.patterns(texts[d]):
            assert t == texts[d]
    assert kept["packing"].select("doc_id").distinct().count() == len(near)
    assert before.columns == columns


def test_queries_and_sql():
    assert {q.split("_")[0] for q in QUERIES} == {f"op{n}" for n in range(1, 11)}
    assert set(ORACLES) <= set(QUERIES) and corpus_pipeline.ORACLE_SQL is None
    assert exact_dedup.SQL
