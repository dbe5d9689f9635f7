import corpus_pipeline as p
from semipath.llm import language_id, line_dedup, minhash, quality_rules

from .fixtures import documents, rows


def test_stages_keep_columns_and_decisions_take_effect(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for name, stage in p.STAGES[:-1]:
        before, docs = docs, p.cut(stage(spark, docs, sf), name)
        assert docs.columns == list(p.COLUMNS)
        left = {r["doc_id"] for r in docs.select("doc_id").collect()}
        if name == "language_id":
            verdicts = language_id.identify(before)
        elif name == "quality_rules":
            verdicts = quality_rules.apply_rules(before, spark.read.parquet(f"{sf}/labels.parquet"))
        elif name == "near_duplicates":
            verdicts = minhash.near_duplicates(before)
        else:
            assert rows(docs, "doc_id", "text") == rows(line_dedup.dedup_lines(before), "doc_id", "text")
            continue
        assert left == {r["doc_id"] for r in verdicts.filter("kept").collect()}
    packed = p.STAGES[-1][1](spark, docs, sf)
    assert {r["doc_id"] for r in packed.select("doc_id").distinct().collect()} == {r["doc_id"] for r in docs.select("doc_id").collect()}


def test_odd_documents_and_large_rejections(spark, sf, monkeypatch):
    docs = documents(spark, extra=False)
    monkeypatch.setattr(p, "BROADCAST_IDS", 0)
    for _, stage in p.STAGES[:-1]:
        assert stage(spark, docs, sf).columns == list(p.COLUMNS)
    assert p.STAGES[0][1](spark, docs.limit(0), sf).count() == 0
