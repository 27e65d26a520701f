import corpus_pipeline as P
from hierscan.llm import decontaminate, near_dup, packing, quality_rules, toxicity
from hierscan.llm.common import table


def test_stages(spark, small):
    docs = table(spark, small, "documents")
    columns = docs.columns
    for name, stage in P.STAGES[:-1]:
        before = {r.doc_id for r in docs.select("doc_id").collect()}
        docs = stage(spark, docs, small)
        assert docs.columns == columns
        docs = spark.createDataFrame(docs.collect(), docs.schema)
        after = {r.doc_id for r in docs.select("doc_id").collect()}
        assert after and after <= before
    ids = sorted(r.doc_id for r in docs.collect())
    assert near_dup.near_duplicates(docs).where("doc_id <> component_id").count() == 0
    assert decontaminate.contamination(docs, table(spark, small, "benchmark")).where("contaminated").count() == 0
    got = P.packed(spark, docs, small)
    assert sorted({r.doc_id for r in got.collect()}) == ids
    assert P.run(spark, small).count() == got.count()


def test_odd_rows(spark, odd, nothing, small):
    for name, stage in P.STAGES[:-1]:
        assert stage(spark, odd, small).columns == odd.columns
        assert stage(spark, nothing, small).count() == 0
