"""The pipeline's stages, each against brute force or its operator's rule on its own input."""

import corpus_pipeline
from pyspark.sql import functions as F

from slicewise.llm.common import table
from test_operators import brute_components, brute_measures

SF = "/root/testdata/sf0.001"


def test_stages_one_after_another(spark):
    docs = table(spark, SF, "documents")
    columns, names = docs.columns, []
    for name, stage in corpus_pipeline.STAGES:
        out = corpus_pipeline.staged(stage(spark, docs, SF), f"test-{name}")
        names.append(name)
        if name != "best_fit_packing":
            assert out.columns == columns and out.join(docs, "doc_id", "left_anti").count() == 0
        if name == "quality_rules":
            assert not any(brute_measures(r["text"])[5] for r in out.collect())
            assert out.count() >= 0.95 * docs.join(table(spark, SF, "labels").where("quality = 1"), "doc_id").count()
        if name == "near_duplicates":
            want = brute_components({r["doc_id"]: r["text"] for r in docs.collect()})
            assert sorted(r["doc_id"] for r in out.collect()) == sorted(k for k, v in want.items() if v[1] == k)
        if name == "best_fit_packing":
            assert {r[0] for r in out.select("doc_id").distinct().collect()} == {r[0] for r in docs.select("doc_id").collect()}
            assert out.groupBy("sequence_id").agg(F.sum("length").alias("n")).where("n > 4096").count() == 0
        docs = out
    assert len(names) == 4


def test_run_gives_the_last_stage(spark):
    out = corpus_pipeline.run(spark, SF)
    assert {"doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"} <= set(out.columns) and out.count() > 0


def test_stages_on_odd_rows_and_clashing_columns(spark):
    """Nulls, empty and repeated rows, an empty table; the documents' own columns of the operators' names pass unchanged."""
    docs = table(spark, SF, "documents")
    own = {"n_words": 7, "kept": "mine", "score": 0.25, "_text": "t", "predicted": 3, "held_out": "h", "node": 1}
    clash = docs.select("*", *(F.lit(v).alias(k) for k, v in own.items()))
    odd = clash.limit(40).unionByName(clash.limit(3)).unionByName(clash.limit(3).withColumn("text", F.lit(None).cast("string"))).unionByName(clash.limit(3).withColumn("doc_id", F.lit(None).cast("long"))).unionByName(clash.limit(1).withColumn("text", F.lit("")))
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs.where("false"), SF).count() == 0
        out = stage(spark, odd, SF)
        if name == "best_fit_packing":
            assert out.where("offset < 0 or length < 1 or offset + length > 4096").count() == 0 and out.select("doc_id").distinct().count() >= 40
        else:
            assert out.columns == odd.columns
            assert out.count() and out.select(*own).distinct().collect() == [tuple(own.values())]
