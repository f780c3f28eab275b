"""Held-out accuracy of the classifiers, their defined results, and the pipeline against its stages."""

import pytest

import __spark_entry__ as entry
import corpus_pipeline
from zoneroute.llm import quality_mil, toxicity_nb


def accuracy(spark, small, name, label):
    scored = entry.queries()[name](spark, small)
    labels = spark.read.parquet(f"{small}/labels.parquet")
    rows = scored.join(labels, "doc_id").filter("held_out").collect()
    assert rows and all(0 <= r["score"] <= 1 for r in rows)
    return sum(r["predicted"] == r[label] for r in rows) / len(rows), scored


@pytest.mark.parametrize("name,label,least", [("op2_quality_mil", "quality", 0.95), ("op3_toxicity_nb", "toxic", 0.9)])
def test_held_out(spark, small, name, label, least):
    got, scored = accuracy(spark, small, name, label)
    assert got >= least and scored.count() == spark.read.parquet(f"{small}/documents.parquet").count()


@pytest.mark.parametrize("module,label", [(quality_mil, "quality"), (toxicity_nb, "toxic")])
def test_defined_results(spark, module, label):
    docs = spark.createDataFrame([(1, None), (2, ""), (3, "one line"), (3, "one line"), (None, "x" * 5000)], "doc_id long, text string")
    none = spark.createDataFrame([], f"doc_id long, {label} int")
    one = spark.createDataFrame([(3, 1), (None, 0), (2, None)], f"doc_id long, {label} int")
    from pyspark.sql import functions as F

    for labels in (none, one):
        model = module.fit(toxicity_nb.training_sample(docs, labels, label, F.lit(True), 10))
        rows = module.score(docs, model).collect()
        assert len(rows) == 5 and all(0 <= r["score"] <= 1 for r in rows)


def test_pipeline(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    names = docs.columns
    kept = docs
    for name, stage in corpus_pipeline.STAGES[:3]:
        now = stage(spark, kept, small).cache()
        assert now.columns == names and now.count() <= kept.count()
        kept = now
    leaks = {r["doc_id"] for r in entry.queries()["op1_decontam"](spark, small).collect()}
    assert not leaks & {r["doc_id"] for r in kept.select("doc_id").collect()}
    assert kept.count() > 0.6 * docs.count()
