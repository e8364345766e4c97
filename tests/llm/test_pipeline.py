import corpus_pipeline
from pyspark.sql import functions as F

from upkeep.llm.common import table


def test_stages(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    at = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before, at = at, stage(spark, at, sf_dir).cache()
        assert at.columns == docs.columns, name
        assert not at.join(before, "doc_id", "left_anti").count(), name
    assert corpus_pipeline.STAGES[-1][1](spark, at, sf_dir).count() == at.count()


def test_near_stage_leaves_one_of_each_group(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    twice = docs.unionByName(docs.withColumn("doc_id", F.col("doc_id") + 1_000_000))
    left = corpus_pipeline.near(spark, twice.filter(F.length("text") > 200), sf_dir)
    assert not left.filter("doc_id >= 1000000").count()


def test_entry_lists_all():
    import __spark_entry__

    names = set(__spark_entry__.queries())
    assert {"pipeline", *(f"op{n}" for n in range(1, 11))} <= {n.split("_")[0] for n in names}
    assert set(__spark_entry__.oracle_sql()) <= names
