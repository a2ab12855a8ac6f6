"""The labelled samples are large enough for what only a few of their documents show."""

from pyspark.sql import functions as F

from tests.llm.helpers import documents
from topgrove.llm import op1_toxicity as op1
from topgrove.llm import op7_quality_classifier as op7
from topgrove.llm.common import fold_of
from topgrove.llm.labelled import FOLDS, HELD_OUT


def by_hash(spark):
    """Ids that may be learned from, in the order in which they are taken."""
    ids = spark.range(12_000).withColumnRenamed("id", "doc_id").where(fold_of(F.col("doc_id"), FOLDS) != HELD_OUT)
    return [r.doc_id for r in ids.orderBy(F.xxhash64("doc_id"), "doc_id").collect()]


def test_a_rare_clue_is_learned(spark):
    order = by_hash(spark)
    rare, common = {*order[100:104], *order[6000:6004]}, set(order[200:8000:20])
    rows = [(i, "A plain grimlex sentence." if i in rare else "A plain vileword sentence." if i in common else "A plain sentence.") for i in order]
    labels = spark.createDataFrame([(i, int(i in rare or i in common)) for i in order], "doc_id long, toxic int")
    model = op1.train_toxicity(documents(spark, rows), labels)
    asked = documents(spark, [(1, "A plain grimlex sentence."), (2, "A plain sentence.")])
    score = {r.doc_id: r.score for r in op1.score_toxicity(asked, model).collect()}
    assert score[1] >= op1.THRESHOLD > score[2]


def test_quality_sample(spark, monkeypatch):
    order = by_hash(spark)
    labels = spark.createDataFrame([(i, i % 2) for i in order], "doc_id long, quality int")
    monkeypatch.setattr(op7, "fitted", lambda sample, *_: sample.count())
    assert op7.train_quality(documents(spark, [(i, "a b c") for i in order]), labels) == 6000
