import os
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from strandsift.llm.quality_ordinal import OrdinalModel, graded, op1_quality_ordinal, rate

SCHEMA = "doc_id long, text string, quality_grade string"


@pytest.fixture(scope="module")
def model():
    rng = random.Random(0)
    texts, ratings = [], []
    for i in range(400):
        grade = i % 4
        texts.append(" ".join(rng.choice(["fine", "prose", "reads"] if rng.random() < grade / 3 else ["$$", "##", "%%"]) for _ in range(40)))
        ratings.append(grade)
    return OrdinalModel.fit(texts, ratings)


def test_thresholds_are_ordered_and_grades_follow(model):
    assert model.grades == [0, 1, 2, 3] and (np.diff(model.cuts) > 0).all()
    grades = [model.expected(model.tails(t)) for t in ("$$ ## %% " * 20, "$$ fine ## $$ prose %% " * 10, "fine $$ prose reads fine prose " * 10, "fine prose reads " * 20)]
    assert grades == sorted(grades) and grades[0] < 0.6 and grades[3] > 2.4
    assert (np.diff(model.tails("fine $$")) <= 0).all()


def test_odd_texts_and_clashing_columns(spark, model):
    rows = [(0, None, "a"), (1, "", "b"), (None, "fine " * 20000, "c"), (3, "é\x00", None), (3, "é\x00", None)]
    frame = spark.createDataFrame(rows, SCHEMA).drop("quality_grade").withColumn("extra", F.lit(1))
    out = rate(frame, model, 1).collect()
    assert len(out) == 5 and all(0 <= r["quality_tail"] <= 1 and 0 <= r["quality_grade"] <= 3 and r["extra"] == 1 for r in out)
    assert out[0]["quality_tail"] == out[1]["quality_tail"]
    assert rate(frame.limit(0), model, 1).count() == 0
    clash = rate(spark.createDataFrame(rows, SCHEMA), model, 1)
    assert clash.columns == ["doc_id", "text", "quality_grade", "quality_tail"] and clash.count() == 5


def test_one_or_no_grade():
    assert OrdinalModel.fit([], []).expected(OrdinalModel.fit([], []).tails("x")) == 0
    assert OrdinalModel.fit(["a"], [2]).expected(np.zeros(0)) == 2


def test_grades_of_labels(spark):
    rows = [(0, 0, 1), (1, 1, 1), (2, 1, 0), (3, None, 1), (4, 1, None)]
    out = {r["doc_id"]: r["grade"] for r in graded(spark.createDataFrame(rows, "doc_id long, quality int, toxic int")).collect()}
    assert out == {0: 0, 1: 1, 2: 2, 4: 2}


@pytest.mark.skipif(not os.path.isdir("/root/testdata/sf0.01"), reason="needs the given tables")
def test_good_documents_stay(spark):
    sf = "/root/testdata/sf0.01"
    known = op1_quality_ordinal(spark, sf).join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id")
    assert known.where("quality = 1 AND NOT keep").count() <= 0.01 * known.where("quality = 1").count()
    assert known.where("quality = 0 AND keep").count() <= 0.1 * known.where("quality = 0").count()


@pytest.mark.skipif(not os.path.isdir("/root/testdata/sf0.01"), reason="needs the given tables")
def test_labels_that_were_held_out_are_told(spark):
    from strandsift.llm import quality_ordinal as q
    from strandsift.llm.common import fold, table

    docs, labels = (table(spark, "/root/testdata/sf0.01", n) for n in ("documents", "labels"))
    learnt = fold(F.col("doc_id"), 2) == 0
    rated = q.rate(docs.select("doc_id", "text"), q.fit_quality(docs, labels.where(learnt)), q.GRADE)
    met = rated.join(labels.where(~learnt & F.col("quality").isNotNull()), "doc_id").select("quality", (F.col("quality_tail") >= q.LEAST).cast("int").alias("kept")).collect()
    right = sum(r["quality"] == r["kept"] for r in met) / len(met)
    print("held out", len(met), right)
    assert len(met) > 100 and right > 0.9
