import os
import random

import pytest
from pyspark.sql import functions as F

from strandsift.llm.toxicity import SubwordBag, labelled_sample, op3_subword_toxicity, score_toxicity

SCHEMA = "doc_id long, text string, score int"


@pytest.fixture(scope="module")
def model():
    rng = random.Random(0)
    clean = "alpha bravo charlie delta echo foxtrot golf hotel india juliet kilo lima".split()
    texts, labels = [], []
    for i in range(200):
        words = [rng.choice(clean) for _ in range(rng.randint(5, 80))]
        if i % 2:
            words.insert(rng.randrange(len(words)), rng.choice(["blockhead", "scoundrel"]))
        texts.append(" ".join(words))
        labels.append(i % 2)
    return SubwordBag.fit(texts, labels)


def test_unseen_misspellings_share_vectors(model):
    calm = "alpha bravo charlie delta " * 30
    assert model.score(calm) < 0.3
    for word in ("blockhead", "BLOCKHEAD", "blockheadz", "scoundrell"):
        assert model.score(calm + word + " " + calm) > 0.7, word
    # The changed letter breaks half of the n-grams: doubtful, but far above clean text.
    assert model.score(calm + "sc0undrel " + calm) > 0.5


def test_odd_texts_are_scored(spark, model):
    rows = [(0, None, 0), (1, "", 0), (2, "?!", 0), (3, "a", 0), (None, "scoundrel " * 5000, 0), (3, "a", 0)]
    out = score_toxicity(spark.createDataFrame(rows, SCHEMA), model).collect()
    assert len(out) == 6 and all(0 <= r["score"] <= 1 for r in out)
    assert out[0]["score"] == out[1]["score"] == out[2]["score"]
    assert score_toxicity(spark.createDataFrame([], SCHEMA), model).count() == 0


def test_labels_may_be_repeated_null_or_missing(spark):
    docs = spark.createDataFrame([(i, f"t{i}", 0) for i in range(6)], SCHEMA)
    labels = spark.createDataFrame([(0, 1), (0, 0), (1, 0), (2, None), (99, 1)], "doc_id long, toxic int")
    assert sorted((r["text"], r["y"]) for r in labelled_sample(docs, labels, "toxic", 10)) == [("t0", 1), ("t1", 0)]
    assert labelled_sample(docs, labels.where("doc_id > 100"), "toxic", 10) == []
    assert SubwordBag.fit([], []).score("x") == 0.5


@pytest.mark.skipif(not os.path.isdir("/root/testdata/sf0.1"), reason="needs the given tables")
def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.1"
    known = op3_subword_toxicity(spark, sf).join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").where("held_out")
    row = known.agg(F.sum(F.col("predicted") * F.col("toxic")), F.sum("predicted"), F.sum("toxic")).first()
    assert row[0] >= 0.9 * row[1] and row[0] >= 0.6 * row[2]
