import os

import pytest
from pyspark.sql import functions as F

from strandsift.llm.language_mixture import MixtureModel, count_trigrams, op7_language_mixture, predict

SCHEMA = "doc_id long, text string, lang string, score int"
EN, DE = "the cat sat on the mat and then it left", "der hund lief und die katze schlief im haus"


def model(spark):
    rows = [(i, EN, "en", 0) for i in range(5)] + [(9, DE, "de", 0), (10, DE, "de", 0), (11, None, "de", 0), (12, "lost", None, 0), (13, "", "xx", 0)]
    return MixtureModel.fit(spark.createDataFrame(rows, SCHEMA))


def test_mixtures_and_odd_texts(spark):
    texts = [EN, DE, f"{EN} {DE} " * 8, None, "", "12 !?", "THE CAT", "x", EN * 2000]
    rows = [(i, t, None, 0) for i, t in enumerate(texts)] + [(None, DE, None, 0)]
    out = {r["doc_id"]: r for r in predict(spark.createDataFrame(rows, SCHEMA), model(spark)).collect()}
    assert [out[i]["lang_pred"] for i in (0, 1, 3, 4, 5, 6, None)] == ["en", "de", "und", "und", "und", "en", "de"]
    assert out[2]["languages"] == ["de", "en"] and all(0.3 < s < 0.7 for s in out[2]["shares"])
    assert out[0]["languages"] == ["en"] and out[8]["lang_pred"] == "en"
    assert all(0 <= r["score"] <= 1 for r in out.values())


def test_counts_cover_all_documents(spark):
    rows = [(i, "abc", "en", 0) for i in range(7)] + [(8, "abc", "de", 0)]
    counts = {r["lang"]: r["n"] for r in count_trigrams(spark.createDataFrame(rows, SCHEMA)).groupBy("lang").agg(F.sum("n").alias("n")).collect()}
    assert counts == {"en": 21, "de": 3}


def test_nothing_to_learn_from(spark):
    empty = spark.createDataFrame([], SCHEMA)
    untaught = MixtureModel.fit(empty)
    assert [r["lang_pred"] for r in predict(spark.createDataFrame([(1, "hello", "en", 0)], SCHEMA), untaught).collect()] == ["und"]
    assert predict(empty, model(spark)).count() == 0


@pytest.mark.skipif(not os.path.isdir("/root/testdata/sf0.01"), reason="needs the given tables")
def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.01"
    both = op7_language_mixture(spark, sf).join(spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang"), "doc_id").where("held_out")
    assert both.where("lang = lang_pred").count() >= 0.97 * both.count()


def test_numbers_and_signs_are_no_letters_and_marks_are_parts_of_words(spark):
    from strandsift.llm.grams import LETTER, lower_words

    assert not any(LETTER.search(t) for t in ("²³", "①②", "½ ⅷ", "€ 12_3", "\u0301")) and LETTER.search("ª") and LETTER.search("ß")
    assert bytes(lower_words("हिन्दी कि")).decode() == " हिन्दी कि "
    out = predict(spark.createDataFrame([(1, "① ²", None, 0)], SCHEMA), model(spark)).collect()
    assert [r["lang_pred"] for r in out] == ["und"]
