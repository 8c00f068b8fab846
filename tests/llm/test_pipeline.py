import os

import numpy as np
import pytest

import corpus_pipeline
from strandsift.llm import simhash_dedup

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")


def test_stages_in_order(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    seen = {}
    for name, stage in corpus_pipeline.STAGES:
        before, docs = docs, stage(spark, docs, SF).cache()
        seen[name] = docs.toPandas()
        if name != "source_mix":
            assert docs.columns == before.columns
    labels = spark.read.parquet(f"{SF}/labels.parquet").toPandas()
    good = set(labels[labels.quality == 1].doc_id)
    everything = set(spark.read.parquet(f"{SF}/documents.parquet").toPandas().doc_id)
    kept = set(seen["quality"].doc_id)
    assert len(good - kept) <= 1 and kept < everything
    near = seen["near_duplicates"]
    assert near.text.is_unique
    cut = seen["repeated_passages"]
    assert (cut.text.str.len() == cut.n_chars).all() and set(cut.doc_id) <= set(near.doc_id)
    assert set(seen["benchmark_passages"].doc_id) < set(cut.doc_id)
    mixed = seen["source_mix"]
    assert set(mixed.doc_id) <= set(seen["benchmark_passages"].doc_id) and (mixed.mix_taken > 0).all()
    assert (mixed.mix_taken == mixed.mix_pieces.map(lambda p: sum(x["to_word"] - x["from_word"] for x in p))).all()


def test_near_duplicate_stage_finds_what_all_pairs_find(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = docs.toPandas().sort_values("doc_id")
    sets = [set(simhash_dedup.shingle_hashes(t, 5).tolist()) for t in rows.text]
    near = np.array([[a is not b and len(a & b) >= 0.8 * len(a | b) for b in sets] for a in sets])
    a, _ = simhash_dedup.forest(near)
    want = set(rows.doc_id) - set(rows.doc_id.to_numpy()[a])
    got = set(corpus_pipeline.drop_near_duplicates(spark, docs, SF).toPandas().doc_id)
    assert got >= want and len(got - want) <= 0.05 * len(a)


def test_empty_documents(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, SF)
        assert docs.count() == 0
