import numpy as np
from pyspark.sql import functions as F

from strandsift.llm.source_mix import hypergeometric, mix, source_targets, split_quotas, unit

SCHEMA = "doc_id long, source string, text string"


def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA)


def test_targets_fill_up_to_three_sizes(spark):
    rows = [("a", 10), ("b", 100), ("c", 1000), (None, 500)]
    got = {r["source"]: r for r in source_targets(spark.createDataFrame(rows, "source string, source_size long")).collect()}
    assert [got[s]["weight"] for s in ("a", "b", "c", None)] == [5.0, 2.0, 1.0, 5.0]
    assert got["a"]["target"] == 30 and got["b"]["target"] == 300
    assert abs(sum(r["target"] for r in got.values()) - 1610) < 1e-9
    assert abs(got[None]["target"] / got["c"]["target"] - 5) < 1e-9


def test_every_block_is_drawn_once_and_targets_are_met(spark):
    rng = np.random.default_rng(1)
    rows = [(i, ["s0", "s1", "s2", None][min(3, int(rng.integers(0, 6)))], " ".join(["w"] * int(rng.integers(0, 60)))) for i in range(300)]
    rows += [(5, "s0", "x y"), (5, "s0", "x y"), (900, "s9", None), (None, "s1", "a b c")]
    out = mix(docs(spark, rows), block_words=16, levels=3).toPandas()
    got = out.dropna(subset=["shard"])
    for _, one in got.groupby(got["source"].fillna("-")):
        taken = (one["to_word"] - one["from_word"]).sum()
        assert taken == np.floor(one["target"].iloc[0])
        assert ((one["to_word"] - one["from_word"]) > 0).all()
    per_doc = got.groupby(["doc_id", "slot", "bucket", got["source"].fillna("-")], dropna=False).apply(lambda g: (g["to_word"] - g["from_word"]).sum() - 3 * g["size"].iloc[0])
    assert (per_doc <= 0).all()
    shards = got.assign(n=got["to_word"] - got["from_word"]).groupby("shard")["n"].sum()
    assert len(shards) == 8 and shards.max() - shards.min() <= 4 * 16 + 16
    again = mix(docs(spark, rows).repartition(7), block_words=16, levels=3).toPandas()
    key = list(out.columns)
    assert out.astype(str).sort_values(key).values.tolist() == again.astype(str).sort_values(key).values.tolist()


def test_splitting_tree_keeps_quotas(spark):
    shards = split_quotas(spark.createDataFrame([([1000, 7, 0, 93],)], "parts array<bigint>"), 4, 3).collect()
    assert sorted(r["shard"] for r in shards) == list(range(16))
    assert np.array([r["parts"] for r in shards]).sum(0).tolist() == [1000, 7, 0, 93]
    sizes = [sum(r["parts"]) for r in shards]
    assert max(sizes) - min(sizes) <= 1


def test_draws_have_hypergeometric_mean_and_variance(spark):
    n = spark.range(4000).select(hypergeometric(F.lit(50).cast("long"), F.lit(20).cast("long"), F.lit(15).cast("long"), unit(3, F.col("id"))).alias("k"))
    k = n.toPandas()["k"].to_numpy()
    mean, var = 15 * 20 / 50, 15 * 0.4 * 0.6 * 35 / 49
    assert abs(k.mean() - mean) < 0.12 and abs(k.var() - var) < 0.3


def test_empty_table(spark):
    assert mix(docs(spark, [])).count() == 0
