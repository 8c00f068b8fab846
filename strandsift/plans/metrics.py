"""Measures of a run: survivors, false drops, speed-up, model error, recall and precision against brute force."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def timed(frame: DataFrame) -> float:
    """Seconds to run a frame to a sink that keeps nothing."""
    began = time.perf_counter()
    frame.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def timed_call(make) -> float:
    """The same for what ``make`` returns, with what it runs itself before it returns."""
    began = time.perf_counter()
    make().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def recall_precision(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: found, truth, both, recall, precision over (seq_id, start_pos, end_pos)."""
    key = ["seq_id", "start_pos", "end_pos"]
    a, b = found.select(*key).distinct().withColumn("a", F.lit(1)), truth.select(*key).distinct().withColumn("b", F.lit(1))
    sums = a.join(b, key, "full").agg(F.count("a").alias("found"), F.count("b").alias("truth"), F.count(F.when(F.col("a").isNotNull() & F.col("b").isNotNull(), 1)).alias("both"))
    whole = lambda n: F.when(F.col(n) == 0, 1.0).otherwise(F.col("both") / F.col(n))
    return sums.withColumn("recall", whole("truth")).withColumn("precision", whole("found"))


def report(rows: DataFrame) -> DataFrame:
    """Averages of workload rows by parameter, one column of seconds per method, and the speed-up."""
    wide = rows.groupBy("workload", "param").pivot("method", ["filter_refine", "direct", "direct_states"]).agg(F.avg("seconds").alias("seconds"), F.avg("survivors").alias("survivors"), F.avg("model_survivors").alias("model_survivors"))
    kept = [F.round(c, 3).alias(c) for c in ("filter_refine_seconds", "direct_seconds", "direct_states_seconds")]
    shown = wide.select("workload", "param", *kept, F.col("filter_refine_survivors").alias("survivors"), F.round("filter_refine_model_survivors", 1).alias("model_survivors"))
    ratio = lambda method: F.round(F.col(f"{method}_seconds") / F.col("filter_refine_seconds"), 2).alias(f"speedup_{method}")
    return shown.select("*", ratio("direct"), ratio("direct_states"))
