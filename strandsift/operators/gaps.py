"""Combining segment matches of a gapped pattern: all tuples, counts, existence, nearest successors.

Segments must follow each other without overlap; a gap may be empty and may be bounded. Segment
matches are frames seq_id, start_pos, end_pos, mismatches. Counts never materialise tuples.
A total of at most ``k`` mismatches over all segments counts (the patterns' segments are each
searched with k).
"""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from strandsift.functions.durable import durable
from strandsift.functions.patterns import Gap

#: Positions in one block of the two-level sums, so one long sequence is many windows.
BLOCK = 1 << 20


def _part(prefix: str = "") -> Column:
    return F.struct(*[F.col(f"{prefix}{c}").alias(c) for c in ("start_pos", "end_pos", "mismatches")])


def combine_all(segments: Sequence[DataFrame], gaps: Sequence[Gap], k: int = 0) -> DataFrame:
    """seq_id, parts, mismatches: every tuple. A bounded gap joins by bins of its width; an unbounded
    one joins all later matches of the sequence, so its output is combinatorial by nature."""
    out = segments[0].select("seq_id", F.array(_part()).alias("parts"), F.col("end_pos").alias("last"), "mismatches")
    for following, gap in zip(segments[1:], gaps):
        low = F.col("last") + 1 + gap.least
        n = following.select("seq_id", F.col("start_pos").alias("n_start_pos"), F.col("end_pos").alias("n_end_pos"), F.col("mismatches").alias("n_mismatches"))
        on, near = ["seq_id"], F.col("n_start_pos") >= low
        if gap.most is not None:
            width = gap.most - gap.least + 1
            bin_ = F.floor(low / width)
            out = out.withColumn("bin", F.explode(F.array(bin_, bin_ + 1)))
            n, on = n.withColumn("bin", F.floor(F.col("n_start_pos") / width)), ["seq_id", "bin"]
            near &= F.col("n_start_pos") <= F.col("last") + 1 + gap.most
        joined = out.join(n, on).where(near & (F.col("mismatches") + F.col("n_mismatches") <= k))
        out = joined.select(
            "seq_id", F.concat("parts", F.array(_part("n_"))).alias("parts"), F.col("n_end_pos").alias("last"), (F.col("mismatches") + F.col("n_mismatches")).alias("mismatches")
        )
    return out.where(F.col("mismatches") <= k).drop("last")


def _sums_after(prev: DataFrame, following: DataFrame, gap: Gap, k: int) -> DataFrame:
    """``prev`` with w0..wk: weights of the following matches that may come next, by budget left."""
    weights = [f"w{r}" for r in range(k + 1)]
    if gap.most is not None:
        width = gap.most - gap.least + 1
        low = F.col("end_pos") + 1 + gap.least
        left = prev.withColumn("bin", F.explode(F.array(F.floor(low / width), F.floor(low / width) + 1)))
        right = following.select("seq_id", F.floor(F.col("start_pos") / width).alias("bin"), F.col("start_pos").alias("n_start"), *weights)
        met = left.join(right, ["seq_id", "bin"]).where(F.col("n_start").between(low, F.col("end_pos") + 1 + gap.most))
        return met.groupBy("seq_id", "start_pos", "end_pos", "mismatches").agg(*[F.sum(w).alias(w) for w in weights])
    zero = F.lit(None).cast("decimal(38,0)")
    union = prev.select("seq_id", (F.col("end_pos") + 1 + gap.least).alias("key"), "start_pos", "end_pos", "mismatches", *[zero.alias(w) for w in weights]).unionByName(
        following.select("seq_id", F.col("start_pos").alias("key"), F.lit(None).cast("long").alias("start_pos"), F.lit(None).cast("long").alias("end_pos"), F.lit(None).cast("int").alias("mismatches"), *weights)
    )
    cut = union.withColumn("block", F.floor(F.col("key") / BLOCK))
    own = Window.partitionBy("seq_id", "block").orderBy("key").rangeBetween(0, Window.unboundedFollowing)
    inner = cut.select("seq_id", "block", "start_pos", "end_pos", "mismatches", *[F.coalesce(F.sum(w).over(own), F.lit(0)).alias(w) for w in weights]).where("start_pos IS NOT NULL")
    totals = cut.groupBy("seq_id", "block").agg(*[F.sum(w).alias(w) for w in weights])
    later = Window.partitionBy("seq_id").orderBy("block").rowsBetween(1, Window.unboundedFollowing)
    beyond = totals.select("seq_id", "block", *[F.coalesce(F.sum(w).over(later), F.lit(0)).alias(f"b_{w}") for w in weights])
    return inner.join(beyond, ["seq_id", "block"]).select("seq_id", "start_pos", "end_pos", "mismatches", *[(F.col(w) + F.col(f"b_{w}")).cast("decimal(38,0)").alias(w) for w in weights])


def weighted_first(segments: Sequence[DataFrame], gaps: Sequence[Gap], k: int = 0) -> DataFrame:
    """First-segment matches with w0..wk: tuples that start there with at most 0..k mismatches in all.

    A step reads the weights behind it twice, so they are written, or the last segment's would be made 2**gaps times.
    """

    def spend(frame: DataFrame, has: bool) -> DataFrame:
        # A match with e mismatches leaves r - e of a budget r to what follows.
        cols = []
        for r in range(k + 1):
            left = [F.when(F.col("mismatches") == e, F.col(f"w{r - e}") if has else F.lit(1)) for e in range(r + 1)]
            cols.append(F.coalesce(*left, F.lit(0)).cast("decimal(38,0)").alias(f"w{r}"))
        return frame.select("seq_id", "start_pos", "end_pos", "mismatches", *cols)

    out = spend(segments[-1], False)
    for step, (prev, gap) in enumerate(zip(reversed(segments[:-1]), reversed(gaps))):
        out = spend(_sums_after(prev, durable(out) if step else out, gap, k), True)
    return out


def combine_count(segments: Sequence[DataFrame], gaps: Sequence[Gap], k: int = 0) -> DataFrame:
    """seq_id, tuples: how many, by running sums of weights from the last segment to the first."""
    total = weighted_first(segments, gaps, k).groupBy("seq_id").agg(F.sum(f"w{k}").cast("decimal(38,0)").alias("tuples"))
    return total.where("tuples > 0")


def combine_exists(segments: Sequence[DataFrame], gaps: Sequence[Gap], k: int = 0) -> DataFrame:
    """seq_id of the sequences with a tuple. With unbounded gaps and no budget the earliest end of each
    segment suffices; else counts decide."""
    if k or any(g.most is not None for g in gaps):
        return combine_count(segments, gaps, k).select("seq_id")
    now = segments[0].groupBy("seq_id").agg(F.min("end_pos").alias("last"))
    for following, gap in zip(segments[1:], gaps):
        now = now.join(following, "seq_id").where(F.col("start_pos") > F.col("last") + gap.least).groupBy("seq_id").agg(F.min("end_pos").alias("last"))
    return now.select("seq_id")


def combine_nearest(first: DataFrame, second: DataFrame, gap: Gap) -> DataFrame:
    """Each first match with the closest match of the second segment behind it, as an as-of join by a window."""
    tagged = first.select("seq_id", (F.col("end_pos") + 1).alias("key"), "start_pos", "end_pos", F.lit(None).cast("struct<start_pos:bigint,end_pos:bigint>").alias("next")).unionByName(
        second.select("seq_id", F.col("start_pos").alias("key"), F.lit(None).cast("long").alias("start_pos"), F.lit(None).cast("long").alias("end_pos"), F.struct("start_pos", "end_pos").alias("next"))
    )
    reach = Window.partitionBy("seq_id").orderBy("key").rangeBetween(gap.least, Window.unboundedFollowing if gap.most is None else gap.most)
    found = tagged.withColumn("next", F.min("next").over(reach)).where("start_pos IS NOT NULL AND next IS NOT NULL")
    return found.select("seq_id", "start_pos", "end_pos", F.col("next.start_pos").alias("next_start"), F.col("next.end_pos").alias("next_end"))


def combine_chain(segments: Sequence[DataFrame], gaps: Sequence[Gap], k: int = 0) -> DataFrame:
    """Each first match with the closest match of the second segment behind it, the closest of the third behind that, and so on:
    seq_id, start_pos, end_pos, next_start, next_end, and next2_start, next2_end, ... for further segments.

    Without replacements only: with a budget the closest match need not be one that leaves enough of it. With bounded gaps
    the chain ends where the closest match has no successor, even if a later match had one.
    """
    if k:
        raise ValueError("the nearest successor is defined for exact segments; use count, exists or all with replacements")
    plain = [s.where("mismatches = 0").select("seq_id", "start_pos", "end_pos") for s in segments]
    out, last = plain[0], ("start_pos", "end_pos")
    for i, (following, gap) in enumerate(zip(plain[1:], gaps), 1):
        heads = out.select("seq_id", F.col(last[0]).alias("start_pos"), F.col(last[1]).alias("end_pos")).distinct()
        mark = "next" if i == 1 else f"next{i}"
        found = combine_nearest(heads, following, gap).select(F.col("seq_id"), F.col("start_pos").alias(last[0]), F.col("end_pos").alias(last[1]), F.col("next_start").alias(f"{mark}_start"), F.col("next_end").alias(f"{mark}_end"))
        out = found if i == 1 else out.join(found, ["seq_id", *last])
        last = (f"{mark}_start", f"{mark}_end")
    names = ["seq_id", "start_pos", "end_pos", *[f"next{'' if i == 1 else i}_{e}" for i in range(1, len(segments)) for e in ("start", "end")]]
    return out.select(*names)


def combine(segments: Sequence[DataFrame], gaps: Sequence[Gap], mode: str = "count", k: int = 0) -> DataFrame:
    if mode == "nearest":
        return combine_chain(segments, gaps, k)
    return {"all": combine_all, "count": combine_count, "exists": combine_exists}[mode](segments, gaps, k)


def union_of(frames: Sequence[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)
