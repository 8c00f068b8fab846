"""Codes of elements: value distributions, equal-frequency cuts and code expressions.

``cuts`` are the upper ends of all intervals but the last; the code of a value is the number of
cuts below it. Outer intervals are open, so values never seen get the outer codes and the
filter stays lossless.
"""

from __future__ import annotations

import bisect
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from strandsift.functions.patterns import Position


def element_histogram(elements: DataFrame, value: str, fraction: float | None = None, seed: int = 42) -> DataFrame:
    """value, n over a frame of one row per element, or over a sample of it."""
    seen = elements.sample(fraction=fraction, seed=seed) if fraction else elements
    return seen.groupBy(F.col(value).alias("value")).agg(F.count(F.lit(1)).alias("n"))


def exploded(chunks: DataFrame) -> DataFrame:
    """One row ``value`` per element that a chunk owns (8-bit payloads as integers)."""
    own = F.sequence(F.lit(1), F.col("own_len"))
    if dict(chunks.dtypes)["payload"] == "binary":
        one = F.transform(own, lambda i: F.conv(F.hex(F.substring("payload", i, 1)), 16, 10).cast("int"))
    else:
        one = F.slice("payload", 1, F.col("own_len"))
    return chunks.where("own_len > 0").select(F.explode(one).alias("value"))


def chunk_histogram(chunks: DataFrame) -> DataFrame:
    """value, n of the elements that chunks own; 8-bit ones are counted in place, not as a row each."""
    if dict(chunks.dtypes)["payload"] != "binary":
        return element_histogram(exploded(chunks), "value")

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(256, np.int64)
        for b in batches:
            for own, n in zip(b["payload"], b["own_len"].to_pylist()):
                total += np.bincount(np.frombuffer(own.as_buffer(), np.uint8)[:n], minlength=256)
        seen = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(seen.astype(np.int32)), pa.array(total[seen])], ["value", "n"])

    counted = chunks.where("own_len > 0").select("payload", "own_len").mapInArrow(each, "value int, n long")
    return counted.groupBy("value").agg(F.sum("n").alias("n"))


def interval_cuts(histogram: DataFrame, code_bits: int) -> DataFrame:
    """part, cut: the least value up to which at least part / 2**code_bits of all elements lie.

    The histogram has a row per distinct value, so its running sum is small beside the data.
    """
    parts = 1 << code_bits
    running = Window.orderBy("value").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    summed = histogram.select("value", F.sum("n").over(running).alias("upto"), F.sum("n").over(Window.partitionBy()).alias("total"))
    wanted = summed.select("value", "upto", "total", F.explode(F.sequence(F.lit(1), F.lit(parts - 1))).alias("part"))
    return wanted.where(F.col("upto") * parts >= F.col("part") * F.col("total")).groupBy("part").agg(F.min("value").alias("cut"))


def fit_cuts(histogram: DataFrame, code_bits: int) -> list:
    """The cuts as a list of at most 2**code_bits - 1 values."""
    return [r["cut"] for r in interval_cuts(histogram, code_bits).orderBy("part").collect()]


def sketch_cuts(elements: DataFrame, value: str, code_bits: int, accuracy: int = 10_000) -> list:
    """Cuts from a quantile sketch, for alphabets too large to count (floats)."""
    parts = 1 << code_bits
    return elements.agg(F.percentile_approx(value, [i / parts for i in range(1, parts)], accuracy)).first()[0]


def skewed_cut(histogram: DataFrame, percent: float) -> list:
    """The one cut that sends ``percent`` % of the elements to code 0, or the least more."""
    running = Window.orderBy("value").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    summed = histogram.select("value", F.sum("n").over(running).alias("upto"), F.sum("n").over(Window.partitionBy()).alias("total"))
    return [summed.where(F.col("upto") * 100 >= F.col("total") * percent).agg(F.min("value")).first()[0]]


def code_expr(value: Column, cuts: Sequence) -> Column:
    """Code of a value as a balanced tree of comparisons, log2(intervals) deep."""

    def tree(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(value > F.lit(cuts[mid]), tree(mid + 1, hi)).otherwise(tree(lo, mid))

    return tree(0, len(cuts))


def top_bits_expr(value: Column, elem_bits: int, code_bits: int) -> Column:
    """The leading bits of an unsigned element: the code for uniform data."""
    return F.shiftright(value, elem_bits - code_bits)


def code_of(value, cuts: Sequence) -> int:
    return bisect.bisect_left(cuts, value)


def encode_positions(positions: Sequence[Position], cuts: Sequence, code_bits: int) -> list[list[int | None]]:
    """For each plane (leading bit first), the bit wanted at each position, or None where it is masked out.

    Alternatives keep the planes on which all of them agree; a wild position keeps none.
    """
    planes: list[list[int | None]] = [[] for _ in range(code_bits)]
    for own in positions:
        codes = [] if own is None else [code_of(v, cuts) for v in own]
        for p, plane in enumerate(planes):
            bits = {c >> (code_bits - 1 - p) & 1 for c in codes}
            plane.append(bits.pop() if len(bits) == 1 else None)
    return planes


def signed(word: int) -> int:
    return word - (1 << 64) if word >> 63 else word


def packed(plane: Sequence[int | None]) -> tuple[list[int], list[int]]:
    """(bits, mask) of a plane in signed 64-bit words, first position in the top bit."""
    n = -(-len(plane) // 64)
    bits, mask = [0] * n, [0] * n
    for i, bit in enumerate(plane):
        if bit is not None:
            mask[i // 64] |= 1 << (63 - i % 64)
            bits[i // 64] |= bit << (63 - i % 64)
    return [signed(w) for w in bits], [signed(w) for w in mask]
