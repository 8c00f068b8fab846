"""Applications: motif scan, conserved motifs, repeats, tandem and inverted repeats."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from strandsift.functions.patterns import motif
from strandsift.operators.search import Index, search
from strandsift.operators.sliced import flat, pieces
from strandsift.plans.chunks import HALO, KEYS


def motif_scan(ix: Index, notation: str, k: int = 0) -> DataFrame:
    """Sites of a motif with classes and wild positions, within k replacements."""
    return search(ix, motif(notation, k))


def grams(chunks: DataFrame, m: int, *more: Column) -> DataFrame:
    """seq_id, start_pos, gram (binary) of every window of m elements; needs 8-bit payloads and a halo of m - 1."""
    rows = chunks.where("own_len > 0").select(*KEYS, "payload", F.explode(F.sequence(F.lit(0), F.col("own_len") - 1)).alias("i"))
    start = F.col("start_pos") + F.col("i")
    kept = rows.where(start + m - 1 <= F.col("seq_len"))
    return kept.select("seq_id", start.alias("start_pos"), F.substring("payload", F.col("i") + 1, F.lit(m)).alias("gram"), *more)


def conserved_motifs(chunks: DataFrame, m: int, min_share: float) -> DataFrame:
    """gram, sequences, share: m-grams in at least a share of all sequences.

    Grams are made unique within a sequence before they are counted, so a popular gram of one
    long sequence is one row.
    """
    total = chunks.agg(F.count_distinct("seq_id").alias("total"))
    once = grams(chunks, m).select("seq_id", "gram").distinct()
    counted = once.groupBy("gram").agg(F.count(F.lit(1)).alias("sequences"))
    shared = counted.join(F.broadcast(total)).withColumn("share", F.col("sequences") / F.col("total"))  # one row
    return shared.where(F.col("share") >= min_share).select("gram", "sequences", "share")


def find_repeats(chunks: DataFrame, m: int) -> DataFrame:
    """seq_id, gram, times, first_pos, last_pos of m-grams that occur more than once in a sequence."""
    counted = grams(chunks, m).groupBy("seq_id", "gram").agg(F.count(F.lit(1)).alias("times"), F.min("start_pos").alias("first_pos"), F.max("start_pos").alias("last_pos"))
    return counted.where("times > 1")


def tandem_repeats(chunks: DataFrame, m: int) -> DataFrame:
    """seq_id, start_pos, gram of m-grams followed at once by themselves: both copies lie in one chunk row, no join."""
    second = F.substring("payload", F.col("i") + 1 + m, F.lit(m)).alias("second")
    return grams(chunks, m, second).where(F.col("gram") == F.col("second")).select("seq_id", "start_pos", "gram")


#: Letters of the complement; other elements stand for themselves.
COMPLEMENT = np.arange(256, dtype=np.uint8)
COMPLEMENT[list(b"ACGT")] = list(b"TGCA")


def inverted_repeats(chunks: DataFrame, m: int, max_gap: int, halo_len: int = HALO) -> DataFrame:
    """seq_id, start_pos, mate_pos, gram: reverse complements that start at most ``max_gap`` elements after a gram's end.

    Where a halo of ``halo_len`` reaches as far, both lie in one chunk row and no join is needed; else they are joined.
    """
    if 2 * m + max_gap - 1 > halo_len:
        return inverted_by_join(chunks, m, max_gap)
    complement = COMPLEMENT

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (piece for batch in batches for piece in pieces(batch)):
            (values, edges), own = flat(b["payload"]), b["own_len"].to_numpy()
            values, edges = values[edges[0] : edges[-1]], edges - edges[0]
            first, end = b["start_pos"].to_numpy(), b["seq_len"].to_numpy()
            if (first + np.diff(edges) - 1 < np.minimum(end, first + own + 2 * m + max_gap - 2)).any():
                raise ValueError(f"the chunks do not hold the halo of {halo_len} elements stated")
            mirror = complement[values]
            for apart in range(m, m + max_gap + 1):
                n = len(values) - apart - m + 1
                if n <= 0:
                    break
                same = np.ones(n, bool)
                for j in range(m):
                    same &= values[apart + j : apart + j + n] == mirror[m - 1 - j : m - 1 - j + n]
                at = np.flatnonzero(same)
                row = np.searchsorted(edges, at, "right") - 1
                place = at - edges[row]
                start = first[row] + place
                kept = (place < own[row]) & (start + apart + m - 1 <= end[row])
                at, row, start = at[kept], row[kept], start[kept]
                for i in range(0, len(at), 200_000):
                    part = slice(i, i + 200_000)
                    text = values[at[part, None] + np.arange(m)].tobytes()
                    spelt = pa.Array.from_buffers(pa.binary(m), len(at[part]), [None, pa.py_buffer(text)]).cast(pa.binary())
                    yield pa.RecordBatch.from_arrays(
                        [b["seq_id"].take(pa.array(row[part])), pa.array(start[part]), pa.array(start[part] + apart), spelt],
                        ["seq_id", "start_pos", "mate_pos", "gram"],
                    )

    found = chunks.where("own_len > 0").select("seq_id", "start_pos", "own_len", "seq_len", "payload").mapInArrow(each, "seq_id long, start_pos long, mate_pos long, gram binary")
    return found.withColumn("gram", F.decode("gram", "ISO-8859-1"))


def inverted_by_join(chunks: DataFrame, m: int, max_gap: int) -> DataFrame:
    """The same for any reach: joined by sequence, gram and bins of the reach, so a common gram meets its near ones only.

    Spark takes the grams for as small as the chunks they come from, so it is told not to send them to every task.
    """
    every = grams(chunks, m).select("seq_id", "start_pos", F.decode("gram", "ISO-8859-1").alias("gram"))
    width = max_gap + 1
    low = F.col("start_pos") + m
    mate = F.reverse(F.translate("gram", "ACGT", "TGCA"))
    left = every.select("seq_id", "start_pos", "gram", mate.alias("mate"), F.explode(F.array(F.floor(low / width), F.floor(low / width) + 1)).alias("bin"))
    right = every.select("seq_id", F.col("gram").alias("mate"), F.col("start_pos").alias("mate_pos"), F.floor(F.col("start_pos") / width).alias("bin"))
    met = left.join(right.hint("merge"), ["seq_id", "bin", "mate"]).where(F.col("mate_pos").between(low, low + max_gap))
    return met.select("seq_id", "start_pos", "mate_pos", "gram")
