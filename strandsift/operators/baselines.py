"""What the index is compared with: keyword operators, brute force, chunk signatures, and ablations."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strandsift.functions.patterns import Pattern, Position
from strandsift.operators import gaps, refine, state_filter
from strandsift.operators.index import chunk_values
from strandsift.operators.search import Index, candidates
from strandsift.plans.chunks import KEYS


def like_scan(rows: DataFrame, key: str, text: str, literal: str) -> DataFrame:
    """Which texts hold a literal, and where it first does: exact matches only."""
    return rows.where(F.contains(F.col(text), F.lit(literal))).select(key, F.locate(literal, text).cast("long").alias("first_pos"))


def regex_scan(rows: DataFrame, key: str, text: str, regex: str) -> DataFrame:
    """Non-overlapping hits of a regular expression per text: fewer than all windows where they overlap."""
    hits = F.size(F.regexp_extract_all(text, F.lit(f"({regex})"), F.lit(1)))
    return rows.where(F.col(text).rlike(regex)).select(key, hits.cast("long").alias("hits"))


def every_window(chunks: DataFrame, m: int) -> DataFrame:
    """Each window of m elements as a candidate beside its chunk's payload."""
    starts = F.sequence(F.lit(0), F.col("own_len") - 1)
    rows = chunks.where("own_len > 0").select(*KEYS, "payload", F.explode(starts).alias("i"))
    start = F.col("start_pos") + F.col("i")
    return rows.where(start + m - 1 <= F.col("seq_len")).withColumn("start", start)


def brute_force(chunks: DataFrame, positions: Sequence[Position], k: int = 0) -> DataFrame:
    """All windows compared with the pattern: the ground truth, and refinement without a filter."""
    binary, rows = dict(chunks.dtypes)["payload"] == "binary", every_window(chunks, len(positions))
    if not k:
        return refine.matched(rows, binary, positions)
    wrong = refine.mismatch_count(binary, positions, F.col("start") - F.col("start_pos"))
    found = rows.withColumn("mismatches", F.explode(F.array(wrong))).where(F.col("mismatches") <= k)
    return found.select("seq_id", F.col("start").alias("start_pos"), (F.col("start") + len(positions) - 1).alias("end_pos"), "mismatches")


def filter_only(ix: Index, pattern: Pattern, kernel: str | None = None) -> DataFrame:
    """Candidates as if they were matches: false drops show."""
    m = len(pattern.only)
    return candidates(ix, pattern.only, pattern.k, kernel).select("seq_id", F.col("start").alias("start_pos"), (F.col("start") + m - 1).alias("end_pos"))


def false_drops(ix: Index, pattern: Pattern, matches: DataFrame) -> DataFrame:
    """What passes the filter and isn't a match."""
    return filter_only(ix, pattern).exceptAll(matches.select("seq_id", "start_pos", "end_pos"))


def direct_gapped(chunks: DataFrame, pattern: Pattern, mode: str = "count") -> DataFrame:
    """The direct scan for each segment, then the same combination."""
    parts = [state_filter.direct_scan(chunks, s, pattern.k) for s in pattern.segments]
    return gaps.combine(parts, pattern.gaps, mode, pattern.k)


def gram_bits(values: np.ndarray, gram: int, width: int) -> np.ndarray:
    """Bit numbers of the hashes of all runs of ``gram`` elements."""
    n = len(values) - gram + 1
    if n <= 0:
        return np.zeros(0, np.int64)
    code = np.zeros(n, np.uint64)
    for i in range(gram):
        code = (code * np.uint64(0x100000001B3)) ^ values[i : i + n].astype(np.int64).view(np.uint64)
    code ^= code >> np.uint64(29)
    return np.unique((code * np.uint64(0xBF58476D1CE4E5B9) >> np.uint64(40)) % np.uint64(width)).astype(np.int64)


def build_signatures(chunks: DataFrame, gram: int = 4, width: int = 1 << 16) -> DataFrame:
    """A bit signature of each chunk's grams, its halo's included; width / 8 bytes a chunk."""

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for i in range(len(b)):
                bits = np.zeros(width, np.uint8)
                bits[gram_bits(chunk_values(b, i), gram, width)] = 1
                rows.append(np.packbits(bits).tobytes())
            yield pa.RecordBatch.from_arrays([b["part_id"], b["seq_id"], b["chunk_no"], pa.array(rows, pa.binary())], ["part_id", "seq_id", "chunk_no", "signature"])

    return chunks.mapInArrow(each, "part_id int, seq_id long, chunk_no long, signature binary")


def signature_filter(signatures: DataFrame, positions: Sequence[Position], gram: int = 4, width: int = 1 << 16) -> DataFrame:
    """Chunks whose signature has the bits of every literal gram of an exact pattern: whole chunks, no positions."""
    wanted: set[int] = set()
    for _, values in refine.runs(positions):
        for i in range(len(values) - gram + 1):
            wanted |= set(gram_bits(np.array(values[i : i + gram]), gram, width).tolist())
    condition = F.lit(True)
    for bit in sorted(wanted):
        byte = F.conv(F.hex(F.substring("signature", bit // 8 + 1, 1)), 16, 10).cast("int")
        condition &= byte.bitwiseAND(1 << (7 - bit % 8)) != 0
    return signatures.where(condition).select("part_id", "seq_id", "chunk_no")


def signature_search(signatures: DataFrame, chunks: DataFrame, positions: Sequence[Position], gram: int = 4, width: int = 1 << 16) -> DataFrame:
    """Direct scan of the chunks that the signatures leave."""
    left = chunks.join(signature_filter(signatures, positions, gram, width), ["part_id", "seq_id", "chunk_no"], "left_semi")
    return state_filter.direct_scan(left, positions)
