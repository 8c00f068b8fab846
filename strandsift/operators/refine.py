"""Refinement: candidate windows against the data, so that results are exact."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from strandsift.functions.patterns import Position
from strandsift.operators import sliced
from strandsift.operators.index import chunk_values

KEY = ["part_id", "seq_id", "chunk_no"]
#: Candidates that may come to the driver, in rows, and values that a pushed filter lists.
LOCAL_ROWS, MOST_VALUES = 100_000, 1_000


def element(binary: bool, at: Column) -> Column:
    """The payload's element at a 0-based place; of 8-bit payloads as one byte."""
    return F.substring("payload", (at + 1).cast("int"), F.lit(1)) if binary else F.get("payload", at.cast("int"))


def value_literal(binary: bool, value) -> Column:
    return F.lit(bytes([value])) if binary else F.lit(value)


def runs(positions: Sequence[Position]) -> list[tuple[int, list]]:
    """(first place, values) of each run of literal positions."""
    out: list[tuple[int, list]] = []
    for j, own in enumerate(positions):
        if own is not None and len(own) == 1:
            (value,) = own
            if out and out[-1][0] + len(out[-1][1]) == j:
                out[-1][1].append(value)
            else:
                out.append((j, [value]))
    return out


def accepts(binary: bool, at: Column, j: int, own: frozenset) -> Column:
    found = element(binary, at + j)
    values = [value_literal(binary, v) for v in sorted(own)]
    return found == values[0] if len(values) == 1 else found.isin(*values)


def exact_condition(binary: bool, positions: Sequence[Position], at: Column) -> Column:
    """Whether the window at 0-based place ``at`` of the payload matches: equalities of runs, sets one by one."""
    condition: Column = F.lit(True)
    for first, values in runs(positions):
        begin, n = (at + first + 1).cast("int"), F.lit(len(values))
        if binary:
            condition &= F.substring("payload", begin, n) == F.lit(bytes(values))
        else:
            kind = F.col("payload")
            condition &= F.slice(kind, begin, n) == F.array(*[F.lit(v) for v in values]) if len(values) > 1 else F.get(kind, begin - 1) == F.lit(values[0])
    for j, own in enumerate(positions):
        if own is not None and len(own) > 1:
            condition &= accepts(binary, at, j, own)
    return condition


def mismatch_count(binary: bool, positions: Sequence[Position], at: Column) -> Column:
    """Wrong elements of a window, position by position: for the ground truth; ``sliced.verified`` is the fast way."""
    total: Column = F.lit(0)
    for j, own in enumerate(positions):
        if own is not None:
            total = total + F.when(accepts(binary, at, j, own), 0).otherwise(1)
    return total


def matched(joined: DataFrame, binary: bool, positions: Sequence[Position]) -> DataFrame:
    """seq_id, start_pos, end_pos, mismatches of rows that hold a candidate ``start`` and the chunk's payload, for exact matches."""
    found = joined.where(exact_condition(binary, positions, F.col("start") - F.col("start_pos")))
    return found.select("seq_id", F.col("start").alias("start_pos"), (F.col("start") + len(positions) - 1).alias("end_pos"), F.lit(0).alias("mismatches"))


def refine(candidates: DataFrame, chunks: DataFrame, positions: Sequence[Position], k: int = 0) -> DataFrame:
    """Matches among the candidates, which meet their chunk as one row."""
    return sliced.refine_queries(candidates.select(*KEY, "start").withColumn("query_id", F.lit(0)), chunks, [(0, positions, k)]).drop("query_id")


def bounded(candidates: DataFrame, most: int | None = None) -> pa.Table | None:
    """The candidates if there are at most ``most`` (LOCAL_ROWS if not given), else None. One run of the filter, a few MB on the driver."""
    most = LOCAL_ROWS if most is None else most
    found = candidates.limit(most + 1).toArrow()
    return None if found.num_rows > most else found


def touched(chunks: DataFrame, candidates: pa.Table) -> DataFrame:
    """The chunks that hold one of the ``candidates``: parts, sequences and chunk numbers go down to the scan,
    which passes over files and row groups without them."""
    out = chunks if candidates.num_rows else chunks.limit(0)
    for name in KEY:
        values = pc.unique(candidates[name]).sort().to_pylist()
        if 0 < len(values) <= MOST_VALUES:
            out = out.where(F.col(name).isin(values))
        elif values:
            out = out.where(F.col(name).between(values[0], values[-1]))
    return out


def refine_few(candidates: pa.Table, chunks: DataFrame, queries: Sequence[sliced.Query]) -> DataFrame:
    """``sliced.MATCHES`` among few candidates (keys, start, query_id): they travel with the task, and only the chunks they touch are read."""
    told: dict[tuple, dict[int, list[int]]] = {}
    for seq, chunk, start, query in zip(*(candidates[c].to_pylist() for c in ("seq_id", "chunk_no", "start", "query_id"))):
        told.setdefault((seq, chunk), {}).setdefault(query, []).append(start)
    asked = {q: (p, k) for q, p, k in queries}

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i, (seq, chunk, first) in enumerate(zip(*(b[c].to_pylist() for c in ("seq_id", "chunk_no", "start_pos")))):
                for query, starts in told.get((seq, chunk), {}).items():
                    (positions, k), at = asked[query], np.array(starts, np.int64)
                    left, wrong = sliced.verified(chunk_values(b, i), at - first, positions, k)
                    if len(left):
                        yield sliced.match_rows(b, query, len(positions), np.full(len(left), i), at[left], wrong)

    return touched(chunks, candidates).select("seq_id", "chunk_no", "start_pos", "payload").mapInArrow(each, sliced.MATCHES)
