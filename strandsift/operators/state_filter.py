"""State-array matchers as Arrow kernels: element by element, and several codes a byte.

``elementwise`` works on whole elements or codes: a window matches when each position does; the
state of position i is that of i - 1 one element before, so over a whole sequence it is an AND
(or a sum, with mismatches) of shifted comparisons. ``bytewise`` is the sub-byte matcher: codes
come packed, a state compares all codes of a byte that fall inside the query in one table
lookup, and takes over the state one byte before. Counts start saturated at k + 1 and windows
must start inside and end inside the sequence.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from strandsift.functions import encode
from strandsift.functions.patterns import Position
from strandsift.operators import sliced
from strandsift.operators.index import Meta, chunk_values, unpack
from strandsift.operators.word_filter import check_halo

OUT = "part_id int, seq_id long, chunk_no long, start long, mismatches int"


def elementwise(values: np.ndarray, positions: Sequence[Position], k: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """0-based starts of windows with at most k positions that don't accept, and how many don't."""
    n = len(values) - len(positions) + 1
    if n <= 0:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    wrong = np.zeros(n, np.int32)
    for j, own in enumerate(positions):
        if own is not None:
            part = values[j : j + n]
            wrong += ~np.isin(part, list(own)) if len(own) > 1 else part != next(iter(own))
    starts = np.flatnonzero(wrong <= k)
    return starts, wrong[starts]


def bytewise(packed: np.ndarray, lanes: int, wanted: Sequence[int | None], n_codes: int, k: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """The same on codes packed ``lanes`` to a byte, first code in the top bits.

    State i after a byte: the first i - (codes beyond) query codes line up with the last codes read.
    Query code number t meets lane i - t counted from the byte's right end.
    """
    m, bits = len(wanted), 8 // lanes
    if m > n_codes:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    table = (np.arange(256)[:, None] >> (bits * np.arange(lanes - 1, -1, -1))[None]) & ((1 << bits) - 1)
    state = np.full((m + lanes, len(packed)), k + 1, np.int16)
    out_at, out_n = [], []
    for i in range(1, m + lanes):
        differs = np.zeros(256, np.int16)
        for lane in range(lanes):
            number = i - lanes + lane + 1
            if 1 <= number <= m and wanted[number - 1] is not None:
                differs += table[:, lane] != wanted[number - 1]
        state[i] = differs[packed]
        if i > lanes:
            state[i, 1:] += state[i - lanes, :-1]
            state[i, 0] = k + 1
        np.minimum(state[i], k + 1, out=state[i])
        if i >= m:
            byte = np.flatnonzero(state[i] <= k)
            start = (byte + 1) * lanes - i
            good = (start >= 0) & (start + m <= n_codes)
            out_at.append(start[good])
            out_n.append(state[i, byte[good]])
    at, count = np.concatenate(out_at), np.concatenate(out_n)
    order = np.argsort(at)
    return at[order], count[order].astype(np.int64)


def emit(batch: pa.RecordBatch, rows: list[tuple[np.ndarray, np.ndarray]], m: int) -> pa.RecordBatch:
    """OUT rows for what each chunk's kernel found, only of windows that the chunk owns."""
    own, first, end = (batch[c].to_numpy() for c in ("own_len", "start_pos", "seq_len"))
    which = np.repeat(np.arange(len(rows)), [len(s) for s, _ in rows])
    starts = np.concatenate([np.zeros(0, np.int64), *(s for s, _ in rows)])
    wrong = np.concatenate([np.zeros(0, np.int64), *(w for _, w in rows)])
    at = first[which] + starts
    keep = (starts < own[which]) & (at + m - 1 <= end[which])
    take = pa.array(which[keep])
    return pa.RecordBatch.from_arrays([*(batch[c].take(take) for c in ("part_id", "seq_id", "chunk_no")), pa.array(at[keep]), pa.array(wrong[keep].astype(np.int32))], ["part_id", "seq_id", "chunk_no", "start", "mismatches"])


def filter_state_elementwise(codes: DataFrame, meta: Meta, positions: Sequence[Position], k: int = 0) -> DataFrame:
    """Candidates by whole codes, for any code width."""
    check_halo(len(positions), meta)
    wanted: list[Position] = []
    for own in positions:
        found = set() if own is None else {encode.code_of(v, meta.cuts) for v in own}
        wanted.append(frozenset(found) if len(found) == 1 else None)
    planes, m = meta.planes, len(positions)

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for i, n in enumerate(b["tot_len"].to_pylist()):
                code = np.zeros(n, np.int64)
                for p in planes:
                    code = code * 2 + unpack(b[p][i].values.to_numpy(), n)
                rows.append(elementwise(code, wanted, k))
            yield emit(b, rows, m)

    return codes.mapInArrow(each, OUT)


def filter_state_bytewise(codes: DataFrame, meta: Meta, positions: Sequence[Position], k: int = 0) -> DataFrame:
    """Candidates by the sub-byte matcher; code widths 1, 2, 4 and 8."""
    check_halo(len(positions), meta)
    bits, m = meta.code_bits, len(positions)
    if bits not in (1, 2, 4, 8):
        raise ValueError("codes must divide a byte")
    wanted: list[int | None] = []
    for own in positions:
        found = set() if own is None else {encode.code_of(v, meta.cuts) for v in own}
        wanted.append(found.pop() if len(found) == 1 else None)
    planes = meta.planes

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for i, n in enumerate(b["tot_len"].to_pylist()):
                lanes = np.stack([unpack(b[p][i].values.to_numpy(), n) for p in planes], axis=1).reshape(-1)
                rows.append(bytewise(np.packbits(lanes), 8 // bits, wanted, n, k))
            yield emit(b, rows, m)

    return codes.mapInArrow(each, OUT)


def direct_scan_early(chunks: DataFrame, positions: Sequence[Position], k: int = 0) -> DataFrame:
    """The direct scan that looks at a position only where the states before it left a chance: what follows the first few costs next to nothing."""
    m = len(positions)
    literals = [j for j, own in enumerate(positions) if own is not None]

    def scan(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        n = len(values) - m + 1
        if n <= 0 or not literals:
            return np.arange(max(n, 0)), np.zeros(max(n, 0), np.int64)
        wrong = np.zeros(n, np.int32)
        done = 0
        for done, j in enumerate(literals, 1):  # on all places while most are alive
            wrong += ~sliced.accepted(values[j : j + n], positions[j])
            if done > k and np.count_nonzero(wrong[:4096] <= k) * 4 < min(n, 4096):
                break
        at = np.flatnonzero(wrong <= k)
        wrong = wrong[at]
        for j in literals[done:]:
            wrong = wrong + ~sliced.accepted(values[at + j], positions[j])
            keep = wrong <= k
            at, wrong = at[keep], wrong[keep]
        return at, wrong

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield emit(b, [scan(chunk_values(b, i)) for i in range(len(b))], m)

    return chunks.mapInArrow(each, OUT).selectExpr("seq_id", "start AS start_pos", f"start + {m - 1} AS end_pos", "mismatches")


def direct_scan(chunks: DataFrame, positions: Sequence[Position], k: int = 0) -> DataFrame:
    """The state matcher on the raw data: exact matches, no index. Wild positions cost the same."""
    m = len(positions)

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield emit(b, [elementwise(chunk_values(b, i), positions, k) for i in range(len(b))], m)

    found = chunks.mapInArrow(each, OUT)
    return found.selectExpr("seq_id", "start AS start_pos", f"start + {m - 1} AS end_pos", "mismatches")
