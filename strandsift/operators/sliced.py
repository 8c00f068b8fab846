"""The filter on bit slices, as an Arrow kernel: 64 windows an operation, for any length, any k, one query or many.

The words of all chunks in a batch lie in one array, so short sequences cost no more than long ones: a window
that would run into the next row ends beyond its sequence and is not kept. Differing codes are counted for 64
windows at once by carry-save adders that start so high that the first difference beyond ``k`` overflows; words
whose windows have all failed are left behind every few positions.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strandsift.functions import encode
from strandsift.functions.patterns import Position
from strandsift.operators.index import Meta

CANDIDATES = "part_id int, seq_id long, chunk_no long, start_pos long, start long, code_mismatches int"
#: A query: its number, its positions and the replacements allowed.
Query = tuple[int, Sequence[Position], int]
ALL = np.uint64(2**64 - 1)
#: Words worked on at a time, and positions between two looks at what is left.
SLAB, PAUSE = 1 << 15, 4
#: Elements of a batch that are searched at a time, which bounds the lists of windows that pass.
PIECE = 1 << 22


def flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Values of a binary or list column in one array, and where each row starts in it."""
    if pa.types.is_binary(column.type):
        edges = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64) if len(column) else np.zeros(1, np.int64)
        held = column.buffers()[2]
        return (np.frombuffer(held, np.uint8) if held else np.zeros(0, np.uint8)), edges
    edges = np.concatenate(([0], np.cumsum(column.value_lengths().to_numpy()))).astype(np.int64)
    return column.flatten().to_numpy(zero_copy_only=False), edges


def terms_of(positions: Sequence[Position], meta: Meta) -> list[tuple[int, list[tuple[int, int]]]]:
    """(place, [(plane, bit wanted)]) of each position that the codes say something about."""
    planes = encode.encode_positions(positions, meta.cuts, meta.code_bits)
    told = [(j, [(p, plane[j]) for p, plane in enumerate(planes) if plane[j] is not None]) for j in range(len(positions))]
    return [t for t in told if t[1]]


def at_place(words: np.ndarray, at: np.ndarray | slice, j: int) -> np.ndarray:
    """The words at ``at``, moved j places to the left; ``words`` is padded behind."""
    q, r = divmod(j, 64)
    first = words[slice(at.start + q, at.stop + q) if isinstance(at, slice) else at + q]
    if not r:
        return first
    after = words[slice(at.start + q + 1, at.stop + q + 1) if isinstance(at, slice) else at + (q + 1)]
    return (first << np.uint64(r)) | (after >> np.uint64(64 - r))


def survivors(planes: list[np.ndarray], n: int, terms: list, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(bit number, differing codes) of the windows of the first ``n`` words with at most ``k`` differences."""
    depth = max(1, k.bit_length())
    base = (1 << depth) - 1 - k
    out_at, out_n = [], []
    for lo in range(0, n, SLAB):
        at: np.ndarray | slice = slice(lo, min(n, lo + SLAB))
        live = np.full(at.stop - lo, ALL)
        count = [np.full(len(live), ALL if base >> d & 1 else np.uint64(0)) for d in range(depth)] if k else []
        for step, (j, wanted) in enumerate(terms, 1):
            differs = None
            for plane, bit in wanted:
                own = at_place(planes[plane], at, j)
                own = ~own if bit else own
                differs = own if differs is None else differs | own
            if k:
                for d in range(depth):
                    count[d], differs = count[d] ^ differs, count[d] & differs
            live &= ~differs
            if step % PAUSE == 0:
                kept = np.flatnonzero(live)
                if len(kept) < len(live) // 2:
                    at = kept + lo if isinstance(at, slice) else at[kept]
                    live, count = live[kept], [c[kept] for c in count]
                    if not len(live):
                        break
        kept = np.flatnonzero(live)
        if not len(kept):
            continue
        bits = np.unpackbits(live[kept].astype(">u8").view(np.uint8)).reshape(-1, 64)
        word, place = np.nonzero(bits)
        number = kept[word] + lo if isinstance(at, slice) else at[kept[word]]
        out_at.append(number * 64 + place)
        down = (63 - place).astype(np.uint64)
        wrong = sum(((count[d][kept[word]] >> down) & np.uint64(1)).astype(np.int64) << d for d in range(depth)) - base if k else np.zeros(len(word), np.int64)
        out_n.append(wrong)
    none = np.zeros(0, np.int64)
    return np.concatenate([none, *out_at]), np.concatenate([none, *out_n])


class Rows:
    """One batch of codes: its words in padded planes, and which windows its rows own."""

    def __init__(self, batch: pa.RecordBatch, meta: Meta, longest: int):
        pad = np.zeros(longest // 64 + 2, np.uint64)
        both = [flat(batch[p]) for p in meta.planes]
        self.edges = both[0][1]
        self.planes = [np.concatenate((np.ascontiguousarray(v).view(np.uint64), pad)) for v, _ in both]
        self.own, self.first, self.end = (batch[c].to_numpy() for c in ("own_len", "start_pos", "seq_len"))

    def windows(self, terms: list, m: int, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(row, place in it, differing codes) of the windows that pass."""
        at, wrong = survivors(self.planes, int(self.edges[-1]), terms, k)
        row = np.searchsorted(self.edges, at >> 6, "right") - 1
        place = at - (self.edges[row] << 6)
        kept = (place < self.own[row]) & (self.first[row] + place + m - 1 <= self.end[row])
        return row[kept], place[kept], wrong[kept]


def filter_sliced(codes: DataFrame, meta: Meta, positions: Sequence[Position], k: int = 0) -> DataFrame:
    """Candidates of one query with ``code_mismatches``."""
    return filter_queries(codes, meta, [(0, positions, k)]).drop("query_id")


def filter_queries(codes: DataFrame, meta: Meta, queries: Sequence[Query]) -> DataFrame:
    """Candidates of many queries in one scan: CANDIDATES and query_id. Queries travel with the task, so split a set beyond some 10,000."""
    longest = max((len(p) for _, p, _ in queries), default=1)
    told = [(q, terms_of(p, meta), len(p), k) for q, p, k in queries]

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not len(b):
                continue
            rows = Rows(b, meta, longest)
            for query, terms, m, k in told:
                row, place, wrong = rows.windows(terms, m, k)
                for lo in range(0, len(row), 200_000):
                    part = slice(lo, lo + 200_000)
                    take, n = pa.array(row[part]), len(row[part])
                    yield pa.RecordBatch.from_arrays(
                        [*(b[c].take(take) for c in ("part_id", "seq_id", "chunk_no", "start_pos")), pa.array(rows.first[row[part]] + place[part]), pa.array(wrong[part].astype(np.int32)), pa.array(np.full(n, query, np.int32))],
                        ["part_id", "seq_id", "chunk_no", "start_pos", "start", "code_mismatches", "query_id"],
                    )

    return codes.select("part_id", "seq_id", "chunk_no", "start_pos", "own_len", "seq_len", *meta.planes).mapInArrow(each, CANDIDATES + ", query_id int")


def accepted(values: np.ndarray, own: frozenset) -> np.ndarray:
    if len(own) == 1:
        return values == next(iter(own))
    if values.dtype == np.uint8:
        table = np.zeros(256, bool)
        table[[v for v in own if 0 <= v < 256]] = True
        return table[values]
    return np.isin(values, list(own))


def verified(values: np.ndarray, at: np.ndarray, positions: Sequence[Position], k: int) -> tuple[np.ndarray, np.ndarray]:
    """Which of the windows that start at ``at`` have at most ``k`` wrong elements, and how many. A position is only looked at where those before left a chance."""
    left, wrong = np.arange(len(at)), np.zeros(len(at), np.int32)
    for j, own in enumerate(positions):
        if own is None or not len(left):
            continue
        wrong = wrong + ~accepted(values[at[left] + j], own)
        keep = wrong <= k
        if not keep.all():
            left, wrong = left[keep], wrong[keep]
    return left, wrong


def pieces(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """The rows of a batch of codes and payloads in runs of about PIECE elements."""
    whole = batch.filter(pc.and_(batch["payload"].is_valid(), batch["own_len"].is_valid()))
    part = np.cumsum(whole["own_len"].to_numpy().astype(np.int64)) // PIECE
    cuts = [0, *(np.flatnonzero(np.diff(part)) + 1), len(part)]
    for lo, hi in zip(cuts[:-1], cuts[1:]):
        if hi > lo:
            yield whole.slice(lo, hi - lo)


MATCHES = "query_id int, seq_id long, start_pos long, end_pos long, mismatches int"


def match_rows(batch: pa.RecordBatch, query: int, m: int, row: np.ndarray, start: np.ndarray, wrong: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays(
        [pa.array(np.full(len(row), query, np.int32)), batch["seq_id"].take(pa.array(row)), pa.array(start), pa.array(start + m - 1), pa.array(wrong.astype(np.int32))],
        ["query_id", "seq_id", "start_pos", "end_pos", "mismatches"],
    )


def search_fused(codes_and_payloads: DataFrame, meta: Meta, queries: Sequence[Query]) -> DataFrame:
    """MATCHES from codes and payloads side by side: filter and comparison in one pass."""
    longest = max((len(p) for _, p, _ in queries), default=1)
    told = [(q, p, terms_of(p, meta), k) for q, p, k in queries]

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (piece for batch in batches for piece in pieces(batch)):
            rows, (values, edges) = Rows(b, meta, longest), flat(b["payload"])
            for query, positions, terms, k in told:
                row, place, _ = rows.windows(terms, len(positions), k)
                left, wrong = verified(values, edges[row] + place, positions, k)
                if len(left):
                    yield match_rows(b, query, len(positions), row[left], rows.first[row[left]] + place[left], wrong)

    return codes_and_payloads.select("seq_id", "start_pos", "own_len", "seq_len", "payload", *meta.planes).mapInArrow(each, MATCHES)


def count_fused(codes_and_payloads: DataFrame, meta: Meta, queries: Sequence[Query]) -> DataFrame:
    """query_id, survivors, matches of many queries: each batch sums its own, so no window leaves the task."""
    longest = max((len(p) for _, p, _ in queries), default=1)
    told = [(q, p, terms_of(p, meta), k) for q, p, k in queries]

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = np.zeros((len(told), 2), np.int64)
        for b in (piece for batch in batches for piece in pieces(batch)):
            rows, (values, edges) = Rows(b, meta, longest), flat(b["payload"])
            for i, (_, positions, terms, k) in enumerate(told):
                row, place, _ = rows.windows(terms, len(positions), k)
                sums[i] += len(row), len(verified(values, edges[row] + place, positions, k)[0])
        yield pa.RecordBatch.from_arrays([pa.array([q for q, *_ in told], pa.int32()), pa.array(sums[:, 0]), pa.array(sums[:, 1])], ["query_id", "survivors", "matches"])

    rows = codes_and_payloads.select("seq_id", "start_pos", "own_len", "seq_len", "payload", *meta.planes).mapInArrow(each, "query_id int, survivors long, matches long")
    return rows.groupBy("query_id").agg(F.sum("survivors").alias("survivors"), F.sum("matches").alias("matches"))


def refine_queries(candidates: DataFrame, chunks: DataFrame, queries: Sequence[Query]) -> DataFrame:
    """MATCHES among candidates (keys, start, query_id): they meet their chunk as one row, and are compared there.

    Spark takes candidates for as small as the codes they come from. Each has its chunk, so an outer join gives the same rows,
    and never sends the candidates through the driver.
    """
    told = {q: (p, k) for q, p, k in queries}

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not len(b):
                continue
            values, edges = flat(b["payload"])
            (query, of), (start, _) = flat(b["queries"]), flat(b["starts"])
            row = np.repeat(np.arange(len(b)), np.diff(of))
            at = edges[row] + start - b["start_pos"].to_numpy()[row]
            order = np.argsort(query, kind="stable")
            cuts = np.flatnonzero(np.concatenate(([True], query[order][1:] != query[order][:-1], [True]))) if len(order) else [0]
            for lo, hi in zip(cuts[:-1], cuts[1:]):
                part = order[lo:hi]
                positions, k = told[int(query[part[0]])]
                left, wrong = verified(values, at[part], positions, k)
                if len(left):
                    yield match_rows(b, int(query[part[0]]), len(positions), row[part[left]], start[part[left]], wrong)

    keys = ["part_id", "seq_id", "chunk_no"]
    met = _listed(candidates).join(chunks.select(*keys, "start_pos", "payload"), keys, "left")
    return met.select("seq_id", "start_pos", "payload", "queries", "starts").mapInArrow(each, MATCHES)


def _listed(candidates: DataFrame) -> DataFrame:
    """One row a chunk: ``queries`` and ``starts`` of its candidates, in one order."""
    listed = candidates.groupBy("part_id", "seq_id", "chunk_no").agg(F.sort_array(F.collect_list(F.struct("query_id", "start"))).alias("all"))
    return listed.select("part_id", "seq_id", "chunk_no", F.col("all.query_id").alias("queries"), F.col("all.start").alias("starts"))
