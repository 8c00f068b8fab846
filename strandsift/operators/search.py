"""Search over an index: filter, refine, combine; single patterns and batches."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from strandsift.functions import encode
from strandsift.functions.durable import durable
from strandsift.functions.patterns import Pattern, Position
from strandsift.operators import gaps, index, refine, sliced, state_filter, word_filter
from strandsift.operators.index import Meta
from strandsift.plans import advisor, chunks as layout, cost


@dataclass(frozen=True)
class Index:
    """codes and chunks of one database, with what they share and how many elements they hold; ``shares`` of its codes, if known, and the engine's costs."""

    codes: DataFrame
    chunks: DataFrame
    meta: Meta
    elements: int
    shares: tuple[float, ...] | None = None
    costs: cost.Costs = cost.ENGINE

    def plan(self, positions: Sequence[Position], k: int = 0) -> advisor.Choice:
        return advisor.choose(positions, k, self.meta, self.elements, self.shares, None, self.costs)


def build(chunks: DataFrame, elem_bits: int, code_bits: int = 1, cuts: Sequence | None = None, chunk_len: int = layout.CHUNK, halo_len: int = layout.HALO) -> Index:
    """An index over chunks; cuts are fitted to the exact value distribution unless given."""
    if cuts is None:
        if elem_bits >= 32:
            cuts = encode.sketch_cuts(encode.exploded(chunks), "value", code_bits)
        else:
            cuts = encode.fit_cuts(encode.chunk_histogram(chunks), code_bits)
    meta = Meta(elem_bits, code_bits, tuple(cuts), chunk_len, halo_len)
    n = chunks.agg(F.coalesce(F.sum("own_len"), F.lit(0))).first()[0]
    return Index(index.build_codes(chunks, meta), chunks, meta, n)


def candidates(ix: Index, positions: Sequence[Position], k: int = 0, kernel: str | None = None) -> DataFrame:
    """Windows that pass the filter, by the kernel named: sliced, words (Columns, exact only), bytes or elements."""
    word_filter.check_halo(len(positions), ix.meta)
    kernel = kernel or "sliced"
    if kernel == "sliced":
        return sliced.filter_sliced(ix.codes, ix.meta, positions, k)
    if kernel == "words":
        if k:
            raise ValueError("the word kernel finds exact codes only")
        return word_filter.filter_exact(ix.codes, ix.meta, positions)
    own = {"bytes": state_filter.filter_state_bytewise, "elements": state_filter.filter_state_elementwise}[kernel]
    return own(ix.codes, ix.meta, positions, k)


def search_segment(ix: Index, positions: Sequence[Position], k: int = 0, kernel: str | None = None, method: str | None = None) -> DataFrame:
    """seq_id, start_pos, end_pos, mismatches. ``method``: filter_refine, join, fused, direct or direct_states; else the advisor's.

    filter_refine runs the filter at once; if few windows pass (``refine.LOCAL_ROWS``), only the chunks that hold them are read.
    If more pass, they are joined with their chunks; if most chunks hold one, filter and comparison run side by side and no
    candidate leaves its task.
    """
    plan = ix.plan(positions, k)
    method = method or ("fused" if plan.method == "filter_refine" and plan.refine == "fused" else plan.method)
    if method == "direct":
        return state_filter.direct_scan_early(ix.chunks, positions, k)
    if method == "direct_states":
        return state_filter.direct_scan(ix.chunks, positions, k)
    if method == "fused":
        return search_fused(ix, Pattern((tuple(positions),), k=k))
    if method == "filter_refine" and plan.refine == "fused" and kernel in (None, "sliced"):
        return search_fused(ix, Pattern((tuple(positions),), k=k))
    found = candidates(ix, positions, k, kernel).select("part_id", "seq_id", "chunk_no", "start")
    if method == "filter_refine" and plan.refine == "touched":
        few = refine.bounded(found.withColumn("query_id", F.lit(0)))
        if few is not None:
            return refine.refine_few(few, ix.chunks, [(0, positions, k)]).drop("query_id")
    return refine.refine(found, ix.chunks, positions, k)


def search(ix: Index, pattern: Pattern, mode: str = "count", kernel: str | None = None, method: str | None = None) -> DataFrame:
    """Matches of a pattern; with gaps, the tuples in the form that ``mode`` names (see ``gaps``).

    The combination reads each segment's matches several times; those of filter_refine are found in one batch and written.
    """
    if pattern.gaps and method == "filter_refine" and kernel in (None, "sliced"):
        found = durable(search_batch(ix, [Pattern((s,), k=pattern.k) for s in pattern.segments]))
        parts = [found.where(F.col("query_id") == i).drop("query_id") for i in range(len(pattern.segments))]
    else:
        parts = [search_segment(ix, s, pattern.k, kernel, method) for s in pattern.segments]
    return gaps.combine(parts, pattern.gaps, mode, pattern.k) if pattern.gaps else parts[0]


def side_by_side(ix: Index) -> DataFrame:
    """Codes and payload of each chunk in one row. Both have the same chunks, so an outer join gives no more rows; sizes of packed files
    tell little of what they hold, and an outer join keeps Spark from sending one side through the driver on their strength."""
    return ix.codes.join(ix.chunks.select("part_id", "seq_id", "chunk_no", "payload"), ["part_id", "seq_id", "chunk_no"], "full")


def search_fused(ix: Index, pattern: Pattern) -> DataFrame:
    """Filter and refinement in one stage over codes and payloads side by side: for queries that touch most of the data."""
    word_filter.check_halo(len(pattern.only), ix.meta)
    return sliced.search_fused(side_by_side(ix), ix.meta, [(0, pattern.only, pattern.k)]).drop("query_id")


def search_batch(ix: Index, patterns: Sequence[Pattern], most_queries: int = 10_000) -> DataFrame:
    """query_id (place in ``patterns``), seq_id, start_pos, end_pos, mismatches of gapless patterns: one scan of the codes for each
    ``most_queries`` patterns, and one look at the chunks that hold what passes (a join, where that is much; where most chunks
    hold some, both are read side by side, and what passes never leaves its task)."""
    listed = [(i, p.only, p.k) for i, p in enumerate(patterns)]
    for _, positions, _ in listed:
        word_filter.check_halo(len(positions), ix.meta)
    blocks = [listed[i : i + most_queries] for i in range(0, len(listed), most_queries)] or [[]]
    out = []
    for block in blocks:
        likely = sum(ix.plan(positions, k).survivors for _, positions, k in block)
        if likely > refine.LOCAL_ROWS / 2 and cost.touched_units(ix.meta.chunk_len, likely / max(ix.elements, 1)) > advisor.READ_ALL:
            out.append(sliced.search_fused(side_by_side(ix), ix.meta, block))
            continue
        found = sliced.filter_queries(ix.codes, ix.meta, block).select("part_id", "seq_id", "chunk_no", "start", "query_id")
        few = refine.bounded(found) if likely <= refine.LOCAL_ROWS / 2 else None
        out.append(sliced.refine_queries(found, ix.chunks, block) if few is None else refine.refine_few(few, ix.chunks, block))
    return reduce(DataFrame.unionByName, out)


def count_batch(ix: Index, patterns: Sequence[Pattern]) -> DataFrame:
    """query_id, survivors, matches of gapless patterns, in one pass over codes and payloads side by side."""
    listed = [(i, p.only, p.k) for i, p in enumerate(patterns)]
    return sliced.count_fused(side_by_side(ix), ix.meta, listed)


def observed_search(ix: Index, pattern: Pattern, kernel: str | None = None) -> tuple[DataFrame, Observation, Observation]:
    """A search with counters of what passes the filter and what matches, filled by the one pass that reads the result."""
    survivors, matches = Observation("survivors"), Observation("matches")
    positions, k = pattern.only, pattern.k
    found = candidates(ix, positions, k, kernel).observe(survivors, F.count(F.lit(1)).alias("n"))
    out = refine.refine(found, ix.chunks, positions, k)
    return out.observe(matches, F.count(F.lit(1)).alias("n")), survivors, matches
