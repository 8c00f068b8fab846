"""Cost parameters of this engine, from timed kernels: nanoseconds take the place of cycles."""

from __future__ import annotations

import numpy as np

from strandsift.functions.patterns import literal
from strandsift.operators import search, state_filter
from strandsift.plans import cost, metrics
from strandsift.plans.cost import Costs


def least(make, times: int = 2) -> float:
    """Nanoseconds of the fastest of some runs."""
    return min(metrics.timed(make()) for _ in range(times)) * 1e9


def calibrate(ix: search.Index, values: list, lengths: tuple[int, ...] = (2, 8, 16, 32)) -> Costs:
    """``values``: at least max(lengths) elements of the data.

    A job without rows gives what starting one costs; direct scans give fetch and loop by a line over m; the filter at the
    longest length gives what its formula must be multiplied with; a short query, which many windows pass, gives what a survivor costs.
    """
    n = max(ix.elements, 1)
    job = least(lambda: state_filter.direct_scan_early(ix.chunks.where("own_len < 0"), literal(values[:2]).only))
    times = [max(least(lambda m=m: state_filter.direct_scan_early(ix.chunks, literal(values[:m]).only)) - job, 1.0) / n for m in lengths]
    slope, base = np.polyfit(lengths, times, 1)
    fetch, loop = max(float(base), 1e-3), max(float(slope), 1e-4)
    plain = Costs(fetch, loop, 0.0, 0.0, 0.0)
    longest = lengths[-1]
    filtered = max(least(lambda: search.candidates(ix, literal(values[:longest]).only)) - job, 1.0)
    index = filtered / cost.filter_cycles(longest, ix.meta.code_bits, n, 0, plain)
    short = literal(values[:4]).only
    found = search.candidates(ix, short)
    survivors = max(found.count(), 1)
    refined = least(lambda: search.search_segment(ix, short, method="join")) - least(lambda: found) - job
    string = max(refined / survivors - fetch - 4 * loop, loop)
    return Costs(fetch, loop, 0.0, string, 0.0, index, job, fetch)
