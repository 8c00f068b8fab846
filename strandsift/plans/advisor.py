"""Choice of plan for a query: index or direct scan, kernel, and how the survivors meet the data."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from strandsift.functions import encode
from strandsift.functions.patterns import Position
from strandsift.operators.index import Meta
from strandsift.operators import refine as refinement
from strandsift.plans import cost

#: Share of read units with survivors beyond which data is read anyway.
READ_ALL = 0.5


@dataclass(frozen=True)
class Choice:
    method: str  # "filter_refine" or "direct"
    kernel: str  # "sliced"; "words" where all must stay in Columns
    refine: str  # "touched" (only chunks with survivors are read), "join" or "fused"
    share: float  # of windows that will pass the filter
    survivors: float
    touched: float  # share of read units that hold a survivor


def choose(
    positions: Sequence[Position], k: int, meta: Meta, elements: float, code_shares: Sequence[float] | None = None, unit_elements: float | None = None, costs: cost.Costs = cost.ENGINE
) -> Choice:
    """``code_shares``: share of each code in the data, even if not given; ``unit_elements``: of a read unit, a chunk if not given; ``costs``: of the engine at hand."""
    codes = []
    for own in positions:
        found = set() if own is None else {encode.code_of(v, meta.cuts) for v in own}
        codes.append(found.pop() if len(found) == 1 else None)
    shares = code_shares or [1 / (1 << meta.code_bits)] * (1 << meta.code_bits)
    share = cost.query_share(shares, codes, k)
    survivors, touched = share * elements, cost.touched_units(unit_elements or meta.chunk_len, share)
    m, literals = len(positions), sum(c is not None for c in codes)
    per_survivor = costs.fetch + costs.loop * literals + costs.string * (1 + k)
    indexed = cost.filter_cycles(m, meta.code_bits, elements, k, costs) + survivors * per_survivor + touched * elements * costs.read + 2 * costs.job
    method = "filter_refine" if indexed < cost.direct_cycles(m, elements, k, costs) + costs.job else "direct"
    refine = "touched" if survivors <= refinement.LOCAL_ROWS / 2 else "fused" if touched > READ_ALL else "join"
    return Choice(method, "sliced", refine, share, survivors, touched)
