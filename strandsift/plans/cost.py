"""The cost model: cycles of the direct scan and of filter and refinement, per query, over all elements.

Arguments: ``m`` query elements, ``bits`` code bits, ``n`` elements of data, ``windows`` places to start.
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Default cost parameters in CPU cycles, bits of a byte, and the clock in MHz.
FETCH, LOOP, STATE, STRING, CACHE = 75, 5, 18, 11, 11
BYTE, CLOCK_MHZ, ELEMENTS = 8, 167, 512_000_000


@dataclass(frozen=True)
class Costs:
    fetch: float = FETCH
    loop: float = LOOP
    state: float = STATE
    string: float = STRING
    cache: float = CACHE
    #: Beyond the published parameters: what a byte of the index costs beside the formula, what starting a job costs, and what
    #: reading an element of a chunk costs that holds a survivor.
    index: float = 1.0
    job: float = 0.0
    read: float = 0.0


DEFAULT = Costs()
ENGINE = Costs(fetch=4.0, loop=0.07, state=0.0, string=550.0, cache=0.0, index=5.2, job=1.65e8, read=4.0)


def direct_cycles(m: int, n: float, k: int = 0, c: Costs = DEFAULT) -> float:
    """Every element is fetched, the states looped over, and 1 + k of them compared."""
    return n * (c.fetch + c.loop * m + c.state * (1 + k))


def filter_cycles(m: int, bits: float, n: float, k: int = 0, c: Costs = DEFAULT) -> float:
    """Every byte of the index holds several codes and tests that many alignments at once."""
    lanes = BYTE / bits
    return c.index * n * bits / BYTE * (c.fetch + c.loop * (m + lanes - 1) + c.state * (lanes + k) + c.cache)


def ways(m: int, k: int, bits: int = 1, as_printed: bool = False) -> int:
    """Code strings within k differing codes of a query. ``as_printed``: without the one that differs
    nowhere (unless k is 0) and with one way to differ for any code width."""
    if as_printed:
        return sum(math.comb(m, j) for j in range(1, k + 1)) if k else 1
    return sum(math.comb(m, j) * ((1 << bits) - 1) ** j for j in range(k + 1))


def survivor_share(m: int, bits: int, wilds: int = 0, k: int = 0, as_printed: bool = False) -> float:
    literals = m - wilds
    return min(1.0, ways(literals, min(k, literals), bits, as_printed) / (1 << bits * literals))


def expected_survivors(m: int, bits: int, windows: float, wilds: int = 0, k: int = 0, as_printed: bool = False) -> float:
    return windows * survivor_share(m, bits, wilds, k, as_printed)


def refine_cycles(m: int, bits: int, windows: float, wilds: int = 0, k: int = 0, c: Costs = DEFAULT, as_printed: bool = False) -> float:
    """A fetch and a comparison of the literal elements for each window that passes."""
    return expected_survivors(m, bits, windows, wilds, k, as_printed) * (c.fetch + c.loop * (m - wilds) + c.string * (1 + k))


def total_cycles(m: int, bits: int, n: float, windows: float | None = None, wilds: int = 0, k: int = 0, c: Costs = DEFAULT, as_printed: bool = False) -> float:
    places = n if windows is None else windows
    return filter_cycles(m, bits, n, k, c) + refine_cycles(m, bits, places, wilds, k, c, as_printed)


def speedup(m: int, bits: int, n: float = ELEMENTS, wilds: int = 0, k: int = 0, c: Costs = DEFAULT, as_printed: bool = False) -> float:
    return direct_cycles(m, n, k, c) / total_cycles(m, bits, n, None, wilds, k, c, as_printed)


def gap_cycles(segments: Sequence[int], bits: int, n: float, c: Costs = DEFAULT) -> tuple[float, float]:
    """(direct, filter and refine) of a gapped query: sums over its segments; combining is left out."""
    return sum(direct_cycles(m, n, 0, c) for m in segments), sum(total_cycles(m, bits, n, None, 0, 0, c) for m in segments)


def skew_share(x: float, m: int) -> float:
    """Mean share of windows that pass when a share x of codes is 0: the element and the query agree by chance."""
    return (x * x + (1 - x) * (1 - x)) ** m


def query_share(code_shares: Sequence[float], query_codes: Sequence[int | None], k: int = 0) -> float:
    """Chance that a random window is within k codes of one query, from each code's share of the data."""
    tail = [1.0] + [0.0] * k
    for code in query_codes:
        p = 1.0 if code is None else code_shares[code]
        tail = [tail[j] * p + (tail[j - 1] * (1 - p) if j else 0.0) for j in range(k + 1)]
    return min(1.0, sum(tail))


def skewed_total_cycles(m: int, x: float, n: float, c: Costs = DEFAULT) -> float:
    return filter_cycles(m, 1, n, 0, c) + n * skew_share(x, m) * (c.fetch + c.loop * m + c.string)


def worth_it(m: int, bits: int = 1, wilds: int = 0, k: int = 0, c: Costs = DEFAULT, n: float = ELEMENTS) -> bool:
    """Whether the index pays: it takes a job for the filter and one for the data, the direct scan one."""
    return total_cycles(m, bits, n, None, wilds, k, c) + c.job < direct_cycles(m, n, k, c)


def break_even_m(bits: int = 1, most: int = 4096, c: Costs = DEFAULT, n: float = ELEMENTS) -> int | None:
    """The least query length at which the index pays."""
    return next((m for m in range(1, most + 1) if worth_it(m, bits, c=c, n=n)), None)


def break_even_k(m: int, bits: int = 1, c: Costs = DEFAULT, n: float = ELEMENTS) -> int | None:
    """The most replacements up to which the index pays for each number of them."""
    return max((k for k in range(m + 1) if all(worth_it(m, bits, 0, j, c, n) for j in range(k + 1))), default=None)


def advise_code_bits(m: int, elem_bits: int = 8, choices: Sequence[int] = (1, 2, 4, 8), c: Costs = DEFAULT, n: float = ELEMENTS) -> int:
    """The code width of the least total cost for queries of m elements."""
    return min((b for b in choices if b <= elem_bits), key=lambda b: total_cycles(m, b, n, None, 0, 0, c))


def response_seconds(cycles: float, mhz: float = CLOCK_MHZ) -> float:
    return cycles / (mhz * 1e6)


def touched_units(unit_elements: float, share: float) -> float:
    """Share of read units (chunks, row groups, files) that hold at least one survivor."""
    return 1 - math.exp(-unit_elements * share)


def false_drop_rate(survivors: float, matches: float, windows: float) -> float:
    return (survivors - matches) / windows if windows else 0.0


def model_error(measured: float, model: float) -> float:
    return abs(measured - model) / model if model else float("inf") if measured else 0.0


def windows_of(sequences: DataFrame, m: int) -> int:
    """Places where a window of m elements can start, over all sequences."""
    return sequences.agg(F.coalesce(F.sum(F.greatest(F.col("seq_len") - m + 1, F.lit(0))), F.lit(0))).first()[0]


def cost_grid(spark, ms: Sequence[int], bits: Sequence[int], wilds: Sequence[int] = (0,), ks: Sequence[int] = (0,), as_printed: bool = False, n: int = ELEMENTS) -> DataFrame:
    """m, bits, wilds, k, direct, filter, refine, survivors, speedup: the model over a grid of parameters."""
    rows = [
        (m, b, w, k, float(direct_cycles(m, n, k)), float(filter_cycles(m, b, n, k)), float(refine_cycles(m, b, n, w, k, DEFAULT, as_printed)), float(expected_survivors(m, b, n, w, k, as_printed)), float(speedup(m, b, n, w, k, DEFAULT, as_printed)))
        for m in ms for b in bits for w in wilds if w < m for k in ks if k <= m
    ]
    return spark.createDataFrame(rows, "m int, bits int, wilds int, k int, direct double, filter double, refine double, survivors double, speedup double")
