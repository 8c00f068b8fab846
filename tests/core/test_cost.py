import pytest

from strandsift.functions.patterns import literal
from strandsift.operators.index import Meta
from strandsift.plans import advisor, cost

N = cost.ELEMENTS


@pytest.mark.parametrize("m, direct, filt, refine, total, speed", [(1, 98, 33.75, 45.5, 79.25, 1.24), (2, 103, 34.375, 24.0, 58.375, 1.76), (8, 133, 38.125, 0.492, 38.617, 3.44), (16, 173, 43.125, 0.0025, 43.128, 4.01), (128, 733, 113.125, 0, 113.125, 6.48)])
def test_costs_by_length(m, direct, filt, refine, total, speed):
    assert cost.direct_cycles(m, 1) == direct
    assert cost.filter_cycles(m, 1, 1) == filt
    assert cost.refine_cycles(m, 1, 1) == pytest.approx(refine, abs=1e-3)
    assert cost.total_cycles(m, 1, 1) == pytest.approx(total, abs=1e-3)
    assert cost.speedup(m, 1) == pytest.approx(speed, abs=5e-3)


def test_other_parameters():
    assert [round(cost.total_cycles(16, b, 1), 2) for b in (1, 2, 4, 8)] == [43.13, 63.25, 103.5, 184.0]
    assert [round(cost.speedup(16, 1, wilds=w), 2) for w in (0, 4, 8, 11, 15)] == [4.01, 4.01, 3.97, 3.71, 1.95]
    assert [round(cost.speedup(16, 1, k=k, as_printed=True), 2) for k in (1, 2, 4, 8, 16)] == [4.21, 4.35, 4.07, 1.49, 1.09]
    assert round(cost.expected_survivors(16, 1, N)) == 7812 and round(cost.expected_survivors(16, 1, N, k=1, as_printed=True)) == 125000
    assert cost.response_seconds(cost.direct_cycles(16, N)) == pytest.approx(530.4, abs=0.1)
    assert cost.break_even_m() == 1 and cost.advise_code_bits(16) == 1 and cost.worth_it(16) and not cost.worth_it(16, 8)
    assert cost.ways(16, 1) == 17 and cost.ways(16, 1, as_printed=True) == 16 and cost.ways(3, 1, 2) == 10
    assert [round(N * 0 + cost.direct_cycles(16, 1) / cost.skewed_total_cycles(16, x, 1), 2) for x in (0.5, 0.2, 0.8, 0.1, 0.05, 0.95)] == [4.01, 3.98, 3.98, 3.46, 2.25, 2.25]
    assert min(range(1, 129), key=lambda m: cost.total_cycles(m, 1, 1)) == 7
    assert [round(100 * cost.touched_units(1 << 16, 2.0**-m), 2) for m in (16, 20)] == [63.21, 6.06]
    direct, indexed = cost.gap_cycles([8, 8], 1, 1)
    assert direct == 266 and indexed == pytest.approx(2 * cost.total_cycles(8, 1, 1))
    assert cost.query_share([0.5, 0.5], [0] * 16, 1) == pytest.approx(17 / 2**16)
    assert cost.false_drop_rate(12, 2, 100) == 0.1 and cost.model_error(11, 10) == pytest.approx(0.1)


def test_advice():
    meta, c = Meta(8, 1, (25,), 65536, 256), cost.DEFAULT
    choose = lambda m, k=0, n=1e6, meta=meta, **more: advisor.choose(literal(range(m)).only, k, meta, n, costs=c, **more)
    assert choose(16).method == "filter_refine" and choose(16).refine == "touched"
    assert choose(16, n=1e14).refine == "fused" and choose(30, n=1e14).refine == "join" and choose(40, n=1e14).refine == "touched"
    assert advisor.choose(literal([1]).only, 0, Meta(8, 8, tuple(range(255)), 64, 0), 1e6, costs=c).method == "direct"


def test_advice_follows_the_shares_of_codes_and_the_costs_of_the_engine():
    meta, query = Meta(8, 1, (25,), 65536, 256), literal([1] * 16).only
    even, skewed = (advisor.choose(query, 0, meta, 1e9, shares, costs=cost.DEFAULT) for shares in ((0.5, 0.5), (0.95, 0.05)))
    assert even.survivors == pytest.approx(1e9 / 2**16) and skewed.survivors == pytest.approx(0.95**16 * 1e9)
    assert even.refine == "touched" and skewed.refine == "fused"
    slow_start = cost.Costs(job=1e9)
    assert advisor.choose(query, 0, meta, 1e6, costs=slow_start).method == "direct" and advisor.choose(query, 0, meta, 1e9, costs=slow_start).method == "filter_refine"
    dear = cost.Costs(fetch=1.0, loop=0.01, state=0.0, index=50.0)
    assert not cost.worth_it(16, c=dear) and cost.break_even_m(c=dear) is None and cost.worth_it(16)
    assert cost.break_even_k(16) == 16 and cost.advise_code_bits(2, 8, c=cost.Costs(string=5000.0)) > 1
    engine = lambda m, k=0, n=2.5e8: advisor.choose(literal([1] * m).only, k, meta, n).method
    assert engine(16) == engine(16, 2) == engine(16, 0, 6e5) == "direct" and engine(128) == "filter_refine"  # as measured
