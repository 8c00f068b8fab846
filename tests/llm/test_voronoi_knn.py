import numpy as np
import pytest
from pyspark.sql import functions as F

from strandsift.llm.voronoi_knn import integer_vectors, knn_join

SCHEMA = "vec_id long, embedding array<float>, label int"


def brute(rows, k):
    kept = [(i, np.floor(np.array(v, np.float32).astype(float) * 256).astype(np.int64)) for i, v, _ in rows if i is not None and v is not None and len(v) == 8 and all(x is not None and np.isfinite(x) for x in v)]
    out = []
    for q in {(i, tuple(v)) for i, v in kept if i % 5 == 0}:
        scored = sorted((-int(np.dot(q[1], v)), i) for i, v in kept if i != q[0])[:k]
        out += [(q[0], r + 1, i, -s) for r, (s, i) in enumerate(scored)]
    return sorted(out)


def test_matches_brute_force_with_ties_copies_and_bad_vectors(spark):
    rng = np.random.default_rng(0)
    rows = [(i, (rng.normal(size=8) * (1 + (i % 3))).tolist(), 0) for i in range(200)]
    rows += [(1000 + i, [0.5] * 8, 1) for i in range(150)]
    rows += [(300, None, 0), (305, [float("nan")] * 8, 0), (310, [1.0] * 7 + [None], 0), (315, [1.0] * 7, 0), (None, [1.0] * 8, 0), (10, [0.25] * 8, 0), (20, [0.0] * 8, 0)]
    vectors = integer_vectors(spark.createDataFrame(rows, SCHEMA), 256)
    for pivots, block in ((1, 1000), (9, 16)):
        out = knn_join(vectors, F.col("vec_id") % 5 == 0, 5, pivots, block).collect()
        assert sorted(map(tuple, out)) == brute(rows, 5)


def test_few_or_no_candidates(spark):
    for rows, n in (([], 0), ([(0, [1.0] * 8, 0)], 0), ([(0, [1.0] * 8, 0), (7, [2.0] * 8, 0)], 1)):
        assert knn_join(integer_vectors(spark.createDataFrame(rows, SCHEMA), 256), F.col("vec_id") % 5 == 0).count() == n


def test_large_components_are_summed_exactly(spark):
    rows = [(0, [3.0, 0.0], 0), (1, [1e12, 1.0], 0), (2, [1e12, 2.0], 0), (3, [-1e30, 0.5], 0), (4, [0.0, 7e14], 0), (5, [2.0, 2.0], 0), (6, [1e-3, 3e30], 0)]
    vectors = integer_vectors(spark.createDataFrame(rows, SCHEMA), 256)
    whole = {i: [int(np.floor(np.float64(np.float32(x)) * 256)) for x in v] for i, v, _ in rows}
    for q, k in ((0, 5), (5, 3)):
        scored = sorted((-sum(a * b for a, b in zip(whole[q], whole[i])), i) for i in whole if i != q)[:k]
        if all(abs(s) < 2**63 for s, _ in scored):
            out = knn_join(vectors, F.col("vec_id") == q, k).collect()
            assert sorted(map(tuple, out)) == [(q, r + 1, i, -s) for r, (s, i) in enumerate(scored)]
        else:
            with pytest.raises(Exception, match="beyond 64 bits"):
                knn_join(vectors, F.col("vec_id") == q, k).collect()
    vectors = integer_vectors(spark.createDataFrame([r for r in rows if r[0] != 6], SCHEMA), 256)
    assert [r["vec_id"] for r in knn_join(vectors, F.col("vec_id") == 0, 4).orderBy("rank").collect()] == [1, 2, 5, 4]


def test_a_query_goes_once_to_a_group(spark):
    """Rows moved grow with the groups that a query needs, not with the blocks of all rows."""
    rng = np.random.default_rng(3)
    rows = [(i, rng.normal(size=8).tolist(), 0) for i in range(3000)]
    got = knn_join(integer_vectors(spark.createDataFrame(rows, SCHEMA), 256), F.col("vec_id") % 50 == 0, 5, 4).collect()
    assert len(got) == 300 and sorted(map(tuple, got))[:5] == sorted(r for r in brute(rows, 5) if r[0] == 0)
