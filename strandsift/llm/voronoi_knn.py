"""Exact top-k by inner product with a Voronoi kNN join.

Largest inner product becomes nearest neighbour: with M the largest norm, appending
sqrt(M^2 - |x|^2) to every vector x and 0 to every query q gives
|q' - x'|^2 = |q|^2 + M^2 - 2 q.x, so distance order is inner-product order.

1. Pivots: as many vectors as the root of the number of rows (``least_pivots`` at least), picked by a hash of
   their id. Every vector goes to its nearest pivot; a group's summary is its row count, its largest
   distance to the pivot and the k smallest ones.
2. The summaries bound each query's k-th distance from above (pivot distance plus k smallest
   member distances, over all groups) and each group's nearest distance from below
   (pivot distance minus the group's radius). A query is sent only to groups it may need.
3. A query is sent once to a group, unless the group is larger than ``block_rows`` and so cut in blocks by a hash
   of the id; one popular vector does not make one task. A task holds one block at a time, and the
   queries that came to it pass by in batches; the best of all blocks are merged.

The smaller side, the queries, is what is replicated. Scores are exact: products are summed in
float64 where they stay below 2**53, in int64 below 2**63 and in Python's integers beyond. Bounds allow for rounding.

Cases: vectors that are null or hold a null or non-finite component take no part, nor do rows
of another length than the most frequent one, nor null ids; components of any finite size do. A returned score
that no long can hold is an error, as is a component that is not finite times the scale. Ties go to the smaller id; repeated
ids are candidates each, but a query's own id never is; a query id with several vectors gets a
ranking for each different one; fewer than k candidates give fewer
rows; an empty table gives no rows; extra columns are not looked at.
"""

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strandsift.functions.durable import durable
from strandsift.llm.common import table

VECTOR = "vec_id long, dim int, v binary"
OUT = "query_id long, variant long, vec_id long, score long, beyond boolean"
LARGEST = 2**63 - 1


def integer_vectors(embeddings: DataFrame, scale: int) -> DataFrame:
    """vec_id, dim, v: floor(scale * x) of each usable vector, as little-endian float64, which holds them exactly."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, packed, dims = [], [], []
            for i, x in zip(batch["vec_id"].to_pylist(), batch["embedding"]):
                values = x.values if x.is_valid else None
                if i is None or values is None or values.null_count or not len(values):
                    continue
                x = values.to_numpy(zero_copy_only=False).astype(np.float64)
                if np.isfinite(x).all():
                    whole = np.floor(x * scale) + 0.0
                    if not np.isfinite(whole).all():
                        raise ValueError(f"a component of vector {i} is not finite times {scale}")
                    ids.append(i), packed.append(whole.astype("<f8").tobytes()), dims.append(len(x))
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(dims, pa.int32()), pa.array(packed, pa.binary())], ["vec_id", "dim", "v"])

    return embeddings.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("embedding")).mapInArrow(pack, VECTOR)


def unpack(column) -> np.ndarray:
    return np.frombuffer(b"".join(column), "<f8").reshape(len(column), -1)


def lifted(x: np.ndarray, norm: float) -> np.ndarray:
    return np.c_[x, np.sqrt(np.maximum(norm * norm - (x * x).sum(1), 0))]


def distances(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.sqrt(np.maximum((a * a).sum(1)[:, None] + (b * b).sum(1)[None] - 2 * a @ b.T, 0))


def products(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Exact inner products of rows of whole numbers, as int64 or, where those could overflow, as Python's integers."""
    bound = float(np.abs(a).max()) * float(np.abs(b).max()) * a.shape[1] if a.size and b.size else 0.0
    if bound < 2.0**53:
        return (a @ b.T).astype(np.int64)
    if bound < 2.0**63 and max(np.abs(a).max(), np.abs(b).max()) < 2.0**63:
        return a.astype(np.int64) @ b.astype(np.int64).T
    whole = lambda rows: [[int(x) for x in r] for r in rows.tolist()]
    out = np.empty((len(a), len(b)), object)
    for j, y in enumerate(whole(b)):
        for i, x in enumerate(whole(a)):
            out[i, j] = sum(map(int.__mul__, x, y))
    return out


def best(ids: np.ndarray, scores: np.ndarray, k: int) -> np.ndarray:
    """Positions of the k highest scores, ties to smaller ids."""
    if scores.dtype == object:
        return np.array(sorted(range(len(ids)), key=lambda i: (-scores[i], ids[i]))[:k], np.int64)
    if len(ids) > 4 * k:
        keep = np.flatnonzero(scores >= np.partition(scores, -k)[-k])
    else:
        keep = np.arange(len(ids))
    return keep[np.lexsort((ids[keep], -scores[keep]))[:k]]


def batch_parts(batch: pa.RecordBatch, columns: int, most: int = 1 << 22) -> Iterator[pa.RecordBatch]:
    """Slices of a batch whose table of rows by ``columns`` stays below ``most`` numbers."""
    step = max(1, most // max(columns, 1))
    for lo in range(0, len(batch), step):
        yield batch.slice(lo, step)


def block_best(ids: np.ndarray, x: np.ndarray, query_ids: np.ndarray, q: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, list]:
    """(query's place, vec_id, score) of each query's k best in a block. Rows too large for int64 are scored apart."""
    size = np.abs(x).max(1) if len(x) else np.zeros(0)
    large = size * (np.abs(q).max() if q.size else 0) * q.shape[1] >= 2.0**63
    parts = [(ids[w], products(q, x[w])) for w in (np.flatnonzero(~large), np.flatnonzero(large)) if len(w)]
    place, found, scores = [], [], []
    for j, own in enumerate(query_ids):
        top = []
        for i, s in parts:
            others = np.flatnonzero(i != own)
            at = others[best(i[others], s[j][others], k)]
            top += [(-int(s[j][t]), int(i[t])) for t in at]
        for score, i in sorted(top)[:k]:
            place.append(j), found.append(i), scores.append(-score)
    return np.array(place, np.int64), np.array(found, np.int64), scores


def knn_join(vectors: DataFrame, is_query, k: int = 5, least_pivots: int = 32, block_rows: int = 8192) -> DataFrame:
    """query_id, rank, vec_id, score: the k best of all ``vectors`` for each that ``is_query`` marks.

    The driver keeps the pivots and as many summaries: the root of the number of rows.
    """
    spark = vectors.sparkSession
    dims = vectors.groupBy("dim").count().orderBy(F.desc("count"), "dim").first()
    if dims is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    vectors = vectors.where(F.col("dim") == dims["dim"])
    n_pivots = max(least_pivots, math.isqrt(dims["count"]))
    pivots = unpack([bytes(r["v"]) for r in vectors.orderBy(F.xxhash64("vec_id"), "v").limit(n_pivots).collect()])

    def norms(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        most = [np.sqrt((unpack(b["v"].to_pylist()) ** 2).sum(1).max()) for b in batches if len(b)]
        yield pa.RecordBatch.from_arrays([pa.array(most, pa.float64())], ["norm"])

    norm = vectors.select("v").mapInArrow(norms, "norm double").agg(F.max("norm")).first()[0] * (1 + 1e-9)
    centres = lifted(pivots, norm)
    slack = 1e-6 * norm + 1e-6

    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in batch_parts(whole, len(centres)):
                d = distances(lifted(unpack(b["v"].to_pylist()), norm), centres)
                cell = d.argmin(1)
                yield pa.RecordBatch.from_arrays([b["vec_id"], b["v"], pa.array(cell, pa.int32()), pa.array(d[np.arange(len(d)), cell])], ["vec_id", "v", "cell", "far"])

    grouped = durable(vectors.select("vec_id", "v").mapInArrow(assign, "vec_id long, v binary, cell int, far double"))

    def nearest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: dict[int, list] = {}
        for b in batches:
            cells, far = b["cell"].to_numpy(), b["far"].to_numpy()
            for c in np.unique(cells):
                mine = np.sort(far[cells == c])
                n, most, small = rows.get(int(c), [0, 0.0, []])
                rows[int(c)] = [n + len(mine), max(most, float(mine[-1])), sorted([*small, *mine[: k + 1].tolist()])[: k + 1]]
        yield pa.RecordBatch.from_pylist([{"cell": c, "n": n, "most": m, "small": s} for c, (n, m, s) in rows.items()], pa.schema([("cell", pa.int32()), ("n", pa.int64()), ("most", pa.float64()), ("small", pa.list_(pa.float64()))]))

    # At most n_pivots rows a task, then n_pivots rows in all.
    parts = grouped.select("cell", "far").mapInArrow(nearest, "cell int, n long, most double, small array<double>")
    summed = parts.groupBy("cell").agg(F.sum("n").alias("n"), F.max("most").alias("most"), F.slice(F.sort_array(F.flatten(F.collect_list("small"))), 1, k + 1).alias("small"))
    summary = {r["cell"]: r for r in summed.collect()}
    cells = np.array(sorted(summary))
    radius = np.array([summary[c]["most"] for c in cells])
    blocks = np.array([-(-summary[c]["n"] // block_rows) for c in cells])
    member = [(j, d) for j, c in enumerate(cells) for d in summary[c]["small"]]
    member_cell, member_far = np.array([j for j, _ in member]), np.array([d for _, d in member])
    at = centres[cells]
    cut = {int(c): int(n) for c, n in zip(cells, blocks) if n > 1}
    block_of = F.coalesce(F.element_at(F.create_map(*[F.lit(x) for pair in cut.items() for x in pair]), F.col("cell")), F.lit(1)) if cut else F.lit(1)

    def route(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in batch_parts(whole, len(member_far)):
                x = unpack(b["v"].to_pylist())
                d = distances(np.c_[x, np.zeros(len(x))], at)
                upper = d[:, member_cell] + member_far
                # One of the k + 1 nearest may be the query itself.
                need = min(k, upper.shape[1] - 1)
                bound = np.partition(upper, need, axis=1)[:, need] + slack
                rows, target = np.nonzero(d - radius - slack <= bound[:, None])
                times = blocks[target]
                index = np.repeat(rows, times)
                block = np.arange(len(index)) - np.repeat(np.cumsum(times) - times, times)
                for lo in range(0, len(index), 20_000):
                    part = slice(lo, lo + 20_000)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(cells[np.repeat(target, times)[part]], pa.int32()), pa.array(block[part], pa.int32()), *(b[c].take(pa.array(index[part])) for c in ("vec_id", "variant", "v"))],
                        ["cell", "block", "vec_id", "variant", "v"],
                    )

    queries = grouped.where(is_query).select("vec_id", "v").dropDuplicates().withColumn("variant", F.xxhash64("v"))
    asked = queries.mapInArrow(route, "cell int, block int, vec_id long, variant long, v binary").withColumn("asks", F.lit(1))
    stored = grouped.select("cell", F.pmod(F.xxhash64("vec_id"), block_of).cast("int").alias("block"), "vec_id", F.lit(0).cast("long").alias("variant"), "v", F.lit(0).alias("asks"))
    dealt = stored.unionByName(asked).repartition("cell", "block").sortWithinPartitions("cell", "block", "asks")

    def solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows come block by block, the block's vectors before its queries."""
        key, held = None, []
        for b in batches:
            if not len(b):
                continue
            told = np.c_[b["cell"].to_numpy(), b["block"].to_numpy(), b["asks"].to_numpy()]
            starts = np.flatnonzero(np.concatenate(([True], (told[1:] != told[:-1]).any(1))))
            for lo, hi in zip(starts, [*starts[1:], len(b)]):
                piece, own = b.slice(lo, hi - lo), tuple(told[lo][:2])
                if own != key:
                    key, held = own, []
                if not told[lo][2]:
                    held.append((piece["vec_id"].to_numpy(), unpack(piece["v"].to_pylist())))
                    continue
                if not held:
                    continue
                if len(held) > 1:
                    held = [tuple(map(np.concatenate, zip(*held)))]
                ids, x = held[0]
                for part in batch_parts(piece, len(ids)):
                    query_ids = part["vec_id"].to_numpy()
                    place, found, scores = block_best(ids, x, query_ids, unpack(part["v"].to_pylist()), k)
                    kept = [max(-LARGEST, min(LARGEST, s)) for s in scores]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(query_ids[place]), part["variant"].take(pa.array(place)), pa.array(found), pa.array(kept, pa.int64()), pa.array([s != t for s, t in zip(scores, kept)], pa.bool_())],
                        ["query_id", "variant", "vec_id", "score", "beyond"],
                    )

    local = dealt.mapInArrow(solve, OUT)
    order = F.struct((-F.col("score")).alias("low"), "vec_id", "beyond")
    top = local.groupBy("query_id", "variant").agg(F.slice(F.sort_array(F.collect_list(order)), 1, k).alias("top"))
    score = F.when(F.col("x.beyond"), F.raise_error(F.lit("a score is beyond 64 bits")).cast("long")).otherwise(-F.col("x.low"))
    return top.select("query_id", F.posexplode("top").alias("at", "x")).select("query_id", (F.col("at") + 1).alias("rank"), F.col("x.vec_id").alias("vec_id"), score.alias("score"))


def op2_voronoi_knn(spark, sf_dir: str) -> DataFrame:
    """The 5 best others for every vector whose id 50 divides."""
    return knn_join(integer_vectors(table(spark, sf_dir, "embeddings"), 256), F.col("vec_id") % 50 == 0)


OP2_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id AS vec_id, list_dot_product(q.e, c.e)::BIGINT AS score
  FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 50 = 0
), r AS (
  SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s
)
SELECT query_id, rank::INTEGER AS rank, vec_id, score FROM r WHERE rank <= 5
"""
