"""The condensed index: codes of all elements, packed 64 to a BIGINT, one array per bit plane.

A codes row stands for a chunk row: same keys, same positions, so no pointers are needed and the
filter never reads payloads. The first element of a chunk is the top bit of word 0.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from strandsift.functions import encode
from strandsift.plans.chunks import KEYS


@dataclass(frozen=True)
class Meta:
    """What all of an index shares: element width, code bits, cuts and the chunk layout."""

    elem_bits: int
    code_bits: int
    cuts: tuple
    chunk_len: int
    halo_len: int

    @property
    def planes(self) -> list[str]:
        return [f"plane{p}" for p in range(self.code_bits)]

    def row(self, spark, index_id: str, source: str) -> DataFrame:
        schema = "index_id string, source string, elem_bits int, code_bits int, cuts array<double>, chunk_len int, halo_len int"
        return spark.createDataFrame([(index_id, source, self.elem_bits, self.code_bits, [float(c) for c in self.cuts], self.chunk_len, self.halo_len)], schema)


def space_ratio(meta: Meta) -> float:
    return meta.code_bits / meta.elem_bits


def stored_ratio(codes: DataFrame, meta: Meta) -> DataFrame:
    """index_bytes, data_bytes and their ratio, padding and halos included."""
    words = sum(F.size(p) for p in meta.planes)
    return codes.agg(
        F.sum(words * 8).alias("index_bytes"), F.sum(F.col("own_len").cast("long") * meta.elem_bits / 8).cast("long").alias("data_bytes")
    ).withColumn("ratio", F.col("index_bytes") / F.col("data_bytes"))


def codes_of(values: np.ndarray, cuts: tuple, code_bits: int, top_bits: int | None = None) -> np.ndarray:
    if top_bits:
        return values.astype(np.int64) >> (top_bits - code_bits)
    return np.searchsorted(np.asarray(cuts), values, side="left")


def pack(codes: np.ndarray, code_bits: int) -> list[np.ndarray]:
    """Signed 64-bit words of each plane, leading bit first."""
    out = []
    for p in range(code_bits):
        bits = np.packbits((codes >> (code_bits - 1 - p)) & 1).tobytes()
        out.append(np.frombuffer(bits + bytes(-len(bits) % 8), ">i8").astype(np.int64))
    return out


def unpack(words: np.ndarray, n: int) -> np.ndarray:
    return np.unpackbits(np.ascontiguousarray(words).astype(">i8").view(np.uint8))[:n]


def chunk_values(batch: pa.RecordBatch, row: int) -> np.ndarray:
    """The payload of a chunk row, 8-bit ones as bytes."""
    own = batch["payload"][row]
    return np.frombuffer(own.as_buffer(), np.uint8) if pa.types.is_binary(own.type) else own.values.to_numpy(zero_copy_only=False)


def build_codes(chunks: DataFrame, meta: Meta, top_bits: bool = False) -> DataFrame:
    """codes of ``chunks``: one Arrow pass, no shuffle. ``tot_len`` counts own elements and halo."""
    cuts, bits, width = meta.cuts, meta.code_bits, meta.elem_bits if top_bits else None
    keys = ", ".join(f"{k} {t}" for k, t in zip(KEYS, ("int", "long", "long", "long", "int", "long")))
    schema = f"{keys}, tot_len int, " + ", ".join(f"{p} array<bigint>" for p in meta.planes)

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            values = [chunk_values(b, i) for i in range(len(b))]
            planes = [pack(codes_of(v, cuts, bits, width), bits) for v in values]
            arrays = [b[k] for k in KEYS] + [pa.array([len(v) for v in values], pa.int32())]
            arrays += [pa.array([p[j] for p in planes], pa.list_(pa.int64())) for j in range(bits)]
            yield pa.RecordBatch.from_arrays(arrays, [*KEYS, "tot_len", *meta.planes])

    return chunks.select(*KEYS, "payload").mapInArrow(each, schema)


def build_codes_sql(chunks: DataFrame, meta: Meta) -> DataFrame:
    """The same from built-in functions only: explode, shift and or bits together by word."""
    binary = dict(chunks.dtypes)["payload"] == "binary"
    n = F.length("payload") if binary else F.size("payload")
    at = F.explode(F.sequence(F.lit(0), n - 1))
    value = F.conv(F.hex(F.substring("payload", F.col("i") + 1, F.lit(1))), 16, 10).cast("int") if binary else F.get("payload", F.col("i"))
    coded = chunks.withColumn("tot_len", n).withColumn("i", at).withColumn("code", encode.code_expr(value, meta.cuts))

    def word(p: int) -> Column:
        bit = F.shiftright("code", meta.code_bits - 1 - p).bitwiseAND(1).cast("long")
        return F.bit_or(F.call_function("shiftleft", bit, (63 - F.col("i") % 64).cast("int"))).alias(f"plane{p}")

    words = coded.groupBy(*KEYS, "tot_len", F.floor(F.col("i") / 64).alias("w")).agg(*[word(p) for p in range(meta.code_bits)])
    planes = [_ordered(p) for p in meta.planes]
    return words.groupBy(*KEYS, "tot_len").agg(*planes)


def _ordered(plane: str) -> Column:
    return F.transform(F.array_sort(F.collect_list(F.struct("w", plane))), lambda x: x[plane]).alias(plane)


def write_index(codes: DataFrame, chunks: DataFrame, meta_row: DataFrame, path: str, row_group_bytes: int = 1 << 20) -> None:
    """codes, chunks and meta under ``path``; the first two in partitions by part_id, sorted alike, in small row groups
    so that a scan for a few chunks passes over the others."""
    for name, frame in (("codes", codes), ("chunks", chunks)):
        frame.repartition("part_id").sortWithinPartitions("part_id", "seq_id", "chunk_no").write.partitionBy("part_id").option("parquet.block.size", row_group_bytes).mode("overwrite").parquet(f"{path}/{name}")
    meta_row.write.mode("overwrite").parquet(f"{path}/meta")


def read_index(spark, path: str) -> tuple[DataFrame, DataFrame, Meta]:
    row = spark.read.parquet(f"{path}/meta").first()
    meta = Meta(row["elem_bits"], row["code_bits"], tuple(row["cuts"]), row["chunk_len"], row["halo_len"])
    return spark.read.parquet(f"{path}/codes"), spark.read.parquet(f"{path}/chunks"), meta


def upsert(old: DataFrame, changed: DataFrame) -> DataFrame:
    """``old`` rows (codes or chunks) with those of ``changed`` in place of the same chunk.

    A changed chunk's predecessor must be among the changed ones if its halo reaches into it.
    """
    keys = ["seq_id", "chunk_no"]
    return old.join(changed.select(*keys), keys, "left_anti").unionByName(changed)


def with_predecessors(changed_keys: DataFrame) -> DataFrame:
    """seq_id, chunk_no of all chunks to build again after a change, given those whose own elements changed."""
    return changed_keys.unionByName(changed_keys.where("chunk_no > 0").withColumn("chunk_no", F.col("chunk_no") - 1)).distinct()


def code_balance(codes: DataFrame, meta: Meta) -> DataFrame:
    """plane, ones, total, share of ones among own elements, halos and padding left out."""
    each = codes.select("own_len", F.explode(F.create_map(*[x for p in range(meta.code_bits) for x in (F.lit(p), F.col(f"plane{p}"))])).alias("plane", "words"))
    at = each.select("plane", "own_len", F.posexplode("words").alias("w", "word"))
    left = F.col("own_len") - F.col("w") * 64
    mask = F.when(left >= 64, F.lit(-1).cast("long")).when(left > 0, F.call_function("shiftleft", F.lit(-1).cast("long"), F.greatest(64 - left, F.lit(0)))).otherwise(F.lit(0).cast("long"))
    own = at.select("plane", F.bit_count(F.col("word").bitwiseAND(mask)).alias("ones"), F.greatest(F.least(left, F.lit(64)), F.lit(0)).alias("n"))
    return own.groupBy("plane").agg(F.sum("ones").alias("ones"), F.sum("n").alias("total")).withColumn("share", F.col("ones") / F.col("total"))


def code_shares(codes: DataFrame, meta: Meta) -> tuple[float, ...]:
    """Share of each code among own elements, by one pass over the codes."""
    planes, kinds = meta.planes, 1 << meta.code_bits

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(kinds, np.int64)
        for b in batches:
            for i, n in enumerate(b["own_len"].to_pylist()):
                code = np.zeros(n, np.int64)
                for p in planes:
                    code = code * 2 + unpack(b[p][i].values.to_numpy(), n)
                total += np.bincount(code, minlength=kinds)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(kinds, dtype=np.int32)), pa.array(total)], ["code", "n"])

    rows = codes.select("own_len", *planes).mapInArrow(each, "code int, n long").groupBy("code").agg(F.sum("n").alias("n")).collect()
    whole, found = max(sum(r["n"] for r in rows), 1), {r["code"]: r["n"] for r in rows}
    return tuple(found.get(c, 0) / whole for c in range(kinds))


def needs_rebuild(balance: DataFrame, low: float = 0.2, high: float = 0.8) -> bool:
    """Whether some plane is so skewed that the filter has lost its power."""
    return balance.where(~F.col("share").between(low, high)).count() > 0
