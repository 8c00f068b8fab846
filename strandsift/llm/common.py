"""What the corpus operators share: table reading, folds and byte-level text arrays."""

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word: a run of anything but ASCII white space. bytes.split() cuts at just these.
WORD = r"[^\x20\x09-\x0D]+"
U64 = np.uint64
#: Odd, so that it has an inverse modulo 2**64.
RADIX = 0x9E3779B97F4A7C15 | 1
RADIX_INVERSE = pow(RADIX, -1, 1 << 64)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fold(doc_id: Column, parts: int) -> Column:
    """crc32 of the id as text, modulo ``parts``."""
    return F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(parts))


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64."""
    out = np.full(n, base & (2**64 - 1), U64)
    if n:
        out[0] = 1
    return np.multiply.accumulate(out) if n else out


def mix64(x: np.ndarray, seed: int = 0) -> np.ndarray:
    """A bijective scrambling of 64-bit words (the splitmix64 finaliser)."""
    x = x + U64((seed * 0x9E3779B97F4A7C15 + 0x1234567) & (2**64 - 1))
    x = (x ^ (x >> U64(30))) * U64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U64(27))) * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True


def word_spans(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and end of each word in an array of bytes."""
    ink = np.concatenate(([False], ~_SPACE[raw], [False]))
    edges = np.flatnonzero(ink[1:] != ink[:-1])
    return edges[::2], edges[1::2]


def span_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of the bytes of each span, by differences of one prefix sum."""
    n = len(raw)
    total = np.concatenate((np.zeros(1, U64), np.cumsum(mix64(raw.astype(U64)) * powers(RADIX, n), dtype=U64)))
    return mix64((total[ends] - total[starts]) * powers(RADIX_INVERSE, n + 1)[starts])


def run_hashes(items: np.ndarray, length: int) -> np.ndarray:
    """A 64-bit hash of each run of ``length`` consecutive items."""
    n = len(items) - length + 1
    if n <= 0:
        return np.zeros(0, U64)
    at = np.arange(n)
    total = np.concatenate((np.zeros(1, U64), np.cumsum(items * powers(RADIX, len(items)), dtype=U64)))
    return mix64((total[at + length] - total[at]) * powers(RADIX_INVERSE, n))
