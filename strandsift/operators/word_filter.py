"""The filter on packed codes, in Columns only: 64 codes a machine operation, no shuffle.

Every kernel takes codes and gives candidates: the chunk's keys and ``start``, the 1-based start of
a window in its sequence. No window that matches the data is lost; what else passes is a false drop.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from strandsift.functions import encode
from strandsift.functions.patterns import Position
from strandsift.operators.index import Meta
from strandsift.plans.chunks import KEYS

#: Terms of the exact kernel's AND tree: more make a method too long for the JIT compiler. What passes
#: so many is then compared word by word, which is short code at any query length.
MOST_TERMS = 20


def check_halo(m: int, meta: Meta) -> None:
    if m - 1 > meta.halo_len:
        raise ValueError(f"a segment of {m} elements needs a halo of {m - 1}; the index has {meta.halo_len}")


def shift_left(x: Column, n: Column | int) -> Column:
    return F.call_function("shiftleft", x, n if isinstance(n, Column) else F.lit(n))


def shift_right(x: Column, n: Column | int) -> Column:
    return F.call_function("shiftrightunsigned", x, n if isinstance(n, Column) else F.lit(n))


def word_at(plane: str, offset: int) -> Column:
    return F.coalesce(F.get(plane, F.col("w") + offset), F.lit(0).cast("long"))


def shifted(plane: str, j: int) -> Column:
    """The plane from word ``w`` on, moved j places to the left: bit o stands for element o + j."""
    q, r = divmod(j, 64)
    if r == 0:
        return word_at(plane, q)
    return shift_left(word_at(plane, q), r).bitwiseOR(shift_right(word_at(plane, q + 1), 64 - r))


def _words(codes: DataFrame, meta: Meta, *more: str) -> DataFrame:
    """One row per word that holds own elements."""
    own_words = F.ceil(F.col("own_len") / 64).cast("int")
    return codes.select(*KEYS, *meta.planes, *more, F.explode(F.sequence(F.lit(0), own_words - 1)).alias("w"))


def own_windows(rows: DataFrame, m: Column | int, *more: str) -> DataFrame:
    """Candidates of rows with ``w`` and bit place ``o``: started in the chunk, ended in the sequence."""
    offset = F.col("w") * 64 + F.col("o")
    start = F.col("start_pos") + offset
    return rows.where((offset < F.col("own_len")) & (start + m - 1 <= F.col("seq_len"))).select("part_id", "seq_id", "chunk_no", "start_pos", start.alias("start"), *more)


def filter_exact(codes: DataFrame, meta: Meta, positions: Sequence[Position], *more: str) -> DataFrame:
    """Candidates whose codes equal the pattern's: an AND over positions of the shifted planes."""
    m = len(positions)
    check_halo(m, meta)
    terms = []
    for plane, bits in zip(meta.planes, encode.encode_positions(positions, meta.cuts, meta.code_bits)):
        terms += [(j, plane, bit) for j, bit in enumerate(bits) if bit is not None]
    alive: Column = F.lit(-1).cast("long")
    for n, (j, plane, bit) in enumerate(sorted(terms, key=lambda t: t[0])[:MOST_TERMS]):
        term = shifted(plane, j) if bit else F.bitwise_not(shifted(plane, j))
        alive = term if n == 0 else alive.bitwiseAND(term)
    # A filter on what explode gives is not pushed below it, so the tree is worked out once.
    kept = meta.planes if len(terms) > MOST_TERMS else []
    words = _words(codes, meta, *more).select(*KEYS, *kept, *more, "w", F.explode(F.array(alive)).alias("alive")).where("alive <> 0")
    hits = words.withColumn("o", F.explode(F.sequence(F.lit(0), F.lit(63)))).where(shift_left(F.col("alive"), F.col("o")) < 0)
    if len(terms) > MOST_TERMS:
        hits = hits.where(differing(meta, positions) == 0)
    return own_windows(hits, m, *more)


def window_word(plane: str, q: int) -> Column:
    """Word q of the window that starts at bit ``o`` of word ``w``."""
    o = F.col("o")
    joined = shift_left(word_at(plane, q), o).bitwiseOR(shift_right(word_at(plane, q + 1), 64 - o))
    return F.when(o == 0, word_at(plane, q)).otherwise(joined)


def differing(meta: Meta, positions: Sequence[Position]) -> Column:
    """How many codes of the window at bit ``o`` of word ``w`` differ from the pattern's."""
    wanted = [encode.packed(bits) for bits in encode.encode_positions(positions, meta.cuts, meta.code_bits)]
    total: Column = F.lit(0)
    for q in range(-(-len(positions) // 64)):
        differs: Column | None = None
        for plane, (bits, mask) in zip(meta.planes, wanted):
            if mask[q]:
                own = window_word(plane, q).bitwiseXOR(F.lit(bits[q])).bitwiseAND(F.lit(mask[q]))
                differs = own if differs is None else differs.bitwiseOR(own)
        if differs is not None:
            total = total + F.bit_count(differs)
    return total
