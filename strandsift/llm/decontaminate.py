"""Benchmark decontamination by spaced-seed hashing.

A seed is a fixed mask over consecutive words that looks at some positions and ignores the
others. Under each mask, every window of a benchmark item and of a training document is hashed;
the hashes of both sides are joined, and equal ones are hits even where ignored positions were
substituted. A hit fixes an alignment of document and item; all words along it are compared, and
the longest stretch in which at least 80 % of the words agree is the overlap. It counts with at
least ``least`` agreeing words (an item of fewer words must be found whole and unchanged).

Words are runs of letters, marks and digits, lower-cased; in scripts without spaces each
character is a word.

Plan: (1) the seeds of the distinct item texts are written as a table; a bitmap of their hashes,
of at most ``MOST_BITS`` bits whatever the benchmark's size, goes to the tasks that hash the
documents, so that few hashes leave them. (2) What is left is joined with the seeds on (mask, hash);
distinct (text, item, shift) are the alignments, so copies of a text and repeated phrases count
once. (3) The alignments, with their items' words and packed by text into rows of about
``PACK_BYTES``, are joined with the documents, of which only texts that a second such bitmap lets
through are moved. Sizes of the written tables, or sizes at run time, decide how a join is done;
nothing is broadcast by hand but the bitmaps.

Cases: null or empty documents and items have no words and match nothing; repeated items and
documents are matched each; null ids are kept; an empty table on either side gives no rows; extra
columns are not looked at. Texts of any length are compared whole.
"""

import unicodedata
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strandsift.functions.durable import durable
from strandsift.llm.common import RADIX, U64, powers, span_hashes, table

#: Positions that each mask looks at. Any 12 words in a row with one substitution, 13 with two, 15 with
#: three, 20 with four or 25 with five hold a window that one of them accepts. Every stretch of 15 or more words can be cut in
#: pieces of 15 to 29, of which one agrees as well as the whole, so none that agrees in 80 % is missed.
MASKS = ((0, 1, 2, 4, 7, 8), (0, 1, 3, 4, 8, 9), (0, 2, 5, 6, 7, 9), (0, 1, 2, 3, 4, 5), (0, 1, 3, 5, 7, 8))
LEAST, AGREE = 12, 0.8
#: Bits of a bitmap: for each hash in it, and at most.
BITS_EACH, MOST_BITS = 64, 1 << 27
PACK_BYTES = 1 << 20

_INK = np.zeros(256, bool)
_INK[128:] = True
for _c in b"0123456789abcdefghijklmnopqrstuvwxyz":
    _INK[_c] = True
#: First and last code points of scripts written without spaces (Thai and Lao, Myanmar, Khmer, kana, Chinese characters).
ALONE = ((0x0E00, 0x0EFF), (0x1000, 0x109F), (0x1780, 0x17FF), (0x3040, 0x30FF), (0x3400, 0x4DBF), (0x4E00, 0x9FFF), (0xF900, 0xFAFF))
#: By code point: 1 stands between words, 2 is a word by itself; the last entry is for all that are higher.
_KIND = np.array([c > 127 and unicodedata.category(chr(c))[0] not in "LMN" for c in range(0x20000)], np.uint8)
for _a, _b in ALONE:
    _KIND[_a : _b + 1][_KIND[_a : _b + 1] == 0] = 2
_KIND[-1] = 2


def word_ids(text: str | None) -> np.ndarray:
    """A 64-bit hash of each word."""
    text = (text or "").lower()
    if not text.isascii():
        points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
        kind = _KIND[np.minimum(points, len(_KIND) - 1)]
        if kind.any():
            points = np.where(kind == 1, np.uint32(32), points)
            alone = np.flatnonzero(kind == 2)
            points = np.insert(points, np.concatenate([alone, alone + 1]), 32)
            text = points.tobytes().decode("utf-32-le", "surrogatepass")
    raw = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)
    ink = np.concatenate(([False], _INK[raw], [False]))
    edges = np.flatnonzero(ink[1:] != ink[:-1])
    return span_hashes(raw, edges[::2], edges[1::2])


def seed_hashes(words: np.ndarray, masks: list[int]) -> Iterator[np.ndarray]:
    """Under each mask, the hash of the window at each place: words are hashed already, so a sum of odd multiples will do."""
    weighted: list[np.ndarray] = []
    factors = powers(RADIX, max((len(places_of(m)) for m in masks), default=0))
    for mask in masks:
        places = places_of(mask)
        n = max(0, len(words) - places[-1])
        while n and len(weighted) < len(places):
            weighted.append(words * factors[len(weighted)])
        total = np.zeros(n, U64)
        for k, place in enumerate(places if n else ()):
            total += weighted[k][place : place + n]
        yield total


def longest_overlap(agree: np.ndarray) -> tuple[int, int]:
    """The longest stretch [i, j) in which at least AGREE of the positions agree (ends agree)."""
    gain = np.where(agree, 1 - AGREE, -AGREE)
    total = np.round(np.concatenate(([0], np.cumsum(gain))), 9)
    best = (0, 0)
    low = np.flatnonzero(np.concatenate(([True], total[1:] < np.minimum.accumulate(total)[:-1])))
    high = np.maximum.accumulate(total[::-1])[::-1]
    for i in low:
        j = int(np.searchsorted(-high, -total[i], side="right")) - 1  # the last place not below
        if j - i > best[1] - best[0]:
            best = (int(i), j)
    i, j = best
    while i < j and not agree[i]:
        i += 1
    while j > i and not agree[j - 1]:
        j -= 1
    return i, j


def masks_for(n_words: int) -> list[int]:
    """Masks of an item: 0 .. 4 are MASKS, and 100 + n looks at all words of an item of n, too few for one of those."""
    return [k for k, m in enumerate(MASKS) if n_words > m[-1]] + ([100 + n_words] if 0 < n_words <= max(m[-1] for m in MASKS) else [])


def places_of(mask: int) -> tuple[int, ...]:
    return MASKS[mask] if mask < 100 else tuple(range(mask - 100))


def _columns(rows: list[list[np.ndarray]], names: list[str]) -> pa.RecordBatch:
    """A batch of the rows' arrays, one after the other."""
    return pa.RecordBatch.from_arrays([pa.array(np.concatenate([np.zeros(0, np.int64), *(r[c] for r in rows)]).astype(np.int64)) for c in range(len(names))], names)


def seeds_of(items: DataFrame) -> DataFrame:
    """mask, hash, item, at: of each window of the items (item long, text)."""

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for item, text in zip(b["item"].to_pylist(), b["text"]):
                words, rows = word_ids(text.as_py()), []
                masks = masks_for(len(words))
                for mask, h in zip(masks, seed_hashes(words, masks)):
                    h = h.view(np.int64)
                    rows.append([np.full(len(h), mask), h, np.full(len(h), item), np.arange(len(h))])
                yield _columns(rows, ["mask", "hash", "item", "at"])

    return items.select("item", "text").mapInArrow(each, "mask long, hash long, item long, at long")


def bitmap(hashes: DataFrame) -> np.ndarray:
    """Two bits set for each hash (a column ``hash``), among BITS_EACH for each row or at most MOST_BITS, 16 MB.

    Words of 64 bits are put together by the tasks; the driver gets at most MOST_BITS / 64 of them.
    """
    bits = min(MOST_BITS, 1 << max(16, (BITS_EACH * hashes.count()).bit_length()))
    slots = hashes.select(F.explode(F.array("hash", F.shiftright("hash", 32))).alias("slot")).select(F.col("slot").bitwiseAND(F.lit(bits - 1)).alias("slot"))
    words = slots.groupBy(F.shiftright("slot", 6).alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, CAST(slot & 63 AS INT))")).alias("bits")).toPandas()
    out = np.zeros(bits // 64, np.int64)
    out[words["word"].to_numpy(np.int64)] = words["bits"].to_numpy(np.int64)
    return out.view(U64)


def lets_through(bits: np.ndarray, hashes: np.ndarray) -> np.ndarray:
    """Places of the hashes (64-bit, unsigned) whose bits are set."""
    last, at = U64(len(bits) * 64 - 1), np.arange(len(hashes))
    for down in (0, 32):
        slot = hashes[at] >> U64(down) & last if down else hashes & last
        at = at[np.flatnonzero(bits[(slot >> U64(6)).view(np.int64)] >> (slot & U64(63)) & U64(1))]
    return at


def hits_of(docs: DataFrame, masks: list[int], bits: np.ndarray) -> DataFrame:
    """mask, hash, key, place: the windows of the texts (key long, text) that the bitmap lets through."""
    sent = docs.sparkSession.sparkContext.broadcast(bits)

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for key, text in zip(b["key"].to_pylist(), b["text"]):
                words = word_ids(text.as_py())
                for mask, h in zip(masks, seed_hashes(words, masks)):
                    place = lets_through(sent.value, h)
                    if len(place):
                        rows.append([np.full(len(place), mask), h[place].view(np.int64), np.full(len(place), key), place])
            yield _columns(rows, ["mask", "hash", "key", "place"])

    return docs.select("key", "text").mapInArrow(each, "mask long, hash long, key long, place long")


def compared(texts: DataFrame, least: int) -> DataFrame:
    """doc_id, item, first_word, end_word, agreeing: overlaps along the alignments (item, shift, words) that come with each text."""

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[tuple] = []
            for n, doc in enumerate(b["doc_id"].to_pylist()):
                words = word_ids(b["text"][n].as_py())
                for pair in b["pairs"][n]:
                    own, shift = np.frombuffer(pair["words"].as_py(), U64), pair["shift"].as_py()
                    first, end = max(0, shift), min(len(words), shift + len(own))
                    if first >= end:  # another text of the same key
                        continue
                    agree = words[first:end] == own[first - shift : end - shift]
                    i, j = longest_overlap(agree)
                    agreeing = int(agree[i:j].sum())
                    if agreeing >= min(least, len(own)):
                        out.append((doc, pair["item"].as_py(), first + i, first + j, agreeing))
            yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in out], pa.int64()) for c in range(5)], ["doc_id", "item", "first_word", "end_word", "agreeing"])

    return texts.select("doc_id", "text", "pairs").mapInArrow(each, "doc_id long, item long, first_word long, end_word long, agreeing long")


def find_overlaps(docs: DataFrame, benchmark: DataFrame, least: int = LEAST) -> DataFrame:
    """doc_id, item_id, first_word, end_word, agreeing: overlaps of documents with benchmark items."""
    # Items of equal texts are one; xxhash64 and a number tell texts apart, so that an id stands for one text.
    named = durable(benchmark.select(F.col("item_id").cast("long").alias("item_id"), "text").where(F.col("text").isNotNull()))
    items = named.select("text").distinct().withColumn("item", F.monotonically_increasing_id())
    items = durable(items)
    seeds = durable(seeds_of(items))
    masks = sorted(r["mask"] for r in seeds.select("mask").distinct().collect())
    keyed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").where(F.col("text").isNotNull()).withColumn("key", F.xxhash64("text"))
    hits = hits_of(keyed, masks, bitmap(seeds.select("hash"))).distinct()
    shifts = durable(hits.join(seeds, ["mask", "hash"]).select("key", "item", (F.col("place") - F.col("at")).alias("shift")).distinct())

    @F.udf("binary", useArrow=True)
    def words_of(text: str) -> bytes:
        return word_ids(text).tobytes()

    worded = durable(items.select("item", words_of("text").alias("words")))
    size = F.length("words") + F.lit(32)
    full = shifts.join(worded, "item")
    parts = full.groupBy("key").agg(F.ceil(F.sum(size) / F.lit(PACK_BYTES)).alias("parts"))
    part = F.pmod(F.xxhash64("item", "shift"), F.col("parts"))
    packed = durable(full.join(parts, "key").groupBy("key", part.alias("part")).agg(F.collect_list(F.struct("item", "shift", "words")).alias("pairs")))
    sent = docs.sparkSession.sparkContext.broadcast(bitmap(packed.select(F.col("key").alias("hash"))))

    @F.pandas_udf("boolean")
    def maybe(key: pd.Series) -> pd.Series:
        found = np.zeros(len(key), bool)
        found[lets_through(sent.value, key.to_numpy(np.int64).view(U64))] = True
        return pd.Series(found)

    texts = keyed.where(maybe("key")).join(packed, "key")
    found = compared(texts, least).join(items, "item").join(named, "text")
    return found.select("doc_id", "item_id", "first_word", "end_word", "agreeing")


def drop_contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """``docs`` without those that overlap with an item; rows with a null id cannot be told and stay."""
    hit = find_overlaps(docs, benchmark).select(F.col("doc_id").alias("hit_id")).distinct()
    return docs.join(hit, docs["doc_id"] == hit["hit_id"], "left_anti")


def op6_decontaminate(spark, sf_dir: str) -> DataFrame:
    """Pairs of document and benchmark item that overlap, with how much and how often."""
    found = find_overlaps(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.groupBy("doc_id", "item_id").agg(F.max("agreeing").alias("agreeing"), F.count(F.lit(1)).alias("overlaps"), F.min("first_word").alias("first_word"))
