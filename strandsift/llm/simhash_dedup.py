"""Near duplicates by SimHash fingerprints and bit-sliced Hamming comparison.

A fingerprint has 64 bits for each 64-bit word asked for. Bit j is set if it is set in more
than half of the hashes of the text's word shingles, repeats included. The first word uses the
XXH64 of each shingle (seed 42); further words use a scrambling of it.

Rows with the same fingerprint are one node, named by the smallest id. Nodes meet in buckets of
equal key bits, several keys per node. With ``radius + 1`` disjoint keys that cover all bits,
no pair within the radius is missed (one key must agree). The pipeline's stage has shingles as
keys: in one order of all shingles, rare ones first, two sets of the similarity asked for share
one of the first ``n - ceil(least * n) + 1`` of each, so all such pairs meet. In a bucket, fingerprints are compared
as bit planes: a machine word holds one bit of 64 rows, differing bits are counted for all of
them at once by carry-save adders, and a block of rows is given up as soon as every counter has
passed the radius. A bucket of more than ``tile_rows`` rows is cut in tiles that meet pairwise
in different tasks. Each comparison returns a spanning forest of what it links, not all pairs,
which keeps every component whole. Components come from star contractions. The pipeline's stage
takes fingerprints of shingle sets, without repeats; rows are one node only if their sets are
equal too. It then compares the shingle sets exactly, each node's with one it is linked to, then those
of different pieces of a component, and keeps the links of the similarity asked for.

Cases: a null text has no word; a text without words has fingerprint zero and links like any
other; a text of fewer words than a shingle is one shingle; repeated rows and ids are one
fingerprint's members; a row without an id has a fingerprint and no component (null), and links nothing; an empty table gives no rows;
extra columns are not looked at.
"""

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strandsift.functions.durable import durable
from strandsift.llm.common import U64, mix64, table
from strandsift.llm.components import components

_BITS = ((np.arange(256)[:, None] >> np.arange(8)[None]) & 1).astype(np.int64)
#: Rows whose shingle sets a worker holds and hands on at once.
PART = 256


def slices(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """All rows of the batches, ``PART`` at most at a time."""
    for b in batches:
        for lo in range(0, len(b), PART):
            yield b.slice(lo, PART)


def shingle_hashes(text: str | None, words: int) -> np.ndarray:
    """XXH64 of each run of ``words`` words, joined by one space; A-Z are lower-cased."""
    parts = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not parts:
        return np.zeros(0, U64)
    joined = b" ".join(parts)
    digest = xxhash.xxh64_intdigest
    if len(parts) <= words:
        return np.array([digest(joined, 42)], U64)
    ends = np.cumsum(np.fromiter(map(len, parts), np.int64, len(parts)) + 1)
    starts = (ends - np.fromiter(map(len, parts), np.int64, len(parts)) - 1).tolist()
    return np.fromiter([digest(joined[a:b], 42) for a, b in zip(starts, (ends[words - 1 :] - 1).tolist())], U64, len(parts) - words + 1)


def simhash(hashes: np.ndarray, n_words: int) -> bytes:
    """Majority bits, as ``n_words`` big-endian 64-bit words."""
    out = np.zeros(n_words, U64)
    if len(hashes):
        for w in range(n_words):
            bytes_ = (hashes if w == 0 else mix64(hashes, w)).astype("<u8").view(np.uint8).reshape(-1, 8)
            if len(hashes) < 256:
                votes = np.unpackbits(bytes_, axis=1, bitorder="little").sum(0, dtype=np.int64)
            else:
                votes = np.concatenate([np.bincount(bytes_[:, j], minlength=256) @ _BITS for j in range(8)])
            out[w] = np.packbits(2 * votes > len(hashes), bitorder="little").view("<u8")[0]
    return out.astype(">u8").tobytes()


def fingerprints(docs: DataFrame, words: int, n_words: int = 1) -> DataFrame:
    """doc_id, fp (binary) of every row."""

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps = [simhash(shingle_hashes(t.as_py(), words), n_words) for t in b["text"]]
            yield pa.RecordBatch.from_arrays([b["doc_id"], pa.array(fps, pa.binary())], ["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(each, "doc_id long, fp binary")


def planes(fps: np.ndarray) -> np.ndarray:
    """(bits, words of 64 rows): fingerprints turned so that a word holds one bit of 64 rows."""
    n, w = fps.shape
    bits = np.unpackbits(np.ascontiguousarray(fps).view(np.uint8).reshape(n, w * 8), axis=1, bitorder="little")
    bits = np.concatenate((bits, np.zeros((-n % 64, w * 64), np.uint8))).T
    return np.packbits(np.ascontiguousarray(bits), axis=1, bitorder="little").view(U64)


def within(a: np.ndarray, b: np.ndarray, radius: int, wanted: np.ndarray) -> np.ndarray:
    """Which pairs of rows (of ``a``, of ``b``) differ in at most ``radius`` bits, among those ``wanted`` (bool)."""
    pad = -wanted.shape[1] % 64
    live = np.packbits(np.pad(wanted, ((0, 0), (0, pad))), axis=1, bitorder="little").view(U64)
    vertical = planes(b)
    ones = np.unpackbits(np.ascontiguousarray(a).view(np.uint8).reshape(len(a), -1), axis=1, bitorder="little").astype(bool)
    flip = np.where(ones, U64(2**64 - 1), U64(0)).T
    depth = max(1, radius.bit_length())
    # Counters start so high that the first difference beyond the radius overflows.
    start = (1 << depth) - 1 - radius
    count = [np.full(live.shape, U64(2**64 - 1) if start >> k & 1 else U64(0)) for k in range(depth)]
    over = np.zeros(live.shape, U64)
    for j in range(0, len(vertical), 2):
        x, y = vertical[j][None] ^ flip[j][:, None], vertical[j + 1][None] ^ flip[j + 1][:, None]
        half = count[0] ^ x
        carry = (count[0] & x) | (half & y)
        count[0] = half ^ y
        for k in range(1, depth):
            count[k], carry = count[k] ^ carry, count[k] & carry
        over |= carry
        if j % 16 == 14 and not (live & ~over).any():
            break
    near = np.unpackbits((live & ~over).view(np.uint8), axis=1, bitorder="little")
    return near[:, : wanted.shape[1]].astype(bool)


def forest(near: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links (position, root position) that span the components of a symmetric relation."""
    has = np.flatnonzero(near.any(1))
    sub = near[np.ix_(has, has)]
    label = np.arange(len(has))
    while len(has):
        least = np.minimum(np.where(sub, label[None], len(has)).min(1), label)
        least = least[least]
        if (least == label).all():
            break
        label = least
    moved = np.flatnonzero(label != np.arange(len(has)))
    return has[moved], has[label[moved]]


BLOCK = 512


def bucket_links(nodes: np.ndarray, fps: np.ndarray, group: np.ndarray, side: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Links between rows of the same group; rows of sides 0 and 1 are compared across, rows of side 2 among themselves."""
    out_a, out_b = [], []
    cuts = np.flatnonzero(np.concatenate(([True], group[1:] != group[:-1], [True]))) if len(group) else np.zeros(1, np.int64)
    lo = 0
    while lo < len(cuts) - 1:
        hi = lo + 1
        while hi < len(cuts) - 1 and cuts[hi + 1] - cuts[lo] <= BLOCK:
            hi += 1
        first, last = cuts[lo], cuts[hi]
        for i in range(first, last, BLOCK):
            for j in range(i, last, BLOCK):
                p, q = np.arange(i, min(i + BLOCK, last)), np.arange(j, min(j + BLOCK, last))
                wanted = (group[p][:, None] == group[q][None]) & ((side[p][:, None] != side[q][None]) | (side[p] == 2)[:, None])
                if not wanted.any():
                    continue
                near = within(fps[p], fps[q], radius, wanted)
                if near.any():
                    n = len(p)
                    whole = np.zeros((n + len(q), n + len(q)), bool)
                    whole[:n, n:], whole[n:, :n] = near, near.T
                    if i == j:
                        whole = near | near.T
                    both = p if i == j else np.r_[p, q]
                    u, v = forest(whole & ~np.eye(len(whole), dtype=bool))
                    out_a.append(nodes[both[u]])
                    out_b.append(nodes[both[v]])
        lo = hi
    none = np.zeros(0, np.int64)
    return np.concatenate([none, *out_a]), np.concatenate([none, *out_b])


def disjoint_keys(bits: int, radius: int) -> list[np.ndarray]:
    """radius + 1 keys that share out all bits: two fingerprints within the radius agree in one."""
    return np.array_split(np.arange(bits), radius + 1)


def common_shingles(docs: DataFrame, words: int, sample: int = 20_000, most: int = 100_000) -> tuple[np.ndarray, np.ndarray]:
    """Shingles (sorted hashes) held by several of about ``sample`` documents, and by how many.

    They order the shingles of all documents. Any order finds the same pairs; a good one keeps buckets small.
    """
    every = max(1, docs.count() // sample)

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for text in b["text"]:
                yield pa.RecordBatch.from_arrays([pa.array(np.unique(shingle_hashes(text.as_py(), words)).view(np.int64))], ["h"])

    some = docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(every)) == 0).select("text").mapInArrow(each, "h long")
    found = some.groupBy("h").count().where("count > 1").orderBy(F.desc("count"), "h").limit(most).toArrow()
    h, n = found["h"].to_numpy().astype(np.int64).view(U64), found["count"].to_numpy().astype(np.int64)
    order = np.argsort(h)
    return h[order], n[order]


def first_shingles(shingles: np.ndarray, least: float, common: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """As many shingles of a set, rare ones first, as any set of similarity ``least`` must share one of."""
    n = len(shingles)
    if not n:
        return shingles
    known, times = common
    often = np.zeros(n, np.int64)
    if len(known):
        at = np.minimum(np.searchsorted(known, shingles), len(known) - 1)
        often = np.where(known[at] == shingles, times[at], 0)
    need = math.ceil(least * n - 1e-9)  # common shingles of a pair, at least
    return shingles[np.lexsort((mix64(shingles), often))[: n - need + 1]]


def set_prints(docs: DataFrame, words: int, n_words: int, least: float, common: tuple[np.ndarray, np.ndarray]) -> DataFrame:
    """doc_id, fp (fingerprint of the shingle set, then 128 bits that name the set), keys (its first shingles) of every row with an id."""

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            sets = [np.unique(shingle_hashes(t.as_py(), words)) for t in b["text"]]
            fps = [simhash(x, n_words) + xxhash.xxh3_128_digest(x.tobytes()) for x in sets]
            keys = [first_shingles(x, least, common).tobytes() for x in sets]
            yield pa.RecordBatch.from_arrays([b["doc_id"], pa.array(fps, pa.binary()), pa.array(keys, pa.binary())], ["doc_id", "fp", "keys"])

    return docs.where("doc_id IS NOT NULL").select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(each, "doc_id long, fp binary, keys binary")


def near_links(nodes: DataFrame, radius: int, keys: list[np.ndarray] | None, tile_rows: int = 8192) -> DataFrame:
    """a, b: links between ``nodes`` (node, fp) that meet under a key and differ in at most ``radius`` bits.

    Without ``keys`` (bits of the fingerprint), each node brings its own: a column ``keys``, 64-bit words.
    """

    def own_keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, len(b), 1000):
                part = b.slice(lo, 1000)
                words = [np.frombuffer(k, np.int64) for k in part["keys"].to_pylist()]
                at = pa.array(np.repeat(np.arange(len(part)), [len(w) for w in words]))
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(words)), part["node"].take(at)], ["key", "node"])

    def keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps, n = b["fp"].to_pylist(), len(b)
            if not n:
                continue
            bits = np.unpackbits(np.frombuffer(b"".join(fps), np.uint8).reshape(n, -1), axis=1)
            for i, own in enumerate(keys):
                key = bits[:, own].astype(np.int64) @ (1 << np.arange(len(own), dtype=np.int64))
                yield pa.RecordBatch.from_arrays([pa.array(key + (i << 40), pa.int64()), b["node"], b["fp"]], ["key", "node", "fp"])

    if keys:
        rows = nodes.mapInArrow(keyed, "key long, node long, fp binary")
        size = nodes.mapInArrow(keyed, "key long, node long, fp binary").groupBy("key").count().where(F.col("count") > tile_rows)
        rows = rows.join(size, "key", "left")
    else:
        # Most keys are of one node alone: fingerprints come to the others only.
        met = nodes.select("node", "keys").mapInArrow(own_keys, "key long, node long").repartition("key")
        rows = met.join(met.groupBy("key").agg(F.count("node").alias("count")).where("count > 1"), "key").join(nodes.select("node", "fp"), "node")
    # Large buckets are cut in parts; tile (i, j) gets parts i and j. Keys of one row link nothing.
    parts = F.coalesce(F.ceil(F.col("count") / tile_rows), F.lit(1)).cast("int")
    cut = rows.withColumn("parts", parts).withColumn("part", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int"))
    other = F.explode(F.sequence(F.lit(0), F.col("parts") - 1))
    tiles = cut.withColumn("other", other).select(
        "key", F.least("part", "other").alias("i"), F.greatest("part", "other").alias("j"),
        F.when(F.col("part") == F.col("other"), 2).when(F.col("part") < F.col("other"), 0).otherwise(1).alias("side"), "node", "fp",
    )

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def solve(rows: pa.Table) -> pa.RecordBatch:
            key = np.c_[rows["key"].to_numpy(), rows["i"].to_numpy(), rows["j"].to_numpy()]
            new = np.concatenate(([True], (key[1:] != key[:-1]).any(1)))
            group = np.cumsum(new)
            many = np.flatnonzero(np.bincount(group)[group] > 1)
            fps = np.frombuffer(b"".join(rows["fp"].take(pa.array(many)).to_pylist()), "<u8").reshape(len(many), -1) if len(many) else np.zeros((0, 1), U64)
            a, b = bucket_links(rows["node"].to_numpy()[many], fps, group[many], rows["side"].to_numpy()[many], radius)
            return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

        held: pa.Table | None = None
        for b in batches:
            held = pa.Table.from_batches([b]) if held is None else pa.concat_tables([held, pa.Table.from_batches([b])])
            if len(held) < 4096:
                continue
            key = np.c_[held["key"].to_numpy(), held["i"].to_numpy(), held["j"].to_numpy()]
            starts = np.flatnonzero((key[1:] != key[:-1]).any(1)) + 1
            if len(starts):  # the last group may go on in the next batch
                yield solve(held.slice(0, starts[-1]))
                held = held.slice(starts[-1])
        if held is not None and len(held):
            yield solve(held)

    dealt = tiles.repartition("key", "i", "j").sortWithinPartitions("key", "i", "j")
    return dealt.mapInArrow(compare, "a long, b long").distinct()


def grouped(known: DataFrame, nodes: DataFrame, links: DataFrame) -> DataFrame:
    """doc_id, fp, component_id: fingerprint rows with the component of their node."""
    named = nodes.join(components(links), "node", "left").select("fp", F.coalesce("component", "node").alias("component_id"))
    return known.join(named, "fp").select("doc_id", "fp", "component_id")


def nodes_of(known: DataFrame) -> DataFrame:
    """node (smallest id), fp of each fingerprint."""
    return durable(known.groupBy("fp").agg(F.min("doc_id").alias("node")).select("node", "fp"))


def near_components(fps: DataFrame, radius: int, keys: list[np.ndarray], tile_rows: int = 8192) -> DataFrame:
    """doc_id, fp, component_id for a table of fingerprints (doc_id, fp)."""
    told = durable(fps)
    known, nameless = told.where("doc_id IS NOT NULL"), told.where("doc_id IS NULL")
    nodes = nodes_of(known)
    return grouped(known, nodes, near_links(nodes, radius, keys, tile_rows)).unionByName(nameless.withColumn("component_id", F.lit(None).cast("long")))


def similar_pairs(sets: list[np.ndarray], wanted: np.ndarray, least: float, columns: int = 1 << 13, most: int = 1 << 20) -> np.ndarray:
    """Which pairs of sets (sorted unique hashes) have Jaccard similarity ``least`` or more, among those wanted.

    Hashes that two sets hold are the columns of a bit matrix, taken some at a time; common
    ones are counted by and and popcount, a row against all. The sets are read by ranges of
    the hashes, of about ``most`` of them each.
    """
    n, sizes = len(sets), np.array([len(x) for x in sets])
    ranges = max(1, -(-int(sizes.sum()) // most))
    bounds = np.array([i * 2**64 // ranges for i in range(1, ranges)], U64)
    cuts = [[0, *np.searchsorted(x, bounds).tolist(), len(x)] for x in sets]
    common = np.zeros((n, n), np.int64)
    for k in range(ranges):
        own = [x[c[k] : c[k + 1]] for x, c in zip(sets, cuts)]
        row = np.repeat(np.arange(n), [len(x) for x in own])
        _, column, times = np.unique(np.concatenate(own), return_inverse=True, return_counts=True)
        shared = np.flatnonzero(times > 1)
        place = np.full(len(times), -1)
        place[shared] = np.arange(len(shared))
        column = place[column]
        row, column = row[column >= 0], column[column >= 0]
        for lo in range(0, len(shared), columns):
            part = (column >= lo) & (column < lo + columns)
            bits = np.zeros((n, -(-min(columns, len(shared) - lo) // 64) * 64), bool)
            bits[row[part], column[part] - lo] = True
            packed = np.packbits(bits, axis=1).view(U64)
            for i in range(n):
                common[i] += np.bitwise_count(packed[i] & packed).sum(1, dtype=np.int64)
    union = sizes[:, None] + sizes[None] - common
    return wanted & (common >= least * np.maximum(union, 1))


def checked_links(links: DataFrame, sets: DataFrame, least: float, most: int) -> DataFrame:
    """a, b: one link of each node, to its least neighbour, if the shingle sets have Jaccard similarity ``least`` or more.

    A node with more than ``most`` neighbours is read by one task for each part of them. Sets are compared
    where they are joined: batches of pairs of sets for Python would be held by Spark and by its workers.
    """
    one = durable(links.groupBy(F.greatest("a", "b").alias("b")).agg(F.min(F.least("a", "b")).alias("a")).select("a", "b"))
    many = one.groupBy("a").count().where(F.col("count") > most)
    parts = F.coalesce(F.ceil(F.col("count") / most), F.lit(1))
    pairs = one.join(many, "a", "left").select("a", F.pmod(F.xxhash64("b"), parts).alias("part"), "b")
    homes = pairs.select("a", "part").distinct().join(sets.select(F.col("node").alias("a"), F.col("shingles").alias("x")), "a")

    sides = pairs.join(sets.select(F.col("node").alias("b"), F.col("shingles").alias("y")), "b").join(homes, ["a", "part"])
    common = F.size(F.array_intersect("x", "y"))
    return sides.where(common >= F.lit(float(least)) * F.greatest(F.size("x") + F.size("y") - common, F.lit(1))).select("a", "b")


def verified_links(docs: DataFrame, links: DataFrame, found: DataFrame, words: int, least: float, tile_rows: int = 512) -> DataFrame:
    """a, b: links between nodes of a group of ``found`` whose shingle sets have Jaccard similarity ``least`` or more.

    First each node is compared with one it is linked to, which settles most groups. Where that leaves a group in pieces, all
    pairs of different pieces are compared, in tiles that spread a large group over tasks; a tile returns a spanning forest.
    The largest piece meets the others only.
    """
    # Both sides of the joins below are plain shuffles of written tables, so Spark may split a large group.
    nodes = durable(found.groupBy("component_id", "fp").agg(F.min("doc_id").alias("node")))
    several = durable(nodes.groupBy("component_id").count().where("count > 1"))
    members = durable(nodes.join(several, "component_id").select("component_id", "node"))

    def shingles(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            sets = [np.unique(shingle_hashes(t.as_py(), words)) for t in b["text"]]
            ends = np.cumsum([0, *map(len, sets)])
            lists = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate(sets).view(np.int64)))
            yield pa.RecordBatch.from_arrays([b["node"], lists], ["node", "shingles"])

    # Rows that share an id have a set each; any of them links the id.
    texts = docs.select(F.col("doc_id").cast("long").alias("node"), "text").join(members.select("node"), "node", "left_semi")
    sets = durable(texts.mapInArrow(shingles, "node long, shingles array<long>"))
    sure = components(checked_links(links, sets, least, tile_rows))
    placed = durable(members.join(sure, "node", "left").select("component_id", "node", F.coalesce("component", "node").alias("piece")))
    sizes = placed.groupBy("component_id", "piece").agg(F.count("node").alias("n"))
    open_ = sizes.groupBy("component_id").agg(
        F.max_by("piece", F.struct("n", "piece")).alias("main"), F.ceil(F.max("n") / tile_rows).cast("int").alias("mains"),
        F.ceil((F.sum("n") - F.max("n")) / tile_rows).cast("int").alias("others"), F.count("piece").alias("pieces"),
    ).where("pieces > 1")
    # Parts of the other pieces come first and meet all parts; those of the largest piece meet the first only.
    at_home = F.col("piece") == F.col("main")
    dealt_out = F.pmod(F.xxhash64("node"), F.when(at_home, F.col("mains")).otherwise(F.col("others"))).cast("int")
    cut = durable(placed.join(open_, "component_id").select(
        "component_id", "node", "piece", (dealt_out + F.when(at_home, F.col("others")).otherwise(0)).alias("part"),
        (F.col("others") + F.when(at_home, 0).otherwise(F.col("mains"))).alias("meets"),
    ))
    tiles = cut.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("meets") - 1))).select(
        F.col("component_id").alias("key"), F.least("part", "other").alias("i"), F.greatest("part", "other").alias("j"),
        F.when(F.col("part") == F.col("other"), 2).when(F.col("part") < F.col("other"), 0).otherwise(1).alias("side"), "node", "piece",
    )

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def solve(rows: list[tuple]) -> tuple[list[int], list[int]]:
            nodes, side, piece = (np.array([r[k] for r in rows]) for k in (1, 2, 3))
            wanted = ((side[:, None] != side[None]) | (side == 2)[:, None]) & (piece[:, None] != piece[None])
            near = similar_pairs([r[4] for r in rows], wanted, least)
            u, v = forest(near)
            return nodes[u].tolist(), nodes[v].tolist()

        held: list[tuple] = []
        a: list[int] = []
        b: list[int] = []
        for batch in slices(batches):
            ends, hashes = batch["shingles"].offsets.to_numpy(), batch["shingles"].flatten().to_numpy().view(U64)
            sets = [hashes[lo - ends[0] : hi - ends[0]].copy() for lo, hi in zip(ends, ends[1:])]
            for row in zip(zip(*(batch[c].to_pylist() for c in ("key", "i", "j"))), batch["node"].to_pylist(), batch["side"].to_pylist(), batch["piece"].to_pylist(), sets):
                if held and held[0][0] != row[0]:
                    more = solve(held)
                    a, b, held = a + more[0], b + more[1], []
                held.append(row)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])
            a, b = [], []
        if held:
            a, b = solve(held)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    dealt = tiles.join(sets, "node").repartition("key", "i", "j").sortWithinPartitions("key", "i", "j", "side", "node")
    return placed.where("piece <> node").select(F.col("piece").alias("a"), F.col("node").alias("b")).unionByName(dealt.mapInArrow(verify, "a long, b long"))


def op5_simhash_dedup(spark, sf_dir: str) -> DataFrame:
    """64-bit fingerprints of 3-word shingles, linked at 2 or fewer differing bits."""
    out = near_components(fingerprints(table(spark, sf_dir, "documents"), 3), 2, disjoint_keys(64, 2))
    return out.select("doc_id", F.lower(F.hex("fp")).alias("fingerprint"), "component_id")


#: Near-duplicate stage of the pipeline. Keys find every pair of shingle sets of similarity 0.8. At 256 bits and radius 80,
#: of independent bits, at most one such pair in 1.8 million is beyond the radius: the worst are sets of 4 and 5
#: shingles (48 expected differing bits); of 38.8 bits, for large sets, the radius is 7 standard deviations beyond.
STAGE = {"words": 5, "n_words": 4, "radius": 80, "least": 0.8}


def near_duplicates(docs: DataFrame, words: int, n_words: int, radius: int, least: float, tile_rows: int = 512) -> DataFrame:
    """doc_id, fp, component_id: groups linked by fingerprints, then split by the exact similarity of shingle sets."""
    known = durable(set_prints(docs, words, n_words, least, common_shingles(docs, words)))
    nodes = durable(known.groupBy("fp").agg(F.min("doc_id").alias("node"), F.first("keys").alias("keys")))
    known, named = known.select("doc_id", "fp"), nodes.select("node", "fp")
    links = durable(near_links(nodes.select("node", F.substring("fp", 1, 8 * n_words).alias("fp"), "keys"), radius, None))
    found = durable(grouped(known, named, links))
    return grouped(known, named, verified_links(docs, links, found, words, least, tile_rows))


def drop_near_duplicates(docs: DataFrame, **how) -> DataFrame:
    """``docs`` with one document of each near-duplicate group, the one of smallest id.

    Rows that share an id stay or go together; rows without an id stay.
    """
    gone = near_duplicates(docs, **how).where("doc_id <> component_id").select(F.col("doc_id").alias("gone_id")).distinct()
    return docs.join(gone, docs["doc_id"] == gone["gone_id"], "left_anti")
