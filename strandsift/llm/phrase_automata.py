r"""Removal of repeated word windows: recurring passages confirmed, then located by sharded Aho-Corasick automata.

A window is ``size`` consecutive words (runs of anything but ASCII white space). A word goes if
a window that covers it has the same words as one that starts earlier: in a smaller doc_id, or
in the same document before it. What stays depends on the input alone.

Documents are dealt to shards of about ``shard_words`` words by a hash of the id, in one shuffle that
all steps read.

1. Whole copies: rows with the word sequence of one of a smaller id ask for that one's whole text.
   Only (id, count, 128-bit hash) of each row moves.
2. Candidates: the least of the hashes of a window's inner ``gram``-word runs is its anchor; equal
   windows have equal anchors in the same place, and neighbouring windows share them, so there is
   about one anchor for eight words. An anchor row holds the hash of the stretch that its windows
   cover. Repeats within one shard are settled there.
3. Confirmation: anchor rows meet by the anchor's hash. A stretch that has an earlier equal
   recurs as a whole; stretches that share an anchor but differ around it are read again and
   compared by 128-bit hashes of their windows. The result says which place of which document is
   the earlier one, and which shards ask for its words; it says nothing of places in later documents.
   An anchor that a sample shows in more than ``hot_rows`` places is dealt out by its context.
4. Phrases: the words of confirmed places are cut from the earlier documents and sent to the shards
   that ask, once each.
5. Location: a shard's phrases are compiled to automata of at most ``automaton_words`` words each, and all
   documents of the shard are streamed through them. Every occurrence that starts later than the
   phrase's known earlier place is removed. So a word goes only where the text itself agrees with that
   of the earlier place; equal hashes remove nothing.

Cases: null texts have no words; texts of fewer than ``size`` words keep all; rows with the same
id are judged by (id, start) alone, so equal rows of one id don't remove each other; a null id
comes after all others; an empty table gives no rows; extra columns are not looked at.
"""

from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from strandsift.functions.durable import durable
from strandsift.llm.common import RADIX, RADIX_INVERSE, U64, mix64, powers, run_hashes, span_hashes, table, word_spans

SIZE, GRAM, LAST_ID = 20, 6, (1 << 63) - 1
#: Documents of the sample that names hot anchors, as one of so many; parts that a hot anchor is dealt to.
SAMPLE, PARTS = 64, 64
#: ``rh`` is a hash of the text where the id alone does not name the row, else 0.
#: ``span`` packs a stretch: its first word, the anchor's place in it (6 bits), how many windows it has but one (6 bits), and whether its anchor is hot.
ANCHOR = {"g": pa.int64(), "ctx": pa.int64(), "id": pa.int64(), "rh": pa.int64(), "span": pa.int64(), "first_id": pa.int64(), "first_rh": pa.int64(), "first_start": pa.int32()}
WINDOW = {"k1": pa.int64(), "k2": pa.int64(), "id": pa.int64(), "rh": pa.int64(), "start": pa.int32(), "n": pa.int32(), "first_id": pa.int64(), "first_rh": pa.int64(), "first_start": pa.int32()}
PHRASE = {"shard": pa.int32(), "first_id": pa.int64(), "first_start": pa.int32(), "words": pa.binary(), "starts": pa.list_(pa.int32()), "lengths": pa.list_(pa.int32())}
_SQL = {pa.int64(): "long", pa.int32(): "int", pa.binary(): "binary", pa.list_(pa.int32()): "array<int>"}


def _ddl(kinds: dict) -> str:
    return ", ".join(f"{c} {_SQL[t]}" for c, t in kinds.items())


def _table(kinds: dict, columns: list) -> pa.Table:
    return pa.table([pa.array(x, t) if not isinstance(x, pa.Array) else x.cast(t) for x, t in zip(columns, kinds.values())], list(kinds))


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").split()


def text_word_hashes(text: str | None) -> np.ndarray:
    raw = np.frombuffer((text or "").encode("utf-8", "surrogatepass"), np.uint8)
    return span_hashes(raw, *word_spans(raw))


def sequence_hash(words: np.ndarray) -> tuple[int, int]:
    both = [mix64(words, s) @ powers(RADIX, len(words)) for s in (1, 2)] if len(words) else [0, 0]
    return tuple(int(np.uint64(h).astype(np.int64)) for h in both)


def anchors(words: np.ndarray, size: int, gram: int) -> tuple[np.ndarray, ...]:
    """g, ctx, a (the anchor's word), lo, n (first word and words covered) of each anchor."""
    n = len(words) - size + 1
    grams = run_hashes(words, gram)
    at = np.lib.stride_tricks.sliding_window_view(grams, size - gram + 1).argmin(1) + np.arange(n)
    lo = np.flatnonzero(np.concatenate(([True], at[1:] != at[:-1])))
    hi = np.append(lo[1:], n) + size - 1
    a = at[lo]
    total = np.concatenate((np.zeros(1, U64), np.cumsum(words * powers(RADIX, len(words)), dtype=U64)))
    ctx = mix64((total[hi] - total[lo]) * powers(RADIX_INVERSE, n)[lo] + mix64((a - lo + 64 * (hi - lo)).astype(U64)))
    return grams[a].view(np.int64), ctx.view(np.int64), a, lo, hi - lo


def summaries(lean: DataFrame, size: int, gram: int) -> DataFrame:
    """id, rh (hash of the text), n (words), h1, h2 (hash of them) and, of the sample, the anchors' hashes."""

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            words = [text_word_hashes(t.as_py()) for t in b["text"]]
            both = [sequence_hash(w) for w in words]
            some = [np.unique(anchors(w, size, gram)[0]) if len(w) >= size and rh % SAMPLE == 0 else None for w, rh in zip(words, b["rh"].to_pylist())]
            yield pa.RecordBatch.from_arrays(
                [b["id"], b["rh"], pa.array([len(w) for w in words], pa.int64()), pa.array([h[0] for h in both], pa.int64()), pa.array([h[1] for h in both], pa.int64()), pa.array(some, pa.list_(pa.int64()))],
                ["id", "rh", "n", "h1", "h2", "some"],
            )

    return lean.mapInArrow(each, "id long, rh long, n long, h1 long, h2 long, some array<long>")


def hot_anchors(sums: DataFrame, hot_rows: int, words: int) -> np.ndarray:
    """Hashes of anchors that, by the sample, lie in more places than ``hot_rows`` and than a 10,000th of all. So there are some 10,000 at most.

    They change which task does the work, not what comes out.
    """
    least = max(hot_rows, words // 80_000) / SAMPLE
    found = sums.where("some IS NOT NULL").select(F.explode("some").alias("g")).groupBy("g").count().where(F.col("count") > least)
    return np.array(sorted(r["g"] for r in found.orderBy(F.desc("count"), "g").limit(20_000).collect()), np.int64)


def shard_of(i: Column, rh: Column, shards: int) -> Column:
    """Rows without an id are dealt by their text."""
    return F.pmod(F.xxhash64(F.when(i == LAST_ID, rh).otherwise(i)), F.lit(shards)).cast("int")


def anchor_rows(docs: DataFrame, marks: DataFrame, size: int, gram: int, hot: np.ndarray) -> DataFrame:
    """ANCHOR rows of dealt ``docs`` but for copies. Repeats inside a shard carry the place of the shard's first one and a key of their own."""
    if size - gram >= 64:
        raise ValueError("a stretch holds at most 64 windows; take a longer gram")

    def each(own: pa.Table, marked: pa.Table) -> pa.Table:
        known = list(zip(marked["id"].to_pylist(), marked["rh"].to_pylist(), marked["shared"].to_pylist()))
        copies, shared = {(i, rh) for i, rh, s in known if not s}, {i for i, _, s in known if s} | {LAST_ID}
        found: list[tuple] = []
        for i, rh, text in zip(own["_repeat_id"].to_pylist(), own["_repeat_hash"].to_pylist(), own["text"]):
            words = text_word_hashes(text.as_py()) if (i, rh) not in copies else ()
            if len(words) >= size:
                g, ctx, a, lo, n = anchors(words, size, gram)
                found.append((g, ctx, np.full(len(g), i, np.int64), np.full(len(g), rh if i in shared else 0, np.int64), a, lo, n))
        if not found:
            return _table(ANCHOR, [[]] * len(ANCHOR))
        g, ctx, ids, rh, a, lo, n = map(np.concatenate, zip(*found))
        order = np.lexsort((a, ids, ctx, g))
        new = np.concatenate(([True], (g[order][1:] != g[order][:-1]) | (ctx[order][1:] != ctx[order][:-1])))
        first = np.empty(len(order), np.int64)
        first[order] = order[np.maximum.accumulate(np.where(new, np.arange(len(order)), 0))]
        again = (ids != ids[first]) | (lo != lo[first])
        own_key = mix64(ids.view(U64) ^ mix64(a.astype(U64))).view(np.int64)
        common = np.isin(g, hot)
        dealt = np.where(common, mix64(g.view(U64) ^ (U64(1) + ctx.view(U64) % U64(PARTS))).view(np.int64), g)
        span = lo.astype(np.int64) << 13 | (a - lo) << 7 | (n - size) << 1 | common
        return _table(ANCHOR, [
            np.where(again, own_key, dealt), np.where(again, own_key, ctx), ids, rh, span,
            pa.array(ids[first], mask=~again), pa.array(rh[first], mask=~again), pa.array(lo[first].astype(np.int32), mask=~again),
        ])

    return docs.groupBy("_repeat_shard").cogroup(marks.groupBy("shard")).applyInArrow(each, _ddl(ANCHOR))


def met(rows: DataFrame, size: int, shards: int) -> DataFrame:
    """shard, id, rh, start, n, whole, first_id, first_rh, first_start: stretches with an earlier equal (``whole``), and the first of each kind where an anchor has several. One shuffle, by anchor."""
    of_class = Window.partitionBy("g", "ctx").orderBy("id", "span")
    spread = Window.partitionBy("g")
    told = rows.repartition("g").select(
        "*", *[F.first(c).over(of_class).alias(f"f_{c}") for c in ("id", "rh", "span")],
        ((F.min("ctx").over(spread) != F.max("ctx").over(spread)) | (F.col("span").bitwiseAND(1) == 1)).alias("mixed"),
    )
    whole = F.col("first_id").isNotNull() | (F.col("id") != F.col("f_id")) | (F.col("span") != F.col("f_span"))
    n = (F.shiftright("span", 1).bitwiseAND(63) + size).cast("int")
    place = lambda span: F.shiftright(span, 13).cast("int")
    # A folded row whose first is settled elsewhere has no kin under its own key.
    return told.withColumn("whole", whole).where("whole OR mixed").select(
        shard_of(F.col("id"), F.col("rh"), shards).alias("shard"), "id", "rh", place("span").alias("start"), n.alias("n"), "whole",
        F.coalesce("first_id", "f_id").alias("first_id"), F.coalesce("first_rh", "f_rh").alias("first_rh"), F.coalesce("first_start", place("f_span")).alias("first_start"),
    )


def merged(keys: list[np.ndarray], start: np.ndarray, n: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Stretches of equal keys whose windows follow each other, as one: (a row of each, its start, its words)."""
    if not len(start):
        return start, start, n
    order = np.lexsort((start, *keys))
    s, end = start[order], (start + n)[order]
    new = np.concatenate(([True], s[1:] > end[:-1] - size + 1))
    for key in keys:
        new[1:] |= key[order][1:] != key[order][:-1]
    head = np.flatnonzero(new)
    return order[head], s[head], np.maximum.reduceat(end, head) - s[head]


def window_rows(docs: DataFrame, asked: DataFrame, size: int) -> DataFrame:
    """WINDOW rows: stretches that recur, neighbours merged, under keys of their own; and the windows of the others under their 128-bit hashes."""

    def each(own: pa.Table, wanted: pa.Table) -> pa.Table:
        if not len(wanted):
            return _table(WINDOW, [[]] * len(WINDOW))
        ids, rh, start, n, first_id, first_rh, first_start = (wanted[c].to_numpy().astype(np.int64) for c in ("id", "rh", "start", "n", "first_id", "first_rh", "first_start"))
        sure = wanted["whole"].to_numpy().astype(bool)
        w = np.flatnonzero(sure)
        row, at, long = merged([(start - first_start)[w], first_rh[w], first_id[w], rh[w], ids[w]], start[w], n[w], size)
        row = w[row]
        moved = first_start[row] + at - start[row]
        key = mix64(ids[row].view(U64) ^ mix64(at.view(U64) ^ mix64(first_id[row].view(U64)))).view(np.int64)
        out = [(key, key, ids[row], rh[row], at, long, first_id[row], first_rh[row], moved, np.ones(len(row), bool))]
        todo: dict[int, list[int]] = {}
        for k in np.flatnonzero(~sure).tolist():
            todo.setdefault(int(ids[k]), []).append(k)
        pieces: list[tuple] = []
        for i, h, text in zip(own["_repeat_id"].to_pylist(), own["_repeat_hash"].to_pylist(), own["text"]):
            rows = [k for k in todo.get(i, ()) if rh[k] in (0, h)]
            if rows:
                words = text_word_hashes(text.as_py())
                places = np.unique(np.concatenate([np.arange(start[k], start[k] + n[k] - size + 1) for k in rows]))
                both = [run_hashes(x, size)[places].view(np.int64) for x in (words, mix64(words, 1))]
                pieces.append((*both, np.full(len(places), i, np.int64), np.full(len(places), rh[rows[0]], np.int64), places))
        if pieces:
            k1, k2, i, r, s = map(np.concatenate, zip(*pieces))
            order = np.lexsort((s, i, k2, k1))
            new = np.concatenate(([True], (k1[order][1:] != k1[order][:-1]) | (k2[order][1:] != k2[order][:-1])))
            head = np.empty(len(order), np.int64)
            head[order] = order[np.maximum.accumulate(np.where(new, np.arange(len(order)), 0))]
            again = (i != i[head]) | (s != s[head])
            own_key = mix64(i.view(U64) ^ mix64(s.view(U64))).view(np.int64)
            out.append((np.where(again, own_key, k1), np.where(again, own_key, k2), i, r, s, np.full(len(s), size), i[head], r[head], s[head], again))
        *columns, has = map(np.concatenate, zip(*out))
        return _table(WINDOW, [*columns[:6], *(pa.array(c, mask=~has) for c in columns[6:])])

    return docs.groupBy("_repeat_shard").cogroup(asked.groupBy("shard")).applyInArrow(each, _ddl(WINDOW))


def earlier_places(windows: DataFrame, shards: int) -> DataFrame:
    """first_id, first_rh, first_start, n, to_shard: where the words of each recurring passage stand, and a shard that holds them again."""
    equal = Window.partitionBy("k1", "k2").orderBy("id", "start")
    told = windows.select("*", *[F.first(c).over(equal).alias(f"f_{c}") for c in ("id", "rh", "start")])
    later = told.where("first_id IS NOT NULL OR id <> f_id OR start <> f_start")
    return later.select(*[F.coalesce(f"first_{c}", f"f_{c}").alias(f"first_{c}") for c in ("id", "rh", "start")], "n", shard_of(F.col("id"), F.col("rh"), shards).alias("to_shard"))


def phrases(docs: DataFrame, places: DataFrame, shards: int) -> DataFrame:
    """PHRASE rows: runs of words for a shard, and which stretches of them are its phrases."""
    asked = places.distinct().withColumn("shard", shard_of(F.col("first_id"), F.col("first_rh"), shards))

    def each(own: pa.Table, wanted: pa.Table) -> pa.Table:
        out: list[tuple] = []
        rows = zip(*(wanted[c].to_pylist() for c in ("first_id", "to_shard", "first_start", "n", "first_rh")))
        todo: dict[int, list[tuple]] = {}
        for i, *ask in sorted(rows):
            todo.setdefault(i, []).append(ask)
        for i, rh, text in zip(own["_repeat_id"].to_pylist(), own["_repeat_hash"].to_pylist(), own["text"]):
            if i not in todo:
                continue
            words, run = words_of(text.as_py()), None
            for to, start, n, of in [a for a in todo[i] if a[3] in (0, rh)]:
                if run and run[0] == to and start <= run[2]:
                    run[2] = max(run[2], start + n)
                else:
                    run = [to, start, start + n, [], []]
                    out.append((i, words, run))
                run[3].append(start - run[1])
                run[4].append(n)
        return _table(PHRASE, [
            [r[0] for _, _, r in out], [i for i, _, _ in out], [r[1] for _, _, r in out],
            [b" ".join(w[r[1] : r[2]]) for _, w, r in out], [r[3] for _, _, r in out], [r[4] for _, _, r in out],
        ])

    return docs.groupBy("_repeat_shard").cogroup(asked.groupBy("shard")).applyInArrow(each, _ddl(PHRASE))


def locate(words: list[list[bytes]], ids: list[int], runs: list[tuple], automaton_words: int) -> list[np.ndarray]:
    """Which words go from the documents of a shard, given its runs (first_id, first_start, words, starts, lengths of phrases)."""
    codes: dict[bytes, int] = {}

    def spell(own: list[bytes], known: bool) -> str:
        at = np.fromiter((codes.get(w, -1) for w in own) if known else (codes.setdefault(w, len(codes)) for w in own), np.int64, len(own))
        at += 256 + 0x800 * (at >= 0xD800 - 256)  # characters beside the surrogates; 255 is a word of no phrase
        return at.astype("<u4").tobytes().decode("utf-32-le")

    firsts: dict[str, tuple[int, int]] = {}
    for first_id, at, run, starts, lengths in runs:
        text = spell(run.split(), False)
        for start, n in zip(starts, lengths):
            phrase, first = text[start : start + n], (first_id, at + start)
            if len(phrase) == n and firsts.get(phrase, first) >= first:
                firsts[phrase] = first
    gone = [np.zeros(len(w) + 1, np.int64) for w in words]
    texts = [spell(w, True) for w in words] if firsts else []
    todo = list(firsts.items())
    while todo:
        automaton, held = ahocorasick.Automaton(), 0
        while todo and held < automaton_words:
            phrase, first = todo.pop()
            automaton.add_word(phrase, (len(phrase), first))
            held += len(phrase)
        automaton.make_automaton()
        for text, i, marks in zip(texts, ids, gone):
            for end, (n, first) in automaton.iter(text):
                start = end + 1 - n
                if (i, start) > first:
                    marks[start] += 1
                    marks[end + 1] -= 1
    return [np.cumsum(m)[:-1] > 0 for m in gone]


def remove_repeats(
    docs: DataFrame, size: int = SIZE, gram: int = GRAM, shard_words: int = 250_000, automaton_words: int = 1_000_000, hot_rows: int = 20_000, prefix: str = "repeat_"
) -> DataFrame:
    """All columns of ``docs`` with ``repeat_words`` (words), ``repeat_removed`` (words gone) and ``repeat_kept`` (kept words, joined by one space).

    ``text`` stays as it was. Columns that begin with ``prefix`` are left out; another prefix names the three columns anew.
    """
    names = [f for f in docs.columns if not f.startswith(prefix)]
    keyed = docs.select(*names, F.coalesce(F.col("doc_id").cast("long"), F.lit(LAST_ID)).alias("_repeat_id"), F.xxhash64("text").alias("_repeat_hash"))
    lean = keyed.select(F.col("_repeat_id").alias("id"), F.col("_repeat_hash").alias("rh"), "text")
    sums = durable(summaries(lean, size, gram).where(F.col("n") >= size))
    total = sums.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    shards = max(-(-total // shard_words), docs.sparkSession.sparkContext.defaultParallelism)
    # Both sides of the join are plain shuffles of written tables, so Spark may split a large group of copies.
    least = durable(sums.groupBy("h1", "h2").agg(F.min(F.struct("id", "rh")).alias("least"), F.count(F.lit(1)).alias("copies")).where("copies > 1").drop("copies"))
    copies = durable(sums.join(least, ["h1", "h2"]).where("id > least.id").select("id", "rh", "n", F.col("least.id").alias("first_id"), F.col("least.rh").alias("first_rh")))
    shared = sums.groupBy("id").agg((F.min("rh") != F.max("rh")).alias("shared")).where("shared").withColumn("rh", F.lit(0).cast("long"))
    # A text of a shared id may stand in several shards only if it has no id at all; those are always told apart by text.
    marks = durable(copies.select("id", "rh", F.lit(False).alias("shared")).unionByName(shared).withColumn("shard", shard_of(F.col("id"), F.col("rh"), shards)))
    dealt = keyed.withColumn("_repeat_shard", shard_of(F.col("_repeat_id"), F.col("_repeat_hash"), shards)).repartition("_repeat_shard")
    # One plan from here: texts are shuffled once, and each step reads that shuffle.
    stretches = met(anchor_rows(dealt, marks, size, gram, hot_anchors(sums, hot_rows, total)), size, shards)
    places = earlier_places(window_rows(dealt, stretches, size), shards)
    whole = copies.select("first_id", "first_rh", F.lit(0).alias("first_start"), F.col("n").cast("int").alias("n"), shard_of(F.col("id"), F.col("rh"), shards).alias("to_shard"))
    found = phrases(dealt, places.unionByName(whole), shards)
    schema = docs.select(*names, F.lit(0).cast("long").alias(f"{prefix}words"), F.lit(0).cast("long").alias(f"{prefix}removed"), F.lit("").alias(f"{prefix}kept")).schema

    def each(own: pa.Table, given: pa.Table) -> pa.Table:
        words = [words_of(t.as_py()) for t in own["text"]]
        runs = list(zip(*(given[c].to_pylist() for c in ("first_id", "first_start", "words", "starts", "lengths"))))
        gone = locate(words, own["_repeat_id"].to_pylist(), runs, automaton_words)
        kept = [b" ".join([w for w, g in zip(ws, gs.tolist()) if not g] if gs.any() else ws).decode("utf-8", "surrogatepass") for ws, gs in zip(words, gone)]
        counts = [pa.array([len(w) for w in words], pa.int64()), pa.array([int(g.sum()) for g in gone], pa.int64()), pa.array(kept, pa.string())]
        return pa.table([*(own[c] for c in names), *counts], [*names, *(f"{prefix}{c}" for c in ("words", "removed", "kept"))])

    return dealt.groupBy("_repeat_shard").cogroup(found.groupBy("shard")).applyInArrow(each, schema)


def op8_phrase_automata(spark, sf_dir: str) -> DataFrame:
    """Words, removed words and the digest of the kept ones, of every document."""
    out = remove_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", F.col("repeat_words").alias("n_words"), F.col("repeat_removed").alias("n_removed"), F.sha2("repeat_kept", 256).alias("kept_sha256"))


OP8_SQL = r"""
WITH w AS (
  SELECT doc_id, coalesce(regexp_extract_all(text, '[^\x20\x09-\x0D]+'), []) AS ws FROM documents
), k AS (
  SELECT doc_id, s, array_to_string(ws[s:s + 19], ' ') AS t FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 18)) AS s FROM w WHERE len(ws) >= 20)
), r AS (
  SELECT doc_id, s, row_number() OVER (PARTITION BY t ORDER BY doc_id, s) AS nth FROM k
), gone AS (
  SELECT DISTINCT doc_id, unnest(range(s, s + 20)) AS i FROM r WHERE nth > 1
), each AS (
  SELECT doc_id, unnest(ws) AS word, unnest(range(1, len(ws) + 1)) AS i FROM w
), kept AS (
  SELECT e.doc_id, count(*) AS n, string_agg(word, ' ' ORDER BY e.i) AS t FROM each e ANTI JOIN gone g ON e.doc_id = g.doc_id AND e.i = g.i GROUP BY e.doc_id
)
SELECT w.doc_id, len(ws)::BIGINT AS n_words, (len(ws) - coalesce(n, 0))::BIGINT AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM w LEFT JOIN kept ON w.doc_id = kept.doc_id
"""
