import itertools
import random

import numpy as np
import pytest

from strandsift.llm import decontaminate as d

DOCS, ITEMS = "doc_id long, text string, item_id string", "item_id long, text string, doc_id int"


@pytest.mark.parametrize("words, changed", [(12, 1), (13, 2), (15, 3), (20, 4), (25, 5)])
def test_masks_tolerate_substitutions(words, changed):
    windows = [sum(1 << o + p for p in m) for m in d.MASKS for o in range(words - m[-1])]
    for subs in itertools.combinations(range(words), changed):
        gone = sum(1 << p for p in subs)
        assert any(not gone & w for w in windows)


def test_longest_overlap_is_the_longest():
    rng = np.random.default_rng(0)
    for _ in range(300):
        agree = rng.random(rng.integers(1, 40)) < 0.75
        i, j = d.longest_overlap(agree)
        spans = [(b - a) for a in range(len(agree)) for b in range(a + 1, len(agree) + 1) if agree[a:b].mean() >= 0.8 - 1e-12]
        assert j - i == 0 or agree[i] and agree[j - 1]
        assert agree[i:j].sum() <= max(spans, default=0) and (not spans or agree[i:j].sum() >= 0.8 * max(spans) - 1e-9)


def brute(docs, items):
    out = set()
    for doc, text, _ in docs:
        a = d.word_ids(text)
        for item, other, _ in items:
            b = d.word_ids(other)
            for shift in range(-len(b) + 1, len(a)):
                if len(b):
                    i, j = max(0, shift), min(len(a), shift + len(b))
                    lo, hi = d.longest_overlap(a[i:j] == b[i - shift : j - shift])
                    if (a[i:j] == b[i - shift : j - shift])[lo:hi].sum() >= min(d.LEAST, len(b)):
                        out.add((doc, item))
    return out


def test_matches_brute_force(spark, monkeypatch):
    rng = random.Random(5)
    word = lambda: rng.choice("abcdefghijklmnopqrst") + rng.choice("uvwxyz")
    items = [(i, " ".join(word() for _ in range(rng.choice([3, 8, 13, 20, 40]))), 0) for i in range(12)] + [(90, None, 0), (91, "", 0), (3, "same id other text here " * 3, 0)]
    docs = [(i, " ".join(word() for _ in range(60)), "") for i in range(20)]
    for i, (_, text, _) in enumerate(items[:12]):
        words = text.split()
        for _ in range(len(words) // 14):
            words[rng.randrange(len(words))] = "zz"
        docs.append((100 + i, " ".join(word() for _ in range(30)) + ". " + ", ".join(words).upper() + "! " + word(), ""))
    docs += [(200, None, ""), (201, "", ""), (202, "!!", ""), (100, docs[20][1], ""), (None, docs[21][1], "")]
    want = brute(docs, items)
    assert len(want) > 10
    for small, pack in ((10 << 20, d.PACK_BYTES), (-1, 100)):
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", small)
        monkeypatch.setattr(d, "PACK_BYTES", pack)
        try:
            found = d.find_overlaps(spark.createDataFrame(docs, DOCS), spark.createDataFrame(items, ITEMS)).collect()
        finally:
            spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        assert {(r["doc_id"], r["item_id"]) for r in found} == want
    kept = {r["doc_id"] for r in d.drop_contaminated(spark.createDataFrame(docs, DOCS), spark.createDataFrame(items, ITEMS)).collect()}
    assert kept == {x[0] for x in docs} - {x[0] for x in want if x[0] is not None}


def test_empty_tables(spark):
    docs, items = spark.createDataFrame([], DOCS), spark.createDataFrame([], ITEMS)
    assert d.find_overlaps(docs, items).count() == 0
    assert d.find_overlaps(docs, spark.createDataFrame([(1, "a b", 0)], ITEMS)).count() == 0


def test_the_bitmap_only_saves_work(spark, monkeypatch):
    """With hardly any bits all hashes pass it, and the join alone decides."""
    docs = [(i, f"w{i} " + " ".join(f"a{(i * 7 + j) % 90}" for j in range(40)), "") for i in range(30)]
    items = [(i, " ".join(f"a{(i * 11 + j) % 90}" for j in range(15)), 0) for i in range(8)] + [(50, "a1 a2 a3", 0), (51, "a1 a2 a3", 0)]
    frames = spark.createDataFrame(docs, DOCS), spark.createDataFrame(items, ITEMS)
    want = {tuple(r) for r in d.find_overlaps(*frames).collect()}
    monkeypatch.setattr(d, "MOST_BITS", 64)
    assert {tuple(r) for r in d.find_overlaps(*frames).collect()} == want
    assert {(r[0], r[1]) for r in want} == brute(docs, items)
    assert {r[0] for r in want if r[1] == 50} == {r[0] for r in want if r[1] == 51} != set()


def test_the_join_decides(spark, monkeypatch):
    """Without the seeds' rows nothing is found, whatever the texts."""
    docs, items = [(1, "one two three four five six seven eight nine ten eleven twelve thirteen", "")], [(1, "one two three four five six seven eight nine ten eleven twelve thirteen", 0)]
    frames = spark.createDataFrame(docs, DOCS), spark.createDataFrame(items, ITEMS)
    assert d.find_overlaps(*frames).count() == 1
    whole = d.seeds_of
    monkeypatch.setattr(d, "seeds_of", lambda x: whole(x).where("false"))
    assert d.find_overlaps(*frames).count() == 0


def test_words_of_any_script():
    assert len(d.word_ids("\u201cOne\u201d \u2014 two\u00a0three\u2026")) == 3
    assert (d.word_ids("\u201cOne\u201d\u2014TWO") == d.word_ids("one two")).all()
    assert len(d.word_ids("\u4eca\u65e5\u306f\u3001\u6674\u308c")) == 5
    assert len(d.word_ids("caf\u00e9 na\u00efve")) == 2


def test_the_query_matches_brute_force(spark):
    """op6 on the smallest tables, whole: every document against every item at every shift."""
    sf = "/root/testdata/sf0.001"
    got = {(r["doc_id"], r["item_id"]): (r["agreeing"], r["overlaps"], r["first_word"]) for r in d.op6_decontaminate(spark, sf).collect()}
    items = [(r["item_id"], d.word_ids(r["text"])) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    want = {}
    for r in spark.read.parquet(f"{sf}/documents.parquet").collect():
        a = d.word_ids(r["text"])
        for item, b in items:
            # Agreeing words of every shift; only shifts with enough of them can hold an overlap.
            at, of = np.nonzero(a[:, None] == b[None, :])
            shifts, n = np.unique(at - of, return_counts=True)
            for shift in shifts[n >= min(d.LEAST, len(b))].tolist():
                i, j = max(0, shift), min(len(a), shift + len(b))
                agree = a[i:j] == b[i - shift : j - shift]
                lo, hi = d.longest_overlap(agree)
                if agree[lo:hi].sum() >= min(d.LEAST, len(b)):
                    most, times, first = want.get((r["doc_id"], item), (0, 0, 1 << 40))
                    want[r["doc_id"], item] = max(most, int(agree[lo:hi].sum())), times + 1, min(first, i + lo)
    assert got == want and len(want) > 0
