import hashlib
import random

import numpy as np

from strandsift.llm import phrase_automata as p

SCHEMA = "doc_id long, text string, repeat_words string, start int"


def brute(rows, size):
    """Removal by comparing all windows, rows of one id judged by (id, start) alone."""
    words = [(t or "").encode().split() for _, t, *_ in rows]
    ids = [p.LAST_ID if r[0] is None else r[0] for r in rows]
    first = {}
    for i, own in zip(ids, words):
        for s in range(len(own) - size + 1):
            key = tuple(own[s : s + size])
            first[key] = min(first.get(key, (i, s)), (i, s))
    out = []
    for i, own in zip(ids, words):
        gone = [False] * len(own)
        for s in range(len(own) - size + 1):
            if first[tuple(own[s : s + size])] < (i, s):
                gone[s : s + size] = [True] * size
        kept = b" ".join(w for w, g in zip(own, gone) if not g)
        out.append((i, len(own), sum(gone), hashlib.sha256(kept).hexdigest()))
    return sorted(out)


def check(spark, rows, size, gram, **more):
    frame = spark.createDataFrame([(r[0], r[1], "x", 0) for r in rows], SCHEMA)
    out = p.remove_repeats(frame, size, gram, **more).collect()
    got = sorted((p.LAST_ID if r["doc_id"] is None else r["doc_id"], r["repeat_words"], r["repeat_removed"], hashlib.sha256(r["repeat_kept"].encode()).hexdigest()) for r in out)
    assert got == brute(rows, size)


def test_small_alphabets_copies_and_shared_passages(spark):
    rng = random.Random(2)
    for letters, size, gram in (("ab", 5, 2), ("abcdefgh", 6, 3), ("abcdefghijklmnop", 20, 8)):
        rows = [(i, " ".join(rng.choice(letters) for _ in range(rng.randint(0, 60)))) for i in range(40)]
        passage = " ".join(rng.choice("xyzw") + rng.choice("uvst") for _ in range(27))
        rows += [(100 + i, f"{rows[i][1]} {passage} {rows[i + 1][1]}") for i in range(12)]
        rows += [(200 + i, rows[100 % 40 + i][1]) for i in range(5)] + [(3, rows[3][1]), (5, passage), (None, passage), (None, passage), (300, None), (301, ""), (302, " \t" + passage.replace(" ", "\n\n"))]
        rng.shuffle(rows)
        check(spark, rows, size, gram, shard_words=150, automaton_words=60)


def test_periodic_and_long_texts(spark):
    rows = [(0, "a " * 300), (1, "a b " * 200), (2, "b a " * 300), (3, " ".join(map(str, range(5000)))), (4, "lead " + " ".join(map(str, range(4000))) + " end")]
    check(spark, rows, 20, 8)


def test_stretches_cover_every_window_once():
    rng = np.random.default_rng(0)
    words = rng.integers(0, 4, 500).astype(np.uint64)
    _, _, a, lo, n = p.anchors(words, 20, 8)
    covered = np.concatenate([np.arange(s, s + m - 19) for s, m in zip(lo, n)])
    assert covered.tolist() == list(range(481))
    assert ((a >= lo + n - 20) & (a <= lo + 12)).all()


def test_equal_hashes_remove_nothing(spark, monkeypatch):
    """Windows told apart by no hash at all: what goes is still what the texts say."""
    passage = " ".join(f"p{k}" for k in range(25))
    rows = [(i, " ".join(f"w{i}x{k}" for k in range(40)) + (f" {passage}" if i % 2 else "")) for i in range(6)]
    one = np.zeros(1, np.uint64)
    monkeypatch.setattr(p, "run_hashes", lambda items, length: np.resize(one, max(0, len(items) - length + 1)))
    frame = spark.createDataFrame([(r[0], r[1], "x", 0) for r in rows], SCHEMA)
    want = {i: n for i, _, n, _ in brute(rows, 20)}
    assert all(r["repeat_removed"] <= want[r["doc_id"]] for r in p.remove_repeats(frame).collect())


def test_the_automata_do_the_locating(spark, monkeypatch):
    passage = " ".join(f"p{k}" for k in range(30))
    rows = [(i, f"a{i} b{i} {passage} c{i}") for i in range(4)] + [(9, f"a1 b1 {passage} c1")]
    frame = spark.createDataFrame([(r[0], r[1], "x", 0) for r in rows], SCHEMA)
    assert {r["doc_id"]: r["repeat_removed"] for r in p.remove_repeats(frame).collect()} == {0: 0, 1: 30, 2: 30, 3: 30, 9: 33}
    assert p.locate([passage.encode().split()], [5], [(0, 2, passage.encode(), [0], [30])], 100)[0].all()
    monkeypatch.setattr(p, "locate", lambda words, ids, runs, most: [np.zeros(len(w), bool) for w in words])
    assert not any(r["repeat_removed"] for r in p.remove_repeats(frame).collect())


def test_a_hot_anchor_is_dealt_out(spark):
    """One phrase of six words in many contexts: its anchor rows are spread, and nothing else changes."""
    phrase = min((f"phrase{j} that all the texts share" for j in range(200)), key=lambda t: p.run_hashes(p.text_word_hashes(t), 6)[0])  # an anchor wherever it is
    rows = [(i, " ".join(f"l{i}x{k}" for k in range(16)) + f" {phrase} " + " ".join(f"r{i}x{k}" for k in range(16))) for i in range(3000)]
    rows += [(5000 + i, rows[i][1] + " end") for i in range(40)]
    frame = spark.createDataFrame([(r[0], r[1], "x", 0) for r in rows], SCHEMA)
    g = np.unique(p.run_hashes(p.text_word_hashes(phrase), 6)).view(np.int64)
    dealt = frame.selectExpr("doc_id AS _repeat_id", "xxhash64(text) AS _repeat_hash", "text", "0 AS _repeat_shard")
    marks = spark.createDataFrame([], "shard int, id long, rh long, shared boolean")
    counts = [r["count"] for r in p.anchor_rows(dealt, marks, 20, 6, g).where("(span & 1) = 1").groupBy("g").count().collect()]
    assert sum(counts) > 2000 and max(counts) < sum(counts) / 16
    check(spark, rows, 20, 6, hot_rows=1)


def test_empty_table(spark):
    check(spark, [], 20, 8)
