import math
import random
import tracemalloc

import numpy as np
import pyarrow as pa
import xxhash

from strandsift.llm import simhash_dedup as s
from strandsift.llm.components import components

SCHEMA = "doc_id long, text string, fp string"


def brute_fp(text, k):
    words = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "").replace("\t", " ").replace("\n", " ").split(" ")
    words = [w for w in words if w]
    if not words:
        return 0
    runs = [" ".join(words[i : i + k]) for i in range(len(words) - k + 1)] or [" ".join(words)]
    hs = [xxhash.xxh64_intdigest(r.encode(), 42) for r in runs]
    return sum(1 << j for j in range(64) if 2 * sum(h >> j & 1 for h in hs) > len(hs))


def brute_components(fps, radius):
    ids = sorted(fps)
    root = {i: i for i in ids}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in ids:
        for b in ids:
            if a < b and bin(fps[a] ^ fps[b]).count("1") <= radius:
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


def test_fingerprints_and_components_match_brute_force(spark):
    rng = random.Random(3)
    base = [" ".join(rng.choice("Alpha beta gamma delta eps zeta eta".split()) for _ in range(rng.randint(1, 12))) for _ in range(120)]
    texts = base + [t + " tail" for t in base[:40]] + base[:20] + ["", None, "  \t\n ", "One", "É é", "x y z", "word " * 3000]
    rows = [(i, t, "z") for i, t in enumerate(texts)] + [(5, texts[5], "z")]
    fps = {i: brute_fp(t, 3) for i, t in enumerate(texts)}
    for tile in (8192, 7):
        out = s.near_components(s.fingerprints(spark.createDataFrame(rows, SCHEMA), 3), 2, s.disjoint_keys(64, 2), tile).collect()
        assert len(out) == len(rows)
        assert {r["doc_id"]: int.from_bytes(r["fp"], "big") for r in out} == fps
        assert {r["doc_id"]: r["component_id"] for r in out} == brute_components(fps, 2)


def test_bit_sliced_comparison_equals_popcount():
    rng = np.random.default_rng(0)
    for words, radius in ((1, 2), (1, 0), (4, 42)):
        a = rng.integers(0, 2**63, (70, words)).astype(np.uint64)
        b = np.r_[a[:30] ^ (np.uint64(1) << rng.integers(0, 63, (30, 1)).astype(np.uint64)), rng.integers(0, 2**63, (101, words)).astype(np.uint64)]
        exact = np.bitwise_count(a[:, None] ^ b[None]).sum(2) <= radius
        assert (s.within(a, b, radius, np.ones(exact.shape, bool)) == exact).all()


def test_no_rows_have_no_links():
    none = np.zeros(0, np.int64)
    a, b = s.bucket_links(none, np.zeros((0, 1), np.uint64), none, none, 2)
    assert len(a) == len(b) == 0


def test_long_chains_are_one_component(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(100)] + [(500, 501)], "a long, b long")
    out = {r["node"]: r["component"] for r in components(links).collect()}
    assert out == {**{i: 0 for i in range(101)}, 500: 500, 501: 500}


def test_similar_pairs_equal_set_arithmetic():
    rng = np.random.default_rng(2)
    sets = [np.unique(rng.integers(0, 60, rng.integers(0, 40))).astype(np.uint64) for _ in range(40)]
    sets += [s.copy() for s in sets[:5]]
    plain = [set(x.tolist()) for x in sets]
    want = [[i != j and len(a & b) >= 0.5 * max(len(a | b), 1) for j, b in enumerate(plain)] for i, a in enumerate(plain)]
    for columns in (1 << 16, 64):
        assert (s.similar_pairs(sets, ~np.eye(len(sets), dtype=bool), 0.5, columns) == np.array(want)).all()


def test_verified_groups_do_not_depend_on_tiles(spark):
    rng = random.Random(4)
    base = [f"w{rng.randint(0, 9999)}" for _ in range(120)]
    rows = []
    for i in range(30):
        words = list(base)
        for at in rng.sample(range(120), i // 6):
            words[at] = f"x{rng.randint(0, 9999)}"
        rows.append((i, " ".join(words), "z"))
    docs = spark.createDataFrame(rows, SCHEMA)
    sets = [set(s.shingle_hashes(t, 5).tolist()) for _, t, _ in rows]
    near = np.array([[i != j and len(a & b) >= 0.8 * len(a | b) for j, b in enumerate(sets)] for i, a in enumerate(sets)])
    label = np.arange(30)
    u, v = s.forest(near)
    label[u] = v
    for tile in (512, 4):
        got = {r["doc_id"]: r["component_id"] for r in s.near_duplicates(docs, **s.STAGE, tile_rows=tile).collect()}
        assert [got[i] for i in range(30)] == label.tolist()


def test_stage_keeps_one_of_each_group(spark):
    rng = random.Random(1)
    texts = [" ".join(f"w{rng.randint(0, 5000)}" for _ in range(200)) for _ in range(30)]
    near = [t.rsplit(" ", 3)[0] + " other end here" for t in texts[:10]]
    rows = [(i, t, "z") for i, t in enumerate(texts + near + texts[10:15] + ["", None])]
    kept = s.drop_near_duplicates(spark.createDataFrame(rows, SCHEMA), **s.STAGE).collect()
    assert sorted(r["doc_id"] for r in kept) == [*range(30), 45]


def test_texts_of_one_fingerprint_are_compared(spark):
    rng = random.Random(8)
    line = " ".join(f"l{k}" for k in range(7))
    own = [" ".join(f"w{rng.randint(0, 99999)}" for _ in range(60)) for _ in range(4)]
    rows = [(i, " ".join([line] * 100) + " " + t, "z") for i, t in enumerate(own)] + [(4, "one " + " ".join([line] * 100) + " " + own[1], "z")]
    got = {r["doc_id"]: r["component_id"] for r in s.near_duplicates(spark.createDataFrame(rows, SCHEMA), **s.STAGE).collect()}
    assert got == {0: 0, 1: 1, 2: 2, 3: 3, 4: 1}


def test_equal_fingerprints_of_other_sets_are_two_nodes(spark, monkeypatch):
    monkeypatch.setattr(s, "simhash", lambda hashes, n_words: bytes(8 * n_words))
    docs = spark.createDataFrame([(i, " ".join(f"w{i % 3}x{k}" for k in range(40)), "z") for i in range(4)], SCHEMA)
    out = s.near_duplicates(docs, **s.STAGE).collect()
    assert {r["fp"][:32] for r in out} == {bytes(32)}
    assert {r["doc_id"]: r["component_id"] for r in out} == {0: 0, 1: 1, 2: 2, 3: 0}


def test_stage_meets_pairs_of_just_the_similarity(spark):
    rng = random.Random(7)
    word = lambda: f"w{rng.randint(0, 99999)}"
    rows = []
    for i in range(400):
        common, own = [word() for _ in range(84)], 10
        rows.append((2 * i, " ".join(common + [word() for _ in range(own)]), "z"))
        rows.append((2 * i + 1, " ".join(common + [word() for _ in range(own)]), "z"))
    # Repeats weigh down no set: one copy says a line often.
    line = " ".join(f"l{k}" for k in range(9))
    body = " ".join(word() for _ in range(60))
    rows += [(800, f"{body} {line}", "z"), (801, f"{body} {line}" + f" {line}" * 60, "z")]
    sets = [set(s.shingle_hashes(t, 5).tolist()) for _, t, _ in rows]
    assert all(len(a & b) == 0.8 * len(a | b) for a, b in zip(sets[:800:2], sets[1:800:2]))
    got = {r["doc_id"]: r["component_id"] for r in s.near_duplicates(spark.createDataFrame(rows, SCHEMA), **s.STAGE).collect()}
    assert all(got[i] == i - i % 2 for i in range(802))


def test_radius_loses_next_to_no_pair():
    def choose(n):
        return np.array([math.comb(n, k) / 2**n for k in range(n + 1)])

    worst = 0
    for common in range(1, 100):
        for a in range(common // 4 + 1):
            for b in range(a, common // 4 + 1 - a):
                if common >= s.STAGE["least"] * (common + a + b):
                    c, x, y = (choose(n) for n in (common, a, b))
                    up = lambda extra, n: np.array([extra[np.flatnonzero(2 * (k + np.arange(len(extra))) > common + n)].sum() for k in range(common + 1)])
                    p, q = up(x, a), up(y, b)
                    worst = max(worst, float((c * (p * (1 - q) + q * (1 - p))).sum()))
    bits, radius = 64 * s.STAGE["n_words"], s.STAGE["radius"]
    lost = sum(math.comb(bits, k) * worst**k * (1 - worst) ** (bits - k) for k in range(radius + 1, bits + 1))
    assert abs(bits * worst - 48) < 0.01 and lost < 1 / 1.8e6


def test_first_shingles_of_similar_sets_meet():
    rng = np.random.default_rng(6)
    values = np.unique(rng.integers(0, 2**63, 80).astype(np.uint64))
    common = values[::3], rng.integers(1, 9, len(values[::3]))
    for _ in range(3000):
        a, b = (np.sort(values[:20][rng.random(20) < 0.85]) for _ in range(2))
        both = len(np.intersect1d(a, b))
        if both and both >= 0.8 * len(np.union1d(a, b)):
            assert len(np.intersect1d(s.first_shingles(a, 0.8, common), s.first_shingles(b, 0.8, common)))


def test_empty_table(spark):
    empty = spark.createDataFrame([], SCHEMA)
    assert s.near_components(s.fingerprints(empty, 3), 2, s.disjoint_keys(64, 2)).count() == 0


def test_groups_in_pieces_keep_every_similar_pair(spark):
    # Texts slide along a line of words: neighbours are similar, ends are not; one group is cut where the line jumps.
    line = [f"w{k}" for k in range(900)]
    rng = random.Random(9)
    at = [4 * i for i in range(40)] + [200 + 4 * i for i in range(25)] + [rng.randint(300, 420) for _ in range(25)]
    rows = [(i, " ".join(line[a : a + 60]), "z") for i, a in enumerate(rng.sample(at, len(at)))]
    sets = [set(s.shingle_hashes(t, 5).tolist()) for _, t, _ in rows]
    near = np.array([[i != j and len(a & b) >= 0.8 * len(a | b) for j, b in enumerate(sets)] for i, a in enumerate(sets)])
    label = np.arange(len(rows))
    u, v = s.forest(near)
    label[u] = v
    docs = spark.createDataFrame(rows, SCHEMA)
    for tile in (512, 7):
        got = {r["doc_id"]: r["component_id"] for r in s.near_duplicates(docs, **s.STAGE, tile_rows=tile).collect()}
        assert [got[i] for i in range(len(rows))] == label.tolist()


def test_sets_are_compared_where_they_are_joined(spark):
    # Batches of pairs of sets for Python are held by Spark and by its workers.
    sets = [range(100), range(10, 110), range(11, 111), range(12, 112), [], [], range(2**63 - 50, 2**63)]
    told = spark.createDataFrame([(i, list(x)) for i, x in enumerate(sets)], "node long, shingles array<long>")
    links = spark.createDataFrame([(0, 1), (2, 0), (0, 3), (4, 5), (6, 0)], "a long, b long")
    want = {(a, b) for a, b in ((0, 1), (0, 2), (0, 3)) if len({*sets[a]} & {*sets[b]}) >= 0.8 * len({*sets[a]} | {*sets[b]})}
    for most in (512, 1):
        out = s.checked_links(links, told, 0.8, most)
        assert {(r["a"], r["b"]) for r in out.collect()} == want == {(0, 1), (0, 2)}
        assert "Arrow" not in out._jdf.queryExecution().executedPlan().toString()


def test_long_sets_are_compared_in_little_memory():
    rng = np.random.default_rng(5)
    base = rng.integers(0, 2**64, 30_000, np.uint64)
    sets = [np.unique(np.r_[base[: 30_000 - 400 * i], rng.integers(0, 2**64, 200, np.uint64)]) for i in range(40)]
    both = np.array([[len(np.intersect1d(a, b, assume_unique=True)) for b in sets] for a in sets])
    sizes = np.array([len(x) for x in sets])
    want = both >= 0.8 * (sizes[:, None] + sizes[None] - both)
    np.fill_diagonal(want, False)
    assert want.any() and not want[0].all()
    tracemalloc.start()
    got = s.similar_pairs(sets, ~np.eye(40, dtype=bool), 0.8, most=1 << 16)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert (got == want).all() and peak < 8e6


def test_workers_hold_few_sets_at_once():
    batch = pa.RecordBatch.from_arrays([pa.array(range(1000))], ["node"])
    parts = list(s.slices(iter([batch, batch.slice(0, 0), batch.slice(3, 5)])))
    assert max(map(len, parts)) <= s.PART and [x for p in parts for x in p["node"].to_pylist()] == [*range(1000), 3, 4, 5, 6, 7]
