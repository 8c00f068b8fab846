"""All kernels against brute force over small chunks, so windows cross every kind of edge."""

import os
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from strandsift import workloads
from strandsift.functions import encode
from strandsift.functions.patterns import Gap, Pattern, literal, motif, text
from strandsift.operators import apps, baselines, gaps, index, refine, search, sliced, state_filter, word_filter
from strandsift.plans import chunks

MOTIF = "[GSAH].[LIVMF]{3}DE[ALIV]H[NECR]"


def frame(spark, sequences):
    return spark.createDataFrame([(i, len(s), bytearray(s)) for i, s in enumerate(sequences, 1)], "seq_id long, seq_len long, payload binary")


def built(spark, sequences, bits=1, chunk_len=64, halo=192, cuts=None):
    return search.build(chunks.chunk_sequences(frame(spark, sequences), chunk_len, halo), 8, bits, cuts, chunk_len, halo)


def plain(sequences, positions, k=0):
    out = []
    for i, s in enumerate(sequences, 1):
        for p in range(len(s) - len(positions) + 1):
            wrong = sum(own is not None and s[p + j] not in own for j, own in enumerate(positions))
            if wrong <= k:
                out.append((i, p + 1, p + len(positions), wrong))
    return sorted(out)


def rows(df):
    return sorted(map(tuple, df.collect()))


def starts(df):
    return sorted((r["seq_id"], r["start"]) for r in df.collect())


def random_sequences(rng, alphabet, n):
    return [bytes(rng.choice(alphabet) for _ in range(rng.choice([0, 1, 5, 63, 64, 65, 130, 300]))) for _ in range(n)]


@pytest.mark.parametrize("seed, bits, m, k, wilds", [(0, 1, 5, 0, 0), (1, 2, 7, 1, 2), (2, 4, 3, 0, 1), (3, 8, 9, 2, 0), (4, 1, 66, 3, 10), (5, 1, 1, 0, 0), (6, 2, 129, 4, 60), (7, 1, 4, 4, 0)])
def test_every_kernel_and_searcher_agrees(spark, seed, bits, m, k, wilds):
    rng = random.Random(seed)
    alphabet = [b"AB", b"ACGT", bytes(range(97, 117)), bytes(range(256))][seed % 4]
    sequences = random_sequences(rng, alphabet, 8) + [bytes(rng.choice(alphabet) for _ in range(400))]
    ix = built(spark, sequences, bits)
    at = rng.randrange(400 - m)
    positions = list(literal(sequences[-1][at : at + m], wild=rng.sample(range(m), wilds)).only)
    if m > 2:
        positions[1] = frozenset(rng.sample(list(alphabet), min(2, len(alphabet))))
    pattern = Pattern((tuple(positions),), k=k)
    want = plain(sequences, positions, k)
    assert rows(baselines.brute_force(ix.chunks, positions, k)) == want
    assert rows(state_filter.direct_scan(ix.chunks, positions, k)) == want
    assert rows(state_filter.direct_scan_early(ix.chunks, positions, k)) == want
    assert rows(search.search(ix, pattern, method="join")) == want
    assert [r["matches"] for r in search.count_batch(ix, [pattern]).collect()] == [len(want)]
    kernels = ["sliced", "bytes", "elements"] + ["words"] * (k == 0)
    assert all(rows(search.search(ix, pattern, kernel=x, method="filter_refine")) == want for x in kernels)
    assert rows(search.search_fused(ix, pattern)) == want
    assert sorted(r[1:] for r in rows(search.search_batch(ix, [pattern]))) == want
    if bits > 1 and m > 2:
        return  # alternatives keep planes in the word kernels and mask whole codes in the state kernels
    found = [starts(search.candidates(ix, positions, k, x)) for x in kernels]
    assert all(f == found[0] for f in found)


def test_results_do_not_depend_on_the_cut_of_chunks(spark):
    rng = random.Random(9)
    sequences = random_sequences(rng, b"ACGT", 12)
    query = text("GAT", 1)
    want = plain(sequences, query.only, 1)
    for chunk_len, halo in ((64, 2), (128, 64), (1000, 256)):
        assert rows(search.search(built(spark, sequences, 1, chunk_len, halo), query, method="filter_refine")) == want
    with pytest.raises(ValueError):
        search.search(built(spark, sequences, 1, 64, 2), text("GATT"), method="filter_refine")


def test_byte_matcher_cases_against_plain_matching():
    rng = random.Random(4)
    for _ in range(1500):
        lanes = rng.choice([1, 2, 4, 8])
        bits = 8 // lanes
        n, m, k = rng.randint(0, 40), rng.randint(1, 20), rng.choice([0, 0, 1, 2, 5])
        codes = [rng.randrange(min(1 << bits, 3)) for _ in range(n)]
        wanted = [None if rng.random() < 0.1 else rng.randrange(min(1 << bits, 3)) for _ in range(m)]
        flat = [c >> (bits - 1 - b) & 1 for c in codes for b in range(bits)]
        at, wrong = state_filter.bytewise(np.packbits(np.array(flat, np.uint8)), lanes, wanted, n, k)
        want = [(p, sum(w is not None and codes[p + j] != w for j, w in enumerate(wanted))) for p in range(n - m + 1)]
        assert list(zip(at.tolist(), wrong.tolist())) == [x for x in want if x[1] <= k]


def test_literal_fixtures(spark):
    ix = built(spark, [b"ABABABA", b"ACGTACCT", b"AAAA", b"ABCABD", b"NLIIMDEAHF"])

    def ends(pattern, seq):
        return [(r[2], r[3]) for r in rows(search.search(ix, pattern, method="filter_refine")) if r[0] == seq]

    assert ends(text("ABA"), 1) == [(3, 0), (5, 0), (7, 0)]
    assert ends(motif("AC.T"), 2) == [(4, 0), (8, 0)]
    assert ends(text("AB", 1), 3) == [(2, 1), (3, 1), (4, 1)]
    assert ends(motif("AB[CD]"), 4) == [(3, 0), (6, 0)]
    assert [ends(motif(MOTIF, k), 5) for k in (0, 1, 2)] == [[], [], [(10, 2)]]
    assert len(ends(text("QQQ", 3), 1)) == 5


def test_codes_of_the_worked_example(spark):
    values = bytes([75, 3, 95, 189, 165, 106, 229, 239, 8, 222, 122, 236, 200, 146, 75, 33])
    meta = index.Meta(8, 1, (127,), 64, 0)
    cut = chunks.chunk_sequences(frame(spark, [values]), 64, 0)
    for codes in (index.build_codes(cut, meta), index.build_codes_sql(cut, meta), index.build_codes(cut, meta, top_bits=True)):
        word = codes.first()["plane0"][0] & (2**64 - 1)
        assert f"{word:064b}"[:16] == "0001101101011100"


def test_share_of_two_element_windows_by_cut():
    values = range(256)
    for cut, want in ((191, [9 / 16, 3 / 16, 3 / 16, 1 / 16]), (127, [0.25] * 4)):
        codes = [encode.code_of(v, [cut]) for v in values]
        share = [sum(c == bit for c in codes) / 256 for bit in (0, 1)]
        assert [share[a] * share[b] for a in (0, 1) for b in (0, 1)] == want


def test_sql_packing_equals_arrow_packing(spark):
    rng = random.Random(2)
    ix = built(spark, random_sequences(rng, bytes(range(40)), 6), 2)
    key = ["seq_id", "chunk_no", "tot_len", *ix.meta.planes]
    assert rows(ix.codes.select(key)) == rows(index.build_codes_sql(ix.chunks, ix.meta).select(key))


def test_cuts_and_balance(spark):
    hist = spark.createDataFrame([(v, 1) for v in range(100)], "value int, n long")
    assert encode.fit_cuts(hist, 2) == [24, 49, 74] and encode.skewed_cut(hist, 20) == [19]
    ix = built(spark, [bytes(range(100)) * 3])
    row = index.code_balance(ix.codes, ix.meta).first()
    assert row["total"] == 300 and row["ones"] == 150 and not index.needs_rebuild(index.code_balance(ix.codes, ix.meta))
    skewed = built(spark, [bytes(range(100)) * 3], cuts=[94])
    assert index.needs_rebuild(index.code_balance(skewed.codes, skewed.meta))


def test_index_files_and_upserts(spark, tmp_path):
    rng = random.Random(3)
    old, new = [bytes(rng.choice(b"ACGT") for _ in range(200)) for _ in range(2)]
    ix = built(spark, [old])
    index.write_index(ix.codes, ix.chunks, ix.meta.row(spark, "x", "test"), str(tmp_path))
    codes, data, meta = index.read_index(spark, str(tmp_path))
    assert meta == index.Meta(8, 1, tuple(map(float, ix.meta.cuts)), 64, 192)
    mixed = old[:64] + new[64:128] + old[128:]
    changed_all = chunks.chunk_sequences(frame(spark, [mixed]), 64, 192)
    touched = index.with_predecessors(spark.createDataFrame([(1, 1)], "seq_id long, chunk_no long"))
    changed = changed_all.join(touched, ["seq_id", "chunk_no"], "left_semi").select(data.columns)
    now = search.Index(index.upsert(codes, index.build_codes(changed, meta).select(codes.columns)), index.upsert(data, changed), meta, 200)
    query = literal(mixed[50:90])
    assert rows(search.search(now, query, method="filter_refine")) == plain([mixed], query.only)


def test_float_elements(spark):
    frame_ = spark.createDataFrame([(1, 5, [0.5, -1.25, 0.0, 7.5, 0.5])], "seq_id long, seq_len long, payload array<double>")
    ix = search.build(chunks.chunk_sequences(frame_, 2, 4), 64, 1, None, 2, 4)
    assert rows(search.search(ix, literal([0.0, 7.5]), method="filter_refine")) == [(1, 3, 4, 0)]
    assert rows(search.search(ix, literal([9.0, 7.5], 1), method="filter_refine")) == [(1, 3, 4, 1)]


def test_elements_to_chunks_carry_their_halo(spark):
    rng = random.Random(6)
    s = bytes(rng.choice(b"ACGT") for _ in range(150))
    elements = spark.createDataFrame([(1, i + 1, v) for i, v in enumerate(s)], "seq_id long, pos long, value int")
    for size, halo in ((64, 10), (16, 40)):
        by_rows = chunks.chunk_elements(elements, 8, size, halo)
        whole = chunks.chunk_sequences(frame(spark, [s]), size, halo)
        key = ["chunk_no", "start_pos", "own_len", "payload"]
        assert rows(by_rows.select(key)) == rows(whole.select(key))


def test_gap_modes_against_enumeration(spark):
    rng = random.Random(8)
    for trial in range(4):
        sequences = [bytes(rng.choice(b"ab") for _ in range(rng.randint(0, 25))) for _ in range(5)]
        k = trial % 2
        gap = [Gap(), Gap(1), Gap(0, 3), Gap(2, 5)][trial]
        parts = [text("ab").only, text("ba").only, text("a").only][: 2 + trial % 2]
        found = [plain(sequences, p, k) for p in parts]
        tuples = [(x,) for x in found[0]]
        for following in found[1:]:
            tuples = [t + (y,) for t in tuples for y in following if y[0] == t[-1][0] and y[1] - t[-1][2] - 1 >= gap.least and (gap.most is None or y[1] - t[-1][2] - 1 <= gap.most)]
        tuples = [t for t in tuples if sum(x[3] for x in t) <= k]
        ix = built(spark, sequences)
        pattern = Pattern(tuple(parts), (gap,) * (len(parts) - 1), k)
        every = search.search(ix, pattern, "all", method="filter_refine").collect()
        assert sorted((r["seq_id"], *[(p["start_pos"], p["mismatches"]) for p in r["parts"]]) for r in every) == sorted((t[0][0], *[(x[1], x[3]) for x in t]) for t in tuples)
        counts = {r["seq_id"]: int(r["tuples"]) for r in search.search(ix, pattern, "count", method="filter_refine").collect()}
        assert counts == {i: n for i in range(1, 6) if (n := sum(t[0][0] == i for t in tuples))}
        assert {r["seq_id"] for r in search.search(ix, pattern, "exists", method="filter_refine").collect()} == set(counts)


def test_gap_fixture_and_two_level_sums(spark, monkeypatch):
    ix = built(spark, [b"ABXABYAB", b"ABAB"])
    pattern = motif("AB*AB")
    every = search.search(ix, pattern, "all", method="filter_refine").collect()
    assert sorted((r["seq_id"], r["parts"][0]["start_pos"], r["parts"][1]["start_pos"]) for r in every) == [(1, 1, 4), (1, 1, 7), (1, 4, 7), (2, 1, 3)]
    near = search.search(ix, pattern, "nearest", method="filter_refine").collect()
    assert sorted((r["seq_id"], r["start_pos"], r["next_start"]) for r in near) == [(1, 1, 4), (1, 4, 7), (2, 1, 3)]
    monkeypatch.setattr(gaps, "BLOCK", 3)
    counts = {r["seq_id"]: int(r["tuples"]) for r in search.search(ix, pattern, "count", method="filter_refine").collect()}
    assert counts == {1: 3, 2: 1}


def test_patterns_are_read_and_checked():
    p = motif("A[BC].{2}*(1,4)D", 2)
    assert p.segments == ((frozenset(b"A"), frozenset(b"BC"), None, None), (frozenset(b"D"),)) and p.gaps == (Gap(1, 4),) and p.k == 2
    for bad in ("", "A*", "[", "A{"):
        with pytest.raises(ValueError):
            motif(bad)


def test_signature_filter_loses_nothing(spark):
    rng = random.Random(7)
    sequences = random_sequences(rng, bytes(range(97, 117)), 30)
    ix = built(spark, sequences)
    longest = max(sequences, key=len)
    query = literal(longest[40:52])
    found = baselines.signature_search(baselines.build_signatures(ix.chunks), ix.chunks, query.only)
    assert rows(found) == plain(sequences, query.only)


def test_filter_stays_one_stage_without_exchange(spark, tmp_path):
    ix = built(spark, [bytes(range(200))] * 3)
    ix.codes.write.parquet(str(tmp_path / "codes"))
    stored = spark.read.parquet(str(tmp_path / "codes"))
    for df in (word_filter.filter_exact(stored, ix.meta, literal(range(20)).only), sliced.filter_sliced(stored, ix.meta, literal(range(20)).only, 2)):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan and "Python" not in plan and "payload" not in plan
        assert df.where(F.lit(True)).count() >= 0


def scanned(df):
    """Rows that the scans of a run plan gave out."""
    df.collect()
    plan, out = df._jdf.queryExecution().executedPlan(), 0
    todo = [plan]
    while todo:
        node = todo.pop()
        if node.nodeName().startswith("AdaptiveSparkPlan"):
            todo.append(node.executedPlan())
            continue
        if hasattr(node, "plan") and "QueryStage" in node.getClass().getSimpleName():
            todo.append(node.plan())
        if node.nodeName().startswith("Scan parquet"):
            out += node.metrics().apply("numOutputRows").value()
        todo += [node.children().apply(i) for i in range(node.children().size())]
    return out


def test_refinement_reads_only_touched_chunks(spark, tmp_path):
    rng = random.Random(11)
    sequences = [bytes(rng.randrange(256) for _ in range(6400)) for _ in range(40)]
    ix = built(spark, sequences, chunk_len=640)
    index.write_index(ix.codes, ix.chunks, ix.meta.row(spark, "i", "s"), str(tmp_path / "ix"), 1 << 12)
    codes, data, meta = index.read_index(spark, str(tmp_path / "ix"))
    stored = search.Index(codes, data, meta, ix.elements, index.code_shares(codes, meta))
    assert stored.shares == pytest.approx((0.5, 0.5), abs=0.02)
    query = literal(sequences[7][1000:1064])
    found = search.search(stored, query, method="filter_refine")
    assert rows(found) == plain(sequences, query.only)
    assert scanned(found) <= 40 and scanned(data.select("payload")) == 400
    everywhere = literal(sequences[7][1000:1003])
    assert rows(search.search(stored, everywhere, method="filter_refine")) == plain(sequences, everywhere.only)


def test_many_survivors_are_joined_without_a_hint(spark, monkeypatch):
    rng = random.Random(12)
    sequences = random_sequences(rng, b"ACGT", 20)
    monkeypatch.setattr(refine, "LOCAL_ROWS", 10)
    ix, query = built(spark, sequences), text("GAT", 1)
    found = search.search(ix, query, method="filter_refine")
    assert rows(found) == plain(sequences, query.only, 1)
    assert "hint" not in found._jdf.queryExecution().analyzed().toString().lower()


def test_nearest_is_a_chain_of_all_segments(spark):
    data = b"ABxCDxEFxxABxxEFxCDxxEFxAB"
    ix = built(spark, [data])
    out = search.search(ix, motif("AB*CD*EF"), "nearest", method="filter_refine").collect()
    assert sorted((r["start_pos"], r["next_start"], r["next2_start"]) for r in out) == [(1, 4, 7), (11, 18, 22)]
    assert search.search(ix, motif("AB*EF*AB*CD"), "nearest", method="filter_refine").select("next3_start").collect() == [(18,)]
    assert search.search(ix, motif("CD*(0,0)EF"), "nearest", method="filter_refine").count() == 0
    with pytest.raises(ValueError):
        search.search(ix, motif("AB*CD", 1), "nearest", method="filter_refine")


def test_late_starts_in_a_batch_of_many_lengths(spark):
    rng = random.Random(13)
    sequences = random_sequences(rng, bytes(range(97, 101)), 40)
    ix = built(spark, sequences)
    patterns = [literal(bytes(rng.choice(b"abcd") for _ in range(m)), k) for m, k in ((1, 0), (3, 1), (8, 2), (70, 40), (129, 96))]
    got = rows(search.search_batch(ix, patterns))
    assert got == sorted((i, *r) for i, p in enumerate(patterns) for r in plain(sequences, p.only, p.k))
    counts = {r["query_id"]: (r["survivors"], r["matches"]) for r in search.count_batch(ix, patterns).collect()}
    for i, p in enumerate(patterns):
        assert counts[i] == (search.candidates(ix, p.only, p.k).count(), sum(r[0] == i for r in got))


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_many_survivors_never_pass_through_the_driver(spark, monkeypatch):
    rng = random.Random(14)
    sequences = [bytes(rng.choice(b"<b>/ae") for _ in range(rng.choice([0, 5, 64, 300, 2000]))) for _ in range(60)]
    ix = workloads.stored(built(spark, sequences))
    monkeypatch.setattr(refine, "LOCAL_ROWS", 10)
    monkeypatch.setattr(sliced, "PIECE", 500, raising=False)
    first, second = text("b>").only, text("/a").only
    every = [plain(sequences, first), plain(sequences, second)]
    for found in (search.search(ix, text("b>"), method="filter_refine"), search.search(ix, text("b>"), method="join")):
        assert all("MapInArrow" not in sent for sent in plan_of(found).split("BroadcastExchange")[1:])
        assert rows(found) == every[0]
    batch = search.search_batch(ix, [text("b>"), text("/a")])
    assert "BroadcastExchange" not in plan_of(batch)
    assert rows(batch) == [(i, *r) for i, part in enumerate(every) for r in part]
    tuples = {r["seq_id"]: int(r["tuples"]) for r in search.search(ix, motif("b>*/a"), "count", method="filter_refine").collect()}
    want = {}
    for a in every[0]:
        for b in every[1]:
            if a[0] == b[0] and b[1] > a[2]:
                want[a[0]] = want.get(a[0], 0) + 1
    assert tuples == want


def test_elements_of_chunks_are_counted_without_halos(spark):
    rng = random.Random(15)
    sequences = [bytes(rng.randrange(256) for _ in range(n)) for n in (0, 1, 64, 500)]
    own = chunks.chunk_sequences(frame(spark, sequences), 64, 192)
    assert rows(encode.chunk_histogram(own)) == rows(encode.element_histogram(encode.exploded(own), "value"))
    assert sum(n for _, n in rows(encode.chunk_histogram(own))) == 565


@pytest.mark.skipif(not os.path.isdir("/root/testdata/sf0.001"), reason="needs the given tables")
def test_segments_of_gapped_queries_are_searched_once(spark):
    out = workloads.gaps_counted(spark, "/root/testdata/sf0.001", 3, (4,))
    assert "MapInArrow" not in plan_of(out)  # what was found is read
    assert out.count() == 3


def test_inverted_repeats_need_no_join(spark):
    rng = random.Random(16)
    sequences = [bytes(rng.choice(b"ACGTN") for _ in range(n)) for n in (0, 3, 8, 64, 65, 300, 900)]
    own = chunks.chunk_sequences(frame(spark, sequences), 64, 32)
    turned = bytes.maketrans(b"ACGT", b"TGCA")
    want = sorted(
        (i, p + 1, q + 1, s[p : p + 3].decode())
        for i, s in enumerate(sequences, 1) for p in range(len(s) - 2) for q in range(p + 3, min(p + 14, len(s) - 2)) if s[q : q + 3] == s[p : p + 3].translate(turned)[::-1]
    )
    found = apps.inverted_repeats(own, 3, 10, halo_len=32)
    assert rows(found) == want and len(want) > 50
    assert "Join" not in plan_of(found)
    assert rows(apps.inverted_repeats(own, 3, 10, halo_len=4)) == want  # stated too short for it: joined
    with pytest.raises(Exception, match="halo"):
        apps.inverted_repeats(own, 3, 40).collect()
