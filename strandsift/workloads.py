"""The experiment workloads on the given tables.

A workload is a list of cases (parameter, index, query length, how a pattern is made of the elements cut from the data).
``counted`` gives what does not depend on the machine, for all queries of a case in one pass: survivors of the filter and
matches. ``timed`` runs each query by itself, filter-and-refine beside the direct scan, with the model of both.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strandsift.functions import encode
from strandsift.functions.durable import durable
from strandsift.functions.patterns import Gap, Pattern, literal, motif, text
from strandsift.operators import baselines, gaps, index, search, state_filter
from strandsift.plans import chunks, cost, metrics
from strandsift.sources import views

TIMED = "workload string, param double, query_id int, method string, seconds double, survivors long, matches long, model_cycles double, model_survivors double"
QUERIES = 100
#: Places that are made wild one after the other, of 16.
WILD_ORDER = [(7 * i + 3) % 16 for i in range(16)]
_BUILT: dict[tuple, search.Index | DataFrame] = {}
Case = tuple[float, search.Index, int, Callable[[list], Pattern]]


def _state(spark: SparkSession, sf_dir: str, name: str) -> tuple:
    """Names the files of a table as they are now, so that what was built of others is not taken for it."""
    at = spark._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/{name}.parquet")
    found = at.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(at)
    return spark.sparkContext.applicationId, str(found.getPath()), found.getModificationTime(), found.getLen()


def forget() -> None:
    """Lets go of all indexes kept for the session."""
    _BUILT.clear()


def stored(ix: search.Index) -> search.Index:
    """The index with its codes written, and their shares, of one pass over them."""
    codes = durable(ix.codes, 1 << 18)
    shares = index.code_shares(codes, ix.meta) if ix.meta.code_bits <= 8 else None
    return search.Index(codes, ix.chunks, ix.meta, ix.elements, shares, ix.costs)


def line_index(spark: SparkSession, sf_dir: str, view: str, code_bits: int = 1, cuts: tuple | None = None, chunk_len: int = chunks.CHUNK, halo_len: int = chunks.HALO) -> search.Index:
    """An index over a view of lineitem, written once a session."""
    base = (*_state(spark, sf_dir, "lineitem"), view, "chunks", chunk_len, halo_len)
    key = (*base, code_bits, cuts)
    if key not in _BUILT:
        bits = views.LINE_VIEWS[view][1]
        if base not in _BUILT:
            cut = chunks.chunk_elements(views.line_view(spark, sf_dir, view), bits, chunk_len, halo_len)
            _BUILT[base] = durable(cut.sortWithinPartitions("part_id", "seq_id", "chunk_no"), 1 << 20)
        _BUILT[key] = stored(search.build(_BUILT[base], bits, code_bits, cuts, chunk_len, halo_len))
    return _BUILT[key]


def sequence_index(spark: SparkSession, sf_dir: str, table: str, make: Callable[[SparkSession, str], DataFrame], code_bits: int = 1, elem_bits: int = 8, halo_len: int = chunks.HALO) -> search.Index:
    """An index over a view (``make``) of a table, of whole payloads or of rows seq_id, pos, value."""
    key = (*_state(spark, sf_dir, table), make.__name__, code_bits, halo_len)
    if key not in _BUILT:
        frame = make(spark, sf_dir)
        cut = chunks.chunk_sequences(frame, halo_len=halo_len) if "payload" in frame.columns else chunks.chunk_elements(frame, elem_bits, halo_len=halo_len)
        _BUILT[key] = stored(search.build(durable(cut.repartition("part_id").sortWithinPartitions("part_id", "seq_id", "chunk_no"), 1 << 20), elem_bits, code_bits, halo_len=halo_len))
    return _BUILT[key]


def cut_queries(ix: search.Index, m: int, count: int, elements: int | None = None) -> list[list]:
    """``count`` runs of m elements of sequence 1, at places (37 i + 11) mod (n - m + 1); lookups of single chunks."""
    places = [(37 * i + 11) % max(1, (elements or ix.elements) - m + 1) for i in range(count)]
    size = ix.meta.chunk_len
    rows = {r["chunk_no"]: r["payload"] for r in ix.chunks.where((F.col("seq_id") == 1) & F.col("chunk_no").isin(sorted({p // size for p in places}))).select("chunk_no", "payload").collect()}
    return [list(rows[p // size][p % size : p % size + m]) for p in places]


def exact(values: list) -> Pattern:
    return literal(values)


# ---- the cases


def code_width(spark: SparkSession, sf_dir: str) -> list[Case]:
    """Code bits: 16-bit elements, 16 of them a query."""
    return [(b, line_index(spark, sf_dir, "part", b), 16, exact) for b in (1, 2, 4, 8)]


def query_length(spark: SparkSession, sf_dir: str) -> list[Case]:
    return [(m, line_index(spark, sf_dir, "qty"), m, exact) for m in (1, 2, 4, 8, 16, 32, 64, 101, 128)]


def data_size(spark: SparkSession, sf_dir: str, times: Iterable[int] = (1, 4, 16)) -> list[Case]:
    """The database over and over, under new sequence ids."""
    ix, cases = line_index(spark, sf_dir, "qty"), []
    for t in times:
        codes, data = chunks.replicate(ix.codes, t), chunks.replicate(ix.chunks, t)
        cases.append((t, search.Index(durable(codes, 1 << 18), durable(data, 1 << 20), ix.meta, ix.elements * t, ix.shares), 16, exact))
    return cases


def code_skew(spark: SparkSession, sf_dir: str, percents: Iterable[int] = (5, 10, 20, 50, 80, 90, 95)) -> list[Case]:
    base = line_index(spark, sf_dir, "qty")
    histogram = durable(encode.element_histogram(encode.exploded(base.chunks), "value"))
    return [(x, line_index(spark, sf_dir, "qty", 1, tuple(encode.skewed_cut(histogram, x))), 16, exact) for x in percents]


def wild_positions(spark: SparkSession, sf_dir: str, counts: Iterable[int] = (0, 4, 8, 10, 11, 13, 15)) -> list[Case]:
    return [(n, line_index(spark, sf_dir, "qty"), 16, lambda values, n=n: literal(values, wild=WILD_ORDER[:n])) for n in counts]


def replacements(spark: SparkSession, sf_dir: str, m: int = 16, ks: Iterable[int] = (0, 1, 2, 4, 6, 8, 10, 12, 14, 16)) -> list[Case]:
    return [(k, line_index(spark, sf_dir, "qty"), m, lambda values, k=k: literal(values, k)) for k in ks]


def replacements_m32(spark: SparkSession, sf_dir: str) -> list[Case]:
    return replacements(spark, sf_dir, 32, (12, 16, 20, 24, 30))


def element_width(spark: SparkSession, sf_dir: str) -> list[Case]:
    """The wider views have cuts from their exact distribution, not from a sketch."""
    cases: list[Case] = []
    for name in ("qty", "part", "price_i32", "price_f64"):
        bits = views.LINE_VIEWS[name][1]
        cuts = tuple(encode.fit_cuts(encode.element_histogram(views.line_view(spark, sf_dir, name), "value"), 1)) if bits > 16 else None
        cases.append((bits, line_index(spark, sf_dir, name, 1, cuts), 16, exact))
    return cases


WORKLOADS = {f.__name__: f for f in (code_width, query_length, data_size, code_skew, wild_positions, replacements, replacements_m32, element_width)}
GAPS = (0, 1, 2, 3, 4)


def counted(cases: list[Case], queries: int = QUERIES) -> DataFrame:
    """param, query_id, survivors, matches of all queries of all cases: one pass over the data for each case."""
    out = []
    for param, ix, m, make in cases:
        patterns = [make(v) for v in cut_queries(ix, m, queries)]
        out.append(search.count_batch(ix, patterns).select(F.lit(float(param)).alias("param"), "query_id", "survivors", "matches"))
    return gaps.union_of(out)


def segments_of(values: list, count: int) -> list[list]:
    size = len(values) // (count + 1)
    return [values[s * size : (s + 1) * size] for s in range(count + 1)]


def gaps_counted(spark: SparkSession, sf_dir: str, queries: int = QUERIES, counts: Iterable[int] = GAPS) -> DataFrame:
    """param (gaps), query_id, survivors of all segments, matches (tuples): queries of 16 elements in all, cut in equal segments.

    All queries go at once: their number takes the place of the sequence when segments are combined.
    """
    ix, out = line_index(spark, sf_dir, "qty"), []
    for g in counts:
        listed = [literal(part) for values in cut_queries(ix, 16, queries) for part in segments_of(values, g)]
        own = (F.col("query_id") / (g + 1)).cast("int").alias("query_id")
        survivors = search.count_batch(ix, listed).groupBy(own).agg(F.sum("survivors").alias("survivors"))
        found = durable(search.search_batch(ix, listed))  # the counts read each segment several times
        parts = [found.where(F.col("query_id") % (g + 1) == s).withColumn("seq_id", (F.col("query_id") / (g + 1)).cast("long")).drop("query_id") for s in range(g + 1)]
        tuples = gaps.combine_count(parts, (Gap(),) * g) if g else parts[0].groupBy("seq_id").agg(F.count(F.lit(1)).alias("tuples"))
        tuples = tuples.select(F.col("seq_id").cast("int").alias("query_id"), F.col("tuples").cast("long").alias("matches"))
        met = survivors.join(tuples, "query_id", "left").select(F.lit(float(g)).alias("param"), "query_id", "survivors", F.coalesce("matches", F.lit(0)).cast("long").alias("matches"))
        out.append(durable(met.coalesce(1)))  # a row per query; one plan at a time on the driver
    return gaps.union_of(out)


# ---- timed runs


def measure(ix: search.Index, pattern: Pattern, workload: str, param: float, query_id: int) -> list[tuple]:
    """Filter-and-refine, the direct scan of all states and the one that stops early, with the model beside them."""
    m, k, b, n = len(pattern.only), pattern.k, ix.meta.code_bits, ix.elements
    wilds = sum(p is None for p in pattern.only)
    expected = cost.expected_survivors(m, b, n - m + 1, wilds, k)
    model, plain = cost.total_cycles(m, b, n, n - m + 1, wilds, k), cost.direct_cycles(m, n, k)
    counts = search.count_batch(ix, [pattern]).first()
    rows = []
    for method, cycles, left in (("filter_refine", model, counts["survivors"]), ("direct", plain, n), ("direct_states", plain, n)):
        run = None if method == "filter_refine" and ix.plan(pattern.only, k).refine != "fused" else "fused" if method == "filter_refine" else method
        seconds = metrics.timed_call(lambda run=run: search.search_segment(ix, pattern.only, k, method=run or "filter_refine"))
        rows.append((workload, float(param), query_id, method, seconds, left, counts["matches"], float(cycles), float(expected)))
    return rows


def timed(spark: SparkSession, sf_dir: str, name: str, queries: int = QUERIES) -> DataFrame:
    """TIMED rows of a workload; the first query of each case is run once before, so that code is compiled."""
    rows = []
    if name == "gap_count":
        return spark.createDataFrame(gaps_timed(spark, sf_dir, queries), TIMED)
    for param, ix, m, make in WORKLOADS[name](spark, sf_dir):
        patterns = [make(v) for v in cut_queries(ix, m, queries)]
        measure(ix, patterns[0], name, param, 0)
        for i, pattern in enumerate(patterns):
            rows += measure(ix, pattern, name, param, i)
    return spark.createDataFrame(rows, TIMED)


def gaps_timed(spark: SparkSession, sf_dir: str, queries: int) -> list[tuple]:
    """Gapped queries: time of the whole beside the sum over its segments."""
    ix, rows = line_index(spark, sf_dir, "qty"), []
    for g in GAPS:
        for i, values in enumerate(cut_queries(ix, 16, queries)):
            parts = [literal(p).only for p in segments_of(values, g)]
            pattern = Pattern(tuple(parts), (Gap(),) * g)
            direct, model = cost.gap_cycles([len(p) for p in parts], 1, ix.elements)
            whole = metrics.timed_call(lambda: search.search(ix, pattern, "count", method="filter_refine"))
            each = sum(metrics.timed_call(lambda p=p: search.search_segment(ix, p, method="filter_refine")) for p in parts)
            scan = metrics.timed_call(lambda: baselines.direct_gapped(ix.chunks, pattern) if g else state_filter.direct_scan_early(ix.chunks, parts[0]))
            for method, seconds, cycles in (("filter_refine", whole, model), ("sum_of_segments", each, model), ("direct", scan, direct)):
                rows.append(("gap_count", float(g), i, method, seconds, None, None, float(cycles), None))
    return rows


def motif_sites(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The motif of ten residues on the site known to differ at both ends, and on the residue view, by k."""
    notation = "[GSAH].[LIVMF]{3}DE[ALIV]H[NECR]"
    site = spark.createDataFrame([(1, 10, bytearray(b"NLIIMDEAHF"))], "seq_id long, seq_len long, payload binary")
    known = search.build(chunks.chunk_sequences(site), 8)
    large = line_index(spark, sf_dir, "prot")
    out = []
    for name, ix in (("site", known), ("residues", large)):
        counts = search.count_batch(ix, [motif(notation, k) for k in (0, 1, 2)])
        out.append(counts.select(F.lit(name).alias("data"), F.col("query_id").alias("k"), "matches"))
    return gaps.union_of(out)


def benchmark_items(spark: SparkSession, sf_dir: str) -> list[tuple[int, str]]:
    """All benchmark passages: the stated query set."""
    rows = views.table(spark, sf_dir, "benchmark").where("item_id IS NOT NULL AND length(text) > 0").orderBy("item_id", "text").select("item_id", "text").collect()
    return [(r["item_id"], r["text"]) for r in rows]


def text_search(spark: SparkSession, sf_dir: str, ks: Iterable[int] = (0, 1, 2)) -> DataFrame:
    """item_id, k, seq_id, start_pos: where whole benchmark passages stand in documents, by replacements, all in one batch."""
    items = benchmark_items(spark, sf_dir)
    longest = max((len(t) for _, t in items), default=1)
    ix = sequence_index(spark, sf_dir, "documents", views.doc_chars, halo_len=max(chunks.HALO, -(-longest // 64) * 64))
    queries = [(item, k, t) for k in ks for item, t in items]
    found = search.search_batch(ix, [text(t, k) for _, k, t in queries])
    names = spark.createDataFrame([(i, item, k) for i, (item, k, _) in enumerate(queries)], "query_id int, item_id long, k int")
    return found.join(names, "query_id").select("item_id", "k", "seq_id", "start_pos", "mismatches")


def throughput(spark: SparkSession, sf_dir: str, times: int = 64, queries: int = 2, lengths: Iterable[int] = (16, 64, 128), ks: Iterable[int] = (2, 4)) -> DataFrame:
    """m, k, method, seconds (least of ``queries`` runs), elements, on ``times`` the data.

    ``filter_refine`` reads the codes and then the chunks with survivors; ``direct_states`` compares all positions of all
    windows, ``direct`` stops early; ``columns_direct`` compares all windows in Columns.
    """
    ix = line_index(spark, sf_dir, "qty")
    large = search.Index(durable(chunks.replicate(ix.codes, times), 1 << 18), durable(chunks.replicate(ix.chunks, times), 1 << 20), ix.meta, ix.elements * times, ix.shares)
    rows = []
    for m, k in [(m, 0) for m in lengths] + [(16, k) for k in ks]:
        cases = cut_queries(large, m, queries, ix.elements)
        makers = {method: lambda p, method=method: search.search(large, p, method=method) for method in ("filter_refine", "direct", "direct_states", "join")}
        if m == 16:
            makers["columns_direct"] = lambda p: baselines.brute_force(large.chunks, p.only, p.k)
        for method, make in makers.items():
            rows.append((m, k, method, min(metrics.timed_call(lambda: make(literal(v, k))) for v in cases), large.elements))
    return spark.createDataFrame(rows, "m int, k int, method string, seconds double, elements long")
