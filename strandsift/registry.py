"""Named queries over the given tables and the SQL that must give the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from strandsift import workloads
from strandsift.functions import encode
from strandsift.functions.patterns import Gap, Pattern, literal, motif
from strandsift.functions.patterns import points as point_pattern
from strandsift.functions.patterns import text as text_pattern
from strandsift.operators import apps, baselines, gaps, index, search
from strandsift.plans import chunks, cost, metrics
from strandsift.sources import views
from strandsift.streaming import matcher

Query = Callable[[SparkSession, str], DataFrame]
MOTIF = "[GSAH].[LIVMF]{3}DE[ALIV]H[NECR]"
#: The reference query starts at this place of the line views.
AT = 101

# ---- the same views in SQL

ORDER = ", ".join(views.LINE_ORDER)
VALUE = {
    "qty": "l_quantity::INTEGER", "part": "(l_partkey % 65536)::INTEGER", "price_i32": "round(l_extendedprice * 100)::INTEGER", "price_f64": "l_extendedprice + 0.0::DOUBLE",
    "nuc": "ascii(substr('ACGT', (l_partkey % 4 + 1)::INTEGER, 1))", "prot": "ascii(substr('ACDEFGHIKLMNPQRSTVWY', (l_partkey % 20 + 1)::INTEGER, 1))",
}


def seq_sql(view: str) -> str:
    return f"seq AS (SELECT row_number() OVER (ORDER BY {ORDER}) AS pos, {VALUE[view]} AS d FROM lineitem)"


def query_sql(m: int) -> str:
    return f"q AS (SELECT pos - {AT - 1} AS j, d FROM seq WHERE pos BETWEEN {AT} AND {AT + m - 1})"


def cuts_sql(bits: int) -> str:
    return (
        f"h AS (SELECT d, sum(count(*)) OVER (ORDER BY d) AS upto FROM seq GROUP BY d), "
        f"cuts AS (SELECT part, min(d) AS cut FROM h, range(1, {1 << bits}) r(part) WHERE upto * {1 << bits} >= part * (SELECT count(*) FROM seq) GROUP BY part)"
    )


def code_sql(column: str) -> str:
    return f"(SELECT count(*) FROM cuts WHERE cut < {column})"


def aligned_sql(m: int, k: int, equal: str, wild: tuple[int, ...] = (), tables: str = "seq s JOIN q") -> str:
    """Windows with at most k differing positions: counts of equal pairs along each alignment."""
    kept = m - len(wild)
    but = f"AND q.j NOT IN ({', '.join(str(w + 1) for w in wild)})" if wild else ""
    return (
        f"SELECT 1::BIGINT AS seq_id, (s.pos - q.j + 1)::BIGINT AS start_pos, (s.pos - q.j + {m})::BIGINT AS end_pos, ({kept} - count(*))::INTEGER AS mismatches "
        f"FROM {tables} ON {equal} {but} GROUP BY s.pos - q.j HAVING {kept} - count(*) <= {k} AND s.pos - q.j + 1 >= 1 AND s.pos - q.j + {m} <= (SELECT count(*) FROM seq)"
    )


def search_sql(view: str, m: int, k: int = 0, wild: tuple[int, ...] = ()) -> str:
    return f"WITH {seq_sql(view)}, {query_sql(m)} {aligned_sql(m, k, 's.d = q.d', wild)}"


def filter_sql(view: str, m: int, bits: int, k: int = 0) -> str:
    coded = f"cs AS (SELECT pos, {code_sql('d')} AS d FROM seq), cq AS (SELECT j, {code_sql('d')} AS d FROM q)"
    inner = aligned_sql(m, k, "s.d = q.d", tables="cs s JOIN cq q")
    return f"WITH {seq_sql(view)}, {query_sql(m)}, {cuts_sql(bits)}, {coded} SELECT seq_id, start_pos, end_pos FROM ({inner})"


# ---- helpers of the Spark side

def reference(ix: search.Index, m: int) -> list:
    row = ix.chunks.where("seq_id = 1 AND chunk_no = 0").select(F.slice("payload", AT, m) if dict(ix.chunks.dtypes)["payload"] != "binary" else F.substring("payload", AT, m)).first()
    return list(row[0])


def line_search(view: str, m: int, k: int = 0, wild: tuple[int, ...] = (), kernel: str | None = None, method: str | None = "filter_refine", bits: int = 1) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        ix = workloads.line_index(spark, sf, view, bits)
        return search.search(ix, literal(reference(ix, m), k, wild), kernel=kernel, method=method)

    return run


def line_filter(view: str, m: int, bits: int = 1, k: int = 0, kernel: str | None = None) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        ix = workloads.line_index(spark, sf, view, bits)
        return baselines.filter_only(ix, literal(reference(ix, m), k), kernel)

    return run


QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


# ---- index construction

add(
    "hist_quantity",
    lambda s, sf: encode.element_histogram(views.line_view(s, sf, "qty"), "value"),
    f"WITH {seq_sql('qty')} SELECT d AS value, count(*)::BIGINT AS n FROM seq GROUP BY d",
)
add(
    "hist_doc_chars",
    lambda s, sf: encode.element_histogram(encode.exploded(workloads.sequence_index(s, sf, "documents", views.doc_chars).chunks), "value"),
    "SELECT unicode(c)::INTEGER AS value, count(*)::BIGINT AS n FROM (SELECT unnest(string_split(text, '')) AS c FROM documents WHERE length(text) > 0) GROUP BY 1",
)
for _view, _bits in (("qty", 1), ("qty", 2), ("qty", 4), ("part", 4)):
    add(
        f"cuts_{_view}_b{_bits}",
        lambda s, sf, v=_view, b=_bits: encode.interval_cuts(encode.element_histogram(views.line_view(s, sf, v), "value"), b),
        f"WITH {seq_sql(_view)}, {cuts_sql(_bits)} SELECT part::INTEGER AS part, cut FROM cuts",
    )
for _percent in (5, 20, 50, 80, 95):
    def _balance(s, sf, x=_percent):
        base = workloads.line_index(s, sf, "qty")
        cut = encode.skewed_cut(encode.element_histogram(encode.exploded(base.chunks), "value"), x)
        ix = workloads.line_index(s, sf, "qty", 1, tuple(cut))
        return index.code_balance(ix.codes, ix.meta).select((F.col("total") - F.col("ones")).alias("zeros"), "total")

    add(
        f"code_balance_skew_{_percent:02d}", _balance,
        f"WITH {seq_sql('qty')}, h AS (SELECT d, sum(count(*)) OVER (ORDER BY d) AS upto FROM seq GROUP BY d) SELECT sum((d <= (SELECT min(d) FROM h WHERE upto * 100 >= {_percent} * (SELECT count(*) FROM seq)))::INTEGER)::BIGINT AS zeros, count(*)::BIGINT AS total FROM seq",
    )


def _code_rows(builder: str) -> Query:
    def run(s, sf):
        ix = workloads.line_index(s, sf, "qty")
        codes = ix.codes if builder == "arrow" else index.build_codes_sql(ix.chunks, ix.meta)
        words = codes.select("start_pos", "own_len", F.posexplode("plane0").alias("w", "word")).withColumn("o", F.explode(F.sequence(F.lit(0), F.lit(63))))
        at = F.col("w") * 64 + F.col("o")
        bit = F.call_function("shiftrightunsigned", F.col("word"), 63 - F.col("o")).bitwiseAND(1).cast("int")
        return words.where(at < F.col("own_len")).select((F.col("start_pos") + at).alias("pos"), bit.alias("code"))

    return run


_codes = f"WITH {seq_sql('qty')}, {cuts_sql(1)} SELECT pos::BIGINT AS pos, (d > (SELECT cut FROM cuts))::INTEGER AS code FROM seq"
add("codes_quantity", _code_rows("arrow"), _codes)
add("codes_quantity_builtin", _code_rows("sql"), _codes)
add(
    "codes_part_top_bits",
    lambda s, sf: views.line_view(s, sf, "part").select("pos", encode.top_bits_expr(F.col("value"), 16, 4).alias("code")),
    f"WITH {seq_sql('part')} SELECT pos::BIGINT AS pos, (d >> 12)::INTEGER AS code FROM seq",
)
add(
    "index_bytes", lambda s, sf: index.stored_ratio(workloads.line_index(s, sf, "qty").codes, workloads.line_index(s, sf, "qty").meta),
    "WITH n AS (SELECT count(*) AS n FROM lineitem), c AS (SELECT ceil(least(65536 + 256, n - 65536 * i) / 64.0)::BIGINT * 8 AS b FROM n, range(0, 100000) r(i) WHERE 65536 * i < n) "
    "SELECT sum(b)::BIGINT AS index_bytes, n::BIGINT AS data_bytes, sum(b)::BIGINT / n::DOUBLE AS ratio FROM c, n GROUP BY n",
)
add("code_shares", lambda s, sf: s.createDataFrame([(i, round(x, 9)) for i, x in enumerate(workloads.line_index(s, sf, "part", 2).shares)], "code int, share double"),
    f"WITH {seq_sql('part')}, {cuts_sql(2)} SELECT code::INTEGER AS code, round(count(*) / (SELECT count(*) FROM seq)::DOUBLE, 9) AS share FROM (SELECT {code_sql('d')} AS code FROM seq) GROUP BY code")


def _upserted(s, sf):
    """The index after the first chunk's values were mirrored, built anew only where it changed, against the rebuilt data."""
    ix = workloads.line_index(s, sf, "qty", 1, None, 4096, 256)
    rows = views.line_view(s, sf, "qty").withColumn("value", F.when(F.col("pos") <= 4096, 51 - F.col("value")).otherwise(F.col("value")))
    changed = chunks.chunk_elements(rows, 8, 4096, 256).where("chunk_no = 0")
    codes = index.upsert(ix.codes, index.build_codes(changed, ix.meta))
    data = index.upsert(ix.chunks, changed)
    now = search.Index(codes, data, ix.meta, ix.elements)
    return search.search(now, literal([51 - v for v in reference(ix, 16)]), method="filter_refine")


add(
    "upsert_then_search", _upserted,
    f"WITH old AS (SELECT row_number() OVER (ORDER BY {ORDER}) AS pos, l_quantity::INTEGER AS d FROM lineitem), seq AS (SELECT pos, CASE WHEN pos <= 4096 THEN 51 - d ELSE d END AS d FROM old), {query_sql(16)} {aligned_sql(16, 0, 's.d = q.d')}",
)

# ---- filter and search on one long sequence

for _m in (2, 4, 8, 16):
    add(f"filter_exact_m{_m}", line_filter("qty", _m), filter_sql("qty", _m, 1))
    add(f"search_exact_m{_m}", line_search("qty", _m), search_sql("qty", _m))
for _b in (1, 2, 4, 8):
    add(f"filter_part_b{_b}", line_filter("part", 16, _b), filter_sql("part", 16, _b))
for _k in (1, 2, 4):
    add(f"filter_k{_k}", line_filter("qty", 16, 1, _k), filter_sql("qty", 16, 1, _k))
    add(f"search_k{_k}", line_search("qty", 16, _k), search_sql("qty", 16, _k))
    add(f"direct_k{_k}", line_search("qty", 16, _k, method="direct"), search_sql("qty", 16, _k))
for _kernel in ("bytes", "elements", "sliced"):
    add(f"filter_state_{_kernel}", line_filter("qty", 16, 1, 0, _kernel), filter_sql("qty", 16, 1))
    add(f"filter_state_{_kernel}_k2", line_filter("qty", 16, 1, 2, _kernel), filter_sql("qty", 16, 1, 2))
add("filter_state_bytes_b2", line_filter("part", 16, 2, 1, "bytes"), filter_sql("part", 16, 2, 1))
for _view in ("part", "price_i32", "price_f64"):
    add(f"search_{_view}", line_search(_view, 16), search_sql(_view, 16))
add("search_wild", line_search("qty", 16, 0, (0, 3, 7, 8, 12, 15)), search_sql("qty", 16, 0, (0, 3, 7, 8, 12, 15)))
add("search_wild_k1", line_search("qty", 16, 1, (2, 5, 9)), search_sql("qty", 16, 1, (2, 5, 9)))
add("filter_words_m16", line_filter("qty", 16, 1, 0, "words"), filter_sql("qty", 16, 1))
add("filter_part_b16", line_filter("part", 16, 16), filter_sql("part", 16, 16))
add("search_join_m16", line_search("qty", 16, method="join"), search_sql("qty", 16))
add("search_advised_m16", line_search("qty", 16, method=None), search_sql("qty", 16))
add("search_k12_m80", line_search("qty", 80, 12), search_sql("qty", 80, 12))
for _k in (0, 2):
    add(f"direct_states_k{_k}", line_search("qty", 16, _k, method="direct_states"), search_sql("qty", 16, _k))
add("direct_exact", line_search("qty", 16, method="direct"), search_sql("qty", 16))
add("direct_wild", line_search("qty", 16, 0, (0, 3, 7, 8, 12, 15), method="direct"), search_sql("qty", 16, 0, (0, 3, 7, 8, 12, 15)))


def _brute(k: int) -> Query:
    def run(s, sf):
        ix = workloads.line_index(s, sf, "qty")
        return baselines.brute_force(ix.chunks, literal(reference(ix, 8)).only, k)

    return run


add("brute_force_m8", _brute(0), search_sql("qty", 8))
add("brute_force_m8_k2", _brute(2), search_sql("qty", 8, 2))


def _fused(k: int) -> Query:
    def run(s, sf):
        ix = workloads.line_index(s, sf, "qty")
        return search.search_fused(ix, literal(reference(ix, 8), k))

    return run


add("search_fused_m8", _fused(0), search_sql("qty", 8))
add("search_fused_m8_k2", _fused(2), search_sql("qty", 8, 2))


def _signature(s, sf):
    ix = workloads.line_index(s, sf, "qty", 1, None, 4096, 256)
    return baselines.signature_search(baselines.build_signatures(ix.chunks), ix.chunks, literal(reference(ix, 16)).only)


add("signature_search", _signature, search_sql("qty", 16))


def _false_drops(s, sf):
    ix = workloads.line_index(s, sf, "qty")
    pattern = literal(reference(ix, 8))
    return baselines.false_drops(ix, pattern, search.search(ix, pattern))


add("false_drops_m8", _false_drops, f"({filter_sql('qty', 8, 1)}) EXCEPT (SELECT seq_id, start_pos, end_pos FROM ({search_sql('qty', 8)}))")


def _alternatives(low: int, high: int) -> Query:
    """The reference query with its 4th position open to a range of values."""

    def run(s, sf):
        ix = workloads.line_index(s, sf, "qty")
        positions = list(literal(reference(ix, 6)).only)
        positions[3] = frozenset(range(low, high + 1))
        return search.search(ix, Pattern((tuple(positions[2:5]),)), method="filter_refine")

    return run


def _alternatives_sql(low: int, high: int) -> str:
    return (
        f"WITH {seq_sql('qty')}, {query_sql(6)} SELECT 1::BIGINT AS seq_id, a.pos::BIGINT AS start_pos, c.pos::BIGINT AS end_pos, 0 AS mismatches FROM seq a JOIN seq b ON b.pos = a.pos + 1 JOIN seq c ON c.pos = a.pos + 2 "
        f"WHERE a.d = (SELECT d FROM q WHERE j = 3) AND b.d BETWEEN {low} AND {high} AND c.d = (SELECT d FROM q WHERE j = 5)"
    )


add("search_alt_same_code", _alternatives(3, 12), _alternatives_sql(3, 12))
add("search_alt_mixed_code", _alternatives(20, 30), _alternatives_sql(20, 30))


def _batch(s, sf):
    ix = workloads.line_index(s, sf, "qty")
    return search.search_batch(ix, [literal(v, 1) for v in workloads.cut_queries(ix, 16, 10)])


add(
    "search_batch_k1", _batch,
    f"WITH {seq_sql('qty')}, p AS (SELECT i, (37 * i + 11) % ((SELECT count(*) FROM seq) - 15) AS place FROM range(10) r(i)), q AS (SELECT i, pos - place AS j, d FROM p JOIN seq ON pos BETWEEN place + 1 AND place + 16) "
    "SELECT i::INTEGER AS query_id, 1::BIGINT AS seq_id, (s.pos - q.j + 1)::BIGINT AS start_pos, (s.pos - q.j + 16)::BIGINT AS end_pos, (16 - count(*))::INTEGER AS mismatches FROM seq s JOIN q ON s.d = q.d GROUP BY i, s.pos - q.j HAVING count(*) >= 15 AND s.pos - q.j >= 0 AND s.pos - q.j + 16 <= (SELECT count(*) FROM seq)",
)


def _quality(s, sf):
    ix = workloads.line_index(s, sf, "qty")
    pattern = literal(reference(ix, 8), 2)
    return metrics.recall_precision(search.search(ix, pattern, method="filter_refine"), baselines.brute_force(ix.chunks, pattern.only, 2)).select("recall", "precision")


add("recall_precision", _quality, "SELECT 1.0::DOUBLE AS recall, 1.0::DOUBLE AS precision")

# ---- gaps: event letters by user, and the long sequence

EVENTS_SQL = "ev AS (SELECT user_id AS seq_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS pos, substr(event_type, 1, 1) AS d FROM events WHERE user_id IS NOT NULL)"


def _pair_sql(name: str, a: str, b: str) -> str:
    return f"{name} AS (SELECT x.seq_id, x.pos AS start_pos, y.pos AS end_pos FROM ev x JOIN ev y ON x.seq_id = y.seq_id AND y.pos = x.pos + 1 WHERE x.d = '{a}' AND y.d = '{b}')"


def events_index(s, sf) -> search.Index:
    return workloads.sequence_index(s, sf, "events", views.user_events)


def _gapped(mode: str, gap: Gap = Gap(), segments: int = 2) -> Query:
    parts = [text_pattern(t).only for t in ("ce", "ps", "vc")[:segments]]

    def run(s, sf):
        out = search.search(events_index(s, sf), Pattern(tuple(parts), (gap,) * (segments - 1)), mode, method="filter_refine")
        if mode == "all":
            return out.select("seq_id", *[F.col("parts")[i]["start_pos"].alias(f"start{i}") for i in range(segments)])
        return out.withColumn("tuples", F.col("tuples").cast("long")) if mode == "count" else out

    return run


_two = f"WITH {EVENTS_SQL}, {_pair_sql('a', 'c', 'e')}, {_pair_sql('b', 'p', 's')}"
_three = f"{_two}, {_pair_sql('c', 'v', 'c')}"
add("gap_all", _gapped("all"), f"{_two} SELECT seq_id, a.start_pos::BIGINT AS start0, b.start_pos::BIGINT AS start1 FROM a JOIN b USING (seq_id) WHERE b.start_pos > a.end_pos")
add("gap_all_bounded", _gapped("all", Gap(1, 5)), f"{_two} SELECT seq_id, a.start_pos::BIGINT AS start0, b.start_pos::BIGINT AS start1 FROM a JOIN b USING (seq_id) WHERE b.start_pos BETWEEN a.end_pos + 2 AND a.end_pos + 6")
add("gap_count", _gapped("count"), f"{_two} SELECT seq_id, count(*)::BIGINT AS tuples FROM a JOIN b USING (seq_id) WHERE b.start_pos > a.end_pos GROUP BY seq_id")
add("gap_count_bounded", _gapped("count", Gap(0, 6)), f"{_two} SELECT seq_id, count(*)::BIGINT AS tuples FROM a JOIN b USING (seq_id) WHERE b.start_pos BETWEEN a.end_pos + 1 AND a.end_pos + 7 GROUP BY seq_id")
add("gap_count_three", _gapped("count", Gap(), 3), f"{_three} SELECT a.seq_id, count(*)::BIGINT AS tuples FROM a JOIN b ON a.seq_id = b.seq_id AND b.start_pos > a.end_pos JOIN c ON c.seq_id = b.seq_id AND c.start_pos > b.end_pos GROUP BY a.seq_id")
add("gap_exists", _gapped("exists", Gap(), 3), f"{_three} SELECT DISTINCT a.seq_id FROM a JOIN b ON a.seq_id = b.seq_id AND b.start_pos > a.end_pos JOIN c ON c.seq_id = b.seq_id AND c.start_pos > b.end_pos")
add(
    "gap_nearest", _gapped("nearest"),
    f"{_two} SELECT seq_id, a.start_pos::BIGINT AS start_pos, a.end_pos::BIGINT AS end_pos, min(b.start_pos)::BIGINT AS next_start, min(b.end_pos)::BIGINT AS next_end FROM a JOIN b USING (seq_id) WHERE b.start_pos > a.end_pos GROUP BY ALL",
)


def _gap_budget(s, sf):
    """Two segments of two letters within one replacement in all."""
    parts = tuple(text_pattern(t).only for t in ("ce", "ps"))
    return search.search(events_index(s, sf), Pattern(parts, (Gap(0, 3),), k=1), "count", method="filter_refine").withColumn("tuples", F.col("tuples").cast("long"))


_near = "(SELECT x.seq_id, x.pos AS start_pos, y.pos AS end_pos, (x.d <> '{0}')::INTEGER + (y.d <> '{1}')::INTEGER AS e FROM ev x JOIN ev y ON x.seq_id = y.seq_id AND y.pos = x.pos + 1)"
add(
    "gap_count_k1", _gap_budget,
    f"WITH {EVENTS_SQL} SELECT a.seq_id, count(*)::BIGINT AS tuples FROM {_near.format('c', 'e')} a JOIN {_near.format('p', 's')} b ON a.seq_id = b.seq_id WHERE b.start_pos BETWEEN a.end_pos + 1 AND a.end_pos + 4 AND a.e + b.e <= 1 GROUP BY a.seq_id",
)
add("gap_direct", lambda s, sf: baselines.direct_gapped(events_index(s, sf).chunks, Pattern((text_pattern("ce").only, text_pattern("ps").only), (Gap(),))).withColumn("tuples", F.col("tuples").cast("long")), SQL["gap_count"])

# ---- motifs, texts, vectors

CLASSES = ["GSAH", None, *["LIVMF"] * 3, "D", "E", "ALIV", "H", "NECR"]


def _motif_sql(k: int) -> str:
    rows = ", ".join(f"({j}, {ord(c)})" for j, own in enumerate(CLASSES, 1) if own for c in own)
    return (
        f"WITH {seq_sql('prot')}, q(j, d) AS (VALUES {rows}) SELECT 1::BIGINT AS seq_id, (s.pos - q.j + 1)::BIGINT AS start_pos, (s.pos - q.j + 10)::BIGINT AS end_pos, (9 - count(*))::INTEGER AS mismatches "
        f"FROM seq s JOIN q ON s.d = q.d GROUP BY s.pos - q.j HAVING 9 - count(*) <= {k} AND s.pos - q.j >= 0 AND s.pos - q.j + 10 <= (SELECT count(*) FROM seq)"
    )


for _k in (0, 1, 2):
    add(f"motif_k{_k}", lambda s, sf, k=_k: apps.motif_scan(workloads.line_index(s, sf, "prot"), MOTIF, k), _motif_sql(_k))
add("motif_known_site", lambda s, sf: workloads.motif_sites(s, sf).where("data = 'site'"), "SELECT 'site' AS data, k::INTEGER AS k, (k = 2)::BIGINT AS matches FROM range(3) r(k)")

ITEMS_SQL = "b AS (SELECT item_id, text AS t, length(text) AS m FROM benchmark WHERE item_id IS NOT NULL AND length(text) > 0)"


def _items_sql(k: int) -> str:
    """Places of whole items with at most k letters replaced: one of k + 1 parts must stand there unchanged."""
    parts = " UNION ALL ".join(f"SELECT item_id, t, m, (m * {i}) // {k + 1} AS o, substr(t, (m * {i}) // {k + 1} + 1, (m * {i + 1}) // {k + 1} - (m * {i}) // {k + 1}) AS part FROM b" for i in range(k + 1))
    differ = "len(list_filter(list_zip(string_split(substr(text, p - o, m), ''), string_split(t, '')), lambda x: x[1] <> x[2]))::INTEGER"
    return (
        f"SELECT DISTINCT item_id, {k}::INTEGER AS k, doc_id AS seq_id, (p - o)::BIGINT AS start_pos, {differ} AS mismatches FROM "
        f"(SELECT item_id, t, m, o, part, doc_id, text, unnest(range(1, length(text) - length(part) + 2)) AS p FROM ({parts}) JOIN documents ON contains(text, part)) "
        f"WHERE substr(text, p, length(part)) = part AND p - o >= 1 AND p - o + m - 1 <= length(text) AND {differ} <= {k}"
    )


add("search_docs_benchmark", lambda s, sf: workloads.text_search(s, sf, (0,)).select("item_id", "seq_id", "start_pos"), f"WITH {ITEMS_SQL} SELECT item_id, seq_id, start_pos FROM ({_items_sql(0)})")
add("workload_text_search", workloads.text_search, f"WITH {ITEMS_SQL} " + " UNION ALL ".join(f"({_items_sql(k)})" for k in (0, 1, 2)))
add(
    "search_docs_points", lambda s, sf: search.search(workloads.sequence_index(s, sf, "documents", views.doc_points, 1, 32), point_pattern("é the"), method="filter_refine").groupBy("seq_id").agg(F.count(F.lit(1)).alias("matches")),
    "SELECT doc_id AS seq_id, count(*)::BIGINT AS matches FROM (SELECT doc_id, text, unnest(range(1, length(text) - 3)) AS p FROM documents WHERE contains(text, 'é the')) WHERE substr(text, p, 5) = 'é the' GROUP BY doc_id",
)
add("like_docs", lambda s, sf: baselines.like_scan(views.table(s, sf, "documents"), "doc_id", "text", "the in"), "SELECT doc_id, position('the in' IN text)::BIGINT AS first_pos FROM documents WHERE contains(text, 'the in')")
add("regex_docs", lambda s, sf: baselines.regex_scan(views.table(s, sf, "documents"), "doc_id", "text", "th[aeiou]n"), "SELECT doc_id, len(regexp_extract_all(text, 'th[aeiou]n'))::BIGINT AS hits FROM documents WHERE regexp_matches(text, 'th[aeiou]n')")


def _vectors(s, sf):
    ix = workloads.sequence_index(s, sf, "embeddings", views.vec_floats, 1, 64)
    values = list(ix.chunks.where("seq_id = 7").select(F.slice("payload", 11, 4)).first()[0])
    return search.search(ix, literal(values), method="filter_refine")


add(
    "search_vectors", _vectors,
    "WITH e AS (SELECT vec_id, unnest(embedding)::DOUBLE + 0.0 AS d, unnest(range(1, len(embedding) + 1)) AS pos FROM embeddings WHERE embedding IS NOT NULL), q AS (SELECT pos - 10 AS j, d FROM e WHERE vec_id = 7 AND pos BETWEEN 11 AND 14) "
    "SELECT vec_id AS seq_id, (e.pos - q.j + 1)::BIGINT AS start_pos, (e.pos - q.j + 4)::BIGINT AS end_pos, 0::INTEGER AS mismatches FROM e JOIN q ON e.d = q.d GROUP BY vec_id, e.pos - q.j HAVING count(*) = 4",
)

# ---- repeats and conserved motifs

GRAMS_SQL = "g AS (SELECT seq_id, pos AS start_pos, d || lead(d, 1) OVER w || lead(d, 2) OVER w || lead(d, 3) OVER w AS gram FROM {0} WINDOW w AS (PARTITION BY seq_id ORDER BY pos))"
_event_grams = f"WITH {EVENTS_SQL}, {GRAMS_SQL.format('ev')}"
_nuc_grams = f"WITH seq AS (SELECT 1::BIGINT AS seq_id, row_number() OVER (ORDER BY {ORDER}) AS pos, substr('ACGT', (l_partkey % 4 + 1)::INTEGER, 1) AS d FROM lineitem), {GRAMS_SQL.format('seq')}"


def _spell():
    return F.decode("gram", "ISO-8859-1").alias("gram")


add(
    "conserved_events", lambda s, sf: apps.conserved_motifs(events_index(s, sf).chunks, 4, 0.2).select(_spell(), "sequences", "share"),
    f"{_event_grams} SELECT gram, count(DISTINCT seq_id)::BIGINT AS sequences, count(DISTINCT seq_id) / (SELECT count(DISTINCT seq_id) FROM ev) AS share FROM g WHERE gram IS NOT NULL GROUP BY gram HAVING share >= 0.2::DOUBLE",
)
add(
    "repeats_events", lambda s, sf: apps.find_repeats(events_index(s, sf).chunks, 4).select("seq_id", _spell(), "times", "first_pos", "last_pos"),
    f"{_event_grams} SELECT seq_id, gram, count(*)::BIGINT AS times, min(start_pos)::BIGINT AS first_pos, max(start_pos)::BIGINT AS last_pos FROM g WHERE gram IS NOT NULL GROUP BY ALL HAVING count(*) > 1",
)
add(
    "tandem_nuc", lambda s, sf: apps.tandem_repeats(workloads.line_index(s, sf, "nuc").chunks, 4).select("seq_id", "start_pos", _spell()),
    f"{_nuc_grams} SELECT a.seq_id, a.start_pos::BIGINT AS start_pos, a.gram FROM g a JOIN g b ON b.start_pos = a.start_pos + 4 AND a.gram = b.gram",
)
add(
    "inverted_nuc", lambda s, sf: apps.inverted_repeats(workloads.line_index(s, sf, "nuc").chunks, 4, 20),
    f"{_nuc_grams} SELECT a.seq_id, a.start_pos::BIGINT AS start_pos, b.start_pos::BIGINT AS mate_pos, a.gram FROM g a JOIN g b ON b.start_pos BETWEEN a.start_pos + 4 AND a.start_pos + 24 AND b.gram = reverse(translate(a.gram, 'ACGT', 'TGCA'))",
)

# ---- cost model

_SURVIVORS = "least(1.0::DOUBLE, ways / pow(2.0::DOUBLE, bits * (m - wilds)))"


def _grid_sql(ms, bits, wilds=(0,), ks=(0,)) -> str:
    def values(name, xs):
        return f"(VALUES {', '.join(f'({x})' for x in xs)}) {name}({name})"

    ways = "(CASE WHEN k = 0 THEN 1 ELSE (SELECT sum(pow(pow(2.0::DOUBLE, bits) - 1, j) * round(exp(lgamma(least(m - wilds, m) + 1.0) - lgamma(j + 1.0) - lgamma(m - wilds - j + 1.0)))) FROM range(0, k + 1) r(j) WHERE j <= m - wilds) END)"
    return f"""
WITH g AS (SELECT m, bits, wilds, k, 512000000.0::DOUBLE AS n FROM {values('m', ms)}, {values('bits', bits)}, {values('wilds', wilds)}, {values('k', ks)} WHERE wilds < m AND k <= m),
w AS (SELECT *, {ways} AS ways FROM g),
c AS (SELECT *, n * (75 + 5 * m + 18 * (1 + k)) AS direct, n * bits / 8.0 * (75 + 5 * (m + 8.0 / bits - 1) + 18 * (8.0 / bits + k) + 11) AS filter, n * {_SURVIVORS} AS survivors, n * {_SURVIVORS} * (75 + 5 * (m - wilds) + 11 * (1 + k)) AS refine FROM w)
SELECT m::INTEGER AS m, bits::INTEGER AS bits, wilds::INTEGER AS wilds, k::INTEGER AS k, round(direct / 1e6)::BIGINT AS direct, round(filter / 1e6)::BIGINT AS filter, round(refine / 1e6, 3) AS refine, round(survivors, 3) AS survivors, round(direct / (filter + refine), 6) AS speedup FROM c
"""


def _grid(ms, bits, wilds=(0,), ks=(0,)) -> Query:
    def run(s, sf):
        grid = cost.cost_grid(s, ms, bits, wilds, ks)
        millions = lambda c: F.round(F.col(c) / 1e6).cast("long").alias(c)
        return grid.select("m", "bits", "wilds", "k", millions("direct"), millions("filter"), F.round(F.col("refine") / 1e6, 3).alias("refine"), F.round("survivors", 3).alias("survivors"), F.round("speedup", 6).alias("speedup"))

    return run


for _name, _args in {
    "cost_length_grid": ((1, 2, 4, 8, 16, 32, 64, 100, 128), (1,)),
    "cost_bits_grid": ((16,), (1, 2, 4, 8)),
    "cost_wild_grid": ((16,), (1,), (0, 4, 8, 10, 11, 13, 15)),
    "cost_k_grid": ((16, 32), (1,), (0,), (0, 1, 2, 4, 6, 8, 10, 12)),
}.items():
    add(_name, _grid(*_args), _grid_sql(*_args))


# ---- workloads: survivors and matches of 100 queries a case; bench.py times them


def windows_sql(view: str, m: int, bits: int = 1, kept: list[int] | None = None, cut: str | None = None) -> str:
    """w: code string and value string of each window (of its ``kept`` places); q: those of the queries."""
    places = range(m) if kept is None else kept
    # Few kinds are spelt in ASCII, for which hamming() counts; many beside the surrogates.
    base = 33 if view == "qty" and bits == 1 else 256
    code = f"chr(({base} + {code_sql('d') if cut is None else cut})::INTEGER)"
    value = f"chr(({base} + nth + CASE WHEN nth > 50000 THEN 10000 ELSE 0 END)::INTEGER)"
    lead = lambda c: " || ".join(f"lead({c}, {j}) OVER o" if j else c for j in places)
    return (
        f"coded AS (SELECT d, {value} AS v, {code} AS c FROM (SELECT d, row_number() OVER (ORDER BY d) AS nth FROM (SELECT DISTINCT d FROM seq))), "
        f"n AS (SELECT count(*) AS n FROM seq), placed AS (SELECT pos, c, v FROM seq JOIN coded USING (d)), "
        f"w AS (SELECT l.* FROM (SELECT pos, {lead('c')} AS cs, {lead('v')} AS vs FROM placed WINDOW o AS (ORDER BY pos)) l, n WHERE pos + {m - 1} <= n), "
        f"q AS (SELECT i, cs, vs FROM range({workloads.QUERIES}) r(i), n, w WHERE pos = (37 * i + 11) % (n - {m} + 1) + 1)"
    )


def counted_sql(param: float, windows: str, k: int = 0, times: int = 1, first: str = "") -> str:
    near = "w.cs = q.cs" if not k else f"hamming(w.cs, q.cs) <= {k}"
    same = "w.vs = q.vs" if not k else f"hamming(w.vs, q.vs) <= {k}"
    return f"(WITH {first}{windows} SELECT {float(param)}::DOUBLE AS param, i::INTEGER AS query_id, (count(*) * {times})::BIGINT AS survivors, (sum(({same})::INTEGER) * {times})::BIGINT AS matches FROM w JOIN q ON {near} GROUP BY i)"


def _one_cut(view: str, bits: int = 1) -> str:
    return f"{seq_sql(view)}, {cuts_sql(bits)}, "


_skewed = "(d > (SELECT min(d) FROM (SELECT d, sum(count(*)) OVER (ORDER BY d) AS upto FROM seq GROUP BY d) WHERE upto * 100 >= {0} * (SELECT count(*) FROM seq)))::INTEGER"
_workload_sql = {
    "code_width": [counted_sql(b, windows_sql("part", 16, b), first=_one_cut("part", b)) for b in (1, 2, 4, 8)],
    "query_length": [counted_sql(m, windows_sql("qty", m), first=_one_cut("qty")) for m in (1, 2, 4, 8, 16, 32, 64, 101, 128)],
    "data_size": [counted_sql(1, windows_sql("qty", 16), first=_one_cut("qty"))],
    "code_skew": [counted_sql(x, windows_sql("qty", 16, cut=_skewed.format(x)), first=f"{seq_sql('qty')}, ") for x in (5, 10, 20, 50, 80, 90, 95)],
    "wild_positions": [counted_sql(n, windows_sql("qty", 16, kept=[j for j in range(16) if j not in workloads.WILD_ORDER[:n]]), first=_one_cut("qty")) for n in (0, 4, 8, 10, 11, 13, 15)],
    "replacements": [counted_sql(k, windows_sql("qty", 16), k, first=_one_cut("qty")) for k in (0, 1, 2, 4, 6, 8, 10, 12, 14, 16)],
    "replacements_m32": [counted_sql(k, windows_sql("qty", 32), k, first=_one_cut("qty")) for k in (12, 16, 20, 24, 30)],
    "element_width": [counted_sql(bits, windows_sql(v, 16), first=_one_cut(v)) for v, bits in (("qty", 8), ("part", 16), ("price_i32", 32), ("price_f64", 64))],
}
for _name, _cases in workloads.WORKLOADS.items():
    # The larger databases of data_size hold each sequence several times; their queries are cut at other places and are tested in tests/.
    _wanted = (lambda s, sf: workloads.data_size(s, sf, (1,))) if _name == "data_size" else _cases
    add(f"workload_{_name}", lambda s, sf, f=_wanted: workloads.counted(f(s, sf)), " UNION ALL ".join(_workload_sql[_name]))


def _gaps_sql(g: int) -> str:
    """Survivors of the segments and tuples of their matches, by joins from segment to segment."""
    size = 16 // (g + 1)
    whole = f"{_one_cut('qty')}{windows_sql('qty', 16)}"
    short = windows_sql("qty", size).split(", w AS (")[1].split("), q AS (")[0]
    parts = ", ".join(f"m{t} AS (SELECT i, s.pos AS a, s.pos + {size - 1} AS z FROM q JOIN s ON s.vs = substr(q.vs, {t * size + 1}, {size}))" for t in range(g + 1))
    survivors = " UNION ALL ".join(f"SELECT i FROM q JOIN s ON s.cs = substr(q.cs, {t * size + 1}, {size})" for t in range(g + 1))
    joined = "m0 " + " ".join(f"JOIN m{t} ON m{t}.i = m{t - 1}.i AND m{t}.a > m{t - 1}.z" for t in range(1, g + 1))
    return (
        f"(WITH {whole}, s AS ({short}), {parts}, found AS (SELECT i, count(*) AS survivors FROM ({survivors}) GROUP BY i), tuples AS (SELECT m0.i, count(*) AS matches FROM {joined} GROUP BY m0.i) "
        f"SELECT {float(g)}::DOUBLE AS param, i::INTEGER AS query_id, survivors::BIGINT AS survivors, coalesce(matches, 0)::BIGINT AS matches FROM found LEFT JOIN tuples USING (i))"
    )


add("workload_gap_count", workloads.gaps_counted, " UNION ALL ".join(_gaps_sql(g) for g in workloads.GAPS))


def _model_fit(s, sf):
    """Mean survivors of 100 queries beside what the model expects, by length."""
    ix = workloads.line_index(s, sf, "qty")
    told = workloads.counted([(m, ix, m, workloads.exact) for m in (4, 8, 12, 16)]).groupBy("param").agg(F.round(F.sum("survivors") / workloads.QUERIES, 6).alias("survivors"))
    expected = F.lit(float(ix.elements + 1)) - F.col("param")
    return told.select(F.col("param").cast("int").alias("m"), "survivors", F.round(expected / F.pow(F.lit(2.0), "param"), 6).alias("model"))


add(
    "model_survivors", _model_fit,
    "SELECT param::INTEGER AS m, round(sum(survivors) / 100.0::DOUBLE, 6) AS survivors, round(((SELECT count(*) FROM lineitem) + 1 - param) / pow(2.0::DOUBLE, param), 6) AS model FROM ("
    + " UNION ALL ".join(counted_sql(m, windows_sql("qty", m), first=_one_cut("qty")) for m in (4, 8, 12, 16)) + ") GROUP BY param",
)

# ---- joins and aggregates of hits with other tables

DOC_HITS_SQL = "hits AS (SELECT doc_id, len(regexp_extract_all(text, 'the in'))::BIGINT AS hits FROM documents WHERE contains(text, 'the in'))"


def doc_hits(s, sf) -> DataFrame:
    """Hits of a six-letter literal, which cannot overlap itself, per document."""
    ix = workloads.sequence_index(s, sf, "documents", views.doc_chars)
    found = search.search(ix, text_pattern("the in"), method="filter_refine")
    return found.groupBy(F.col("seq_id").alias("doc_id")).agg(F.count(F.lit(1)).alias("hits"))


def _with_docs(s, sf):
    return doc_hits(s, sf).join(views.table(s, sf, "documents").select("doc_id", "lang", "source"), "doc_id")


add("hits_by_lang_rollup", lambda s, sf: _with_docs(s, sf).rollup("lang", "source").agg(F.sum("hits").alias("hits"), F.count(F.lit(1)).alias("docs")), f"WITH {DOC_HITS_SQL} SELECT lang, source, sum(hits)::BIGINT AS hits, count(*)::BIGINT AS docs FROM hits JOIN documents USING (doc_id) GROUP BY ROLLUP (lang, source)")
add("hits_by_source_cube", lambda s, sf: _with_docs(s, sf).cube("lang", "source").agg(F.sum("hits").alias("hits")), f"WITH {DOC_HITS_SQL} SELECT lang, source, sum(hits)::BIGINT AS hits FROM hits JOIN documents USING (doc_id) GROUP BY CUBE (lang, source)")
add("hits_with_labels", lambda s, sf: doc_hits(s, sf).join(views.table(s, sf, "labels"), "doc_id", "left").select("doc_id", "hits", "quality", "toxic"), f"WITH {DOC_HITS_SQL} SELECT doc_id, hits, quality, toxic FROM hits LEFT JOIN labels USING (doc_id)")
add("docs_without_hits", lambda s, sf: views.table(s, sf, "documents").join(doc_hits(s, sf), "doc_id", "left_anti").select("doc_id"), f"WITH {DOC_HITS_SQL} SELECT doc_id FROM documents ANTI JOIN hits USING (doc_id)")
add(
    "top_sources", lambda s, sf: _with_docs(s, sf).groupBy("source").agg(F.sum("hits").alias("hits")).select("source", "hits", F.dense_rank().over(Window.orderBy(F.desc("hits"))).alias("rank")).where("rank <= 3"),
    f"WITH {DOC_HITS_SQL} SELECT * FROM (SELECT source, sum(hits)::BIGINT AS hits, dense_rank() OVER (ORDER BY sum(hits) DESC)::INTEGER AS rank FROM hits JOIN documents USING (doc_id) GROUP BY source) WHERE rank <= 3",
)

def _customers(s, sf):
    """Hits of two quantities in a row, by the nation of the order's customer: hits meet rows, orders and customers."""
    first, second = 44, 30
    rows = views.positioned(views.table(s, sf, "lineitem").select(*views.LINE_ORDER), views.LINE_ORDER).select("pos", "l_orderkey")
    found = search.search(workloads.line_index(s, sf, "qty"), literal([first, second]), method="filter_refine")
    orders = views.table(s, sf, "orders").select("o_orderkey", "o_custkey")
    people = views.table(s, sf, "customer").select("c_custkey", "c_nationkey")
    met = found.join(rows, found["start_pos"] == rows["pos"]).join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(people, F.col("o_custkey") == F.col("c_custkey"))
    return met.groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("hits"), F.count_distinct("o_custkey").alias("customers"))


add(
    "hits_by_nation", _customers,
    f"WITH seq AS (SELECT row_number() OVER (ORDER BY {ORDER}) AS pos, l_quantity::INTEGER AS d, l_orderkey FROM lineitem) SELECT c_nationkey, count(*)::BIGINT AS hits, count(DISTINCT o_custkey)::BIGINT AS customers FROM seq a JOIN seq b ON b.pos = a.pos + 1 JOIN orders ON a.l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey WHERE a.d = 44 AND b.d = 30 GROUP BY c_nationkey",
)


def _best(s, sf):
    """The ten windows of documents with fewest differing letters from a pattern, ties by place."""
    ix = workloads.sequence_index(s, sf, "documents", views.doc_chars)
    found = search.search(ix, text_pattern("the inhea thatst", 6), method="filter_refine")
    return found.orderBy("mismatches", "seq_id", "start_pos").limit(10).select("seq_id", "start_pos", "mismatches")


add(
    "best_windows", _best,
    "SELECT doc_id AS seq_id, p::BIGINT AS start_pos, e::INTEGER AS mismatches FROM (SELECT doc_id, p, " + " + ".join(f"(x[{j}] <> '{c}')::INTEGER" for j, c in enumerate("the inhea thatst", 1))
    + " AS e FROM (SELECT doc_id, p, substr(text, p, 16) AS x FROM (SELECT doc_id, text, unnest(range(1, length(text) - 14)) AS p FROM documents WHERE length(text) >= 16))) "
    "WHERE e <= 6 ORDER BY e, doc_id, p LIMIT 10",
)


def _pivot(s, sf):
    """Matches by query length (rows) and replacements (columns)."""
    ix = workloads.line_index(s, sf, "qty")
    frames = [search.search(ix, literal(reference(ix, m), k), method="filter_refine").select(F.lit(m).alias("m"), F.lit(f"k{k}").alias("k")) for m in (2, 4) for k in (0, 1)]
    return gaps.union_of(frames).groupBy("m").pivot("k", ["k0", "k1"]).agg(F.count(F.lit(1)))


add("matches_pivot", _pivot, " UNION ALL ".join(f"(SELECT {m}::INTEGER AS m, (SELECT count(*) FROM ({search_sql('qty', m, 0)}))::BIGINT AS k0, (SELECT count(*) FROM ({search_sql('qty', m, 1)}))::BIGINT AS k1)" for m in (2, 4)))


def _agreement(s, sf):
    """Survivors of the word and the state kernel: in both, in one only."""
    ix = workloads.line_index(s, sf, "qty")
    pattern = literal(reference(ix, 8), 1)
    words, state = (baselines.filter_only(ix, pattern, kernel) for kernel in ("sliced", "bytes"))
    return words.intersect(state).agg(F.count(F.lit(1)).alias("both")).crossJoin(words.exceptAll(state).union(state.exceptAll(words)).agg(F.count(F.lit(1)).alias("one_only")))


add("kernels_agree", _agreement, f"SELECT count(*)::BIGINT AS both, 0::BIGINT AS one_only FROM ({filter_sql('qty', 8, 1, 1)})")


def _text_gap(table: str, view: Callable, notation: str) -> Query:
    def run(s, sf):
        ix = workloads.sequence_index(s, sf, table, view)
        return search.search(ix, motif(notation), "count", method="filter_refine").withColumn("tuples", F.col("tuples").cast("long"))

    return run


def _text_gap_sql(table: str, key: str, text: str, first: str, second: str) -> str:
    at = "SELECT {0} AS seq_id, p FROM (SELECT {0}, {1}, unnest(range(1, length({1}) - {2} + 2)) AS p FROM {3}) WHERE substr({1}, p, {2}) = '{4}'"
    return (
        f"WITH a AS ({at.format(key, text, len(first), table, first)}), b AS ({at.format(key, text, len(second), table, second)}) "
        f"SELECT seq_id, count(*)::BIGINT AS tuples FROM a JOIN b USING (seq_id) WHERE b.p >= a.p + {len(first)} GROUP BY seq_id"
    )


add("gap_pages", _text_gap("pages", views.page_chars, "<b>*</article>"), _text_gap_sql("pages", "page_id", "html", "<b>", "</article>"))
add(
    "search_nuc_docs", lambda s, sf: search.search(workloads.sequence_index(s, sf, "documents", views.nuc_docs), text_pattern("ACGATC"), method="filter_refine").groupBy("seq_id").agg(F.count(F.lit(1)).alias("matches")),
    "WITH n AS (SELECT doc_id, array_to_string(list_transform(string_split(text, ''), lambda c: substr('ACGT', (unicode(c) % 4 + 1)::INTEGER, 1)), '') AS t FROM documents WHERE length(text) > 0) "
    "SELECT doc_id AS seq_id, count(*)::BIGINT AS matches FROM (SELECT doc_id, t, unnest(range(1, length(t) - 4)) AS p FROM n WHERE contains(t, 'ACGATC')) WHERE substr(t, p, 6) = 'ACGATC' GROUP BY doc_id",
)
add("search_conversations", lambda s, sf: search.search(workloads.sequence_index(s, sf, "conversations", views.conv_chars), text_pattern("the in", 1), method="filter_refine").groupBy("mismatches").agg(F.count(F.lit(1)).alias("matches")),
    "WITH c AS (SELECT conv_id, string_agg(text, chr(10) ORDER BY turn, text) AS t FROM conversations WHERE conv_id IS NOT NULL AND text IS NOT NULL GROUP BY conv_id), w AS (SELECT substr(t, p, 6) AS x FROM (SELECT t, unnest(range(1, length(t) - 4)) AS p FROM c)), "
    "e AS (SELECT (x[1] <> 't')::INTEGER + (x[2] <> 'h')::INTEGER + (x[3] <> 'e')::INTEGER + (x[4] <> ' ')::INTEGER + (x[5] <> 'i')::INTEGER + (x[6] <> 'n')::INTEGER AS mismatches FROM w) SELECT mismatches, count(*)::BIGINT AS matches FROM e WHERE mismatches <= 1 GROUP BY mismatches",
)
add(
    "search_event_numbers", lambda s, sf: search.search(workloads.sequence_index(s, sf, "events", views.event_numbers, 1, 32), Pattern(((frozenset(range(0, 30)), None, frozenset(range(70, 100))),)), method="filter_refine"),
    "WITH e AS (SELECT user_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS pos, (props->>'$.k')::INTEGER AS v FROM events WHERE user_id IS NOT NULL AND (props->>'$.k') IS NOT NULL) "
    "SELECT a.user_id AS seq_id, a.pos::BIGINT AS start_pos, c.pos::BIGINT AS end_pos, 0::INTEGER AS mismatches FROM e a JOIN e c ON a.user_id = c.user_id AND c.pos = a.pos + 2 WHERE a.v BETWEEN 0 AND 29 AND c.v BETWEEN 70 AND 99",
)


def _skew_grid(s, sf):
    rows = [(x, float(cost.skew_share(x / 100, 16)), float(cost.direct_cycles(16, 1) / cost.skewed_total_cycles(16, x / 100, 1))) for x in (5, 10, 20, 50, 80, 90, 95, 99)]
    return s.createDataFrame(rows, "percent int, share double, speedup double").select("percent", F.round("share", 9).alias("share"), F.round("speedup", 6).alias("speedup"))


add(
    "cost_skew_grid", _skew_grid,
    "WITH g AS (SELECT x, pow((x / 100.0::DOUBLE) * (x / 100.0::DOUBLE) + (1 - x / 100.0::DOUBLE) * (1 - x / 100.0::DOUBLE), 16) AS share FROM (VALUES (5), (10), (20), (50), (80), (90), (95), (99)) t(x)) "
    "SELECT x::INTEGER AS percent, round(share, 9) AS share, round(173 / (43.125 + share * (75 + 80 + 11)), 6) AS speedup FROM g",
)


def _gap_grid(s, sf):
    rows = []
    for g in range(5):
        direct, indexed = cost.gap_cycles([16 // (g + 1)] * (g + 1), 1, 1)
        rows.append((g, float(direct), float(indexed)))
    return s.createDataFrame(rows, "gaps int, direct double, indexed double").withColumn("indexed", F.round("indexed", 6))


add(
    "cost_gap_grid", _gap_grid,
    "WITH g AS (SELECT g, 16 // (g + 1) AS m FROM range(5) r(g)) SELECT g::INTEGER AS gaps, ((g + 1) * (75 + 5 * m + 18))::DOUBLE AS direct, round((g + 1) * ((75 + 5 * (m + 7) + 18 * 8 + 11) / 8.0::DOUBLE + (75 + 5 * m + 11) / pow(2.0::DOUBLE, m)), 6) AS indexed FROM g",
)


def _sql_surface(s, sf):
    """The table function in SQL, on the benchmark passages."""
    from strandsift.functions import udfs

    udfs.register(s)
    views.table(s, sf, "benchmark").createOrReplaceTempView("strandsift_benchmark")
    return s.sql("SELECT b.item_id, f.start_pos, f.mismatches, hamming_at(b.text, 'the', f.start_pos) AS again FROM strandsift_benchmark b, LATERAL subseq_search(b.text, 'the', 1) f")


add(
    "sql_table_function", _sql_surface,
    "WITH w AS (SELECT item_id, p, (substr(text, p, 1) <> 't')::INTEGER + (substr(text, p + 1, 1) <> 'h')::INTEGER + (substr(text, p + 2, 1) <> 'e')::INTEGER AS e FROM (SELECT item_id, text, unnest(range(1, length(text) - 1)) AS p FROM benchmark)) SELECT item_id, p::BIGINT AS start_pos, e AS mismatches, e AS again FROM w WHERE e <= 1",
)

# ---- streams


def _letters(s, sf) -> DataFrame:
    rows = views.table(s, sf, "events").where("user_id IS NOT NULL")
    return rows.select(F.col("user_id").cast("long").alias("seq_id"), F.col("ts").cast("timestamp").alias("ts"), "event_id", F.ascii(F.substring("event_type", 1, 1)).alias("value"))


def event_hits(s, sf) -> DataFrame:
    """Batch matches of three letters with the time of the last one."""
    found = search.search(events_index(s, sf), text_pattern("cep"), method="filter_refine")
    order = Window.partitionBy("seq_id").orderBy("ts", "event_id")
    timed = _letters(s, sf).withColumn("end_pos", F.row_number().over(order).cast("long"))
    return found.join(timed, ["seq_id", "end_pos"]).select("seq_id", F.col("ts").alias("end_ts"))


add(
    "events_window_hits", lambda s, sf: matcher.windowed_hits(event_hits(s, sf), "1 day").select(F.date_format("start", "yyyy-MM-dd").alias("day"), "hits"),
    f"WITH t AS (SELECT user_id, ts, substr(event_type, 1, 1) AS a, lag(substr(event_type, 1, 1), 1) OVER w AS b, lag(substr(event_type, 1, 1), 2) OVER w AS c FROM events WHERE user_id IS NOT NULL WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) SELECT strftime(ts, '%Y-%m-%d') AS day, count(*)::BIGINT AS hits FROM t WHERE c = 'c' AND b = 'e' AND a = 'p' GROUP BY 1",
)
add(
    "events_drift", lambda s, sf: matcher.drift(_letters(s, sf), 101, "7 days").select(F.date_format("start", "yyyy-MM-dd").alias("day"), F.round("share", 9).alias("share"), "rebuild"),
    "SELECT strftime(time_bucket(INTERVAL 7 DAY, ts, TIMESTAMP '1970-01-01'), '%Y-%m-%d') AS day, round(avg((ascii(event_type) <= 101)::INTEGER), 9) AS share, NOT (avg((ascii(event_type) <= 101)::INTEGER) BETWEEN 0.2 AND 0.8) AS rebuild FROM events WHERE user_id IS NOT NULL GROUP BY time_bucket(INTERVAL 7 DAY, ts, TIMESTAMP '1970-01-01')",
)

_residues = " UNION ALL ".join(f"SELECT 'residues' AS data, {k}::INTEGER AS k, (SELECT count(*) FROM ({_motif_sql(k)}))::BIGINT AS matches" for k in (0, 1, 2))
add("workload_motif_sites", workloads.motif_sites, f"SELECT 'site' AS data, k::INTEGER AS k, (k = 2)::BIGINT AS matches FROM range(3) r(k) UNION ALL {_residues}")
