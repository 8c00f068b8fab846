r"""Main text of web pages by differencing each page with its nearest-URL neighbour.

Pages are sorted by host and URL path; of its two neighbours in that order a page is paired with
the one on the same host whose path shares the longest beginning. Both pages are cut into text
lines (one per block element); lines are aligned by a longest common subsequence, and shared
lines are template: they are deleted. Markup says more: lines in menus, headers, footers, asides,
forms, adverts, notices and comments (by element, role, class or id) go in any case; where the
page declares its article (``article``, ``main`` or role main), lines outside it go, and lines in
it stay even if the neighbour has them too, because copied articles and quoted lines are content.

Pages are cut in ranges of (host, path, page_id, hash of the html), so one large host is spread over tasks. A first pass
sorts the addresses alone and notes the first and last page of each range; those pages are sent to the
range beside theirs as well, so every page meets its true neighbours, however the work is cut. The html is shuffled
once. Alignment is bit-parallel, and halves long pages recursively, so its memory is bounded.

Cases: null html is empty; null urls are the host and path of empty strings; a page alone on its
host has no partner and keeps unflagged lines; equal urls are ordered by page_id; repeated rows
are extracted each; an empty table gives no rows; extra columns are not looked at. Character
references are decoded once; a tag cut off by the end of the page is dropped.
"""

import bisect
import html as entities
import re
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strandsift.llm.common import table

#: Elements by their part in a page.
BLOCKS = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6"
    " head header hgroup hr html legend li main menu nav ol p pre section summary table tbody tfoot thead tr ul".split()
)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style title textarea noscript template iframe xmp noembed noframes".split())
SILENT = frozenset("svg math object select button canvas audio video map datalist head option".split())
FURNITURE = frozenset("nav aside footer form menu dialog header".split())
MAIN = frozenset(("article", "main"))
SIGNS = frozenset(
    "ad ads adv advert adverts advertisement advertisements adslot banner breadcrumb breadcrumbs comment comments commentlist consent cookie cookies copyright disclaimer"
    " disqus footer gdpr header masthead menu menubar modal nav navbar navigation newsletter notice notices notification pagination pager popup promo promoted promotion"
    " related replies reply respond search share sharing sidebar social sponsor sponsored subscribe tagcloud toolbar topbar widget".split()
)
#: Elements that hold a page or its story: their classes say how it is laid out.
HOLDERS = frozenset("html body main article".split())
ASIDE = re.compile(r"(?:comment|reply|related|promo|promoted|advert|advertisement|sponsored|teaser)(?:[-_]\d+)?")
#: Before a sign, these say that something has it, or lacks it: "has-sidebar", "no-sidebar".
LAYOUT = frozenset("has have with without no not hide hidden".split())
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert menu menubar".split())

TOKEN = re.compile(r"""<!--.*?(?:-->|\Z)|<[a-zA-Z](?:[^<>"']|"[^"]*"|'[^']*')*>|</?[a-zA-Z][^>]*>|<[!?/][^>]*(?:>|\Z)|<[a-zA-Z][^>]*\Z|[^<]+|<""", re.S)
ATTRIBUTE = re.compile(r"""([a-zA-Z-]+)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""")
NAME = re.compile(r"</?([a-zA-Z][^\s/>]*)")


def _sign(word: str) -> bool:
    """Whether a class or id, or a piece of it that is not about the layout, is one of SIGNS."""
    pieces = re.split(r"[-_]+", word)
    return word in SIGNS or any(w in SIGNS and LAYOUT.isdisjoint(pieces[:i]) for i, w in enumerate(pieces))


def _signs(tag: str, holder: bool = False) -> tuple[bool, bool]:
    """Whether role, class or id mark a piece of furniture, or the main part. Class and id of a holder only if they name a comment or a teaser."""
    furniture = main = False
    for name, *values in ATTRIBUTE.findall(tag):
        name, value = name.lower(), "".join(values).lower()
        if name == "role":
            furniture, main = furniture or value in ROLES, main or value == "main"
        elif name in ("class", "id"):
            furniture = furniture or any(map(ASIDE.fullmatch if holder else _sign, value.split()))
    return furniture, main


def lines_of(page: str | None) -> list[tuple[str, bool, bool]]:
    """(text, furniture, main) of each non-empty block, in page order."""
    out: list[tuple[str, bool, bool]] = []
    held: list[str] = []
    open_: list[tuple[str, bool, bool, bool]] = [("", False, False, False)]  # element, furniture, main, silent

    def flush() -> None:
        text = " ".join("".join(held).split())
        held.clear()
        if text:
            out.append((text, open_[-1][1], open_[-1][2]))

    page = page or ""
    at, end = 0, len(page)
    while at < end:
        token = TOKEN.match(page, at)
        piece, at = token[0], token.end()
        if piece[0] != "<" or piece == "<":
            if not open_[-1][3]:
                held.append(entities.unescape(piece) if "&" in piece else piece)
            continue
        named = NAME.match(piece)
        if not named or piece[-1] != ">":
            continue
        name = named[1].lower()
        if piece[1] == "/":
            if name in BLOCKS:
                flush()
            if any(o[0] == name for o in open_):
                while open_[-1][0] != name:
                    open_.pop()
                open_.pop()
            continue
        if name == "br" or name in ("td", "th"):
            held.append(" ")
        if name in RAW:
            close = re.compile(rf"</{name}\b[^>]*(?:>|\Z)", re.I).search(page, at)
            at = close.end() if close else end
            continue
        if name in BLOCKS:
            flush()
            if open_[-1][0] == "p":
                open_.pop()
        if name in VOID or piece.endswith("/>") and name not in BLOCKS:
            continue
        _, furniture, main, silent = open_[-1]
        sign, sign_main = _signs(piece, name in HOLDERS) if "=" in piece else (False, False)
        furniture = furniture or sign or name in FURNITURE and not (name == "header" and main)
        open_.append((name, furniture, main or sign_main or name in MAIN, silent or name in SILENT))
    flush()
    return out


def _rows(a: list, b: list) -> Iterator[int]:
    """After each item of ``a``: bits of the places in ``b`` where the common length doesn't grow."""
    places: dict = {}
    for j, y in enumerate(b):
        places[y] = places.get(y, 0) | 1 << j
    full = (1 << len(b)) - 1
    v = full
    for x in a:
        u = v & places.get(x, 0)
        v = ((v + u) | (v - u)) & full
        yield v


def shared_lines(a: list, b: list, most: int = 1 << 28) -> set[int]:
    """Places in ``a`` of one longest common subsequence with ``b``."""
    head = 0
    while head < min(len(a), len(b)) and a[head] == b[head]:
        head += 1
    tail = 0
    while tail < min(len(a), len(b)) - head and a[-1 - tail] == b[-1 - tail]:
        tail += 1
    found = {*range(head), *range(len(a) - tail, len(a))}
    x, y = a[head : len(a) - tail], b[head : len(b) - tail]
    if not x or not y:
        return found
    if len(x) > 1 and len(x) * len(y) > most:
        half = len(x) // 2

        def lengths(p: list, q: list) -> list[int]:
            v = 0
            for v in _rows(p, q):
                pass
            out = [0]
            for j in range(len(q)):
                out.append(out[-1] + (not v >> j & 1))
            return out

        first, second = lengths(x[:half], y), lengths(x[half:][::-1], y[::-1])
        cut = max(range(len(y) + 1), key=lambda j: first[j] + second[len(y) - j])
        found |= {head + i for i in shared_lines(x[:half], y[:cut], most)}
        return found | {head + half + i for i in shared_lines(x[half:], y[cut:], most)}
    rows = list(_rows(x, y))
    j = len(y) - 1
    for i in range(len(x) - 1, -1, -1):
        # Walk back: a place where row i grows and row i - 1 doesn't is where x[i] is used.
        while j >= 0 and rows[i] >> j & 1:
            j -= 1
        if j < 0:
            break
        if i == 0 or rows[i - 1] >> j & 1:
            found.add(head + i)
            j -= 1
    return found


def main_text(lines: list[tuple[str, bool, bool]], partner: list[tuple[str, bool, bool]] | None) -> str:
    shared = shared_lines([t for t, *_ in lines], [t for t, *_ in partner]) if partner else set()
    declared = any(main and not furniture for _, furniture, main in lines)
    kept = [t for i, (t, furniture, main) in enumerate(lines) if not furniture and (main if declared else i not in shared)]
    return "\n".join(kept)


def _common(a: str, b: str) -> int:
    n = 0
    for x, y in zip(a, b):
        if x != y:
            break
        n += 1
    return n


def nearest(now: tuple, before: tuple | None, after: tuple | None) -> tuple | None:
    """Of the neighbours (host, path, ...) on the same host, the one whose path shares the longest beginning; the one before, if both do."""
    near = [x for x in (before, after) if x and x[0] == now[0]]
    return max(near, key=lambda x: _common(x[1], now[1])) if near else None


ADDRESS = ["host", "path", "page_id", "mark"]
#: Ranges to a partition, and bytes of a partition.
RANGES, PART_BYTES = 4, 64 << 20


def addressed(pages: DataFrame) -> DataFrame:
    """page_id, url, html with host, path and mark, which order the pages."""
    url = F.coalesce("url", F.lit(""))
    host = F.lower(F.regexp_extract(url, r"^(?:[a-zA-Z][a-zA-Z0-9+.-]*:)?//([^/?#]*)", 1))
    path = F.regexp_extract(url, r"^(?:(?:[a-zA-Z][a-zA-Z0-9+.-]*:)?//[^/?#]*)?([^?#]*)", 1)
    return pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html", host.alias("host"), path.alias("path"), F.xxhash64("html").alias("mark"))


def _key(host: str, path: str, page_id: int | None, mark: int) -> tuple:
    """An address in the order that Spark sorts it in: nulls first, strings by their bytes."""
    return host.encode("utf-8", "surrogatepass"), path.encode("utf-8", "surrogatepass"), page_id is not None, page_id or 0, mark


def range_edges(keyed: DataFrame) -> list[tuple[tuple, tuple]]:
    """First and last address of each range of the sorted pages, in order: two rows a task.

    There are several ranges to a partition of the html, whose size the plan tells; the addresses alone would fill few.
    """
    spark = keyed.sparkSession
    size = int(str(keyed._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    ranges = RANGES * max(int(spark.conf.get("spark.sql.shuffle.partitions")), min(size, 1 << 50) // PART_BYTES)

    def ends(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first = last = None
        for b in batches:
            if len(b):
                first, last = first or b.slice(0, 1), b.slice(len(b) - 1)
        for b in (first, last):
            if b is not None:
                yield pa.RecordBatch.from_arrays(b.columns, b.schema.names)

    light = keyed.select(*ADDRESS).repartitionByRange(ranges, *ADDRESS).sortWithinPartitions(*ADDRESS)
    rows = sorted(_key(*r) for r in light.mapInArrow(ends, light.schema).collect())
    return list(zip(rows[::2], rows[1::2]))


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text of every page."""
    keyed = addressed(pages)
    edges = range_edges(keyed)
    starts, first, last = [a for a, _ in edges], {a for a, _ in edges}, {b for _, b in edges}

    @F.pandas_udf("array<int>")
    def ranges(host: pd.Series, path: pd.Series, known: pd.Series, page_id: pd.Series, mark: pd.Series) -> pd.Series:
        """The page's own range, then those that it only is a neighbour for."""
        out = []
        for h, p, k, i, m in zip(host, path, known, page_id, mark):
            key = _key(h, p, int(i) if k else None, int(m))
            own = max(0, bisect.bisect_right(starts, key) - 1)
            out.append([own, *([own - 1] if own and key in first else []), *([own + 1] if own < len(starts) - 1 and key in last else [])])
        return pd.Series(out)

    own = ranges("host", "path", F.col("page_id").isNotNull(), F.coalesce("page_id", F.lit(0)), "mark")
    sent = keyed.withColumn("to", own).select("*", F.posexplode("to").alias("guest", "range"))

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def rows() -> Iterator[tuple]:
            for b in batches:
                for row in zip(*(b[c] for c in ("host", "path", "range", "guest", "page_id", "url", "html"))):
                    host, path, part, guest, page_id, address = (x.as_py() for x in row[:6])
                    yield (part, host), path, guest, page_id, address, lines_of(row[6].as_py())
            yield None

        def send(out: list[tuple]) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([r[0] for r in out], pa.int64()), pa.array([r[1] for r in out], pa.string()), pa.array([r[2] for r in out], pa.string())], ["page_id", "url", "text"])

        before = now = None
        out: list[tuple] = []
        for after in rows():
            if now and not now[2]:
                partner = nearest(now, before, after)
                out.append((now[3], now[4], main_text(now[5], partner and partner[5])))
                if len(out) >= 500:
                    yield send(out)
                    out = []
            before, now = now, after
        yield send(out)

    dealt = sent.select("range", *ADDRESS, "guest", "url", "html").repartition("range").sortWithinPartitions("range", *ADDRESS)
    return dealt.mapInArrow(each, "page_id long, url string, text string")


def op10_page_extract(spark, sf_dir: str) -> DataFrame:
    """Main text and its length, of every page."""
    return extract(table(spark, sf_dir, "pages")).withColumn("n_chars", F.length("text").cast("long"))
