import os
import random

import pytest

from strandsift.llm.page_extract import extract, lines_of, main_text, shared_lines

SCHEMA = "page_id long, url string, html string, host string"


def lcs_length(a, b):
    row = [0] * (len(b) + 1)
    for x in a:
        new = [0]
        for j, y in enumerate(b):
            new.append(row[j] + 1 if x == y else max(new[-1], row[j + 1]))
        row = new
    return row[-1]


def test_shared_lines_are_a_longest_common_subsequence():
    rng = random.Random(1)
    for most in (1 << 28, 4):
        for _ in range(300):
            a = [rng.choice("abcd") for _ in range(rng.randint(0, 14))]
            b = [rng.choice("abcd") for _ in range(rng.randint(0, 14))]
            at = sorted(shared_lines(a, b, most))
            picked, rest = [a[i] for i in at], iter(b)
            assert len(at) == lcs_length(a, b) and all(x in rest for x in picked)


def test_article_without_furniture():
    page = """<!DOCTYPE html><html><head><title>T &amp; U</title><style>p{}</style><script>var t="</p><article>";</script></head><body>
    <header><h1>Site</h1></header><nav><ul><li><a href=/x>Menu</a></li></ul></nav><!-- <p>ad</p> --><div class="ad-slot top">Buy</div>
    <main><h1>Head &amp;&lt; &eacute;</h1><p>One <b>tw</b>o<br>three\n\tfour &nbsp; five<p class='x'>Six<aside>Side</aside>
    <form><input><label>Mail</label></form><div id="comments"><p>First!</p></div><p>a&#x41;&#66; 1 < 2</p></main><footer>&copy; Site</footer></body>"""
    assert main_text(lines_of(page), None) == "Head &< é\nOne two three four five\nSix\naAB 1 < 2"


def test_shared_lines_go_where_no_article_is_declared(spark):
    shell = "<div>Top of site</div><div>{}</div><p>{}</p><div>All rights</div>"
    rows = [(i, f"http://h/a/{i}", shell.format(f"story {i}", "body of " + str(i)), "") for i in range(6)]
    rows += [(10, "http://alone/x", "<p>only &amp; one</p>", ""), (11, None, None, ""), (12, "http://k/", "", ""), (12, "http://k/", "", ""), (13, "http://q/1", "<article><p>same</p></article>", ""), (14, "http://q/2", "<article><p>same</p></article>", "")]
    out = {r["page_id"]: r["text"] for r in extract(spark.createDataFrame(rows, SCHEMA).coalesce(1)).collect()}
    assert all("Top of site" not in out[i] and out[i] == f"story {i}\nbody of {i}" for i in range(1, 5))
    assert out[10] == "only & one" and out[11] == out[12] == "" and out[13] == out[14] == "same"
    assert extract(spark.createDataFrame([], SCHEMA)).count() == 0


def brute(rows):
    """Every page with its true neighbours, in one sorted list."""
    told = sorted(rows, key=lambda r: (r[1].split("/")[2], "/" + r[1].split("/", 3)[3], r[0]))
    keys = [(r[1].split("/")[2], "/" + r[1].split("/", 3)[3]) for r in told]
    lines = [lines_of(r[2]) for r in told]
    out = {}
    for i, r in enumerate(told):
        near = [(len(os.path.commonprefix([keys[j][1], keys[i][1]])), i - j, j) for j in (i - 1, i + 1) if 0 <= j < len(told) and keys[j][0] == keys[i][0]]
        out[r[0]] = main_text(lines[i], lines[max(near)[2]] if near else None)
    return out


def test_pairs_and_texts_do_not_depend_on_the_partitions(spark):
    rng = random.Random(5)
    rows = []
    for i in range(120):
        host, own = rng.choice(["a.x", "b.x", "hot.x", "hot.x", "hot.x"]), [f"line {rng.randint(0, 9)}" for _ in range(rng.randint(0, 6))]
        body = "".join(f"<p>{t}</p>" for t in ["Template", *own, f"story {i}", "Notice"])
        rows.append((i, f"http://{host}/{rng.choice(['n', 's'])}/{rng.randint(0, 40)}", f"<article>{body}</article>" if i % 10 == 0 else f"<div>{body}</div>", ""))
    want = brute(rows)
    assert sum(want[r[0]] != main_text(lines_of(r[2]), None) for r in rows) > 80
    names = ("spark.sql.shuffle.partitions", "spark.sql.adaptive.coalescePartitions.enabled")
    before = [spark.conf.get(n) for n in names]
    try:
        for parts in ("1", "40"):
            spark.conf.set(names[0], parts), spark.conf.set(names[1], "false")
            got = extract(spark.createDataFrame(rows, SCHEMA)).collect()
            assert len(got) == len(rows) and {r["page_id"]: r["text"] for r in got} == want
    finally:
        for n, v in zip(names, before):
            spark.conf.set(n, v)


def test_layout_classes_and_comment_articles_do_not_hide_the_story():
    for open_, close in (("<body class='single has-sidebar'>", ""), ("<main class='content no-sidebar'>", "</main>"), ("<article class='post social'>", "</article>"), ("<div class='with-comments'>", "</div>")):
        assert main_text(lines_of(f"{open_}<p>Story</p><div class='sidebar'>Side</div>{close}"), None) == "Story"
    assert main_text(lines_of("<div><p>Story</p></div><article class='comment' id='comment-7'><p>First!</p></article>"), None) == "Story"
    assert main_text(lines_of("<p>Story</p><aside><article><p>Teaser</p></article></aside>"), None) == "Story"


def test_broken_markup():
    for page in ("<", "<p", "<!--", "<a href='x>y", "<script>", "</div></div>x", "<p>a<p>b</i>", "<![CDATA[x]]>y", "&#xFFFFFFFF; &bogus;", "<div class=ad>z"):
        lines_of(page)
    assert main_text(lines_of("x<article><p>a</b> b<a hr"), None) == "a b"


@pytest.mark.skipif(not os.path.isdir("/root/testdata/sf0.01"), reason="needs the given tables")
def test_given_pages_keep_their_article_only(spark):
    import html
    import re

    for page in spark.read.parquet("/root/testdata/sf0.01/pages.parquet").limit(100).collect():
        body = re.search(r"<article>(.*)</article>", page["html"], re.S)[1]
        want = [" ".join(html.unescape(re.sub(r"<[^>]+>", "", b)).split()) for b in re.split(r"</?(?:p|h1)>", body)]
        assert main_text(lines_of(page["html"]), None) == "\n".join(w for w in want if w)
