from pyspark.sql import functions as F

from strandsift.functions import udfs
from strandsift.plans import metrics
from strandsift.sources import views


def test_header_lines_and_binary_files(spark, tmp_path):
    text = ">one x\nACGT\nAC\n>two\n\nGG\n"
    (tmp_path / "a.txt").write_text(text)
    got = {r["name"]: bytes(r["payload"]) for r in views.header_lines(spark, str(tmp_path / "a.txt")).collect()}
    assert got == {"one x": b"ACGTAC", "two": b"GG"}
    row = views.binary_files(spark, str(tmp_path)).first()
    assert row["seq_len"] == len(text) and bytes(row["payload"]) == text.encode()


def test_positions_follow_the_order(spark):
    rows = spark.range(1000).select(((F.col("id") * 37) % 1000).alias("k")).repartition(7)
    assert all(r["pos"] == r["k"] + 1 for r in views.positioned(rows, ["k"]).collect())


def test_texts_without_ids_or_text_are_no_sequences(spark):
    rows = spark.createDataFrame([(1, "é"), (None, "x"), (2, None), (3, "")], "id long, t string")
    assert sorted((r["seq_id"], r["seq_len"]) for r in views.text_sequences(rows, "id", "t").collect()) == [(1, 1), (3, 0)]


def test_sql_functions(spark):
    udfs.register(spark)
    rows = spark.sql("SELECT * FROM subseq_search('ABABABA', 'AB.', 0)").collect()
    assert [(r["start_pos"], r["end_pos"]) for r in rows] == [(1, 3), (3, 5), (5, 7)]
    assert spark.sql("SELECT hamming_at('ACGT', 'AGG', 1) a, hamming_at('ACGT', 'AGG', 3) b, hamming_at(NULL, 'A', 1) c").first() == (1, None, None)
    assert spark.sql("SELECT code_share(c) s FROM VALUES (0), (1), (1), (0) t(c)").first()["s"] == 0.5


def test_recall_and_precision(spark):
    schema = "seq_id long, start_pos long, end_pos long"
    row = metrics.recall_precision(spark.createDataFrame([(1, 1, 2), (1, 2, 3)], schema), spark.createDataFrame([(1, 1, 2)], schema)).first()
    assert (row["recall"], row["precision"]) == (1.0, 0.5)


def test_texts_beyond_latin_1(spark):
    from strandsift.functions.patterns import points, text
    from strandsift.operators import search
    from strandsift.plans import chunks
    from strandsift.sources import views

    told = ["aé中文b", "😀 the Ω the", "", None, "plain"]
    frame = spark.createDataFrame([(i, t) for i, t in enumerate(told)], "doc_id long, text string")
    latin = {r["seq_id"]: bytes(r["payload"]) for r in views.text_sequences(frame, "doc_id", "text").collect()}
    assert latin == {0: b"a\xe9\x1a\x1ab", 1: b"\x1a the \x1a the", 2: b"", 4: b"plain"}
    ix = search.build(chunks.chunk_sequences(views.text_sequences(frame, "doc_id", "text")), 8)
    assert [(r["seq_id"], r["start_pos"]) for r in search.search(ix, text("Ω the"), method="filter_refine").orderBy("start_pos").collect()] == [(1, 1), (1, 7)]
    exact = search.build(chunks.chunk_sequences(views.text_points(frame, "doc_id", "text")), 32)
    assert [(r["seq_id"], r["start_pos"]) for r in search.search(exact, points("Ω the"), method="filter_refine").collect()] == [(1, 7)]


def test_scopes_delete_what_they_wrote(spark):
    import os

    from strandsift.functions.durable import durable, scope

    path = lambda df: df.inputFiles()[0].removeprefix("file://")
    with scope():
        with scope(keep=1):
            first, last = path(durable(spark.range(3))), path(durable(spark.range(4)))
        assert not os.path.exists(first) and os.path.exists(last)
    assert not os.path.exists(last)
