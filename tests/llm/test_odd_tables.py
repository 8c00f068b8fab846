"""Every query on tables of odd rows: nulls everywhere, empty, long and repeated texts, clashing columns, no rows."""

import pytest

import corpus_pipeline
from strandsift.llm import registry

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
SPECS = {
    "documents": DOCS + ", id long, node long, key long, size long, hit_id long, gone_id long, repeat_id int, mix_taken int, score double, start long, grade int",
    "labels": "doc_id long, quality int, toxic int, grade int, y int, text string",
    "benchmark": "item_id long, text string, doc_id long",
    "embeddings": "vec_id long, embedding array<float>, label int, v int, cell int",
    "pages": "page_id long, url string, html string, host int, path int, text string",
    "conversations": "conv_id long, turn long, role string, text string, level int, turns int",
}


def write(spark, path, rows):
    for name, schema in SPECS.items():
        width = len(schema.split(","))
        own = [tuple(r) + (None,) * (width - len(r)) for r in rows.get(name, [])]
        spark.createDataFrame(own, schema).write.parquet(f"{path}/{name}.parquet")
    return str(path)


@pytest.fixture(scope="module")
def odd(spark, tmp_path_factory):
    long_text = " ".join(f"w{i % 997}" for i in range(60_000))
    texts = [None, "", " \t\n", "a", "a", "é ü 12 !?", long_text, long_text, "the cat sat on the mat " * 8, "%%% $$$ " * 30, "idiot " * 20, "x" * 100_000]
    docs = [(i, t, "en" if i % 3 else None, None if i % 4 == 0 else f"s{i % 2}", None) for i, t in enumerate(texts)]
    docs += [docs[8], docs[8], (None, "the cat sat on the mat " * 8, None, None, None), (None, None, None, None, None), (3, "other text of the same id", "fr", "s1", 5)]
    return write(spark, tmp_path_factory.mktemp("odd"), {
        "documents": docs,
        "labels": [(8, 1, 0), (8, 0, 1), (9, 0, None), (10, 1, 1), (None, 1, 1), (77, 1, 0), (6, None, None)],
        "benchmark": [(0, None), (1, ""), (2, "the cat sat on the mat the cat sat on the mat the cat"), (2, "w1 w2 w3"), (None, "a")],
        "embeddings": [(0, [1.0] * 4), (0, [1.0] * 4), (50, None), (100, [None] * 4), (None, [1.0] * 4), (150, [0.0] * 4), (1, [1.0] * 4), (2, [2.0] * 3), (200, [])],
        "pages": [(0, None, None), (1, "", ""), (2, "http://h/a", "<p>x"), (2, "http://h/a", "<p>x"), (None, "::", "<<>>"), (3, "http://h/b", "y" * 50_000)],
        "conversations": [(0, None, None, None), (0, 1, "user", "x"), (0, 1, "user", "x"), (None, 0, "assistant", "<|end|>"), (1, 0, "", "t" * 50_000)],
    })


@pytest.mark.parametrize("name", sorted(registry.queries()))
def test_odd_rows(spark, odd, name):
    out = registry.queries()[name](spark, odd)
    rows = out.collect()
    if name.split("_")[0] in ("op1", "op3", "op4", "op5", "op7", "op8"):
        assert len(rows) == 17


@pytest.mark.parametrize("name", sorted(registry.queries()))
def test_no_rows(spark, tmp_path, name):
    out = registry.queries()[name](spark, write(spark, tmp_path / "none", {})).collect()
    assert len(out) == (name == "op9_chat_format")


def test_pipeline_on_odd_and_empty_tables(spark, odd, tmp_path):
    ids = [r["doc_id"] for r in corpus_pipeline.run(spark, odd).collect()]
    assert 9 not in ids
    assert corpus_pipeline.run(spark, write(spark, tmp_path / "none", {})).count() == 0
