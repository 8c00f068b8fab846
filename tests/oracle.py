"""Comparison of a query's rows with what DuckDB makes of its SQL."""

import os

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def same_rows(spark, sf_dir, query, sql):
    import duckdb

    con = duckdb.connect()
    for name in TABLES:
        if os.path.exists(f"{sf_dir}/{name}.parquet"):
            con.sql(f"CREATE VIEW {name} AS SELECT * FROM '{sf_dir}/{name}.parquet'")
    frame = query(spark, sf_dir)
    columns = sorted(frame.columns)
    want = con.sql(sql)
    assert sorted(want.columns) == columns
    plain = lambda v: float(v) if isinstance(v, float) else v
    got = sorted((tuple(map(plain, r)) for r in frame.select(columns).collect()), key=repr)
    expected = sorted((tuple(map(plain, r)) for r in want.select(*columns).fetchall()), key=repr)
    assert got == expected
