import datetime
import random

from pyspark.sql import functions as F

from strandsift.functions.patterns import text
from strandsift.operators.index import Meta, build_codes
from strandsift.plans import chunks
from strandsift.streaming import matcher

SCHEMA = "seq_id long, ts timestamp, event_id long, value int"


def test_stream_equals_batch_with_rows_out_of_order(spark, tmp_path):
    rng = random.Random(1)
    begin = datetime.datetime(2024, 1, 1)
    rows = [(u, begin + datetime.timedelta(minutes=10 * i + u), 1000 * u + i, ord(rng.choice("abc"))) for u in (1, 2) for i in range(60)]
    pattern = text("abc", 1).only
    want = []
    for u in (1, 2):
        own = [r for r in rows if r[0] == u]
        for i in range(len(own) - 2):
            wrong = sum(own[i + j][3] != c for j, c in enumerate(b"abc"))
            if wrong <= 1:
                want.append((u, own[i + 2][2], wrong))
    parts = [rows[i::4] for i in range(4)]
    ordered = sorted(rows, key=lambda r: r[1])
    size = len(ordered) // 6
    files = [ordered[i * size : (i + 1) * size] for i in range(6)]
    files[1].append(files[0].pop())  # a row that comes one file late
    files.append([(9, begin + datetime.timedelta(days=30), 1, 0)])  # moves the watermark past the rest
    files.append([(9, begin + datetime.timedelta(days=31), 2, 0)])
    del parts
    for i, part in enumerate(files):
        spark.createDataFrame(part, SCHEMA).coalesce(1).write.parquet(str(tmp_path / "in" / f"f{i}"))
    import os
    import shutil
    flat = tmp_path / "flat"
    flat.mkdir()
    for i in range(len(files)):
        (src,) = [f for f in os.listdir(tmp_path / "in" / f"f{i}") if f.endswith(".parquet")]
        shutil.copy(tmp_path / "in" / f"f{i}" / src, flat / f"p{i}.parquet")
        os.utime(flat / f"p{i}.parquet", (1_700_000_000 + i, 1_700_000_000 + i))
    stream = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).parquet(str(flat))
    hits = matcher.match_events(stream, pattern, 1, "1 hour")
    run = hits.writeStream.format("memory").queryName("found").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).outputMode("append").start()
    run.awaitTermination(120)
    got = sorted((r["seq_id"], r["end_id"], r["mismatches"]) for r in spark.table("found").collect())
    assert got == sorted(want)


def test_automaton_steps():
    masks, anything = matcher.accept_masks([frozenset(b"a"), None, frozenset(b"bc")])
    assert anything == 2 and masks[97] == 3 and masks[98] == 6
    alive = [0, 0]
    for c in b"azb":
        alive = matcher.advance(alive, masks.get(c, anything), 7)
    assert alive[0] & 4


def test_index_grows_with_the_stream(spark, tmp_path):
    sequences = spark.createDataFrame([(i, 5, bytearray(b"abcde")) for i in range(3)], "seq_id long, seq_len long, payload binary")
    cut = chunks.chunk_sequences(sequences, 64, 0)
    cut.write.parquet(str(tmp_path / "in"))
    meta = Meta(8, 1, (98,), 64, 0)
    stream = spark.readStream.schema(cut.schema).parquet(str(tmp_path / "in"))
    matcher.maintain_index(stream, meta, str(tmp_path / "codes"), str(tmp_path / "cp")).awaitTermination(60)
    got = spark.read.parquet(str(tmp_path / "codes")).drop("batch")
    assert sorted(map(str, got.select("seq_id", "plane0").collect())) == sorted(map(str, build_codes(cut, meta).select("seq_id", "plane0").collect()))


def test_windows_sessions_and_drift_on_tables(spark):
    t = datetime.datetime(2024, 1, 1)
    hits = spark.createDataFrame([(1, t), (1, t + datetime.timedelta(hours=1)), (1, t + datetime.timedelta(hours=30)), (2, t)], "seq_id long, end_ts timestamp")
    assert sorted(r["hits"] for r in matcher.windowed_hits(hits).collect()) == [1, 3]
    assert sorted(r["hits"] for r in matcher.session_hits(hits).collect()) == [1, 1, 2]
    events = spark.createDataFrame([(t, 1)] * 9 + [(t, 200)], "ts timestamp, value int")
    row = matcher.drift(events, 100).first()
    assert row["share"] == 0.9 and row["rebuild"]
    assert matcher.with_patterns(events, spark.createDataFrame([(1, "x")], "first_value int, name string")).where(F.col("name") == "x").count() == 9
