from strandsift.operators import search
from strandsift.plans import calibrate, chunks, cost


def test_constants_are_usable(spark):
    payload = bytearray(range(1, 51)) * 200
    sequences = spark.createDataFrame([(1, len(payload), payload)], "seq_id long, seq_len long, payload binary")
    ix = search.build(chunks.chunk_sequences(sequences, 1024, 64), 8, 1, None, 1024, 64)
    found = calibrate.calibrate(ix, list(range(1, 33)), (2, 8))
    assert found.fetch > 0 and found.loop > 0 and found.state >= 0
    assert cost.direct_cycles(16, 1e6, 0, found) > 0 and cost.total_cycles(16, 1, 1e6, None, 0, 0, found) > 0
