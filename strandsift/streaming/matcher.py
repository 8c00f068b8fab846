"""Matching on streams: an online automaton per key, index upkeep per batch, windows and drift."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from strandsift.functions.patterns import Position
from strandsift.operators.index import Meta, build_codes

MATCH = "seq_id long, end_id long, end_ts timestamp, mismatches int"
STATE = "alive array<bigint>, ts array<timestamp>, ids array<bigint>, codes array<int>"


def accept_masks(positions: Sequence[Position]) -> tuple[dict[int, int], int]:
    """Bit masks of positions that accept each value, and those that accept any."""
    anything = sum(1 << i for i, own in enumerate(positions) if own is None)
    masks: dict[int, int] = {}
    for i, own in enumerate(positions):
        for v in own or ():
            masks[v] = masks.get(v, 0) | 1 << i
    return {v: m | anything for v, m in masks.items()}, anything


def advance(alive: list[int], accepted: int, full: int) -> list[int]:
    """One element further: alive[e] has bit i if the last i + 1 elements match with at most e replaced."""
    out = []
    for e in range(len(alive)):
        grown = (alive[e] << 1 | 1) & full
        out.append(grown & accepted | ((alive[e - 1] << 1 | 1) & full if e else 0))
    return out


def match_events(events: DataFrame, positions: Sequence[Position], k: int = 0, delay: str = "1 hour") -> DataFrame:
    """Matches in each key's elements in time order: seq_id, end_id, end_ts, mismatches.

    ``events``: streaming seq_id, ts (timestamp), event_id, value (0..255). Rows wait in state until the
    watermark passes them, then the automaton takes them in order of (ts, event_id); rows later than the
    watermark are dropped by it. State is k + 1 words of at most 63 positions and the rows still waiting.
    """
    m = len(positions)
    if m > 63:
        raise ValueError("the streaming automaton holds at most 63 positions")
    masks, anything = accept_masks(positions)
    full, last = (1 << m) - 1, 1 << (m - 1)

    def each(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        alive, ts, ids, codes = state.get if state.exists else ([0] * (k + 1), [], [], [])
        waiting = list(zip(map(pd.Timestamp, ts), ids, codes))
        for frame in frames:
            waiting += list(zip(frame["ts"].map(pd.Timestamp), frame["event_id"].tolist(), frame["value"].tolist()))
        mark = pd.Timestamp(state.getCurrentWatermarkMs(), unit="ms")
        waiting.sort()
        done = [x for x in waiting if x[0] <= mark]
        waiting = waiting[len(done) :]
        alive, out = list(alive), []
        for when, event, value in done:
            alive = advance(alive, masks.get(value, anything), full)
            least = next((e for e in range(k + 1) if alive[e] & last), None)
            if least is not None:
                out.append((key[0], event, when, least))
        state.update((alive, [w[0].to_pydatetime() for w in waiting], [w[1] for w in waiting], [w[2] for w in waiting]))
        if waiting:
            state.setTimeoutTimestamp(max(int(waiting[0][0].timestamp() * 1000), state.getCurrentWatermarkMs()) + 1)
        yield pd.DataFrame(out, columns=["seq_id", "end_id", "end_ts", "mismatches"])

    keyed = events.select("seq_id", "ts", "event_id", "value").withWatermark("ts", delay).groupBy("seq_id")
    return keyed.applyInPandasWithState(each, MATCH, STATE, "append", GroupStateTimeout.EventTimeTimeout)


def maintain_index(chunks: DataFrame, meta: Meta, path: str, checkpoint: str):
    """Codes of arriving chunks, appended; a batch that runs again overwrites its own folder."""

    def add(batch: DataFrame, number: int) -> None:
        build_codes(batch, meta).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return chunks.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def windowed_hits(hits: DataFrame, width: str = "1 day", slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """Matches per tumbling or sliding window of their end; works on streams and tables."""
    frame = hits.withWatermark("end_ts", delay) if hits.isStreaming else hits
    return frame.groupBy(F.window("end_ts", width, slide or width)).agg(F.count(F.lit(1)).alias("hits")).select(F.col("window.start").alias("start"), "hits")


def session_hits(hits: DataFrame, pause: str = "6 hours", delay: str = "1 hour") -> DataFrame:
    frame = hits.withWatermark("end_ts", delay) if hits.isStreaming else hits
    return frame.groupBy("seq_id", F.session_window("end_ts", pause)).agg(F.count(F.lit(1)).alias("hits")).select("seq_id", F.col("session_window.start").alias("start"), "hits")


def drift(events: DataFrame, cut: int, width: str = "1 day", delay: str = "1 hour") -> DataFrame:
    """Share of code 0 per window and whether it left 20-80 %."""
    frame = events.withWatermark("ts", delay) if events.isStreaming else events
    shares = frame.groupBy(F.window("ts", width)).agg(F.avg((F.col("value") <= cut).cast("double")).alias("share"))
    return shares.select(F.col("window.start").alias("start"), "share", (~F.col("share").between(0.2, 0.8)).alias("rebuild"))


def with_patterns(events: DataFrame, patterns: DataFrame) -> DataFrame:
    """Stream-static join: each event beside the patterns whose first value it is (a small table, checked by its caller)."""
    return events.join(F.broadcast(patterns), events["value"] == patterns["first_value"])
