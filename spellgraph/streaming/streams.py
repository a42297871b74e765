"""Streaming front ends: reads against a static graph, pattern states per user, windowed scores."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from spellgraph.functions.alphabet import EVENT_CODES, coded
from spellgraph.operators import alignment
from spellgraph.schema import SequenceGraph


def align_stream(g: SequenceGraph, reads: DataFrame, **options) -> DataFrame:
    """Best score and end of every read of a stream (read_id, seq); stateless, the graph is broadcast. Rows keep no order."""
    return alignment.align_best(g, reads, sort=False, **options)


def user_matches(events: DataFrame, pattern: str, watermark: str = "10 minutes") -> DataFrame:
    """(user_id, n) so far: occurrences of a pattern of event codes (at most 62) in each user's events in time order.

    The state of a user is one automaton word, the last time, and the count. Events of a batch are sorted by time and id before they
    move the state; those older than the watermark are dropped. Output in update mode, a row when a user's count grows.
    """
    masks: dict[str, int] = {}
    for k, ch in enumerate(pattern):
        masks[ch] = masks.get(ch, 0) | 1 << k
    last = 1 << (len(pattern) - 1)

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        word, n = state.get if state.exists else (0, 0)
        before = n
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        for ch in rows["code"]:
            word = ((word << 1) | 1) & masks.get(ch, 0)
            n += bool(word & last)
        state.update((word, n))
        if n > before:
            yield pd.DataFrame({"user_id": [key[0]], "n": [n]})

    e = events.withWatermark("ts", watermark).select("user_id", "event_id", "ts", coded(F.col("event_type"), EVENT_CODES).alias("code"))
    return e.groupBy("user_id").applyInPandasWithState(update, "user_id long, n long", "word long, n long", "update", GroupStateTimeout.NoTimeout)


def ordered_matches(events: DataFrame, pattern: str, watermark: str = "10 minutes") -> DataFrame:
    """user_matches() for streams whose events come late: those of a user wait in the state until the watermark has passed them, and
    then move it in order of time and id, whatever batches they came in. Events behind the watermark are dropped; the last ones of a
    stream that ends stay waiting, as no later event moves the watermark over them.
    """
    masks: dict[str, int] = {}
    for k, ch in enumerate(pattern):
        masks[ch] = masks.get(ch, 0) | 1 << k
    last = 1 << (len(pattern) - 1)

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        word, n, times, ids, codes = state.get if state.exists else (0, 0, [], [], [])
        passed, before = state.getCurrentWatermarkMs(), n
        held = list(zip(times, ids, codes))
        if not state.hasTimedOut:
            for rows in batches:
                held += zip((rows["ts"].astype("int64") // {"ns": 1000, "us": 1}[rows["ts"].dt.unit]).tolist(), rows["event_id"].tolist(), rows["code"].tolist())
        held.sort(key=lambda x: x[:2])
        due = [x for x in held if x[0] // 1000 < passed]
        for _, _, ch in due:
            word = ((word << 1) | 1) & masks.get(ch, 0)
            n += bool(word & last)
        held = held[len(due) :]
        state.update((word, n, [x[0] for x in held], [x[1] for x in held], [x[2] for x in held]))
        if held:
            state.setTimeoutTimestamp(max(held[0][0] // 1000, passed) + 1)
        if n > before:
            yield pd.DataFrame({"user_id": [key[0]], "n": [n]})

    e = events.withWatermark("ts", watermark).select("user_id", "event_id", "ts", coded(F.col("event_type"), EVENT_CODES).alias("code"))
    schema = "word long, n long, times array<long>, ids array<long>, codes array<string>"
    return e.groupBy("user_id").applyInPandasWithState(update, "user_id long, n long", schema, "update", GroupStateTimeout.EventTimeTimeout)


def once(reads: DataFrame, time: str = "ts", watermark: str = "10 minutes") -> DataFrame:
    """A stream of reads (read_id, seq and a time) without repetitions of a read_id that come within the watermark."""
    return reads.withWatermark(time, watermark).dropDuplicatesWithinWatermark(["read_id"])


def window_scores(scored: DataFrame, width: str = "1 day", watermark: str = "10 minutes", streaming: bool = True, slide: str | None = None, gap: str | None = None) -> DataFrame:
    """Windows over scored reads (ts, score), tumbling, sliding (slide) or sessions (gap): reads, matches and the mean score."""
    s = scored.withWatermark("ts", watermark) if streaming else scored
    w = F.session_window("ts", gap) if gap else F.window("ts", width, slide) if slide else F.window("ts", width)
    return s.groupBy(w.alias("w")).agg(F.count("*").alias("n"), F.sum((F.col("score") == 0).cast("long")).alias("n_exact"), F.round(F.avg("score"), 6).alias("mean_score"))


def run_all(stream: DataFrame, name: str, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Drives a stream over what is there now into a memory table, and returns that."""
    spark = stream.sparkSession
    writer = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    if checkpoint:
        writer = writer.option("checkpointLocation", checkpoint)
    q = writer.start()
    q.awaitTermination()
    if q.exception():
        raise RuntimeError(str(q.exception()))
    return spark.table(name)
