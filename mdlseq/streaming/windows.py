"""Maximal windows and memberships over a stream of events."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

STATE = "events array<struct<tick:bigint,eid:bigint,symbol:string>>, waiting array<struct<tick:bigint,eid:bigint,symbol:string>>, epid bigint, seen bigint"
EPISODE = "seq_key string, epid long, start_tick long, stop_tick long, n_events int, symbols string, late boolean"
OPENED = "seq_key string, eid long, tick long, inside array<string>"


def read_events(spark: SparkSession, path: str, schema: T.StructType, max_files: int = 1, pattern: str = "*.parquet") -> DataFrame:
    """A file stream of the events files in a folder as (seq_key, eid, symbol, ts, tick); stamps get the session's zone,
    which event time needs."""
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).option("pathGlobFilter", pattern).parquet(path)
    ts = F.col("ts").cast("timestamp")
    return raw.select(F.col("user_id").cast("string").alias("seq_key"), F.col("event_id").alias("eid"), F.col("event_type").alias("symbol"), ts.alias("ts"), F.unix_micros(ts).alias("tick"))


def fold(window: list, arrived: list, span: int | None, cap: int | None) -> tuple[list, list]:
    """(closed windows, window now) after the events ``arrived`` in order."""
    closed = []
    for event in arrived:
        keep = 0
        grown = [*window, event]
        while (span is not None and grown[keep][0] < event[0] - span) or (cap is not None and len(grown) - keep > cap):
            keep += 1
        if keep:
            closed.append(window)
        window = grown[keep:]
    return closed, window


class _Key:
    """The state of one key: events of the open window, events that wait for the watermark, windows so far, and
    up to where events were taken."""

    def __init__(self, state: GroupState, grace: int):
        self.state, self.grace = state, grace
        self.window, self.waiting, self.epid, self.seen = ([tuple(e) for e in state.get[0]], [tuple(e) for e in state.get[1]], *state.get[2:]) if state.exists else ([], [], 0, -(2**62))

    def arrive(self, frames: Iterator[pd.DataFrame]) -> tuple[list, list]:
        """(events ready in order, late ones); the others wait.  Spark's watermark is ``grace`` behind ours, so
        events that miss ours by less still come here and can be put aside."""
        for frame in frames:
            self.waiting += list(zip(frame["tick"].tolist(), frame["eid"].tolist(), frame["symbol"].tolist(), strict=True))
        before = self.seen
        mark = self.state.getCurrentWatermarkMs() * 1000
        self.mark = mark + self.grace if mark else 0
        late = sorted(e for e in self.waiting if e[0] <= before)
        ready = sorted(e for e in self.waiting if before < e[0] <= self.mark)
        self.waiting = [e for e in self.waiting if e[0] > max(self.mark, before)]
        self.seen = max(before, self.mark) if self.mark else before
        return ready, late

    def keep(self, span: int | None) -> None:
        self.state.update((self.window, self.waiting, self.epid, self.seen))
        if self.window or self.waiting:
            wake = min([e[0] for e in self.waiting] + ([self.window[0][0] + (span or 0) + 1000] if self.window else [])) - self.grace
            self.state.setTimeoutTimestamp(max(wake // 1000 + 1, self.state.getCurrentWatermarkMs() + 1))


def stream_episodes(ev: DataFrame, span: int | None, cap: int | None = None, delay: str = "0 seconds", grace_s: int = 0) -> DataFrame:
    """The windows of a stream, as they close.

    Events wait in the state until the watermark has passed them and are then taken in (tick, eid) order.  A
    window that no admissible event can lengthen any more is flushed by an event-time timeout.  Events that
    come after the watermark has passed them, by up to ``grace_s`` seconds, give a row of their own with
    ``late`` (their symbol, no ``epid``); beyond that Spark drops them and counts them in its progress.
    """

    def of_key(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        own = _Key(state, grace_s * 1_000_000)
        ready, late = own.arrive(frames)
        closed, own.window = fold(own.window, ready, span, cap)
        if state.hasTimedOut and not own.waiting and own.window and span is not None and own.mark > own.window[0][0] + span:
            closed, own.window = [*closed, own.window], []
        rows = [(key[0], None, t, t, 1, s, True) for t, _, s in late]
        for one in closed:
            own.epid += 1
            rows.append((key[0], own.epid, one[0][0], one[-1][0], len(one), ",".join(sorted({e[2] for e in one})), False))
        own.keep(span)
        out = pd.DataFrame(rows, columns=["seq_key", "epid", "start_tick", "stop_tick", "n_events", "symbols", "late"])
        yield out.astype({"epid": "Int64"})

    marked = _marked(ev, delay, grace_s)
    return marked.groupBy("seq_key").applyInPandasWithState(of_key, EPISODE, STATE, "append", GroupStateTimeout.EventTimeTimeout)


def _marked(ev: DataFrame, delay: str, grace_s: int) -> DataFrame:
    if not grace_s:
        return ev.withWatermark("ts", delay)
    number, unit = delay.split()
    seconds = int(number) * {"second": 1, "minute": 60, "hour": 3600, "day": 86_400}[unit.rstrip("s")]
    return ev.withWatermark("ts", f"{seconds + grace_s} seconds")


def stream_open_windows(ev: DataFrame, span: int | None, cap: int | None = None, delay: str = "0 seconds") -> DataFrame:
    """(seq_key, eid, tick, inside): what the window of a key holds once each event is in it, on-line; events
    are taken in (tick, eid) order as the watermark passes them."""

    def of_key(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        own = _Key(state, 0)
        ready, _ = own.arrive(frames)
        rows = []
        for event in ready:
            _, own.window = fold(own.window, [event], span, cap)
            rows.append((key[0], event[1], event[0], sorted({e[2] for e in own.window})))
        own.keep(span)
        yield pd.DataFrame(rows, columns=["seq_key", "eid", "tick", "inside"])

    return ev.withWatermark("ts", delay).groupBy("seq_key").applyInPandasWithState(of_key, OPENED, STATE, "append", GroupStateTimeout.EventTimeTimeout)


def stream_membership(opened: DataFrame, stats: DataFrame) -> DataFrame:
    """(seq_key, eid, tick, symbols, p): at every event of a stream the probability that the open window will
    come to hold each pattern of the key.

    ``stats`` are the static counts of ``membership.subset_counts``: a window meets the part of a pattern that
    it shares with it, by a stream-static join on key and pattern, and the part's count gives the probability.
    """
    known = stats.select("seq_key", F.col("symbols").alias("pattern"), "part", "cnt", "n_occ")
    met = opened.join(known, "seq_key").where(F.col("part") == F.array_sort(F.array_intersect("pattern", "inside")))
    p = F.when(F.size("part") == F.size("pattern"), 1.0).otherwise(F.col("n_occ") / F.col("cnt"))
    return met.select("seq_key", "eid", "tick", F.col("pattern").alias("symbols"), p.alias("p"))


def symbol_counts(ev: DataFrame, width: str, slide: str | None = None, delay: str = "1 day") -> DataFrame:
    """Symbols in tumbling or sliding windows of the clock."""
    return ev.withWatermark("ts", delay).groupBy(F.window("ts", width, slide or width), "symbol").agg(F.count(F.lit(1)).alias("n"))


def sessions(ev: DataFrame, gap: str, delay: str = "1 day") -> DataFrame:
    """Sessions of each key that end after ``gap`` without an event."""
    return ev.withWatermark("ts", delay).groupBy(F.session_window("ts", gap), "seq_key").agg(F.count(F.lit(1)).alias("n"))


def deduplicated(ev: DataFrame, delay: str = "1 day") -> DataFrame:
    return ev.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["eid"])


def followed_by(ev: DataFrame, other: DataFrame, within: str, delay: str = "1 day") -> DataFrame:
    """(seq_key, eid, later): events of one stream with those of another that come after them ``within`` a time,
    key by key; both sides' state ends with the watermark."""
    left = ev.withWatermark("ts", delay).select("seq_key", "eid", F.col("ts").alias("at"))
    right = other.withWatermark("ts", delay).select(F.col("seq_key").alias("key"), F.col("eid").alias("later"), "ts")
    rule = (F.col("seq_key") == F.col("key")) & (F.col("ts") > F.col("at")) & (F.col("ts") <= F.col("at") + F.expr(f"INTERVAL {within}"))
    return left.join(right, rule).select("seq_key", "eid", "later")


def run_to_folder(df: DataFrame, folder: str, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there and returns what it gave, from Parquet under ``folder``.

    Every micro-batch is written under its own number, so one that is run again after a failure writes the
    same folder again; in complete mode the last batch is the result.  Calling this again with the same folder
    goes on from the stream's checkpoint.
    """

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/rows/batch_id={number}")

    query = df.writeStream.foreachBatch(write).outputMode(mode).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    spark = df.sparkSession
    out = spark.read.schema(T.StructType([*df.schema.fields, T.StructField("batch_id", T.LongType())])).parquet(f"{folder}/rows")
    if mode == "complete":
        out = out.where(F.col("batch_id") == out.agg(F.max("batch_id")).first()[0])
    return out.drop("batch_id")
