"""Queries over streams: windows, memberships, counts, sessions, joins, and formats that events come and go in."""

from __future__ import annotations

from pyspark.sql import functions as F

from mdlseq.functions.single import DAY
from mdlseq.operators import candidates, membership
from mdlseq.plans import sql
from mdlseq.plans.core_queries import SIX, _sets
from mdlseq.plans.lineage import new_folder, settled
from mdlseq.plans.registry import query
from mdlseq.sources import sequences
from mdlseq.streaming import windows as streams

#: What is surely settled a day before the end of the stream.
_EDGE = f"(SELECT max(epoch_us(ts)) - {DAY} FROM events)"


def _stream(spark, d):
    return streams.read_events(spark, d, spark.read.parquet(f"{d}/events.parquet").schema, pattern="events.parquet")


def _run(spark, df, mode="append"):
    return streams.run_to_folder(df, new_folder(spark, "stream"), mode)


def _end(spark, d) -> int:
    return (spark.read.parquet(f"{d}/events.parquet").agg(F.max(F.unix_micros(F.col("ts").cast("timestamp")))).first()[0] or 0) - DAY


@query(
    "stream_windows_s1",
    f"""WITH {sql.closed('s1', SIX)} SELECT w.seq_key, w.epid, w.start_tick, w.stop_tick, CAST(w.last_pos - w.first_pos + 1 AS INTEGER) AS n_events, {sql.names('e.mask')} AS symbols
FROM win w JOIN ep e ON e.seq_key = w.seq_key AND e.epid = w.epid WHERE w.stop_tick <= {_EDGE} AND w.last_pos < (SELECT max(pos) FROM ev v WHERE v.seq_key = w.seq_key AND v.tick <= {_EDGE})""",
)
def _stream_windows(spark, d):
    """Windows that are surely closed a day before the end of the stream."""
    out = _run(spark, streams.stream_episodes(_stream(spark, d), SIX)).where("NOT late").drop("late")
    end = _end(spark, d)
    edges = sequences.s1(spark, d).where(F.col("tick") <= end).groupBy("seq_key").agg(F.max("tick").alias("edge"))
    return out.join(edges, "seq_key").where((F.col("stop_tick") <= end) & (F.col("stop_tick") < F.col("edge"))).drop("edge")


@query(
    "stream_membership_s1",
    f"""WITH {sql.closed('s1', SIX)}, opened AS (SELECT f.seq_key, f.eid, f.tick, (SELECT CAST(sum(DISTINCT s.bit) AS BIGINT) FROM ev e JOIN sym s USING (symbol) WHERE e.seq_key = f.seq_key AND e.pos BETWEEN f.lft AND f.pos) AS w
  FROM framed f WHERE f.tick <= {_EDGE}), asked AS (SELECT DISTINCT o.seq_key, o.w, c.x FROM opened o JOIN cand c USING (seq_key) WHERE bit_count(c.x) > 1),
p AS (SELECT seq_key, w, x, CASE WHEN w & x = x THEN 1.0 ELSE (SELECT CAST(sum(c) AS DOUBLE) FROM distinct_sets s WHERE s.seq_key = a.seq_key AND s.mask & a.x = a.x)
  / (SELECT sum(c) FROM distinct_sets s WHERE s.seq_key = a.seq_key AND s.mask & (a.x & a.w) = (a.x & a.w)) END AS p FROM asked a)
SELECT o.seq_key, o.eid, {sql.names('p.x')} AS symbols, round(p.p, 6) AS p FROM opened o JOIN p ON p.seq_key = o.seq_key AND p.w = o.w""",
)
def _stream_membership(spark, d):
    """At every event up to a day before the end: the chance of every closed pattern of two or more symbols."""
    ep = settled(_sets("s1", spark, d))
    patterns = candidates.intersection_closure(ep).where(F.size("symbols") > 1)
    stats = settled(membership.subset_counts(patterns, candidates.initial_candidates(ep)))
    out = _run(spark, streams.stream_membership(streams.stream_open_windows(_stream(spark, d), SIX), stats)).where(F.col("tick") <= _end(spark, d))
    return out.select("seq_key", "eid", F.array_join("symbols", ",").alias("symbols"), F.round("p", 6).alias("p"))


def _clock(df):
    return df.select(F.date_format("window.start", "yyyy-MM-dd HH:mm").alias("start"), "symbol", "n")


query("stream_counts_s1", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M') AS start, event_type AS symbol, count(*) AS n FROM events GROUP BY ALL")(
    lambda spark, d: _clock(_run(spark, streams.symbol_counts(_stream(spark, d), "1 day"), "complete"))
)
query(
    "stream_sliding_counts_s1",
    "SELECT strftime(date_trunc('day', ts) + INTERVAL 12 HOUR * k, '%Y-%m-%d %H:%M') AS start, event_type AS symbol, count(*) AS n FROM events, (SELECT unnest([-1, 0, 1]) AS k) WHERE ts >= date_trunc('day', ts) + INTERVAL 12 HOUR * k AND ts < date_trunc('day', ts) + INTERVAL 12 HOUR * k + INTERVAL 1 DAY GROUP BY ALL",
)(lambda spark, d: _clock(_run(spark, streams.symbol_counts(_stream(spark, d), "1 day", "12 hours"), "complete")))
@query(
    "stream_sessions_s1",
    f"""SELECT seq_key, min(tick) AS start_tick, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY seq_key ORDER BY tick, eid) AS session
  FROM (SELECT *, CASE WHEN tick - lag(tick) OVER (PARTITION BY seq_key ORDER BY tick, eid) < {SIX} THEN 0 ELSE 1 END AS fresh FROM ({sql.SEQUENCES['s1']}))) GROUP BY seq_key, session HAVING max(tick) + {SIX} < {_EDGE}""",
)
def _stream_sessions(spark, d):
    """Sessions that end a day before the end of the stream or earlier."""
    out = _run(spark, streams.sessions(_stream(spark, d), "6 hours", "0 seconds"))
    rows = out.select("seq_key", F.unix_micros("session_window.start").alias("start_tick"), "n", F.unix_micros("session_window.end").alias("end"))
    return rows.where(F.col("end") < _end(spark, d)).drop("end")


query("stream_distinct_s1", "SELECT event_type AS symbol, count(DISTINCT event_id) AS n FROM events GROUP BY ALL")(
    lambda spark, d: _run(spark, streams.deduplicated(_stream(spark, d).unionByName(_stream(spark, d)), "40 days")).groupBy("symbol").agg(F.count(F.lit(1)).alias("n"))
)


@query("stream_static_join_s1", "SELECT event_id AS eid, CASE WHEN event_type IN ('view', 'click') THEN 'browse' WHEN event_type IN ('signup', 'purchase') THEN 'commit' ELSE 'fault' END AS class FROM events")
def _stream_static(spark, d):
    classes = spark.createDataFrame(list(sequences.EVENT_CLASSES.items()), "symbol string, class string")
    return _run(spark, _stream(spark, d).join(F.broadcast(classes), "symbol").select("eid", "class"))


query(
    "stream_followed_s1",
    "SELECT CAST(a.user_id AS VARCHAR) AS seq_key, a.event_id AS eid, b.event_id AS later FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR",
)(lambda spark, d: _run(spark, streams.followed_by(_stream(spark, d).where("symbol = 'view'"), _stream(spark, d).where("symbol = 'purchase'"), "2 HOURS")))


@query("formats_s1", "SELECT f AS format, count(*) AS n, count(DISTINCT event_type) AS symbols, CAST(sum(event_id) AS BIGINT) AS ids FROM events, (SELECT unnest(['csv', 'json', 'orc', 'parquet', 'text']) AS f) GROUP BY f")
def _formats(spark, d):
    """The sequence written in each format, partitioned by symbol where the format has columns, and read again."""
    ev = sequences.s1(spark, d).select("seq_key", "eid", "symbol", "tick")
    folder, out = new_folder(spark, "formats"), None
    for name in ("csv", "json", "orc", "parquet", "text"):
        at = f"{folder}/{name}"
        if name == "text":
            ev.select(F.to_json(F.struct("*")).alias("value")).write.text(at)
            back = spark.read.text(at).select(F.from_json("value", "seq_key string, eid long, symbol string, tick long").alias("e")).select("e.*")
        else:
            ev.write.partitionBy("symbol").format(name).save(at)
            back = spark.read.schema("seq_key string, eid long, tick long, symbol string").format(name).load(at)
        row = back.agg(F.lit(name).alias("format"), F.count(F.lit(1)).alias("n"), F.count_distinct("symbol").alias("symbols"), F.sum("eid").alias("ids"))
        out = row if out is None else out.union(row)
    return out


@query("bucketed_table_s1", "SELECT CAST(user_id AS VARCHAR) AS seq_key, count(*) AS n FROM events GROUP BY ALL")
def _bucketed(spark, d):
    """A table of buckets by key: counting keys needs no shuffle of its rows."""
    name = "mdlseq_" + new_folder(spark, "t").rpartition("-")[2]
    sequences.s1(spark, d).select("seq_key", "eid", "symbol", "tick").write.bucketBy(8, "seq_key").sortBy("seq_key", "tick").saveAsTable(name)
    return spark.table(name).groupBy("seq_key").agg(F.count(F.lit(1)).alias("n"))
