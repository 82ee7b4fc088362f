"""Step 1: fold an event sequence into overlapping maximal windows.

Let ``left(i)`` be the first event that is still in the window once event i is in it.  ``left`` never falls,
so a run [left(i), i] is maximal exactly if the next event pushes something out, or if i is the last event.
That is a minimum over a range frame and a look at the next row: one exchange and one sort for each key.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

MINUTE = 60_000_000
HOUR, DAY = 60 * MINUTE, 24 * 60 * MINUTE


def with_positions(ev: DataFrame) -> DataFrame:
    """``pos``, from 1, in the order of (tick, eid) inside each key."""
    return ev.withColumn("pos", F.row_number().over(Window.partitionBy("seq_key").orderBy("tick", "eid")).cast("long"))


def exact_positions(ev: DataFrame, bucket: int) -> DataFrame:
    """The same positions where one key holds most of the stream: rows are numbered in time buckets of
    ``bucket`` ticks, and the counts of the earlier buckets are added."""
    cut = ev.withColumn("bucket", F.floor(F.col("tick") / bucket))
    inside = F.row_number().over(Window.partitionBy("seq_key", "bucket").orderBy("tick", "eid"))
    before = F.coalesce(F.sum("n").over(Window.partitionBy("seq_key").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    counts = cut.groupBy("seq_key", "bucket").agg(F.count(F.lit(1)).alias("n")).withColumn("before", before)
    rows = cut.withColumn("rn", inside).join(counts.select("seq_key", "bucket", "before"), ["seq_key", "bucket"])
    return rows.withColumn("pos", F.col("rn") + F.col("before")).drop("rn", "before", "bucket")


def check_order(ev: DataFrame) -> DataFrame:
    """Events, in arrival order (eid), whose stamp is before that of the event before them."""
    last = F.lag("tick").over(Window.partitionBy("seq_key").orderBy("eid"))
    return ev.withColumn("before", last).where(F.col("tick") < F.col("before")).withColumn("late_by", F.col("before") - F.col("tick"))


def gap_sessions(ev: DataFrame, gap: int) -> DataFrame:
    """Sessions cut where two events are more than ``gap`` ticks apart, for comparison with windows."""
    order = Window.partitionBy("seq_key").orderBy("tick", "eid")
    fresh = (F.col("tick") - F.lag("tick").over(order) > gap).cast("int")
    cut = ev.withColumn("_fresh", F.coalesce(fresh, F.lit(0))).withColumn("session", F.sum("_fresh").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    return cut.groupBy("seq_key", "session").agg(F.min("tick").alias("start_tick"), F.max("tick").alias("stop_tick"), F.count(F.lit(1)).alias("n_events"))


def _frames(ev: DataFrame, span: int | None, cap: int | None) -> DataFrame:
    """Each event with ``pos``, ``left`` and ``start_tick``, the window once the event is in it."""
    key, order = Window.partitionBy("seq_key"), Window.partitionBy("seq_key").orderBy("tick", "eid")
    rows = with_positions(ev)
    left, start = [F.lit(1).cast("long")], [F.min("tick").over(key)]
    if span is not None:
        reach = key.orderBy("tick").rangeBetween(-span, 0)
        left.append(F.min("pos").over(reach))
        start.append(F.min("tick").over(reach))
    if cap is not None:
        left.append(F.col("pos") - (cap - 1))
        start.append(F.lag("tick", cap - 1).over(order))
    most = lambda parts: F.greatest(*parts) if len(parts) > 1 else parts[0]
    return rows.withColumns({"left": most(left), "start_tick": most(start)})


def maximal_episodes(ev: DataFrame, span: int | None, cap: int | None = None) -> DataFrame:
    """(seq_key, epid, first_pos, last_pos, start_tick, stop_tick): the maximal windows of at most ``span``
    ticks (inclusive) and ``cap`` events; None is no bound.  ``epid`` counts from 1 inside a key."""
    order = Window.partitionBy("seq_key").orderBy("tick", "eid")
    rows = _frames(ev, span, cap).withColumn("_next", F.lead("left").over(order))
    ends = rows.where(F.col("_next").isNull() | (F.col("_next") > F.col("left")))
    epid = F.row_number().over(Window.partitionBy("seq_key").orderBy("pos")).cast("long")
    return ends.select("seq_key", epid.alias("epid"), F.col("left").alias("first_pos"), F.col("pos").alias("last_pos"), "start_tick", F.col("tick").alias("stop_tick"))


def _dealt(ev: DataFrame, span: int | None, cap: int | None, bucket: int) -> DataFrame:
    """Events with exact positions, copied into the buckets that must see them: ``home`` is an event's own
    bucket, and a bucket also holds what follows it within the span (or the capacity).  ``_before`` is the
    tick of the last event before the bucket."""
    rows = exact_positions(ev, bucket)
    axis, reach = ("tick", span) if span is not None else ("pos", (cap or 1) - 1)
    if bucket < reach:
        raise ValueError("a bucket must not be shorter than the span or the capacity")
    rows = rows.withColumn("home", F.floor(F.col(axis) / bucket))
    edges = rows.groupBy("seq_key", "home").agg(F.max("tick").alias("_last"))
    before = F.lag("_last").over(Window.partitionBy("seq_key").orderBy("home"))
    edges = edges.select("seq_key", F.col("home").alias("bucket"), before.alias("_before"))
    spread = rows.withColumn("bucket", F.explode(F.array_distinct(F.array(F.floor((F.col(axis) - reach) / bucket), "home"))))
    return spread.join(edges, ["seq_key", "bucket"])


def _heads(rows: DataFrame, by: list[str], span: int | None, cap: int | None, extra: dict) -> DataFrame:
    """Maximal windows at their first events.

    ``right`` is the last place that the window from an event reaches; the window is maximal if the one from
    the event before does not reach as far.  Both frames, and any of ``extra``, run over one order, latest
    event first.
    """
    part = Window.partitionBy(*by)
    order, reach = part.orderBy(F.desc("tick"), F.desc("eid")), part.orderBy(F.desc("tick"))
    if span is not None:
        right, stop = F.max("pos").over(reach.rangeBetween(-span, 0)), F.max("tick").over(reach.rangeBetween(-span, 0))
    else:
        right, stop = F.max("pos").over(part), F.max("tick").over(part)
    rows = rows.withColumns({"_right": right, "_stop": stop, "_prev": F.lead("tick").over(order)} | {n: f.over(order.rowsBetween(Window.unboundedPreceding, 0)) for n, f in extra.items()})
    if cap is not None:
        at_cap = F.lag("tick", cap - 1).over(order) if cap > 1 else F.col("tick")
        rows = rows.withColumn("_at_cap", at_cap)
        short = F.col("_right") > F.col("pos") + (cap - 1)
        rows = rows.withColumns({"_stop": F.when(short, F.col("_at_cap")).otherwise(F.col("_stop")), "_right": F.when(short, F.col("pos") + (cap - 1)).otherwise(F.col("_right"))})
    prev = F.coalesce("_prev", "_before") if "_before" in rows.columns else F.col("_prev")
    longer = prev.isNull()
    if span is not None:
        longer = longer | (F.col("_stop") > prev + span)
    if cap is not None:
        longer = longer | (F.col("_right") > F.col("pos") + (cap - 2))
    return rows.where(longer)


def maximal_episodes_halo(ev: DataFrame, span: int | None, bucket: int, cap: int | None = None) -> DataFrame:
    """The windows of ``maximal_episodes(ev, span, cap)`` where a key may be as large as the whole stream.

    Time (or places, without a span) is cut into buckets; each also sees the events that follow within the
    span, so every window is decided inside the bucket of its first event.  Positions come from counts of
    buckets.
    """
    rows = _heads(_dealt(ev, span, cap, bucket), ["seq_key", "bucket"], span, cap, {}).where("home = bucket")
    return rows.select("seq_key", F.col("pos").alias("first_pos"), F.col("_right").alias("last_pos"), F.col("tick").alias("start_tick"), F.col("_stop").alias("stop_tick"))


def small_alphabet(ev: DataFrame, most: int = 62) -> list[str] | None:
    """The symbols in order; None if there are more than ``most``."""
    found = ev.select("symbol").distinct().limit(most + 1).collect()
    return sorted(r.symbol for r in found) if len(found) <= most else None


def episode_events(ev: DataFrame, ep: DataFrame) -> DataFrame:
    """The events of each window, by an equi-join on every position between its bounds."""
    places = ep.withColumn("pos", F.explode(F.sequence("first_pos", "last_pos")))
    return places.join(with_positions(ev).select("seq_key", "pos", "eid", "symbol", "tick"), ["seq_key", "pos"])


def episode_sets(ev: DataFrame, span: int | None, cap: int | None = None, alphabet: list[str] | None = None, bucket: int | None = None) -> DataFrame:
    """(seq_key, epid, start_tick, first_pos, firsts, symbols): the windows with ``symbols`` (sorted, distinct)
    and ``firsts``, the first event of each symbol as (symbol, pos, eid, tick) in the order of the symbols.

    With an ``alphabet`` the windows' contents are never touched: the next event of each symbol is a running
    value over the events, latest first.  With ``bucket`` (ticks) no window function runs over a whole key;
    ``epid`` is the first place of the window there, which keeps the order.  Without an alphabet windows meet
    their events in an equi-join on positions.
    """
    if alphabet is None:
        ep = maximal_episodes(ev, span, cap)
        first = episode_events(ev, ep).groupBy("seq_key", "epid", "symbol").agg(F.min(F.struct("pos", "eid", "tick")).alias("f"), F.min("start_tick").alias("start_tick"), F.min("first_pos").alias("first_pos"))
        one = F.struct("symbol", F.col("f.pos").alias("pos"), F.col("f.eid").alias("eid"), F.col("f.tick").alias("tick"))
        out = first.groupBy("seq_key", "epid").agg(F.min("start_tick").alias("start_tick"), F.min("first_pos").alias("first_pos"), F.array_sort(F.collect_list(one)).alias("firsts"))
        return out.withColumn("symbols", F.col("firsts.symbol"))
    here = F.struct("symbol", "pos", "eid", "tick")
    nexts = {f"_n{i}": F.last(F.when(F.col("symbol") == s, here), ignorenulls=True) for i, s in enumerate(sorted(alphabet))}
    if bucket is None:
        heads = _heads(with_positions(ev), ["seq_key"], span, cap, nexts)
        epid = F.row_number().over(Window.partitionBy("seq_key").orderBy("pos")).cast("long")
    else:
        heads, epid = _heads(_dealt(ev, span, cap, bucket), ["seq_key", "bucket"], span, cap, nexts).where("home = bucket"), F.col("pos")
    held = F.filter(F.array(*nexts), lambda f: f.isNotNull() & (f["pos"] <= F.col("_right")))
    out = heads.select("seq_key", epid.alias("epid"), F.col("tick").alias("start_tick"), F.col("pos").alias("first_pos"), held.alias("firsts"))
    return out.withColumn("symbols", F.col("firsts.symbol"))


def symbol_masks(ev: DataFrame, span: int, alphabet: list[str]) -> DataFrame:
    """(seq_key, first_pos, last_pos, mask) for up to 62 symbols, without touching the windows' contents: a
    bit-or over the same range frame."""
    bit = F.coalesce(*[F.when(F.col("symbol") == s, F.lit(1 << i)) for i, s in enumerate(alphabet)]).cast("long")
    coded = ev.withColumn("bit", bit)
    reach = Window.partitionBy("seq_key").orderBy("tick").rangeBetween(-span, 0)
    order = Window.partitionBy("seq_key").orderBy("tick", "eid")
    rows = with_positions(coded).withColumns({"left": F.min("pos").over(reach), "mask": F.bit_or("bit").over(reach)})
    rows = rows.withColumn("_next", F.lead("left").over(order)).where(F.col("_next").isNull() | (F.col("_next") > F.col("left")))
    return rows.select("seq_key", F.col("left").alias("first_pos"), F.col("pos").alias("last_pos"), "mask")


def window_trace(ev: DataFrame, span: int | None, cap: int | None = None) -> DataFrame:
    """The window after each event: (seq_key, pos, symbol, window, start_tick, stop_tick, emitted)."""
    rows = _frames(ev, span, cap)
    order = Window.partitionBy("seq_key").orderBy("tick", "eid")
    so_far = F.collect_list("symbol").over(order.rowsBetween(Window.unboundedPreceding, 0))
    window = F.array_join(F.slice(so_far, F.col("left").cast("int"), (F.col("pos") - F.col("left") + 1).cast("int")), ",")
    rows = rows.withColumn("window", window)
    emitted = F.when(F.col("left") > F.lag("left").over(order), F.lag("window").over(order))
    return rows.select("seq_key", "pos", "symbol", "window", "start_tick", F.col("tick").alias("stop_tick"), emitted.alias("emitted"))


def sliding_windows(ev: DataFrame, width: int) -> DataFrame:
    """(seq_key, win_start, symbols, n_events): all windows of ``width`` ticks that slide by one tick and
    hold an event; whole-number time."""
    spread = ev.withColumn("win_start", F.explode(F.sequence(F.col("tick") - (width - 1), F.col("tick"))))
    return spread.groupBy("seq_key", "win_start").agg(F.array_sort(F.collect_set("symbol")).alias("symbols"), F.count(F.lit(1)).alias("n_events"))
