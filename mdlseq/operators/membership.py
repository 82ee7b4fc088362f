"""Statistics of the windows and the probability that the open window will come to hold a pattern."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from mdlseq.operators import candidates, windows
from mdlseq.plans.lineage import settled


def _inside(a: Column, b: Column) -> Column:
    return F.size(F.array_except(a, b)) == 0


def _counts(wanted: DataFrame, sets: DataFrame) -> DataFrame:
    """(seq_key, symbols, cnt): in how many windows each wanted set is; the empty set is in all."""
    some = candidates.counted_in(wanted.where(F.size("symbols") > 0).distinct(), sets).withColumnRenamed("n_ep", "cnt")
    return some.unionByName(sets.groupBy("seq_key").agg(F.sum("n_ep").alias("cnt")).withColumn("symbols", F.array().cast("array<string>")))


def membership_stats(patterns: DataFrame, cands: DataFrame, sets: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(subset lists, occurrence counts, number of windows): what is kept of a run, all per key.

    ``sets`` has the different window sets with their multiplicity ``n_ep``.  A pattern meets only the
    candidates that begin with a symbol of its own.
    """
    parts = cands.select("seq_key", F.col("symbols").alias("part"), F.get("symbols", 0).alias("s"))
    own = patterns.select("seq_key", "symbols", F.explode("symbols").alias("s"))
    subsets = own.join(parts, ["seq_key", "s"]).where(_inside(F.col("part"), F.col("symbols"))).select("seq_key", "symbols", "part")
    counts = _counts(patterns.select("seq_key", "symbols"), sets).where(F.size("symbols") > 0).withColumnRenamed("cnt", "n_occ")
    return subsets, counts, sets.groupBy("seq_key").agg(F.sum("n_ep").alias("n_windows"))


def subset_counts(patterns: DataFrame, sets: DataFrame) -> DataFrame:
    """(seq_key, symbols, part, cnt, n_occ): for every pattern, each part of it (the empty one too), in how many
    windows the part is, and in how many the pattern: all that an on-line membership needs."""
    chosen = F.expr("transform(sequence(0, shiftleft(1, size(symbols)) - 1), m -> filter(symbols, (s, i) -> bit_get(m, i) = 1))")
    parts = patterns.select("seq_key", "symbols", F.explode(chosen).alias("part"))
    counts = settled(_counts(parts.select("seq_key", F.col("part").alias("symbols")), sets))
    met = parts.join(counts.withColumnRenamed("symbols", "part"), ["seq_key", "part"])
    return met.join(counts.withColumnRenamed("cnt", "n_occ"), ["seq_key", "symbols"]).select("seq_key", "symbols", "part", "cnt", "n_occ")


def membership(open_windows: DataFrame, patterns: DataFrame, sets: DataFrame, evidence: str = "overlap", alpha: float = 0.0) -> DataFrame:
    """(all columns of ``open_windows``, symbols, p): the probability that each pattern of the key will be in
    the window that holds ``inside`` now.

    ``overlap`` conditions on what window and pattern share: windows with the pattern over windows with the
    shared part.  ``full`` conditions on all of the window and falls back to ``overlap`` where no window held
    that much.  ``alpha`` adds to both counts (twice below).  Each different set that a probability needs is
    counted once; windows and patterns then only look the counts up.
    """
    own = [c for c in open_windows.columns if c not in ("seq_key", "inside")]
    asked = open_windows.select("seq_key", "inside").distinct().join(patterns.select("seq_key", "symbols"), "seq_key")
    asked = settled(asked.withColumns({"shared": F.array_sort(F.array_intersect("symbols", "inside")), "both": F.array_sort(F.array_union("symbols", "inside"))}))
    roles = {"symbols": "with_pattern", "shared": "with_shared"} | ({"both": "with_both", "inside": "with_inside"} if evidence == "full" else {})
    wanted = None
    for role in roles:
        part = asked.select("seq_key", F.col(role).alias("symbols"))
        wanted = part if wanted is None else wanted.union(part)
    counts = settled(_counts(wanted.distinct(), sets))
    met = asked
    for role, name in roles.items():
        met = met.join(counts.select("seq_key", F.col("symbols").alias(role), F.col("cnt").alias(name)), ["seq_key", role], "left").na.fill(0, [name])
    p = (F.col("with_pattern") + alpha) / (F.col("with_shared") + 2 * alpha)
    if evidence == "full":
        p = F.when(F.col("with_inside") > 0, (F.col("with_both") + alpha) / (F.col("with_inside") + 2 * alpha)).otherwise(p)
    p = F.when(F.size("shared") == F.size("symbols"), 1.0).otherwise(p)
    out = met.select("seq_key", "inside", "symbols", p.alias("p"))
    return open_windows.join(out, ["seq_key", "inside"]).select("seq_key", "inside", *own, "symbols", "p")


def open_windows(ev: DataFrame, span: int, alphabet: list[str] | None = None) -> DataFrame:
    """(seq_key, eid, tick, inside): what the window holds once each event is in it.  With an ``alphabet`` a
    symbol is inside if its last event is not before the window: a running value, and no lists."""
    key = Window.partitionBy("seq_key")
    if alphabet is None:
        reach = F.collect_list(F.struct("tick", "eid", "symbol")).over(key.orderBy("tick").rangeBetween(-span, 0))
        held = F.filter(reach, lambda e: (e["tick"] < F.col("tick")) | (e["eid"] <= F.col("eid")))
        return ev.select("seq_key", "eid", "tick", F.array_sort(F.array_distinct(F.transform(held, lambda e: e["symbol"]))).alias("inside"))
    order = key.orderBy("tick", "eid").rowsBetween(Window.unboundedPreceding, 0)
    lasts = {f"_l{i}": F.last(F.when(F.col("symbol") == s, F.col("tick")), ignorenulls=True).over(order) for i, s in enumerate(sorted(alphabet))}
    rows = ev.select("seq_key", "eid", "symbol", "tick").withColumns(lasts)
    held = F.array(*[F.when(F.col(c) >= F.col("tick") - span, F.lit(s)) for c, s in zip(lasts, sorted(alphabet), strict=True)])
    return rows.select("seq_key", "eid", "tick", F.filter(held, lambda s: s.isNotNull()).alias("inside"))


def membership_replay(ev: DataFrame, span: int, patterns: DataFrame, sets: DataFrame, evidence: str = "overlap", alpha: float = 0.0) -> DataFrame:
    """Memberships at every event of a stream."""
    return membership(open_windows(ev, span, windows.small_alphabet(ev)), patterns, sets, evidence, alpha)


def membership_accuracy(replay: DataFrame, final: DataFrame) -> DataFrame:
    """(decile, n, mean_p, share): calibration of memberships against ``final`` (seq_key, eid, inside_end),
    what the maximal window of each event held in the end; the Brier score is the mean of ``sq`` times n."""
    met = replay.join(final, ["seq_key", "eid"]).withColumn("came", _inside(F.col("symbols"), F.col("inside_end")).cast("double"))
    decile = F.least(F.floor(F.col("p") * 10), F.lit(9)).cast("int")
    return met.groupBy(decile.alias("decile")).agg(F.count(F.lit(1)).alias("n"), F.avg("p").alias("mean_p"), F.avg("came").alias("share"), F.avg(F.pow(F.col("p") - F.col("came"), 2)).alias("sq"))
