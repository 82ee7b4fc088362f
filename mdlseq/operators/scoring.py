"""Step 4 over all keys at once: episode sets, disjoint occurrences, gaps, periods, mistakes, three codes."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from mdlseq.functions.codes import UNITS, UnitCost, coarse_units, fine_units, frequency_units, raw_units
from mdlseq.functions.single import DAY, HOUR
from mdlseq.plans.lineage import settled

KEYS = ["seq_key", "symbols"]


def assign_episodes(cands: DataFrame, ep: DataFrame) -> DataFrame:
    """(seq_key, symbols, epid, first_pos, start_tick, own): the windows that hold each candidate, with the
    first event of each of its symbols.  Only windows with the candidate's first symbol are met."""
    held = ep.select("seq_key", "epid", "start_tick", "firsts", F.col("symbols").alias("inside"), F.explode("symbols").alias("s"))
    met = cands.select(*KEYS, F.get("symbols", 0).alias("s")).join(held, ["seq_key", "s"]).where(F.size(F.array_except("symbols", "inside")) == 0)
    own = F.filter("firsts", lambda f: F.array_contains(F.col("symbols"), f["symbol"]))
    first = F.array_min(F.col("firsts.pos"))
    return met.select(*KEYS, "epid", first.alias("first_pos"), "start_tick", own.alias("own"))


def _bounds(*columns: np.ndarray) -> list[int]:
    """Where the rows of a new group begin, and the end."""
    change = np.zeros(max(0, len(columns[0]) - 1), dtype=bool)
    for c in columns:
        change |= c[1:] != c[:-1]
    return [0, *(np.flatnonzero(change) + 1).tolist(), len(columns[0])]


def _keep_disjoint(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Rows sorted by (key, symbols, epid): a row stays if all its positions are beyond those of the last row
    kept.  Positions never fall from window to window, so that is all there is to remember, and the next row
    that stays is found by bisection.  Rows with ``given`` were kept before; they go on, but do not leave."""
    group, last = None, None
    for frame in frames:
        if frame.empty:
            continue
        keys, names, positions, given = frame["seq_key"].to_numpy(), frame["name"].to_numpy(), frame["positions"].tolist(), frame["given"].to_numpy()
        bounds, keep = _bounds(keys, names), []
        for a, b in zip(bounds, bounds[1:], strict=False):
            if (keys[a], names[a]) != group:
                group, last = (keys[a], names[a]), None
            if b - a < 16 or given[a]:
                for i in range(a, b):
                    own = positions[i]
                    if given[i]:
                        last = own
                    elif last is None or all(x > y for x, y in zip(own, last, strict=True)):
                        last = own
                        keep.append(i)
                continue
            own = np.stack(positions[a:b])
            at = 0 if last is None else max(int(np.searchsorted(own[:, j], last[j], "right")) for j in range(own.shape[1]))
            following = np.max([np.searchsorted(own[:, j], own[:, j], "right") for j in range(own.shape[1])], axis=0)
            while at < len(own):
                keep.append(a + at)
                last = own[at]
                at = int(following[at])
        yield frame.iloc[keep][["seq_key", "name", "epid"]]


def disjoint_occurrences(occ: DataFrame, tails: DataFrame | None = None) -> DataFrame:
    """The occurrences that share no event with an earlier one of the same candidate, earliest first; one
    streaming pass over sorted partitions, whatever the size of a group.  ``tails`` (seq_key, symbols,
    positions) are the last ones kept before these windows, where a run goes on."""
    narrow = occ.select("seq_key", F.array_join("symbols", "\x1f").alias("name"), "epid", F.col("own.pos").alias("positions"), F.lit(False).alias("given"))
    if tails is not None:
        narrow = narrow.unionByName(tails.select("seq_key", F.array_join("symbols", "\x1f").alias("name"), F.lit(-1).cast("long").alias("epid"), "positions", F.lit(True).alias("given")))
    kept = narrow.repartition("seq_key", "name").sortWithinPartitions("seq_key", "name", "epid").mapInPandas(_keep_disjoint, "seq_key string, name string, epid long")
    kept = kept.select("seq_key", F.split("name", "\x1f").alias("symbols"), "epid")
    return occ.join(kept, [*KEYS, "epid"])


def with_anchor(occ: DataFrame, anchor: str = "episode") -> DataFrame:
    """``anchor_tick``, ``lead`` (the anchor is an event of the pattern) and ``occ_no`` from 1."""
    at = F.array_min(F.transform("own", lambda o: F.struct(o["pos"], o["tick"])))
    tick = F.col("start_tick") if anchor == "episode" else at["tick"]
    lead = F.lit(True) if anchor == "pattern" else at["pos"] == F.col("first_pos")
    number = F.row_number().over(Window.partitionBy(*KEYS).orderBy("epid"))
    return occ.withColumns({"anchor_tick": tick, "lead": lead, "occ_no": number})


def calendar_number(tick: Column, unit: str) -> Column:
    day = F.floor(tick / DAY)
    if unit == "day":
        return day
    if unit == "week":
        return F.floor((day + 3) / 7)
    date = F.date_add(F.lit("1970-01-01").cast("date"), day.cast("int"))
    year = F.year(date).cast("long")
    return year if unit == "year" else year * 12 + F.month(date)


def gap_sequence(occ: DataFrame, granularity: str = "fine", unit: int | str = HOUR) -> DataFrame:
    """(seq_key, symbols, i, gap): distances of anchors, i from 0; fine in ``unit`` ticks, rounded, coarse in
    calendar units (the same day is 0)."""
    order = Window.partitionBy(*KEYS).orderBy("occ_no")
    if granularity == "fine":
        gap = F.floor(((F.col("anchor_tick") - F.lag("anchor_tick").over(order)) * 2 + unit) / (2 * unit))
    else:
        number = calendar_number(F.col("anchor_tick"), unit)
        gap = number - F.lag(number).over(order)
    return occ.select(*KEYS, (F.col("occ_no") - 2).alias("i"), gap.cast("long").alias("gap")).where("i >= 0")


class _Series:
    """Sums of one gap series, filled as its rows pass: for each lag the pairs' number, products, left and
    right sides, all relative to the first gap."""

    def __init__(self, max_lag: int):
        self.n, self.total, self.squares, self.first = 0, 0.0, 0.0, None
        self.pairs = np.zeros((4, max_lag + 1))
        self.tail = np.zeros(0)

    def add(self, gaps: np.ndarray, max_lag: int) -> None:
        if self.first is None:
            self.first = float(gaps[0])
        own = gaps - self.first
        self.n, self.total, self.squares = self.n + len(own), self.total + own.sum(), self.squares + own @ own
        row = np.concatenate([self.tail, own])
        for lag in range(1, min(max_lag, len(row) - 1) + 1):
            right = row[max(lag, len(self.tail)) :]
            left = row[max(lag, len(self.tail)) - lag : len(row) - lag]
            self.pairs[:, lag] += (len(right), left @ right, left.sum(), right.sum())
        self.tail = row[-max_lag:]

    def result(self, max_lag: int, min_cycles: int) -> tuple[np.ndarray, np.ndarray]:
        top = min(max_lag, self.n // min_cycles, self.n - 1)
        mean = self.total / self.n
        var = self.squares / self.n - mean * mean
        if top < 1 or var <= 1e-12 * max(1.0, self.squares / self.n):
            return np.zeros(0, dtype=int), np.zeros(0)
        count, product, left, right = self.pairs[:, 1 : top + 1]
        return np.arange(1, top + 1), (product - mean * (left + right) + count * mean * mean) / count / var


def _autocorrelate(max_lag: int, min_cycles: int):
    def of_partition(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        group, series = None, None

        def done(out):
            if series is not None:
                lags, r = series.result(max_lag, min_cycles)
                out[0] += [group[0]] * len(lags)
                out[1] += [group[1]] * len(lags)
                out[2].append(lags)
                out[3].append(r)

        def frame_of(out):
            return pd.DataFrame({"seq_key": pd.Series(out[0], dtype="object"), "name": pd.Series(out[1], dtype="object"), "lag": np.concatenate([*out[2], np.zeros(0, dtype=int)]).astype("int32"), "r": np.concatenate([*out[3], np.zeros(0)])})

        for frame in frames:
            if frame.empty:
                continue
            out = [[], [], [], []]
            keys, names, gaps = frame["seq_key"].to_numpy(), frame["name"].to_numpy(), frame["gap"].to_numpy(dtype=np.float64)
            bounds = _bounds(keys, names)
            for a, b in zip(bounds, bounds[1:], strict=False):
                if (keys[a], names[a]) != group:
                    done(out)
                    group, series = (keys[a], names[a]), _Series(max_lag)
                series.add(gaps[a:b], max_lag)
            yield frame_of(out)
        out = [[], [], [], []]
        done(out)
        yield frame_of(out)

    return of_partition


def autocorrelation(gaps: DataFrame, max_lag: int = 60, min_cycles: int = 2) -> DataFrame:
    """(seq_key, symbols, lag, r): mean of products at each lag over the variance; none without variance.

    One pass over sorted partitions: a series' sums for all lags fill as its rows pass, and only its last
    ``max_lag`` gaps are remembered, however long it is."""
    narrow = gaps.select("seq_key", F.array_join("symbols", "\x1f").alias("name"), "i", "gap")
    found = narrow.repartition("seq_key", "name").sortWithinPartitions("seq_key", "name", "i").mapInPandas(_autocorrelate(max_lag, min_cycles), "seq_key string, name string, lag int, r double")
    return found.select("seq_key", F.split("name", "\x1f").alias("symbols"), "lag", "r")


def match_share(gaps: DataFrame, max_lag: int = 60, min_cycles: int = 2) -> DataFrame:
    """(seq_key, symbols, lag, r): the share of gaps equal to the one ``lag`` later, another score of a lag;
    every gap meets the later ones of its own series in one window, so no pairs are joined."""
    order = Window.partitionBy(*KEYS).orderBy("i").rowsBetween(1, max_lag)
    part = Window.partitionBy(*KEYS)
    varied = gaps.withColumns({"m": F.count(F.lit(1)).over(part), "lo": F.min("gap").over(part), "hi": F.max("gap").over(part)}).where("lo < hi")
    ahead = varied.withColumn("ahead", F.collect_list("gap").over(order))
    pairs = ahead.select(*KEYS, "m", "gap", F.posexplode("ahead").alias("place", "other")).withColumn("lag", F.col("place") + 1)
    pairs = pairs.where(F.col("lag") <= F.floor(F.col("m") / min_cycles))
    return pairs.groupBy(*KEYS, "lag").agg(F.avg((F.col("gap") == F.col("other")).cast("double")).alias("r"))


def best_period(gaps: DataFrame, acf: DataFrame, min_cycles: int = 2) -> DataFrame:
    """(seq_key, symbols, period): the smallest lag within 1e-9 of the best; 1 for a constant series."""
    top = acf.withColumn("best", F.max("r").over(Window.partitionBy(*KEYS))).where(F.col("r") >= F.col("best") - 1e-9)
    varied = top.groupBy(*KEYS).agg(F.min("lag").cast("int").alias("period"))
    flat = gaps.groupBy(*KEYS).agg(F.count(F.lit(1)).alias("m"), F.min("gap").alias("a"), F.max("gap").alias("b"))
    return varied.union(flat.where((F.col("a") == F.col("b")) & (F.col("m") >= min_cycles)).select(*KEYS, F.lit(1).alias("period")))


def interval_template(gaps: DataFrame, period: DataFrame) -> DataFrame:
    """(seq_key, symbols, phase, mu): the most frequent gap of each phase, the smallest of equals."""
    phased = gaps.join(period, KEYS).withColumn("phase", (F.col("i") % F.col("period")).cast("int"))
    counts = phased.groupBy(*KEYS, "period", "phase", "gap").agg(F.count(F.lit(1)).alias("c"))
    return counts.groupBy(*KEYS, "period", "phase").agg(F.min_by("gap", F.struct(-F.col("c"), F.col("gap"))).alias("mu"))


def mistakes(gaps: DataFrame, mu: DataFrame, tolerance: int = 0) -> DataFrame:
    """(seq_key, symbols, period, mu, mistakes): the template as an array and the gaps that are off it."""
    whole = mu.groupBy(*KEYS, "period").agg(F.transform(F.array_sort(F.collect_list(F.struct("phase", "mu"))), lambda x: x["mu"]).alias("mu"))
    off = (F.abs(F.col("gap") - F.element_at("mu", (F.col("i") % F.col("period") + 1).cast("int"))) > tolerance).cast("long")
    return gaps.join(whole, KEYS).groupBy(*KEYS, "period", "mu").agg(F.sum(off).alias("mistakes"))


def periodicity(occ: DataFrame, granularity: str, unit: int | str, tolerance: int = 0, max_lag: int = 60, min_cycles: int = 2, period_by: str = "autocorrelation") -> DataFrame:
    gaps = settled(gap_sequence(occ, granularity, unit))
    scored = (match_share if period_by == "match" else autocorrelation)(gaps, max_lag, min_cycles)
    period = best_period(gaps, scored, min_cycles)
    return mistakes(gaps, interval_template(gaps, period), tolerance)


def canonical_rotation(mu: Column) -> Column:
    """The smallest of a template's rotations: equal for templates that differ in their starting phase."""
    turns = F.transform(F.sequence(F.lit(0), F.size(mu) - 1), lambda i: F.concat(F.slice(mu, i + 1, F.size(mu)), F.slice(mu, 1, i)))
    return F.array_min(turns)


def compression(
    occ: DataFrame, totals: DataFrame, scope: str = "stream", codes=("fine", "coarse", "frequency"), fine_unit: int = HOUR, coarse: str | None = "day",
    tolerance: int = 0, max_zero_share: float | None = 0.5, cost: UnitCost = UNITS, max_lag: int = 60, min_cycles: int = 2, period_by: str = "autocorrelation",
) -> DataFrame:
    """(seq_key, symbols, n, saving_fine, saving_coarse, saving_frequency, ratio_*, encoding, saving, ratio,
    period, intervals, mistakes, kind): every candidate's codes and its best one.  ``totals`` has the number of
    events ``total`` of each key.  A missing template leaves its saving and ratio null; equal savings go to fine,
    then coarse, then frequency."""
    occ = settled(occ)
    base = occ.groupBy(*KEYS).agg(F.count(F.lit(1)).alias("n"), F.sum((~F.col("lead")).cast("long")).alias("q")).withColumn("len", F.size("symbols").cast("long"))
    n, length, q = F.col("n"), F.col("len"), F.col("q")
    raw = raw_units(n, length, cost)
    for code, unit in (("fine", fine_unit), ("coarse", coarse)):
        if code not in codes or unit is None:
            base = base.withColumns({f"{code}_mu": F.lit(None).cast("array<long>"), f"{code}_k": F.lit(None).cast("long"), f"saving_{code}": F.lit(None).cast("long")})
            continue
        found = periodicity(occ, code, unit, tolerance, max_lag, min_cycles, period_by)
        zeros = F.size(F.filter("mu", lambda g: g == 0)) / F.size("mu")
        ok = zeros < 1 if code == "fine" or max_zero_share is None else (zeros < 1) & (zeros <= max_zero_share)
        found = found.where(ok).select(*KEYS, F.col("mu").alias(f"{code}_mu"), F.col("mistakes").alias(f"{code}_k"))
        base = base.join(found, KEYS, "left")
        units = (fine_units if code == "fine" else coarse_units)(n, length, F.size(f"{code}_mu"), F.col(f"{code}_k"), q, cost)
        base = base.withColumn(f"saving_{code}", F.when(F.col(f"{code}_mu").isNotNull(), raw - units))
    plain = raw - frequency_units(n, length, cost) if "frequency" in codes else F.lit(None).cast("long")
    base = base.withColumn("saving_frequency", plain).join(totals, "seq_key")
    whole = F.col("total") * cost.event

    def ratio(saving: Column) -> Column:
        return whole / (whole - saving) if scope == "stream" else raw / (raw - saving)

    savings = {c: F.col(f"saving_{c}") for c in ("fine", "coarse", "frequency")}
    best = F.greatest(*savings.values())
    encoding = F.when(savings["fine"] == best, "fine").when(savings["coarse"] == best, "coarse").otherwise("frequency")
    out = base.withColumns({f"ratio_{c}": ratio(s) for c, s in savings.items()} | {"saving": best, "encoding": encoding})
    pick = lambda what: F.when(F.col("encoding") == "fine", F.col(f"fine_{what}")).when(F.col("encoding") == "coarse", F.col(f"coarse_{what}"))
    return out.withColumns({"ratio": ratio(F.col("saving")), "intervals": pick("mu"), "mistakes": pick("k"), "kind": F.when(F.col("encoding") == "frequency", "frequent").otherwise("periodic")}).drop("fine_mu", "coarse_mu", "fine_k", "coarse_k")


def stream_totals(ev: DataFrame) -> DataFrame:
    return ev.groupBy("seq_key").agg(F.count(F.lit(1)).alias("total"))
