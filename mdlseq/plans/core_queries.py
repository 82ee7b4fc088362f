"""Queries of the miner itself: windows, candidates, scores, selection, ordering."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mdlseq.functions.codes import UnitCost
from mdlseq.functions.single import DAY, HOUR, Options
from mdlseq.operators import candidates, mining, scoring, windows
from mdlseq.plans import sql
from mdlseq.plans.lineage import settled
from mdlseq.plans.registry import ORACLES, query
from mdlseq.sources import sequences

SIX, WEEKS = 6 * HOUR, 90 * DAY
SETTINGS = {"s1": SIX, "s2": 15 * 60_000_000, "s4": WEEKS, "s5": DAY, "s6": 2, "s3b": SIX, "s5c": DAY, "s10": 30}


def named(df: DataFrame) -> DataFrame:
    return df.withColumn("symbols", F.array_join("symbols", ","))


def source(seq: str):
    return getattr(sequences, seq)


WINDOW_COLUMNS = ["seq_key", "first_pos", "last_pos", "start_tick", "stop_tick"]


def _windows(name: str, seq: str, span: int | None, cap: int | None) -> None:
    query(name, f"WITH {sql.windows(seq, span, cap)} SELECT {', '.join(WINDOW_COLUMNS)} FROM win")(
        lambda spark, d: windows.maximal_episodes(source(seq)(spark, d), span, cap).select(*WINDOW_COLUMNS)
    )


for _name, _seq, _span, _cap in (
    ("windows_span_s1", "s1", SIX, None), ("windows_span_s2", "s2", SETTINGS["s2"], None), ("windows_span_s3", "s3", SETTINGS["s2"], None), ("windows_span_s3b", "s3b", SIX, None),
    ("windows_span_s4_ties", "s4", WEEKS, None), ("windows_span_s5", "s5", DAY, None), ("windows_span_s5c", "s5c", DAY, None), ("windows_span_s6_int", "s6", 2, None),
    ("windows_span_s5b", "s5b", DAY, None), ("windows_span_s8", "s8", 4, None), ("windows_span_s9", "s9", 10, None), ("windows_span_s10", "s10", 30, None),
    ("windows_cap_s1", "s1", None, 4), ("windows_cap_s7", "s7", None, 5), ("windows_cap_s11", "s11", None, 5),
    ("windows_both_s1", "s1", DAY, 3), ("windows_unbounded_s6", "s6", None, None),
):
    _windows(_name, _seq, _span, _cap)

query("windows_halo_s2", ORACLES["windows_span_s2"])(lambda spark, d: windows.maximal_episodes_halo(sequences.s2(spark, d), SETTINGS["s2"], DAY).select(*WINDOW_COLUMNS))
_windows("windows_both_s2", "s2", SETTINGS["s2"], 3)
query("windows_halo_cap_s2", ORACLES["windows_both_s2"])(lambda spark, d: windows.maximal_episodes_halo(sequences.s2(spark, d), SETTINGS["s2"], DAY, 3).select(*WINDOW_COLUMNS))
query("windows_halo_cap_s7", ORACLES["windows_cap_s7"])(lambda spark, d: windows.maximal_episodes_halo(sequences.s7(spark, d), None, 500, 5).select(*WINDOW_COLUMNS))
query("symbols_s3b", f"SELECT symbol, CAST(row_number() OVER (ORDER BY symbol) - 1 AS INTEGER) AS sid FROM (SELECT DISTINCT symbol FROM ({sql.SEQUENCES['s3b']}))")(
    lambda spark, d: sequences.encode_symbols(sequences.s3b(spark, d))[1]
)
query("positions_s2", f"SELECT seq_key, eid, row_number() OVER (PARTITION BY seq_key ORDER BY tick, eid) AS pos FROM ({sql.SEQUENCES['s2']})")(
    lambda spark, d: windows.exact_positions(sequences.s2(spark, d), DAY).select("seq_key", "eid", "pos")
)
query(
    "window_trace_s6",
    f"""WITH {sql.windows('s6', 2)}, held AS (SELECT f.seq_key, f.pos, f.symbol, string_agg(e.symbol, ',' ORDER BY e.pos) AS "window", f.start_tick, f.tick AS stop_tick, f.lft
  FROM framed f JOIN ev e ON e.seq_key = f.seq_key AND e.pos BETWEEN f.lft AND f.pos GROUP BY ALL)
SELECT seq_key, pos, symbol, "window", start_tick, stop_tick, CASE WHEN lft > lag(lft) OVER o THEN lag("window") OVER o END AS emitted FROM held WINDOW o AS (PARTITION BY seq_key ORDER BY pos)""",
)(lambda spark, d: windows.window_trace(sequences.s6(spark, d), 2))
for _seq in ("s1", "s5"):
    query(f"window_sets_{_seq}", f"WITH {sql.closed(_seq, SETTINGS[_seq])} SELECT seq_key, {sql.names('mask')} AS symbols, c AS n_ep FROM distinct_sets")(
        lambda spark, d, s=_seq: named(candidates.initial_candidates(_sets(s, spark, d)))
    )
query(
    "sliding_windows_s6",
    f"""SELECT seq_key, s AS win_start, string_agg(DISTINCT symbol, ',' ORDER BY symbol) AS symbols, count(*) AS n_events
FROM (SELECT *, unnest(range(tick - 2, tick + 1)) AS s FROM ({sql.SEQUENCES['s6']})) GROUP BY ALL""",
)(lambda spark, d: named(windows.sliding_windows(sequences.s6(spark, d), 3)))


def _closed(seq: str):
    return lambda spark, d: named(candidates.closed_candidates(source(seq)(spark, d), SETTINGS[seq]))


for _seq in ("s1", "s2", "s4", "s5", "s5c", "s10"):
    query(f"closed_candidates_{_seq}", f"WITH {sql.closed(_seq, SETTINGS[_seq])} SELECT seq_key, {sql.names('x')} AS symbols, n_ep FROM cand")(_closed(_seq))


def _sets(seq: str, spark, d) -> DataFrame:
    ev = source(seq)(spark, d)
    return windows.episode_sets(ev, SETTINGS[seq], None, windows.small_alphabet(ev))


@query("closed_candidates_arrays_s1", ORACLES["closed_candidates_s1"])
def _closed_arrays(spark, d):
    ep = settled(windows.episode_sets(sequences.s1(spark, d), SIX))
    return named(candidates.supports(candidates.intersection_closure(ep), ep))


@query("closed_candidates_extended_s1", ORACLES["closed_candidates_s1"])
def _closed_extended(spark, d):
    ep = _sets("s1", spark, d)
    half = ep.where("epid % 2 = 0")
    return named(candidates.supports(candidates.extend_closure(candidates.intersection_closure(half), ep.where("epid % 2 = 1")), ep))


_POWER = f"WITH {sql.closed('s1', SIX)} SELECT seq_key, {sql.names('x')} AS symbols, CAST(sum(c) AS BIGINT) AS n_ep FROM distinct_sets JOIN masks ON mask & x = x GROUP BY seq_key, x"
query("powerset_supports_s1", _POWER)(lambda spark, d: named(candidates.powerset_candidates(_sets("s1", spark, d))))
query("apriori_s1", _POWER + " HAVING sum(c) >= 3")(lambda spark, d: named(candidates.apriori(_sets("s1", spark, d), 3)))
query(
    "candidate_costs_s1",
    f"""WITH {sql.closed('s1', SIX)}, power AS (SELECT seq_key, x, sum(c) AS n FROM distinct_sets JOIN masks ON mask & x = x GROUP BY ALL)
SELECT 'maximal' AS method, count(*) AS candidates FROM distinct_sets UNION ALL SELECT 'closed', count(*) FROM cand
UNION ALL SELECT 'power_set', count(*) FROM power UNION ALL SELECT 'apriori', count(*) FROM power WHERE n >= 2""",
)(lambda spark, d: candidates.candidate_costs(_sets("s1", spark, d)))


@query(
    "remainders_s1",
    f"""WITH {sql.closed('s1', SIX)}, picked AS (SELECT sum(bit) AS p FROM sym WHERE symbol IN ('click', 'view'))
SELECT DISTINCT c.seq_key, {sql.names('(c.x - CAST(p AS BIGINT))')} AS symbols FROM cand c, picked WHERE c.x & CAST(p AS BIGINT) = p AND c.x <> p
  AND NOT EXISTS (SELECT 1 FROM cand o WHERE o.seq_key = c.seq_key AND o.x = c.x - CAST(p AS BIGINT))""",
)
def _remainders(spark, d):
    closed = candidates.intersection_closure(_sets("s1", spark, d))
    chosen = closed.select("seq_key").distinct().withColumn("symbols", F.array(F.lit("click"), F.lit("view")))
    return named(candidates.difference_candidates(chosen, closed))


_REDUNDANT = f"""WITH {sql.closed('s1', SIX)}, every AS MATERIALIZED (SELECT seq_key, x, sum(c) AS n FROM distinct_sets JOIN masks ON mask & x = x GROUP BY ALL)
SELECT DISTINCT a.seq_key, {sql.names('a.x')} AS symbols FROM every a JOIN every b ON a.seq_key = b.seq_key AND a.n = b.n AND b.x & a.x = a.x AND b.x <> a.x"""


@query("redundant_candidates_s1", _REDUNDANT)
def _redundant(spark, d):
    """What the closure leaves out: of all sets, those with a larger one of the same windows."""
    ep = settled(_sets("s1", spark, d))
    return named(candidates.redundant_candidates(candidates.powerset_candidates(ep), ep))


@query("redundant_closed_s1", f"WITH {sql.closed('s1', SIX)} SELECT c.seq_key, count(*) AS n_closed, 0 AS n_redundant FROM cand c GROUP BY ALL")
def _none_redundant(spark, d):
    """None of the closed candidates is redundant."""
    ep = settled(_sets("s1", spark, d))
    closed = settled(candidates.intersection_closure(ep))
    bad = candidates.redundant_candidates(closed, ep).withColumn("bad", F.lit(1))
    return closed.join(bad, ["seq_key", "symbols"], "left").groupBy("seq_key").agg(F.count(F.lit(1)).alias("n_closed"), F.coalesce(F.sum("bad"), F.lit(0)).cast("int").alias("n_redundant"))


@query(
    "remainders_maximal_s1",
    f"""WITH {sql.closed('s1', SIX)}, picked AS (SELECT CAST(sum(bit) AS BIGINT) AS p FROM sym WHERE symbol IN ('click', 'view'))
SELECT DISTINCT s.seq_key, {sql.names('(s.mask - p)')} AS symbols FROM distinct_sets s, picked WHERE s.mask & p = p AND s.mask <> p AND NOT EXISTS (SELECT 1 FROM cand o WHERE o.seq_key = s.seq_key AND o.x = s.mask - p)""",
)
def _maximal_remainders(spark, d):
    ep = settled(_sets("s1", spark, d))
    own = ep.select("seq_key", "symbols").distinct().withColumn("origin", F.lit("maximal"))
    closed = settled(candidates.intersection_closure(ep)).join(own, ["seq_key", "symbols"], "left")
    chosen = closed.select("seq_key").distinct().withColumn("symbols", F.array(F.lit("click"), F.lit("view")))
    return named(candidates.difference_candidates(chosen, closed, source="maximal"))


query("closed_fpgrowth_s1", f"WITH {sql.closed('s1', SIX)}, pooled AS (SELECT mask, count(*) AS c FROM ep GROUP BY ALL) SELECT 'all' AS seq_key, {sql.names('x')} AS symbols, CAST(sum(c) AS BIGINT) AS n_ep FROM pooled JOIN masks ON mask & x = x GROUP BY x HAVING bit_and(mask) = x")(
    lambda spark, d: named(candidates.closed_by_fpgrowth(_sets("s1", spark, d)))
)


query(
    "check_order_s4", f"""SELECT seq_key, eid, tick, before, before - tick AS late_by FROM (SELECT *, lag(tick) OVER (PARTITION BY seq_key ORDER BY eid) AS before FROM ({sql.SEQUENCES['s4']})) WHERE tick < before"""
)(lambda spark, d: windows.check_order(sequences.s4(spark, d)).select("seq_key", "eid", "tick", "before", "late_by"))
query(
    "gap_sessions_s1",
    f"""SELECT seq_key, session, min(tick) AS start_tick, max(tick) AS stop_tick, count(*) AS n_events FROM (SELECT *, CAST(sum(fresh) OVER (PARTITION BY seq_key ORDER BY tick, eid) AS BIGINT) AS session
  FROM (SELECT *, CASE WHEN tick - lag(tick) OVER (PARTITION BY seq_key ORDER BY tick, eid) > {SIX} THEN 1 ELSE 0 END AS fresh FROM ({sql.SEQUENCES['s1']}))) GROUP BY ALL""",
)(lambda spark, d: windows.gap_sessions(sequences.s1(spark, d), SIX))


def occurrences(seq: str, spark, d, anchor: str = "episode") -> DataFrame:
    ep = settled(_sets(seq, spark, d))
    cands = candidates.intersection_closure(ep)
    return scoring.with_anchor(scoring.disjoint_occurrences(scoring.assign_episodes(cands, ep)), anchor)


query("episode_sets_s1", f"WITH {sql.closed('s1', SIX)} SELECT c.seq_key, {sql.names('c.x')} AS symbols, e.epid FROM cand c JOIN ep e ON e.seq_key = c.seq_key AND e.mask & c.x = c.x")(
    lambda spark, d: named(scoring.assign_episodes(candidates.intersection_closure(ep := _sets("s1", spark, d)), ep)).select("seq_key", "symbols", "epid")
)
for _seq in ("s1", "s4"):
    query(f"occurrences_{_seq}", f"WITH RECURSIVE {sql.occurrences(_seq, SETTINGS[_seq])} SELECT seq_key, {sql.names('x')} AS symbols, epid, occ_no, anchor_tick, lead FROM occ")(
        lambda spark, d, s=_seq: named(occurrences(s, spark, d)).select("seq_key", "symbols", "epid", "occ_no", "anchor_tick", "lead")
    )
for _name, _seq, _gran, _unit in (("gaps_fine_s1", "s1", "fine", HOUR), ("gaps_day_s4", "s4", "coarse", "day"), ("gaps_week_s4", "s4", "coarse", "week"), ("gaps_month_s4", "s4", "coarse", "month"), ("gaps_year_s4", "s4", "coarse", "year")):
    query(_name, f"WITH RECURSIVE {sql.occurrences(_seq, SETTINGS[_seq])}, {sql.gaps('g', _gran, _unit)} SELECT seq_key, {sql.names('x')} AS symbols, i, gap FROM g")(
        lambda spark, d, s=_seq, g=_gran, u=_unit: named(scoring.gap_sequence(occurrences(s, spark, d), g, u))
    )
_FINE = f"WITH RECURSIVE {sql.occurrences('s1', SIX)}, {sql.gaps('g', 'fine', HOUR)}, {sql.templates('t', 'g')}"
query("autocorrelation_s1", f"{_FINE} SELECT seq_key, {sql.names('x')} AS symbols, CAST(lag AS INTEGER) AS lag, round(r, 6) AS r FROM t_acf")(
    lambda spark, d: named(scoring.autocorrelation(scoring.gap_sequence(occurrences("s1", spark, d)))).withColumn("r", F.round("r", 6))
)


def _gaps_and_period(spark, d):
    gaps = settled(scoring.gap_sequence(occurrences("s1", spark, d)))
    return gaps, scoring.best_period(gaps, scoring.autocorrelation(gaps))


def _templates(spark, d):
    gaps, period = _gaps_and_period(spark, d)
    return scoring.mistakes(gaps, scoring.interval_template(gaps, period))


query(
    "match_share_s1",
    f"""{_FINE} SELECT a.seq_key, {sql.names('a.x')} AS symbols, CAST(l.lag AS INTEGER) AS lag, round(avg(CASE WHEN a.gap = b.gap THEN 1.0 ELSE 0.0 END), 6) AS r FROM t_lag l
  JOIN g a ON a.seq_key = l.seq_key AND a.x = l.x JOIN g b ON b.seq_key = a.seq_key AND b.x = a.x AND b.i = a.i + l.lag GROUP BY a.seq_key, a.x, l.lag""",
)(lambda spark, d: named(scoring.match_share(scoring.gap_sequence(occurrences("s1", spark, d)))).withColumn("r", F.round("r", 6)))
query(
    "rotations_s1",
    f"""{_FINE} SELECT seq_key, {sql.names('x')} AS symbols, (SELECT min(r) FROM (SELECT mu[i + 1:] || mu[:i] AS r FROM (SELECT unnest(range(len(mu))) AS i))) AS rotated FROM t_mu""",
)(lambda spark, d: named(_templates(spark, d)).select("seq_key", "symbols", scoring.canonical_rotation(F.col("mu")).alias("rotated")))
query("best_period_s1", f"{_FINE} SELECT seq_key, {sql.names('x')} AS symbols, period FROM t_period")(lambda spark, d: named(_gaps_and_period(spark, d)[1]))
query("template_s1", f"{_FINE} SELECT seq_key, {sql.names('x')} AS symbols, period, CAST(phase AS INTEGER) AS phase, mu FROM t_mode")(lambda spark, d: named(scoring.interval_template(*_gaps_and_period(spark, d))))


@query("mistakes_s1", f"{_FINE} SELECT seq_key, {sql.names('x')} AS symbols, period, list_aggregate(mu, 'string_agg', ',') AS mu, k AS mistakes FROM t_mu")
def _mistakes(spark, d):
    return named(_templates(spark, d)).withColumn("mu", F.array_join("mu", ","))


RATIO_COLUMNS = ["seq_key", "symbols", "n", "saving_fine", "saving_coarse", "saving_frequency", "encoding", "ratio"]


def _ratios(name: str, seq: str, scope: str, anchor: str, fine_unit: int, coarse: str | None) -> None:
    best = "greatest(saving_fine, saving_coarse, saving_frequency)"
    oracle = f"""WITH RECURSIVE {sql.ratios(seq, SETTINGS[seq], fine_unit, coarse, anchor)}
SELECT seq_key, {sql.names('x')} AS symbols, n, saving_fine, saving_coarse, saving_frequency,
  CASE WHEN saving_fine = {best} THEN 'fine' WHEN saving_coarse = {best} THEN 'coarse' ELSE 'frequency' END AS encoding, round({sql.ratio(best, scope)}, 6) AS ratio FROM scored"""

    def run(spark, d):
        occ = occurrences(seq, spark, d, anchor)
        out = scoring.compression(occ, scoring.stream_totals(source(seq)(spark, d)), scope, fine_unit=fine_unit, coarse=coarse)
        return named(out.withColumn("ratio", F.round("ratio", 6))).select(*RATIO_COLUMNS)

    query(name, oracle)(run)


_ratios("ratios_s1", "s1", "stream", "episode", HOUR, "day")
_ratios("ratios_pattern_scope_s1", "s1", "pattern", "episode", HOUR, "day")
_ratios("ratios_pattern_anchor_s1", "s1", "stream", "pattern", HOUR, "day")
_ratios("ratios_s4", "s4", "stream", "episode", DAY, "month")
_ratios("ratios_s6", "s6", "stream", "episode", 1, None)

OPTIONS = {"s1": Options(span=SIX), "s2": Options(span=SETTINGS["s2"]), "s4": Options(span=WEEKS, fine_unit=DAY, coarse="month"), "s6": Options(span=2, fine_unit=1, coarse=None)}
UNITS_OF = {"s1": {}, "s2": {}, "s4": {"fine_unit": DAY, "coarse": "month"}, "s6": {"fine_unit": 1, "coarse": None}}


def rounded(df: DataFrame) -> DataFrame:
    return df.withColumn("ratio", F.round("ratio", 6))


for _seq in ("s1", "s4", "s6"):
    query(f"interesting_{_seq}", sql.interesting(_seq, SETTINGS[_seq], **UNITS_OF[_seq]))(lambda spark, d, s=_seq: rounded(mining.mine_grouped(source(s)(spark, d), OPTIONS[s])))
query("interesting_s2", sql.interesting("s2", SETTINGS["s2"]))(lambda spark, d: rounded(mining.mine_stream(sequences.s2(spark, d), OPTIONS["s2"]).interesting))
query("interesting_rounds_s6", sql.interesting("s6", 2, **UNITS_OF["s6"]))(lambda spark, d: rounded(mining.mine_stream(sequences.s6(spark, d), OPTIONS["s6"], prefix=2).interesting))


@query("mine_mixed_s5c", sql.interesting("s5c", DAY))
def _mixed(spark, d):
    """Keys of either size in one run: those of more than the average number of events are spread over the cluster."""
    ev = settled(sequences.s5c(spark, d).select("seq_key", "eid", "symbol", "tick"))
    average = ev.groupBy("seq_key").count().agg(F.avg("count")).first()[0] or 0
    return rounded(mining.mine(ev, Options(span=DAY), heavy=int(average)).interesting)


_VARIANTS = {
    "frequency_only": ({"codes": ("frequency",)}, {"codes": ("frequency",)}),
    "no_calendar": ({"codes": ("fine", "frequency")}, {"codes": ("fine", "frequency")}),
    "literal": ({"occurrences": "episodes", "min_saving": None}, {"disjoint": False, "min_saving": None}),
    "pattern_scope": ({"scope": "pattern"}, {"scope": "pattern"}),
    "pattern_anchor": ({"anchor": "pattern"}, {"anchor": "pattern"}),
}
for _name, (_opt, _sql) in _VARIANTS.items():
    query(f"interesting_{_name}_s1", sql.interesting("s1", SIX, **_sql))(lambda spark, d, o=_opt: rounded(mining.mine_grouped(sequences.s1(spark, d), Options(span=SIX, **o))))
query("interesting_bag_pattern_scope_s1")(lambda spark, d: rounded(mining.mine_grouped(sequences.s1(spark, d), Options(span=SIX, scope="pattern", anchor="pattern", refine=True))))
query("interesting_trim_s1")(lambda spark, d: rounded(mining.mine_grouped(sequences.s1(spark, d), Options(span=SIX, overlap="trim"))))
query("interesting_bits_s1")(lambda spark, d: rounded(mining.mine_grouped(sequences.s1(spark, d), Options(span=SIX, cost=UnitCost.in_bits(5, 30, 100)))))
query("interesting_match_s1")(lambda spark, d: rounded(mining.mine_grouped(sequences.s1(spark, d), Options(span=SIX, period_by="match"))))
_CHOSEN = f"WITH RECURSIVE {sql.selection('s1', SIX)}"
query(
    "residual_s1", f"{_CHOSEN}, used AS (SELECT DISTINCT o.seq_key, unnest(o.own) AS pos FROM occ o JOIN picked USING (seq_key, x)) SELECT e.seq_key, e.eid, e.symbol, e.tick FROM ev e ANTI JOIN used u ON u.seq_key = e.seq_key AND u.pos = e.pos"
)(lambda spark, d: mining.residual(ev := sequences.s1(spark, d), mining.mine_grouped(ev, OPTIONS["s1"], "occurrences")).drop("ts"))
query(
    "overall_compression_s1",
    f"""{_CHOSEN}, saved AS (SELECT seq_key, sum(saving) AS saved FROM picked JOIN figures USING (seq_key, x) GROUP BY ALL)
SELECT seq_key, 3 * total AS total_units, CAST(3 * total - coalesce(saved, 0) AS BIGINT) AS dl, round(3 * total / (3 * total - coalesce(saved, 0)), 6) AS overall_ratio FROM totals LEFT JOIN saved USING (seq_key)""",
)(lambda spark, d: mining.overall_compression(ev := sequences.s1(spark, d), mining.mine_grouped(ev, OPTIONS["s1"])).withColumn("overall_ratio", F.round("overall_ratio", 6)))


def _swept(df: DataFrame) -> DataFrame:
    return df.withColumn("overall_ratio", F.round("overall_ratio", 6))


_HOURS = (1, 6, 24)
query("sweep_span_s1", " UNION ALL ".join(sql.sweep_row(f"{h} h", "s1", h * HOUR, None) for h in _HOURS))(
    lambda spark, d: _swept(mining.sweep(settled(sequences.s1(spark, d)), [(f"{h} h", Options(span=h * HOUR)) for h in _HOURS]))
)
query("sweep_cap_s7")(lambda spark, d: _swept(mining.sweep(sequences.s7(spark, d), [(str(c), Options(span=None, cap=c, fine_unit=1, coarse=None)) for c in range(2, 11)])))
query("sweep_cap_s6", " UNION ALL ".join(sql.sweep_row(str(c), "s6", None, c, fine_unit=1, coarse=None) for c in (2, 3, 4)))(
    lambda spark, d: _swept(mining.sweep(settled(sequences.s6(spark, d)), [(str(c), Options(span=None, cap=c, fine_unit=1, coarse=None)) for c in (2, 3, 4)]))
)
query("sweep_grid_s6", " UNION ALL ".join(sql.sweep_row(f"{s}/{'any' if c is None else c}", "s6", s, c, fine_unit=1, coarse=None) for s in (1, 2) for c in (2, None)))(
    lambda spark, d: _swept(mining.sweep_grid(settled(sequences.s6(spark, d)), [1, 2], [2, None], OPTIONS["s6"]))
)
query("sweep_sampled_s1")(lambda spark, d: _swept(mining.sweep(settled(mining.sampled_keys(sequences.s1(spark, d), 0.2)), [(f"{h} h", Options(span=h * HOUR)) for h in _HOURS], patience=1)))
