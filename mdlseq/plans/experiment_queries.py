"""The worked examples and experiments as queries, most of them on the given events.  Where a result is known
beforehand, from the example itself or from what was planted, the text for DuckDB states it."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from mdlseq.functions.single import DAY, HOUR, Options
from mdlseq.operators import candidates, hierarchy, incremental, membership, mining, ordering, scoring, windows
from mdlseq.plans import sql, surface
from mdlseq.plans.core_queries import OPTIONS, SIX, WINDOW_COLUMNS, named, occurrences, rounded
from mdlseq.plans.lineage import new_folder, settled
from mdlseq.plans.registry import ORACLES, query
from mdlseq.sources import planted, sequences

MINUTE = 60_000_000
EVENT = "seq_key string, eid long, symbol string, tick long"
QUARTER = Options(span=15 * MINUTE)


def _values(columns: str, *rows: str) -> str:
    return f"SELECT * FROM (VALUES {', '.join(rows)}) t({columns})"


def pair_stream(spark: SparkSession, d: str) -> DataFrame:
    """The clicks and views of each user: a stream of two symbols."""
    return sequences.s1(spark, d).where(F.col("symbol").isin("click", "view"))


def _pair_occurrences(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    ev = pair_stream(spark, d)
    ep = settled(windows.episode_sets(ev, SIX, None, windows.small_alphabet(ev)))
    return ev, settled(scoring.with_anchor(scoring.disjoint_occurrences(scoring.assign_episodes(candidates.intersection_closure(ep), ep))))


@query("example_intervals", f"WITH RECURSIVE {sql.occurrences('pair', SIX)}, {sql.gaps('gf', 'fine', HOUR)}, {sql.gaps('gc', 'coarse', 'day')} SELECT f.seq_key, {sql.names('f.x')} AS symbols, f.i, f.gap AS hours, c.gap AS days FROM gf f JOIN gc c ON c.seq_key = f.seq_key AND c.x = f.x AND c.i = f.i")
def _intervals(spark, d):
    """The gaps of the pair and of its symbols, by the clock and by the calendar."""
    _, occ = _pair_occurrences(spark, d)
    fine, coarse = scoring.gap_sequence(occ).withColumnRenamed("gap", "hours"), scoring.gap_sequence(occ, "coarse", "day").withColumnRenamed("gap", "days")
    return named(fine.join(coarse, ["seq_key", "symbols", "i"])).select("seq_key", "symbols", F.col("i").cast("long").alias("i"), "hours", "days")


_CODES = ("fine", "coarse", "frequency")


@query("example_ratios", f"WITH RECURSIVE {sql.ratios('pair', SIX)} " + " UNION ALL ".join(f"SELECT seq_key, {sql.names('x')} AS symbols, '{c}' AS code, round({sql.ratio(f'saving_{c}')}, 6) AS ratio FROM scored" for c in _CODES))
def _ratios(spark, d):
    """The three ratios of the pair and of its symbols."""
    ev, occ = _pair_occurrences(spark, d)
    row = named(scoring.compression(occ, scoring.stream_totals(ev))).select("seq_key", "symbols", *[F.round(f"ratio_{c}", 6).alias(c) for c in _CODES])
    return row.unpivot(["seq_key", "symbols"], list(_CODES), "code", "ratio")


_PATTERN = ["seq_key", "symbols", "frequency", "encoding", "kind", "intervals", "mistakes", "permutations", "dl_after"]
query("example_pattern", f"SELECT {', '.join(_PATTERN)} FROM ({sql.interesting('pair', SIX)})")(lambda spark, d: mining.mine(pair_stream(spark, d), OPTIONS["s1"]).interesting.select(*_PATTERN))


@query(
    "example_trace",
    _values('pos, "window", start_tick, stop_tick, emitted', "(1::BIGINT, 'a', 1::BIGINT, 1::BIGINT, NULL)", "(2, 'a,b', 1, 5, NULL)", "(3, 'a,b,c', 1, 10, NULL)", "(4, 'b,c,d', 5, 20, 'a,b,c')", "(5, 'e', 40, 40, 'b,c,d')"),
)
def _trace(spark, d):
    """Five events with whole-number stamps, span 15."""
    ev = spark.createDataFrame([("k", i, s, t) for i, (s, t) in enumerate(zip("abcde", (1, 5, 10, 20, 40), strict=True), 1)], EVENT)
    return windows.window_trace(ev, 15).select("pos", "window", "start_tick", "stop_tick", "emitted")


_DAYS = ("abcd", "abce", "abde")


def _day_sets(spark: SparkSession, n: int = 3) -> DataFrame:
    return spark.createDataFrame([("k", list(s)) for s in _DAYS[:n]], "seq_key string, symbols array<string>")


def user_days(spark: SparkSession, d: str) -> DataFrame:
    """(seq_key, n, symbols): what each user did on the first three days with events, a window for each day."""
    rows = sequences.s1(spark, d).groupBy("seq_key", F.expr(f"tick div {DAY}").alias("day")).agg(F.array_sort(F.collect_set("symbol")).alias("symbols"))
    return rows.withColumn("n", F.row_number().over(Window.partitionBy("seq_key").orderBy("day"))).where("n <= 3").select("seq_key", "n", "symbols")


_THREE = f"""{sql.alphabet('s1')}, masks AS (SELECT unnest(range(1, (SELECT CAST(sum(bit) AS BIGINT) FROM sym) + 1)) AS x),
marked AS (SELECT seq_key, tick // {DAY} AS day, bit_or(bit) AS mask FROM ({sql.SEQUENCES['s1']}) JOIN sym USING (symbol) GROUP BY ALL),
three AS MATERIALIZED (SELECT * FROM (SELECT seq_key, mask, CAST(row_number() OVER (PARTITION BY seq_key ORDER BY day) AS INTEGER) AS n FROM marked) WHERE n <= 3),
closed AS MATERIALIZED (SELECT k.n AS upto, t.seq_key, m.x FROM three t JOIN masks m ON t.mask & m.x = m.x JOIN (VALUES (1), (2), (3)) k(n) ON t.n <= k.n GROUP BY ALL HAVING bit_and(t.mask) = m.x)"""


@query("example_growth", f"WITH {_THREE} SELECT seq_key, upto AS day, CAST(count(*) AS INTEGER) AS candidates FROM closed GROUP BY ALL")
def _growth(spark, d):
    """Candidates of each user after each of three windows."""
    days, out = settled(user_days(spark, d)), None
    for n in (1, 2, 3):
        found = candidates.intersection_closure(days.where(F.col("n") <= n).select("seq_key", "symbols"))
        row = found.groupBy("seq_key").agg(F.lit(n).alias("day"), F.count(F.lit(1)).cast("int").alias("candidates"))
        out = row if out is None else out.union(row)
    return out


query("example_candidates", f"WITH {_THREE} SELECT seq_key, {sql.names('x')} AS symbols FROM closed WHERE upto = 3")(
    lambda spark, d: named(candidates.intersection_closure(user_days(spark, d).select("seq_key", "symbols"))).select("seq_key", "symbols")
)


def _traced(frames):
    for frame in frames:
        rows = [(key, *row) for key, sets in zip(frame["seq_key"], frame["sets"], strict=True) for row in candidates.candidate_trace([list(s["symbols"]) for s in sets])]
        yield pd.DataFrame(rows, columns=["seq_key", "windows", "candidates", "fresh"])


@query(
    "example_candidate_trace",
    f"""WITH {_THREE}, sizes AS (SELECT seq_key, upto, count(*) AS c FROM closed GROUP BY ALL)
SELECT s.seq_key, s.upto AS windows, CAST(s.c AS INTEGER) AS candidates, CAST(s.c - coalesce(b.c, 0) AS INTEGER) AS fresh FROM sizes s JOIN three t ON t.seq_key = s.seq_key AND t.n = s.upto
  LEFT JOIN sizes b ON b.seq_key = s.seq_key AND b.upto = s.upto - 1""",
)
def _candidate_trace(spark, d):
    """The same as windows arrive one by one."""
    sets = user_days(spark, d).groupBy("seq_key").agg(F.array_sort(F.collect_list(F.struct("n", "symbols"))).alias("sets"))
    return sets.mapInPandas(_traced, "seq_key string, windows int, candidates int, fresh int")


@query("example_remainders", _values("symbols", "('c')", "('c,d')", "('c,e')", "('d')", "('d,e')", "('e')"))
def _remainders(spark, d):
    """What the selection of the common pair adds."""
    chosen = spark.createDataFrame([("k", ["a", "b"])], "seq_key string, symbols array<string>")
    return named(candidates.difference_candidates(chosen, candidates.intersection_closure(_day_sets(spark)))).select("symbols")


_POWER = "power AS (SELECT t.seq_key, m.x, count(*) AS c FROM three t JOIN masks m ON t.mask & m.x = m.x GROUP BY ALL)"
query(
    "example_costs",
    f"""WITH {_THREE}, {_POWER} SELECT 'maximal' AS method, count(*) AS candidates FROM (SELECT DISTINCT seq_key, mask FROM three) UNION ALL SELECT 'closed', count(*) FROM closed WHERE upto = 3
UNION ALL SELECT 'power_set', count(*) FROM power UNION ALL SELECT 'apriori', count(*) FROM power WHERE c >= 2""",
)(lambda spark, d: candidates.candidate_costs(settled(user_days(spark, d).select("seq_key", "symbols"))))

_HOLD = lambda m: f"(SELECT count(*) FROM three s WHERE s.seq_key = o.seq_key AND s.mask & ({m}) = ({m}))"


@query(
    "example_membership",
    f"""WITH {_THREE}, x AS (SELECT CAST(sum(bit) AS BIGINT) AS x FROM sym WHERE symbol IN ('click', 'view')), o AS (SELECT DISTINCT seq_key, mask AS w, x FROM three, x),
p AS (SELECT 'overlap' AS evidence, seq_key, w, x, {_HOLD('o.x')} / {_HOLD('o.x & o.w')} AS p FROM o UNION ALL SELECT 'full', seq_key, w, x, {_HOLD('o.x | o.w')} / {_HOLD('o.w')} FROM o)
SELECT evidence, seq_key, {sql.names('w')} AS inside, round(CASE WHEN w & x = x THEN 1.0 ELSE p END, 6) AS p FROM p""",
)
def _membership(spark, d):
    """The chance that a window that is open with what a user did on one of three days comes to hold a click and a view."""
    days = settled(user_days(spark, d).select("seq_key", "symbols"))
    sets, opened = candidates.initial_candidates(days), days.select("seq_key", F.col("symbols").alias("inside")).distinct()
    pattern = days.select("seq_key").distinct().withColumn("symbols", F.array(F.lit("click"), F.lit("view")))
    one = lambda e: membership.membership(opened, pattern, sets, e).select(F.lit(e).alias("evidence"), "seq_key", F.array_join("inside", ",").alias("inside"), F.round("p", 6).alias("p"))
    return one("overlap").union(one("full"))


# --- planted behaviours ---

Behaviour = planted.Behaviour


def _planted(spark: SparkSession, behaviours: list, days: int, noise: float = 0.0, opt: Options = QUARTER) -> DataFrame:
    return mining.mine(planted.plant(spark, behaviours, days, noise).drop("truth_id"), opt).interesting


query("laundry_sundays", _values("symbols, encoding, intervals, frequency", "('dry,wash', 'coarse', '7', 20::BIGINT)"))(
    lambda spark, d: _planted(spark, [Behaviour(("wash", "dry"), (7,), 12, first_day=6, jitter_hours=3.0)], 140).select("symbols", "encoding", "intervals", "frequency")
)
#: Gaps in whole weeks.
WEEKLY, _WEEKLY = Options(span=SIX, fine_unit=7 * DAY, coarse="week"), {"fine_unit": 7 * DAY, "coarse": "week"}
query("every_other_week", f"SELECT seq_key, symbols, encoding, intervals, period FROM ({sql.interesting('pair', SIX, **_WEEKLY)}) WHERE period > 1")(
    lambda spark, d: mining.mine_grouped(pair_stream(spark, d), WEEKLY).where("period > 1").select("seq_key", "symbols", "encoding", "intervals", "period")
)

#: What differs, what is the same, the code: the longer, the more frequent, the more regular.
_ATTRIBUTES = (("length", "len", ("n",), "frequency"), ("frequency", "n", ("len",), "frequency"), ("periodicity", "-k", ("n", "len", "q", "m"), "fine"))


@query(
    "attributes_planted",
    f"WITH RECURSIVE {sql.ratios('s1', SIX)}, facts AS (SELECT n, len, q, fine_k AS k, len(fine_mu) AS m, saving_fine, saving_frequency, saving_fine = greatest(saving_fine, saving_coarse, saving_frequency) AS fine FROM scored) "
    + " UNION ALL ".join(
        f"""SELECT '{what}' AS what, count(*) AS steps, bool_and(s > b) AS higher FROM (SELECT s, lag(s) OVER (PARTITION BY {', '.join(same)} ORDER BY v) AS b FROM
  (SELECT DISTINCT {', '.join(same)}, {by} AS v, saving_{code} AS s FROM facts WHERE {'fine' if code == 'fine' else 'true'})) WHERE b IS NOT NULL"""
        for what, by, same, code in _ATTRIBUTES
    ),
)
def _attributes(spark, d):
    """Candidates that differ in one attribute: does the longer, the more frequent, the more regular one save more?"""
    scored = scoring.compression(occurrences("s1", spark, d), scoring.stream_totals(sequences.s1(spark, d)))
    facts, out = settled(scored.select("n", "len", "q", F.col("mistakes").alias("k"), F.size("intervals").alias("m"), "saving_fine", "saving_frequency", (F.col("encoding") == "fine").alias("fine"))), None
    for what, by, same, code in _ATTRIBUTES:
        rows = facts.where("fine" if code == "fine" else "true").select(*same, F.expr(by).alias("v"), F.col(f"saving_{code}").alias("s")).distinct()
        steps = rows.withColumn("b", F.lag("s").over(Window.partitionBy(*same).orderBy("v"))).where("b IS NOT NULL")
        row = steps.agg(F.lit(what).alias("what"), F.count(F.lit(1)).alias("steps"), F.bool_and(F.col("s") > F.col("b")).alias("higher"))
        out = row if out is None else out.union(row)
    return out


@query("ordering_planted", _values("symbols, n_perms, ordering", "('door,key', 1::BIGINT, 'total')", "('cup,pan', 2, 'unordered')"))
def _ordering(spark, d):
    ev = planted.plant(spark, [Behaviour(("key", "door"), (1,), 8), Behaviour(("cup", "pan"), (1,), 18, shuffled=True)], 60, seed=3).drop("truth_id")
    ep = settled(windows.episode_sets(ev, 15 * MINUTE))
    occ = scoring.disjoint_occurrences(scoring.assign_episodes(candidates.intersection_closure(ep).where(F.size("symbols") == 2), ep))
    return named(ordering.ordering_class(ordering.permutations(occ), 0.7)).select("symbols", "n_perms", "ordering")


#: What the codes save by hand: the daily pair 2 * 29 + 2 * 30 - 9 = 109 and the triple 3 * 12 + 2 * 13 - 13 = 49 (of
#: it a pair, 2 * 12 + 2 * 13 - 13 = 37, in five minutes); the Sunday pair 2 * 3 + 2 * 4 - 9 = 5 once it fits, before
#: that each of its symbols 3 + 2 * 4 - 9 = 2.  The stream is 107 events or 321 units.
_SAVED = {"5": 109 + 37 + 4, "10": 109 + 49 + 4, "15": 163, "20": 163, "30": 163, "60": 163}


@query("sweep_home", _values("setting, ratio, peak", *(f"('{m}', round(321 / (321 - {s})::DOUBLE, 3), {str(s == 163).lower()})" for m, s in _SAVED.items())))
def _sweep(spark, d):
    """Activities of at most fifteen minutes: the compression rises with the span and is flat from there on."""
    ev = settled(planted.plant(spark, planted.sweep_behaviours(), 30).drop("truth_id"))
    rows = mining.sweep(ev, [(str(m), Options(span=m * MINUTE)) for m in (5, 10, 15, 20, 30, 60)])
    top = rows.agg(F.max("overall_ratio")).first()[0]
    return rows.select("setting", F.round("overall_ratio", 3).alias("ratio"), (F.col("overall_ratio") >= top - 1e-9).alias("peak"))


def _home(spark: SparkSession, noise: float, behaviours: list) -> DataFrame:
    found = _planted(spark, behaviours, 270, noise, Options(span=15 * MINUTE, anchor="pattern"))
    return hierarchy.recovery_rates(hierarchy.recovery(planted.truth(spark, behaviours), found)).select("kind", "planted", "recovered")


query("home_behaviours", _values("kind, planted, recovered", "('periodic', 13::BIGINT, 13::BIGINT)", "('random', 10, 10)"))(lambda spark, d: _home(spark, 0.0, planted.home_behaviours()))
query("home_behaviours_noisy")(lambda spark, d: _home(spark, 2.0, planted.noisy_home()))


def _routine(spark: SparkSession, days: int = 90, noise: float = 0.5) -> DataFrame:
    return settled(planted.plant(spark, planted.routine_behaviours(), days, noise).drop("truth_id"))


#: Growing spans: activities, then the morning and the evening that they make.
ROUTINE = [Options(span=15 * MINUTE, anchor="pattern", min_len=2), Options(span=HOUR, anchor="pattern", min_len=2)]


@query(
    "routine_states",
    _values(
        "level, state", *(f"({level}, '{state}')" for level, state in (
            (1, "{bed,light,shower}"), (1, "{kettle,radio,toast}"), (1, "{door,light,sofa}"), (1, "{plate,radio,stove}"), (1, "{desk,lamp,laptop}"),
            (2, "{{bed,light,shower},{kettle,radio,toast}}"), (2, "{{door,light,sofa},{plate,radio,stove}}"), (3, "root"),
        ))
    ),
)
def _states(spark, d):
    """What two passes with growing spans make of the planted activities, above the symbols."""
    return hierarchy.hhmm_states(hierarchy.passes(_routine(spark, noise=0.0), ROUTINE)).where("level > 0")


@query("routine_model", _values("what, bad", "('vertical', 0::BIGINT)", "('horizontal', 0)", "('unreached', 0)"))
def _model(spark, d):
    model = hierarchy.build_model(hierarchy.passes(_routine(spark), ROUTINE))
    return hierarchy.validate_model(model.vertical, model.horizontal).select("what", "bad")


_SPLIT = (planted.START + 60 * planted.DAY_S) * 1_000_000


@query("routine_prediction")
def _prediction(spark, d):
    """The next event with and without patterns, learned from sixty days and asked on thirty."""
    ev = _routine(spark)
    flat, deep = hierarchy.prediction_accuracy(ev, _SPLIT), hierarchy.model_accuracy(ev, _SPLIT, ROUTINE)
    return flat.select(F.lit("flat").alias("way"), "*").union(deep.select(F.lit("patterns"), "*"))


query("routine_prediction_gain", _values("gain", "(true)"))(lambda spark, d: _prediction(spark, d).agg((F.max_by("accuracy", "way") > F.min_by("accuracy", "way") + 0.1).alias("gain")))
query(
    "due_planted",
    f"""WITH RECURSIVE {sql.selection('pair', SIX, **_WEEKLY)}, last AS (SELECT seq_key, x, max(anchor_tick) AS t FROM occ GROUP BY ALL), mu AS (SELECT seq_key, x, encoding, n, CASE encoding WHEN 'fine' THEN fine_mu ELSE coarse_mu END AS mu FROM picked JOIN figures USING (seq_key, x) WHERE encoding <> 'frequency')
SELECT seq_key, {sql.names('x')} AS symbols, encoding, strftime(make_timestamp(CAST(t + mu[CAST((n - 1) % len(mu) + 1 AS INTEGER)] * {7 * DAY} AS BIGINT)), '%Y-%m-%d') AS due FROM mu JOIN last USING (seq_key, x)""",
)(lambda spark, d: _due(spark, d))


def _due(spark: SparkSession, d: str) -> DataFrame:
    """The day on which each user's next click, view or pair of them is expected."""
    due = hierarchy.due_at(mining.mine_grouped(pair_stream(spark, d), WEEKLY), WEEKLY)
    return due.select("seq_key", "symbols", "encoding", F.date_format(F.timestamp_micros("due_tick"), "yyyy-MM-dd").alias("due"))


# --- runs over the given tables ---


@query("nine_months_s5c", sql.interesting("s5n", DAY))
def _nine_months(spark, d):
    """Nine months of orders by region, a batch and a refresh for each third of them, every time in a store
    opened anew."""
    month = F.date_format("ts", "yyyy-MM")
    ev = settled(sequences.s5c(spark, d).select("seq_key", "eid", "symbol", "tick", month.alias("month")).where("month >= '1995-01' AND month <= '1995-09'"))
    path, out = new_folder(spark, "pattern-store-months"), None
    for first in (1, 4, 7):
        store = incremental.PatternStore(spark, path, Options(span=DAY))
        store.ingest(ev.where(F.col("month").between(f"1995-0{first}", f"1995-0{first + 2}")).drop("month"))
        out = store.refresh()
    return rounded(out)


query("decoded_s1", sql.SEQUENCES["s1"])(lambda spark, d: surface.decoded(sequences.s1(spark, d), OPTIONS["s1"]))
query("decoded_pair", f"SELECT count(*) AS n FROM ({sql.SEQUENCES['pair']})")(
    lambda spark, d: surface.decoded(pair_stream(spark, d), OPTIONS["s1"]).join(pair_stream(spark, d).drop("ts"), ["seq_key", "eid", "symbol", "tick"]).agg(F.count(F.lit(1)).alias("n"))
)
query("interesting_shuffled_s1", sql.interesting("s1r", SIX))(lambda spark, d: rounded(mining.mine_grouped(sequences.shuffled(sequences.s1(spark, d)), OPTIONS["s1"])))


@query(
    "noise_control_s1",
    " UNION ALL ".join(f"SELECT '{s}' AS stream, count(*) AS patterns, count(*) FILTER (kind = 'periodic') AS periodic FROM ({sql.interesting(q, SIX)})" for s, q in (("events", "s1"), ("shuffled", "s1r"))),
)
def _noise(spark, d):
    """Patterns, and periodic ones among them, in the events and in the same events with symbols dealt anew."""
    ev, out = sequences.s1(spark, d), None
    for name, stream in (("events", ev), ("shuffled", sequences.shuffled(ev))):
        row = mining.mine_grouped(stream, OPTIONS["s1"]).agg(F.lit(name).alias("stream"), F.count(F.lit(1)).alias("patterns"), F.count_if(F.col("kind") == "periodic").alias("periodic"))
        out = row if out is None else out.union(row)
    return out


# --- the SQL surface ---


def _as_table(spark: SparkSession, d: str) -> None:
    surface.register(spark)
    sequences.s1(spark, d).select("seq_key", "eid", "symbol", "tick").createOrReplaceTempView("_events_s1")


@query("sql_mine_s1", sql.interesting("s1", SIX))
def _sql_mine(spark, d):
    _as_table(spark, d)
    return rounded(spark.sql(f"SELECT * FROM mine_patterns(TABLE(SELECT * FROM _events_s1) PARTITION BY seq_key ORDER BY (tick, eid), {SIX}L)"))


@query("sql_windows_s1", f"WITH {sql.closed('s1', SIX)} SELECT {', '.join('w.' + c for c in WINDOW_COLUMNS)}, {sql.names('e.mask')} AS symbols FROM win w JOIN ep e ON e.seq_key = w.seq_key AND e.epid = w.epid")
def _sql_windows(spark, d):
    _as_table(spark, d)
    return spark.sql(f"SELECT * FROM windows_of(TABLE(SELECT * FROM _events_s1) PARTITION BY seq_key ORDER BY (tick, eid), {SIX}L)")


@query("sql_power_set_s1", ORACLES["powerset_supports_s1"])
def _sql_power(spark, d):
    """Supports of all parts of all windows, with the parts from a lateral table function."""
    surface.register(spark)
    ev = sequences.s1(spark, d)
    named(candidates.initial_candidates(windows.episode_sets(ev, SIX, None, windows.small_alphabet(ev)))).withColumnRenamed("symbols", "whole").createOrReplaceTempView("_sets_s1")
    return spark.sql("SELECT seq_key, p.symbols, sum(n_ep) AS n_ep FROM _sets_s1, LATERAL power_set(whole) p GROUP BY seq_key, p.symbols")


@query(
    "sql_best_period_s1",
    f"WITH RECURSIVE {sql.occurrences('s1', SIX)}, {sql.gaps('g', 'fine', HOUR)}, {sql.templates('t', 'g')}, all_gaps AS (SELECT DISTINCT seq_key, x FROM g) SELECT seq_key, {sql.names('x')} AS symbols, coalesce(period, 0) AS period FROM all_gaps LEFT JOIN t_period USING (seq_key, x)",
)
def _sql_period(spark, d):
    surface.register(spark)
    named(scoring.gap_sequence(occurrences("s1", spark, d))).createOrReplaceTempView("_gaps_s1")
    return spark.sql("SELECT seq_key, symbols, best_period(concat(i, ':', gap)) AS period FROM _gaps_s1 GROUP BY seq_key, symbols")


