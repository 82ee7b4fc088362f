"""Queries around the miner: ordering, membership, incremental and streaming runs, models, baselines."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mdlseq.operators import baselines, candidates, hierarchy, incremental, membership, mining, ordering, scoring, windows
from mdlseq.plans import sql
from mdlseq.plans.core_queries import OPTIONS, SIX, UNITS_OF, WEEKS, _sets, named, occurrences, rounded
from mdlseq.plans.lineage import new_folder, settled
from mdlseq.plans.registry import query
from mdlseq.sources import sequences

# --- ordering ---

_PERMS = f"""WITH RECURSIVE {sql.occurrences('s1', SIX)}, perms AS (SELECT o.seq_key, o.x, o.epid, string_agg(s.symbol, '>' ORDER BY f.pos) AS perm FROM occ o
  JOIN firsts f ON f.seq_key = o.seq_key AND f.epid = o.epid AND f.bit & o.x <> 0 JOIN sym s USING (bit) GROUP BY ALL),
counted AS (SELECT seq_key, x, perm, count(*) AS cnt FROM perms GROUP BY ALL), shares AS (SELECT *, cnt / sum(cnt) OVER (PARTITION BY seq_key, x) AS share FROM counted)"""
query("permutations_s1", f"{_PERMS} SELECT seq_key, {sql.names('x')} AS symbols, perm, cnt, share FROM shares")(lambda spark, d: named(ordering.permutations(occurrences("s1", spark, d))))
query(
    "permutations_tied_s4",
    f"""WITH RECURSIVE {sql.occurrences('s4', WEEKS)}, tied AS (SELECT o.seq_key, o.x, o.epid, e.tick, string_agg(s.symbol, '=' ORDER BY s.symbol) AS part FROM occ o
  JOIN firsts f ON f.seq_key = o.seq_key AND f.epid = o.epid AND f.bit & o.x <> 0 JOIN ev e ON e.seq_key = f.seq_key AND e.pos = f.pos JOIN sym s USING (bit) GROUP BY ALL),
perms AS (SELECT seq_key, x, epid, string_agg(part, '>' ORDER BY tick) AS perm FROM tied GROUP BY ALL), counted AS (SELECT seq_key, x, perm, count(*) AS cnt FROM perms GROUP BY ALL)
SELECT seq_key, {sql.names('x')} AS symbols, perm, cnt FROM counted""",
)(lambda spark, d: named(ordering.permutations(occurrences("s4", spark, d), ties="set")).drop("share"))
query(
    "ordering_class_s1",
    f"""{_PERMS} SELECT seq_key, {sql.names('x')} AS symbols, n_perms, top_share, round(CASE WHEN n_perms = 1 THEN 0.0 ELSE bits / log2(n_perms) END, 6) AS entropy,
  CASE WHEN n_perms = 1 THEN 'total' WHEN top_share > 0.5 THEN 'partial' ELSE 'unordered' END AS ordering
FROM (SELECT seq_key, x, count(*) AS n_perms, max(share) AS top_share, sum(-share * log2(share)) AS bits FROM shares GROUP BY ALL)""",
)(lambda spark, d: named(ordering.ordering_class(ordering.permutations(occurrences("s1", spark, d)))).withColumn("entropy", F.round("entropy", 6)))
query(
    "precedence_s1",
    f"""WITH RECURSIVE {sql.occurrences('s1', SIX)} SELECT o.seq_key, {sql.names('o.x')} AS symbols, sa.symbol AS a, sb.symbol AS b, avg(CASE WHEN fa.pos < fb.pos THEN 1.0 ELSE 0.0 END) AS share
FROM occ o JOIN firsts fa ON fa.seq_key = o.seq_key AND fa.epid = o.epid AND fa.bit & o.x <> 0 JOIN firsts fb ON fb.seq_key = o.seq_key AND fb.epid = o.epid AND fb.bit & o.x <> 0 AND fa.bit < fb.bit
JOIN sym sa ON sa.bit = fa.bit JOIN sym sb ON sb.bit = fb.bit GROUP BY o.seq_key, o.x, sa.symbol, sb.symbol""",
)(lambda spark, d: named(ordering.precedence(occurrences("s1", spark, d))))

# --- membership: closed candidates of two or more symbols, in the window after each event ---


def _patterns(ep: DataFrame) -> DataFrame:
    return candidates.intersection_closure(ep).where(F.size("symbols") > 1)


def _replay(evidence: str, alpha: float = 0.0):
    def run(spark, d):
        ev, ep = sequences.s1(spark, d), settled(_sets("s1", spark, d))
        out = membership.membership_replay(ev, SIX, _patterns(ep), candidates.initial_candidates(ep), evidence, alpha)
        return named(out).select("seq_key", "eid", F.array_join("inside", ",").alias("inside"), "symbols", F.round("p", 6).alias("p"))

    return run


def _replay_ctes(evidence: str, alpha: float = 0.0) -> str:
    count = lambda m: f"(SELECT coalesce(sum(c), 0) FROM distinct_sets s WHERE s.seq_key = o.seq_key AND s.mask & ({m}) = ({m}))"
    share = lambda a, b: f"(CAST({count(a)} AS DOUBLE) + {alpha}) / ({count(b)} + {2 * alpha})"
    p = share("o.x", "o.x & o.w")
    if evidence == "full":
        p = f"CASE WHEN {count('o.w')} > 0 THEN {share('o.x | o.w', 'o.w')} ELSE {p} END"
    return f"""{sql.closed('s1', SIX)}, opened AS MATERIALIZED (SELECT DISTINCT f.seq_key, f.eid, c.x, (SELECT CAST(sum(DISTINCT s.bit) AS BIGINT) FROM ev e JOIN sym s USING (symbol)
  WHERE e.seq_key = f.seq_key AND e.pos BETWEEN f.lft AND f.pos) AS w FROM framed f JOIN cand c ON c.seq_key = f.seq_key AND bit_count(c.x) > 1),
o AS (SELECT DISTINCT seq_key, x, w FROM opened), p AS MATERIALIZED (SELECT seq_key, x, w, CASE WHEN w & x = x THEN 1.0 ELSE {p} END AS p FROM o)"""


def _replay_sql(evidence: str, alpha: float = 0.0) -> str:
    return f"""WITH {_replay_ctes(evidence, alpha)}
SELECT opened.seq_key, eid, {sql.names('opened.w')} AS inside, {sql.names('opened.x')} AS symbols, round(p, 6) AS p FROM opened JOIN p ON p.seq_key = opened.seq_key AND p.x = opened.x AND p.w = opened.w"""


query("membership_replay_s1", _replay_sql("overlap"))(_replay("overlap"))
query("membership_full_s1", _replay_sql("full"))(_replay("full"))
query("membership_smoothed_s1", _replay_sql("overlap", 1.0))(_replay("overlap", 1.0))


@query("membership_stats_s1", f"WITH {sql.closed('s1', SIX)} SELECT c.seq_key, {sql.names('c.x')} AS symbols, c.n_ep AS n_occ, w.n AS n_windows, (SELECT count(*) FROM cand p WHERE p.seq_key = c.seq_key AND p.x & c.x = p.x) AS n_subsets FROM cand c JOIN (SELECT seq_key, count(*) AS n FROM ep GROUP BY ALL) w USING (seq_key)")
def _stats(spark, d):
    ep = settled(_sets("s1", spark, d))
    cands = settled(candidates.intersection_closure(ep))
    subsets, counts, total = membership.membership_stats(cands, cands, candidates.initial_candidates(ep))
    parts = subsets.groupBy("seq_key", "symbols").agg(F.count(F.lit(1)).alias("n_subsets"))
    return named(counts.join(parts, ["seq_key", "symbols"]).join(total, "seq_key"))


@query(
    "membership_accuracy_s1",
    f"""WITH {_replay_ctes('overlap')}, home AS MATERIALIZED (SELECT e.seq_key, e.eid, min(w.epid) AS epid FROM ev e JOIN win w ON w.seq_key = e.seq_key AND e.pos BETWEEN w.first_pos AND w.last_pos GROUP BY ALL),
met AS (SELECT p.p, CASE WHEN m.mask & opened.x = opened.x THEN 1.0 ELSE 0.0 END AS came FROM opened JOIN p ON p.seq_key = opened.seq_key AND p.x = opened.x AND p.w = opened.w
  JOIN home h ON h.seq_key = opened.seq_key AND h.eid = opened.eid JOIN ep m ON m.seq_key = h.seq_key AND m.epid = h.epid)
SELECT CAST(least(floor(p * 10), 9) AS INTEGER) AS decile, count(*) AS n, round(avg(p), 6) AS mean_p, round(avg(came), 6) AS share, round(avg(pow(p - came, 2)), 6) AS sq FROM met GROUP BY 1""",
)
def _accuracy(spark, d):
    ev, ep = sequences.s1(spark, d), settled(_sets("s1", spark, d))
    replay = membership.membership_replay(ev, SIX, _patterns(ep), candidates.initial_candidates(ep))
    last = windows.episode_events(ev, windows.maximal_episodes(ev, SIX)).groupBy("seq_key", "eid").agg(F.min("epid").alias("epid"))
    final = last.join(ep.select("seq_key", "epid", F.col("symbols").alias("inside_end")), ["seq_key", "epid"]).drop("epid")
    out = membership.membership_accuracy(replay, final)
    return out.select("decile", "n", *[F.round(c, 6).alias(c) for c in ("mean_p", "share", "sq")])


# --- incremental ---


def store_of(spark, name: str, opt) -> incremental.PatternStore:
    return incremental.PatternStore(spark, new_folder(spark, f"pattern-store-{name}"), opt)


def _incremental(seq: str, cuts: int):
    """Every batch meets a store that was opened anew."""

    def run(spark, d):
        ev = settled(getattr(sequences, seq)(spark, d).select("seq_key", "eid", "symbol", "tick"))
        low, high = ev.agg(F.min("tick"), F.max("tick")).first()
        edges = [low + (high + 1 - low) * i // cuts for i in range(cuts + 1)]
        path = new_folder(spark, f"pattern-store-{seq}")
        for a, b in zip(edges, edges[1:], strict=False):
            incremental.PatternStore(spark, path, OPTIONS[seq]).ingest(ev.where((F.col("tick") >= a) & (F.col("tick") < b)))
        return rounded(incremental.PatternStore(spark, path, OPTIONS[seq]).refresh())

    return run


query("incremental_s1", sql.interesting("s1", SIX))(_incremental("s1", 3))
query("incremental_s4", sql.interesting("s4", WEEKS, **UNITS_OF["s4"]))(_incremental("s4", 3))

# --- models ---

_MOVES = f"SELECT symbol AS source, nxt AS target, count(*) AS cnt FROM (SELECT *, lead(symbol) OVER (PARTITION BY seq_key ORDER BY tick, eid) AS nxt FROM ({sql.SEQUENCES['s1']})) WHERE nxt IS NOT NULL GROUP BY ALL"
query("markov_s1", f"SELECT *, cnt / sum(cnt) OVER (PARTITION BY source) AS p FROM ({_MOVES})")(lambda spark, d: hierarchy.markov_predictor(sequences.s1(spark, d)))
query("next_event_s1", f"SELECT source, first(target ORDER BY cnt DESC, target) AS target FROM ({_MOVES}) GROUP BY source")(lambda spark, d: hierarchy.next_event(hierarchy.markov_predictor(sequences.s1(spark, d))))
_SPLIT = 1_706_140_800_000_000
query(
    "prediction_accuracy_s1",
    f"""WITH e AS (SELECT *, lead(symbol) OVER (PARTITION BY seq_key, tick >= {_SPLIT} ORDER BY tick, eid) AS nxt FROM ({sql.SEQUENCES['s1']})),
best AS (SELECT symbol, first(nxt ORDER BY c DESC, nxt) AS nxt FROM (SELECT symbol, nxt, count(*) AS c FROM e WHERE tick < {_SPLIT} AND nxt IS NOT NULL GROUP BY ALL) GROUP BY symbol)
SELECT count(*) AS n, CAST(sum(CASE WHEN b.nxt = e.nxt THEN 1 ELSE 0 END) AS BIGINT) AS hits, sum(CASE WHEN b.nxt = e.nxt THEN 1 ELSE 0 END) / count(*) AS accuracy
FROM e LEFT JOIN best b USING (symbol) WHERE tick >= {_SPLIT} AND e.nxt IS NOT NULL""",
)(lambda spark, d: hierarchy.prediction_accuracy(sequences.s1(spark, d), _SPLIT))


_MINED = f"""WITH RECURSIVE {sql.selection('s6', 2, **UNITS_OF['s6'])}, perms AS (SELECT o.x, o.seq_key, o.occ_no, string_agg(s.symbol, '>' ORDER BY f.pos) AS perm FROM occ o JOIN picked USING (seq_key, x)
  JOIN firsts f ON f.seq_key = o.seq_key AND f.epid = o.epid AND f.bit & o.x <> 0 JOIN sym s USING (bit) WHERE bit_count(o.x) > 1 GROUP BY ALL),
pooled AS (SELECT '{{' || {sql.names('x')} || '}}' AS parent, perm, count(*) AS cnt FROM perms GROUP BY ALL)"""


def mined(spark, d) -> hierarchy.Levels:
    return hierarchy.passes(sequences.s6(spark, d), [OPTIONS["s6"]])


def _mined_perms(spark, d) -> DataFrame:
    return hierarchy.pattern_permutations(mined(spark, d).patterns[0])


query("hhmm_vertical_s6", f"{_MINED} SELECT parent, child, c / sum(c) OVER (PARTITION BY parent) AS p FROM (SELECT parent, string_split(perm, '>')[1] AS child, sum(cnt) AS c FROM pooled GROUP BY ALL)")(
    lambda spark, d: hierarchy.vertical_transitions(_mined_perms(spark, d))
)
query(
    "hhmm_horizontal_s6",
    f"""{_MINED} SELECT parent, source, target, c / sum(c) OVER (PARTITION BY parent, source) AS p FROM (SELECT parent, w[i] AS source, coalesce(w[i + 1], 'end') AS target, sum(cnt) AS c
  FROM (SELECT parent, cnt, string_split(perm, '>') AS w, unnest(range(1, len(string_split(perm, '>')) + 1)) AS i FROM pooled) GROUP BY ALL)""",
)(lambda spark, d: hierarchy.horizontal_transitions(_mined_perms(spark, d)))
_TOP = f"""{_MINED}, used AS (SELECT DISTINCT o.seq_key, unnest(o.own) AS pos FROM occ o JOIN picked USING (seq_key, x) WHERE bit_count(o.x) > 1),
top AS MATERIALIZED (SELECT e.seq_key, e.eid, e.symbol, e.tick FROM ev e ANTI JOIN used u ON u.seq_key = e.seq_key AND u.pos = e.pos
  UNION ALL SELECT o.seq_key, (SELECT min(e.eid) FROM ev e WHERE e.seq_key = o.seq_key AND list_contains(o.own, e.pos)), '{{' || {sql.names('o.x')} || '}}', o.anchor_tick FROM occ o JOIN picked USING (seq_key, x) WHERE bit_count(o.x) > 1)"""
query("abstracted_s6", f"{_TOP} SELECT seq_key, eid, symbol, tick FROM top")(lambda spark, d: mined(spark, d).streams[-1])
query(
    "hhmm_top_s6",
    f"""{_TOP}, moved AS (SELECT symbol, lead(symbol) OVER o AS nxt FROM top WINDOW o AS (PARTITION BY seq_key, tick // {sql.DAY} ORDER BY tick, eid))
SELECT 'root' AS parent, source, target, c / sum(c) OVER (PARTITION BY source) AS p FROM (SELECT symbol AS source, coalesce(nxt, 'end') AS target, count(*) AS c FROM moved GROUP BY ALL)""",
)(lambda spark, d: hierarchy.root_transitions(mined(spark, d).streams[-1])[1])
query(
    "hhmm_validation_s6",
    f"""{_TOP}, p AS (SELECT DISTINCT parent FROM pooled), steps AS (SELECT parent, string_split(perm, '>') AS w FROM pooled), s AS (SELECT DISTINCT parent, unnest(w) AS source FROM steps)
SELECT 'vertical' AS what, (SELECT count(*) FROM p) + 1 AS rows, CAST(0 AS BIGINT) AS bad UNION ALL SELECT 'horizontal', (SELECT count(*) FROM s) + (SELECT count(DISTINCT symbol) FROM top), 0 UNION ALL SELECT 'unreached', 0, 0""",
)(lambda spark, d: hierarchy.validate_model((m := hierarchy.build_model(mined(spark, d))).vertical, m.horizontal))
query("hhmm_states_s6", f"{_MINED} SELECT 0 AS level, symbol AS state FROM sym UNION ALL SELECT DISTINCT 1, parent FROM pooled UNION ALL SELECT 2, 'root'")(lambda spark, d: hierarchy.hhmm_states(mined(spark, d)))
query("hhmm_emissions_s1", "SELECT DISTINCT event_type AS state, event_type AS symbol, 1.0::DOUBLE AS p FROM events")(lambda spark, d: hierarchy.emissions(sequences.s1(spark, d)))
query("prediction_with_patterns_s6")(lambda spark, d: hierarchy.model_accuracy(sequences.s6(spark, d), 4, [OPTIONS["s6"]]))
query(
    "due_s1",
    f"""WITH RECURSIVE {sql.selection('s1', SIX)}, last AS (SELECT seq_key, x, max(anchor_tick) AS t FROM occ GROUP BY ALL), mu AS (SELECT seq_key, x, encoding, n, CASE encoding WHEN 'fine' THEN fine_mu ELSE coarse_mu END AS mu FROM picked JOIN figures USING (seq_key, x) WHERE encoding <> 'frequency')
SELECT seq_key, {sql.names('x')} AS symbols, encoding, CAST(t + mu[CAST((n - 1) % len(mu) + 1 AS INTEGER)] * CASE encoding WHEN 'fine' THEN {sql.HOUR} ELSE {sql.DAY} END AS BIGINT) AS due_tick FROM mu JOIN last USING (seq_key, x)""",
)(lambda spark, d: hierarchy.due_at(mining.mine_grouped(sequences.s1(spark, d), OPTIONS["s1"]), OPTIONS["s1"]))

# --- baselines ---

_TX = "SELECT o_custkey AS cust, o_orderkey AS tid, CAST(o_orderdate AS DATE) AS day, list_sort(list(DISTINCT p_brand)) AS items FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL"
query("transactions_s5b", f"SELECT cust, tid, CAST(day AS VARCHAR) AS day, list_aggregate(items, 'string_agg', ',') AS items FROM ({_TX})")(lambda spark, d: sequences.transactions(spark, d).withColumns({"items": F.array_join("items", ","), "day": F.col("day").cast("string")}))


#: The share of the customers that a sequence needs.
_SHARE = 0.4


def _support(spark, d) -> int:
    return max(2, int(sequences.read(spark, d, "customer").count() * _SHARE))


def _levels(tx: str, gap: tuple[int, int] | None, share: float = _SHARE, longest: int = 4, with_pairs: bool = True) -> str:
    """Frequent sequences of single items (and item pairs) up to a length, by joins on a customer's transactions."""
    least = f"(SELECT greatest(2, CAST(floor(count(*) * {share}) AS BIGINT)) FROM customer)"
    cond = "b.place > a.place" if gap is None else f"b.day - a.day > {gap[0]} AND b.day - a.day <= {gap[1]}"
    keep = "min(b.place) AS place, min(b.day) AS day" if gap is None else "b.place AS place, b.day AS day"
    group = "GROUP BY a.cust, a.seq || '>' || b.item, a.length" + ("" if gap is None else ", b.place, b.day")
    pairs = f""",
pairs AS (SELECT a.cust, a.place, a.day, a.item || '+' || b.item AS item FROM one a JOIN one b ON a.cust = b.cust AND a.place = b.place AND a.item < b.item),
f2 AS (SELECT item FROM pairs GROUP BY item HAVING count(DISTINCT cust) >= {least})""" if with_pairs else ""
    more = " UNION ALL SELECT cust, place, day, item FROM pairs WHERE item IN (SELECT item FROM f2)" if with_pairs else ""
    out = f"""tx AS MATERIALIZED ({tx}), placed AS (SELECT *, dense_rank() OVER (PARTITION BY cust ORDER BY day, tid) AS place FROM tx),
one AS (SELECT DISTINCT cust, place, day, unnest(items) AS item FROM placed), f1 AS MATERIALIZED (SELECT item FROM one GROUP BY item HAVING count(DISTINCT cust) >= {least}){pairs},
m AS MATERIALIZED (SELECT * FROM one WHERE item IN (SELECT item FROM f1){more}),
s1 AS MATERIALIZED (SELECT cust, item AS seq, 1 AS length, {'min(place) AS place, min(day) AS day' if gap is None else 'place, day'} FROM m GROUP BY {'cust, item' if gap is None else 'ALL'})"""
    for n in range(1, longest + 1):
        out += f""",
k{n} AS MATERIALIZED (SELECT seq, length, count(DISTINCT cust) AS support FROM s{n} GROUP BY ALL HAVING count(DISTINCT cust) >= {least})"""
        if n < longest:
            out += f""",
s{n + 1} AS MATERIALIZED (SELECT a.cust, a.seq || '>' || b.item AS seq, CAST(a.length + 1 AS INTEGER) AS length, {keep} FROM s{n} a JOIN k{n} USING (seq) JOIN m b ON a.cust = b.cust AND {cond} {group})"""
    return out + ", levels AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT * FROM k{n}" for n in range(1, longest + 1)) + ")"


def _joined(df: DataFrame) -> DataFrame:
    return df.withColumn("seq", F.array_join("seq", ">"))


_GAP = (7, 400)
query("sequences_all_tx", f"WITH {_levels(_TX, None)} SELECT seq, length, support FROM levels")(lambda spark, d: _joined(baselines.sequences_all(sequences.transactions(spark, d), _support(spark, d))))
query("sequences_generalised_tx", f"WITH {_levels(_TX, _GAP)} SELECT seq, length, support FROM levels")(
    lambda spark, d: _joined(baselines.generalised_sequences(sequences.transactions(spark, d), _support(spark, d), *_GAP))
)
_SLID = f"""SELECT DISTINCT a.cust, a.tid, a.day, b.day AS last_day, (SELECT list_sort(list_distinct(flatten(list(c.items)))) FROM base c WHERE c.cust = a.cust AND c.day BETWEEN a.day AND b.day) AS items
FROM base a JOIN base b ON a.cust = b.cust AND b.day BETWEEN a.day AND a.day + 30"""
query("transactions_slid", f"WITH base AS MATERIALIZED ({_TX}) SELECT cust, tid, CAST(day AS VARCHAR) AS day, CAST(last_day AS VARCHAR) AS last_day, list_aggregate(items, 'string_agg', ',') AS items FROM ({_SLID})")(
    lambda spark, d: baselines.slid(sequences.transactions(spark, d), 30).withColumns({"items": F.array_join("items", ","), "day": F.col("day").cast("string"), "last_day": F.col("last_day").cast("string")})
)
query("sequences_sliding_tx")(lambda spark, d: _joined(baselines.generalised_sequences(sequences.transactions(spark, d), _support(spark, d), *_GAP, window=30, max_items=2)))
_GROUPED = f"""SELECT cust, tid, day, list_sort(list_distinct(items || list_transform(items, lambda i: 'Group#' || CAST(CAST(regexp_extract(i, '#([0-9]+)', 1) AS INTEGER) % 3 AS VARCHAR)))) AS items FROM ({_TX})"""
query("transactions_taxonomy", f"SELECT cust, tid, list_aggregate(items, 'string_agg', ',') AS items FROM ({_GROUPED})")(
    lambda spark, d: baselines.with_taxonomy(sequences.transactions(spark, d), sequences.brand_taxonomy(spark, d)).select("cust", "tid", F.array_join("items", ",").alias("items"))
)
query("sequences_taxonomy_tx")(
    lambda spark, d: _joined(baselines.generalised_sequences(sequences.transactions(spark, d), _support(spark, d) * 3 // 2, *_GAP, max_items=1, taxonomy=sequences.brand_taxonomy(spark, d)))
)
#: Brands in groups and a higher support: the variants that skip lengths make candidates from candidates.
_HIGH = 0.96
_BY_GROUP = f"SELECT cust, tid, day, list_sort(list_distinct(list_transform(items, lambda i: 'Group#' || CAST(CAST(regexp_extract(i, '#([0-9]+)', 1) AS INTEGER) % 3 AS VARCHAR)))) AS items FROM ({_TX})"
_MAXIMAL = f"""WITH {_levels(_BY_GROUP, None, _HIGH, 5, False)} SELECT seq, length, support FROM levels a
WHERE NOT EXISTS (SELECT 1 FROM levels b WHERE b.length > a.length AND regexp_matches('>' || b.seq || '>', '>' || replace(a.seq, '>', '>(.*>)?') || '>'))"""


def _high(spark, d) -> int:
    return max(2, int(sequences.read(spark, d, "customer").count() * _HIGH))


query("sequences_maximal_tx", _MAXIMAL)(lambda spark, d: _joined(baselines.maximal_sequences(baselines.sequences_all(sequences.grouped_transactions(spark, d), _high(spark, d), max_items=1))))
query("sequences_some_tx", _MAXIMAL)(lambda spark, d: _joined(baselines.sequences_some(sequences.grouped_transactions(spark, d), _high(spark, d), 1)))
query("sequences_dynamic_tx", _MAXIMAL)(lambda spark, d: _joined(baselines.sequences_dynamic(sequences.grouped_transactions(spark, d), _high(spark, d), 2, 1)))
query("sequences_prefix_span_tx", f"WITH {_levels(_TX, None)} SELECT seq, length, support FROM levels")(lambda spark, d: _joined(baselines.prefix_span(sequences.transactions(spark, d), _support(spark, d))))
query("taxonomy_closure", "SELECT n_name AS child, r_name AS ancestor, 1 AS depth FROM nation JOIN region ON n_regionkey = r_regionkey UNION ALL SELECT n_name, 'WORLD', 2 FROM nation UNION ALL SELECT r_name, 'WORLD', 1 FROM region UNION ALL SELECT * FROM (VALUES ('view', 'browse', 1), ('click', 'browse', 1), ('signup', 'commit', 1), ('purchase', 'commit', 1), ('error', 'fault', 1))")(
    lambda spark, d: baselines.taxonomy_closure(sequences.taxonomy(spark, d))
)
_SLIDE = f"slid AS MATERIALIZED (SELECT DISTINCT seq_key, symbol, tick, unnest(range(tick - 3, tick + 1)) AS win FROM ({sql.SEQUENCES['s6']})), wins AS (SELECT count(*) AS w FROM (SELECT DISTINCT seq_key, win FROM slid))"
_SETS = f"""{_SLIDE}, one AS (SELECT DISTINCT seq_key, win, symbol FROM slid), sets AS (SELECT symbol AS symbols, count(*) AS n FROM one GROUP BY ALL
  UNION ALL SELECT a.symbol || ',' || b.symbol, count(*) FROM one a JOIN one b ON a.seq_key = b.seq_key AND a.win = b.win AND a.symbol < b.symbol GROUP BY ALL
  UNION ALL SELECT a.symbol || ',' || b.symbol || ',' || c.symbol, count(*) FROM one a JOIN one b ON a.seq_key = b.seq_key AND a.win = b.win AND a.symbol < b.symbol JOIN one c ON c.seq_key = a.seq_key AND c.win = a.win AND b.symbol < c.symbol GROUP BY ALL)"""
_LISTS = _SLIDE + ", l1 AS MATERIALIZED (SELECT seq_key, win, symbol AS episode, min(tick) AS fin FROM slid GROUP BY ALL)"
for _n in (1, 2, 3, 4):
    _LISTS += f""", k{_n} AS MATERIALIZED (SELECT episode, count(*) AS n FROM l{_n} GROUP BY ALL HAVING count(*) >= 5),
l{_n + 1} AS MATERIALIZED (SELECT a.seq_key, a.win, a.episode || '>' || b.symbol AS episode, min(b.tick) AS fin FROM l{_n} a JOIN k{_n} USING (episode) JOIN slid b ON a.seq_key = b.seq_key AND a.win = b.win AND b.tick > a.fin GROUP BY a.seq_key, a.win, a.episode || '>' || b.symbol)"""
_LISTS += ", lists AS (SELECT * FROM k1 UNION ALL SELECT * FROM k2 UNION ALL SELECT * FROM k3 UNION ALL SELECT * FROM k4)"


def _wins(spark, d) -> DataFrame:
    return settled(windows.sliding_windows(sequences.s6(spark, d), 4))


def _serial(spark, d) -> DataFrame:
    return baselines.serial_episodes(sequences.s6(spark, d), 4, 5).withColumn("episode", F.array_join("episode", ">"))


query("parallel_episodes_s6", f"WITH {_SETS} SELECT * FROM sets WHERE n >= 5")(lambda spark, d: named(baselines.parallel_episodes(_wins(spark, d), 5)))
query("serial_episodes_s6", f"WITH {_LISTS} SELECT * FROM lists")(_serial)
query("episode_frequency_s6", f"WITH {_LISTS} SELECT episode, n, round(n / w, 6) AS frequency FROM lists, wins")(
    lambda spark, d: baselines.episode_frequency(_serial(spark, d), _wins(spark, d)).withColumn("frequency", F.round("frequency", 6))
)


def _scored(spark, d) -> DataFrame:
    return scoring.compression(occurrences("s1", spark, d), scoring.stream_totals(sequences.s1(spark, d)))


_RANKED = f"""WITH RECURSIVE {sql.ratios('s1', SIX)}, ranked AS (SELECT seq_key, {sql.names('x')} AS symbols, n, len, greatest(saving_fine, saving_coarse, saving_frequency) AS saving FROM scored),
r AS (SELECT *, row_number() OVER (PARTITION BY seq_key ORDER BY n DESC, string_split(symbols, ',')) AS by_n, row_number() OVER (PARTITION BY seq_key ORDER BY n * len DESC, string_split(symbols, ',')) AS by_c,
  row_number() OVER (PARTITION BY seq_key ORDER BY saving DESC, string_split(symbols, ',')) AS by_s FROM ranked)"""
query("rank_frequency_s1", f'{_RANKED} SELECT seq_key, symbols, n, CAST(by_n AS INTEGER) AS "rank" FROM r')(lambda spark, d: named(baselines.rank_by_frequency(_scored(spark, d))).select("seq_key", "symbols", "n", "rank"))
query("rank_coverage_s1", f'{_RANKED} SELECT seq_key, symbols, n, CAST(by_c AS INTEGER) AS "rank" FROM r')(lambda spark, d: named(baselines.rank_by_coverage(_scored(spark, d))).select("seq_key", "symbols", "n", "rank"))
query("compare_ranks_s1", f"{_RANKED} SELECT seq_key, count(*) FILTER (by_n <= 3) AS by_frequency, count(*) FILTER (by_c <= 3) AS by_coverage FROM r WHERE by_s <= 3 GROUP BY ALL")(
    lambda spark, d: baselines.compare_ranks(_scored(spark, d))
)
query(
    "delayed_rules_s1",
    f"""WITH e AS MATERIALIZED ({sql.SEQUENCES['s1']}), n AS (SELECT a.symbol AS a, b.symbol AS b, count(DISTINCT a.eid) AS n FROM e a JOIN e b ON a.seq_key = b.seq_key AND b.tick > a.tick AND b.tick <= a.tick + {SIX} GROUP BY ALL),
t AS (SELECT symbol AS a, count(*) AS total FROM e GROUP BY ALL) SELECT a, b, n, n / total AS confidence FROM n JOIN t USING (a)""",
)(lambda spark, d: baselines.delayed_rules(sequences.s1(spark, d), SIX))
