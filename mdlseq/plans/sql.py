"""DuckDB texts that the oracles share."""

from __future__ import annotations

HOUR, DAY = 3_600_000_000, 86_400_000_000

#: Sequences as (seq_key, eid, symbol, tick).
SEQUENCES = {
    "s1": "SELECT CAST(user_id AS VARCHAR) AS seq_key, event_id AS eid, event_type AS symbol, epoch_us(ts) AS tick FROM events",
    "s2": "SELECT 'all' AS seq_key, event_id AS eid, event_type AS symbol, epoch_us(ts) AS tick FROM events",
    "s3": "SELECT 'all' AS seq_key, event_id AS eid, event_type || '#' || user_id AS symbol, epoch_us(ts) AS tick FROM events",
    "s3b": "SELECT CAST(user_id AS VARCHAR) AS seq_key, event_id AS eid, event_type || '#' || CAST(floor(CAST(props->>'$.k' AS INTEGER) / 25) AS INTEGER) AS symbol, epoch_us(ts) AS tick FROM events",
    "s4": "SELECT CAST(o_custkey AS VARCHAR) AS seq_key, o_orderkey AS eid, o_orderpriority AS symbol, epoch_us(o_orderdate) AS tick FROM orders",
    "s5": """SELECT CAST(l_suppkey AS VARCHAR) AS seq_key, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey,
      l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus) AS eid, l_returnflag || l_linestatus AS symbol, epoch_us(l_shipdate) AS tick FROM lineitem""",
    "s5c": """SELECT r_name AS seq_key, o_orderkey AS eid, c_mktsegment AS symbol, epoch_us(o_orderdate) AS tick FROM orders JOIN customer ON o_custkey = c_custkey
      JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey""",
    "s6": "SELECT CAST(conv_id AS VARCHAR) AS seq_key, turn AS eid, role AS symbol, turn AS tick FROM conversations WHERE role IS NOT NULL AND turn IS NOT NULL",
    "s5b": """SELECT CAST(l_suppkey AS VARCHAR) AS seq_key, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey,
      l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus) AS eid, p_brand AS symbol, epoch_us(l_shipdate) AS tick FROM lineitem JOIN part ON l_partkey = p_partkey""",
    "s7": """SELECT CAST(doc_id AS VARCHAR) AS seq_key, p AS eid, word AS symbol, p AS tick FROM (SELECT doc_id, p, w[p + 1] AS word FROM (SELECT doc_id, w, unnest(range(len(w))) AS p FROM
      (SELECT doc_id, list_filter(regexp_split_to_array(lower(text), '\\s+'), lambda x: x <> '') AS w FROM documents WHERE doc_id IS NOT NULL)))
      WHERE word IN (SELECT word FROM (SELECT unnest(list_filter(regexp_split_to_array(lower(text), '\\s+'), lambda x: x <> '')) AS word FROM documents WHERE doc_id IS NOT NULL) GROUP BY word ORDER BY count(*) DESC, word LIMIT 8)""",
    "s11": """SELECT CAST(item_id AS VARCHAR) AS seq_key, p AS eid, w[p + 1] AS symbol, p AS tick FROM (SELECT item_id, w, unnest(range(len(w))) AS p FROM
      (SELECT item_id, list_filter(regexp_split_to_array(lower(text), '\\s+'), lambda x: x <> '') AS w FROM benchmark))""",
    "s8": """SELECT CAST(page_id AS VARCHAR) AS seq_key, p AS eid, w[p + 1] AS symbol, p AS tick FROM (SELECT page_id, w, unnest(range(len(w))) AS p FROM
      (SELECT page_id, regexp_extract_all(html, '<([a-z][a-z0-9]*)', 1) AS w FROM pages))""",
    "s9": "SELECT 'all' AS seq_key, vec_id AS eid, CAST(label AS VARCHAR) AS symbol, vec_id AS tick FROM embeddings",
    "s10": "SELECT lang AS seq_key, doc_id AS eid, 'q' || quality || 't' || toxic AS symbol, doc_id AS tick FROM labels JOIN documents USING (doc_id) WHERE lang IS NOT NULL",
}

SEQUENCES["s1r"] = f"""SELECT a.seq_key, a.eid, b.symbol, a.tick FROM (SELECT *, row_number() OVER (PARTITION BY seq_key ORDER BY tick, eid) AS n FROM ({SEQUENCES['s1']})) a
  JOIN (SELECT *, row_number() OVER (PARTITION BY seq_key ORDER BY md5(CAST(eid AS VARCHAR)), eid) AS n FROM ({SEQUENCES['s1']})) b USING (seq_key, n)"""
SEQUENCES["pair"] = SEQUENCES["s1"] + " WHERE event_type IN ('click', 'view')"
SEQUENCES["s5n"] = SEQUENCES["s5c"] + " WHERE o_orderdate >= TIMESTAMP '1995-01-01' AND o_orderdate < TIMESTAMP '1995-10-01'"


def windows(seq: str, span: int | None, cap: int | None = None) -> str:
    """``ev`` (with pos), ``win`` (the maximal windows)."""
    lefts, starts = ["1"], ["min(tick) OVER (PARTITION BY seq_key)"]
    if span is not None:
        reach = f"OVER (PARTITION BY seq_key ORDER BY tick RANGE BETWEEN {span} PRECEDING AND CURRENT ROW)"
        lefts.append(f"min(pos) {reach}")
        starts.append(f"min(tick) {reach}")
    if cap is not None:
        lefts.append(f"pos - {cap - 1}")
        starts.append(f"coalesce(lag(tick, {cap - 1}) OVER (PARTITION BY seq_key ORDER BY tick, eid), min(tick) OVER (PARTITION BY seq_key))")
    return f"""
ev AS MATERIALIZED (SELECT *, row_number() OVER (PARTITION BY seq_key ORDER BY tick, eid) AS pos FROM ({SEQUENCES[seq]})),
framed AS (SELECT *, greatest({', '.join(lefts)}) AS lft, greatest({', '.join(starts)}) AS start_tick FROM ev),
ahead AS (SELECT *, lead(lft) OVER (PARTITION BY seq_key ORDER BY pos) AS nxt FROM framed),
win AS MATERIALIZED (SELECT seq_key, row_number() OVER (PARTITION BY seq_key ORDER BY pos) AS epid, lft AS first_pos, pos AS last_pos, start_tick, tick AS stop_tick
  FROM ahead WHERE nxt IS NULL OR nxt > lft)"""


def alphabet(seq: str) -> str:
    """``sym``: symbols in order with their bits."""
    return f"sym AS MATERIALIZED (SELECT symbol, CAST(1 AS BIGINT) << CAST(row_number() OVER (ORDER BY symbol) - 1 AS INTEGER) AS bit FROM (SELECT DISTINCT symbol FROM ({SEQUENCES[seq]})))"


def names(mask: str) -> str:
    return f"(SELECT string_agg(symbol, ',' ORDER BY symbol) FROM sym WHERE bit & {mask} <> 0)"


def closed(seq: str, span: int | None, cap: int | None = None) -> str:
    """... ``firsts`` (first event of each symbol of a window), ``ep`` (masks), ``cand`` (closed sets)."""
    return f"""{windows(seq, span, cap)},
{alphabet(seq)},
firsts AS MATERIALIZED (SELECT w.seq_key, w.epid, s.bit, min(e.pos) AS pos FROM win w JOIN ev e ON e.seq_key = w.seq_key AND e.pos BETWEEN w.first_pos AND w.last_pos
  JOIN sym s ON s.symbol = e.symbol GROUP BY ALL),
ep AS MATERIALIZED (SELECT f.seq_key, f.epid, CAST(sum(bit) AS BIGINT) AS mask FROM firsts f GROUP BY ALL),
masks AS (SELECT unnest(range(1, (SELECT CAST(sum(bit) AS BIGINT) FROM sym) + 1)) AS x),
distinct_sets AS (SELECT seq_key, mask, count(*) AS c FROM ep GROUP BY ALL),
cand AS MATERIALIZED (SELECT seq_key, x, CAST(sum(c) AS BIGINT) AS n_ep FROM distinct_sets JOIN masks ON mask & x = x GROUP BY seq_key, x HAVING bit_and(mask) = x)"""


def occurrences(seq: str, span: int | None, cap: int | None = None, anchor: str = "episode", of: str = "cand", disjoint: bool = True) -> str:
    """... ``occ``: occurrences (seq_key, x, epid, own, occ_no, anchor_tick, lead) of the closed sets, or of all
    sets (``of`` every)."""
    tick = "w.start_tick" if anchor == "episode" else "(SELECT e.tick FROM ev e WHERE e.seq_key = t.seq_key AND e.pos = list_min(t.own))"
    lead = "list_min(t.own) = w.first_pos" if anchor == "episode" else "true"
    chain = "chain" if disjoint else "(SELECT seq_key, x, epid FROM tuples)"
    return f"""{closed(seq, span, cap)},
every AS MATERIALIZED (SELECT seq_key, x, CAST(sum(c) AS BIGINT) AS n_ep FROM distinct_sets JOIN masks ON mask & x = x GROUP BY seq_key, x),
tuples AS MATERIALIZED (SELECT c.seq_key, c.x, e.epid, list(f.pos ORDER BY f.bit) AS own FROM {of} c JOIN ep e ON e.seq_key = c.seq_key AND e.mask & c.x = c.x
  JOIN firsts f ON f.seq_key = e.seq_key AND f.epid = e.epid AND f.bit & c.x <> 0 GROUP BY ALL),
follows AS MATERIALIZED (SELECT a.seq_key, a.x, a.epid, min(b.epid) AS nxt FROM tuples a JOIN tuples b ON a.seq_key = b.seq_key AND a.x = b.x AND b.epid > a.epid
  WHERE list_min(list_transform(list_zip(a.own, b.own), lambda z: z[2] - z[1])) > 0 GROUP BY ALL),
chain AS (SELECT seq_key, x, min(epid) AS epid FROM tuples GROUP BY ALL UNION ALL SELECT c.seq_key, c.x, f.nxt FROM chain c JOIN follows f ON f.seq_key = c.seq_key AND f.x = c.x AND f.epid = c.epid),
occ AS MATERIALIZED (SELECT t.seq_key, t.x, t.epid, t.own, row_number() OVER (PARTITION BY t.seq_key, t.x ORDER BY t.epid) AS occ_no, {tick} AS anchor_tick, {lead} AS lead
  FROM {chain} c JOIN tuples t USING (seq_key, x, epid) JOIN win w ON w.seq_key = t.seq_key AND w.epid = t.epid)"""


CALENDAR = {
    "day": f"(anchor_tick // {DAY})",
    "week": f"((anchor_tick // {DAY} + 3) // 7)",
    "month": "(year(make_timestamp(anchor_tick)) * 12 + month(make_timestamp(anchor_tick)))",
    "year": "year(make_timestamp(anchor_tick))",
}


def gaps(name: str, granularity: str, unit: int | str) -> str:
    """``<name>``: (seq_key, x, i, gap) of ``occ``."""
    over = "OVER (PARTITION BY seq_key, x ORDER BY occ_no)"
    gap = f"((anchor_tick - lag(anchor_tick) {over}) * 2 + {unit}) // {2 * unit}" if granularity == "fine" else f"{CALENDAR[unit]} - lag({CALENDAR[unit]}) {over}"
    return f"{name} AS MATERIALIZED (SELECT * FROM (SELECT seq_key, x, occ_no - 2 AS i, {gap} AS gap FROM occ) WHERE i >= 0)"


def templates(prefix: str, source: str, max_lag: int = 60, min_cycles: int = 2, tolerance: int = 0) -> str:
    """``<prefix>_acf``, ``_period``, ``_mu`` (seq_key, x, period, mu, k) of a gap series."""
    p = prefix
    return f"""
{p}_per AS (SELECT seq_key, x, count(*) AS m, avg(gap) AS mean, var_pop(gap) AS var, min(gap) AS lo, max(gap) AS hi FROM {source} GROUP BY ALL),
{p}_lag AS (SELECT *, unnest(range(1, least({max_lag}, m // {min_cycles}) + 1)) AS lag FROM {p}_per WHERE var > 0),
{p}_acf AS MATERIALIZED (SELECT a.seq_key, a.x, l.lag, avg((a.gap - l.mean) * (b.gap - l.mean)) / first(l.var) AS r FROM {p}_lag l JOIN {source} a ON a.seq_key = l.seq_key AND a.x = l.x
  JOIN {source} b ON b.seq_key = a.seq_key AND b.x = a.x AND b.i = a.i + l.lag GROUP BY a.seq_key, a.x, l.lag),
{p}_period AS MATERIALIZED (SELECT seq_key, x, CAST(min(lag) AS INTEGER) AS period FROM (SELECT *, max(r) OVER (PARTITION BY seq_key, x) AS best FROM {p}_acf) WHERE r >= best - 1e-9 GROUP BY ALL
  UNION ALL SELECT seq_key, x, 1 FROM {p}_per WHERE lo = hi AND m >= {min_cycles}),
{p}_cnt AS (SELECT seq_key, x, period, i % period AS phase, gap, count(*) AS c FROM {source} JOIN {p}_period USING (seq_key, x) GROUP BY ALL),
{p}_mode AS (SELECT seq_key, x, period, phase, first(gap ORDER BY c DESC, gap) AS mu FROM {p}_cnt GROUP BY ALL),
{p}_tpl AS (SELECT seq_key, x, period, list(mu ORDER BY phase) AS mu FROM {p}_mode GROUP BY ALL),
{p}_mu AS MATERIALIZED (SELECT t.seq_key, t.x, t.period, t.mu, CAST(sum(CASE WHEN abs(g.gap - t.mu[CAST(g.i % t.period + 1 AS INTEGER)]) > {tolerance} THEN 1 ELSE 0 END) AS BIGINT) AS k
  FROM {p}_tpl t JOIN {source} g USING (seq_key, x) GROUP BY ALL)"""


def ratios(seq: str, span: int | None, fine_unit: int = HOUR, coarse: str | None = "day", anchor: str = "episode", of: str = "cand", disjoint: bool = True, cap: int | None = None) -> str:
    """... ``scored``: every candidate's savings."""
    parts = [occurrences(seq, span, cap, anchor, of, disjoint), gaps("gf", "fine", fine_unit), templates("f", "gf")]
    if coarse:
        parts += [gaps("gc", "coarse", coarse), templates("c", "gc")]
    else:
        parts.append("c_mu AS (SELECT seq_key, x, period, mu, k FROM f_mu WHERE false)")
    parts.append(f"""
base AS (SELECT seq_key, x, count(*) AS n, CAST(sum(CASE WHEN lead THEN 0 ELSE 1 END) AS BIGINT) AS q, bit_count(x) AS len FROM occ GROUP BY ALL),
zeros AS (SELECT seq_key, x, 'f' AS g, len(list_filter(mu, lambda v: v = 0)) / len(mu) AS z FROM f_mu UNION ALL SELECT seq_key, x, 'c', len(list_filter(mu, lambda v: v = 0)) / len(mu) FROM c_mu),
totals AS (SELECT seq_key, count(*) AS total FROM ev GROUP BY ALL),
scored AS MATERIALIZED (SELECT b.*, t.total, fm.mu AS fine_mu, cm.mu AS coarse_mu, fm.k AS fine_k, cm.k AS coarse_k,
  3 * n * len - (2 * (n * len - n + q) + 3 * fm.k + 2 * len(fm.mu) + len + 7) AS saving_fine,
  3 * n * len - (2 * (n * len - n + q) + 3 * cm.k + 2 * len(cm.mu) + len + 7 + (n - 1) - cm.k) AS saving_coarse,
  3 * n * len - (2 * n * len + len + 3) AS saving_frequency
  FROM base b JOIN totals t USING (seq_key) LEFT JOIN (SELECT f.* FROM f_mu f JOIN zeros z ON z.seq_key = f.seq_key AND z.x = f.x AND z.g = 'f' WHERE z.z < 1) fm USING (seq_key, x)
  LEFT JOIN (SELECT c.* FROM c_mu c JOIN zeros z ON z.seq_key = c.seq_key AND z.x = c.x AND z.g = 'c' WHERE z.z <= 0.5) cm USING (seq_key, x))""")
    return ",\n".join(parts)


def ratio(saving: str, scope: str = "stream") -> str:
    return f"3.0 * total / (3.0 * total - {saving})" if scope == "stream" else f"3.0 * n * len / (3.0 * n * len - {saving})"


def selection(
    seq: str, span: int | None, cap: int | None = None, fine_unit: int = HOUR, coarse: str | None = "day", anchor: str = "episode", scope: str = "stream",
    codes: tuple[str, ...] = ("fine", "coarse", "frequency"), min_saving: int | None = 1, disjoint: bool = True,
) -> str:
    """... ``picked`` (seq_key, rank, x) and ``figures``: the greedy choice.

    All sets of symbols have figures, so remainders have them too.  A state of the recursion is three numbers
    with a bit for each set: which are open, which were ever seen, and which share an event with a chosen one.
    """
    savings = [f"saving_{c}" if c in codes else "CAST(NULL AS BIGINT)" for c in ("fine", "coarse", "frequency")]
    bit = "CAST(1 AS BIGINT) <<"
    able = "true" if min_saving is None else f"b.saving >= {min_saving}"
    go_on, take = (able, "NOT hit") if scope == "stream" else ("true", f"NOT hit AND {able}")
    over = "list_filter(range(1, 64), lambda c: ((p.open >> CAST(c - 1 AS INTEGER)) & 1) = 1 AND (c & b.x) = b.x AND c <> b.x)"
    return f"""{ratios(seq, span, fine_unit, coarse, anchor, 'every', disjoint, cap)},
figures AS MATERIALIZED (SELECT *, greatest(sf, sc, sq) AS saving, CASE WHEN sf = greatest(sf, sc, sq) THEN 'fine' WHEN sc = greatest(sf, sc, sq) THEN 'coarse' ELSE 'frequency' END AS encoding,
  {names('x')} AS symbols FROM (SELECT *, {savings[0]} AS sf, {savings[1]} AS sc, {savings[2]} AS sq FROM scored)),
together AS (SELECT DISTINCT seq_key, m FROM (SELECT seq_key, pos, bit_or({bit} CAST(x - 1 AS INTEGER)) AS m FROM (SELECT seq_key, x, unnest(own) AS pos FROM occ) GROUP BY ALL)),
clash AS (SELECT f.seq_key, f.x, bit_or(t.m) AS m FROM figures f JOIN together t ON t.seq_key = f.seq_key AND ((t.m >> CAST(f.x - 1 AS INTEGER)) & 1) = 1 GROUP BY ALL),
ordered AS MATERIALIZED (SELECT seq_key, list({{'x': x, 'saving': saving, 'm': m}} ORDER BY {ratio('saving', scope)} DESC, len DESC, n DESC, string_split(symbols, ',')) AS l
  FROM figures JOIN clash USING (seq_key, x) GROUP BY ALL),
pick AS (SELECT seq_key, 0 AS step, bit_or({bit} CAST(x - 1 AS INTEGER)) AS open, bit_or({bit} CAST(x - 1 AS INTEGER)) AS seen, CAST(0 AS BIGINT) AS hits, CAST(0 AS BIGINT) AS x, false AS took FROM cand GROUP BY ALL
  UNION ALL SELECT seq_key, step + 1, (open - ({bit} CAST(b.x - 1 AS INTEGER))) | (CASE WHEN took THEN more & ~seen ELSE 0 END), seen | (CASE WHEN took THEN more ELSE 0 END),
    hits | (CASE WHEN took THEN b.m ELSE 0 END), b.x, took
  FROM (SELECT *, {take} AS took FROM (SELECT p.*, b, ((p.hits >> CAST(b.x - 1 AS INTEGER)) & 1) = 1 AS hit,
      coalesce(CAST(list_sum(list_distinct(list_transform({over}, lambda c: {bit} CAST(c - b.x - 1 AS INTEGER)))) AS BIGINT), 0) AS more
    FROM (SELECT k.seq_key, k.step, k.open, k.seen, k.hits, list_filter(o.l, lambda e: ((k.open >> CAST(e.x - 1 AS INTEGER)) & 1) = 1)[1] AS b FROM pick k JOIN ordered o USING (seq_key)) p WHERE b IS NOT NULL AND {go_on}))),
picked AS MATERIALIZED (SELECT seq_key, CAST(row_number() OVER (PARTITION BY seq_key ORDER BY step) AS INTEGER) AS rank, x FROM pick WHERE took)"""


def interesting(*args, scope: str = "stream", **more) -> str:
    """The rows of a whole run."""
    mu = "CASE encoding WHEN 'fine' THEN fine_mu WHEN 'coarse' THEN coarse_mu END"
    return f"""WITH RECURSIVE {selection(*args, scope=scope, **more)},
perms AS (SELECT o.seq_key, o.x, o.occ_no, string_agg(s.symbol, '>' ORDER BY f.pos) AS perm FROM occ o JOIN picked USING (seq_key, x)
  JOIN firsts f ON f.seq_key = o.seq_key AND f.epid = o.epid AND f.bit & o.x <> 0 JOIN sym s USING (bit) GROUP BY ALL),
listed AS (SELECT seq_key, x, string_agg(perm || ':' || cnt, ';' ORDER BY perm) AS permutations FROM (SELECT seq_key, x, perm, count(*) AS cnt FROM perms GROUP BY ALL) GROUP BY ALL),
edges AS (SELECT seq_key, x, min(anchor_tick) AS first_tick, max(anchor_tick) AS last_tick FROM occ GROUP BY ALL)
SELECT seq_key, rank, symbols, CAST(len AS INTEGER) AS length, n AS frequency, encoding, CASE WHEN encoding = 'frequency' THEN 'frequent' ELSE 'periodic' END AS kind,
  coalesce(list_aggregate({mu}, 'string_agg', ','), '') AS intervals, CAST(coalesce(len({mu}), 0) AS INTEGER) AS period,
  CAST(coalesce(CASE encoding WHEN 'fine' THEN fine_k WHEN 'coarse' THEN coarse_k END, 0) AS INTEGER) AS mistakes, CAST(sf AS BIGINT) AS saving_fine, CAST(sc AS BIGINT) AS saving_coarse, CAST(sq AS BIGINT) AS saving_frequency,
  round({ratio('saving', scope)}, 6) AS ratio, CAST(saving AS BIGINT) AS saving, CAST(3 * total - sum(saving) OVER (PARTITION BY seq_key ORDER BY rank) AS BIGINT) AS dl_after, permutations, first_tick, last_tick,
  CASE WHEN (seq_key, x) IN (SELECT (seq_key, mask) FROM distinct_sets) THEN 'maximal' WHEN (seq_key, x) IN (SELECT (seq_key, x) FROM cand) THEN 'intersection' ELSE 'difference' END AS origin
FROM picked JOIN figures USING (seq_key, x) JOIN listed USING (seq_key, x) JOIN edges USING (seq_key, x)"""


def sweep_row(setting: str, seq: str, span: int | None, cap: int | None, **more) -> str:
    """One setting's row of a sweep."""
    return f"""SELECT * FROM (WITH RECURSIVE {selection(seq, span, cap, **more)}
SELECT '{setting}' AS setting, count(*) AS n_patterns, avg(len) AS mean_len, CAST((SELECT 3 * count(*) FROM ev) - coalesce(sum(saving), 0) AS BIGINT) AS dl,
  round((SELECT 3 * count(*) FROM ev) / ((SELECT 3 * count(*) FROM ev) - coalesce(sum(saving), 0)), 6) AS overall_ratio FROM picked JOIN figures USING (seq_key, x))"""
