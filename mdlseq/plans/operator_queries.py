"""The relational operators that a user of the miner needs around it, each with its SQL."""

from __future__ import annotations

from pyspark.sql import Column, Window
from pyspark.sql import functions as F

from mdlseq.functions.single import DAY
from mdlseq.plans import sql
from mdlseq.plans.registry import query
from mdlseq.sources.sequences import read

MICROS = lambda c: F.unix_micros(F.col(c).cast("timestamp"))


def _capital(char: str) -> str:
    """The one character that is ``char`` in upper case; itself where only several would do."""
    return "\u1e9e" if char == "\u00df" else next((c for c in (char.upper(), char.title()) if len(c) == 1), char)


_LETTERS = "abcdefghijklmnopqrstuvwxyz"
_PAIRS = [(c, _capital(c)) for c in map(chr, range(128, 0x20000)) if _capital(c) != c]
_SMALL, _CAPITAL = "".join(c for c, _ in _PAIRS), "".join(c for _, c in _PAIRS)


def upper(text: Column) -> Column:
    """Upper case character by character, as SQL has it: Spark's own ``upper`` turns one letter into several
    (a sharp s into SS), which DuckDB does not."""
    ascii_only = F.length(text) == F.octet_length(text)
    return F.when(ascii_only, F.upper(text)).otherwise(F.translate(text, _LETTERS + _SMALL, _LETTERS.upper() + _CAPITAL))



@query("op_project_case", "SELECT event_id, upper(event_type) AS kind, CASE WHEN value IS NULL THEN 'none' WHEN value >= 50 THEN 'high' ELSE 'low' END AS level, coalesce(value, 0) AS value FROM events")
def _project(spark, d):
    level = F.when(F.col("value").isNull(), "none").when(F.col("value") >= 50, "high").otherwise("low")
    return read(spark, d, "events").select("event_id", upper(F.col("event_type")).alias("kind"), level.alias("level"), F.coalesce("value", F.lit(0.0)).alias("value"))


@query("op_filter_pushdown", "SELECT event_id, user_id FROM events WHERE event_type IN ('click', 'view') AND user_id BETWEEN 1 AND 5 AND ts >= TIMESTAMP '2024-01-10' AND event_type LIKE '%i%'")
def _filter(spark, d):
    df = read(spark, d, "events").where(F.col("event_type").isin("click", "view") & F.col("user_id").between(1, 5) & (F.col("ts") >= F.lit("2024-01-10").cast("timestamp_ntz")))
    return df.where(F.col("event_type").like("%i%")).select("event_id", "user_id")


@query("op_equi_join", "SELECT o_orderkey, o_custkey, count(*) AS lines FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL")
def _equi(spark, d):
    met = read(spark, d, "orders").join(read(spark, d, "lineitem").hint("merge"), F.col("o_orderkey") == F.col("l_orderkey"))
    return met.groupBy("o_orderkey", "o_custkey").agg(F.count(F.lit(1)).alias("lines"))


@query("op_star_join_rollup", "SELECT r_name, n_name, count(*) AS orders FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def _rollup(spark, d):
    met = read(spark, d, "orders").join(read(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    met = met.join(read(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(read(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return met.rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("orders"))


@query("op_cube", "SELECT event_type, strftime(ts, '%Y-%m-%d') AS day, count(*) AS n FROM events GROUP BY CUBE (event_type, day)")
def _cube(spark, d):
    return read(spark, d, "events").select("event_type", F.date_format("ts", "yyyy-MM-dd").alias("day")).cube("event_type", "day").agg(F.count(F.lit(1)).alias("n"))


@query("op_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))")
def _sets(spark, d):
    return read(spark, d, "orders").groupingSets([[F.col("o_orderstatus")], [F.col("o_orderpriority")]], "o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@query("op_semi_join", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT')")
def _semi(spark, d):
    return read(spark, d, "customer").join(read(spark, d, "orders").where("o_orderpriority = '1-URGENT'"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey")


@query("op_anti_join", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def _anti(spark, d):
    return read(spark, d, "customer").join(read(spark, d, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey")


@query("op_range_join", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts > a.ts AND epoch_us(b.ts) - epoch_us(a.ts) <= 3600000000 * 2")
def _range(spark, d):
    """Time is cut into buckets as long as the range; a row looks into its own bucket and the next."""
    width = 2 * 3_600_000_000
    ev = read(spark, d, "events").select("event_id", "user_id", "event_type", MICROS("ts").alias("t"))
    left = ev.where("event_type = 'view'").withColumn("bucket", F.explode(F.array(F.floor(F.col("t") / width), F.floor(F.col("t") / width) + 1)))
    right = ev.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("b"), F.col("t").alias("u"), F.floor(F.col("t") / width).alias("bucket"))
    return left.join(right, ["user_id", "bucket"]).where((F.col("u") > F.col("t")) & (F.col("u") - F.col("t") <= width)).select(F.col("event_id").alias("a"), "b")


@query("op_as_of_join", "SELECT l.l_orderkey, l.l_linenumber, l.l_partkey, l.l_suppkey, l.l_quantity, l.day, max(o.day) AS last_order FROM (SELECT *, CAST(l_shipdate AS DATE) - DATE '1970-01-01' AS day FROM lineitem) l LEFT JOIN (SELECT o_orderkey, CAST(o_orderdate AS DATE) - DATE '1970-01-01' AS day FROM orders) o ON o.o_orderkey = l.l_orderkey AND o.day <= l.day GROUP BY ALL")
def _as_of(spark, d):
    """One union and one window: each line takes the last order date at or before it."""
    days = lambda c: F.datediff(F.col(c), F.lit("1970-01-01")).cast("long")
    lines = read(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", days("l_shipdate").alias("day")).distinct()
    orders = read(spark, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), days("o_orderdate").alias("day"), days("o_orderdate").alias("known"))
    both = lines.withColumn("side", F.lit(1)).unionByName(orders.withColumn("side", F.lit(0)), allowMissingColumns=True)
    order = Window.partitionBy("l_orderkey").orderBy("day", "side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("last_order", F.last("known", ignorenulls=True).over(order)).where("side = 1").drop("known", "side")


@query("op_lag_self_join", f"WITH e AS MATERIALIZED (SELECT *, row_number() OVER (PARTITION BY seq_key ORDER BY tick, eid) AS i FROM ({sql.SEQUENCES['s1']})) SELECT a.seq_key, a.i, b.tick - a.tick AS gap2 FROM e a JOIN e b ON a.seq_key = b.seq_key AND b.i = a.i + 2")
def _lags(spark, d):
    ev = read(spark, d, "events").select(F.col("user_id").cast("string").alias("seq_key"), "event_id", MICROS("ts").alias("tick"))
    ev = ev.withColumn("i", F.row_number().over(Window.partitionBy("seq_key").orderBy("tick", "event_id")).cast("long"))
    other = ev.select("seq_key", (F.col("i") - 2).alias("i"), F.col("tick").alias("later"))
    return ev.join(other, ["seq_key", "i"]).select("seq_key", "i", (F.col("later") - F.col("tick")).alias("gap2"))


@query("op_aggregates", "SELECT event_type, count(*) AS n, round(avg(value), 6) AS mean, min(value) AS low, max(value) AS high, round(stddev_samp(value), 6) AS sd, count(DISTINCT user_id) AS users, arg_max(event_id, (ts, event_id)) AS last, bit_or(event_id) AS bits, bit_and(event_id) AS meet, mode(user_id % 7 ORDER BY user_id % 7) IS NOT NULL AS has_mode FROM events GROUP BY ALL")
def _aggregates(spark, d):
    ev = read(spark, d, "events")
    return ev.groupBy("event_type").agg(
        F.count(F.lit(1)).alias("n"), F.round(F.avg("value"), 6).alias("mean"), F.min("value").alias("low"), F.max("value").alias("high"), F.round(F.stddev_samp("value"), 6).alias("sd"), F.count_distinct("user_id").alias("users"),
        F.max_by("event_id", F.struct("ts", "event_id")).alias("last"), F.bit_or("event_id").alias("bits"), F.bit_and("event_id").alias("meet"), F.mode(F.col("user_id") % 7, True).isNotNull().alias("has_mode"),
    )


@query("op_pivot", "SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view FROM events WHERE event_type IN ('click', 'view') GROUP BY ALL")
def _pivot(spark, d):
    ev = read(spark, d, "events").where(F.col("event_type").isin("click", "view"))
    return ev.groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).na.fill(0)


@query("op_unpivot", "SELECT o_orderkey, 'total' AS what, o_totalprice AS amount FROM orders UNION ALL SELECT o_orderkey, 'key', CAST(o_custkey AS DOUBLE) FROM orders")
def _unpivot(spark, d):
    return read(spark, d, "orders").select("o_orderkey", F.col("o_totalprice").alias("total"), F.col("o_custkey").cast("double").alias("key")).unpivot("o_orderkey", ["total", "key"], "what", "amount")


@query("op_ranking", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, ntile(4) OVER w AS nt, percent_rank() OVER v AS pr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey), v AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
def _ranking(spark, d):
    w, v = Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return read(spark, d, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("nt"), F.percent_rank().over(v).alias("pr"))


@query("op_window_frames", f"SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after, first_value(event_id) OVER w AS head, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN {DAY} PRECEDING AND CURRENT ROW) AS in_day, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS in_rows FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def _frames(spark, d):
    w, t = Window.partitionBy("user_id").orderBy("ts", "event_id"), Window.partitionBy("user_id").orderBy("t")
    ev = read(spark, d, "events").withColumn("t", MICROS("ts"))
    one = F.count(F.lit(1))
    return ev.select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_type").over(w).alias("after"), F.first("event_id").over(w).alias("head"), one.over(t.rangeBetween(-DAY, 0)).alias("in_day"), one.over(w.rowsBetween(-2, 0)).alias("in_rows"))


@query("op_top_k", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def _top(spark, d):
    return read(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10)


@query("op_top_k_per_key", "SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 2")
def _top_per_key(spark, d):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return read(spark, d, "orders").withColumn("r", F.row_number().over(w)).where("r <= 2").select("o_custkey", "o_orderkey")


for _name, _word, _method in (("op_union_distinct", "UNION", "union"), ("op_intersect", "INTERSECT", "intersect"), ("op_except", "EXCEPT", "subtract"), ("op_except_all", "EXCEPT ALL", "exceptAll")):

    def _set(spark, d, method=_method):
        ev = read(spark, d, "events")
        a, b = ev.where("event_type = 'click'").select("user_id"), ev.where("event_type = 'purchase'").select("user_id")
        out = getattr(a, method)(b)
        return out.distinct() if method == "union" else out

    query(_name, f"SELECT user_id FROM events WHERE event_type = 'click' {_word} SELECT user_id FROM events WHERE event_type = 'purchase'")(_set)


@query("op_strings", r"SELECT item_id, len(string_split(text, ' ')) AS words, upper(text[1:5]) AS head, regexp_extract(text, '[A-Z][a-z]+', 0) AS name, length(regexp_replace(text, '[aeiou]', '', 'g')) AS hard, translate(text[1:8], 'aeiou', 'AEIOU') AS loud FROM benchmark")
def _strings(spark, d):
    sub = lambda a, n: F.substring("text", a, n)
    return read(spark, d, "benchmark").select(
        "item_id", F.size(F.split("text", " ")).cast("long").alias("words"), upper(sub(1, 5)).alias("head"), F.regexp_extract("text", "[A-Z][a-z]+", 0).alias("name"),
        F.length(F.regexp_replace("text", "[aeiou]", "")).cast("long").alias("hard"), F.translate(sub(1, 8), "aeiou", "AEIOU").alias("loud"),
    )


@query("op_dates", "SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, datediff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS days, dayofweek(o_orderdate) + 1 AS weekday, hour(o_orderdate) AS hour, strftime(o_orderdate + INTERVAL 36 HOUR, '%Y-%m-%d %H') AS later FROM orders")
def _dates(spark, d):
    at = F.col("o_orderdate")
    return read(spark, d, "orders").select("o_orderkey", F.date_format(F.date_trunc("month", at), "yyyy-MM-dd").alias("month"), F.datediff(at, F.lit("1995-01-01")).cast("long").alias("days"), F.dayofweek(at).cast("long").alias("weekday"), F.hour(at).cast("long").alias("hour"), F.date_format(at + F.expr("INTERVAL 36 HOURS"), "yyyy-MM-dd HH").alias("later"))


@query("op_math", "SELECT event_id, round(log2(value + 1), 6) AS bits, greatest(value, 10.0) AS big, round(pow(value, 2), 4) AS square, bit_count(event_id) AS ones FROM events WHERE value IS NOT NULL")
def _math(spark, d):
    v = F.col("value")
    return read(spark, d, "events").where(v.isNotNull()).select("event_id", F.round(F.log2(v + 1), 6).alias("bits"), F.greatest(v, F.lit(10.0)).alias("big"), F.round(F.pow(v, 2), 4).alias("square"), F.bit_count("event_id").alias("ones"))


@query("op_arrays", "SELECT user_id, list_aggregate(list_sort(list(DISTINCT event_type)), 'string_agg', ',') AS kinds, len(list_filter(list(value), lambda v: v > 50)) AS high, round(list_sum(list_transform(list(value), lambda v: v * 2)), 4) AS double_sum FROM events GROUP BY ALL")
def _arrays(spark, d):
    out = read(spark, d, "events").groupBy("user_id").agg(F.collect_set("event_type").alias("k"), F.collect_list("value").alias("v"))
    doubled = F.aggregate(F.transform("v", lambda x: x * 2), F.lit(0.0), lambda a, x: a + x)
    return out.select("user_id", F.array_join(F.array_sort("k"), ",").alias("kinds"), F.size(F.filter("v", lambda x: x > 50)).cast("long").alias("high"), F.round(doubled, 4).alias("double_sum"))


@query("op_maps", "SELECT user_id, string_agg(event_type || '=' || c, ',' ORDER BY event_type) AS counts FROM (SELECT user_id, event_type, count(*) AS c FROM events GROUP BY ALL) GROUP BY ALL")
def _maps(spark, d):
    counts = read(spark, d, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("c"))
    held = counts.groupBy("user_id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("event_type", "c")))).alias("m"))
    return held.select("user_id", F.array_join(F.transform(F.map_entries("m"), lambda e: F.concat(e["key"], F.lit("="), e["value"])), ",").alias("counts"))


@query("op_json", "SELECT event_id, CAST(props->>'$.k' AS INTEGER) AS k FROM events")
def _json(spark, d):
    return read(spark, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("op_sample_keys", "SELECT event_id FROM events WHERE md5(CAST(user_id AS VARCHAR)) < '80'")
def _sample(spark, d):
    """A sample of whole keys by hash, which does not break windows."""
    return read(spark, d, "events").where(F.md5(F.col("user_id").cast("string").cast("binary")) < "80").select("event_id")


@query("op_tumbling_window", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY ALL")
def _tumbling(spark, d):
    out = read(spark, d, "events").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return out.select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


@query("op_udf_sql", "SELECT o_custkey, count(*) * 3 - (count(*) * 2 + 1 + 3) AS saving FROM orders GROUP BY ALL")
def _udf(spark, d):
    """The frequency code as a SQL function."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION frequency_saving(n BIGINT, len BIGINT) RETURNS BIGINT RETURN 3 * n * len - (2 * n * len + len + 3)")
    read(spark, d, "orders").createOrReplaceTempView("_orders")
    return spark.sql("SELECT o_custkey, frequency_saving(n, 1) AS saving FROM (SELECT o_custkey, count(*) AS n FROM _orders GROUP BY o_custkey)")


@query("op_correlated_subquery", "SELECT c_custkey, (SELECT max(o_totalprice) FROM orders WHERE o_custkey = c_custkey) AS dearest FROM customer")
def _correlated(spark, d):
    for t in ("orders", "customer"):
        read(spark, d, t).createOrReplaceTempView(f"_{t}")
    return spark.sql("SELECT c_custkey, (SELECT max(o_totalprice) FROM _orders WHERE o_custkey = c_custkey) AS dearest FROM _customer")


@query("op_data_checks", "SELECT 'null_symbols' AS what, count(*) AS n FROM events WHERE event_type IS NULL UNION ALL SELECT 'repeated_ids', count(*) - count(DISTINCT event_id) FROM events UNION ALL SELECT 'largest_key', max(c) FROM (SELECT count(*) AS c FROM events GROUP BY user_id)")
def _checks(spark, d):
    ev = read(spark, d, "events")
    nulls = ev.where("event_type IS NULL").agg(F.lit("null_symbols").alias("what"), F.count(F.lit(1)).alias("n"))
    repeats = ev.agg(F.lit("repeated_ids").alias("what"), (F.count(F.lit(1)) - F.count_distinct("event_id")).alias("n"))
    return nulls.union(repeats).union(ev.groupBy("user_id").count().agg(F.lit("largest_key"), F.max("count")))
