"""Adapters: any table as an event sequence (seq_key, eid, symbol, ts, tick)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from mdlseq.plans.lineage import settled

COLUMNS = ("seq_key", "eid", "symbol", "ts", "tick")


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def micros(value: Column) -> Column:
    """Microseconds of a time stamp, with or without a zone."""
    return F.unix_micros(value.cast("timestamp"))


def to_sequence(df: DataFrame, key: Column, symbol: Column, time: Column, eid: Column, unit: str = "timestamp") -> DataFrame:
    """Rows without a symbol or a time are no events.  ``unit`` is ``timestamp`` or ``tick`` (whole numbers)."""
    if unit == "timestamp":
        ts, tick = time.cast("timestamp"), micros(time)
    else:
        ts, tick = F.lit(None).cast("timestamp"), time.cast("long")
    out = df.select(key.cast("string").alias("seq_key"), eid.cast("long").alias("eid"), symbol.cast("string").alias("symbol"), ts.alias("ts"), tick.alias("tick"))
    return out.where(F.col("symbol").isNotNull() & F.col("tick").isNotNull())


def s1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A stream per user of event types."""
    df = read(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type")
    return to_sequence(df, F.col("user_id"), F.col("event_type"), F.col("ts"), F.col("event_id"))


def s2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One stream of all event types."""
    df = read(spark, sf_dir, "events").select("event_id", "ts", "event_type")
    return to_sequence(df, F.lit("all"), F.col("event_type"), F.col("ts"), F.col("event_id"))


def s3(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One stream over a large alphabet: event type and user."""
    df = read(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type")
    return to_sequence(df, F.lit("all"), F.concat_ws("#", "event_type", "user_id"), F.col("ts"), F.col("event_id"))


def s3b(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Symbols from JSON: event type and a quarter of ``props.k``."""
    df = read(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", "props")
    part = F.floor(F.get_json_object("props", "$.k").cast("int") / 25).cast("int")
    return to_sequence(df, F.col("user_id"), F.concat(F.col("event_type"), F.lit("#"), part), F.col("ts"), F.col("event_id"))


def s4(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order priorities of each customer, by day."""
    df = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderpriority", "o_orderdate")
    return to_sequence(df, F.col("o_custkey"), F.col("o_orderpriority"), F.col("o_orderdate"), F.col("o_orderkey"))


def s5(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Flag pairs shipped by each supplier.  Lines have no key of their own: an event's number is its place
    among the supplier's lines, ordered by all columns."""
    df = read(spark, sf_dir, "lineitem")
    rest = [c for c in df.columns if c not in ("l_suppkey", "l_shipdate", "l_orderkey", "l_linenumber", "l_partkey")]
    place = F.row_number().over(Window.partitionBy("l_suppkey").orderBy("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", *rest))
    df = df.withColumn("_place", place)
    return to_sequence(df, F.col("l_suppkey"), F.concat("l_returnflag", "l_linestatus"), F.col("l_shipdate"), F.col("_place"))


def s5b(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Part brands shipped by each supplier, numbered like ``s5``."""
    df = read(spark, sf_dir, "lineitem")
    rest = [c for c in df.columns if c not in ("l_suppkey", "l_shipdate", "l_orderkey", "l_linenumber", "l_partkey")]
    place = F.row_number().over(Window.partitionBy("l_suppkey").orderBy("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", *rest))
    df = df.select("l_suppkey", "l_shipdate", "l_partkey", place.alias("_place"))
    part = read(spark, sf_dir, "part").select("p_partkey", "p_brand")
    df = df.join(part, F.col("l_partkey") == F.col("p_partkey"))
    return to_sequence(df, F.col("l_suppkey"), F.col("p_brand"), F.col("l_shipdate"), F.col("_place"))


def s5c(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Market segments ordering in each region."""
    orders = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    customer = read(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")
    nation, region = (read(spark, sf_dir, t) for t in ("nation", "region"))
    df = orders.join(customer, F.col("o_custkey") == F.col("c_custkey")).join(nation, F.col("c_nationkey") == F.col("n_nationkey"))
    df = df.join(region, F.col("n_regionkey") == F.col("r_regionkey"))
    return to_sequence(df, F.col("r_name"), F.col("c_mktsegment"), F.col("o_orderdate"), F.col("o_orderkey"))


def s6(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Roles of each conversation's turns, whole-number time."""
    df = read(spark, sf_dir, "conversations").select("conv_id", "turn", "role")
    return to_sequence(df, F.col("conv_id"), F.col("role"), F.col("turn"), F.col("turn"), "tick")


def encode_symbols(ev: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(``ev`` with ``sid``, dictionary of (symbol, sid)): symbols numbered from 0 in their order.  The numbers
    come from counts of ranges, so no task sees the whole dictionary, and a large one is joined by shuffle."""
    found = ev.select("symbol").distinct().repartitionByRange("symbol").sortWithinPartitions("symbol")
    placed = settled(found.select("symbol", F.spark_partition_id().alias("part")))
    inside = F.row_number().over(Window.partitionBy("part").orderBy("symbol"))
    before = F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = placed.groupBy("part").agg(F.count(F.lit(1)).alias("n")).select("part", before.alias("before"))
    names = placed.withColumn("rn", inside).join(F.broadcast(offsets), "part").select("symbol", (F.col("before") + F.col("rn") - 1).cast("int").alias("sid"))
    names = settled(names)
    return ev.join(names, "symbol"), names


def s7(spark: SparkSession, sf_dir: str, alphabet: int = 8) -> DataFrame:
    """The most frequent words of all documents, at their places in each: a word stands for itself in lower
    case, and the ``alphabet`` most frequent ones (ties by name) are the symbols."""
    df = read(spark, sf_dir, "documents").where("doc_id IS NOT NULL")
    words = F.filter(F.split(F.lower("text"), r"\s+"), lambda w: w != "")
    df = df.select("doc_id", F.posexplode(words).alias("place", "word"))
    top = df.groupBy("word").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "word").limit(alphabet).select("word")
    df = df.join(F.broadcast(top), "word")
    return to_sequence(df, F.col("doc_id"), F.col("word"), F.col("place"), F.col("place"), "tick")


def s11(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The words of each benchmark item and their places."""
    df = read(spark, sf_dir, "benchmark")
    words = F.filter(F.split(F.lower("text"), r"\s+"), lambda w: w != "")
    df = df.select("item_id", F.posexplode(words).alias("place", "word"))
    return to_sequence(df, F.col("item_id"), F.col("word"), F.col("place"), F.col("place"), "tick")


def s8(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The opening tags of each page."""
    df = read(spark, sf_dir, "pages").select("page_id", F.posexplode(F.regexp_extract_all("html", F.lit(r"<([a-z][a-z0-9]*)"), 1)).alias("place", "tag"))
    return to_sequence(df, F.col("page_id"), F.col("tag"), F.col("place"), F.col("place"), "tick")


def s9(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Labels of the embeddings: pure noise."""
    df = read(spark, sf_dir, "embeddings").select("vec_id", "label")
    return to_sequence(df, F.lit("all"), F.col("label"), F.col("vec_id"), F.col("vec_id"), "tick")


def s10(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Label pairs of each language's documents."""
    docs = read(spark, sf_dir, "documents").select("doc_id", "lang")
    df = read(spark, sf_dir, "labels").join(docs, "doc_id")
    return to_sequence(df, F.col("lang"), F.concat(F.lit("q"), "quality", F.lit("t"), "toxic"), F.col("doc_id"), F.col("doc_id"), "tick")


def grouped_transactions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same transactions with brands replaced by their groups."""
    up = brand_taxonomy(spark, sf_dir).withColumnRenamed("child", "item")
    rows = transactions(spark, sf_dir).select("cust", "tid", "day", F.explode("items").alias("item")).join(F.broadcast(up), "item")
    return rows.groupBy("cust", "tid", "day").agg(F.array_sort(F.collect_set("parent")).alias("items"))


def shuffled(ev: DataFrame) -> DataFrame:
    """The same stamps and the same symbols of each key, with the symbols dealt anew in an order by hash: what
    is found here is found in noise."""
    place = F.row_number().over(Window.partitionBy("seq_key").orderBy("tick", "eid"))
    deal = F.row_number().over(Window.partitionBy("seq_key").orderBy(F.md5(F.col("eid").cast("string").cast("binary")), "eid"))
    stamps = ev.select("seq_key", "eid", "ts", "tick", place.alias("_n"))
    symbols = ev.select("seq_key", "symbol", deal.alias("_n"))
    return stamps.join(symbols, ["seq_key", "_n"]).select(*COLUMNS)


def transactions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(cust, tid, day, items): the part brands of each order."""
    lines = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    part = read(spark, sf_dir, "part").select("p_partkey", "p_brand")
    orders = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", F.to_date("o_orderdate").alias("day"))
    df = lines.join(part, F.col("l_partkey") == F.col("p_partkey")).join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return df.groupBy(F.col("o_custkey").alias("cust"), F.col("o_orderkey").alias("tid"), "day").agg(F.array_sort(F.collect_set("p_brand")).alias("items"))


#: Classes of the event types.
EVENT_CLASSES = {"view": "browse", "click": "browse", "signup": "commit", "purchase": "commit", "error": "fault"}


def brand_taxonomy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(child, parent): part brands in three groups by their numbers, as ``Group#2``."""
    brands = read(spark, sf_dir, "part").select("p_brand").distinct()
    return brands.select(F.col("p_brand").alias("child"), F.concat(F.lit("Group#"), (F.regexp_extract("p_brand", "#([0-9]+)", 1).cast("int") % 3).cast("string")).alias("parent"))


def taxonomy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(child, parent): nations in regions, part types by last word, event types in classes."""
    nation, region = (read(spark, sf_dir, t) for t in ("nation", "region"))
    places = nation.join(region, F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_name").alias("child"), F.col("r_name").alias("parent"))
    whole = region.select(F.col("r_name").alias("child"), F.lit("WORLD").alias("parent"))
    classes = spark.createDataFrame(list(EVENT_CLASSES.items()), "child string, parent string")
    return places.union(whole).union(classes)
