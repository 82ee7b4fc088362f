"""Benchmark decontamination by template canonicalisation.

Numbers, names and units become typed placeholders, so a question with other values has the same template as
the benchmark's.  Windows of template tokens meet in a join on their hashes; hits on one diagonal (window of
the document minus window of the item) form an alignment, and the values that fill its slots must agree: the
same value in the item is the same value in the document, wherever it stands.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from mdlseq.llm.common import ascii_lower, reliable, table, text_or_empty

WINDOW, SHORTEST, COVER, BROADCAST_ROWS = 8, 5, 0.6, 2_000_000
SEPARATORS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
NUMBER, NAME, UNIT = "«0»", "«n»", "«u»"
#: Units that follow a number.
UNITS = "km|cm|mm|m|kg|g|mg|l|ml|s|min|h|hours?|minutes?|seconds?|days?|weeks?|months?|years?|miles?|feet|inches|pounds?|dollars?|euros?|cents?|percent|mph"


def joined_numbers(text: Column) -> Column:
    """The text with the dots and commas inside numbers made a letter, so each number is one word."""
    return F.regexp_replace(text, r"(?<=[0-9])[.,](?=[0-9])", "·")


def canonical(text: Column) -> Column:
    """The text with placeholders; it has the same number of words as ``text``.

    A name is a capitalised word inside a sentence, that is after a small letter or a comma and a blank.
    """
    text = F.regexp_replace(text, r"(?<=[a-zß-ÿ],? )[A-ZÀ-Þ][a-zß-ÿ]+(?![A-Za-z])", NAME)
    text = F.regexp_replace(text, r"(?<![0-9A-Za-z\u0080-￿])[0-9][0-9·]*(?![0-9A-Za-z\u0080-￿])", NUMBER)
    return F.regexp_replace(text, rf"(?i)(?<={NUMBER} )(?:{UNITS})(?![0-9A-Za-z\u0080-￿])", UNIT)


def _words(rows: DataFrame, keys: list[str], text: Column, name: str) -> DataFrame:
    """(keys, name): the words of ``text`` in lower case.  Each step is a column of its own, so that none is
    worked out twice; only the first and the last part of a split can be empty."""
    rows = rows.select(*keys, text.alias("_t")).select(*keys, ascii_lower(F.col("_t")).alias("_t")).select(*keys, F.split("_t", SEPARATORS).alias("_t"))
    lead = (F.get("_t", 0) == "").cast("int")
    tail = ((F.element_at("_t", -1) == "") & (F.size("_t") > 1)).cast("int")
    return rows.select(*keys, F.slice("_t", lead + 1, F.size("_t") - lead - tail).alias(name))


def _raw(rows: DataFrame, keys: list[str]) -> DataFrame:
    rows = rows.select(*keys, joined_numbers(F.col("_text")).alias("_text"))
    return _words(rows, keys, F.col("_text"), "raw")


def _window_hashes(rows: DataFrame, keys: list[str], size: int) -> DataFrame:
    """(keys, n, p, hash): the number of template tokens, and every window of ``size`` of them as a hash.

    Tokens are hashed once; hashes of neighbours are hashed again, which doubles the window each time while
    that fits.  Texts of fewer tokens make one window, padded with empty ones.
    """
    rows = rows.select(*keys, joined_numbers(F.col("_text")).alias("_text"))
    rows = _words(rows, keys, canonical(F.col("_text")), "_m").withColumn("n", F.size("_m"))
    padded = F.concat("_m", F.array_repeat(F.lit(""), F.greatest(F.lit(size) - F.col("n"), F.lit(0))))
    rows = rows.select(*keys, "n", padded.alias("_m")).select(*keys, "n", F.transform("_m", lambda w: F.xxhash64(w)).alias("_one"))
    rows = rows.withColumn("_h", F.col("_one"))
    width = 1
    while width < size:
        step = width if 2 * width <= size else 1
        other = "_h" if step == width else "_one"
        left = F.size("_one") - (width + step - 1)
        rows = rows.withColumn("_h", F.zip_with(F.slice("_h", F.lit(1), left), F.slice(other, F.lit(width + 1), left), lambda a, b: F.xxhash64(a, b)))
        width += step
    # The outer form: for the plain one Spark puts a filter on the array's size at the scan, with the whole
    # chain of columns written out again and again.
    rows = rows.select(*keys, "n", F.posexplode_outer(F.when(F.col("n") > 0, F.col("_h"))).alias("p", "hash"))
    return rows.where("hash is not null")


def _item_windows(items: DataFrame, size: int) -> DataFrame:
    """(_item, item_words, q, hash, item_values).  Inside a document the first word of an item may look like
    a name, so its windows are taken both ways."""
    padded = F.concat("raw", F.array_repeat(F.lit(""), F.greatest(F.lit(size) - F.size("raw"), F.lit(0))))
    values = reliable(_raw(items, ["_item"]).withColumns({"words": F.size("raw"), "raw": padded}))
    plain = reliable(_window_hashes(items, ["_item"], size)).select("_item", "n", F.col("p").alias("q"), "hash")
    inside = reliable(_window_hashes(items.withColumn("_text", F.concat(F.lit("x "), "_text")), ["_item"], size)).where((F.col("p") > 0) & (F.col("n") > size))
    both = plain.union(inside.select("_item", F.col("n") - 1, F.col("p") - 1, "hash")).join(values, "_item").where("n = words")
    return both.select("_item", F.col("words").alias("item_words"), "q", "hash", F.slice("raw", F.col("q") + 1, size).alias("item_values")).distinct()


def _met(docs: DataFrame, items: DataFrame, size: int) -> DataFrame:
    """Where a window of a document and a window of an item have one hash.

    Windows carry only a hash; the words that fill the slots are fetched for the texts that have hits.
    """
    of_items = reliable(_item_windows(items, size))
    hashes = of_items.select("hash").distinct()
    if of_items.count() <= BROADCAST_ROWS:
        hashes = F.broadcast(hashes)
    hits = reliable(_window_hashes(docs, ["_print"], size).join(hashes, "hash", "left_semi").distinct())
    texts = docs.select("_print", "_text").join(hits.select("_print").distinct(), "_print", "left_semi").dropDuplicates(["_print"])
    padded = F.concat("raw", F.array_repeat(F.lit(""), F.greatest(F.lit(size) - F.size("raw"), F.lit(0))))
    held = reliable(_raw(texts, ["_print"]).withColumns({"words": F.size("raw"), "raw": padded}))
    places = hits.groupBy("_print", "n").agg(F.collect_list(F.struct("p", "hash")).alias("places"))
    met = held.join(places, "_print").where("n = words")
    values = F.transform("places", lambda x: F.struct(x["p"].alias("p"), x["hash"].alias("hash"), F.slice("raw", x["p"] + 1, size).alias("doc_values")))
    met = met.select("_print", F.inline(values))
    return met.join(of_items, "hash").withColumn("d", F.col("p") - F.col("q")).withColumn("size", F.lit(size))


def contaminated_pairs(docs: DataFrame, items: DataFrame, text: str = "text", doc_id: str = "doc_id", item_id: str = "item_id", size: int = WINDOW, cover: float = COVER) -> DataFrame:
    """(``doc_id``, ``item_id``, first_word, covered, verbatim): documents that hold an item's template.

    The windows of the items are counted; up to two million of them, their hashes are broadcast to find the
    windows of the documents that can hit, beyond that both sides are joined by shuffle.  An alignment counts
    if its windows cover at least ``cover`` of the item's words and its slots are consistent; ``verbatim``
    says whether all slots hold the item's own values.  Items of 5 to 7 words are met by windows of their own
    length; shorter ones only by documents that are no longer.

    Null and empty texts hold nothing and no item; null ids, of documents and of items, are kept as null;
    repeated rows give one row.  Items that share an id but not a text are items of their own.
    """
    docs = docs.select(F.col(doc_id).alias("_doc"), text_or_empty(text).alias("_text"))
    docs = docs.withColumn("_print", F.xxhash64("_text", F.length("_text")))
    items = items.select(F.col(item_id).alias("_id"), text_or_empty("text").alias("_text")).distinct()
    items = items.withColumn("_item", F.xxhash64(F.col("_id").isNull(), "_id", "_text", F.length("_text")))
    named = items.select("_item", "_id")
    items = items.join(reliable(_raw(items, ["_item"])).groupBy("_item").agg(F.max(F.size("raw")).alias("_words")), "_item")
    items = reliable(items)
    small = items.count() <= BROADCAST_ROWS
    own = F.col("_words").between(SHORTEST, size - 1)
    met = _met(docs, items.where(~own), size)
    for short in sorted(r[0] for r in items.where(own).select("_words").distinct().collect()):
        met = met.union(_met(docs, items.where(F.col("_words") == short), short))
    met = met.select("_print", "_item", "item_words", "d", "q", "size", "item_values", "doc_values").distinct()
    slots = met.select(
        "_print", "_item", "item_words", "d", "q",
        F.explode(F.arrays_zip(F.col("item_values").alias("i"), F.col("doc_values").alias("v"), F.sequence(F.col("q"), F.col("q") + F.col("size") - 1).alias("at"))).alias("slot"),
    ).where(F.col("slot.i") != "")
    name = ["_print", "_item", "item_words", "d"]
    lines = slots.groupBy(*name).agg(
        F.count_distinct("slot.at").alias("words"),
        F.count_distinct("slot.i").alias("values"),
        F.count_distinct("slot.i", "slot.v").alias("fillings"),
        F.min((F.col("slot.i") == F.col("slot.v")).cast("int")).alias("same"),
    )
    kept = lines.where(F.col("fillings") == F.col("values")).withColumn("covered", F.col("words") / F.col("item_words")).where(F.col("covered") >= cover)
    best = Window.partitionBy("_print", "_item").orderBy(F.desc("covered"), F.desc("same"), "d")
    kept = kept.withColumn("_rank", F.row_number().over(best)).where("_rank = 1")
    kept = docs.select("_doc", "_print").distinct().join(kept.join(F.broadcast(named) if small else named, "_item"), "_print")
    return kept.select(F.col("_doc").alias(doc_id), "_print", F.col("_id").alias(item_id), F.col("d").alias("first_word"), "covered", (F.col("same") == 1).alias("verbatim"))


def decontaminate(docs: DataFrame, items: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` without the rows that hold an item; all columns and all other rows stay."""
    bad = contaminated_pairs(docs, items, text).select("doc_id", "_print").distinct()
    bad = bad.select(F.col("doc_id").alias("_bad"), F.col("_print").alias("_bad_print"))
    value = text_or_empty(text)
    same = F.col("doc_id").eqNullSafe(F.col("_bad")) & (F.xxhash64(value, F.length(value)) == F.col("_bad_print"))
    return docs.join(bad, same, "left_anti")


def op3_template_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document that holds a benchmark item, with the item."""
    pairs = contaminated_pairs(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "benchmark"))
    return pairs.drop("_print").distinct()
