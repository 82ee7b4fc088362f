"""The corpus pipeline: toxicity, near duplicates, benchmark decontamination, secrets, packing.

Each stage takes ``(spark, docs, sf_dir)`` and returns a DataFrame; the result is written as Parquet and read
again as the next stage's ``docs``.  All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from mdlseq.llm import decontamination, packing, secrets, simhash, toxicity
from mdlseq.llm.common import reliable, stored, table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the toxicity field rejects (score of 0.5 or more) go."""
    model = toxicity.fit_model(*toxicity.training_sample(docs.select("doc_id", "text"), table(spark, sf_dir, "labels")))
    scored = toxicity.score_documents(docs, model)
    return scored.where(F.col("score") < 0.5).select(*docs.columns)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near copies (five-word shingles, similarity of 0.8 or more; the ring search over fingerprints,
    then prefixes for what it leaves apart) the document of the smallest id stays, rows without an id last.  Rows of one id and one text are one document, of which the
    first row in the order of all columns stays; rows that share an id alone are compared like any others.
    Texts without words are copies of each other."""
    named = docs.withColumn("_node", F.xxhash64("doc_id", "text"))
    found = simhash.near_duplicates(named, "_node", F.col("text"))
    roots = found.union(found.select("root", "root")).distinct()
    order = F.struct(F.col("doc_id").isNull(), F.col("doc_id"), F.col("_node"))
    groups = reliable(named.select("doc_id", "_node").join(roots, F.col("_node") == F.col("node")).select("_node", "root", order.alias("_order")))
    first = groups.groupBy("root").agg(F.min("_order").alias("_order")).select(F.col("_order._node").alias("_node"))
    copies = groups.select("_node").distinct().join(first, "_node", "left_anti")
    place = F.row_number().over(Window.partitionBy("_node").orderBy(*docs.columns))
    return named.join(copies, "_node", "left_anti").withColumn("_place", place).where("_place = 1").select(*docs.columns)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item, verbatim or with other values, go."""
    return decontamination.decontaminate(docs, table(spark, sf_dir, "benchmark")).select(*docs.columns)


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are masked in the text, and ``n_chars`` follows it; every document stays."""
    masked = secrets.mask_documents(docs)
    return masked.withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of the documents that are left, a power of two tokens each."""
    return packing.pack_powers_of_two(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("near_copies", drop_near_copies),
    ("decontamination", drop_contaminated),
    ("secrets", mask_secrets),
    ("packing", pack),
]

#: SQL has no tokenizer, no fitted field and no fingerprints; the stages are tested against plain code.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``, each one's result written to the shared folder and read again."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
