"""Small pieces that the operators of this subpackage share."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ascii_lower(text: Column) -> Column:
    """A-Z in lower case, everything else as it is; null stays null."""
    return F.when(F.length(text) == F.octet_length(text), F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))


def text_or_empty(text: str = "text") -> Column:
    return F.coalesce(F.col(text).cast("string"), F.lit(""))


def shared_folder(spark: SparkSession) -> str:
    """The folder of the session's ``spark.checkpoint.dir``, which driver and executors share; only a local
    session without one gets a temporary folder."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        folder = context.getConf().get("spark.checkpoint.dir")
        if folder is None:
            if not context.master.startswith("local") or context.master.startswith("local-cluster"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
            folder = tempfile.mkdtemp(prefix="mdlseq-checkpoint-")
        context.setCheckpointDir(folder)
    return context._jsc.sc().getCheckpointDir().get()


def reliable(df: DataFrame) -> DataFrame:
    """``df`` checkpointed in the shared folder: its lineage is cut, and a lost executor costs nothing."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def stored(df: DataFrame, name: str) -> DataFrame:
    """``df`` written as Parquet to a new folder under the shared one, and read from there, so that what
    comes next reads only its columns."""
    path = f"{shared_folder(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def released(spark: SparkSession) -> None:
    """Shuffle files of frames that nothing refers to any more go now, not at the JVM's next own collection."""
    gc.collect()
    spark._jvm.System.gc()


def gapless_rank(df: DataFrame, cell: str, salt: str, order: list[str], rank: str, total: str) -> DataFrame:
    """Adds ``rank`` (0, 1, ... without gaps over all of ``df``, ordered by cell, salt and ``order``) and
    ``total`` (the number of rows).

    No window spans the table: rows are numbered inside (cell, salt), and the numbers that go before come
    from two running sums over counts, one over the cells and one over the salts of each cell.  ``cell``
    must have a bounded number of values; both columns must not be null.
    """
    inside = Window.partitionBy(cell, salt)
    counts = df.groupBy(cell, salt).agg(F.count(F.lit(1)).alias("_n"))
    by_cell = counts.groupBy(cell).agg(F.sum("_n").alias("_n"))
    over_cells = Window.orderBy(cell).rowsBetween(Window.unboundedPreceding, -1)
    cells = by_cell.select(
        cell,
        F.coalesce(F.sum("_n").over(over_cells), F.lit(0)).alias("_before"),
        F.sum("_n").over(Window.partitionBy()).alias(total),
    )
    over_salts = Window.partitionBy(cell).orderBy(salt).rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.join(cells, cell).select(
        cell, salt, total, (F.col("_before") + F.coalesce(F.sum("_n").over(over_salts), F.lit(0))).alias("_before")
    )
    numbered = df.withColumn(rank, F.row_number().over(inside.orderBy(*order)).cast("long") - 1)
    return numbered.join(offsets, [cell, salt]).withColumn(rank, F.col(rank) + F.col("_before")).drop("_before")
