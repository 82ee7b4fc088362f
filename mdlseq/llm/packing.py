"""Packing by power-of-two decomposition: no sequence holds tokens of two documents, and none is padded.

A document of n tokens is cut into pieces whose lengths are powers of two: as many of the longest length as
fit, then the binary digits of the rest.  Pieces of one length form a bucket; a batch is drawn from one.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from mdlseq.llm.common import gapless_rank, reliable, table, text_or_empty
from mdlseq.llm.tokens import ByteIds, model

LONGEST, END, SALTS = 2048, 1, 512
PIECES = "struct<n:long,pieces:array<struct<start:long,length:long,crc:long>>>"
PIECES_IDS = "struct<n:long,pieces:array<struct<start:long,length:long,crc:long,ids:array<int>>>>"


def lengths(n: int, longest: int = LONGEST) -> list[int]:
    """Powers of two, longest first, that add up to ``n``; ``longest`` is a power of two."""
    return [longest] * (n // longest) + [1 << b for b in range(longest.bit_length() - 2, -1, -1) if n % longest >> b & 1]


def pieces_of_texts(longest: int, end: int, name: str, with_ids: bool):
    """Arrow function: the pieces of each text's ids and the id ``end`` (texts not null)."""

    @pandas_udf(PIECES_IDS if with_ids else PIECES)
    def of_texts(frames: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        coder, last = model(ByteIds, name), np.array([end], dtype="<u4").tobytes()
        for texts in frames:
            counts, pieces = [], []
            for text in texts:
                ids = coder.ids(text) + last
                counts.append(len(ids) // 4)
                at, own = 0, []
                for n in lengths(counts[-1], longest):
                    part = ids[4 * at : 4 * (at + n)]
                    own.append({"start": at, "length": n, "crc": zlib.crc32(part)} | ({"ids": np.frombuffer(part, dtype="<i4")} if with_ids else {}))
                    at += n
                pieces.append(own)
            yield pd.DataFrame({"n": pd.Series(counts, dtype="int64"), "pieces": pieces})

    return of_texts


def pack_powers_of_two(
    docs: DataFrame, text: str = "text", id_column: str = "doc_id", longest: int = LONGEST, end: int = END, name: str = "byte_bpe_50k.json", with_ids: bool = False
) -> DataFrame:
    """A row per piece: ``id_column``, ``start``, ``length``, ``ids_crc32``, ``doc_tokens``, ``sequence_id``,
    ``offset`` (and ``ids``).  Each piece is a sequence of its own; the sequence ids count without gaps
    through the buckets, shortest length first, so a bucket is a range of them.

    The pieces are checkpointed before they are numbered, so every text is encoded once.
    Null and empty texts hold only the end id: one piece of length 1.  Repeated rows give a piece each, with
    ids of their own; an empty table gives no pieces.
    """
    rows = docs.select(F.col(id_column), pieces_of_texts(longest, end, name, with_ids)(text_or_empty(text)).alias("_all"))
    rows = rows.select(id_column, F.col("_all.n").alias("doc_tokens"), F.inline("_all.pieces")).withColumnRenamed("crc", "ids_crc32")
    rows = rows.withColumn("_salt", F.pmod(F.xxhash64("ids_crc32", id_column, "start"), F.lit(SALTS)))
    rows = gapless_rank(reliable(rows), "length", "_salt", [id_column, "start", "ids_crc32"], "sequence_id", "_total")
    extra = ["ids"] if with_ids else []
    return rows.select(id_column, "start", "length", "ids_crc32", "doc_tokens", "sequence_id", F.lit(0).cast("long").alias("offset"), *extra)


def op8_power_of_two_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents in pieces of at most 2048 tokens, a power of two each."""
    return pack_powers_of_two(table(spark, sf_dir, "documents"))
