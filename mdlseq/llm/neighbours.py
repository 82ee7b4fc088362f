"""Approximate nearest neighbours by multi-index hashing.

Vectors become binary codes: the signs after a learned centring and several learned rotations.  A code is
split into substrings, and each index shard keeps a directory of rows for every substring.  Two codes within
Hamming radius r differ in at most r/m bits of one of their m substrings, so probing every directory within
that many bits retrieves all codes in the radius; the floats of those rerank them.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from mdlseq.llm.common import reliable, table

SUBSTRING, ROTATIONS, SAMPLE, SHARD, QUERIES = 16, 4, 4000, 8192, 1024


class Coder:
    """Centre and rotations (dimension x bits); a bit is the sign of a rotated coordinate."""

    def __init__(self, centre: np.ndarray, turns: np.ndarray, radius: int):
        self.centre, self.turns, self.radius = centre, turns, radius

    def codes(self, unit: np.ndarray) -> np.ndarray:
        """n x substrings of 16 bits."""
        bits = (unit - self.centre) @ self.turns > 0
        return np.packbits(bits, axis=1).view(">u2").astype(np.uint16)


def unit_rows(vectors: np.ndarray) -> np.ndarray:
    return vectors / np.linalg.norm(vectors, axis=1, keepdims=True)


def scaled(vectors: np.ndarray) -> np.ndarray:
    """The rows times a power of two that brings the largest component near to one: no cosine changes, and no
    norm overflows or vanishes."""
    _, exponent = np.frexp(np.abs(vectors).max(axis=1))
    return np.ldexp(vectors, -exponent[:, None])


def learn_rotation(x: np.ndarray, seed: int, rounds: int = 20) -> np.ndarray:
    """A rotation that brings the rows' signs close to their coordinates: signs and the orthogonal map that
    fits them best take turns, from a random start."""
    turn, _ = np.linalg.qr(np.random.default_rng(seed).normal(size=(x.shape[1], x.shape[1])))
    for _ in range(rounds):
        left, _, right = np.linalg.svd(np.sign(x @ turn).T @ x)
        turn = (left @ right).T
    return turn


def fit_coder(sample: np.ndarray, k: int, rotations: int = ROTATIONS, recall: float = 0.99) -> Coder:
    """Fits the code on unit rows; the radius keeps ``recall`` of the ``k`` nearest rows of the sample."""
    dimension = sample.shape[1]
    centre = sample.mean(axis=0) if len(sample) else np.zeros(dimension)
    count = rotations * max(1, math.ceil(64 / max(1, dimension)))
    turns = [learn_rotation(sample - centre, seed) if len(sample) > 1 else np.eye(dimension) for seed in range(count)]
    turns = np.concatenate(turns, axis=1)
    turns = turns[:, : turns.shape[1] // SUBSTRING * SUBSTRING]
    coder = Coder(centre, turns, turns.shape[1])
    if len(sample) > k + 1:
        codes, some = coder.codes(sample), sample[: min(500, len(sample))]
        near = np.argsort(-(some @ sample.T), axis=1)[:, 1 : k + 1]
        apart = np.bitwise_count(codes[: len(some), None] ^ codes[near]).sum(axis=2)
        coder.radius = int(np.quantile(apart, recall))
    return coder


class Shard:
    """The rows of one shard: codes, and for each substring the rows by value."""

    def __init__(self, codes: np.ndarray):
        self.codes = codes
        self.values, self.rows, self.starts = [], [], []
        for j in range(codes.shape[1]):
            order = np.argsort(codes[:, j], kind="stable")
            values, starts = np.unique(codes[order, j], return_index=True)
            self.values.append(values)
            self.rows.append(order)
            self.starts.append(np.append(starts, len(order)))

    def within(self, code: np.ndarray, radius: int) -> np.ndarray:
        """All rows whose codes are within ``radius`` bits: every substring's directory is probed within its
        share of the radius, and the full distance decides."""
        share = radius // len(code)
        met = np.zeros(len(self.codes), dtype=bool)
        for j, value in enumerate(code):
            hit = np.bitwise_count(self.values[j] ^ value) <= share
            if hit.all():
                met[:] = True
                break
            starts = self.starts[j]
            met[self.rows[j][np.repeat(hit, np.diff(starts))]] = True
        rows = np.nonzero(met)[0]
        return rows[np.bitwise_count(self.codes[rows] ^ code).sum(axis=1, dtype=np.int64) <= radius]


def search_shard(queries: np.ndarray, shard: np.ndarray, ids: list[np.ndarray], coder: Coder, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query row, id, cosine) of each query's ``k`` nearest ids among those in the radius; where the radius
    holds fewer than ``k`` ids, the rows with the nearest codes take part too."""
    index, wanted = Shard(coder.codes(unit_rows(shard))), coder.codes(unit_rows(queries))
    length, own = np.linalg.norm(shard, axis=1), np.linalg.norm(queries, axis=1)
    out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    for i, code in enumerate(wanted):
        rows = index.within(code, coder.radius)
        if len(rows) < k:
            apart = np.bitwise_count(index.codes ^ code).sum(axis=1, dtype=np.int64)
            rows = np.nonzero(apart <= np.partition(apart, min(k, len(apart)) - 1)[min(k, len(apart)) - 1])[0]
        score = (shard[rows] @ queries[i]) / (length[rows] * own[i])
        if len(rows) > k:
            least = np.partition(score, len(score) - k)[len(score) - k]
            rows, score = rows[score >= least], score[score >= least]
        named = np.concatenate([ids[r] for r in rows])
        score = np.repeat(score, [len(ids[r]) for r in rows])
        best = np.lexsort((named, -score))[:k]
        out.append((np.full(len(best), i), named[best], score[best]))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def usable(vectors: DataFrame, vector: str, vec_id: str) -> DataFrame:
    """(_id, _v) of the rows that can take part: id and vector not null, no null, NaN or infinite component,
    not all zero."""
    rows = vectors.select(F.col(vec_id).cast("long").alias("_id"), F.col(vector).cast("array<double>").alias("_v"))
    finite = F.forall("_v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return rows.where(F.col("_id").isNotNull() & F.col("_v").isNotNull() & finite & F.exists("_v", lambda x: x != 0))


def nearest_neighbours(vectors: DataFrame, queries: DataFrame, k: int, vector: str = "embedding", vec_id: str = "vec_id", sample: int = SAMPLE) -> DataFrame:
    """(query_id, rank, vec_id, score): for each row of ``queries`` the ``k`` nearest rows of ``vectors`` by
    cosine, without rows of the query's own id, ties to the smaller id.

    The code is fitted on at most ``sample`` vectors, those with the smallest hashes of id; every row is
    indexed.  Equal vectors are one entry of the index that names its k + 1 smallest ids, which is all that
    any query can want of them, and equal queries are searched once; so a vector that is very common costs
    no more than another.  Queries and index are dealt in blocks, and a task searches one block of queries in
    one shard.  Rows with unusable vectors take no part; vectors of another dimension than the query's are in
    shards of their own.  Fewer than ``k`` candidates give fewer rows.
    """
    good, asked = usable(vectors, vector, vec_id), usable(queries, vector, vec_id)
    first = Window.partitionBy("_v").orderBy("_id")
    entries = good.distinct().withColumn("_r", F.row_number().over(first)).where(F.col("_r") <= k + 1)
    entries = reliable(entries.groupBy("_v").agg(F.sort_array(F.collect_list("_id")).alias("ids")).withColumn("dim", F.size("_v")))
    wanted = reliable(asked.groupBy("_v").agg(F.min("_id").alias("query")).withColumn("dim", F.size("_v")))
    names = asked.distinct().join(wanted, "_v").select("query", F.col("_id").alias("query_id"))
    chosen = entries.orderBy(F.xxhash64(F.get("ids", 0)), F.get("ids", 0)).limit(sample).select("_v", "dim").collect()
    coders = {}
    for d in {r.dim for r in chosen}:
        coders[d] = fit_coder(unit_rows(scaled(np.array([r._v for r in chosen if r.dim == d]))), k)
    shared = vectors.sparkSession.sparkContext.broadcast(coders)
    shards, blocks = max(1, math.ceil(entries.count() / SHARD)), max(1, math.ceil(wanted.count() / QUERIES))
    left = entries.withColumns({"shard": F.pmod(F.xxhash64(F.get("ids", 0)), F.lit(shards)), "block": F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))})
    right = wanted.withColumns({"block": F.pmod(F.xxhash64("query"), F.lit(blocks)).cast("int"), "shard": F.explode(F.sequence(F.lit(0).cast("long"), F.lit(shards - 1).cast("long")))})

    def search(rows: pd.DataFrame, queries: pd.DataFrame) -> pd.DataFrame:
        if rows.empty or queries.empty:
            return pd.DataFrame({"query": [], "vec_id": [], "score": []}).astype({"query": "int64", "vec_id": "int64"})
        d = int(rows["dim"].iloc[0])
        held, asked = scaled(np.stack(rows["_v"])), scaled(np.stack(queries["_v"]))
        coder = shared.value.get(d) or fit_coder(unit_rows(held[:sample]), k)
        who, found, score = search_shard(asked, held, list(rows["ids"]), coder, k + 1)
        return pd.DataFrame({"query": queries["query"].to_numpy()[who], "vec_id": found, "score": score})

    keys = ["dim", "shard", "block"]
    found = left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInPandas(search, "query long, vec_id long, score double")
    best = Window.partitionBy("query").orderBy(F.desc("score"), "vec_id")
    found = found.withColumn("_r", F.row_number().over(best)).where(F.col("_r") <= k + 1)
    out = found.join(names, "query").where("vec_id <> query_id")
    rank = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return out.withColumn("rank", F.row_number().over(rank)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op4_multi_index_hashing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 5 nearest of every embedding whose id is divisible by 50."""
    rows = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return nearest_neighbours(rows, rows.where("vec_id % 50 = 0"), 5)
