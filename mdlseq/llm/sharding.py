"""Hilbert-curve sharding: rows close in several metadata dimensions land in the same shard.

Each dimension is quantised to a few bits, the cell's index on a Hilbert curve orders the rows, and the
ordered rows are cut into runs.  A reader that keeps the smallest and largest cell of each shard skips the
shards that a filter over any of the dimensions cannot touch.
"""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from mdlseq.llm.common import gapless_rank, table, text_or_empty

BITS = 4
SALTS = 32


def category_cell(value: Column, bits: int = BITS) -> Column:
    """A category's cell from the first hex digits of its MD5; null has cell 0."""
    digits = (bits + 3) // 4
    cell = F.conv(F.substring(F.md5(value.cast("string").cast("binary")), 1, digits), 16, 10).cast("int")
    return F.coalesce(F.shiftright(cell, 4 * digits - bits), F.lit(0))


def size_cell(size: Column, bits: int = BITS) -> Column:
    """The number of binary digits of a size, at most the largest cell."""
    return F.least(F.length(F.bin(size)), F.lit(2**bits - 1)).cast("int")


def hilbert_index(cells: list[Column], bits: int) -> Column:
    """The place on the Hilbert curve through the grid of ``cells`` (each in 0 .. 2**bits-1, not null).

    A fold over (bit, axis) steps undoes the curve's turns, a running exclusive-or gives the Gray code, and
    the axes' bits are interleaved.  Folds keep the expression small, whatever the number of dimensions.
    """
    n = len(cells)

    def undo(axes: Column, step: Column) -> Column:
        axis = step % n
        q = F.element_at(F.array(*[F.lit(1 << b) for b in range(bits - 1, 0, -1)]), F.floor(step / n).cast("int") + 1)
        here, first, low = F.element_at(axes, axis + 1), F.element_at(axes, 1), q - 1
        flips = here.bitwiseAND(q) != 0
        swap = first.bitwiseXOR(here).bitwiseAND(low)
        return F.transform(
            axes,
            lambda value, i: F.when(i == 0, F.when(flips, first.bitwiseXOR(low)).otherwise(first.bitwiseXOR(swap)))
            .when((i == axis) & ~flips, value.bitwiseXOR(swap))
            .otherwise(value),
        )

    def fold_xor(values: Column) -> Column:
        return F.aggregate(values, F.lit(0), lambda x, y: x.bitwiseXOR(y))

    axes = F.array(*[c.cast("int") for c in cells])
    if bits > 1:
        axes = F.aggregate(F.sequence(F.lit(0), F.lit(n * (bits - 1) - 1)), axes, undo)
    gray = F.aggregate(axes, F.array().cast("array<int>"), lambda done, v: F.concat(done, F.array(v.bitwiseXOR(F.coalesce(F.get(done, F.size(done) - 1), F.lit(0))))))
    lows = F.array(*[F.lit((1 << b) - 1) for b in range(1, bits)]) if bits > 1 else F.array().cast("array<int>")
    turned = F.aggregate(
        F.array(gray),
        F.array().cast("array<int>"),
        lambda _, g: F.transform(
            g, lambda v: v.bitwiseXOR(fold_xor(F.transform(lows, lambda low: F.when(F.element_at(g, -1).bitwiseAND(low + 1) != 0, low).otherwise(0))))
        ),
    )
    places = F.array(*[F.lit(b) for b in range(bits - 1, -1, -1)])
    digits = F.aggregate(
        F.array(turned), F.array().cast("array<int>"), lambda _, g: F.flatten(F.transform(places, lambda b: F.transform(g, lambda v: F.call_function("mod", F.call_function("shiftright", v, b), F.lit(2)))))
    )
    return F.aggregate(digits, F.lit(0).cast("long"), lambda place, digit: place * 2 + digit)


def hilbert_shards(docs: DataFrame, dimensions: Mapping[str, Column], shards: int, tie: list[str], bits: int = BITS) -> DataFrame:
    """``docs`` with ``curve`` (place on the curve), ``shard`` and ``slot``: the rows in curve order, cut into
    ``shards`` runs whose numbers of rows differ by at most one; slots count from 0 inside a shard.

    ``dimensions`` maps names to quantised columns (not null).  Rows of one cell are ordered by the remainders
    of the first two columns of ``tie`` and then by ``tie`` itself, so a hot cell is sorted by many tasks; rows
    with one key for both stand together.  Repeated rows take neighbouring slots; an empty table gives an empty
    result; columns ``curve``, ``shard`` and ``slot`` are replaced.
    """
    out = docs.withColumn("curve", hilbert_index(list(dimensions.values()), bits))
    salts = [F.pmod(F.coalesce(F.col(c), F.lit(0)), F.lit(SALTS)) for c in tie[:2]]
    out = out.withColumn("_salt", sum((s * SALTS**i for i, s in enumerate(reversed(salts))), F.lit(0)))
    out = gapless_rank(out, "curve", "_salt", tie, "_rank", "_total").drop("_salt")
    shard = F.expr(f"cast((_rank * {shards}) div _total as int)")
    out = out.withColumn("shard", shard)
    first = F.expr(f"(shard * _total + {shards - 1}) div {shards}")
    return out.withColumn("slot", F.col("_rank") - first).drop("_rank", "_total")


def shard_manifest(sharded: DataFrame, columns: list[str]) -> DataFrame:
    """Per shard the number of rows and the smallest and largest value of each column, for file pruning."""
    bounds = [f(c).alias(f"{n}_{c}") for c in columns for n, f in (("min", F.min), ("max", F.max))]
    return sharded.groupBy("shard").agg(F.count(F.lit(1)).alias("rows"), *bounds)


def write_shards(sharded: DataFrame, path: str) -> None:
    """One folder of Parquet for each shard, rows in slot order."""
    (sharded.repartition("shard").sortWithinPartitions("shard", "slot").write.mode("overwrite").partitionBy("shard").parquet(path))


def op1_hilbert_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents in 40 shards by language, source and size; null texts have size 16, null categories cell 0."""
    text = text_or_empty()
    docs = table(spark, sf_dir, "documents").select(
        "doc_id", "lang", "source", (F.octet_length(text) + 16).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32")
    )
    dimensions = {"lang": category_cell(F.col("lang")), "source": category_cell(F.col("source")), "size": size_cell(F.col("size"))}
    out = hilbert_shards(docs, dimensions, 40, ["text_crc32", "doc_id"])
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "curve")


def _curve_sql() -> str:
    """The curve as a chain of common table expressions over ``base(l, s, z, ...)``."""
    axes, steps = ["x0", "x1", "x2"], []
    for bit in range(BITS - 1, 0, -1):
        q, low = 1 << bit, (1 << bit) - 1
        for axis in axes:
            if axis == "x0":
                new = {"x0": f"CASE WHEN x0 & {q} <> 0 THEN xor(x0, {low}) ELSE x0 END"}
            else:
                swap = f"(xor(x0, {axis}) & {low})"
                new = {"x0": f"CASE WHEN {axis} & {q} <> 0 THEN xor(x0, {low}) ELSE xor(x0, {swap}) END", axis: f"CASE WHEN {axis} & {q} <> 0 THEN {axis} ELSE xor({axis}, {swap}) END"}
            steps.append(new)
    steps += [{"x1": "xor(x1, x0)"}, {"x2": "xor(x2, x1)"}]
    sql, last = "", "base"
    for k, new in enumerate(steps):
        columns = ", ".join(f"{new.get(a, a)} AS {a}" for a in axes)
        sql += f", c{k} AS MATERIALIZED (SELECT doc_id, size, text_crc32, {columns} FROM {last})\n"
        last = f"c{k}"
    turn = "0"
    for bit in range(BITS - 1, 0, -1):
        turn = f"xor({turn}, CASE WHEN x2 & {1 << bit} <> 0 THEN {(1 << bit) - 1} ELSE 0 END)"
    digits = [f"((xor({a}, t) >> {bit}) & 1)" for bit in range(BITS - 1, -1, -1) for a in axes]
    place = " + ".join(f"{d} * {1 << (len(digits) - 1 - i)}" for i, d in enumerate(digits))
    return sql + f", turned AS MATERIALIZED (SELECT *, {turn} AS t FROM {last})\n, placed AS (SELECT doc_id, size, text_crc32, CAST({place} AS BIGINT) AS curve FROM turned)"


ORACLE = f"""
WITH crc_table AS (
  SELECT list(c ORDER BY i) AS entries FROM (
    SELECT i, list_reduce(list_prepend(i, range(8)), lambda c, k: xor(c >> 1, CASE WHEN c & 1 = 1 THEN 3988292384 ELSE 0 END)) AS c
    FROM (SELECT unnest(range(256)) AS i))),
base AS (
  SELECT doc_id, octet_length(encode(coalesce(text, ''))) + 16 AS size,
    CASE WHEN coalesce(text, '') = '' THEN 0 ELSE xor(4294967295, list_reduce(list_prepend(4294967295::BIGINT,
      list_transform(regexp_extract_all(hex(encode(text)), '..'), lambda h: CAST('0x' || h AS BIGINT))),
      lambda c, b: xor(c >> 8, entries[(xor(c, b) & 255) + 1]))) END AS text_crc32,
    coalesce(CAST('0x' || md5(lang)[1] AS BIGINT), 0) AS x0, coalesce(CAST('0x' || md5(source)[1] AS BIGINT), 0) AS x1,
    least(length(bin(octet_length(encode(coalesce(text, ''))) + 16)), {2**BITS - 1}) AS x2
  FROM documents, crc_table)
{_curve_sql()}
, ranked AS (
  SELECT *, row_number() OVER (ORDER BY curve, text_crc32 % {SALTS}, doc_id % {SALTS}, text_crc32, doc_id) - 1 AS r, count(*) OVER () AS n
  FROM placed)
SELECT doc_id, size, text_crc32, 'rows' AS law, CAST(r * 40 // n AS INTEGER) AS shard,
  r - ((r * 40 // n) * n + 39) // 40 AS slot, CAST(NULL AS INTEGER) AS grown_shard, curve
FROM ranked
"""
