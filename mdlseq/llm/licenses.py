"""License scans by diagonal voting.

All rolling word k-grams of the texts meet the k-grams of the templates in a join on their hashes.  A hit at
word p of the text and word q of the template votes for the diagonal p - q; votes on one diagonal are one
alignment without gaps, neighbouring diagonals are one alignment with words put in or left out.  Spans that
cover enough of their template are verified and give its label.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from mdlseq.llm.common import ascii_lower, table, text_or_empty

K, BAND, COVER = 3, 3, 0.7
SEPARATORS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: Phrases whose places are counted, with their labels.
PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}
#: Wordings that the method looks for besides; a part of them may be missing or changed.
WORDINGS = {
    "released under the mit license": "mit",
    "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files": "mit",
    "licensed under the apache license version 2 0": "apache-2",
    "you may not use this file except in compliance with the license": "apache-2",
    "this work is licensed under the gnu general public license version 3": "gpl-3",
    "you can redistribute it and or modify it under the terms of the gnu general public license": "gpl-3",
    "licensed under cc by nc 4 0": "cc-by-nc",
    "licensed under a creative commons attribution noncommercial 4 0 international license": "cc-by-nc",
    "redistribution and use in source and binary forms with or without modification are permitted": "bsd",
    "this source code form is subject to the terms of the mozilla public license v 2 0": "mpl-2",
    "all rights reserved unauthorized copying of this file is strictly prohibited": "proprietary",
}


def words_column(text: Column) -> Column:
    """Words of the lower-cased text; an empty text has none."""
    parts = F.split(ascii_lower(text), SEPARATORS)
    return F.filter(parts, lambda w: w != "")


def word_count(text: Column) -> Column:
    """The number of words; capitals need no lowering for that."""
    parts = F.split(text, r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+")
    return (F.size(parts) - (F.get(parts, 0) == "").cast("int") - ((F.size(parts) > 1) & (F.element_at(parts, -1) == "")).cast("int")).cast("long")


def _grams(words: Column, k: int) -> Column:
    columns = [words if i == 0 else F.slice(words, i + 1, F.greatest(F.size(words) - i, F.lit(0))) for i in range(k)]
    zipped = F.arrays_zip(*[c.alias(f"w{i}") for i, c in enumerate(columns)])
    return zipped


def template_grams(spark: SparkSession, k: int = K, phrases=PHRASES, wordings=WORDINGS) -> DataFrame:
    """(template, label, base, size, q, hash, gram) for every k-gram of the templates; a fixed, small table."""
    rows = []
    for base, texts in ((True, phrases), (False, wordings)):
        for text, label in texts.items():
            words = text.split()
            rows += [(text, label, base, len(words), q, *words[q : q + k]) for q in range(len(words) - k + 1)]
    names = [f"w{i}" for i in range(k)]
    schema = "template string, label string, base boolean, size int, q int, " + ", ".join(f"{n} string" for n in names)
    made = spark.createDataFrame(rows, schema)
    return made.select("template", "label", "base", "size", "q", F.xxhash64(*names).alias("hash"), F.struct(*names).alias("gram"))


def diagonal_hits(docs: DataFrame, keys: list[str], text: Column, k: int = K) -> DataFrame:
    """(keys, template, label, base, size, p, q): every place where a text and a template share a k-gram.

    The templates are a constant of a few hundred rows, so they are broadcast; hashes find the pairs and the
    words themselves confirm them.
    """
    words = docs.select(*keys, words_column(text).alias("_words")).where(F.size("_words") >= k)
    rolled = words.select(*keys, F.posexplode(_grams(F.col("_words"), k)).alias("p", "here"))
    rolled = rolled.select(*keys, "p", "here.*")
    rolled = rolled.withColumn("hash", F.xxhash64(*[f"w{i}" for i in range(k)]))
    templates = F.broadcast(template_grams(docs.sparkSession, k))
    same = F.struct(*[F.col(f"w{i}") for i in range(k)]) == F.col("gram")
    return rolled.join(templates, "hash").where(same).select(*keys, "template", "label", "base", "size", "p", "q")


def license_spans(hits: DataFrame, keys: list[str], k: int = K, band: int = BAND, cover: float = COVER) -> DataFrame:
    """(keys, template, label, base, first, last, cover): verified spans, in words of the text.

    Votes are counted for each diagonal.  For a phrase of the base all its k-grams must vote for one
    diagonal.  For other templates, diagonals at most ``band`` apart whose stretches of the text meet are
    merged; the span is kept if its votes cover at least ``cover`` of the template's words.
    """
    hits = hits.distinct().withColumn("d", F.col("p") - F.col("q"))
    name = [*keys, "template", "label", "base", "size"]
    lines = hits.groupBy(*name, "d").agg(F.min("p").alias("first"), F.max("p").alias("last"), F.count(F.lit(1)).alias("votes"), F.collect_set("q").alias("qs"))
    exact = lines.where("base").where(F.col("votes") == F.col("size") - k + 1)
    exact = exact.select(*name, F.col("d").alias("first"), (F.col("d") + F.col("size") - 1).alias("last"), F.lit(1.0).alias("cover"))
    before = Window.partitionBy(*name).orderBy("first", "d")
    apart = (F.abs(F.col("d") - F.lag("d").over(before)) > band) | (F.col("first") > F.lag("last").over(before) + band + k)
    merged = lines.where("not base").withColumn("_new", F.coalesce(apart, F.lit(True)).cast("int")).withColumn("_run", F.sum("_new").over(before))
    merged = merged.groupBy(*name, "_run").agg(F.min("first").alias("first"), F.max("last").alias("last"), F.array_distinct(F.flatten(F.collect_list("qs"))).alias("qs"))
    covered = F.size(F.array_distinct(F.flatten(F.transform("qs", lambda q: F.sequence(q, q + k - 1)))))
    merged = merged.withColumn("cover", covered / F.col("size")).where(F.col("cover") >= cover)
    return exact.unionByName(merged.select(*name, "first", (F.col("last") + k - 1).alias("last"), "cover")).drop("size")


def scan_licenses(docs: DataFrame, text: str = "text", keys: tuple[str, ...] = ("doc_id",), cover: float = COVER) -> DataFrame:
    """``docs`` (columns ``keys`` and ``text``) with the number of words and what the templates found.

    A row is known by its keys and its text, so null and repeated keys are safe and equal rows get equal
    results; null texts are empty.  Columns: keys, n_words, n_base, first_word, last_word, base_labels,
    labels, score (the best cover of a template, 1 for a base phrase, 0 without finds).
    """
    value = text_or_empty(text)
    known = docs.select(*[F.col(k) for k in keys], value.alias("_text")).withColumn("_print", F.xxhash64("_text", F.length("_text")))
    names = [*keys, "_print"]
    spans = license_spans(diagonal_hits(known, names, F.col("_text")), names, cover=cover)
    of_base = lambda c: F.when(F.col("base"), c)
    found = spans.groupBy(*names).agg(
        F.count(of_base(F.lit(1))).alias("n_base"),
        F.min(of_base(F.col("first"))).cast("long").alias("first_word"),
        F.max(of_base(F.col("first"))).cast("long").alias("last_word"),
        F.array_join(F.array_sort(F.collect_set(of_base(F.col("label")))), ",").alias("base_labels"),
        F.array_join(F.array_sort(F.collect_set("label")), ",").alias("labels"),
        F.max("cover").alias("score"),
    )
    left = known.select(*names, word_count(F.col("_text")).alias("n_words")).alias("a")
    same = [F.col(f"a.{n}").eqNullSafe(F.col(f"b.{n}")) for n in names]
    out = left.join(found.alias("b"), same, "left")
    return out.select(
        *[F.col(f"a.{k}") for k in keys],
        "n_words",
        F.coalesce("n_base", F.lit(0)).cast("long").alias("n_base"),
        "first_word",
        "last_word",
        F.coalesce("base_labels", F.lit("")).alias("base_labels"),
        F.coalesce("labels", F.lit("")).alias("labels"),
        F.coalesce("score", F.lit(0.0)).alias("score"),
    )


def op2_license_diagonals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """License phrases and wordings of every document."""
    return scan_licenses(table(spark, sf_dir, "documents").select("doc_id", "text"))


def _template_values() -> str:
    rows = [f"('{t}', '{label}', {base}, {len(t.split())})" for base, texts in (("true", PHRASES), ("false", WORDINGS)) for t, label in texts.items()]
    return ", ".join(rows)


ORACLE = rf"""
WITH templates(template, label, base, size) AS (VALUES {_template_values()}),
grams AS (SELECT *, string_split(template, ' ')[q + 1] AS a, string_split(template, ' ')[q + 2] AS b, string_split(template, ' ')[q + 3] AS c
  FROM (SELECT *, unnest(range(size - 2)) AS q FROM templates)),
texts AS (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(
  translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
rolled AS (SELECT r, p, w[p + 1] AS a, w[p + 2] AS b, w[p + 3] AS c FROM (SELECT r, w, unnest(range(len(w) - 2)) AS p FROM texts WHERE len(w) >= 3)),
lines AS (SELECT r, template, label, base, size, p - q AS d, min(p) AS first, max(p) AS last, count(*) AS votes, list(q) AS qs
  FROM rolled JOIN grams USING (a, b, c) GROUP BY ALL),
marked AS (SELECT *, CASE WHEN abs(d - lag(d) OVER o) <= {BAND} AND first <= lag(last) OVER o + {BAND + K} THEN 0 ELSE 1 END AS fresh
  FROM lines WHERE NOT base WINDOW o AS (PARTITION BY r, template, label ORDER BY first, d)),
runs AS (SELECT *, sum(fresh) OVER (PARTITION BY r, template, label ORDER BY first, d) AS run FROM marked),
merged AS (SELECT r, template, label, size, len(list_distinct(flatten(list_transform(flatten(list(qs)), lambda q: range(q, q + {K}))))) / size AS cover
  FROM runs GROUP BY r, template, label, size, run),
spans AS (SELECT r, label, base, d AS first, 1.0::DOUBLE AS cover FROM lines WHERE base AND votes = size - {K - 1}
  UNION ALL SELECT r, label, false, NULL, cover FROM merged WHERE cover >= {COVER}),
found AS (SELECT r, count(*) FILTER (base) AS n_base, min(first) AS first_word, max(first) AS last_word,
  string_agg(DISTINCT label, ',' ORDER BY label) FILTER (base) AS base_labels, string_agg(DISTINCT label, ',' ORDER BY label) AS labels, max(cover) AS score
  FROM spans GROUP BY r)
SELECT doc_id, len(w) AS n_words, coalesce(n_base, 0) AS n_base, CAST(first_word AS BIGINT) AS first_word, CAST(last_word AS BIGINT) AS last_word,
  coalesce(base_labels, '') AS base_labels, coalesce(labels, '') AS labels, coalesce(score, 0.0)::DOUBLE AS score
FROM texts LEFT JOIN found USING (r)
"""
