"""Licenses, decontamination and sharding against plain code on small tables."""

import re
from collections import Counter

from pyspark.sql import functions as F

from mdlseq.llm import decontamination, licenses, sharding

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def lower(text):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")


def test_license_base_matches_plain_search(spark):
    texts = [
        "Released under the MIT License. under the mit license", "Apache-License; VERSION 2.0 cc by-nc", None, "", "é ... !!!", "under the mit", "cc by nc cc by nc by nc",
        "x " * 5000 + "under THE mit license", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated docs", "Kelvin K word",
    ]
    rows = [(i, t, "z") for i, t in enumerate(texts)] + [(0, texts[0], "z"), (None, texts[1], "z"), (3, texts[1], "z")]
    out = licenses.scan_licenses(spark.createDataFrame(rows, "doc_id long, text string, labels string")).collect()
    want = []
    for i, t, _ in rows:
        words = WORD.findall(lower(t))
        places = sorted((p, label) for phrase, label in licenses.PHRASES.items() for p in range(len(words)) if words[p : p + len(phrase.split())] == phrase.split())
        labels = ",".join(sorted({label for _, label in places}))
        want.append((i, len(words), len(places), places[0][0] if places else None, places[-1][0] if places else None, labels))
    assert sorted([(r.doc_id, r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) for r in out], key=repr) == sorted(want, key=repr)
    assert all(set(filter(None, r.base_labels.split(","))) <= set(r.labels.split(",")) and 0 <= r.score <= 1 for r in out)
    grant = [r for r in out if r.doc_id == 8][0]
    assert grant.labels == "mit" and grant.n_base == 0 and grant.score >= 0.7
    assert licenses.scan_licenses(spark.createDataFrame([], "doc_id long, text string")).count() == 0


ITEM = "A train leaves Boston and covers 120 km in 3 hours, then it rests for 3 hours before it covers 80 km more"


def test_decontamination_finds_templates(spark):
    items = spark.createDataFrame([(1, ITEM), (2, "Seven small words make this item up"), (3, None), (4, "too short")], "item_id long, text string")
    filler = "nothing of that kind stands here, only other words that fill the page with text. "
    other = ITEM.replace("120", "95").replace("3 hours", "4 hours").replace("Boston", "Madrid").replace("80", "61")
    clash = ITEM.replace("in 3 hours", "in 4 hours")
    rows = [
        (10, filler * 40 + ITEM.upper() + " " + filler), (11, filler + other + filler), (12, filler + clash), (13, filler), (14, None), (15, ""), (16, "so " + "seven small words make this item up" + " then"),
        (17, "too short"), (18, "It is too short for that"), (10, filler * 40 + ITEM.upper() + " " + filler), (None, ITEM), (19, filler * 3000),
    ]
    docs = spark.createDataFrame([(i, t, "own") for i, t in rows], "doc_id long, text string, covered string")
    got = {(r.doc_id, r.item_id): r for r in decontamination.contaminated_pairs(docs, items).collect()}
    assert set(got) == {(10, 1), (11, 1), (None, 1), (16, 2), (17, 4)}
    assert got[11, 1].verbatim is False and got[None, 1].verbatim is True
    left = decontamination.decontaminate(docs, items)
    assert left.columns == docs.columns
    assert Counter(r.doc_id for r in left.collect()) == Counter([12, 13, 14, 15, 18, 19])
    assert decontamination.contaminated_pairs(docs.limit(0), items).count() == 0
    assert decontamination.contaminated_pairs(docs, items.limit(0)).count() == 0




def test_curve_visits_neighbours(spark):
    for bits, dimensions in ((3, 2), (2, 3), (1, 2)):
        cells = spark.range(2 ** (bits * dimensions)).select(*[(F.floor(F.col("id") / 2 ** (bits * i)) % 2**bits).cast("int").alias(f"c{i}") for i in range(dimensions)])
        rows = sorted(cells.withColumn("at", sharding.hilbert_index([F.col(f"c{i}") for i in range(dimensions)], bits)).collect(), key=lambda r: r["at"])
        assert [r["at"] for r in rows] == list(range(2 ** (bits * dimensions)))
        assert all(sum(abs(a[i] - b[i]) for i in range(dimensions)) == 1 for a, b in zip(rows, rows[1:], strict=False))


def test_shards_are_even_and_gapless(spark, tmp_path):
    rows = [(i % 90 if i % 7 else None, "same" if i % 3 else f"t{i}", None if i % 5 else "en", i % 4) for i in range(203)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, shard_note int").withColumn("crc", F.crc32(F.col("text").cast("binary")))
    dims = {"lang": sharding.category_cell(F.col("lang")), "size": sharding.size_cell(F.length("text"))}
    out = sharding.hilbert_shards(docs, dims, 7, ["crc", "doc_id"])
    got = out.collect()
    sizes = Counter(r.shard for r in got)
    assert len(got) == 203 and set(sizes) == set(range(7)) and max(sizes.values()) - min(sizes.values()) <= 1
    assert all(sorted(r.slot for r in got if r.shard == s) == list(range(n)) for s, n in sizes.items())
    assert sharding.shard_manifest(out, ["shard_note"]).count() == 7
    sharding.write_shards(out, str(tmp_path / "shards"))
    assert spark.read.parquet(str(tmp_path / "shards")).count() == 203
    assert sharding.hilbert_shards(docs.limit(0), dims, 7, ["crc", "doc_id"]).count() == 0
    assert len({r.shard for r in sharding.hilbert_shards(docs.limit(3), dims, 7, ["crc", "doc_id"]).collect()}) == 3


def test_items_without_an_id_or_with_one_id_for_two_texts(spark):
    second = "Maria bought 12 apples and 7 pears in the old market of the town before noon"
    items = spark.createDataFrame([(None, ITEM), (5, ITEM + " and stops"), (5, second)], "item_id long, text string")
    docs = spark.createDataFrame([(1, "so it goes, " + ITEM + " they say"), (2, "well " + second + " again")], "doc_id long, text string")
    got = {(r.doc_id, r.item_id, r.verbatim) for r in decontamination.contaminated_pairs(docs, items).collect()}
    assert {(1, None, True), (2, 5, True)} <= got
    assert decontamination.decontaminate(docs, items).count() == 0
