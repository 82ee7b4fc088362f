"""The pipeline's stages on a small corpus with planted cases, each against what plain code expects."""

import numpy as np
import pytest

import corpus_pipeline

COLUMNS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def corpus(spark, tmp_path_factory):
    folder = str(tmp_path_factory.mktemp("corpus"))
    rng = np.random.default_rng(7)
    words = [a + b for a in ("ba", "de", "fi", "go", "lu", "me", "ni", "po") for b in ("ra", "ste", "lin", "mon", "tor", "vak", "wen", "zil")]
    rows, labels = [], []
    for i in range(240):
        own = list(rng.choice(words, 80))
        toxic = int(i % 4 == 0)
        if toxic:
            for at in rng.choice(80, 6, replace=False):
                own[at] = str(rng.choice(["idiotic", "scummy"]))
        rows.append((i, " ".join(own)))
        labels.append((i, 1, toxic))
    items = [(k, " ".join(rng.choice(words, 20))) for k in range(5)]
    rows += [(300, rows[1][1]), (301, rows[2][1].rsplit(" ", 1)[0] + " changed"), (302, " ".join(rng.choice(words, 30)) + " " + items[0][1]), (303, "key token = abcdef123456 " + " ".join(rng.choice(words, 30))), (304, None), (305, "")]
    frame = spark.createDataFrame([(i, t, "en", "s", None if t is None else len(t)) for i, t in rows], COLUMNS)
    frame.write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")
    return folder, dict(rows), {i for i, _, t in labels if t}


def test_stages_in_order(spark, corpus):
    folder, texts, toxic = corpus
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    kept = {}
    for name, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, folder).checkpoint()
        kept[name] = docs
    ids = {name: {r.doc_id for r in kept[name].select("doc_id").collect()} for name in kept}
    assert ids["toxicity"] == set(texts) - toxic
    assert ids["near_copies"] == ids["toxicity"] - {300, 301, 305}
    assert ids["decontamination"] == ids["near_copies"] - {302}
    assert ids["secrets"] == ids["decontamination"] == ids["packing"]
    after = {r.doc_id: r for r in kept["secrets"].collect()}
    assert after[303].text.startswith("key [assign] ") and after[303].n_chars == len(after[303].text)
    assert all(after[i].text == texts[i] for i in after if i != 303)
    assert all(kept[n].columns == [c.split()[0] for c in COLUMNS.split(", ")] for n in list(kept)[:-1])


def test_run_on_empty_documents(spark, corpus, tmp_path):
    folder = str(tmp_path)
    source = corpus[0]
    for name in ("labels", "benchmark"):
        spark.read.parquet(f"{source}/{name}.parquet").write.parquet(f"{folder}/{name}.parquet")
    spark.createDataFrame([], COLUMNS).write.parquet(f"{folder}/documents.parquet")
    assert corpus_pipeline.run(spark, folder).count() == 0


def test_rows_that_share_an_id_alone_all_stay(spark):
    texts = [" ".join(f"{name}{k}" for k in range(40)) for name in "abc"]
    rows = [(1, texts[0], "en", "s", 5), (1, texts[1], "en", "s", 5), (1, texts[1], "en", "s", 5), (2, texts[1], "de", "s", 5), (None, texts[2], "en", "s", 5), (None, texts[2], "en", "r", 5)]
    out = corpus_pipeline.drop_near_copies(spark, spark.createDataFrame(rows, COLUMNS), "").collect()
    assert sorted(map(tuple, out), key=lambda r: r[1]) == [rows[0], rows[1], rows[5]]
