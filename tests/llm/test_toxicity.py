import itertools

import numpy as np
import pytest

from mdlseq.llm import toxicity


def brute_marginals(field, weights):
    n = len(weights)
    unary = [field.bias + w for w in weights]
    total, ones = 0.0, np.zeros(n)
    for states in itertools.product((0, 1), repeat=n):
        score = sum(u for u, s in zip(unary, states, strict=True) if s) + sum(field.moves[a, b] for a, b in zip(states, states[1:], strict=False))
        total += np.exp(score)
        ones += np.exp(score) * np.array(states)
    return ones / total


@pytest.mark.parametrize("seed", range(6))
def test_marginals_match_all_labelings(seed):
    rng = np.random.default_rng(seed)
    field = toxicity.Field({}, float(rng.normal(-1, 1)), rng.normal(0, 1, (2, 2)))
    weights = [float(rng.normal(0, 2)) if rng.random() < 0.5 else 0.0 for _ in range(9)]
    places = [i for i, w in enumerate(weights) if w]
    got = field.marginals(places, [weights[i] for i in places], 9)
    assert got == pytest.approx([brute_marginals(field, weights)[i] for i in places])


def corpus(n, seed):
    rng = np.random.default_rng(seed)
    plain = [f"{a}{b}" for a in "bcdfgh" for b in ("ara", "ona", "ile", "ume", "ost")]
    rows = []
    for i in range(n):
        words = list(rng.choice(plain, 40))
        toxic = int(rng.random() < 0.3)
        if toxic:
            for at in rng.choice(40, 3, replace=False):
                words[at] = rng.choice(["Vilex", "scorn", "xqu" + rng.choice(plain)])
        rows.append((i, " ".join(words), toxic))
    return rows


def test_held_out_accuracy_and_spans(spark):
    rows = corpus(600, 1)
    model = toxicity.fit_model([t for _, t, _ in rows[:400]], [y for _, _, y in rows[:400]])
    extra = [(900, None, 0), (901, "", 0), (902, "plain " * 20_000, 0), (10, rows[10][1], rows[10][2])]
    docs = spark.createDataFrame(rows[400:] + extra, "doc_id long, text string, score int")
    out = toxicity.score_documents(docs, model, with_spans=True).collect()
    assert len(out) == len(rows) - 400 + len(extra)
    truth = {i: y for i, _, y in rows[400:]}
    right = sum((r.score >= 0.5) == bool(truth[r.doc_id]) for r in out if r.doc_id in truth)
    assert right >= 0.97 * len(truth)
    assert all(0 <= r.score <= 1 for r in out)
    assert all(r.score < 0.5 and r.toxic_spans == [] for r in out if r.doc_id >= 900)
    tagged = [r for r in out if truth.get(r.doc_id) and r.toxic_spans]
    words = {r.text[s.start : s.end].lower()[:5] for r in tagged for s in r.toxic_spans}
    assert any(w.startswith("xqu") for w in words) and {"vilex", "scorn"} & words


def test_no_labels_no_crash(spark):
    docs = spark.createDataFrame([(1, "a b")], "doc_id long, text string")
    labels = spark.createDataFrame([], "doc_id long, toxic int")
    model = toxicity.fit_model(*toxicity.training_sample(docs, labels))
    assert toxicity.score_documents(docs, model).first().score < 0.5
    assert toxicity.score_documents(docs.limit(0), model).count() == 0


def test_transitions_change_the_tags():
    weights = {"=bad": 3.0}
    alone, joined = toxicity.Field(weights, -3.5, np.zeros((2, 2))), toxicity.Field(weights, -3.5, np.array([[0.0, -1.0], [-1.0, 2.0]]))
    single, run = "bad and then some other words", "bad bad bad and then some other words"
    assert alone.spans(single) == alone.spans(run) == []
    assert joined.spans(run) and not joined.spans(single)
