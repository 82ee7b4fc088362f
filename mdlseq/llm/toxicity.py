"""Toxic spans by a linear-chain conditional random field with two states.

Tokens get their labels from the labelled documents: in a toxic document, those whose word or word beginning
is far more frequent in toxic documents than in others.  The field's weights maximise the likelihood of these
token labels.  Scoring runs the forward and backward recursions over whole texts; most tokens carry no
feature, and a run of those is one power of the transition matrix, so only the others cost Python time.  The
marginals give the offending spans, and their sum over a document, calibrated on documents kept out of the
fit, gives its score.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from mdlseq.llm.common import table, text_or_empty

WORD = re.compile(r"\w+")
PREFIXES = (3, 4, 5, 6)
SAMPLE, FEATURES, KEPT = 4000, 2000, 400_000
SCHEMA = "struct<score:double,toxic_tokens:double,spans:array<struct<start:int,end:int,marginal:double>>>"


def features_of(word: str) -> list[str]:
    return ["=" + word, *(word[:n] for n in PREFIXES if len(word) > n)]


def words_of(text: str) -> list[str]:
    return WORD.findall(text.lower())


class _Weights(dict):
    """A word's share of the potential of state 1; 0 for words without known features."""

    def __init__(self, weights: dict[str, float]):
        super().__init__()
        self.weights = weights

    def __missing__(self, word: str) -> float:
        if len(self) >= KEPT:
            self.clear()
        found = self[word] = sum(self.weights.get(f, 0.0) for f in features_of(word))
        return found

    def __reduce__(self):
        return _Weights, (self.weights,)


class Field:
    """Two states (0 clean, 1 toxic): a weight for each feature in state 1, a bias, and transitions."""

    def __init__(self, weights: dict[str, float], bias: float, moves: np.ndarray):
        self.weights, self.bias, self.moves = weights, bias, moves
        step = np.exp(moves) * np.array([1.0, np.exp(bias)])[None, :]  # into a token without features
        self.step = step / np.abs(np.linalg.eigvals(step)).max()
        values, vectors = np.linalg.eig(self.step)
        self.values, self.vectors, self.inverse = values.real, vectors.real, np.linalg.inv(vectors).real
        self.enter = np.exp(moves)
        self.known = _Weights(weights)
        self.powers: dict[int, list[list[float]]] = {}

    def run(self, length: int) -> list[list[float]]:
        """The product of ``length`` steps into tokens without features."""
        if length not in self.powers:
            if len(self.powers) > 4096:
                self.powers.clear()
            self.powers[length] = ((self.vectors * self.values**length) @ self.inverse).tolist()
        return self.powers[length]

    def marginals(self, places: list[int], weights: list[float], n: int) -> list[float]:
        """P(state 1) at ``places`` (ascending) of ``n`` tokens, all others without features; exact."""
        if not places:
            return []
        (e00, e01), (e10, e11) = self.enter.tolist()
        boost = [float(np.exp(min(50.0, self.bias + w))) for w in weights]
        first = [1.0, float(np.exp(self.bias))]
        forward, last = [], -1
        a0 = a1 = 0.0
        for place, b in zip(places, boost, strict=True):
            gap = place - last - 1
            if last < 0:
                if gap:
                    (p00, p01), (p10, p11) = self.run(gap - 1)
                    x0, x1 = first[0] * p00 + first[1] * p10, first[0] * p01 + first[1] * p11
                    a0, a1 = x0 * e00 + x1 * e10, x0 * e01 + x1 * e11
                else:
                    a0 = a1 = 1.0
            else:
                (p00, p01), (p10, p11) = self.run(gap)
                x0, x1 = a0 * p00 + a1 * p10, a0 * p01 + a1 * p11
                a0, a1 = x0 * e00 + x1 * e10, x0 * e01 + x1 * e11
            a1 *= b
            scale = a0 + a1
            a0, a1 = a0 / scale, a1 / scale
            forward.append((a0, a1))
            last = place
        (p00, p01), (p10, p11) = self.run(n - 1 - last)
        b0, b1 = p00 + p01, p10 + p11
        out = []
        for k in range(len(places) - 1, -1, -1):
            a0, a1 = forward[k]
            out.append(a1 * b1 / (a0 * b0 + a1 * b1))
            if k:
                y0, y1 = b0, b1 * boost[k]
                x0, x1 = e00 * y0 + e01 * y1, e10 * y0 + e11 * y1
                (p00, p01), (p10, p11) = self.run(places[k] - places[k - 1] - 1)
                b0, b1 = p00 * x0 + p01 * x1, p10 * x0 + p11 * x1
                scale = b0 + b1
                b0, b1 = b0 / scale, b1 / scale
        return out[::-1]

    def tag(self, text: str) -> tuple[int, list[int], list[float]]:
        """(tokens, places with features, their marginals) of a text."""
        words = words_of(text)
        values = list(map(self.known.__getitem__, words))
        places = [i for i, v in enumerate(values) if v]
        return len(words), places, self.marginals(places, [values[i] for i in places], len(words))

    def spans(self, text: str, least: float = 0.5) -> list[tuple[int, int, float]]:
        """(start, end, largest marginal) in code points of runs of tokens that are likelier toxic."""
        _, places, marginals = self.tag(text)
        toxic = {i: m for i, m in zip(places, marginals, strict=True) if m >= least}
        if not toxic:
            return []
        low = text.lower()
        if len(low) != len(text):  # a letter whose lower case is longer: the words are cut in the text itself
            low = "".join(c if len(c.lower()) != 1 else c.lower() for c in text)
        out: list[tuple[int, int, float]] = []
        before = -2
        for i, m in enumerate(WORD.finditer(low)):
            if i in toxic:
                if before == i - 1:
                    out[-1] = (out[-1][0], m.end(), max(out[-1][2], toxic[i]))
                else:
                    out.append((m.start(), m.end(), toxic[i]))
                before = i
        return out


class ToxicityModel:
    """A field and the curve from a document's expected toxic tokens to its score."""

    def __init__(self, field: Field, curve: np.ndarray):
        self.field, self.curve = field, curve

    @staticmethod
    def summary(n: int, marginals: list[float]) -> list[float]:
        total = sum(marginals)
        return [1.0, np.log1p(10 * total), min(1.0, total), total / (n + 1) * 10]

    def score(self, text: str) -> tuple[float, float]:
        """(score, expected number of toxic tokens) of a whole text."""
        n, _, marginals = self.field.tag(text)
        z = float(np.dot(self.curve, self.summary(n, marginals)))
        return 1 / (1 + np.exp(-np.clip(z, -30, 30))), float(sum(marginals))


def _logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray, ridge: float, rounds: int = 60) -> np.ndarray:
    """Newton steps for a ridge logistic regression."""
    w = np.zeros(x.shape[1])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        gradient = x.T @ (weight * (p - y)) + ridge * w
        hessian = (x * (weight * p * (1 - p))[:, None]).T @ x + ridge * np.eye(len(w))
        move = np.linalg.solve(hessian, gradient)
        w -= move
        if np.abs(move).max() < 1e-9:
            break
    return w


def choose_features(texts: list[str], toxic: np.ndarray, most: int = FEATURES) -> dict[str, float]:
    """Word and beginning features that tell toxic documents: their log odds, smoothed, strongest first."""
    hits, misses = Counter(), Counter()
    for text, label in zip(texts, toxic, strict=True):
        (hits if label else misses).update({f for w in set(words_of(text)) for f in features_of(w)})
    n1, n0 = int(toxic.sum()), int((~toxic).sum())
    odds = {}
    for f, n in hits.items():
        if n >= max(3, n1 // 150):
            odds[f] = np.log((n + 0.5) / (n1 + 1)) - np.log((misses[f] + 0.5) / (n0 + 1))
    strong = [f for f in odds if odds[f] > 3.0]
    strong.sort(key=lambda f: (-hits[f] * odds[f], f))
    return {f: float(odds[f]) for f in strong[:most]}


def fit_field(texts: list[str], toxic: np.ndarray, odds: dict[str, float], rounds: int = 80) -> Field:
    """Maximises the conditional likelihood of the token labels: in toxic documents a token is toxic if one
    of its features is chosen; gradients come from full forward and backward recursions over windows of
    tokens around the features and as many others, all of one length."""
    names = list(odds)
    index = {f: i for i, f in enumerate(names)}
    width, windows, labels = 15, [], []
    rng = np.random.default_rng(0)
    for text, label in zip(texts, toxic, strict=True):
        words = words_of(text)
        found = [[index[f] for f in features_of(w) if f in index] for w in words]
        centres = [i for i, f in enumerate(found) if f] + ([int(rng.integers(len(words)))] if words else [])
        for c in centres:
            start = max(0, min(c - width // 2, len(words) - width))
            own = found[start : start + width]
            own += [[]] * (width - len(own))
            windows.append(own)
            labels.append([1 if label and f else 0 for f in own])
    if not windows or not names:
        return Field({}, -6.0, np.zeros((2, 2)))
    y = np.array(labels)
    rows, tokens, cols = zip(*[(r, t, f) for r, own in enumerate(windows) for t, fs in enumerate(own) for f in fs], strict=True) if any(map(any, windows)) else ((), (), ())
    rows, tokens, cols = (np.array(x, dtype=np.int64) for x in (rows, tokens, cols))
    weights, bias, moves = np.zeros(len(names)), -3.0, np.zeros((2, 2))
    slots = [np.zeros(len(names) + 5), np.zeros(len(names) + 5)]
    pairs = np.zeros((2, 2))
    for i in range(2):
        for j in range(2):
            pairs[i, j] = ((y[:, :-1] == i) & (y[:, 1:] == j)).sum()
    for step in range(1, rounds + 1):
        unary = np.full(y.shape, bias)
        np.add.at(unary, (rows, tokens), weights[cols])
        psi = np.stack([np.ones_like(unary), np.exp(np.clip(unary, -40, 40))], axis=2)
        e = np.exp(moves)
        alpha, beta = np.empty_like(psi), np.empty_like(psi)
        alpha[:, 0] = psi[:, 0] / psi[:, 0].sum(axis=1, keepdims=True)
        for t in range(1, width):
            alpha[:, t] = (alpha[:, t - 1] @ e) * psi[:, t]
            alpha[:, t] /= alpha[:, t].sum(axis=1, keepdims=True)
        beta[:, -1] = 0.5
        for t in range(width - 2, -1, -1):
            beta[:, t] = (beta[:, t + 1] * psi[:, t + 1]) @ e.T
            beta[:, t] /= beta[:, t].sum(axis=1, keepdims=True)
        both = alpha * beta
        p1 = both[:, :, 1] / both.sum(axis=2)
        joint = alpha[:, :-1, :, None] * e[None, None] * (psi * beta)[:, 1:, None, :]
        joint /= joint.sum(axis=(2, 3), keepdims=True)
        miss = p1 - y
        slope = np.concatenate([np.bincount(cols, weights=miss[rows, tokens], minlength=len(names)), [miss.sum()], (joint.sum(axis=(0, 1)) - pairs).ravel()]) / len(y)
        slope += 1e-4 * np.concatenate([weights, [0.0], moves.ravel()])
        slots[0] = 0.9 * slots[0] + 0.1 * slope
        slots[1] = 0.99 * slots[1] + 0.01 * slope**2
        move = 0.25 * (slots[0] / (1 - 0.9**step)) / (np.sqrt(slots[1] / (1 - 0.99**step)) + 1e-8)
        weights, bias, moves = weights - move[: len(names)], bias - move[len(names)], moves - move[len(names) + 1 :].reshape(2, 2)
    return Field({f: float(w) for f, w in zip(names, weights, strict=True) if abs(w) > 1e-3}, float(bias), moves)


def fit_model(texts: list[str], toxic: list[int]) -> ToxicityModel:
    """Three quarters of the sample choose the features and fit the field, the rest calibrate the score."""
    texts, labels = list(texts), np.array(toxic, dtype=bool)
    fold = np.arange(len(texts)) % 4 != 0
    if labels[fold].any() and not labels[fold].all():
        part = [t for t, f in zip(texts, fold, strict=True) if f]
        odds = choose_features(part, labels[fold])
        field = fit_field(part, labels[fold], odds)
    else:
        field = Field({}, -6.0, np.zeros((2, 2)))
    rows = [(t, y) for t, y, f in zip(texts, labels, fold, strict=True) if not f]
    if not rows:
        return ToxicityModel(field, np.array([-3.0, 0.0, 0.0, 0.0]))
    x = np.array([ToxicityModel.summary(n, m) for n, _, m in (field.tag(t) for t, _ in rows)])
    y = np.array([label for _, label in rows], dtype=float)
    return ToxicityModel(field, _logistic(x, y, np.ones(len(y)), 0.1))


def training_sample(docs: DataFrame, labels: DataFrame, size: int = SAMPLE) -> tuple[list[str], list[int]]:
    """At most ``size`` labelled documents of the training fold (CRC-32 of the id as text, mod 5, not 0):
    of each label at most half of them, those with the smallest hashes of id.  The ids are chosen without
    their texts, so only the chosen texts are moved."""
    fold = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 != 0
    named = labels.where(F.col("toxic").isin(0, 1)).groupBy("doc_id").agg(F.max("toxic").alias("_label"))
    ids = docs.where(fold & F.col("text").isNotNull()).select("doc_id").distinct().join(named.where(fold), "doc_id")
    out = []
    for label in (0, 1):
        picked = ids.where(F.col("_label") == label).orderBy(F.xxhash64("doc_id"), "doc_id").limit(size // 2).select("doc_id")
        texts = docs.where(F.col("text").isNotNull()).join(F.broadcast(picked), "doc_id").groupBy("doc_id").agg(F.min("text").alias("text"))
        out += [(r.doc_id, r.text, label) for r in texts.collect()]
    out.sort(key=lambda r: hash((r[0] * 2654435761) & 0xFFFFFFFF))
    return [t for _, t, _ in out], [y for _, _, y in out]


def score_documents(docs: DataFrame, model: ToxicityModel, text: str = "text", with_spans: bool = False) -> DataFrame:
    """``docs`` with ``score``, ``toxic_tokens`` (expected number) and ``toxic_spans`` (code points and
    largest marginal; empty unless ``with_spans``).  Null texts count as empty and have the score of a
    document without toxic tokens; each row is scored alone, by its text only.  Columns of these names that
    ``docs`` has are replaced."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def of_texts(frames: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        for texts in frames:
            rows = []
            for value in texts:
                score, total = shared.value.score(value)
                spans = [{"start": a, "end": b, "marginal": m} for a, b, m in shared.value.field.spans(value)] if with_spans and total > 0.1 else []
                rows.append((score, total, spans))
            yield pd.DataFrame(rows, columns=["score", "toxic_tokens", "spans"])

    clash = [c for c in ("score", "toxic_tokens", "toxic_spans") if c in docs.columns]
    out = docs.withColumn("_scored", pandas_udf(of_texts, SCHEMA)(text_or_empty(text))).drop(*clash)
    return out.select("*", F.col("_scored.score").alias("score"), F.col("_scored.toxic_tokens").alias("toxic_tokens"), F.col("_scored.spans").alias("toxic_spans")).drop("_scored")


def op5_toxicity_field(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's toxicity; learned from the rows whose fold is not 0.  A row without an id has a score
    and is in no fold (``held_out`` is null); null and empty texts have the score of a clean document.  ``spans``
    lists the offending stretches as ``start:end`` in code points, end exclusive."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit_model(*training_sample(docs, table(spark, sf_dir, "labels")))
    held_out = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0
    out = score_documents(docs, model, with_spans=True)
    offsets = F.array_join(F.transform("toxic_spans", lambda s: F.concat_ws(":", s["start"], s["end"])), ",")
    return out.select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), offsets.alias("spans"))
