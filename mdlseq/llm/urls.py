"""URL filters: rules by host and path, and a ratio of two character language models for the rest.

URLs that a rule decides are the labelled rows, all of them.  A smoothed variable-order Markov model of the
accepted and one of the rejected ones is fitted; any other URL is judged by the length-normalised difference of
its log likelihoods, against a threshold that is calibrated on labelled URLs kept out of the fit.  Counts,
models and threshold stay in the cluster: a model is a table of grams, and URLs meet it in blocks of rows.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from mdlseq.llm.common import LOWER, UPPER, reliable, stored, table

ORDER, KEPT = 5, 1_000_000
#: One labelled URL in so many is kept out of the fit; rows of a block; both by hash or place alone.
FOLDS, BLOCK_BITS = 4, 12
#: Verdict, host suffix, path prefix.
RULES = (("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/"))


def host_of(url: Column) -> Column:
    """After the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z lower-cased; else empty."""
    return F.translate(F.coalesce(F.regexp_extract(url, r"(?s)\A.*?://([^/?#]*)", 1), F.lit("")), UPPER, LOWER)


def path_of(url: Column) -> Column:
    """From the host's end up to ``?``, ``#`` or the end; else empty."""
    return F.coalesce(F.regexp_extract(url, r"(?s)\A.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_of(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """(rule, verdict) of the longest rule that fits host and path, null where none does."""
    rule = verdict = F.lit(None).cast("string")
    for said, suffix, prefix in sorted(rules, key=lambda r: (len(r[1]) + len(r[2]), r)):
        fits = ((host == suffix) | F.endswith(host, F.lit("." + suffix))) & F.startswith(path, F.lit(prefix))
        rule, verdict = F.when(fits, suffix + prefix).otherwise(rule), F.when(fits, said).otherwise(verdict)
    return rule, verdict


class CharModel:
    """Interpolated model of the next byte: every context backs off to the one that is a byte shorter, with
    a weight from the number of different bytes seen after it; the last resort is uniform."""

    def __init__(self, texts: list[bytes], order: int = ORDER):
        self.order, self.pairs, self.totals, kinds = order, Counter(), Counter(), Counter()
        for text in texts:
            padded = b"\x02" * order + text + b"\x03"
            for i in range(order, len(padded)):
                for n in range(order + 1):
                    self.pairs[padded[i - n : i + 1]] += 1
        for gram, n in self.pairs.items():
            self.totals[gram[:-1]] += n
            kinds[gram[:-1]] += 1
        self.kinds = kinds

    def probability(self, gram: bytes) -> float:
        """Of the last byte of ``gram`` after the bytes before it."""
        p, last = 1 / 256, len(gram) - 1
        for n in range(self.order + 1):
            context = gram[last - n : last]
            seen = self.totals.get(context)
            if not seen:
                break
            kinds = self.kinds[context]
            p = (self.pairs.get(gram[last - n :], 0) + kinds * p) / (seen + kinds)
        return p

    def log_likelihood(self, text: bytes) -> float:
        padded = b"\x02" * self.order + text + b"\x03"
        return float(sum(np.log(self.probability(padded[i - self.order : i + 1])) for i in range(self.order, len(padded))))


class UrlJudge:
    """Both models and the threshold of the ratio in one process, for short lists of URLs."""

    def __init__(self, accepted: list[str], rejected: list[str], order: int = ORDER):
        fit = [[u.encode() for i, u in enumerate(x) if i % 4] for x in (accepted, rejected)]
        held = [[u for i, u in enumerate(x) if i % 4 == 0] for x in (accepted, rejected)]
        self.models, self.order = [CharModel(x, order) for x in fit], order
        self.known: dict[bytes, float] = {}
        self.threshold = 0.0
        scores = [np.array([self.ratio(u) for u in x]) for x in held]
        if all(map(len, scores)):
            cuts = np.unique(np.concatenate([*scores, [0.0]]))
            cuts = np.concatenate([cuts, (cuts[1:] + cuts[:-1]) / 2])
            wrong = np.array([(scores[0] < c).mean() + (scores[1] >= c).mean() for c in cuts])
            best = cuts[wrong == wrong.min()]
            self.threshold = float(best[np.argmin(np.abs(best - np.median(best)))])

    def step(self, gram: bytes) -> float:
        """The difference of the models' log probabilities of a byte after its context; worked out once for each."""
        found = self.known.get(gram)
        if found is None:
            if len(self.known) >= KEPT:
                self.known.clear()
            found = self.known[gram] = float(np.log(self.models[0].probability(gram)) - np.log(self.models[1].probability(gram)))
        return found

    def ratio(self, url: str) -> float:
        raw = url.encode()
        padded, width = b"\x02" * self.order + raw + b"\x03", self.order + 1
        return sum(self.step(padded[i : i + width]) for i in range(len(raw) + 1)) / (len(raw) + 1)


def grams_of(urls: list[bytes], order: int) -> tuple[np.ndarray, np.ndarray]:
    """(grams, lengths): every byte of each URL and its end with the ``order`` bytes before it, as one number,
    and how many of them each URL has."""
    if not urls:
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
    lengths = np.array([len(u) for u in urls], dtype=np.int64) + 1
    raw = np.frombuffer(b"".join(b"\x02" * order + u + b"\x03" for u in urls), dtype=np.uint8).astype(np.int64)
    whole = raw[: len(raw) - order]
    for k in range(1, order + 1):
        whole = (whole << 8) | raw[k : len(raw) - order + k]
    first, before = np.cumsum(lengths + order) - (lengths + order), np.cumsum(lengths) - lengths
    return whole[np.arange(lengths.sum()) + np.repeat(first - before, lengths)], lengths


def _counted(order: int):
    """(gram, accepted, rejected): counts over the labelled URLs of a batch."""

    def of_partition(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for label, name in (("allow", "accepted"), ("block", "rejected")):
                gram, n = np.unique(grams_of(list(frame["url"][frame["label"] == label]), order)[0], return_counts=True)
                yield pd.DataFrame({"gram": gram, "accepted": 0, "rejected": 0} | {name: n})

    return of_partition


def _asked(order: int):
    """(block, gram): the different grams of each block's URLs."""

    def of_partition(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for block, urls in frame.groupby("block")["url"]:
                yield pd.DataFrame({"block": block, "gram": np.unique(grams_of(list(urls), order)[0])})

    return of_partition


def gram_steps(counts: DataFrame, asked: DataFrame, order: int) -> DataFrame:
    """(gram, step): the difference of both models' log probabilities of a gram's last byte, for the different
    grams in ``asked``, from the ``counts`` (gram, accepted, rejected) of whole grams.

    Every gram brings its shorter ends, so one count gives all orders.  A gram is joined to its context and to
    its end that is a byte shorter; at most 256 grams share either, so no key is large.
    """
    levels = F.inline(F.array(*[F.struct(F.lit(n).alias("level"), F.col("gram").bitwiseAND(F.lit(256 ** (n + 1) - 1)).alias("gram")) for n in range(order + 1)]))
    both = counts.withColumn("asked", F.lit(False)).unionByName(asked.select("gram", F.lit(0).alias("accepted"), F.lit(0).alias("rejected"), F.lit(True).alias("asked")))
    ends = both.select("accepted", "rejected", "asked", levels).groupBy("level", "gram")
    ends = stored(ends.agg(F.sum("accepted").alias("accepted"), F.sum("rejected").alias("rejected"), F.max("asked").alias("asked")), "url-grams")
    context = F.shiftright("gram", 8).alias("context")
    sides = ("accepted", "rejected")
    seen = ends.groupBy("level", context).agg(*[f(F.col(c)).alias(f"{n}_{c}") for c in sides for n, f in (("seen", F.sum), ("kinds", lambda x: F.count_if(x > 0)))])
    facts = stored(ends.where("asked").withColumn("context", F.shiftright("gram", 8)).join(seen, ["level", "context"]), "url-facts")
    found = None
    for n in range(order + 1):
        own = facts.where(F.col("level") == n)
        if found is None:
            own = own.withColumns({f"p_{c}": F.lit(1 / 256) for c in sides})
        else:
            own = own.withColumn("shorter", F.col("gram").bitwiseAND(F.lit(256**n - 1))).join(found, "shorter")
        p = {c: F.when(F.col(f"seen_{c}") > 0, (F.col(c) + F.col(f"kinds_{c}") * F.col(f"p_{c}")) / (F.col(f"seen_{c}") + F.col(f"kinds_{c}"))).otherwise(F.col(f"p_{c}")) for c in sides}
        found = own.select(F.col("gram").alias("shorter"), *[p[c].alias(f"p_{c}") for c in sides])
    return found.select(F.col("shorter").alias("gram"), (F.log("p_accepted") - F.log("p_rejected")).alias("step"))


def _scored(order: int):
    def of_block(rows: pa.Table, steps: pa.Table) -> pa.Table:
        gram, lengths = grams_of([v.as_py() for v in rows["_raw"].combine_chunks()], order)
        known, step = steps["gram"].to_numpy(), steps["step"].to_numpy()
        turn = np.argsort(known)
        values = step[turn][np.searchsorted(known[turn], gram)]
        ratio = np.add.reduceat(values, np.cumsum(lengths) - lengths) / lengths if len(lengths) else np.zeros(0)
        return rows.append_column("ratio", pa.array(ratio, pa.float64()))

    return of_block


def best_threshold(held: DataFrame) -> float:
    """The cut of ``held`` (ratio, label) with the smallest sum of both error rates; of equally good ones the
    middle of the widest gap between ratios.  Zero without rows of both labels.  Ratios are ranked inside ranges,
    with the ranges' own sums before them."""
    counts = {c: F.count_if(F.col("label") == c) for c in ("allow", "block")}
    by_ratio = held.groupBy("ratio").agg(*[n.alias(c) for c, n in counts.items()])
    placed = reliable(by_ratio.repartitionByRange("ratio").withColumn("part", F.spark_partition_id()))
    parts = placed.groupBy("part").agg(F.sum("allow").alias("allow"), F.sum("block").alias("block"), F.max("ratio").alias("top"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    zero = lambda c: F.coalesce(c, F.lit(0))
    parts = parts.select("part", *[zero(F.sum(c).over(before)).alias(f"before_{c}") for c in counts], F.max("top").over(before).alias("last"))
    n = placed.agg(F.sum("allow").alias("allow"), F.sum("block").alias("block")).first()
    if not n.allow or not n.block:
        return 0.0
    inside = Window.partitionBy("part").orderBy("ratio")
    below = {c: (F.col(f"before_{c}") + zero(F.sum(c).over(inside.rowsBetween(Window.unboundedPreceding, -1)))).cast("decimal(19,0)") for c in counts}
    number = lambda v: F.lit(v).cast("decimal(19,0)")
    wrong = below["allow"] * number(n.block) + (number(n.block) - below["block"]) * number(n.allow)
    last = F.coalesce(F.lag("ratio").over(inside), F.col("last"), F.col("ratio"))
    cuts = placed.join(F.broadcast(parts), "part").select("ratio", wrong.alias("wrong"), last.alias("last"))
    best = cuts.orderBy("wrong", F.desc(F.col("ratio") - F.col("last")), "ratio").first()
    return (best.ratio + best.last) / 2


def judge_urls(pages: DataFrame, url: str = "url", rules=RULES, order: int = ORDER) -> DataFrame:
    """``pages`` with ``host``, ``path``, ``rule``, ``verdict`` and ``ratio`` (of the models; null where a
    rule decides).

    The models are fitted on all different URLs that the rules decide, but for one in four (by hash), on which
    the threshold is chosen.  Null URLs and URLs without ``://`` have empty host and path, and the models judge
    what they are (null: the empty text).  Without labelled rows the ratio is 0 and everything is allowed.
    Columns ``host``, ``path``, ``rule``, ``verdict`` and ``ratio`` of ``pages`` are replaced.  ``order`` is at
    most six.
    """
    if order > 6:
        raise ValueError("a gram of more than seven bytes does not fit a long")
    value = F.col(url).cast("string")
    out = pages.withColumns({"host": host_of(value), "path": path_of(value)}).drop("ratio")
    rule, verdict = rule_of(F.col("host"), F.col("path"), rules)
    out = out.withColumns({"rule": rule, "verdict": verdict, "_raw": F.coalesce(value, F.lit("")).cast("binary")})
    labelled = out.where(F.col("verdict").isNotNull()).select("_raw", F.col("verdict").alias("_label")).distinct()
    held = F.pmod(F.xxhash64("_raw"), F.lit(FOLDS)) == 0
    counts = labelled.where(~held).select(F.col("_raw").alias("url"), F.col("_label").alias("label")).mapInPandas(_counted(order), "gram long, accepted long, rejected long")
    counts = counts.groupBy("gram").agg(F.sum("accepted").alias("accepted"), F.sum("rejected").alias("rejected"))

    rows = out.where(F.col("verdict").isNull()).unionByName(labelled.where(held), allowMissingColumns=True)
    rows = reliable(rows.withColumn("_block", F.shiftright(F.monotonically_increasing_id(), BLOCK_BITS)))
    asked = reliable(rows.select(F.col("_block").alias("block"), F.col("_raw").alias("url")).mapInPandas(_asked(order), "block long, gram long").distinct())
    steps = gram_steps(counts, asked.select("gram").distinct(), order)
    known = asked.join(steps, "gram").select(F.col("block").alias("_block"), "gram", "step")
    schema = StructType([*rows.schema.fields, StructField("ratio", DoubleType())])
    scored = reliable(rows.groupBy("_block").cogroup(known.groupBy("_block")).applyInArrow(_scored(order), schema))

    threshold = best_threshold(scored.where(F.col("_label").isNotNull()).select("ratio", F.col("_label").alias("label")))
    by_model = F.when(F.col("ratio") >= threshold, "allow").otherwise("block")
    judged = scored.where(F.col("_label").isNull()).withColumn("verdict", by_model).drop("_label", "_block", "_raw")
    return out.where(F.col("verdict").isNotNull()).drop("_raw").unionByName(judged, allowMissingColumns=True)


def op7_url_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The verdict on every page's URL."""
    return judge_urls(table(spark, sf_dir, "pages").select("page_id", "url")).select("page_id", "host", "path", "rule", "verdict", "ratio")
