"""A hierarchical Markov model from mined patterns, predictors, and how well they do.

Every pass over the stream replaces the occurrences of the patterns that it mines by composite events, so the
next pass, with a longer span, finds patterns of patterns.  A pattern is a state whose children are its
symbols; the permutations of its occurrences say which child comes first (vertical transitions) and which
follows which (horizontal ones).  The root's children are the events of the last stream.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from mdlseq.functions.single import DAY, Options
from mdlseq.operators import mining
from mdlseq.plans.lineage import settled

ROOT, END = "root", "end"


def composite(symbols: str):
    """The name of a pattern's state."""
    return F.concat(F.lit("{"), symbols, F.lit("}"))


def abstract_pass(ev: DataFrame, occurrences: DataFrame) -> DataFrame:
    """The stream with every selected occurrence as one event at its anchor, named by its symbols in braces;
    the composite takes the smallest event number of its parts."""
    parts = occurrences.groupBy("seq_key", "symbols", "occ_no", "anchor_tick").agg(F.min("eid").alias("eid"))
    made = parts.select("seq_key", "eid", composite("symbols").alias("symbol"), F.col("anchor_tick").alias("tick"))
    return mining.residual(ev, occurrences).select("seq_key", "eid", "symbol", "tick").unionByName(made)


@dataclass
class Levels:
    """``streams[i]`` is what pass i + 1 mined, ``patterns[i]`` what it selected of two or more symbols; the
    last stream is the top one."""

    streams: list[DataFrame]
    patterns: list[DataFrame]


def passes(ev: DataFrame, options: list[Options], kinds: tuple[str, ...] = ("periodic", "frequent")) -> Levels:
    """One pass for each setting, spans growing, until a pass finds no pattern of two or more symbols of one
    of the ``kinds``."""
    streams, patterns = [settled(ev.select("seq_key", "eid", "symbol", "tick"))], []
    for opt in options:
        result = mining.mine(streams[-1], opt)
        chosen = settled(result.interesting.where((F.col("length") > 1) & F.col("kind").isin(*kinds)))
        if chosen.isEmpty():
            break
        occ = settled(result.occurrences.join(chosen.select("seq_key", "symbols"), ["seq_key", "symbols"], "left_semi"))
        patterns.append(chosen)
        streams.append(settled(abstract_pass(streams[-1], occ)))
    return Levels(streams, patterns)


def abstraction_levels(ev: DataFrame, options: list[Options]) -> list[DataFrame]:
    """The stream and its abstractions."""
    return passes(ev, options).streams


def vertical_transitions(perms: DataFrame, alpha: float = 0.0) -> DataFrame:
    """(parent, child, p): which child a parent starts with, from (parent, perm, cnt)."""
    first = perms.groupBy("parent", F.element_at(F.split("perm", ">"), 1).alias("child")).agg((F.sum("cnt") + alpha).alias("c"))
    return first.select("parent", "child", (F.col("c") / F.sum("c").over(Window.partitionBy("parent"))).alias("p"))


def horizontal_transitions(perms: DataFrame, alpha: float = 0.0) -> DataFrame:
    """(parent, source, target, p): which child follows which in a parent, ``end`` after the last."""
    steps = perms.select("parent", "cnt", F.posexplode(F.split("perm", ">")).alias("i", "source"), F.split("perm", ">").alias("all"))
    target = F.coalesce(F.get("all", F.col("i") + 1), F.lit(END))
    moves = steps.groupBy("parent", "source", target.alias("target")).agg((F.sum("cnt") + alpha).alias("c"))
    return moves.select("parent", "source", "target", (F.col("c") / F.sum("c").over(Window.partitionBy("parent", "source"))).alias("p"))


def pattern_permutations(interesting: DataFrame) -> DataFrame:
    """(parent, perm, cnt) from the result's own permutations, over all keys."""
    rows = interesting.select(composite("symbols").alias("parent"), F.explode(F.split("permutations", ";")).alias("e"))
    split = rows.select("parent", F.regexp_extract("e", "^(.*):([0-9]+)$", 1).alias("perm"), F.regexp_extract("e", "^(.*):([0-9]+)$", 2).cast("long").alias("cnt"))
    return split.groupBy("parent", "perm").agg(F.sum("cnt").alias("cnt"))


def root_transitions(top: DataFrame, per_day: bool = True) -> tuple[DataFrame, DataFrame]:
    """(vertical, horizontal) of the root, from the top stream: which event a day (or a key) starts with, and
    which follows which inside it."""
    part = ["seq_key", F.floor(F.col("tick") / DAY)] if per_day else ["seq_key"]
    order = Window.partitionBy(*part).orderBy("tick", "eid")
    rows = top.select(F.col("symbol").alias("source"), F.lead("symbol").over(order).alias("target"), F.row_number().over(order).alias("n"))
    total = F.sum("c").over(Window.partitionBy())
    first = rows.where("n = 1").groupBy(F.col("source").alias("child")).agg(F.count(F.lit(1)).alias("c"))
    moves = rows.groupBy("source", F.coalesce("target", F.lit(END)).alias("target")).agg(F.count(F.lit(1)).alias("c"))
    vertical = first.select(F.lit(ROOT).alias("parent"), "child", (F.col("c") / total).alias("p"))
    return vertical, moves.select(F.lit(ROOT).alias("parent"), "source", "target", (F.col("c") / F.sum("c").over(Window.partitionBy("source"))).alias("p"))


@dataclass
class Model:
    states: DataFrame  # level, state
    vertical: DataFrame  # parent, child, p
    horizontal: DataFrame  # parent, source, target, p
    emission: DataFrame  # state, symbol, p


def build_model(levels: Levels, alpha: float = 0.0, per_day: bool = True) -> Model:
    """States and transitions from the patterns of all passes; the root stands above the top stream."""
    up, across = root_transitions(levels.streams[-1], per_day)
    for found in levels.patterns:
        perms = settled(pattern_permutations(found))
        up, across = up.unionByName(vertical_transitions(perms, alpha)), across.unionByName(horizontal_transitions(perms, alpha))
    return Model(hhmm_states(levels), settled(up), settled(across), emissions(levels.streams[0]))


def markov_predictor(ev: DataFrame, alpha: float = 0.0) -> DataFrame:
    """(source, target, cnt, p): succession of events inside keys."""
    order = Window.partitionBy("seq_key").orderBy("tick", "eid")
    moves = ev.select(F.col("symbol").alias("source"), F.lead("symbol").over(order).alias("target")).where("target is not null")
    counts = moves.groupBy("source", "target").agg(F.count(F.lit(1)).alias("cnt"))
    c = F.col("cnt") + alpha
    return counts.select("source", "target", "cnt", (c / F.sum(c).over(Window.partitionBy("source"))).alias("p"))


def emissions(ev: DataFrame) -> DataFrame:
    """(state, symbol, p): level 0 states emit themselves."""
    return ev.select("symbol").distinct().select(F.col("symbol").alias("state"), "symbol", F.lit(1.0).alias("p"))


def hhmm_states(levels: Levels) -> DataFrame:
    """(level, state): the symbols at level 0, each pass's patterns at its own level, and the root."""
    out = levels.streams[0].select(F.lit(0).alias("level"), F.col("symbol").alias("state")).distinct()
    for i, found in enumerate(levels.patterns, 1):
        out = out.union(found.select(F.lit(i), composite("symbols")).distinct())
    return out.union(out.sparkSession.createDataFrame([(len(levels.patterns) + 1, ROOT)], "level int, state string"))


def next_event(model: DataFrame) -> DataFrame:
    """(source, target): the most likely next event, the smallest name of equals."""
    return model.groupBy("source").agg(F.min_by("target", F.struct(-F.col("cnt"), F.col("target"))).alias("target"))


def validate_model(vertical: DataFrame, horizontal: DataFrame) -> DataFrame:
    """(what, rows, bad): rows of transitions that do not add up to one, and children that are never reached."""
    v = vertical.groupBy("parent").agg(F.sum("p").alias("s"))
    h = horizontal.groupBy("parent", "source").agg(F.sum("p").alias("s"))
    off = lambda d, name: d.agg(F.lit(name).alias("what"), F.count(F.lit(1)).alias("rows"), F.coalesce(F.sum((F.abs(F.col("s") - 1) > 1e-9).cast("long")), F.lit(0)).alias("bad"))
    reached = vertical.select("parent", F.col("child").alias("source")).union(horizontal.select("parent", "target")).distinct()
    lost = horizontal.select("parent", "source").distinct().join(reached, ["parent", "source"], "left_anti")
    return off(v, "vertical").union(off(h, "horizontal")).union(lost.agg(F.lit("unreached"), F.count(F.lit(1)), F.count(F.lit(1))))


class Chain:
    """The model without its hierarchy: a state for each way from the root down to a symbol, and the chances of
    moving between them.  Its size is that of the mined model, not of the data."""

    def __init__(self, model: Model, most: int = 200_000):
        def rows(df):
            found = df.limit(most + 1).collect()
            if len(found) > most:
                raise RuntimeError(f"a model of more than {most} transitions does not fit on the driver; mine fewer patterns")
            return found

        up: dict[str, dict[str, float]] = {}
        across: dict[str, dict[str, dict[str, float]]] = {}
        for r in rows(model.vertical):
            up.setdefault(r.parent, {})[r.child] = r.p
        for r in rows(model.horizontal):
            across.setdefault(r.parent, {}).setdefault(r.source, {})[r.target] = r.p
        self.up, self.across = up, across
        self.paths: list[tuple[str, ...]] = []
        self._walk((ROOT,))
        self.at = {p: i for i, p in enumerate(self.paths)}
        self.symbols = [p[-1] for p in self.paths]
        self.by_symbol: dict[str, list[int]] = {}
        for i, s in enumerate(self.symbols):
            self.by_symbol.setdefault(s, []).append(i)
        self.moves = [self._leave(p[:-1], p[-1], 1.0, {}) for p in self.paths]
        self.start = self._enter((ROOT,), 1.0, {}, up.get(ROOT, {}))

    def _walk(self, path: tuple[str, ...]) -> None:
        children = set(self.up.get(path[-1], {})) | set(self.across.get(path[-1], {}))
        if path[-1] != ROOT and not children:
            self.paths.append(path)
            return
        for child in sorted(children):
            self._walk((*path, child))

    def _enter(self, path: tuple[str, ...], p: float, out: dict[int, float], first: dict[str, float]) -> dict[int, float]:
        for child, q in first.items():
            down = (*path, child)
            if child in self.up:
                self._enter(down, p * q, out, self.up[child])
            elif down in self.at:
                out[self.at[down]] = out.get(self.at[down], 0.0) + p * q
        return out

    def _leave(self, path: tuple[str, ...], child: str, p: float, out: dict[int, float]) -> dict[int, float]:
        """Chances of the next symbol's states after ``child`` of the state at the end of ``path``."""
        onward = self.across.get(path[-1], {}).get(child, {END: 1.0})
        stay = {t: q for t, q in onward.items() if t != END}
        self._enter(path, p, out, stay)
        over = p * onward.get(END, 0.0)
        if over:
            if len(path) > 1:
                self._leave(path[:-1], path[-1], over, out)
            else:
                self._enter((ROOT,), over, out, self.up.get(ROOT, {}))
        return out

    def step(self, belief: dict[int, float]) -> dict[int, float]:
        out: dict[int, float] = {}
        for i, p in belief.items():
            for j, q in self.moves[i].items():
                out[j] = out.get(j, 0.0) + p * q
        return out

    def observe(self, ahead: dict[int, float], symbol: str) -> dict[int, float]:
        """The belief after a symbol; one that was not expected is explained by all its states alike."""
        own = self.by_symbol.get(symbol, [])
        seen = {i: ahead.get(i, 0.0) for i in own}
        total = sum(seen.values())
        return {i: p / total for i, p in seen.items() if p} if total > 1e-12 else {i: 1 / len(own) for i in own}

    def likeliest(self, ahead: dict[int, float]) -> str | None:
        by: dict[str, float] = {}
        for i, p in ahead.items():
            by[self.symbols[i]] = by.get(self.symbols[i], 0.0) + p
        return min(by, key=lambda s: (-round(by[s], 12), s)) if by else None


def predict_events(ev: DataFrame, model: Model) -> DataFrame:
    """(seq_key, eid, tick, symbol, predicted): at each event the next one that the model expects after all
    events of the key so far; one pass over sorted partitions, with the flattened model broadcast."""
    shared = ev.sparkSession.sparkContext.broadcast(Chain(model))

    def of_partition(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        chain, key, ahead = shared.value, None, {}
        for frame in frames:
            said = []
            for own, symbol in zip(frame["seq_key"], frame["symbol"], strict=True):
                if own != key:
                    key, ahead = own, chain.start
                ahead = chain.step(chain.observe(ahead, symbol))
                said.append(chain.likeliest(ahead))
            yield frame.assign(predicted=np.array(said, dtype=object))

    rows = ev.select("seq_key", "eid", "tick", "symbol").repartition("seq_key").sortWithinPartitions("seq_key", "tick", "eid")
    return rows.mapInPandas(of_partition, "seq_key string, eid long, tick long, symbol string, predicted string")


def _hits(rows: DataFrame, guess: str) -> DataFrame:
    hit = F.sum(F.coalesce((F.col(guess) == F.col("real")).cast("long"), F.lit(0)))
    return rows.agg(F.count(F.lit(1)).alias("n"), F.coalesce(hit, F.lit(0)).alias("hits")).withColumn("accuracy", F.col("hits") / F.col("n"))


def model_accuracy(ev: DataFrame, split_tick: int, options: list[Options]) -> DataFrame:
    """(n, hits, accuracy) of next-event prediction by a model that is mined before ``split_tick``, on the
    events from there on."""
    model = build_model(passes(ev.where(F.col("tick") < split_tick), options))
    order = Window.partitionBy("seq_key").orderBy("tick", "eid")
    test = predict_events(ev, model).withColumn("real", F.lead("symbol").over(order)).where((F.col("tick") >= split_tick) & F.col("real").isNotNull())
    return _hits(test, "predicted")


def prediction_accuracy(ev: DataFrame, split_tick: int) -> DataFrame:
    """(n, hits, accuracy) of a flat predictor trained before ``split_tick`` and tested from there on."""
    order = Window.partitionBy("seq_key").orderBy("tick", "eid")
    best = next_event(markov_predictor(ev.where(F.col("tick") < split_tick)))
    test = ev.where(F.col("tick") >= split_tick).select(F.col("symbol").alias("source"), F.lead("symbol").over(order).alias("real")).where("real is not null")
    return _hits(test.join(best, "source", "left"), "target")


def due_at(interesting: DataFrame, opt: Options) -> DataFrame:
    """(seq_key, symbols, encoding, due_tick): when the next occurrence of a periodic pattern is expected, from
    its last anchor and the gap that its template has at that phase.  The gap counts in the run's own units;
    a calendar gap ends on its day, week, month or year, at the time of day of the last occurrence."""
    rows = interesting.where("kind = 'periodic'").withColumn("mu", F.split("intervals", ",").cast("array<long>"))
    gap = F.element_at("mu", ((F.col("frequency") - 1) % F.size("mu") + 1).cast("int"))
    fine = F.col("last_tick") + gap * opt.fine_unit
    if opt.coarse in ("month", "year"):
        day = F.date_add(F.lit("1970-01-01").cast("date"), F.floor(F.col("last_tick") / DAY).cast("int"))
        months = gap if opt.coarse == "month" else gap * 12
        coarse = F.datediff(F.add_months(day, months.cast("int")), F.lit("1970-01-01")) * DAY + F.pmod(F.col("last_tick"), F.lit(DAY))
    else:
        coarse = F.col("last_tick") + gap * (7 * DAY if opt.coarse == "week" else DAY)
    due = F.when(F.col("encoding") == "fine", fine).otherwise(coarse)
    return rows.select("seq_key", "symbols", "encoding", due.cast("long").alias("due_tick"))


def recovery(planted: DataFrame, found: DataFrame) -> DataFrame:
    """(truth_id, symbols, kind, found_kind): which planted behaviours (symbols joined by commas) were found."""
    own = found.groupBy("symbols").agg(F.max("kind").alias("found_kind"))
    return planted.join(own, "symbols", "left").select("truth_id", "symbols", "kind", "found_kind")


def recovery_rates(recovered: DataFrame) -> DataFrame:
    """(kind, planted, recovered, recall): the share of the planted behaviours of each kind that were found as
    that kind (random ones as frequent)."""
    right = F.when(F.col("kind") == "random", F.col("found_kind") == "frequent").otherwise(F.col("found_kind") == "periodic")
    return recovered.groupBy("kind").agg(F.count(F.lit(1)).alias("planted"), F.sum(F.coalesce(right, F.lit(False)).cast("long")).alias("recovered")).withColumn("recall", F.col("recovered") / F.col("planted"))
