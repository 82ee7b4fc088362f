"""Incremental runs: windows, candidates and their occurrences as batches arrive, scores and selection when
asked for.

The store is a folder of Parquet.  A batch adds what it brings and rewrites nothing: the windows that it
closed, the candidates that are new, and the occurrences of known candidates in new windows and of new
candidates in all windows.  Three small tables are its state, a row or a few for each key or candidate: the
events of the window that is still open, counts, and the last occurrence of each candidate.  A batch is there
once its row in ``commits`` is; a store that is opened again goes on from the last such batch.
"""

from __future__ import annotations

import json
from collections.abc import Iterator
from dataclasses import asdict

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mdlseq.functions import single
from mdlseq.functions.single import Folded, KeyMiner, Occurrence, Options, Score
from mdlseq.operators import candidates, mining, scoring, windows
from mdlseq.operators.scoring import KEYS
from mdlseq.plans.lineage import settled

EVENT = ["seq_key", "eid", "symbol", "tick"]
WINDOW = ["seq_key", "epid", "start_tick", "first_pos", "firsts", "symbols"]


class PatternStore:
    """``path`` must be a folder that driver and executors share.  Batches must come in time order: all
    events of a batch of a key are later than (or as late as, with larger ids) those before."""

    def __init__(self, spark: SparkSession, path: str, opt: Options):
        if opt.overlap != "reject" or opt.occurrences != "disjoint":
            raise ValueError("a store keeps disjoint occurrences and rejects what overlaps")
        self.spark, self.path, self.opt = spark, path.rstrip("/"), opt
        self.batches = 0
        if self._exists("commits"):
            row = spark.read.schema("parameters string, batch_id int").parquet(f"{self.path}/commits").agg(F.max("batch_id"), F.max("parameters"), F.min("parameters")).first()
            if {row[1], row[2]} - {None, self._parameters()}:
                raise ValueError("the store was filled with other parameters")
            self.batches = row[0] or 0

    def _parameters(self) -> str:
        return repr(asdict(self.opt))

    def _exists(self, name: str) -> bool:
        jvm = self.spark._jvm
        at = jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}")
        return at.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).exists(at)

    def _write(self, df: DataFrame, name: str, batch: int) -> DataFrame:
        at = f"{self.path}/{name}/batch_id={batch}"
        df.write.mode("overwrite").parquet(at)
        return self.spark.read.schema(df.schema).parquet(at)

    def _state(self, name: str) -> DataFrame | None:
        """A state table as the last batch left it."""
        return self.spark.read.parquet(f"{self.path}/{name}/batch_id={self.batches}") if self.batches else None

    def _added(self, name: str) -> DataFrame | None:
        """What all batches have added to a table; parts of a batch that was not committed are left out."""
        return self.spark.read.parquet(f"{self.path}/{name}").where(F.col("batch_id") <= self.batches).drop("batch_id") if self.batches else None

    def ingest(self, batch: DataFrame) -> None:
        """Steps 1 to 3 for new events, and the occurrences that they bring."""
        now = self.batches + 1
        fresh = batch.select(*EVENT)
        carried, counts, known = self._state("open"), self._state("counts"), self._added("candidates")
        rows = settled(fresh if carried is None else fresh.unionByName(carried.select(*EVENT)))
        ep = settled(self._numbered(rows, carried, counts))
        last = ep.groupBy("seq_key").agg(F.max("epid").alias("last"))
        closed = self._write(ep.join(last, "seq_key").where("epid < last").select(*WINDOW), "windows", now)

        edge = ep.join(last, "seq_key").where("epid = last").select("seq_key", "first_pos", "epid", "shift")
        placed = windows.with_positions(rows).join(edge, "seq_key").withColumn("pos", F.col("pos") + F.col("shift"))
        self._write(placed.where(F.col("pos") >= F.col("first_pos")).select(*EVENT, "pos"), "open", now)
        self._write(placed.groupBy("seq_key").agg(F.max("pos").alias("n_events"), (F.first("epid") - 1).alias("n_windows")), "counts", now)

        sets = closed.select(*KEYS).distinct()
        if known is None:
            new = settled(candidates.intersection_closure(sets))
        else:
            unseen = settled(sets.join(known, KEYS, "left_anti"))
            new = unseen if unseen.isEmpty() else settled(candidates.extend_closure(known.join(unseen.select("seq_key").distinct(), "seq_key", "left_semi"), unseen).join(known, KEYS, "left_anti"))
        self._write(new.select(*KEYS), "candidates", now)

        tails = self._state("tails")
        old = self._added("windows")
        every = closed if old is None else old.select(*WINDOW).unionByName(closed)
        found = scoring.disjoint_occurrences(scoring.assign_episodes(new, every.join(F.broadcast(new.select("seq_key").distinct()), "seq_key", "left_semi") if old is not None else every))
        if known is not None:
            found = found.unionByName(scoring.disjoint_occurrences(scoring.assign_episodes(known, closed), tails))
        kept = self._write(found.select(*KEYS, "epid", F.col("own.pos").alias("places")), "occurrences", now)
        ends = kept.groupBy(*KEYS).agg(F.max_by("places", "epid").alias("positions"))
        if tails is not None:
            ends = ends.unionByName(tails.join(ends.select(*KEYS), KEYS, "left_anti"))
        self._write(ends, "tails", now)
        self._write(self.spark.createDataFrame([(self._parameters(),)], "parameters string"), "commits", now)
        self.batches = now

    def _numbered(self, rows: DataFrame, carried: DataFrame | None, counts: DataFrame | None) -> DataFrame:
        """The windows of carried and new events, with the places and numbers that they have in the whole stream."""
        ep = windows.episode_sets(rows, self.opt.span, self.opt.cap, windows.small_alphabet(rows))
        if carried is None:
            return ep.withColumn("shift", F.lit(0).cast("long"))
        offset = carried.groupBy("seq_key").agg((F.min("pos") - 1).alias("shift")).join(counts.select("seq_key", "n_windows"), "seq_key")
        ep = ep.join(offset, "seq_key", "left").na.fill(0, ["shift", "n_windows"])
        moved = F.transform("firsts", lambda f: F.struct(f["symbol"].alias("symbol"), (f["pos"] + F.col("shift")).alias("pos"), f["eid"].alias("eid"), f["tick"].alias("tick")))
        return ep.withColumns({"firsts": moved, "first_pos": F.col("first_pos") + F.col("shift"), "epid": F.col("epid") + F.col("n_windows")}).select(*WINDOW, "shift")

    def _edge(self) -> DataFrame:
        """The open window of each key as a window, as if the stream ended here."""
        first = self._state("open").groupBy("seq_key", "symbol").agg(F.min(F.struct("pos", "eid", "tick")).alias("f"))
        one = F.struct("symbol", F.col("f.pos").alias("pos"), F.col("f.eid").alias("eid"), F.col("f.tick").alias("tick"))
        edge = first.groupBy("seq_key").agg(F.array_sort(F.collect_list(one)).alias("firsts")).join(self._state("counts"), "seq_key")
        start = F.array_min(F.transform("firsts", lambda f: F.struct(f["pos"], f["tick"])))
        return edge.select("seq_key", (F.col("n_windows") + 1).alias("epid"), start["tick"].alias("start_tick"), start["pos"].alias("first_pos"), "firsts", F.col("firsts.symbol").alias("symbols"), "n_events")

    def candidates(self, include_open: bool = True) -> DataFrame:
        """All candidates so far; with the open windows as if the stream ended here."""
        known = self._added("candidates")
        return candidates.extend_closure(known, self._edge()) if include_open else known

    def episodes(self) -> DataFrame:
        return self._added("windows")

    def refresh(self) -> DataFrame:
        """Steps 4 to 6 on all events so far, in one pass over what the store holds of each key.

        Candidates and occurrences are read, not made again.  A candidate that has no new occurrence since the
        last refresh keeps its score.  Windows are looked into for what the open window alone brings, and for
        remainders.  The result is kept under ``results``, with the scores of all candidates (rank 0).
        """
        if not self.batches:
            return self.spark.createDataFrame([], mining.INTERESTING)
        ep = self._added("windows").select(*WINDOW, F.lit(0).alias("kind"), F.lit(None).cast("long").alias("n_events"))
        ep = ep.unionByName(self._edge().withColumn("kind", F.lit(1)))
        none = F.lit(None)
        shown = ep.select(
            "seq_key", "kind", "epid", "start_tick", "first_pos", none.cast("string").alias("name"), F.col("firsts.pos").alias("places"), F.col("firsts.symbol").alias("symbols"),
            F.col("firsts.eid").alias("eids"), F.col("firsts.tick").alias("ticks"), "n_events",
        )
        texts, longs = none.cast("array<string>").alias("symbols"), [none.cast("array<long>").alias(c) for c in ("eids", "ticks")]
        held = self._added("occurrences").select(
            "seq_key", F.lit(2).alias("kind"), "epid", none.cast("long").alias("start_tick"), none.cast("long").alias("first_pos"), F.array_join("symbols", "\x1f").alias("name"), "places", texts, *longs, none.cast("long").alias("n_events")
        )
        rows = shown.unionByName(held)
        earlier = self._last_results()
        if earlier is not None:
            old = earlier.where("rank = 0").select(
                "seq_key", F.lit(3).alias("kind"), none.cast("long").alias("epid"), none.cast("long").alias("start_tick"), none.cast("long").alias("first_pos"),
                F.to_json(F.struct("symbols", "length", "frequency", "encoding", "intervals", "mistakes", "saving", "saving_fine", "saving_coarse", "saving_frequency", "ratio")).alias("name"),
                none.cast("array<long>").alias("places"), texts, *longs, none.cast("long").alias("n_events"),
            )
            rows = rows.unionByName(old)
        out = rows.repartition("seq_key").sortWithinPartitions("seq_key", "kind", "epid").mapInPandas(_select(self.opt), mining.INTERESTING)
        return self._write(out, "results", self.batches).where("rank > 0")

    def _last_results(self) -> DataFrame | None:
        if not self._exists("results"):
            return None
        every = self.spark.read.parquet(f"{self.path}/results").where(F.col("batch_id") < self.batches)
        last = every.agg(F.max("batch_id")).first()[0]
        return None if last is None else every.where(F.col("batch_id") == last).drop("batch_id")

    def timeline(self) -> DataFrame:
        """(batch_id, seq_key, symbols, encoding, ratio): each selected pattern's ratio at each refresh, for
        drift and shift."""
        return self.spark.read.parquet(f"{self.path}/results").where("rank > 0").select("batch_id", "seq_key", "symbols", "encoding", "ratio")


def _remembered(text: str, opt: Options) -> tuple[frozenset, Score]:
    r = json.loads(text)
    savings = {c: r[f"saving_{c}"] for c in single.CODES if r.get(f"saving_{c}") is not None}
    n, length = r["frequency"], r["length"]
    mu = tuple(int(g) for g in r["intervals"].split(",") if g)
    units = single.raw_units(n, length, opt.cost) - r["saving"]
    return frozenset(r["symbols"].split("\x1f")), Score(n, length, r["encoding"], units, r["saving"], mu, r["mistakes"], savings)


def _select(opt: Options):
    """The choice for every key of a sorted partition, from windows, occurrences and earlier scores."""

    def of_key(rows: pd.DataFrame) -> list[tuple]:
        key, folded = rows["seq_key"].iloc[0], Folded([], [], [], {})
        ticks: dict[int, int] = {}
        symbol: dict[int, str] = {}
        found: dict[frozenset, list[Occurrence]] = {}
        number: dict[int, int] = {}
        total, known_scores = 0, {}

        def occurrence(lam: frozenset, n: int, places: tuple[int, ...]) -> Occurrence:
            first = min(places)
            lead = first == folded.places[n] or opt.anchor == "pattern"
            return Occurrence(folded.starts[n] if opt.anchor == "episode" else ticks[first], places, lead)

        columns = (rows[c].tolist() for c in ("kind", "epid", "start_tick", "first_pos", "name", "places", "symbols", "ticks", "n_events"))
        for kind, epid, start, place, name, places, symbols, at, n_events in zip(*columns, strict=True):
            if kind <= 1:
                own = dict(zip(symbols, map(int, places), strict=True))
                ticks.update(zip(own.values(), map(int, at), strict=True))
                symbol.update(zip(own.values(), own, strict=True))
                number[int(epid)] = len(folded.starts)
                folded.by_set.setdefault(frozenset(own), []).append(len(folded.starts))
                folded.starts.append(int(start))
                folded.places.append(int(place))
                folded.firsts.append(own)
                total = int(n_events) if kind == 1 else total
            elif kind == 2:
                lam = frozenset(name.split("\x1f"))
                found.setdefault(lam, []).append(occurrence(lam, number[int(epid)], tuple(int(p) for p in places)))
            else:
                lam, old = _remembered(name, opt)
                known_scores[lam] = old
        last = len(folded.starts) - 1
        edge = folded.firsts[last]
        for lam, own in found.items():
            if lam <= edge.keys():
                places = tuple(edge[s] for s in sorted(lam))
                if all(a > b for a, b in zip(places, own[-1].events, strict=True)):
                    own.append(occurrence(lam, last, places))
        whole = frozenset(edge)
        cands = set(found) | {whole} | {c & whole for c in found if c & whole}
        cands = {c for c in cands if len(c) >= opt.min_len}
        miner = KeyMiner(ticks, folded, opt, found)
        first = {}
        for c in sorted(cands, key=sorted):
            old = known_scores.get(c)
            first[c] = old if old is not None and old.n == len(miner.occurrences(c)) else miner.scores([c])[c]
        raw = opt.cost.event * total
        taken = miner.select(first, raw)
        patterns = single.patterns_of(miner, taken, set(folded.by_set), cands, symbol.__getitem__)
        scored = [
            (key, 0, "\x1f".join(sorted(c)), len(c), s.n, s.code, "", ",".join(map(str, s.mu)), len(s.mu), s.mistakes, s.savings.get("fine"), s.savings.get("coarse"), s.savings.get("frequency"),
             s.ratio(raw, opt.scope), s.saving, 0, "", miner.found[c][0].anchor, miner.found[c][-1].anchor, "candidate")
            for c, s in first.items()
        ]
        return mining.pattern_rows(key, raw, patterns, opt) + scored

    def of_partition(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for own in mining.whole_keys(frames):
            yield mining.frame_of([r for rows in own for r in of_key(rows)], mining.INTERESTING)

    return of_partition


def same_rows(a: DataFrame, b: DataFrame) -> bool:
    """Whether two results hold the same rows."""
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def ratio_timeline(versions: list[tuple[str, DataFrame]]) -> DataFrame:
    """(version, seq_key, symbols, encoding, ratio): each pattern's ratio in each of several results, for drift."""
    out = None
    for name, df in versions:
        own = df.select(F.lit(name).alias("version"), "seq_key", "symbols", "encoding", "ratio")
        out = own if out is None else out.union(own)
    return out
