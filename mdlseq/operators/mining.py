"""Steps 5 and 6: greedy selection, whole runs, and what is left of the stream."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field, replace

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from mdlseq.functions import many, single
from mdlseq.functions.codes import UNITS, UnitCost
from mdlseq.functions.single import Options
from mdlseq.operators import candidates, ordering, scoring, windows
from mdlseq.operators.scoring import KEYS
from mdlseq.plans.lineage import settled

INTERESTING = (
    "seq_key string, rank int, symbols string, length int, frequency long, encoding string, kind string, intervals string, period int, mistakes int, "
    "saving_fine long, saving_coarse long, saving_frequency long, ratio double, saving long, dl_after long, permutations string, first_tick long, last_tick long, origin string"
)
OCCURRENCES = "seq_key string, symbols string, occ_no int, anchor_tick long, eid long"


def pattern_rows(key: str, total: int, patterns: list, opt: Options) -> list[tuple]:
    """Rows of ``INTERESTING`` for one key; ``total`` is the cost of its raw stream."""
    left, rows = total, []
    for rank, p in enumerate(patterns, 1):
        s = p.score
        left -= s.saving
        perms = ";".join(f"{k}:{v}" for k, v in sorted(p.permutations.items()))
        rows.append((
            key, rank, ",".join(p.symbols), s.length, s.n, s.code, "frequent" if s.code == "frequency" else "periodic", ",".join(map(str, s.mu)), len(s.mu), s.mistakes,
            s.savings.get("fine"), s.savings.get("coarse"), s.savings.get("frequency"), s.ratio(total, opt.scope), s.saving, left, perms,
            p.occurrences[0].anchor, p.occurrences[-1].anchor, p.origin,
        ))
    return rows


def frame_of(rows: list[tuple], schema: str) -> pd.DataFrame:
    columns = list(zip(*rows, strict=True)) if rows else [()] * (schema.count(",") + 1)
    kinds = {"string": "object", "int": "Int32", "long": "Int64", "double": "float64"}
    return pd.DataFrame({part.split()[0]: pd.Series(list(c), dtype=kinds[part.split()[1]]) for part, c in zip(schema.split(","), columns, strict=True)})


def whole_keys(frames: Iterator[pd.DataFrame], key: str = "seq_key") -> Iterator[list[pd.DataFrame]]:
    """The rows of each key, which arrive sorted by it, in lists of whole keys: one list for each batch."""
    rest: list[pd.DataFrame] = []
    for frame in frames:
        if frame.empty:
            continue
        names = frame[key].to_numpy()
        cuts = [0, *(np.flatnonzero(names[1:] != names[:-1]) + 1).tolist(), len(names)]
        parts = [frame.iloc[a:b] for a, b in zip(cuts, cuts[1:], strict=False)]
        if rest and rest[0][key].iloc[0] == names[0]:
            rest.append(parts.pop(0))
            if not parts:
                continue
        done = [pd.concat(rest)] if rest else []
        rest = [parts.pop()]
        if done or parts:
            yield done + parts
    if rest:
        yield [pd.concat(rest)]


def mine_grouped(ev: DataFrame, opt: Options, output: str = "interesting") -> DataFrame:
    """Independent runs for every key, all at once: the events of a key go to one task, which runs every step.

    For many keys of moderate size; a task passes over its keys one by one and holds one of them.  A key that
    is large on its own is mined by ``mine_stream``, whose steps are spread over the cluster; ``mine`` deals
    the keys to both.  ``output`` is ``interesting`` (a row per selected pattern) or ``occurrences`` (a row
    per event of a selected occurrence).
    """
    schema = INTERESTING if output == "interesting" else OCCURRENCES

    def of_partition(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for own in whole_keys(frames):
            rows = []
            for frame in own:
                key = frame["seq_key"].iloc[0]
                events = list(zip(frame["tick"].tolist(), frame["eid"].tolist(), frame["symbol"].tolist(), strict=True))
                patterns, _ = single.mine_events(events, opt)
                if output == "interesting":
                    rows += pattern_rows(key, opt.cost.event * len(events), patterns, opt)
                else:
                    rows += [(key, ",".join(p.symbols), n, o.anchor, events[i][1]) for p in patterns for n, o in enumerate(p.occurrences, 1) for i in o.events]
            yield frame_of(rows, schema)

    sorted_rows = ev.select("seq_key", "tick", "eid", "symbol").repartition("seq_key").sortWithinPartitions("seq_key", "tick", "eid")
    return sorted_rows.mapInPandas(of_partition, schema)


@dataclass
class MiningResult:
    interesting: DataFrame
    occurrences: DataFrame
    candidates: DataFrame | None = None
    episodes: DataFrame | None = None
    metrics: dict = field(default_factory=dict)


def _ranked(scored: DataFrame) -> DataFrame:
    """``rn``: the place of a candidate in the order of the choice, inside its key."""
    order = Window.partitionBy("seq_key").orderBy(F.desc("ratio"), F.desc("len"), F.desc("n"), "symbols")
    return scored.withColumn("rn", F.row_number().over(order))


def mine_stream(ev: DataFrame, opt: Options, prefix: int = 2000, bucket: int | None = None) -> MiningResult:
    """One run over few and large keys, every step a DataFrame job.

    Windows, candidates, scores and occurrences stay in the cluster, and no window function runs over a whole
    key: time is cut into buckets of ``bucket`` ticks (sixteen spans unless given).  The greedy choice goes in
    rounds that give what one choice after another would give.  A round takes the ``prefix`` best candidates
    of each key and which of them share an event to the driver, whatever the number of candidates; it ends
    where a choice brings remainders that have no score yet, or where the prefix ends.  Remainders are then
    scored by one job, candidates that touch marked events are flagged by another, and the next round begins.
    """
    if opt.overlap != "reject" or opt.occurrences != "disjoint" or opt.refine:
        raise ValueError("mine_grouped has these variants")
    spark = ev.sparkSession
    alphabet = windows.small_alphabet(ev)
    bucket = bucket or (16 * opt.span if opt.span else None)
    ep = settled(windows.episode_sets(ev, opt.span, opt.cap, alphabet, bucket if alphabet else None))
    sets = settled(candidates.initial_candidates(ep))
    cands = settled(candidates.intersection_closure(sets).where(F.size("symbols") >= opt.min_len))
    totals = settled(scoring.stream_totals(ev))

    def scored_of(wanted: DataFrame) -> tuple[DataFrame, DataFrame]:
        occ = settled(scoring.with_anchor(scoring.disjoint_occurrences(scoring.assign_episodes(wanted, ep)), opt.anchor))
        out = scoring.compression(
            occ, totals, opt.scope, opt.codes, opt.fine_unit, opt.coarse, opt.tolerance, opt.max_zero_share, opt.cost, opt.max_lag, opt.min_cycles, opt.period_by
        )
        return occ, settled(out)

    occ, scored = scored_of(cands)
    seen, open_ = cands, scored.withColumn("touched", F.lit(False))
    picked, rounds, first_round, marked = [], 0, cands, None
    ranks: dict[str, int] = {}
    while True:
        rounds += 1
        ranked = settled(_ranked(open_))
        able = ranked if opt.min_saving is None else ranked.where(F.col("saving") >= opt.min_saving)
        place = F.row_number().over(Window.partitionBy("seq_key").orderBy("rn"))
        head = settled(able.withColumn("_place", place).where(F.col("_place") <= prefix))
        rows: dict[str, list] = {}
        for r in head.orderBy("seq_key", "rn").collect():
            rows.setdefault(r.seq_key, []).append(r)
        if not rows:
            break
        clashes = _shared_events(occ, head)
        tentative = []
        for key, own in rows.items():
            taken: list = []
            for r in own:
                if not r.touched and not any((key, r.rn, t.rn) in clashes for t in taken):
                    taken.append(r)
            tentative += [(key, list(t.symbols), t.rn) for t in taken]
        chosen = spark.createDataFrame(tentative, "seq_key string, chosen array<string>, chosen_rn int")
        fresh = settled(_remainders(chosen, ranked, seen, opt)) if opt.remainders and tentative else None
        cut = {r.seq_key: r.rn for r in fresh.groupBy("seq_key").agg(F.min("chosen_rn").alias("rn")).collect()} if fresh is not None else {}
        ends, now = [], []
        for key, own in rows.items():
            last = cut.get(key, own[-1].rn)
            ends.append((key, last))
            for symbols, rn in [(s, n) for k, s, n in tentative if k == key and n <= last]:
                ranks[key] = ranks.get(key, 0) + 1
                now.append((key, ranks[key], symbols, rn))
        took = settled(spark.createDataFrame(now, "seq_key string, rank int, symbols array<string>, rn int").join(ranked.drop("rn"), KEYS).drop("rn"))
        picked.append(took)
        own_marks = occ.join(F.broadcast(took.select(*KEYS)), KEYS).select("seq_key", F.explode("own.eid").alias("eid"))
        marked = settled(own_marks if marked is None else marked.union(own_marks))
        ended = F.broadcast(spark.createDataFrame(ends, "seq_key string, last_rn int"))
        open_ = ranked.join(ended, "seq_key").where("rn > last_rn").drop("rn", "last_rn", "touched")
        if fresh is not None and cut:
            new = fresh.join(F.broadcast(spark.createDataFrame(list(cut.items()), "seq_key string, last_rn int")), "seq_key").where("chosen_rn = last_rn").select(*KEYS).distinct()
            new = settled(new)
            more_occ, more = scored_of(new)
            occ, seen = settled(occ.union(more_occ.select(*occ.columns))), settled(seen.union(new))
            open_ = open_.unionByName(more)
        held = occ.join(open_.select(*KEYS), KEYS).select(*KEYS, F.explode("own.eid").alias("eid"))
        touched = held.join(marked, ["seq_key", "eid"], "left_semi").select(*KEYS).distinct().withColumn("touched", F.lit(True))
        open_ = settled(open_.join(touched, KEYS, "left").withColumn("touched", F.coalesce("touched", F.lit(False))))
    if not picked:
        empty = spark.createDataFrame([], INTERESTING)
        return MiningResult(empty, spark.createDataFrame([], OCCURRENCES), cands, ep, {"rounds": rounds, "scored": scored.count()})
    taken = picked[0]
    for p in picked[1:]:
        taken = taken.unionByName(p)
    interesting, occurrences = _output(settled(taken), occ, sets, first_round, totals, opt)
    return MiningResult(interesting, occurrences, cands, ep, {"rounds": rounds, "scored": seen.count()})


def _shared_events(occ: DataFrame, head: DataFrame) -> set[tuple[str, int, int]]:
    """(key, rn, rn) of the candidates of ``head`` that share an event.  Events are counted by which
    candidates hold them, so what leaves the cluster is pairs of candidates and not of occurrences."""
    held = occ.join(head.select(*KEYS, "rn"), KEYS).select("seq_key", "rn", F.explode("own.eid").alias("eid"))
    groups = held.groupBy("seq_key", "eid").agg(F.sort_array(F.collect_set("rn")).alias("rns")).where(F.size("rns") > 1).select("seq_key", "rns").distinct()
    pairs = groups.select("seq_key", "rns", F.explode("rns").alias("x")).select("seq_key", "x", F.explode("rns").alias("y")).where("x <> y").distinct()
    return {(r.seq_key, r.x, r.y) for r in pairs.collect()}


def _remainders(chosen: DataFrame, ranked: DataFrame, seen: DataFrame, opt: Options) -> DataFrame:
    """(seq_key, symbols, chosen_rn): what is left, without what was seen, of the candidates that hold a chosen
    pattern and come after it in the order."""
    by_symbol = ranked.select("seq_key", "symbols", "rn", F.explode("symbols").alias("s"))
    met = F.broadcast(chosen.withColumn("s", F.get("chosen", 0))).join(by_symbol, ["seq_key", "s"])
    over = met.where((F.col("rn") > F.col("chosen_rn")) & (F.size("symbols") > F.size("chosen")) & (F.size(F.array_except("chosen", "symbols")) == 0))
    left = over.select("seq_key", F.array_sort(F.array_except("symbols", "chosen")).alias("symbols"), "chosen_rn").where(F.size("symbols") >= opt.min_len)
    return left.distinct().join(seen, KEYS, "left_anti")


def _output(taken: DataFrame, occ: DataFrame, sets: DataFrame, first: DataFrame, totals: DataFrame, opt: Options) -> tuple[DataFrame, DataFrame]:
    own = settled(occ.join(F.broadcast(taken.select(*KEYS)), KEYS))
    perms = ordering.permutations(own).groupBy(*KEYS).agg(F.array_join(F.array_sort(F.collect_list(F.concat_ws(":", "perm", "cnt"))), ";").alias("permutations"))
    edges = own.groupBy(*KEYS).agg(F.min("anchor_tick").alias("first_tick"), F.max("anchor_tick").alias("last_tick"))
    maximal = sets.select(*KEYS, F.lit("maximal").alias("_m"))
    met = first.select(*KEYS, F.lit("intersection").alias("_i"))
    out = taken.drop("total").join(totals, "seq_key").join(edges, KEYS).join(perms, KEYS).join(maximal, KEYS, "left").join(met, KEYS, "left")
    left = F.col("total") * opt.cost.event - F.sum("saving").over(Window.partitionBy("seq_key").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0))
    size = F.coalesce(F.size("intervals"), F.lit(0))
    out = out.select(
        "seq_key", "rank", F.array_join("symbols", ",").alias("symbols"), F.size("symbols").alias("length"), F.col("n").alias("frequency"), "encoding", "kind",
        F.coalesce(F.array_join(F.col("intervals").cast("array<string>"), ","), F.lit("")).alias("intervals"), F.when(size > 0, size).otherwise(0).alias("period"),
        F.coalesce("mistakes", F.lit(0)).cast("int").alias("mistakes"), "saving_fine", "saving_coarse", "saving_frequency", "ratio", "saving", left.alias("dl_after"),
        "permutations", "first_tick", "last_tick", F.coalesce("_m", "_i", F.lit("difference")).alias("origin"),
    )
    occurrences = own.select("seq_key", F.array_join("symbols", ",").alias("symbols"), "occ_no", "anchor_tick", F.explode("own.eid").alias("eid"))
    return out, occurrences


def mine(ev: DataFrame, opt: Options = Options(), heavy: int = 2_000_000, prefix: int = 2000) -> MiningResult:
    """Steps 1 to 6 on any number of keys of any size: keys of more than ``heavy`` events go through
    ``mine_stream``, all others through ``mine_grouped``.  The result has both outputs, and in ``metrics`` the
    number of events, heavy keys, rounds and scored sets."""
    ev = ev.select("seq_key", "eid", "symbol", "tick")
    sizes = settled(scoring.stream_totals(ev))
    large = sizes.where(F.col("total") > heavy).select("seq_key")
    events, most, n_large = sizes.agg(F.sum("total"), F.max("total"), F.sum((F.col("total") > heavy).cast("long"))).first()
    metrics = {"events": events or 0, "largest_key": most or 0, "heavy_keys": n_large or 0, "rounds": 0, "scored": 0}
    light = ev.join(F.broadcast(large), "seq_key", "left_anti") if n_large else ev
    out = MiningResult(mine_grouped(light, opt), mine_grouped(light, opt, "occurrences"), metrics=metrics)
    if n_large:
        whole = mine_stream(ev.join(F.broadcast(large), "seq_key", "left_semi"), opt, prefix)
        out.interesting, out.occurrences = out.interesting.unionByName(whole.interesting), out.occurrences.unionByName(whole.occurrences)
        out.candidates, out.episodes = whole.candidates, whole.episodes
        metrics |= whole.metrics
    return out


def residual(ev: DataFrame, occurrences: DataFrame) -> DataFrame:
    """The events that no selected occurrence holds."""
    return ev.join(occurrences.select("seq_key", "eid").distinct(), ["seq_key", "eid"], "left_anti")


def overall_compression(ev: DataFrame, interesting: DataFrame, cost: UnitCost = UNITS) -> DataFrame:
    """(seq_key, total_units, dl, overall_ratio): the stream against its description after all selections."""
    saved = interesting.groupBy("seq_key").agg(F.sum("saving").alias("saved"))
    out = scoring.stream_totals(ev).join(saved, "seq_key", "left").withColumn("total_units", F.col("total") * cost.event)
    out = out.withColumn("dl", F.col("total_units") - F.coalesce("saved", F.lit(0)))
    return out.select("seq_key", "total_units", "dl", (F.col("total_units") / F.col("dl")).alias("overall_ratio"))


def _sorted_batches(batches: Iterator[pa.RecordBatch], least: int) -> Iterator[tuple[pa.Table, np.ndarray]]:
    """Rows sorted by ``seq_key`` in tables of whole keys, of ``least`` rows or more but for the last one, and
    where the keys begin."""
    rest: list[pa.RecordBatch] = []
    held = 0
    for batch in batches:
        rest.append(batch)
        held += len(batch)
        if held < least:
            continue
        table = pa.Table.from_batches(rest)
        starts = _starts(table)
        if len(starts) == 1:
            least = 2 * held  # one key so far; what is held grows before it is looked at again
            continue
        yield table.slice(0, starts[-1]), starts[:-1]
        rest, held = table.slice(starts[-1]).to_batches(), len(table) - int(starts[-1])
    if held:
        table = pa.Table.from_batches(rest)
        yield table, _starts(table)


def _starts(table: pa.Table) -> np.ndarray:
    keys = table["seq_key"].combine_chunks().dictionary_encode(null_encoding="encode").indices.to_numpy()
    return np.concatenate([[0], np.flatnonzero(keys[1:] != keys[:-1]) + 1])


def mined_totals(ev: DataFrame, options: list[Options], at_once: int = 50_000) -> DataFrame:
    """(setting, events, patterns, lengths, savings) for each of ``options``, by number: what ``mine_grouped``
    selects in all keys, from one pass over the events.  The options differ in span and capacity alone."""
    schema = "setting int, events long, patterns long, lengths long, savings long"

    def of_partition(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        events, sums = 0, np.zeros((len(options), 3), dtype=np.int64)
        for table, starts in _sorted_batches(batches, at_once):
            coded = table["symbol"].combine_chunks().dictionary_encode()
            names = coded.dictionary.to_pylist()
            place = np.empty(len(names), dtype=np.int64)
            place[sorted(range(len(names)), key=names.__getitem__)] = np.arange(len(names))
            sums += many.totals(table["tick"].to_numpy(), place[coded.indices.to_numpy()], starts, options)
            events += len(table)
        columns = [pa.array(np.arange(len(options)), pa.int32()), pa.array(np.full(len(options), events)), *(pa.array(c) for c in sums.T)]
        yield pa.RecordBatch.from_arrays(columns, names=[part.split()[0] for part in schema.split(", ")])

    rows = ev.select("seq_key", "tick", "eid", "symbol").repartition("seq_key").sortWithinPartitions("seq_key", "tick", "eid")
    sums = [F.sum(c).alias(c) for c in ("events", "patterns", "lengths", "savings")]
    return rows.select("seq_key", "tick", "symbol").mapInArrow(of_partition, schema).groupBy("setting").agg(*sums)


def sweep(ev: DataFrame, options: list[tuple[str, Options]], patience: int | None = None) -> DataFrame:
    """(setting, n_patterns, mean_len, dl, overall_ratio) for each setting, small ones first; the overall
    compression of all keys together.  With ``patience`` the sweep ends after so many settings without gain.
    Settings that differ in their windows alone are mined in one pass over the events."""
    rows, best, worse = [], 0.0, 0
    whole_pass = patience is None and options and many.together([opt for _, opt in options])
    found = {r.setting: r for r in mined_totals(ev, [opt for _, opt in options]).collect()} if whole_pass else {}
    events = None if whole_pass else ev.count()
    for number, (name, opt) in enumerate(options):
        if whole_pass:
            r = found.get(number)
            events = r.events if r else 0
            r = (r.patterns, r.lengths / r.patterns if r.patterns else None, r.savings) if r else (0, None, 0)
        else:
            r = mine_grouped(ev, opt).agg(F.count(F.lit(1)), F.avg("length"), F.sum("saving")).first()
        whole = opt.cost.event * events
        dl = whole - (r[2] or 0)
        rows.append((name, r[0], r[1], dl, whole / dl if dl else 1.0))
        worse = 0 if rows[-1][4] > best + 1e-12 else worse + 1
        best = max(best, rows[-1][4])
        if patience is not None and worse >= patience:
            break
    return ev.sparkSession.createDataFrame(rows, "setting string, n_patterns long, mean_len double, dl long, overall_ratio double")


def sweep_grid(ev: DataFrame, spans: list[int | None], caps: list[int | None], opt: Options) -> DataFrame:
    """A sweep over all pairs of a span and a capacity, named ``span/capacity``, small spans first."""
    pairs = [(f"{s if s is not None else 'any'}/{c if c is not None else 'any'}", replace(opt, span=s, cap=c)) for s in spans for c in caps]
    return sweep(ev, pairs)


def sampled_keys(ev: DataFrame, share: float) -> DataFrame:
    """About ``share`` of the keys, by a hash of their names: whole streams, so no window is broken.  A sweep
    for the window's bounds can run over a sample where mining itself runs over all."""
    return ev.where(F.pmod(F.xxhash64(F.col("seq_key")), F.lit(1_000_000)) < int(share * 1_000_000))


def pick_window(rows: list, eps: float = 0.001) -> tuple[str, str]:
    """(setting of the peak, first setting within ``eps`` of the peak) of a sweep's rows in order."""
    top = max(r.overall_ratio for r in rows)
    peak = next(r.setting for r in rows if r.overall_ratio == top)
    return peak, next(r.setting for r in rows if r.overall_ratio >= top * (1 - eps))
