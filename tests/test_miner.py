"""Worked examples, properties, planted truth, and the DataFrame operators against the plain miner."""

import datetime
import itertools
import random

import pytest
from pyspark.sql import functions as F

from mdlseq.functions import codes, single
from mdlseq.functions.single import DAY, HOUR, Options
from mdlseq.operators import baselines, candidates, hierarchy, incremental, membership, mining, ordering, scoring, windows
from mdlseq.operators.mining import pick_window
from mdlseq.plans import surface
from mdlseq.plans.lineage import settled
from mdlseq.sources import planted, sequences
from mdlseq.streaming import windows as streams

MINUTE = 60_000_000
SCHEMA = "seq_key string, eid long, symbol string, tick long"


def pair_events():
    out = []
    for k, (m, d) in enumerate([(4, 26), (4, 28), (4, 30), (5, 3), (5, 5), (5, 7), (5, 10)]):
        noon = int(datetime.datetime(2004, m, d, 12, tzinfo=datetime.timezone.utc).timestamp()) * 1_000_000
        out += [(noon, 2 * k, "a"), (noon + 30_000_000, 2 * k + 1, "b")]
    return out


def frame(spark, events, key="k"):
    return spark.createDataFrame([(key, e, s, t) for t, e, s in events], SCHEMA)


def random_events(seed, n=60, letters="abcde", step=4):
    rng = random.Random(seed)
    tick, out = 0, []
    for i in range(n):
        tick += rng.randrange(step) * HOUR // 2
        out.append((tick, i, rng.choice(letters)))
    return out


def test_pair_on_three_weekdays():
    patterns, scores = single.mine_events(pair_events(), Options(span=15 * MINUTE))
    (p,) = patterns
    assert (p.symbols, p.score.mu, p.score.code, p.score.mistakes, p.permutations) == (("a", "b"), (48, 48, 72), "fine", 0, {"a>b": 7})
    ratio = lambda s: round(42 / (42 - s), 2)
    assert [ratio(p.score.savings[c]) for c in ("fine", "coarse", "frequency")] == [1.45, 1.2, 1.27]
    assert single.coarse_gaps([o.anchor for o in p.occurrences], "day") == [2, 2, 3, 2, 2, 3]
    r = single.autocorrelation([48, 48, 72, 48, 48, 72], 60, 2)
    assert [r[i] for i in (1, 2, 3)] == pytest.approx([-0.4, -0.625, 1.0])
    assert list(scores) == [frozenset("ab")]


def test_window_trace(spark):
    events = [(1, 1, "a"), (5, 2, "b"), (10, 3, "c"), (20, 4, "d"), (40, 5, "e")]
    assert single.windows(events, 15, None) == [(0, 2), (1, 3), (4, 4)]
    rows = windows.window_trace(frame(spark, events), 15).orderBy("pos").collect()
    assert [(r.window, r.start_tick, r.stop_tick, r.emitted) for r in rows] == [("a", 1, 1, None), ("a,b", 1, 5, None), ("a,b,c", 1, 10, None), ("b,c,d", 5, 20, "a,b,c"), ("e", 40, 40, "b,c,d")]


def test_candidate_growth_and_remainders(spark):
    days = [frozenset("abcd"), frozenset("abce"), frozenset("abde")]
    assert [len(single.closure(days[:n])) for n in (1, 2, 3)] == [1, 3, 7]
    sets = spark.createDataFrame([("k", sorted(s)) for s in days], "seq_key string, symbols array<string>")
    closed = candidates.intersection_closure(sets)
    assert sorted("".join(r.symbols) for r in closed.collect()) == ["ab", "abc", "abcd", "abce", "abd", "abde", "abe"]
    left = candidates.difference_candidates(spark.createDataFrame([("k", ["a", "b"])], "seq_key string, symbols array<string>"), closed)
    assert sorted("".join(r.symbols) for r in left.collect()) == ["c", "cd", "ce", "d", "de", "e"]
    counted = candidates.initial_candidates(sets)
    opened = spark.createDataFrame([("k", ["a", "b", "d", "e"])], "seq_key string, inside array<string>")
    pattern = spark.createDataFrame([("k", ["a", "b", "c"])], "seq_key string, symbols array<string>")
    assert membership.membership(opened, pattern, counted).first().p == pytest.approx(2 / 3)
    assert membership.membership(opened, pattern, counted, "full").first().p == pytest.approx(0)


@pytest.mark.parametrize("span,cap", [(6 * HOUR, None), (None, 4), (6 * HOUR, 3), (None, None), (0, None), (HOUR, 1)])
def test_windows_match_record_at_a_time(spark, span, cap):
    events = random_events(1) + [(10**13, 900, "z")]
    got = windows.maximal_episodes(frame(spark, events), span, cap).orderBy("epid").collect()
    want = single.windows(events, span, cap)
    assert [(r.first_pos - 1, r.last_pos - 1, r.start_tick, r.stop_tick) for r in got] == [(a, b, events[a][0], events[b][0]) for a, b in want]
    if span and cap is None:
        halo = windows.maximal_episodes_halo(frame(spark, events), span, 7 * HOUR).orderBy("first_pos").collect()
        assert [(r.first_pos - 1, r.last_pos - 1) for r in halo] == want


@pytest.mark.parametrize("seed", range(5))
def test_closure_is_the_closed_sets(seed):
    events = random_events(seed)
    sets = [frozenset(e[2] for e in events[a : b + 1]) for a, b in single.windows(events, 6 * HOUR, None)]
    every = {frozenset(c) for s in sets for n in range(1, len(s) + 1) for c in itertools.combinations(sorted(s), n)}
    held = {c: frozenset(i for i, s in enumerate(sets) if c <= s) for c in every}
    closed = {c for c in every if not any(c < o and held[o] == held[c] for o in every)}
    assert single.closure(sets) == closed


@pytest.mark.parametrize("seed", range(3))
def test_stream_run_matches_plain_miner(spark, seed):
    events, opt = random_events(seed, 120), Options(span=6 * HOUR)
    want, first = single.mine_events(events, opt)
    ev = frame(spark, events)
    result = mining.mine_stream(ev, opt)
    got = result.interesting.orderBy("rank").collect()
    assert [(r.symbols, r.frequency, r.encoding, r.saving, r.intervals, r.mistakes, r.origin) for r in got] == [
        (",".join(p.symbols), p.score.n, p.score.code, p.score.saving, ",".join(map(str, p.score.mu)), p.score.mistakes, p.origin) for p in want
    ]
    grouped = mining.mine_grouped(ev, opt).orderBy("rank").collect()
    assert [(r.symbols, r.saving, r.dl_after) for r in grouped] == [(r.symbols, r.saving, r.dl_after) for r in got]
    marked = [i for p in want for o in p.occurrences for i in o.events]
    assert len(marked) == len(set(marked))
    assert mining.residual(ev, result.occurrences).count() == len(events) - len(marked)
    assert got == [] or got[-1].dl_after == 3 * len(events) - sum(p.score.saving for p in want)
    ep = windows.episode_sets(ev, opt.span)
    closed = candidates.intersection_closure(ep)
    occ = scoring.with_anchor(scoring.disjoint_occurrences(scoring.assign_episodes(closed, ep)))
    scored = {frozenset(r.symbols): r for r in scoring.compression(occ, scoring.stream_totals(ev)).collect()}
    assert scored.keys() == first.keys()
    assert all((scored[c].n, scored[c].saving, scored[c].encoding) == (s.n, s.saving, s.code) for c, s in first.items())


def test_attributes_of_the_measure():
    for n, m, k in itertools.product((5, 9, 20), (1, 3), (0, 2)):
        saving = lambda n, length, k, m=m: codes.raw_units(n, length) - codes.fine_units(n, length, m, k, 0)
        assert saving(n, 3, k) > saving(n, 2, k) and saving(n + 1, 2, k) > saving(n, 2, k) and saving(n, 2, k) > saving(n, 2, k + 1)


def test_best_code_follows_the_jitter():
    code = {}
    for jitter in (0.0, 3.0):
        rows = planted.planted_rows([planted.Behaviour(("wash", "dry"), (7,), 12, first_day=6, jitter_hours=jitter)], 140, 0)
        patterns, _ = single.mine_events([(t, e, s) for _, e, s, t, _ in rows], Options(span=15 * MINUTE))
        code[jitter] = (patterns[0].symbols, patterns[0].score.code, patterns[0].score.mu)
    assert code == {0.0: (("dry", "wash"), "fine", (168,)), 3.0: (("dry", "wash"), "coarse", (7,))}


def test_every_other_week():
    rows = planted.planted_rows([planted.Behaviour(("gym", "bag"), (2, 2, 10), 18)], 70, 0)
    patterns, _ = single.mine_events([(t, e, s) for _, e, s, t, _ in rows], Options(span=15 * MINUTE))
    assert patterns[0].score.mu == (48, 48, 240)


def test_sweep_rises_to_the_length_of_the_activities(spark):
    ev = planted.plant(spark, planted.sweep_behaviours(), 30).drop("truth_id")
    rows = mining.sweep(ev, [(str(m), Options(span=m * MINUTE)) for m in (5, 10, 15, 20, 30)]).collect()
    ratios = [r.overall_ratio for r in rows]
    assert ratios[0] < ratios[1] < ratios[2] and ratios[2:] == [ratios[2]] * 3
    assert pick_window(rows) == ("15", "15")


def test_planted_home_is_recovered_and_modelled(spark):
    behaviours = planted.home_behaviours()
    ev = planted.plant(spark, behaviours, 270).drop("truth_id")
    found = mining.mine_grouped(ev, Options(span=15 * MINUTE, anchor="pattern"))
    rows = hierarchy.recovery(planted.truth(spark, behaviours), found).collect()
    periodic = [r for r in rows if r.kind == "periodic"]
    assert len(rows) == 23 and len(periodic) == 13
    assert sum(r.found_kind == "periodic" for r in periodic) == 13
    assert all(r.found_kind == "frequent" for r in rows if r.kind == "random")
    perms = hierarchy.pattern_permutations(found.where("length > 1"))
    assert all(r.bad == 0 for r in hierarchy.validate_model(hierarchy.vertical_transitions(perms), hierarchy.horizontal_transitions(perms)).collect())


def test_incremental_equals_full(spark, tmp_path):
    events = [(t, i, s) for k in "xy" for t, i, s in random_events(ord(k), 80)]
    ev = frame(spark, events[:80], "x").union(frame(spark, events[80:], "y"))
    opt, path = Options(span=6 * HOUR), str(tmp_path / "store")
    cuts = [-1, 20 * HOUR, 40 * HOUR, 10**15]
    for a, b in zip(cuts, cuts[1:], strict=False):  # a store that is opened anew for every batch
        incremental.PatternStore(spark, path, opt).ingest(ev.where((F.col("tick") > a) & (F.col("tick") <= b)))
        incremental.PatternStore(spark, path, opt).refresh().count()
    store = incremental.PatternStore(spark, path, opt)
    assert store.batches == 3
    assert incremental.same_rows(store.refresh(), mining.mine_grouped(ev, opt))
    closed = candidates.intersection_closure(windows.episode_sets(ev, opt.span))
    assert incremental.same_rows(store.candidates(), closed)
    assert store.timeline().select("batch_id").distinct().count() == 3
    with pytest.raises(ValueError):
        incremental.PatternStore(spark, path, Options(span=HOUR))


def test_orderings(spark):
    events = []
    for i in range(6):
        names = ["a", "b", "c"] if i % 2 else ["c", "b", "a"]
        events += [(i * DAY + j, 3 * i + j, s) for j, s in enumerate(names)]
    ep = windows.episode_sets(frame(spark, events), HOUR)
    occ = scoring.disjoint_occurrences(scoring.assign_episodes(candidates.intersection_closure(ep), ep))
    label = ordering.ordering_class(ordering.permutations(occ)).first()
    assert (label.n_perms, label.top_share, label.entropy, label.ordering) == (2, 0.5, 1.0, "unordered")


def test_data_source(spark):
    spark.dataSource.register(planted.PlantedSource)
    df = spark.read.format("mdl_plant").option("days", 7).option("keys", 2).load()
    assert df.select("seq_key").distinct().count() == 2 and df.where("seq_key = 'home0'").count() == 7 * 2 + 3 * 3 + 2


def test_empty_and_single(spark):
    none = spark.createDataFrame([], SCHEMA)
    assert windows.maximal_episodes(none, HOUR).count() == 0
    assert mining.mine_grouped(none, Options()).count() == 0
    assert single.mine_events([], Options())[0] == []
    one = frame(spark, [(5, 1, "a")])
    assert windows.maximal_episodes(one, HOUR).count() == 1 and mining.mine_grouped(one, Options()).count() == 0


def test_native_sets_match_the_join(spark):
    events = random_events(4, 90)
    ev = frame(spark, events).union(frame(spark, random_events(5, 40, "ab"), "k2"))
    for span, cap, bucket in ((6 * HOUR, None, None), (6 * HOUR, 3, None), (None, 4, None), (6 * HOUR, None, 8 * HOUR), (6 * HOUR, 3, 8 * HOUR)):
        want = {(r.seq_key, r.first_pos): [tuple(f) for f in r.firsts] for r in windows.episode_sets(ev, span, cap).collect()}
        got = {(r.seq_key, r.first_pos): [tuple(f) for f in r.firsts] for r in windows.episode_sets(ev, span, cap, list("abcde"), bucket).collect()}
        assert got == want


def test_rounds_give_the_same_choice(spark):
    events, opt = random_events(7, 60, "abcd", 6), Options(span=4 * HOUR)
    want, _ = single.mine_events(events, opt)
    got = mining.mine_stream(frame(spark, events), opt, prefix=2).interesting.orderBy("rank").collect()
    assert [(r.symbols, r.saving, r.dl_after, r.origin) for r in got] == [r[2:3] + r[14:16] + r[19:] for r in mining.pattern_rows("k", 180, want, opt)]


def test_mine_deals_keys_by_size(spark):
    ev = frame(spark, random_events(1, 120), "large").union(frame(spark, random_events(2, 60), "small"))
    result = mining.mine(ev, Options(span=6 * HOUR), heavy=100)
    assert incremental.same_rows(result.interesting, mining.mine_grouped(ev, Options(span=6 * HOUR)))
    assert result.metrics["heavy_keys"] == 1 and result.metrics["events"] == 180


def brute_select(events, opt):
    """The greedy choice, with every occurrence looked up again at every step."""
    wins = single.windows(events, opt.span, opt.cap)
    sets = [frozenset(e[2] for e in events[a : b + 1]) for a, b in wins]
    open_, seen, marked, out = set(single.closure(sets)), set(single.closure(sets)), set(), []
    ticks, folded = [e[0] for e in events], single.fold(events, opt.span, opt.cap)

    def own(c, trimmed):
        return single.occurrences_of(ticks, folded, c, opt, trimmed)

    first = {c: own(c, set()) for c in open_}
    state = {c: single.score(first[c], len(c), opt) for c in open_}
    while open_:
        total = 3 * len(events)
        best = min(open_, key=lambda c: (-state[c].ratio(total, opt.scope), -len(c), -state[c].n, sorted(c)))
        open_.discard(best)
        if state[best].saving < 1:
            if opt.scope == "stream":
                break
            continue
        if out and any(marked & set(o.events) for o in first[best]):
            if opt.overlap == "trim":
                again = single.score(own(best, marked), len(best), opt)
                if again is not None and (again.saving, again.n) != (state[best].saving, state[best].n):
                    first[best], state[best] = own(best, marked), again
                    open_.add(best)
            continue
        out.append((tuple(sorted(best)), state[best].n, state[best].saving))
        marked |= {i for o in first[best] for i in o.events}
        for c in [c for c in open_ if c > best]:
            if c - best not in seen:
                seen.add(c - best)
                first[c - best] = own(c - best, marked if opt.overlap == "trim" else set())
                scored = single.score(first[c - best], len(c - best), opt)
                if scored:
                    state[c - best] = scored
                    open_.add(c - best)
    return out


@pytest.mark.parametrize("opt", [Options(), Options(overlap="trim"), Options(refine=True), Options(scope="pattern"), Options(period_by="match"), Options(anchor="pattern")])
def test_variants_match_brute_selection(opt):
    for seed in range(4):
        events = random_events(seed, 90, "abcd", 6)
        patterns, _ = single.mine_events(events, opt)
        assert [(p.symbols, p.score.n, p.score.saving) for p in patterns] == brute_select(events, opt)
        assert all(p.score.saving >= 1 for p in patterns)


def test_descriptions_are_exact():
    for seed in range(5):
        events = random_events(seed, 100, "abc", 5)
        for opt in (Options(), Options(anchor="pattern"), Options(fine_unit=7_000_000, coarse="week"), Options(coarse="month")):
            assert single.rebuild(single.describe(events, opt)) == sorted(events)
    rows = planted.planted_rows([planted.Behaviour(("wash", "dry"), (7,), 12, first_day=6, jitter_hours=3.0)], 140, 0)
    events = [(t, e, s) for _, e, s, t, _ in rows]
    found = single.describe(events, Options(span=15 * MINUTE))
    assert found["patterns"][0]["code"] == "coarse" and single.rebuild(found) == sorted(events)


def test_costs_in_bits():
    cost = codes.UnitCost.in_bits(5, 30, 1000)
    assert (cost.symbol, cost.date, cost.event) == (3, 5, 3 + 5 + 37)
    events = [(t, e, s) for _, e, s, t, _ in planted.planted_rows(planted.sweep_behaviours(), 30, 0)]
    patterns, _ = single.mine_events(events, Options(span=15 * MINUTE, cost=cost))
    assert {p.symbols for p in patterns} >= {("kettle", "lamp"), ("bag", "car", "door")}


def brute_sequences(rows, least):
    """{sequence of item sets: customers} of all frequent sequences."""
    by = {}
    for cust, _, day, items in rows:
        by.setdefault(cust, []).append((day, frozenset(items)))
    lists = [[s for _, s in sorted(own, key=lambda x: x[0])] for own in by.values()]

    def support(seq):
        def held(own):
            k = 0
            for s in own:
                k += k < len(seq) and seq[k] <= s
            return k == len(seq)

        return sum(map(held, lists))

    singles = sorted({i for own in lists for s in own for i in s})
    sets = [frozenset(c) for n in (1, 2, 3) for c in itertools.combinations(singles, n)]
    sets = [s for s in sets if support((s,)) >= least]
    level, out = [(s,) for s in sets], {}
    while level:
        found = {seq: support(seq) for seq in level}
        found = {k: v for k, v in found.items() if v >= least}
        out |= found
        level = [k + (s,) for k in found for s in sets]
    return out


def test_sequence_miners_agree(spark):
    rng = random.Random(3)
    start = datetime.date(2024, 1, 1)
    rows = [(c, 10 * c + t, start + datetime.timedelta(days=3 * t), sorted(rng.sample("abcd", rng.choice((1, 1, 2))))) for c in range(12) for t in range(rng.randrange(3, 6))]
    tx = settled(spark.createDataFrame(rows, "cust long, tid long, day date, items array<string>"))
    want = {tuple("+".join(sorted(s)) for s in seq): n for seq, n in brute_sequences(rows, 3).items()}
    read = lambda df: {tuple(r.seq): r.support for r in df.collect()}
    assert read(baselines.sequences_all(tx, 3)) == want == read(baselines.prefix_span(tx, 3))
    assert max(map(len, want)) >= 3
    inside = lambda a, b: sum(1 for _ in _matched(a, b)) == len(a)
    maximal = {s: n for s, n in want.items() if not any(s != o and inside(s, o) for o in want)}
    assert read(baselines.maximal_sequences(baselines.sequences_all(tx, 3))) == maximal
    assert read(baselines.sequences_some(tx, 3)) == maximal
    assert read(baselines.sequences_dynamic(tx, 3, 2)) == maximal
    near = read(baselines.generalised_sequences(tx, 3, 0, 3, max_items=1))
    assert all(len(s) == 1 or want[s] >= n for s, n in near.items())
    wide = read(baselines.generalised_sequences(tx, 3, 0, 400, window=3))
    assert any(len(e.split("+")) > 2 for s in wide for e in s)  # an element from two transactions
    up = spark.createDataFrame([("a", "X"), ("b", "X")], "child string, parent string")
    tree = read(baselines.generalised_sequences(tx, 3, 0, 400, taxonomy=up))
    assert ("X",) in tree and tree[("X",)] >= max(want[("a",)], want[("b",)]) and not any({"a", "X"} <= set(e.split("+")) for s in tree for e in s)


def _matched(small, large):
    k = 0
    for e in large:
        if k < len(small) and set(small[k].split("+")) <= set(e.split("+")):
            k += 1
            yield e


def test_model_of_shared_symbols_predicts_better(spark):
    ev = settled(planted.plant(spark, planted.routine_behaviours(), 60, 0.3).drop("truth_id"))
    split = (planted.START + 40 * planted.DAY_S) * 1_000_000
    options = [Options(span=15 * MINUTE, anchor="pattern", min_len=2), Options(span=HOUR, anchor="pattern", min_len=2)]
    flat, deep = hierarchy.prediction_accuracy(ev, split).first(), hierarchy.model_accuracy(ev, split, options).first()
    assert flat.n == deep.n and deep.accuracy > flat.accuracy + 0.1


def test_late_events_are_put_aside_and_restarts_go_on(spark, tmp_path):
    start = datetime.datetime(2024, 1, 1)
    schema = "user_id long, event_id long, event_type string, ts timestamp"

    def write(n, rows):
        made = [(1, i, s, start + datetime.timedelta(hours=h)) for i, s, h in rows]
        spark.createDataFrame(made, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))

    def run():
        ev = streams.read_events(spark, str(tmp_path / "in"), spark.createDataFrame([], schema).schema)
        return streams.run_to_folder(streams.stream_episodes(ev, 2 * HOUR, grace_s=86_400), str(tmp_path / "out"))

    write(0, [(1, "a", 0), (2, "b", 1), (3, "c", 5), (4, "a", 30)])
    run()
    write(1, [(5, "z", 20), (6, "b", 31), (7, "c", 60)])  # z is late by ten hours
    run()
    write(2, [(8, "a", 120)])
    rows = run().collect()
    assert sorted((r.symbols, r.late) for r in rows if r.late) == [("z", True)]
    closed = sorted((r.epid, r.symbols) for r in rows if not r.late)
    assert closed[:3] == [(1, "a,b"), (2, "c"), (3, "a,b")]


def test_symbol_numbers_and_shuffles(spark):
    ev = frame(spark, random_events(2, 50)).withColumn("ts", F.lit(None).cast("timestamp"))
    coded, names = sequences.encode_symbols(ev)
    assert {r.symbol: r.sid for r in names.collect()} == {s: i for i, s in enumerate("abcde")}
    assert coded.count() == 50
    dealt = sequences.shuffled(ev).groupBy("symbol").count().collect()
    assert sorted(map(tuple, dealt)) == sorted(map(tuple, ev.groupBy("symbol").count().collect()))


def test_costs_of_a_plan(spark):
    report = surface.cost_report(spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count())
    assert report["rows"] == 7 and report["shuffled_bytes"] > 0 and report["operators"]["HashAggregate"] == 2
