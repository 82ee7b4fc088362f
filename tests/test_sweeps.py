"""Many runs in one pass, held against the plain miner of one key."""

import random

import numpy as np
import pytest

from mdlseq.functions import many, single
from mdlseq.functions.single import DAY, HOUR, Options
from mdlseq.operators import mining


def streams(seed: int, width: int, unit: int) -> dict[str, list[tuple[int, int, str]]]:
    """Keys of a few or many events: noise, ties, and pairs at equal gaps."""
    pick, out = random.Random(seed), {}
    for k in range(40):
        n = pick.choice([1, 2, 5, 30, 120])
        rows = [(pick.randrange(40 * n) // pick.choice([1, 5]) * unit, pick.choice("abcdefghijklmnop"[:width])) for _ in range(n)]
        rows += [((7 * i + j) * unit, s) for i in range(n) for j, s in enumerate("ab") if k % 3]
        out[f"k{k}"] = [(t, e, s) for e, (t, s) in enumerate(sorted(rows))]
    return out


def plain(keys: dict, opt: Options) -> list[int]:
    found = [p for events in keys.values() for p in single.mine_events(events, opt)[0]]
    return [len(found), sum(p.score.length for p in found), sum(p.score.saving for p in found)]


CASES = (
    ({"span": None, "fine_unit": 1, "coarse": None}, [{"cap": c} for c in (1, 2, 3, 5, 9, None)], 6, 1),
    ({}, [{"span": h * HOUR} for h in (1, 6, 24)], 5, HOUR),
    ({"coarse": "week", "tolerance": 1, "anchor": "pattern"}, [{"span": 6 * HOUR}, {"span": DAY, "cap": 4}], 4, HOUR),
    ({"coarse": "month", "remainders": False, "min_len": 2, "min_cycles": 3}, [{"span": 9 * HOUR}, {"span": None, "cap": 3}], 4, DAY // 3),
)


@pytest.mark.parametrize("case", range(len(CASES)))
def test_totals_of_many_runs(case):
    base, settings, width, unit = CASES[case]
    keys, options = streams(case, width, unit), [Options(**(base | s)) for s in settings]
    assert many.together(options)
    names = {s: i for i, s in enumerate("abcdefghijklmnop")}
    rows = [e for events in keys.values() for e in events]
    starts = np.cumsum([0, *(len(e) for e in keys.values())])[:-1]
    got = many.totals(np.array([t for t, _, _ in rows]), np.array([names[s] for _, _, s in rows]), starts, options)
    want = [plain(keys, o) for o in options]
    assert got.tolist() == want and max(w[0] for w in want) > 20


def test_more_symbols_than_a_bit_set_has_places():
    events = [(i, i, f"s{i % 70:02d}") for i in range(140)] + [(140 + i, 140 + i, "xy"[i % 2]) for i in range(20)]
    few, opt = [(i, i, "ab"[i % 2]) for i in range(30)], Options(span=None, cap=2, fine_unit=1, coarse=None)
    names = {s: i for i, s in enumerate(sorted({e[2] for e in events + few}))}
    got = many.totals(np.array([e[0] for e in events + few]), np.array([names[e[2]] for e in events + few]), np.array([0, len(events)]), [opt])
    assert got.tolist() == [plain({"k": events, "m": few}, opt)]


def test_a_sweep_reads_its_events_once(spark):
    """Nine capacities, one pass over the events; keys lie across batches."""
    keys, passed = streams(9, 6, 1), spark.sparkContext.accumulator(0)

    def count(batches):
        for batch in batches:
            passed.add(len(batch))
            yield batch

    rows = [(k, e, s, t) for k, events in keys.items() for t, e, s in events]
    ev = spark.createDataFrame(rows, "seq_key string, eid long, symbol string, tick long").mapInArrow(count, "seq_key string, eid long, symbol string, tick long")
    options = [(str(c), Options(span=None, cap=c, fine_unit=1, coarse=None)) for c in range(2, 11)]
    got = mining.sweep(ev, options).collect()
    assert passed.value == len(rows)
    for r, (name, opt) in zip(got, options, strict=True):
        n, length, saving = plain(keys, opt)
        assert (r.setting, r.n_patterns, r.dl) == (name, n, 3 * len(rows) - saving)
        assert r.mean_len == pytest.approx(length / n)
    small = mining.mined_totals(ev, [o for _, o in options], at_once=7).orderBy("setting").collect()
    assert [(r.events, r.patterns) for r in small] == [(len(rows), r.n_patterns) for r in got]
    empty = mining.sweep(ev.where("eid < 0"), options).collect()
    assert [(r.n_patterns, r.mean_len, r.dl, r.overall_ratio) for r in empty] == [(0, None, 0, 1.0)] * 9
