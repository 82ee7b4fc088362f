"""The miner for the events of one key, in plain Python: what grouped runs apply to each key and what tests
hold the DataFrame operators against."""

from __future__ import annotations

import datetime
from collections import Counter
from collections.abc import Iterable, Sequence
from dataclasses import dataclass, field

import numpy as np

from mdlseq.functions.codes import UNITS, UnitCost, coarse_units, fine_units, frequency_units, raw_units

HOUR, DAY = 3_600_000_000, 86_400_000_000
CODES = ("fine", "coarse", "frequency")


@dataclass(frozen=True)
class Options:
    """Parameters of a mining run; ticks are microseconds unless ``fine_unit`` says otherwise."""

    span: int | None = 6 * HOUR
    cap: int | None = None
    fine_unit: int = HOUR
    coarse: str | None = "day"  # day, week, month, year; None for whole-number time
    anchor: str = "episode"  # or pattern
    occurrences: str = "disjoint"  # or episodes
    scope: str = "stream"  # or pattern
    codes: tuple[str, ...] = CODES
    tolerance: int = 0
    max_lag: int = 60
    period_by: str = "autocorrelation"  # or match
    min_cycles: int = 2
    max_zero_share: float | None = 0.5
    min_saving: int | None = 1
    min_len: int = 1
    overlap: str = "reject"  # or trim
    remainders: bool = True
    refine: bool = False
    cost: UnitCost = field(default=UNITS)


Event = tuple[int, int, str]  # tick, eid, symbol


def windows(events: Sequence[Event], span: int | None, cap: int | None) -> list[tuple[int, int]]:
    """(first, last) index of the maximal windows, the events taken one by one."""
    out, left = [], 0
    for i, (tick, _, _) in enumerate(events):
        keep = left
        while (span is not None and events[keep][0] < tick - span) or (cap is not None and i - keep + 1 > cap):
            keep += 1
        if keep > left:
            out.append((left, i - 1))
        left = keep
    return [*out, (left, len(events) - 1)] if events else []


def closure(sets: Sequence[frozenset]) -> set[frozenset]:
    """Window sets one by one: each new one joins with its intersections with all candidates so far."""
    known: set[frozenset] = set()
    for s in sets:
        known |= {s} | {s & c for c in known if s & c}
    return known


@dataclass
class Folded:
    """The windows of one key: their start ticks and first places, the first event of each symbol in them,
    and which windows have the same symbols."""

    starts: list[int]
    places: list[int]
    firsts: list[dict[str, int]]
    by_set: dict[frozenset, list[int]]

    def holding(self, lam: frozenset) -> list[int]:
        """The numbers of the windows that hold all of ``lam``, in order."""
        met = [own for s, own in self.by_set.items() if lam <= s]
        return met[0] if len(met) == 1 else sorted(n for own in met for n in own)

    def support(self, lam: frozenset) -> int:
        return sum(len(own) for s, own in self.by_set.items() if lam <= s)


def fold(events: Sequence[Event], span: int | None, cap: int | None) -> Folded:
    out = Folded([], [], [], {})
    for first, last in windows(events, span, cap):
        at: dict[str, int] = {}
        for i in range(first, last + 1):
            at.setdefault(events[i][2], i)
        out.by_set.setdefault(frozenset(at), []).append(len(out.starts))
        out.starts.append(events[first][0])
        out.places.append(first)
        out.firsts.append(at)
    return out


@dataclass
class Occurrence:
    anchor: int
    events: tuple[int, ...]  # places, in the order of the sorted symbols
    lead: bool  # the anchor is an event of the pattern


def occurrences_of(ticks: Sequence[int], folded: Folded, lam: frozenset, opt: Options, marked: set[int] = frozenset()) -> list[Occurrence]:
    """The first event of each symbol in every window that holds all of them; in disjoint mode only those
    that share no event with an earlier one.  Places never fall from window to window, so comparing with the
    last one kept is enough."""
    names, out, last = sorted(lam), [], None
    for n in folded.holding(lam):
        at = folded.firsts[n]
        own = tuple([at[s] for s in names])
        if opt.occurrences == "disjoint":
            if last is not None and any(a <= b for a, b in zip(own, last, strict=True)):
                continue
            if opt.overlap == "trim" and not marked.isdisjoint(own):
                continue
            last = own
        first = min(own)
        lead = first == folded.places[n] or opt.anchor == "pattern"
        out.append(Occurrence(folded.starts[n] if opt.anchor == "episode" else ticks[first], own, lead))
    return out


def fine_gaps(anchors: Sequence[int], unit: int) -> list[int]:
    return [(2 * (b - a) + unit) // (2 * unit) for a, b in zip(anchors, anchors[1:], strict=False)]


def calendar_number(tick: int, unit: str) -> int:
    day = tick // DAY
    if unit == "day":
        return day
    if unit == "week":
        return (day + 3) // 7
    date = datetime.date(1970, 1, 1) + datetime.timedelta(days=day)
    return date.year if unit == "year" else 12 * date.year + date.month


def coarse_gaps(anchors: Sequence[int], unit: str) -> list[int]:
    numbers = [calendar_number(a, unit) for a in anchors]
    return [b - a for a, b in zip(numbers, numbers[1:], strict=False)]


def autocorrelation(gaps: Sequence[int], max_lag: int, min_cycles: int) -> dict[int, float]:
    """Mean of products at each lag over the variance; empty where the gaps do not vary."""
    m = len(gaps)
    if m < min_cycles or len(set(gaps)) == 1:
        return {}
    off = np.asarray(gaps, dtype=np.float64)
    off = off - off.mean()
    var = float(off @ off) / m
    return {p: float(off[:-p] @ off[p:]) / (m - p) / var for p in range(1, min(max_lag, m // min_cycles) + 1)}


def match_share(gaps: Sequence[int], max_lag: int, min_cycles: int) -> dict[int, float]:
    """Share of gaps that are equal to the one a lag later: another score of a lag, for few gaps."""
    m = len(gaps)
    return {p: sum(a == b for a, b in zip(gaps, gaps[p:], strict=False)) / (m - p) for p in range(1, min(max_lag, m // min_cycles) + 1) if m > p}


def periods(gaps: Sequence[int], opt: Options) -> list[int]:
    """The best lag, or several for ``refine``; none where the gaps are too few."""
    if len(gaps) < opt.min_cycles:
        return []
    if len(set(gaps)) == 1:
        return [1]
    r = (match_share if opt.period_by == "match" else autocorrelation)(gaps, opt.max_lag, opt.min_cycles)
    if not r:
        return []
    best = min(p for p in r if r[p] >= max(r.values()) - 1e-9)
    if not opt.refine:
        return [best]
    return list(dict.fromkeys([best, *sorted(r, key=lambda p: (-r[p], p))[:3], 1]))


def template(gaps: Sequence[int], period: int) -> list[int]:
    """The most frequent gap of each phase, the smallest of equally frequent ones."""
    return [min(Counter(gaps[j::period]).items(), key=lambda x: (-x[1], x[0]))[0] for j in range(period)]


def mistakes(gaps: Sequence[int], mu: Sequence[int], tolerance: int) -> int:
    return sum(abs(g - mu[i % len(mu)]) > tolerance for i, g in enumerate(gaps))


@dataclass
class Score:
    n: int
    length: int
    code: str
    units: int
    saving: int
    mu: tuple[int, ...]
    mistakes: int
    savings: dict[str, int | None]

    def ratio(self, total: int, scope: str) -> float:
        """``total``: units of the whole stream."""
        return total / (total - self.saving) if scope == "stream" else (self.units + self.saving) / self.units


def score(found: Sequence[Occurrence], length: int, opt: Options) -> Score | None:
    """The shortest of the allowed codes, in the order fine, coarse, frequency where equal."""
    n, q = len(found), sum(not o.lead for o in found)
    if not n:
        return None
    raw, best, savings = raw_units(n, length, opt.cost), None, {}
    anchors = [o.anchor for o in found]
    for code in opt.codes:
        if code == "frequency":
            options = [(frequency_units(n, length, opt.cost), (), 0)]
        else:
            if code == "coarse" and opt.coarse is None:
                continue
            gaps = fine_gaps(anchors, opt.fine_unit) if code == "fine" else coarse_gaps(anchors, opt.coarse)
            options = []
            for p in periods(gaps, opt):
                mu = template(gaps, p)
                zeros = sum(g == 0 for g in mu) / p
                if zeros == 1 or (code == "coarse" and opt.max_zero_share is not None and zeros > opt.max_zero_share):
                    continue
                k = mistakes(gaps, mu, opt.tolerance)
                options.append(((fine_units if code == "fine" else coarse_units)(n, length, p, k, q, opt.cost), tuple(mu), k))
        if options:
            units, mu, k = min(options, key=lambda o: o[0])
            savings[code] = raw - units
            if best is None or raw - units > best.saving:
                best = Score(n, length, code, units, raw - units, mu, k, savings)
    return best


def greedy(scores: dict[frozenset, Score], clash, opt: Options, total: int, rescore, accept) -> list[frozenset]:
    """Takes the best candidate again and again; ``clash(a)`` says whether it touches marked events,
    ``accept(a)`` marks its own, ``rescore(sets)`` gives the scores of new remainders."""
    open_, seen, chosen = dict(scores), set(scores), []
    order = lambda s: (-open_[s].ratio(total, opt.scope), -len(s), -open_[s].n, sorted(s))
    while open_:
        best = min(open_, key=order)
        found = open_.pop(best)
        if opt.min_saving is not None and found.saving < opt.min_saving:
            if opt.scope == "stream":  # all that follow save less
                break
            continue
        if chosen and clash(best):
            if opt.overlap != "trim":
                continue
            again = rescore([best]).get(best)
            if again is None or again.saving == found.saving and again.n == found.n:
                continue
            open_[best] = again
            continue
        chosen.append(best)
        accept(best)
        if opt.remainders:
            fresh = {c - best for c in open_ if c > best} - seen
            seen |= fresh
            open_ |= {s: r for s, r in rescore(sorted(fresh, key=sorted)).items() if r is not None}
    return chosen


@dataclass
class Pattern:
    symbols: tuple[str, ...]
    score: Score
    occurrences: list[Occurrence]
    origin: str
    permutations: dict[str, int]


class KeyMiner:
    """Steps 4 to 6 for one key whose windows are folded.  ``found`` may bring occurrences of candidates that
    are known already; all others are looked up in the windows when they are wanted."""

    def __init__(self, ticks: Sequence[int], folded: Folded, opt: Options, found: dict[frozenset, list[Occurrence]] | None = None):
        self.ticks, self.folded, self.opt = ticks, folded, opt
        self.found = dict(found or {})
        self.marked: set[int] = set()

    def occurrences(self, lam: frozenset) -> list[Occurrence]:
        if lam not in self.found:
            self.found[lam] = occurrences_of(self.ticks, self.folded, lam, self.opt)
        return self.found[lam]

    def scores(self, names: Iterable[frozenset]) -> dict[frozenset, Score | None]:
        trim = self.opt.overlap == "trim" and self.marked
        if trim:
            self.found |= {c: occurrences_of(self.ticks, self.folded, c, self.opt, self.marked) for c in names}
        return {c: score(self.occurrences(c), len(c), self.opt) for c in names if len(c) >= self.opt.min_len}

    def select(self, first: dict[frozenset, Score], total: int) -> list[tuple[frozenset, Score]]:
        """The greedy choice over the scored candidates ``first``, with remainders; (symbols, score) in order."""
        taken: list[tuple[frozenset, Score]] = []

        def clash(c):
            return any(not self.marked.isdisjoint(o.events) for o in self.found[c])

        def accept(c):
            taken.append((c, score(self.found[c], len(c), self.opt)))
            self.marked.update(i for o in self.found[c] for i in o.events)

        greedy(first, clash, self.opt, total, self.scores, accept)
        return taken


def patterns_of(miner: KeyMiner, taken: list[tuple[frozenset, Score]], maximal: set[frozenset], cands: set[frozenset], symbol_of) -> list[Pattern]:
    out = []
    for c, s in taken:
        origin = "maximal" if c in maximal else "intersection" if c in cands else "difference"
        perms = Counter(">".join(map(symbol_of, sorted(o.events))) for o in miner.found[c])
        out.append(Pattern(tuple(sorted(c)), s, miner.found[c], origin, dict(perms)))
    return out


def mine_events(events: Sequence[Event], opt: Options) -> tuple[list[Pattern], dict[frozenset, Score]]:
    """(selected patterns in order, scores of the first candidates) of one key's events in (tick, eid) order."""
    folded = fold(events, opt.span, opt.cap)
    cands = {c for c in closure(list(folded.by_set)) if len(c) >= opt.min_len}
    miner = KeyMiner([e[0] for e in events], folded, opt)
    first = {c: s for c, s in miner.scores(sorted(cands, key=sorted)).items() if s}
    taken = miner.select(first, opt.cost.event * len(events))
    return patterns_of(miner, taken, set(folded.by_set), cands, lambda i: events[i][2]), first


def overall_ratio(n_events: int, patterns: Sequence[Pattern], cost: UnitCost = UNITS) -> float:
    """Units of the stream over those of its description after all selections."""
    return cost.event * n_events / (cost.event * n_events - sum(p.score.saving for p in patterns)) if n_events else 1.0


def describe(events: Sequence[Event], opt: Options) -> dict:
    """The stream as its description: for each selected pattern its symbols and code, the template with the
    first anchor, the gaps that are off it (and times of day, for the calendar code) or all anchors, and the
    stamps of the other events; then the events that no pattern holds.  ``rebuild`` gives the events again."""
    patterns, _ = mine_events(events, opt)
    held: set[int] = set()
    coded = []
    for p in patterns:
        anchors = [o.anchor for o in p.occurrences]
        own: dict = {"symbols": p.symbols, "code": p.score.code, "n": p.score.n}
        if p.score.code == "frequency":
            own["anchors"] = anchors
        else:
            exact = p.score.code == "fine"
            gaps = fine_gaps(anchors, opt.fine_unit) if exact else coarse_gaps(anchors, opt.coarse)
            whole = all(b - a == g * opt.fine_unit for a, b, g in zip(anchors, anchors[1:], gaps, strict=False)) if exact else opt.coarse == "day"
            mu = p.score.mu
            own |= {"first": anchors[0], "mu": mu, "off": {i: g for i, g in enumerate(gaps) if g != mu[i % len(mu)]}}
            if exact and not whole:  # gaps were rounded: what rounding took away goes along
                own["rounding"] = [b - a - g * opt.fine_unit for a, b, g in zip(anchors, anchors[1:], gaps, strict=False)]
            if not exact:
                own["times"] = [a % DAY for a in anchors] if whole else anchors
        own["offsets"] = [tuple(events[i][0] - o.anchor for i in o.events) for o in p.occurrences]
        own["eids"] = [tuple(events[i][1] for i in o.events) for o in p.occurrences]
        held.update(i for o in p.occurrences for i in o.events)
        coded.append(own)
    return {"patterns": coded, "rest": [e for i, e in enumerate(events) if i not in held], "unit": opt.fine_unit}


def rebuild(description: dict) -> list[Event]:
    """The events of a description, in (tick, eid) order."""
    out = list(description["rest"])
    for p in description["patterns"]:
        if p["code"] == "frequency":
            anchors = p["anchors"]
        else:
            gaps = [p["off"].get(i, p["mu"][i % len(p["mu"])]) for i in range(p["n"] - 1)]
            if p["code"] == "fine":
                rounding, anchors = p.get("rounding", [0] * len(gaps)), [p["first"]]
                for g, r in zip(gaps, rounding, strict=True):
                    anchors.append(anchors[-1] + g * description["unit"] + r)
            elif p["times"] and p["times"][0] >= DAY:
                anchors = p["times"]
            else:
                day, anchors = p["first"] // DAY, []
                for g, time in zip([0, *gaps], p["times"], strict=True):
                    day += g
                    anchors.append(day * DAY + time)
        for anchor, offsets, eids in zip(anchors, p["offsets"], p["eids"], strict=True):
            out += [(anchor + d, e, s) for d, e, s in zip(offsets, eids, p["symbols"], strict=True)]
    return sorted(out)
