"""The miner for many keys at once, in arrays: the number, lengths and savings of the patterns that one run for
each key and each window size selects.  It makes the choices of ``single.mine_events`` and is for sweeps, which
want totals of many runs over the same events and none of their occurrences."""

from __future__ import annotations

import heapq
from collections.abc import Iterator, Sequence
from dataclasses import replace

import numpy as np

from mdlseq.functions import single
from mdlseq.functions.codes import coarse_units, fine_units, frequency_units, raw_units
from mdlseq.functions.single import DAY, Options

#: Symbols of one key that fit a bit set.
WIDEST = 62
_ROWS = 3_000_000


def together(options: Sequence[Options]) -> bool:
    """Whether one pass can make all these runs: they differ in their windows alone and use no variant of the choice."""
    first = replace(options[0], span=None, cap=None)
    plain = first.occurrences == "disjoint" and first.overlap == "reject" and first.scope == "stream" and first.period_by == "autocorrelation" and not first.refine
    return plain and first.min_saving is not None and "frequency" in first.codes and all(replace(o, span=None, cap=None) == first for o in options)


def calendar_numbers(ticks: np.ndarray, unit: str) -> np.ndarray:
    days = ticks // DAY
    if unit in ("day", "week"):
        return days if unit == "day" else (days + 3) // 7
    return days.astype("M8[D]").astype("M8[M]" if unit == "month" else "M8[Y]").astype(np.int64)


def best_lags(gaps: np.ndarray, sizes: np.ndarray, max_lag: int, min_cycles: int) -> np.ndarray:
    """The period of each of many rows of gaps, which lie one after another; 0 where they are too few."""
    ends = np.cumsum(sizes)
    out = np.zeros(len(sizes), dtype=np.int64)
    able = np.flatnonzero(sizes >= max(1, min_cycles))
    able = able[np.argsort(sizes[able], kind="stable")]
    at = 0
    while at < len(able):
        least = int(sizes[able[at]])
        stop = int(np.searchsorted(sizes[able], least + least // 4, side="right"))
        rows = able[at : min(stop, at + max(1, 1_000_000 // (least + least // 4)))]
        at += len(rows)
        m = sizes[rows]
        cols = np.arange(int(m[-1]))
        held = cols[None, :] < m[:, None]
        own = np.where(held, gaps[np.minimum((ends[rows] - m)[:, None] + cols[None, :], len(gaps) - 1)], 0)
        same = (~held | (own == own[:, :1])).all(axis=1)
        off = np.where(held, own - (own.sum(axis=1) / m)[:, None], 0.0)
        lags = np.minimum(max_lag, m // min_cycles)
        score = np.full((len(rows), max(1, int(lags.max()))), -np.inf)
        with np.errstate(divide="ignore", invalid="ignore"):
            var = np.einsum("ij,ij->i", off, off) / m
            for p in range(1, int(lags.max()) + 1):
                r = np.einsum("ij,ij->i", off[:, :-p], off[:, p:]) / (m - p) / var
                score[:, p - 1] = np.where(p <= lags, r, -np.inf)
        best = np.argmax(score >= score.max(axis=1, keepdims=True) - 1e-9, axis=1) + 1
        out[rows] = np.where(same, 1, np.where(lags > 0, best, 0))
    return out


def templates(gaps: np.ndarray, sizes: np.ndarray, periods: np.ndarray, tolerance: int) -> tuple[np.ndarray, np.ndarray]:
    """(mistakes, zeros in the template) of each row of gaps: the most frequent gap of each phase, the smallest of
    equally frequent ones."""
    row = np.repeat(np.arange(len(sizes)), sizes)
    before = np.cumsum(periods) - periods
    slot = before[row] + (np.arange(len(gaps)) - np.repeat(np.cumsum(sizes) - sizes, sizes)) % periods[row]
    order = np.lexsort((gaps, slot))
    s, g = slot[order], gaps[order]
    first = np.flatnonzero(np.concatenate([[True], (s[1:] != s[:-1]) | (g[1:] != g[:-1])]))
    often = np.diff(np.append(first, len(g)))
    lead = np.lexsort((g[first], -often, s[first]))
    lead = lead[np.concatenate([[True], s[first][lead][1:] != s[first][lead][:-1]])]
    mu = g[first][lead]  # every phase has a gap, so slots have no holes
    missed = np.abs(gaps - mu[slot]) > tolerance
    return np.bincount(row[missed], minlength=len(sizes)), np.bincount(np.repeat(np.arange(len(sizes)), periods)[mu == 0], minlength=len(sizes))


class Runs:
    """One run for each of ``options`` and each key.  Events lie in (key, tick, eid) order, ``starts`` is where
    the keys begin, ``symbols`` are numbers in the order of the names, counted from 0 in each key."""

    def __init__(self, ticks: np.ndarray, symbols: np.ndarray, starts: np.ndarray, options: Sequence[Options]):
        self.opt, self.ticks, self.symbols, self.n_keys = options[0], ticks, symbols, len(starts)
        n, self.width = len(ticks), int(symbols.max()) + 1
        sizes = np.diff(np.append(starts, n))
        key, begin, end = (np.repeat(x, sizes) for x in (np.arange(len(starts)), starts, starts + sizes))
        self.counts = np.bincount(symbols * len(starts) + key, minlength=self.width * len(starts)).reshape(self.width, -1)
        self.after = []  # the next event of each symbol, from each event on
        for s in range(self.width):
            at = np.where(symbols == s, np.arange(n), n)
            at = np.minimum.accumulate(at[::-1])[::-1]
            self.after.append(np.where(at < end, at, n))
        firsts, lasts, masks, runs = [], [], [], []
        for number, opt in enumerate(options):
            left = begin
            if opt.cap is not None:
                left = np.maximum(left, np.arange(n) - opt.cap + 1)
            if opt.span is not None:
                held = [np.searchsorted(ticks[a : a + m], ticks[a : a + m] - opt.span) + a for a, m in zip(starts.tolist(), sizes.tolist(), strict=True)]
                left = np.maximum(left, np.concatenate(held))
            at = np.flatnonzero(np.concatenate([[True], left[1:] != left[:-1]]))
            first, last = left[at], np.append(at[1:], n) - 1
            mask = np.zeros(len(first), dtype=np.int64)
            for s in range(self.width):
                mask |= (self.after[s][first] <= last).astype(np.int64) << s
            firsts.append(first)
            lasts.append(last)
            masks.append(mask)
            runs.append(number * len(starts) + key[first])
        self.first, self.mask, self.run = np.concatenate(firsts), np.concatenate(masks), np.concatenate(runs)
        edges = np.searchsorted(self.run, np.arange(len(options) * len(starts) + 1))
        self.begin, self.windows = edges[:-1], np.diff(edges)
        self.marked = np.zeros((len(options), n + 1), dtype=bool)
        self.bits: dict[int, tuple[int, ...]] = {}

    def closed(self) -> tuple[np.ndarray, np.ndarray]:
        """(run, bit set) of the first candidates; runs of a single window have no pattern that saves."""
        many = (self.windows > 1)[self.run]
        run, mask = self.run[many], self.mask[many]
        order = np.lexsort((mask, run))
        run, mask = run[order], mask[order]
        fresh = np.concatenate([[True], (run[1:] != run[:-1]) | (mask[1:] != mask[:-1])]) if len(run) else np.zeros(0, dtype=bool)
        run, mask = run[fresh], mask[fresh]
        cuts = np.flatnonzero(np.concatenate([[True], run[1:] != run[:-1]])) if len(run) else np.zeros(0, dtype=np.int64)
        sets, own, made, known = mask.tolist(), [], [], {}
        for a, b in zip(cuts.tolist(), [*cuts.tolist()[1:], len(sets)], strict=False):
            windows = tuple(sets[a:b])
            if (found := known.get(windows)) is None:
                found = set()
                for s in windows:
                    found |= {s} | {s & c for c in found if s & c}
                known[windows] = found = list(found)
            made += found
            own.append(len(found))
        return np.repeat(run[cuts], own), np.array(made, dtype=np.int64)

    def most(self, run: np.ndarray, mask: np.ndarray) -> np.ndarray:
        """No candidate saves more than this, as no symbol of it is more frequent."""
        n = self.windows[run]
        for s in range(self.width):
            n = np.where(mask >> s & 1, np.minimum(n, self.counts[s][run % self.n_keys]), n)
        return self._bound(n, np.bitwise_count(mask).astype(np.int64), 0)

    def _bound(self, n, length, q):
        cost = self.opt.cost
        return raw_units(n, length, cost) - np.minimum(frequency_units(n, length, cost), fine_units(n, length, 1, 0, q, cost))

    def scored(self, run: np.ndarray, mask: np.ndarray) -> Iterator[tuple[int, int, np.ndarray]]:
        """(saving, number of occurrences, first places of their windows) of candidates, in their order."""
        at, sizes = 0, np.cumsum(self.windows[run])
        while at < len(run):
            stop = max(at + 1, int(np.searchsorted(sizes, (sizes[at - 1] if at else 0) + _ROWS)))
            saving, n, places = self._scored(run[at:stop], mask[at:stop])
            ends = np.cumsum(n).tolist()
            yield from ((s, m, places[e - m : e]) for s, m, e in zip(saving.tolist(), n.tolist(), ends, strict=True))
            at = stop

    def _scored(self, run: np.ndarray, mask: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        sizes, total = self.windows[run], len(self.ticks) + 1
        own = np.repeat(np.arange(len(run)), sizes)
        window = np.arange(len(own)) + np.repeat(self.begin[run] - (np.cumsum(sizes) - sizes), sizes)
        want = mask[own]
        held = np.flatnonzero((self.mask[window] & want) == want)
        own, place, want = own[held], self.first[window[held]], want[held]
        last = place.copy()
        for s in range(self.width):
            has = np.flatnonzero(want >> s & 1)
            last[has] = np.maximum(last[has], self.after[s][place[has]])
        # The next occurrence that shares no event is in the first window that begins after all events of this one.
        code = own * total + place
        follow = np.searchsorted(code, own * total + last, side="right")
        picked, now = np.zeros(len(own), dtype=bool), np.searchsorted(own, np.arange(len(run)))
        while len(now):
            picked[now] = True
            then = follow[now]
            inside = then < len(own)
            now, then = now[inside], then[inside]
            now = then[own[then] == own[now]]
        rows = np.flatnonzero(picked)
        own, place, want = own[rows], place[rows], want[rows]
        n, length = np.bincount(own, minlength=len(run)), np.bitwise_count(mask).astype(np.int64)
        if self.opt.anchor == "episode":
            anchors, q = self.ticks[place], np.bincount(own[(want >> self.symbols[place] & 1) == 0], minlength=len(run))
        else:
            lead, q = np.full(len(place), total), np.zeros(len(run), dtype=np.int64)
            for s in range(self.width):
                has = np.flatnonzero(want >> s & 1)
                lead[has] = np.minimum(lead[has], self.after[s][place[has]])
            anchors = self.ticks[lead]
        return self._savings(n, length, q, own, anchors), n, place

    def _savings(self, n, length, q, own, anchors) -> np.ndarray:
        opt = self.opt
        raw = raw_units(n, length, opt.cost)
        best = raw - frequency_units(n, length, opt.cost)
        for code in opt.codes:
            if code == "frequency" or (code == "coarse" and opt.coarse is None):
                continue
            units = fine_units if code == "fine" else coarse_units
            good = (self._bound(n, length, q) >= opt.min_saving) & (raw - fine_units(n, length, 1, 0, q, opt.cost) > best) & (n > opt.min_cycles)
            keep = good[own]
            o, t = own[keep], anchors[keep]
            if code == "coarse":
                t = calendar_numbers(t, opt.coarse)
            inner = o[1:] == o[:-1]
            gaps = np.diff(t)[inner]
            if code == "fine":
                gaps = (2 * gaps + opt.fine_unit) // (2 * opt.fine_unit)
            which = np.flatnonzero(good)
            m = n[which] - 1
            if not len(which):
                continue
            p = best_lags(gaps, m, opt.max_lag, opt.min_cycles)
            with_p = (p > 0) & (raw[which] - fine_units(n[which], length[which], p, 0, q[which], opt.cost) > best[which])
            gaps, which, m, p = gaps[np.repeat(with_p, m)], which[with_p], m[with_p], p[with_p]
            if not len(which):
                continue
            k, zeros = templates(gaps, m, p, opt.tolerance)
            share = zeros / p
            bad = share == 1
            if code == "coarse" and opt.max_zero_share is not None:
                bad |= share > opt.max_zero_share
            saving = raw[which] - units(n[which], length[which], p, k, q[which], opt.cost)
            best[which] = np.where(bad, best[which], np.maximum(best[which], saving))
        return best

    def _choice(self, run: int, names: list[int], first: list[tuple[int, int, np.ndarray]], idle: list[int], out: list):
        """The greedy choice of one run; yields remainders that it wants scored, takes (set, its score) for each."""
        opt, marked, open_ = self.opt, self.marked[run // self.n_keys], set(names) | set(idle)
        seen, used, heap, facts = set(open_), 0, [], {}

        def push(name: int, fact: tuple[int, int, np.ndarray]) -> None:
            if fact[0] >= opt.min_saving:
                facts[name] = fact[2]
                if (bits := self.bits.get(name)) is None:
                    self.bits[name] = bits = tuple(i for i in range(name.bit_length()) if name >> i & 1)
                heapq.heappush(heap, (-fact[0], -len(bits), -fact[1], bits, name))

        for name, fact in zip(names, first, strict=True):
            push(name, fact)
        while heap:
            lost, *_, bits, best = heapq.heappop(heap)
            open_.discard(best)
            places = facts.pop(best)
            if used & best and any(marked[self.after[s][places]].any() for s in bits if used >> s & 1):
                continue
            own = [self.after[s][places] for s in bits]
            out.append((run, len(bits), -lost))
            used |= best
            for e in own:
                marked[e] = True
            if opt.remainders:
                fresh = {c ^ best for c in open_ if c & best == best} - seen
                if fresh:
                    seen |= fresh
                    fresh = [c for c in fresh if c.bit_count() >= opt.min_len]
                    open_.update(fresh)
                    for name, fact in (yield fresh):
                        push(name, fact)

    def chosen(self) -> list[tuple[int, int, int]]:
        """(run, length, saving) of every selected pattern."""
        run, mask = self.closed()
        long = np.bitwise_count(mask) >= self.opt.min_len
        run, mask = run[long], mask[long]
        able = self.most(run, mask) >= self.opt.min_saving
        facts, out, waiting = self.scored(run[able], mask[able]), [], []
        cuts = np.searchsorted(run, np.unique(run[able]))
        stops = np.searchsorted(run, np.unique(run[able]), side="right")
        sets, can, runs = mask.tolist(), able.tolist(), run.tolist()

        def step(r: int, choice, answer) -> None:
            try:
                waiting.append((r, choice, choice.send(answer)))
            except StopIteration:
                pass

        for a, b in zip(cuts.tolist(), stops.tolist(), strict=True):
            names = [sets[i] for i in range(a, b) if can[i]]
            first = [next(facts) for _ in names]
            step(runs[a], self._choice(runs[a], names, first, [sets[i] for i in range(a, b) if not can[i]], out), None)
        while waiting:
            asked, waiting = waiting, []
            run = np.repeat(np.array([r for r, _, _ in asked], dtype=np.int64), [len(f) for _, _, f in asked])
            mask = np.array([c for _, _, f in asked for c in f], dtype=np.int64)
            able = self.most(run, mask) >= self.opt.min_saving
            facts, can = self.scored(run[able], mask[able]), iter(able.tolist())
            for r, choice, fresh in asked:
                step(r, choice, [(c, next(facts)) for c in fresh if next(can)])
        return out


def totals(ticks: np.ndarray, names: np.ndarray, starts: np.ndarray, options: Sequence[Options]) -> np.ndarray:
    """For each of ``options`` (patterns, sum of their lengths, sum of their savings) over all keys; ``names``
    are numbers in the order of the symbols' names."""
    out = np.zeros((len(options), 3), dtype=np.int64)
    if not len(ticks):
        return out
    sizes = np.diff(np.append(starts, len(ticks)))
    key = np.repeat(np.arange(len(starts)), sizes)
    width = int(names.max()) + 1
    pairs, place = np.unique(key * width + names, return_inverse=True)
    head = np.searchsorted(pairs // width, np.arange(len(starts)))
    wide = np.diff(np.append(head, len(pairs))) > WIDEST
    symbols = place - head[key]
    for k in np.flatnonzero(wide):
        rows = slice(starts[k], starts[k] + sizes[k])
        events = list(zip(ticks[rows].tolist(), range(sizes[k]), [f"{s:010d}" for s in names[rows].tolist()], strict=True))
        for i, opt in enumerate(options):
            found, _ = single.mine_events(events, opt)
            out[i] += (len(found), sum(p.score.length for p in found), sum(p.score.saving for p in found))
    narrow = ~wide[key]
    if narrow.any():
        own = sizes[~wide]
        runs = Runs(ticks[narrow], symbols[narrow], np.cumsum(own) - own, options)
        for run, length, saving in runs.chosen():
            out[run // runs.n_keys] += (1, length, saving)
    return out

