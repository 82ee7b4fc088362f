"""The three description lengths of a pattern, as column expressions and as plain numbers.

An event is worth three units: symbol, date and time of day.  A pattern's code is a header, its symbols, and
what tells where its occurrences are: all stamps (frequency), or a template of gaps with the mistakes in it,
by the clock (fine) or by the calendar with the time of day of each later start (coarse).
"""

from __future__ import annotations

import math
from dataclasses import dataclass


@dataclass(frozen=True)
class UnitCost:
    """Units of each piece; the defaults give 29, 35 and 33 of 42 for seven occurrences of a pair with a
    template of three gaps."""

    symbol: int = 1
    date: int = 1
    time: int = 1
    header: int = 3
    entry: int = 2
    counters: int = 2
    miss: int = 1

    @classmethod
    def in_bits(cls, symbols: int, days: int, events: int) -> UnitCost:
        """Whole bits instead of units: a symbol of an alphabet, a day of the stream, a microsecond of a day, a
        count of events."""
        bits = lambda n: max(1, math.ceil(math.log2(max(2, n))))
        count = bits(events + 1)
        return cls(symbol=bits(symbols), date=bits(days), time=bits(86_400_000_000), header=2 + 2 * count, entry=2 + bits(24 * days), counters=2 * count, miss=count)

    @property
    def event(self) -> int:
        return self.symbol + self.date + self.time

    @property
    def stamp(self) -> int:
        return self.date + self.time


UNITS = UnitCost()


def raw_units(n, length, cost: UnitCost = UNITS):
    return n * length * cost.event


def frequency_units(n, length, cost: UnitCost = UNITS):
    return n * length * cost.stamp + length * cost.symbol + cost.header


def fine_units(n, length, m, k, q, cost: UnitCost = UNITS):
    others = (n * length - n + q) * cost.stamp
    return others + k * (cost.miss + cost.stamp) + m * cost.entry + length * cost.symbol + (cost.header + cost.counters + cost.stamp)


def coarse_units(n, length, m, k, q, cost: UnitCost = UNITS):
    return fine_units(n, length, m, k, q, cost) + (n - 1) * cost.time - k * cost.time
