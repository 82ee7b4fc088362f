"""The miner in SQL: table functions over sequences, an aggregate for periods, and a report of a plan's costs."""

from __future__ import annotations

import re
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from mdlseq.functions import single
from mdlseq.functions.single import HOUR, Options
from mdlseq.operators.mining import INTERESTING, pattern_rows


@udtf(returnType=INTERESTING)
class MinePatterns:
    """``SELECT * FROM mine_patterns(TABLE(ev) PARTITION BY seq_key ORDER BY (tick, eid), span)``: a whole run for
    each key of a table with seq_key, eid, symbol and tick."""

    def __init__(self):
        self.key, self.events, self.span = None, [], None

    def eval(self, row, span: int):
        self.key, self.span = row["seq_key"], span
        self.events.append((row["tick"], row["eid"], row["symbol"]))

    def terminate(self):
        if self.events:
            opt = Options(span=self.span)
            yield from pattern_rows(self.key, opt.cost.event * len(self.events), single.mine_events(self.events, opt)[0], opt)


@udtf(returnType="seq_key string, first_pos long, last_pos long, start_tick long, stop_tick long, symbols string")
class WindowsOf:
    """The maximal windows of each key, like ``mine_patterns``; the open window is all that is remembered."""

    def __init__(self):
        self.key, self.held, self.n, self.span = None, [], 0, None

    def _row(self):
        return self.key, self.n - len(self.held) + 1, self.n, self.held[0][0], self.held[-1][0], ",".join(sorted({s for _, s in self.held}))

    def eval(self, row, span: int):
        self.key, keep = row["seq_key"], 0
        while keep < len(self.held) and self.held[keep][0] < row["tick"] - span:
            keep += 1
        if keep:
            yield self._row()
            self.held = self.held[keep:]
        self.n += 1
        self.held.append((row["tick"], row["symbol"]))

    def terminate(self):
        if self.held:
            yield self._row()


@udtf(returnType="symbols string")
class PowerSet:
    """All parts of a set of names joined by commas, the empty one left out."""

    def eval(self, names: str):
        own = names.split(",")
        for mask in range(1, 1 << len(own)):
            yield (",".join(s for i, s in enumerate(own) if mask >> i & 1),)


@pandas_udf(T.IntegerType())
def best_period(gaps: pd.Series) -> int:
    """Aggregate: the period of the gaps (as numbered strings ``place:gap``, in any order); 0 where there is none."""
    placed = sorted((int(a), int(b)) for a, b in (g.split(":") for g in gaps))
    found = single.periods([g for _, g in placed], Options(fine_unit=HOUR))
    return found[0] if found else 0


def register(spark: SparkSession) -> None:
    """Makes ``mine_patterns``, ``windows_of``, ``power_set`` and ``best_period`` known to the session's SQL."""
    for name, function in (("mine_patterns", MinePatterns), ("windows_of", WindowsOf), ("power_set", PowerSet)):
        spark.udtf.register(name, function)
    spark.udf.register("best_period", best_period)


_OPERATOR = re.compile(r"^[\s:+\-|*()0-9]*([A-Z][A-Za-z]+)")


def operators_of(df: DataFrame) -> dict[str, int]:
    """How often each physical operator stands in the plan of ``df``; nothing runs."""
    counts: dict[str, int] = {}
    for line in df._jdf.queryExecution().sparkPlan().toString().splitlines():
        met = _OPERATOR.match(line)
        if met:
            counts[met[1]] = counts.get(met[1], 0) + 1
    return counts


def shuffled_bytes(spark: SparkSession) -> int:
    """Bytes that the session's executors have written to shuffles so far; take it before and after a run."""
    found = spark.sparkContext._jsc.sc().statusStore().executorList(False)
    return sum(found.apply(i).totalShuffleWrite() for i in range(found.size()))


def cost_report(df: DataFrame) -> dict:
    """Runs ``df`` to nowhere: rows out, exchanges in the plan, bytes shuffled."""
    from pyspark.sql import Observation
    from pyspark.sql import functions as F

    seen, before = Observation(), shuffled_bytes(df.sparkSession)
    df.observe(seen, F.count(F.lit(1)).alias("rows")).write.format("noop").mode("overwrite").save()
    plan = operators_of(df)
    return {"rows": seen.get["rows"], "exchanges": sum(n for k, n in plan.items() if "Exchange" in k), "shuffled_bytes": shuffled_bytes(df.sparkSession) - before, "operators": plan}


def decoded(ev: DataFrame, opt: Options) -> DataFrame:
    """(seq_key, eid, symbol, tick): every key's events described by the mined patterns and rebuilt from that
    description alone."""
    from mdlseq.operators.mining import whole_keys

    def of_partition(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for own in whole_keys(frames):
            rows = []
            for frame in own:
                events = list(zip(frame["tick"].tolist(), frame["eid"].tolist(), frame["symbol"].tolist(), strict=True))
                rows += [(frame["seq_key"].iloc[0], e, s, t) for t, e, s in single.rebuild(single.describe(events, opt))]
            yield pd.DataFrame(rows, columns=["seq_key", "eid", "symbol", "tick"])

    rows = ev.select("seq_key", "eid", "symbol", "tick").repartition("seq_key").sortWithinPartitions("seq_key", "tick", "eid")
    return rows.mapInPandas(of_partition, "seq_key string, eid long, symbol string, tick long")
