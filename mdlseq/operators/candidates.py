"""Steps 2, 3 and 5b: candidates are the closed symbol sets of the windows, and remainders after a selection.

A set is an intersection of windows exactly if no larger set is in the same windows; so the sets that the
intersections of all windows give are the closed ones, and every set that is left out has the very same
windows as a larger one.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from mdlseq.operators import windows
from mdlseq.plans.lineage import settled


def initial_candidates(ep: DataFrame, key: str = "seq_key") -> DataFrame:
    """(key, symbols, n_ep): the different window sets."""
    return ep.groupBy(key, "symbols").agg(F.count(F.lit(1)).alias("n_ep"))


def _subset(a: Column, b: Column) -> Column:
    return F.size(F.array_except(a, b)) == 0


def intersection_closure(sets: DataFrame, key: str = "seq_key") -> DataFrame:
    """(key, symbols): all intersections of the sets of a key that are not empty.

    Each round intersects what the last one found with the window sets that share a symbol, and keeps what
    is new.  A new set is smaller than the one it came from, so there are at most as many rounds as the
    largest set has symbols.
    """
    base = sets.select(key, "symbols").distinct()
    known = frontier = base
    by_symbol = base.select(key, F.col("symbols").alias("other"), F.explode("symbols").alias("s"))
    while True:
        met = frontier.select(key, "symbols", F.explode("symbols").alias("s")).join(by_symbol, [key, "s"])
        found = met.select(key, F.array_sort(F.array_intersect("symbols", "other")).alias("symbols")).distinct()
        frontier = settled(found.join(known, [key, "symbols"], "left_anti"))
        if frontier.isEmpty():
            return known
        known = settled(known.union(frontier))


def closure_by_mask(sets: DataFrame, alphabet: list[str], key: str = "seq_key") -> DataFrame:
    """(key, mask, n_ep): closed sets over a small alphabet.  Every subset of the alphabet is tested: it is
    closed if it is the bit-and of the window sets that hold it; ``n_ep`` counts those windows."""
    if len(alphabet) > 16:
        raise ValueError("take closed_candidates, which goes on with arrays beyond 16 symbols")
    tested = sets.groupBy(key, "mask").agg(F.count(F.lit(1)).alias("n")).withColumn("x", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(2 ** len(alphabet) - 1).cast("long"))))
    held = tested.where(F.col("mask").bitwiseAND(F.col("x")) == F.col("x"))
    closed = held.groupBy(key, "x").agg(F.bit_and("mask").alias("meet"), F.sum("n").alias("n_ep"))
    return closed.where("meet = x").select(key, F.col("x").alias("mask"), "n_ep")


def closed_candidates(ev: DataFrame, span: int, key: str = "seq_key") -> DataFrame:
    """(key, symbols, n_ep): the closed candidates of the windows of ``span``, by masks over up to 16 symbols
    and by arrays beyond."""
    letters = windows.small_alphabet(ev, 16)
    if letters is None:
        ep = settled(windows.episode_sets(ev, span, None, windows.small_alphabet(ev)))
        return supports(intersection_closure(ep, key), ep, key)
    out = closure_by_mask(windows.symbol_masks(ev, span, letters), letters, key)
    held = F.filter(F.array(*[F.when(F.col("mask").bitwiseAND(F.lit(1 << i)) != 0, s) for i, s in enumerate(letters)]), lambda s: s.isNotNull())
    return out.select(key, held.alias("symbols"), "n_ep")


def supports(cands: DataFrame, ep: DataFrame, key: str = "seq_key") -> DataFrame:
    """(key, symbols, n_ep): in how many windows each candidate is; counted over the different window sets."""
    return counted_in(cands, initial_candidates(ep, key), key)


def counted_in(cands: DataFrame, sets: DataFrame, key: str = "seq_key") -> DataFrame:
    """The same over window sets that are counted already: (key, symbols, n_ep).  A candidate meets the sets
    that have its first symbol."""
    sets = sets.select(key, F.col("symbols").alias("inside"), "n_ep", F.explode("symbols").alias("s"))
    held = cands.select(key, "symbols", F.get("symbols", 0).alias("s")).join(sets, [key, "s"]).where(_subset(F.col("symbols"), F.col("inside")))
    return held.groupBy(key, "symbols").agg(F.sum("n_ep").alias("n_ep"))


def extend_closure(known: DataFrame, new_sets: DataFrame, key: str = "seq_key") -> DataFrame:
    """The closure after new window sets: the known candidates, the new sets, their closure among
    themselves, and the intersections of both."""
    fresh = intersection_closure(new_sets, key)
    met = known.withColumn("s", F.explode("symbols")).join(fresh.select(key, F.col("symbols").alias("other"), F.explode("symbols").alias("s")), [key, "s"])
    met = met.select(key, F.array_sort(F.array_intersect("symbols", "other")).alias("symbols"))
    return known.select(key, "symbols").union(fresh).union(met).distinct()


def difference_candidates(selected: DataFrame, remaining: DataFrame, key: str = "seq_key", source: str = "remaining") -> DataFrame:
    """(key, symbols): what is left of each candidate that properly holds the selected set, without known ones.
    ``source`` says of which: of all ``remaining`` candidates, or, with ``maximal``, only of those among them
    that are window sets themselves (column ``origin``)."""
    over = remaining if source == "remaining" else remaining.where("origin = 'maximal'")
    chosen = selected.select(key, F.col("symbols").alias("chosen"), F.get("symbols", 0).alias("s"))
    met = over.select(key, "symbols", F.explode("symbols").alias("s")).join(chosen, [key, "s"])
    held = met.where(_subset(F.col("chosen"), F.col("symbols")) & (F.size("symbols") > F.size("chosen")))
    return held.select(key, F.array_sort(F.array_except("symbols", "chosen")).alias("symbols")).distinct().join(remaining, [key, "symbols"], "left_anti")


def redundant_candidates(cands: DataFrame, ep: DataFrame, key: str = "seq_key") -> DataFrame:
    """Candidates with a proper superset of the same windows; empty for a closure.  Only sets of equal support
    with a symbol in common are compared."""
    counted = settled(supports(cands, ep, key))
    larger = counted.select(key, "n_ep", F.col("symbols").alias("larger"), F.explode("symbols").alias("s"))
    met = counted.withColumn("s", F.get("symbols", 0)).join(larger, [key, "n_ep", "s"]).where((F.size("larger") > F.size("symbols")) & _subset(F.col("symbols"), F.col("larger")))
    return met.select(key, "symbols").distinct()


def candidate_trace(sets: list[list[str]]) -> list[tuple[int, int, int]]:
    """(windows so far, candidates, of them new) as windows arrive one by one: a report for small inputs."""
    known: set[frozenset] = set()
    out = []
    for n, own in enumerate(map(frozenset, sets), 1):
        fresh = ({own} | {own & c for c in known if own & c}) - known
        known |= fresh
        out.append((n, len(known), len(fresh)))
    return out


def closed_by_fpgrowth(ep: DataFrame, min_count: int = 1, key: str = "seq_key") -> DataFrame:
    """(key, symbols, n_ep): the closed sets of all keys pooled (key ``all``) that are in at least ``min_count``
    windows, by the library's pattern growth and a filter: a frequent set is closed if no frequent set one
    symbol larger has its count."""
    from pyspark.ml.fpm import FPGrowth

    baskets = settled(ep.select(F.col("symbols").alias("items")))
    total = baskets.count()
    if not total:
        return ep.select(F.lit("all").alias(key), "symbols", F.lit(0).cast("long").alias("n_ep")).limit(0)
    found = FPGrowth(itemsCol="items", minSupport=(min_count - 0.5) / total).fit(baskets).freqItemsets
    found = settled(found.select(F.array_sort("items").alias("symbols"), F.col("freq").alias("n_ep")))
    parts = F.transform("symbols", lambda s: F.array_remove(F.col("symbols"), s))
    covered = found.where(F.size("symbols") > 1).select(F.explode(parts).alias("symbols"), "n_ep").distinct()
    return found.join(covered, ["symbols", "n_ep"], "left_anti").select(F.lit("all").alias(key), "symbols", "n_ep")


def powerset_candidates(ep: DataFrame, max_len: int = 24, key: str = "seq_key") -> DataFrame:
    """(key, symbols, n_ep): all subsets of all window sets, the choice that grows as two to the length.  Sets
    of more than ``max_len`` symbols cannot be taken apart this way: the job fails there and drops nothing."""
    sets = initial_candidates(ep, key)
    size = F.size("symbols")
    sets = sets.withColumn("symbols", F.when(size <= max_len, F.col("symbols")).otherwise(F.raise_error(F.lit(f"a window has more than {max_len} symbols; take intersection_closure"))))
    masks = sets.withColumn("m", F.explode(F.expr("sequence(1, shiftleft(1, size(symbols)) - 1)")))
    chosen = F.expr("filter(symbols, (s, i) -> bit_get(m, i) = 1)")
    return masks.select(key, chosen.alias("symbols"), "n_ep").groupBy(key, "symbols").agg(F.sum("n_ep").alias("n_ep"))


def apriori(ep: DataFrame, min_support: int, key: str = "seq_key") -> DataFrame:
    """(key, symbols, n_ep): sets in at least ``min_support`` windows, grown from smaller ones.  Two sets of
    one length with a common beginning make a longer one; it is counted if all its parts are frequent."""
    sets = initial_candidates(ep, key).withColumnRenamed("symbols", "inside")
    single = sets.select(key, F.explode("inside").alias("s"), "n_ep")
    level = settled(single.groupBy(key, F.array("s").alias("symbols")).agg(F.sum("n_ep").alias("n_ep")).where(F.col("n_ep") >= min_support))
    found = level
    while not level.isEmpty():
        head = F.slice("symbols", 1, F.size("symbols") - 1)
        left = level.select(key, head.alias("head"), F.element_at("symbols", -1).alias("a"))
        right = level.select(key, head.alias("head"), F.element_at("symbols", -1).alias("b"))
        grown = left.join(right, [key, "head"]).where("a < b").select(key, F.concat("head", F.array("a", "b")).alias("symbols"))
        parts = grown.withColumn("part", F.explode(F.transform("symbols", lambda s: F.array_remove(F.col("symbols"), s))))
        missing = parts.join(level.select(key, F.col("symbols").alias("part")), [key, "part"], "left_anti").select(key, "symbols").distinct()
        grown = grown.join(missing, [key, "symbols"], "left_anti")
        held = grown.withColumn("s", F.get("symbols", 0)).join(sets.withColumn("s", F.explode("inside")), [key, "s"]).where(_subset(F.col("symbols"), F.col("inside")))
        level = settled(held.groupBy(key, "symbols").agg(F.sum("n_ep").alias("n_ep")).where(F.col("n_ep") >= min_support))
        found = found.union(level)
    return found


def candidate_costs(ep: DataFrame, min_support: int = 2) -> DataFrame:
    """(method, candidates): how many sets each way of making candidates gives."""
    ways = {"maximal": initial_candidates(ep), "closed": intersection_closure(ep), "power_set": powerset_candidates(ep), "apriori": apriori(ep, min_support)}
    counts = [d.agg(F.count(F.lit(1)).alias("candidates")).select(F.lit(m).alias("method"), "candidates") for m, d in ways.items()]
    out = counts[0]
    for c in counts[1:]:
        out = out.union(c)
    return out
