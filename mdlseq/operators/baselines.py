"""Earlier, frequency-based ways to find sequences and episodes, to compare with."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from mdlseq.operators import candidates
from mdlseq.plans.lineage import settled

# --- sequences of item sets over transactions (cust, tid, day, items) ---


def _dealt(tx: DataFrame) -> DataFrame:
    """The transactions, all of a customer in one partition and in order, written once for all counts."""
    rows = tx.where("cust IS NOT NULL").select("cust", F.datediff("day", F.lit("1970-01-01")).alias("day"), "day", "tid", "items")
    rows = rows.toDF("cust", "day", "_date", "tid", "items").repartition("cust").sortWithinPartitions("cust", "_date", "tid")
    return settled(rows.drop("_date"))


def _whole_customers(batches: Iterator[pa.RecordBatch], rows: int = 50_000) -> Iterator[tuple[pa.Table, np.ndarray]]:
    """(transactions, first rows of the customers) in pieces of about ``rows`` rows, no customer in two of them."""
    parts, held = [], 0

    def piece(last: bool):
        nonlocal parts, held
        table = pa.Table.from_batches(parts).combine_chunks()
        cust = table["cust"]
        starts = np.concatenate([[0], np.nonzero(pc.not_equal(cust.slice(1), cust.slice(0, len(cust) - 1)).to_numpy())[0] + 1])
        end = len(cust) if last else int(starts[-1])
        parts = table.slice(end).to_batches()
        held = table.num_rows - end
        return table.slice(0, end), starts if last else starts[:-1]

    for batch in batches:
        if batch.num_rows:
            parts.append(batch)
            held += batch.num_rows
        if held >= rows:
            table, starts = piece(False)
            if len(starts):
                yield table, starts
    if held:
        yield piece(True)


def _flat(table: pa.Table) -> tuple[np.ndarray, pa.Array]:
    """(row, item) of every item in every transaction."""
    lists = table["items"].combine_chunks()
    lists = pa.concat_arrays(lists.chunks) if isinstance(lists, pa.ChunkedArray) else lists
    lengths = pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False)
    return np.repeat(np.arange(len(lists)), lengths), lists.flatten()


def _single_items(rows: DataFrame, min_support: int) -> list[tuple[str, int]]:
    """Items that enough customers have, with their number, in order."""

    def of_partition(batches):
        for table, starts in _whole_customers(batches):
            row, item = _flat(table)
            who = np.searchsorted(starts, row, side="right") - 1
            coded = item.dictionary_encode()
            code = pc.fill_null(coded.indices, -1).to_numpy(zero_copy_only=False).astype(np.int64)
            size = len(coded.dictionary) + 1
            found, n = np.unique(np.unique(who * size + code + 1) % size, return_counts=True)
            found, n = found[found > 0], n[found > 0]
            yield pa.RecordBatch.from_arrays([coded.dictionary.take(pa.array(found - 1)).cast(pa.string()), pa.array(n, pa.int64())], ["item", "n"])

    counts = rows.select("cust", "items").mapInArrow(of_partition, "item string, n long").groupBy("item").agg(F.sum("n").alias("n"))
    return sorted((r.item, r.n) for r in counts.where(F.col("n") >= min_support).collect())


def _extensions(rows: DataFrame, names: list[tuple[str, ...]], prefixes: list[tuple[int, ...]], gaps: tuple[int, int] | None = None) -> dict[tuple[int, ...], int]:
    """How many customers hold each of ``prefixes`` followed by each of ``names`` (item sets; a prefix holds
    their numbers); what no customer holds is left out.

    Every task goes through the prefixes as a tree, over arrays of many customers' transactions: a flag for each
    transaction that an occurrence can end in, and running sums of the flags, which say whether one lies in the
    stretch that the next element may follow.  Only counts leave a task, so nothing grows with the customers.
    """
    items = sorted({i for name in names for i in name})
    place = {i: k for k, i in enumerate(items)}
    wanted = [[place[i] for i in name] for name in names]
    prefixes, width = sorted(prefixes), -(-len(names) // 64) * 64

    def stretch(table: pa.Table, starts: np.ndarray, who: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        n = table.num_rows
        first, end = starts[who], np.append(starts[1:], n)[who]
        if gaps is None:
            fresh = np.ones(n, dtype=bool)
            for c in ("day", "tid"):
                v = table[c]
                same = pc.or_kleene(pc.equal(v.slice(1), v.slice(0, n - 1)), pc.and_(pc.is_null(v.slice(1)), pc.is_null(v.slice(0, n - 1))))
                fresh[1:] = (fresh[1:] if c == "tid" else False) | ~pc.fill_null(same, False).to_numpy(zero_copy_only=False)
            fresh[starts] = True
            return first, np.maximum.accumulate(np.where(fresh, np.arange(n), 0))
        day = table["day"]
        known = pc.is_valid(day).to_numpy()  # a day that is not known is near to none
        key = (who.astype(np.int64) << 40) + pc.fill_null(day.cast(pa.int64()), -(2**33)).to_numpy() + 2**34
        low, high = np.searchsorted(key, key - gaps[1]), np.searchsorted(key, key - gaps[0] - 1, side="right")
        low, high = np.maximum(low, first), np.minimum(high, end)
        return np.where(known, low, 0), np.where(known & (high > low), high, np.where(known, low, 0))

    def of_partition(batches):
        total = np.zeros((len(prefixes), len(names)), dtype=np.int64)
        for table, starts in _whole_customers(batches):
            n = table.num_rows
            who = np.repeat(np.arange(len(starts)), np.diff(np.append(starts, n)))
            row, item = _flat(table)
            code = pc.fill_null(pc.index_in(item, value_set=pa.array(items, item.type)), -1).to_numpy(zero_copy_only=False)
            has = np.zeros((n, len(items)), dtype=bool, order="F")
            has[row[code >= 0], code[code >= 0]] = True
            held = np.zeros((n, width), dtype=bool, order="F")
            for k, want in enumerate(wanted):
                held[:, k] = has[:, want].all(axis=1) if len(want) > 1 else has[:, want[0]]
            bits = np.ascontiguousarray(np.packbits(held, axis=1)).view(np.uint64)
            low, high = stretch(table, starts, who)
            reach, last = [np.ones(n, dtype=bool)], ()
            for k, prefix in enumerate(prefixes):
                same = 0
                while same < min(len(last), len(prefix)) and last[same] == prefix[same]:
                    same += 1
                reach, last = reach[: same + 1], prefix
                for name in prefix[same:]:
                    sums = np.concatenate([[0], np.cumsum(reach[-1] & held[:, name], dtype=np.int32)])
                    reach.append(sums[high] > sums[low])
                open_ = np.nonzero(reach[-1])[0]
                if len(open_):
                    own = who[open_]
                    cuts = np.concatenate([[0], np.nonzero(np.diff(own))[0] + 1])
                    met = np.ascontiguousarray(np.bitwise_or.reduceat(bits[open_], cuts, axis=0))
                    total[k] += np.unpackbits(met.view(np.uint8), axis=1).sum(axis=0, dtype=np.int64)[: len(names)]
        k, name = np.nonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(k, pa.int64()), pa.array(name, pa.int64()), pa.array(total[k, name], pa.int64())], ["k", "name", "n"])

    if not names or not prefixes:
        return {}
    counts = rows.mapInArrow(of_partition, "k long, name long, n long").groupBy("k", "name").agg(F.sum("n").alias("n"))
    return {(*prefixes[r.k], r.name): r.n for r in counts.collect()}


def _item_sets(rows: DataFrame, min_support: int, max_len: int | None) -> dict[tuple[str, ...], int]:
    """The large item sets of dealt transactions, with their support."""
    level = {(i,): n for i, n in _single_items(rows, min_support)}
    out, size = dict(level), 1
    while level and size != max_len:
        heads: dict[tuple[str, ...], list[str]] = {}
        for *head, last in sorted(level):
            heads.setdefault(tuple(head), []).append(last)
        names = [(*head, x, y) for head, ends in heads.items() for i, x in enumerate(ends) for y in ends[i + 1 :]]
        level = {names[k[0]]: n for k, n in _extensions(rows, names, [()]).items() if n >= min_support}
        out, size = out | level, size + 1
    return out


def large_itemsets(tx: DataFrame, min_support: int, max_len: int | None = None) -> DataFrame:
    """(items, support): item sets that at least ``min_support`` customers bought in one transaction."""
    return tx.sparkSession.createDataFrame([(list(k), n) for k, n in _item_sets(_dealt(tx), min_support, max_len).items()], "items array<string>, support long")


def _mapped(tx: DataFrame, large: DataFrame) -> DataFrame:
    """(cust, place, day, last_day, item): each transaction as the large item sets in it, named by their items."""
    place = F.dense_rank().over(Window.partitionBy("cust").orderBy("day", "tid", "last_day"))
    rows = tx.withColumn("place", place).select("cust", "place", "day", "last_day", "items", F.explode("items").alias("s"))
    met = rows.join(large.select(F.col("items").alias("want"), F.get("items", 0).alias("s")), "s").where(F.size(F.array_except("want", "items")) == 0)
    return met.select("cust", "place", "day", "last_day", F.array_join("want", "+").alias("item")).distinct()


def sequences_all(tx: DataFrame, min_support: int, max_len: int | None = None, max_items: int | None = None) -> DataFrame:
    """(seq, length, support): every frequent sequence, counted at every length until none is frequent."""
    return _sequences(tx, min_support, max_len, max_items, None)


def generalised_sequences(
    tx: DataFrame, min_support: int, min_gap: int, max_gap: int, window: int = 0, max_len: int | None = None, max_items: int | None = None, taxonomy: DataFrame | None = None
) -> DataFrame:
    """The same with more than ``min_gap`` and at most ``max_gap`` days between neighbours.  With a ``window``
    an element may come from several transactions of a customer that are at most so many days apart: it then
    reaches from its first to its last day, the largest gap counts from the start of an element to the end of
    the next, the smallest from the end to the start.  With a ``taxonomy`` items bring their ancestors, and no
    element holds an item beside its own ancestor."""
    up = None
    if taxonomy is not None:
        tx, up = with_taxonomy(tx, taxonomy), taxonomy_closure(taxonomy)
    return _sequences(tx, min_support, max_len, max_items, (min_gap, max_gap), window, up)


def slid(tx: DataFrame, window: int) -> DataFrame:
    """(cust, tid, day, last_day, items): the transactions, and all runs of them inside ``window`` days taken
    as one; a run is named by its first transaction and ends on ``last_day``."""
    days = F.datediff("day", F.lit("1970-01-01"))
    ahead = Window.partitionBy("cust").orderBy("_d").rangeBetween(0, window)
    rows = tx.withColumn("_d", days).withColumn("_all", F.collect_list(F.struct("_d", "day", "items")).over(ahead))
    ends = rows.select("cust", "tid", "day", "_all", F.explode(F.array_distinct(F.transform("_all", lambda t: t["day"]))).alias("last_day"))
    inside = F.filter("_all", lambda t: t["day"] <= F.col("last_day"))
    return ends.select("cust", "tid", "day", "last_day", F.array_sort(F.array_distinct(F.flatten(F.transform(inside, lambda t: t["items"])))).alias("items")).distinct()


def _sequences(tx: DataFrame, min_support: int, max_len: int | None, max_items: int | None, gaps: tuple[int, int] | None, window: int = 0, up: DataFrame | None = None) -> DataFrame:
    """Level by level.  Only the frequent sequences of each level come to the driver, and the next level is counted
    from the transactions again: the ends of all sequences in all customers would be many times the input."""
    if window:
        return _sliding_sequences(tx, min_support, max_len, max_items, gaps, window, up)
    rows = _dealt(tx)
    large = _item_sets(rows, min_support, max_items)
    if up is not None:
        above = {(r.child, r.ancestor) for r in up.collect()}
        large = {k: n for k, n in large.items() if not any((x, y) in above for x in k for y in k)}
    names = sorted(large)
    level, out = {(k,): large[name] for k, name in enumerate(names)}, []
    while level:
        out += [(["+".join(names[k]) for k in seq], len(seq), n) for seq, n in level.items()]
        if len(out[-1][0]) == max_len:
            break
        level = {seq: n for seq, n in _extensions(rows, names, list(level), gaps).items() if n >= min_support}
    return tx.sparkSession.createDataFrame(out, "seq array<string>, length int, support long")


def _sliding_sequences(tx: DataFrame, min_support: int, max_len: int | None, max_items: int | None, gaps: tuple[int, int] | None, window: int, up: DataFrame | None) -> DataFrame:
    """The same where an element may span several transactions: (cust, seq, place, day, last_day) of each frequent
    sequence's ends; the earliest end is enough without gaps, all ends are kept with them."""
    tx = settled(slid(tx, window))
    large = large_itemsets(tx, min_support, max_items)
    if up is not None:
        both = up.select(F.col("child").alias("x"), F.col("ancestor").alias("y"))
        pairs = large.select("items", F.explode("items").alias("x")).join(both, "x").where(F.array_contains("items", F.col("y"))).select("items").distinct()
        large = large.join(pairs, "items", "left_anti")
    mapped = settled(_mapped(tx, large))
    first = mapped.select("cust", F.array("item").alias("seq"), "place", "day", "last_day")
    level, out, length = _frequent(first, min_support, gaps is None), None, 1
    while True:
        own = level.select("seq", F.size("seq").alias("length"), "support").distinct()
        out = own if out is None else out.union(own)
        if length == max_len or level.isEmpty():
            return out
        later = mapped.select("cust", F.col("place").alias("p"), F.col("day").alias("d"), F.col("last_day").alias("ld"), "item")
        rule = F.col("p") > F.col("place")
        if gaps is not None:
            rule = (F.datediff(F.col("d"), F.col("last_day")) > gaps[0]) & (F.datediff(F.col("ld"), F.col("day")) <= gaps[1])
        grown = level.join(later, "cust").where(rule).select("cust", F.concat("seq", F.array("item")).alias("seq"), F.col("p").alias("place"), F.col("d").alias("day"), F.col("ld").alias("last_day"))
        level, length = _frequent(grown, min_support, gaps is None), length + 1


def _frequent(ends: DataFrame, min_support: int, earliest: bool) -> DataFrame:
    ends = ends.groupBy("cust", "seq").agg(F.min(F.struct("place", "day", "last_day")).alias("e")).select("cust", "seq", "e.*") if earliest else ends.distinct()
    frequent = ends.groupBy("seq").agg(F.count_distinct("cust").alias("support")).where(F.col("support") >= min_support)
    return settled(ends.join(frequent, "seq"))


# The two variants that do not count every length share these steps over customers as lists of transactions,
# each the set of large item sets in it.


def _customers(tx: DataFrame, min_support: int, max_items: int | None) -> DataFrame:
    """(cust, held, any): ``held`` the transactions in order as arrays of item set names."""
    mapped = _mapped(tx.withColumn("last_day", F.col("day")), large_itemsets(tx, min_support, max_items))
    placed = mapped.groupBy("cust", "place").agg(F.collect_set("item").alias("own"))
    lists = F.transform(F.array_sort(F.collect_list(F.struct("place", "own"))), lambda x: x["own"])
    return settled(placed.groupBy("cust").agg(lists.alias("held")).withColumn("any", F.array_distinct(F.flatten("held"))))


def _count(cands: DataFrame, customers: DataFrame, min_support: int) -> DataFrame:
    """(seq, support) of the candidates (seq) that enough customers hold; a customer meets the candidates that
    begin with an item set of its own, and one fold over its transactions decides."""
    met = customers.select("held", F.explode("any").alias("head")).join(cands.select("seq", F.get("seq", 0).alias("head")), "head")
    reached = F.aggregate("held", F.lit(0), lambda k, own: F.when((k < F.size("seq")) & F.coalesce(F.array_contains(own, F.get("seq", k)), F.lit(False)), k + 1).otherwise(k))
    return settled(met.where(reached == F.size("seq")).groupBy("seq").agg(F.count(F.lit(1)).alias("support")).where(F.col("support") >= min_support))


def _joined(base: DataFrame) -> DataFrame:
    """Candidates (seq) one longer than ``base``: two sequences that agree in all but the last place, all of
    whose parts are in ``base``."""
    head, last = F.slice("seq", 1, F.size("seq") - 1), F.element_at("seq", -1)
    left, right = base.select(head.alias("head"), last.alias("a")), base.select(head.alias("head"), last.alias("b"))
    grown = left.join(right, "head").select(F.concat("head", F.array("a", "b")).alias("seq"))
    places = F.sequence(F.lit(1), F.size("seq"))
    parts = F.transform(places, lambda i: F.concat(F.slice("seq", F.lit(1), i - 1), F.slice("seq", i + 1, F.size("seq"))))
    missing = grown.select("seq", F.explode(parts).alias("part")).join(base.select(F.col("seq").alias("part")), "part", "left_anti")
    return settled(grown.join(missing.select("seq").distinct(), "seq", "left_anti"))


def _singles(customers: DataFrame, min_support: int) -> DataFrame:
    return settled(customers.select(F.explode("any").alias("x")).groupBy(F.array("x").alias("seq")).agg(F.count(F.lit(1)).alias("support")).where(F.col("support") >= min_support))


def _backward(cands: dict[int, DataFrame], counted: dict[int, DataFrame], customers: DataFrame, min_support: int) -> DataFrame:
    """From the longest length down: lengths that were skipped are counted now, but only the candidates that no
    longer frequent sequence holds; of the others what a longer one holds goes."""
    out = None
    for n in sorted(cands.keys() | counted.keys(), reverse=True):
        if n in counted:
            own = counted[n]
        else:
            open_ = cands[n].select("seq") if out is None else _outside(cands[n].select("seq"), out)
            own = _count(open_, customers, min_support)
        out = own if out is None else out.union(own)
    return maximal_sequences(settled(out.withColumn("length", F.size("seq")).select("seq", "length", "support")))


def _outside(small: DataFrame, large: DataFrame) -> DataFrame:
    """The sequences (seq) that none of ``large`` holds."""
    words = F.array_distinct(F.flatten(F.transform("seq", lambda s: F.split(s, r"\+"))))
    larger = large.select(F.col("seq").alias("big"), F.explode(words).alias("w"))
    inside = small.withColumn("w", F.element_at(F.split(F.get("seq", 0), r"\+"), 1)).join(larger, "w").where(_holds(F.col("seq"), F.col("big"))).select("seq").distinct()
    return small.join(inside, "seq", "left_anti")


def next_length(n: int, hit: float) -> int:
    """How far the way up may jump: the more of the candidates were frequent, the further."""
    return n + 1 + sum(hit >= step for step in (0.666, 0.75, 0.8, 0.85))


def _grown(base: set[tuple[int, ...]]) -> set[tuple[int, ...]]:
    """Sequences one longer than those of ``base``, all of whose parts are in it."""
    heads: dict[tuple[int, ...], list[int]] = {}
    for *head, last in base:
        heads.setdefault(tuple(head), []).append(last)
    pairs = ((*head, a, b) for head, ends in heads.items() for a in ends for b in ends)
    return {seq for seq in pairs if all(seq[:i] + seq[i + 1 :] in base for i in range(len(seq)))}


def _inside(small: tuple[frozenset, ...], large: tuple[frozenset, ...]) -> bool:
    """Whether the item sets of ``small`` are inside those of ``large``, in order."""
    rest = iter(large)
    return all(any(a <= b for b in rest) for a in small)


def sequences_some(tx: DataFrame, min_support: int, max_items: int | None = None) -> DataFrame:
    """(seq, length, support): the maximal frequent sequences.  On the way up some lengths are skipped, the
    more the larger the share of frequent candidates was; candidates then grow from candidates.  On the way
    down the skipped lengths are counted, without what a longer frequent sequence holds.  Candidates are made
    from names alone and so on the driver; a length is counted by one pass over the customers."""
    rows = _dealt(tx)
    large = _item_sets(rows, min_support, max_items)
    names = sorted(large)

    def count(cands: set[tuple[int, ...]]) -> dict[tuple[int, ...], int]:
        met = _extensions(rows, names, list({c[:-1] for c in cands}))
        return {c: met[c] for c in cands if met.get(c, 0) >= min_support}

    counted, cands = {1: {(k,): large[name] for k, name in enumerate(names)}}, {}
    wanted, n, base = 2, 1, set(counted[1])
    while grown := _grown(base):
        n += 1
        cands[n] = base = grown
        if n == wanted:
            counted[n] = count(grown)
            base = set(counted[n])
            wanted = next_length(n, len(base) / len(grown))
    sets = lambda seq: tuple(frozenset(names[k]) for k in seq)
    top: list[tuple[tuple[int, ...], int]] = []
    for n in sorted(cands.keys() | counted.keys(), reverse=True):
        free = {c for c in counted.get(n, cands.get(n, ())) if not any(_inside(sets(c), sets(t)) for t, _ in top)}
        own = {c: counted[n][c] for c in free} if n in counted else count(free)
        for c in sorted(own, key=lambda c: -sum(len(names[k]) for k in c)):
            if not any(_inside(sets(c), sets(t)) for t, _ in top):
                top.append((c, own[c]))
    found = [(["+".join(names[k]) for k in seq], len(seq), n) for seq, n in top]
    return tx.sparkSession.createDataFrame(found, "seq array<string>, length int, support long")


def sequences_dynamic(tx: DataFrame, min_support: int, step: int = 2, max_items: int | None = None) -> DataFrame:
    """(seq, length, support): the maximal frequent sequences.  The first ``step`` lengths are counted; from
    there lengths grow by ``step``, with candidates made on the fly: a frequent sequence that ends in a
    customer before one of ``step`` places begins.  The lengths between are made from what was counted below
    them and counted on the way down, without what a longer frequent sequence holds."""
    customers = _customers(tx, min_support, max_items)
    counted, cands = {1: _singles(customers, min_support)}, {}
    for n in range(2, step + 1):
        cands[n] = _joined(counted[n - 1].select("seq"))
        counted[n] = _count(cands[n], customers, min_support)
    tail = _edges(counted[step], customers, False).select("cust", F.col("seq").alias("more"), F.col("at").alias("begin"))
    n = step
    while not counted[n].isEmpty():
        ends = _edges(counted[n], customers, True)
        grown = ends.join(tail, "cust").where("at < begin").select("cust", F.concat("seq", "more").alias("seq")).distinct()
        counted[n + step] = settled(grown.groupBy("seq").agg(F.count(F.lit(1)).alias("support")).where(F.col("support") >= min_support))
        for between in range(n + 1, n + step):
            base = counted[between - 1] if between - 1 in counted else cands[between - 1]
            cands[between] = _joined(base.select("seq"))
        n += step
    return _backward(cands, counted, customers, min_support)


def _edges(found: DataFrame, customers: DataFrame, first: bool) -> DataFrame:
    """(cust, seq, at): the earliest place where a customer's occurrence of a sequence ends, or the latest one
    where it begins."""
    met = customers.select("cust", "held", F.explode("any").alias("head")).join(found.select("seq", F.get("seq", 0).alias("head")), "head")
    size = F.size("seq")
    row = F.col("held") if first else F.reverse("held")
    want = F.col("seq") if first else F.reverse("seq")
    met = met.withColumns({"_row": row, "_want": want})
    state = F.struct(F.lit(0).alias("k"), F.lit(0).alias("i"), F.lit(-1).alias("at"))

    def move(s, own):
        hit = (s["k"] < size) & F.coalesce(F.array_contains(own, F.get("_want", s["k"])), F.lit(False))
        return F.struct(F.when(hit, s["k"] + 1).otherwise(s["k"]).alias("k"), (s["i"] + 1).alias("i"), F.when(hit, s["i"]).otherwise(s["at"]).alias("at"))

    met = met.withColumn("_e", F.aggregate("_row", state, move)).where(F.col("_e.k") == size)
    at = F.col("_e.at") if first else F.size("held") - 1 - F.col("_e.at")
    return settled(met.select("cust", "seq", at.alias("at")))


def prefix_span(tx: DataFrame, min_support: int, max_len: int = 10) -> DataFrame:
    """(seq, length, support) by the library's own miner, to compare with; elements joined like ours."""
    from pyspark.ml.fpm import PrefixSpan

    rows = tx.groupBy("cust").agg(F.transform(F.array_sort(F.collect_list(F.struct("day", "tid", "items"))), lambda t: t["items"]).alias("sequence")).select("sequence")
    n = rows.count()
    miner = PrefixSpan(minSupport=(min_support - 0.5) / max(n, 1), maxPatternLength=max_len, maxLocalProjDBSize=32_000_000)
    found = miner.findFrequentSequentialPatterns(rows)
    named = F.transform("sequence", lambda e: F.array_join(F.array_sort(e), "+"))
    return found.select(named.alias("seq"), F.size("sequence").alias("length"), F.col("freq").alias("support"))


def _holds(small: Column, large: Column) -> Column:
    """Whether the item sets of ``small`` are inside those of ``large``, in order."""
    inside = lambda a, b: F.size(F.array_except(F.split(a, r"\+"), F.split(b, r"\+"))) == 0
    met = F.aggregate(large, F.lit(0), lambda k, item: F.when((k < F.size(small)) & F.coalesce(inside(F.get(small, k), item), F.lit(False)), k + 1).otherwise(k))
    return met == F.size(small)


def maximal_sequences(found: DataFrame) -> DataFrame:
    """The sequences that are in no other one; only sequences with a common first item word are met."""
    words = F.array_distinct(F.flatten(F.transform("seq", lambda s: F.split(s, r"\+"))))
    larger = found.select(F.col("seq").alias("big"), F.explode(words).alias("w"))
    small = found.withColumn("w", F.element_at(F.split(F.get("seq", 0), r"\+"), 1))
    inside = small.join(larger, "w").where((F.col("seq") != F.col("big")) & _holds(F.col("seq"), F.col("big"))).select("seq").distinct()
    return found.join(inside, "seq", "left_anti")


def with_taxonomy(tx: DataFrame, taxonomy: DataFrame) -> DataFrame:
    """Transactions whose items bring all their ancestors."""
    up = taxonomy_closure(taxonomy)
    more = tx.select("cust", "tid", F.explode("items").alias("child")).join(up, "child").groupBy("cust", "tid").agg(F.collect_set("ancestor").alias("more"))
    joined = tx.join(more, ["cust", "tid"], "left")
    return joined.withColumn("items", F.array_sort(F.array_union("items", F.coalesce("more", F.array().cast("array<string>"))))).drop("more")


def taxonomy_closure(taxonomy: DataFrame) -> DataFrame:
    """(child, ancestor, depth) by a recursive query."""
    taxonomy.createOrReplaceTempView("_taxonomy")
    return taxonomy.sparkSession.sql(
        """WITH RECURSIVE up(child, ancestor, depth) AS (SELECT child, parent, 1 FROM _taxonomy UNION ALL
        SELECT up.child, t.parent, up.depth + 1 FROM up JOIN _taxonomy t ON t.child = up.ancestor) SELECT child, ancestor, depth FROM up"""
    )


# --- episodes in overlapping windows of fixed width ---


def parallel_episodes(wins: DataFrame, min_freq: int) -> DataFrame:
    """(symbols, n): sets of symbols in at least ``min_freq`` windows (win_start, symbols), in any order."""
    pooled = wins.select(F.lit("all").alias("seq_key"), "symbols")
    return candidates.apriori(pooled, min_freq).select("symbols", F.col("n_ep").alias("n"))


def episode_frequency(found: DataFrame, wins: DataFrame) -> DataFrame:
    """``found`` (with ``n``) and ``frequency``, the share of all windows (win_start) that hold the episode;
    the windows are counted by one job."""
    return found.withColumn("frequency", F.col("n") / F.lit(float(wins.count())))


def serial_episodes(ev: DataFrame, width: int, min_freq: int, max_len: int | None = None) -> DataFrame:
    """(episode, n): lists of symbols that come in this order (later tick) in at least ``min_freq`` of the
    windows of ``width`` ticks that slide by one; longer ones until none is frequent."""
    spread = settled(ev.withColumn("win", F.explode(F.sequence(F.col("tick") - (width - 1), F.col("tick")))).select("seq_key", "win", "symbol", "tick").distinct())
    level = spread.groupBy("seq_key", "win", F.array("symbol").alias("episode")).agg(F.min("tick").alias("end"))
    out, length = None, 0
    while True:
        own = settled(level.groupBy("episode").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_freq))
        level, length = settled(level.join(own.select("episode"), "episode")), length + 1
        out = own if out is None else out.union(own)
        if length == max_len or level.isEmpty():
            return out
        grown = level.join(spread, ["seq_key", "win"]).where("tick > end")
        level = grown.groupBy("seq_key", "win", F.concat("episode", F.array("symbol")).alias("episode")).agg(F.min("tick").alias("end"))


# --- ranks and rules ---


def rank_by_frequency(scored: DataFrame) -> DataFrame:
    """Candidates of a key by their number of occurrences."""
    return scored.withColumn("rank", F.row_number().over(Window.partitionBy("seq_key").orderBy(F.desc("n"), "symbols")))


def rank_by_coverage(scored: DataFrame) -> DataFrame:
    """By occurrences times length."""
    return scored.withColumn("rank", F.row_number().over(Window.partitionBy("seq_key").orderBy(F.desc(F.col("n") * F.size("symbols")), "symbols")))


def rank_by_saving(scored: DataFrame) -> DataFrame:
    """By what the best code saves."""
    return scored.withColumn("rank", F.row_number().over(Window.partitionBy("seq_key").orderBy(F.desc("saving"), "symbols")))


def compare_ranks(scored: DataFrame, k: int = 3) -> DataFrame:
    """(seq_key, by_frequency, by_coverage): how many of the ``k`` best by saving the other ranks have among theirs."""
    top = lambda d: d.where(F.col("rank") <= k).select("seq_key", "symbols")
    best = top(rank_by_saving(scored))
    out = best.join(top(rank_by_frequency(scored)).withColumn("f", F.lit(1)), ["seq_key", "symbols"], "left").join(top(rank_by_coverage(scored)).withColumn("c", F.lit(1)), ["seq_key", "symbols"], "left")
    return out.groupBy("seq_key").agg(F.count("f").alias("by_frequency"), F.count("c").alias("by_coverage"))


def delayed_rules(ev: DataFrame, max_delay: int) -> DataFrame:
    """(a, b, n, support): rules "after a, b within the delay"; n counts the events a that b follows.  The next
    b after each event is looked up in a window, so no pairs of events are made."""
    order = Window.partitionBy("seq_key").orderBy("tick").rangeBetween(1, max_delay)
    after = ev.withColumn("later", F.collect_set("symbol").over(order))
    counts = after.select(F.col("symbol").alias("a"), F.explode("later").alias("b")).groupBy("a", "b").agg(F.count(F.lit(1)).alias("n"))
    return counts.join(ev.groupBy(F.col("symbol").alias("a")).agg(F.count(F.lit(1)).alias("total")), "a").select("a", "b", "n", (F.col("n") / F.col("total")).alias("confidence"))
