"""Near duplicates: SimHash fingerprints with a pigeonring search, exact shingle sets, and components.

A fingerprint of 64 bits is cut into segments on a ring.  If two fingerprints differ in at most ``d`` of
their bits, then for some starting segment every chain of consecutive segments that begins there holds at
most its share ``d * length / segments`` of differing bits.  With ``d < segments`` the first segment of such
a chain is equal in both, so equal segments give the candidates, and the chain budgets drop most of them
before the full Hamming check.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from mdlseq.llm.common import LOWER, UPPER, released, reliable, stored, table

SEED = 42
BLOCK = 4096
PARITY = 256
#: Edges whose components one task finds, in about 60 MB besides the edges.
AT_ONCE = 500_000
_BLANKS = "".join(chr(c) for c in range(9, 14))
_TO_SPACE = str.maketrans(UPPER + _BLANKS, LOWER + " " * len(_BLANKS))


def shingles(text: str | None, size: int) -> list[str]:
    """All runs of ``size`` words, repeats included; fewer words give one shingle, none give none."""
    words = [w for w in (text or "").translate(_TO_SPACE).split(" ") if w]
    if len(words) < size:
        return [" ".join(words)] if words else []
    return list(map(" ".join, zip(*(words[i:] for i in range(size)), strict=False)))


def column_counts(rows: np.ndarray) -> np.ndarray:
    """How many of ``rows`` (n x w words of 64 bits) have each bit: an array of w x 64, highest bit first.

    Full adders over whole columns halve the rows at each weight, so a count costs a few word operations
    for each row and not one for each bit.
    """
    total = np.zeros(rows.shape[1] * 64, dtype=np.int64)
    level, weight = [rows], 1
    while level:
        stack, carries = np.concatenate(level) if len(level) > 1 else level[0], []
        while len(stack) >= 48:
            third = len(stack) // 3
            a, b, c = stack[:third], stack[third : 2 * third], stack[2 * third : 3 * third]
            half = a ^ b
            carries.append((a & b) | (c & half))
            stack = np.concatenate([half ^ c, stack[3 * third :]])
        if len(stack):
            bits = np.unpackbits(stack.astype(">u8").view(np.uint8).reshape(len(stack), -1), axis=1)
            total += bits.sum(axis=0, dtype=np.int64) * weight
        level, weight = carries, weight * 2
    return total


def fingerprint(hashes: np.ndarray) -> np.ndarray:
    """The words of the fingerprint: a bit is set if more than half of the hashes have it (n x w in, w out)."""
    if not len(hashes):
        return np.zeros(hashes.shape[1], dtype=np.uint64)
    bits = (2 * column_counts(hashes) > len(hashes)).astype(np.uint8)
    return np.packbits(bits).view(">u8").astype(np.uint64)


def hash_shingles(text: str | None, size: int) -> np.ndarray:
    digest = xxhash.xxh64_intdigest
    return np.array([digest(s, SEED) for s in shingles(text, size)], dtype=np.uint64).reshape(-1, 1)


def widen(hashes: np.ndarray, words: int) -> np.ndarray:
    """``words`` independent 64-bit hashes from each one (an additive sequence through a finalising mixer)."""
    steps = (np.arange(words, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))[None, :]
    z = hashes + steps
    z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return z ^ (z >> np.uint64(31))


def simhash64(size: int):
    """Arrow function: a text's 64-bit fingerprint as a signed long (null and blank texts: zero)."""

    @pandas_udf("long")
    def of_texts(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for texts in batches:
            yield pd.Series([int(fingerprint(hash_shingles(t, size)).view(np.int64)[0]) for t in texts], dtype="int64")

    return of_texts


def segment_bounds(segments: int) -> list[tuple[int, int]]:
    """(lowest bit, bits) of the segments on the ring, as equal as can be."""
    cuts = [64 * i // segments for i in range(segments + 1)]
    return [(a, b - a) for a, b in zip(cuts, cuts[1:], strict=False)]


def _segment(column: Column, low: int, bits: int) -> Column:
    return F.shiftrightunsigned(column, low).bitwiseAND(F.lit((1 << bits) - 1))


def chain_mask(xor: np.ndarray, start: int, bounds: list[tuple[int, int]], limit: int) -> np.ndarray:
    """Which differences keep every chain of segments from ``start`` on within its share of ``limit``."""
    keep, so_far, m = np.ones(xor.shape, dtype=bool), np.zeros(xor.shape, dtype=np.uint8), len(bounds)
    for length in range(1, m + 1):
        low, bits = bounds[(start + length - 1) % m]
        so_far += np.bitwise_count((xor >> np.uint64(low)) & np.uint64((1 << bits) - 1))
        keep &= so_far.astype(np.int64) * m <= limit * length
    return keep


def roots_of(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """For each of ``n`` members the smallest index that it reaches over the links ``a``-``b``."""
    up = np.arange(n)
    while True:
        low = np.minimum(up[a], up[b])
        np.minimum.at(up, up[a], low)
        np.minimum.at(up, up[b], low)
        while not np.array_equal(up, nxt := up[up]):
            up = nxt
        if np.array_equal(up[a], up[b]):
            return up


def forest_of_bucket(n: int, near, block: int = BLOCK) -> tuple[np.ndarray, np.ndarray]:
    """A spanning forest of a bucket's links: (member, smallest member of its component) by index.

    ``near(i, j)`` gives the boolean matrix of links between two slices.  All pairs are compared, a block of
    them at a time, and only the forest leaves: at most a row for each member.
    """
    roots = np.arange(n)
    for i in range(0, n, block):
        for j in range(i, n, block):
            a, b = np.nonzero(near(slice(i, i + block), slice(j, j + block)))
            a, b = roots[a + i], roots[b + j]
            fresh = a != b
            if fresh.any():
                links = np.unique(np.stack([a[fresh], b[fresh]], axis=1), axis=0)
                roots = roots_of(n, *links.T)[roots]
    member = np.nonzero(roots != np.arange(n))[0]
    return member, roots[member]


def _roots_at_once(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    links = np.concatenate([np.zeros((0, 2), dtype=np.int64), *(frame[["a", "b"]].to_numpy() for frame in frames)])
    names, at = np.unique(links, return_inverse=True)
    roots = roots_of(len(names), *at.reshape(links.shape).T)
    member = np.nonzero(roots != np.arange(len(names)))[0]
    yield pd.DataFrame({"node": names[member], "root": names[roots[member]]})


def components(edges: DataFrame, rounds: int = 60, at_once: int = 0) -> DataFrame:
    """(node, root): the smallest node that each node of ``edges(a, b)`` reaches; nodes must be longs.

    Large stars and small stars take turns: every node hands its larger, then its smaller neighbours to the
    smallest node it knows, until nothing moves.  The edge list never grows, no neighbourhood is gathered in
    one place, and each round is checkpointed.  A list of up to ``at_once`` edges goes to one task instead,
    as rounds cost the driver several jobs each, however few edges there are.
    """
    edges = reliable(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    if at_once and edges.count() <= at_once:
        return reliable(edges.coalesce(1).mapInPandas(_roots_at_once, "node long, root long"))
    state = None
    for _ in range(rounds):
        both = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("low"))
        edges = both.where("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("low").alias("b")).where("a <> b").union(
            low.where("low < a").select("a", F.col("low").alias("b"))
        ).distinct()
        low = edges.groupBy("a").agg(F.min("b").alias("low"))
        edges = reliable(
            edges.join(low, "a").select(F.col("b").alias("a"), F.col("low").alias("b")).where("a <> b").union(low.select("a", F.col("low").alias("b"))).distinct()
        )
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)"))).first()
        if now == state:
            return edges.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("root"))
        state = now
    raise RuntimeError(f"components did not settle in {rounds} rounds")


def forest_of_buckets(starts: np.ndarray, ends: np.ndarray, near_pairs, of_bucket, small: int = 64) -> tuple[np.ndarray, np.ndarray]:
    """(member, root) over many buckets of sorted rows at once; ``starts`` and ``ends`` bound the buckets.

    In buckets of up to ``small`` rows, row i meets row i + 1 in all of them at once, then row i + 2, and so
    on; ``near_pairs(i, j)`` says which pairs are links.  ``of_bucket(slice)`` gives the forest of a larger one.
    """
    sizes = ends - starts
    n, size = int(ends[-1]) if len(ends) else 0, np.repeat(sizes, sizes)
    place = np.arange(n) - np.repeat(starts, sizes)
    a, b = [np.zeros(0, dtype=np.int64)], [np.zeros(0, dtype=np.int64)]
    for step in range(1, small):
        i = np.nonzero((size <= small) & (place + step < size))[0]
        if not len(i):
            break
        hit = i[near_pairs(i, i + step)]
        a.append(hit)
        b.append(hit + step)
    roots = roots_of(n, np.concatenate(a), np.concatenate(b))
    member = np.nonzero(roots != np.arange(n))[0]
    members, tops = [member], [roots[member]]
    for k in np.nonzero(sizes > small)[0]:
        member, root = of_bucket(slice(starts[k], ends[k]))
        members.append(member + starts[k])
        tops.append(root + starts[k])
    return np.concatenate(members), np.concatenate(tops)


def whole_buckets(frames: Iterator[pd.DataFrame], keys: list[str]) -> Iterator[tuple[pd.DataFrame, np.ndarray, np.ndarray]]:
    """Batches of sorted rows, cut so that no bucket is in two of them, with the bounds of the buckets."""
    rest = None
    for frame in frames:
        frame = frame if rest is None else pd.concat([rest, frame], ignore_index=True)
        if frame.empty:
            continue
        cuts = np.concatenate([[0], np.nonzero((np.diff(frame[keys].to_numpy(), axis=0) != 0).any(axis=1))[0] + 1])
        if len(cuts) > 1:
            yield frame.iloc[: cuts[-1]], cuts[:-1], cuts[1:]
        rest = frame.iloc[cuts[-1] :]
    if rest is not None and len(rest):
        yield rest, np.array([0]), np.array([len(rest)])


def _bucket_edges(limit: int, bounds: list[tuple[int, int]]):
    def of_partition(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame, starts, ends in whole_buckets(frames, ["start", "key"]):
            prints, ring = frame["print"].to_numpy().view(np.uint64), frame["start"].to_numpy()

            def near_pairs(i, j, prints=prints, ring=ring):
                xor, keep = prints[i] ^ prints[j], np.zeros(len(i), dtype=bool)
                for start in range(len(bounds)):
                    own = ring[i] == start
                    keep[own] = chain_mask(xor[own], start, bounds, limit)
                return keep

            def of_bucket(rows, prints=prints, ring=ring):
                own, start = prints[rows], int(ring[rows][0])
                return forest_of_bucket(len(own), lambda i, j: chain_mask(own[i, None] ^ own[None, j], start, bounds, limit), 1024)

            member, root = forest_of_buckets(starts, ends, near_pairs, of_bucket)
            yield pd.DataFrame({"a": prints[member].view(np.int64), "b": prints[root].view(np.int64)})

    return of_partition


def pigeonring_edges(prints: DataFrame, limit: int, segments: int, bucket_rows: int = 8192) -> DataFrame:
    """Links (a, b) that connect exactly the fingerprints (column ``print``, distinct) within ``limit`` bits
    of each other as all such pairs would; of each bucket only a spanning forest leaves.

    The first key of a bucket is one equal segment.  A bucket of more than ``bucket_rows`` fingerprints is
    dealt anew: where the ring's budget lets the next segment differ in e bits, one of its e + 1 parts is
    equal too, and joins the key.  That repeats along the ring, so buckets stay small at any size of the
    corpus; what is still large after all segments (texts that differ in next to nothing) is compared in
    blocks by one task, with bounded memory.
    """
    if limit >= segments:
        raise ValueError("the ring needs more segments than differing bits")
    bounds = segment_bounds(segments)
    keys = F.array(*[F.struct(F.lit(i).alias("start"), _segment(F.col("print"), low, bits).alias("key")) for i, (low, bits) in enumerate(bounds)])
    rows = prints.select("print", F.inline(keys))
    schema, find, found = "a long, b long", _bucket_edges(limit, bounds), None
    for level in range(1, segments + 1):
        rows = reliable(rows)
        crowded = rows.groupBy("start", "key").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > bucket_rows).drop("n")
        last = level == segments or crowded.isEmpty()
        calm = rows if last else rows.join(crowded, ["start", "key"], "left_anti")
        edges = calm.repartition("start", "key").sortWithinPartitions("start", "key").mapInPandas(find, schema)
        found = edges if found is None else found.union(edges)
        if last:
            return found
        budget = limit * (level + 1) // segments
        parts = []
        for start in range(segments):
            low, bits = bounds[(start + level) % segments]
            cuts = [bits * i // (budget + 1) for i in range(budget + 2)]
            options = [F.struct(F.lit(i).alias("part"), _segment(F.col("print"), low + a, b - a).alias("value")) for i, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False))]
            parts.append(F.when(F.col("start") == start, F.array(*options)))
        rows = rows.join(crowded, ["start", "key"], "left_semi").select("print", "start", "key", F.inline(F.coalesce(*parts)))
        rows = rows.select("print", "start", F.xxhash64("key", "part", "value").alias("key"))


def simhash_groups(docs: DataFrame, id_column: str, text: Column, size: int = 3, limit: int = 3, segments: int = 4, drop_text: bool = False) -> DataFrame:
    """``docs`` with ``fingerprint`` (16 hex digits) and ``component_id``, the smallest id that each row
    reaches over fingerprints of ``limit`` or fewer differing bits, itself included.

    Null and blank texts have fingerprint zero and link like any other; repeated rows and equal texts share
    a fingerprint and stand for one node.  A null id takes its component's smallest id.
    ``drop_text`` leaves the column ``text`` out of what is kept; columns of the two new names are replaced.
    """
    docs = reliable(docs.withColumn("_print", simhash64(size)(text)).drop("fingerprint", "component_id", *(["text"] if drop_text else [])))
    nodes = docs.groupBy(F.col("_print").alias("print")).agg(F.min(id_column).alias("least"))
    nodes = reliable(nodes)
    roots = components(pigeonring_edges(nodes.select("print"), limit, segments))
    linked = nodes.join(roots, F.col("print") == F.col("node"), "left").select("print", "least", F.coalesce("root", "print").alias("root"))
    least = linked.groupBy("root").agg(F.min("least").alias("component_id"))
    names = linked.join(least, "root").select(F.col("print").alias("_print"), "component_id")
    hexed = F.lower(F.lpad(F.hex("_print"), 16, "0"))
    return docs.join(names, "_print").withColumn("fingerprint", hexed).drop("_print")


def _wide_edges(words: int, limit: int, crowd: int = 2048):
    def near(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return np.bitwise_count(a ^ b).sum(axis=-1, dtype=np.int64) <= limit

    def of_bucket(prints: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if len(prints) <= crowd:
            return forest_of_bucket(len(prints), lambda i, j: near(prints[i, None], prints[None, j]), 256)
        n, roots, left = len(prints), np.arange(len(prints)), np.arange(len(prints))
        while len(left):  # the first row left leads, and takes all that are near to it
            close = near(prints[left], prints[left[0]])
            close[0] = True
            roots[left[close]] = left[0]
            left = left[~close]
        # Links inside the largest group add nothing; every other row still meets all rows.
        outside, step = np.nonzero(roots != np.bincount(roots).argmax())[0], max(1, 262_144 // n)
        for i in range(0, len(outside), step):
            a, b = np.nonzero(near(prints[outside[i : i + step], None], prints[None]))
            links = np.unique(np.stack([roots[outside[i : i + step]][a], roots[b]], axis=1), axis=0)
            links = links[links[:, 0] != links[:, 1]]
            if len(links):
                roots = roots_of(n, *links.T)[roots]
        member = np.nonzero(roots != np.arange(n))[0]
        return member, roots[member]

    def of_partition(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame, starts, ends in whole_buckets(frames, ["bucket"]):
            ids = frame["id"].to_numpy()
            prints = np.frombuffer(b"".join(frame["print"]), dtype=np.uint64).reshape(-1, words)
            member, root = forest_of_buckets(starts, ends, lambda i, j, p=prints: near(p[i], p[j]), lambda rows, p=prints: of_bucket(p[rows]))
            yield pd.DataFrame({"a": ids[member], "b": ids[root]})

    return of_partition


def shingle_set(text: str | None, size: int) -> np.ndarray:
    """The hashes of a text's distinct shingles, in rising order."""
    return np.unique(hash_shingles(text, size).ravel())


def prefix_rows(held: np.ndarray, common: np.ndarray, ranks: np.ndarray, similarity: float) -> np.ndarray:
    """The first hashes of a set, in an order that all sets share: rare ones first, then ``common`` (sorted
    hashes) by their ``ranks``.  Two sets of Jaccard ``similarity`` or more share at least one of them."""
    rank = np.zeros(len(held), dtype=np.int64)
    if len(common):
        at = np.minimum(np.searchsorted(common, held), len(common) - 1)
        rank = np.where(common[at] == held, ranks[at], 0)
    return held[np.lexsort((held, rank))][: len(held) - int(np.ceil(similarity * len(held) - 1e-9)) + 1]


def _print_of(held: np.ndarray) -> int:
    return int(np.uint64(xxhash.xxh64_intdigest(held.tobytes(), SEED)).view(np.int64))


def parity_bits(held: np.ndarray, width: int = PARITY) -> np.ndarray:
    """For each of ``width`` remainders of the hashes, whether an odd number of them has it, packed.  The bits of
    two sets differ in no more places than the sets differ in members."""
    return np.packbits(np.bincount((held % np.uint64(width)).astype(np.int64), minlength=width).astype(np.uint8) & 1)


def _set_facts(size: int):
    """Arrow function: a hash of the text's shingle set, the set's parity bits, and the text's 64-bit fingerprint."""

    @pandas_udf("struct<print:long,bits:binary,ring:long>")
    def of_texts(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        for texts in batches:
            hashes = [hash_shingles(t, size) for t in texts]
            sets = [np.unique(h.ravel()) for h in hashes]
            ring = [int(fingerprint(h).view(np.int64)[0]) for h in hashes]
            yield pd.DataFrame({"print": [_print_of(s) for s in sets], "bits": [parity_bits(s).tobytes() for s in sets], "ring": ring})

    return of_texts


def _often(size: int, least: int = 3, at_once: int = 4_000_000):
    """Shingle hashes that several texts of one task have, with their number."""

    def counted(sets: list[np.ndarray]) -> pd.DataFrame:
        values, n = np.unique(np.concatenate(sets), return_counts=True)
        return pd.DataFrame({"shingle": values[n >= least].view(np.int64), "n": n[n >= least]})

    def of_partition(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        sets, held = [], 0
        for frame in frames:
            for text in frame["text"]:
                sets.append(shingle_set(text, size))
                held += len(sets[-1])
                if held > at_once:
                    yield counted(sets)
                    sets, held = [], 0
        if sets:
            yield counted(sets)

    return of_partition


def _prefixes(size: int, common: np.ndarray, ranks: np.ndarray, similarity: float, remember: int = 200_000):
    """(shingle, print, place) for the prefix of every text; ``place`` holds the set's size in its upper half
    and the shingle's place in the lower one.  A task leaves out equal sets that it remembers."""

    def of_partition(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        seen: set[int] = set()
        for frame in frames:
            parts, prints, places = [np.zeros(0, dtype=np.uint64)], [np.zeros(0, dtype=np.int64)], [np.zeros(0, dtype=np.int64)]
            for text in frame["text"]:
                held = shingle_set(text, size)
                mark = _print_of(held)
                if not len(held) or mark in seen:
                    continue
                if len(seen) < remember:
                    seen.add(mark)
                first = prefix_rows(held, common, ranks, similarity)
                parts.append(first)
                prints.append(np.full(len(first), mark))
                places.append((len(held) << 32) + np.arange(len(first)))
            yield pd.DataFrame({"shingle": np.concatenate(parts).view(np.int64), "print": np.concatenate(prints), "place": np.concatenate(places)})

    return of_partition


def _cross_pairs(similarity: float, leaders: int, small: int = 64, block: int = 1024):
    """Pairs (a, b) of a bucket's sets, of different roots, that their sizes, places and parity bits allow to be
    near.  With ``leaders`` a set makes a pair in each of three orders at most: the first set of a bucket takes
    those that may be near to it, the first one left goes on, up to so many times.  Without, all pairs are made.

    A pair's first common shingle passes the test of places whenever the pair is near, and sets that are near
    differ in few members and so in few parity bits; so no near pair is lost.
    """

    def of_partition(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame, starts, ends in whole_buckets(frames, ["shingle"]):
            prints, roots, place = (frame[c].to_numpy() for c in ("print", "root", "place"))
            bits = np.frombuffer(b"".join(frame["bits"]), dtype=np.uint64).reshape(-1, PARITY // 64)
            size, left = place >> 32, (place >> 32) - (place & 0xFFFFFFFF)

            def may(i, j, roots=roots, size=size, left=left, bits=bits):
                a, b = size[i], size[j]
                ok = (
                    (roots[i] != roots[j])
                    & (np.minimum(a, b) >= similarity * np.maximum(a, b) - 1e-9)
                    & (np.minimum(left[i], left[j]) >= similarity / (1 + similarity) * (a + b) - 1e-9)
                )
                i, j = np.broadcast_arrays(i, j)
                apart = np.bitwise_count(bits[i[ok]] ^ bits[j[ok]]).sum(axis=-1, dtype=np.int64)
                ok[ok] = apart <= (1 - similarity) / (1 + similarity) * (a + b)[ok] + 1e-9
                return ok

            def pairs(i, j, prints=prints):
                out = np.unique(np.sort(np.stack([prints[i], prints[j]], axis=1), axis=1), axis=0)
                return pd.DataFrame({"a": out[:, 0], "b": out[:, 1]})

            sizes = ends - starts
            at = np.arange(len(prints))
            if leaders:
                which, mixed = np.repeat(np.arange(len(sizes)), sizes), prints.view(np.uint64)
                for turn in (1, 0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9):  # orders of who leads
                    rows = np.lexsort((mixed * np.uint64(turn), which))
                    for _ in range(leaders):
                        head = np.unique(which[rows], return_index=True)[1]
                        lead = rows[head][np.searchsorted(which[rows[head]], which[rows])]
                        near = may(lead, rows)
                        yield pairs(lead[near], rows[near])
                        rows = rows[~near & (roots[lead] != roots[rows])]
                        if not len(rows):
                            break
                continue
            place_in, bucket = at - np.repeat(starts, sizes), np.repeat(sizes, sizes)
            for step in range(1, small):
                i = np.nonzero((bucket <= small) & (place_in + step < bucket))[0]
                if not len(i):
                    break
                i = i[may(i, i + step)]
                yield pairs(i, i + step)
            for k in np.nonzero(sizes > small)[0]:
                rows = np.arange(starts[k], ends[k])
                _, group, counts = np.unique(roots[rows], return_inverse=True, return_counts=True)
                if len(counts) == 1:
                    continue
                outside = rows[group != counts.argmax()]  # the others are all of one root
                for x in range(0, len(outside), block):
                    for y in range(0, len(rows), block):
                        i, j = outside[x : x + block], rows[y : y + block]
                        hit, to = np.nonzero(may(i[:, None], j[None]))
                        yield pairs(i[hit], j[to])

    return of_partition


def _verified(pairs: DataFrame, held: DataFrame, size: int, similarity: float) -> DataFrame:
    """The pairs (a, b) whose shingle sets have Jaccard ``similarity`` or more."""

    @pandas_udf("boolean")
    def near(left: pd.Series, right: pd.Series) -> pd.Series:
        out = []
        for x, y in zip(left, right, strict=True):
            a, b = shingle_set(x, size), shingle_set(y, size)
            both = len(np.intersect1d(a, b, assume_unique=True))
            out.append(both / (len(a) + len(b) - both) >= similarity)
        return pd.Series(out, dtype=bool)

    one, two = (held.select(F.col("print").alias(c), F.col("text").alias(f"text_{c}")) for c in ("a", "b"))
    return pairs.join(one, "a").join(two, "b").where(near("text_a", "text_b")).select("a", "b")


def ring_pairs(nodes: DataFrame, limit: int, segments: int) -> DataFrame:
    """Pairs (a, b) of ``print`` for ``nodes(print, ring)``: of the sets of one fingerprint ``ring`` each with the
    smallest, and the smallest ones of two fingerprints that a link of the ring search joins."""
    leads = reliable(nodes.groupBy("ring").agg(F.min("print").alias("lead")))
    same = nodes.join(leads, "ring").where("print <> lead").select(F.col("lead").alias("a"), F.col("print").alias("b"))
    links = pigeonring_edges(leads.select(F.col("ring").alias("print")), limit, segments)
    one, two = (leads.select(F.col("ring").alias(c), F.col("lead").alias(f"lead_{c}")) for c in ("a", "b"))
    across = links.join(one, "a").join(two, "b").select(F.least("lead_a", "lead_b").alias("a"), F.greatest("lead_a", "lead_b").alias("b"))
    return same.union(across).distinct()


def near_duplicates(docs: DataFrame, id_column: str, text: Column, size: int = 5, similarity: float = 0.8, limit: int = 3, segments: int = 4) -> DataFrame:
    """(``node``, ``root``) for the ids of near copies: the smallest id that each reaches.  Ids not listed
    are alone.  ``id_column`` must be a long; rows that repeat an id must repeat its text.

    Two texts are linked if their sets of distinct shingles of ``size`` words have Jaccard ``similarity`` or
    more; equal sets are one node.  Every link is verified on the sets.  The first candidates come from the ring
    search over fingerprints of ``limit`` or fewer differing bits.  As fingerprints do not decide similarity, sets
    that it has not joined go on to candidates that are complete: near sets share a shingle of their prefixes, in
    an order that puts common shingles last.  Buckets of a shingle are gone through twice: first a few sets of
    each lead, and every other set is compared with one of them, which joins a group of copies at the cost of a
    pair for each; then all pairs whose sets are not in one component yet.  Which shingles count as common, and
    who leads, decide the cost alone.
    """
    texts = docs.select(F.col(id_column).alias("id"), text.alias("text"))
    often = texts.select("text").mapInPandas(_often(size), "shingle long, n long").groupBy("shingle").agg(F.sum("n").alias("n"))
    top = often.orderBy(F.desc("n"), "shingle").limit(200_000).toPandas()
    order = np.argsort(common := top["shingle"].to_numpy(dtype=np.int64).view(np.uint64))
    common, ranks = common[order], (len(top) - np.arange(len(top)))[order]

    facts = stored(texts.select("id", _set_facts(size)("text").alias("_f")).select("id", "_f.*"), "set-facts")
    nodes = stored(facts.groupBy("print").agg(F.min("id").alias("id"), F.first("bits").alias("bits"), F.min("ring").alias("ring")), "set-nodes")
    rows = texts.select("text").mapInPandas(_prefixes(size, common, ranks, similarity), "shingle long, print long, place long")
    bucket = Window.partitionBy("shingle")
    met = rows.withColumns({"lo": F.min("print").over(bucket), "hi": F.max("print").over(bucket)}).where("lo <> hi").drop("lo", "hi")
    shared = stored(met, "set-shared")
    del often, rows, met
    released(docs.sparkSession)
    own = nodes.join(shared.select("print").distinct(), "print")
    held = stored(texts.join(own.select("print", "id"), "id").groupBy("id", "print").agg(F.first("text").alias("text")).select("print", "text"), "set-texts")
    released(docs.sparkSession)

    def linked(known: DataFrame, leaders: int) -> DataFrame:
        roots = nodes.join(known, F.col("print") == F.col("node"), "left").select("print", "bits", F.coalesce("root", "print").alias("root"))
        rooted = shared.join(roots, "print").select("shingle", "print", "place", "root", "bits")
        found = rooted.repartition("shingle").sortWithinPartitions("shingle", "print").mapInPandas(_cross_pairs(similarity, leaders), "a long, b long")
        pairs = stored(found.distinct(), "set-pairs")
        released(docs.sparkSession)
        out = stored(_verified(pairs, held, size, similarity), "set-links")
        released(docs.sparkSession)
        return out

    links = stored(_verified(ring_pairs(nodes, limit, segments), held, size, similarity), "ring-links")
    released(docs.sparkSession)
    for leaders in (32, 0):
        links = links.union(linked(components(links, at_once=AT_ONCE), leaders))
    names = nodes.select("print", "id")
    edges = links.join(names.select(F.col("print").alias("a"), F.col("id").alias("id_a")), "a").join(names.select(F.col("print").alias("b"), F.col("id").alias("id_b")), "b")
    equal = facts.select("print", "id").join(names.withColumnRenamed("id", "least"), "print").where("id <> least").select(F.col("id").alias("a"), F.col("least").alias("b"))
    found = components(edges.select(F.col("id_a").alias("a"), F.col("id_b").alias("b")).union(equal), at_once=AT_ONCE)
    released(docs.sparkSession)
    return found


def op9_simhash_pigeonring(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's fingerprint of 3-word shingles and the component of its links at 3 bits."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return simhash_groups(docs, "doc_id", F.col("text"), drop_text=True).select("doc_id", "fingerprint", "component_id")
