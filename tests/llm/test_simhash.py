import numpy as np
import pandas as pd
import pytest
import xxhash
from pyspark.sql import functions as F

from mdlseq.llm import simhash


def brute_print(text, size=3):
    words = [w for w in "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "").replace("\t", " ").replace("\n", " ").split(" ") if w]
    parts = [" ".join(words[i : i + size]) for i in range(max(1, len(words) - size + 1))] if words else []
    hashes = [xxhash.xxh64_intdigest(p, 42) for p in parts]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def brute_groups(rows, limit=3):
    prints = [brute_print(t) for _, t in rows]
    group = list(range(len(rows)))
    changed = True
    while changed:
        changed = False
        for i in range(len(rows)):
            for j in range(len(rows)):
                if (prints[i] ^ prints[j]).bit_count() <= limit and group[j] < group[i]:
                    group[i], changed = group[j], True
    ids = {g: min((r[0] for r, h in zip(rows, group, strict=True) if h == g and r[0] is not None), default=None) for g in group}
    return sorted(((r[0], f"{p:016x}", ids[g]) for r, p, g in zip(rows, prints, group, strict=True)), key=repr)


def test_column_counts_match_plain_sums():
    rng = np.random.default_rng(1)
    for n in (0, 1, 47, 48, 500):
        words = rng.integers(0, 2**63, size=(n, 2), dtype=np.uint64)
        plain = [sum(int(w[k]) >> (63 - b) & 1 for w in words) for k in range(2) for b in range(64)]
        assert simhash.column_counts(words).tolist() == plain


def test_ring_keeps_every_near_pair():
    rng = np.random.default_rng(2)
    for segments in (4, 5, 8):
        bounds = simhash.segment_bounds(segments)
        xor = np.array([sum(1 << int(b) for b in rng.choice(64, rng.integers(0, 6), replace=False)) for _ in range(3000)], dtype=np.uint64)
        near = np.bitwise_count(xor) <= 3
        found = np.zeros(len(xor), dtype=bool)
        for start in range(segments):
            low, bits = bounds[start]
            equal = ((xor >> np.uint64(low)) & np.uint64((1 << bits) - 1)) == 0
            found |= equal & simhash.chain_mask(xor, start, bounds, 3)
        assert np.array_equal(found, near)


@pytest.mark.parametrize("bucket_rows", [8192, 2])
def test_groups_match_brute_force(spark, bucket_rows, monkeypatch):
    rng = np.random.default_rng(3)
    base = [" ".join(rng.choice(["ab", "CD", "ef", "gh\tij", "é"], 40)) for _ in range(12)]
    rows = [(i, t) for i, t in enumerate(base)] + [(100 + i, t + " tail") for i, t in enumerate(base)] + [(50, ""), (51, None), (52, "  \n"), (None, base[3]), (60, base[4]), (60, base[4])]
    rows += [(70 + i, " ".join(["same"] * (30 + i))) for i in range(6)]
    real = simhash.pigeonring_edges
    monkeypatch.setattr(simhash, "pigeonring_edges", lambda p, limit, segments: real(p, limit, segments, bucket_rows))
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("fingerprint_note", F.lit(1))
    got = simhash.simhash_groups(docs, "doc_id", F.col("text")).select("doc_id", "fingerprint", "component_id")
    assert sorted(map(tuple, got.collect()), key=repr) == brute_groups(rows)


def test_refined_buckets_lose_no_link(spark):
    rng = np.random.default_rng(4)
    centre = int(rng.integers(0, 2**62))
    prints = {centre} | {centre ^ sum(1 << int(b) for b in rng.choice(63, 3, replace=False)) for _ in range(300)} | {int(x) for x in rng.integers(0, 2**62, 300)}
    frame = spark.createDataFrame([(p,) for p in prints], "print long")
    for rows in (4, 100, 100_000):
        roots = {r.node: r.root for r in simhash.components(simhash.pigeonring_edges(frame, 3, 4, rows)).collect()}
        order, seen = sorted(prints), {}
        for p in order:
            if p not in seen:
                stack = [p]
                seen[p] = p
                while stack:
                    x = stack.pop()
                    for q in order:
                        if q not in seen and (x ^ q).bit_count() <= 3:
                            seen[q] = p
                            stack.append(q)
        assert {k: v for k, v in seen.items() if k != v} == {k: v for k, v in roots.items() if k != v}


def test_near_duplicates_find_five_word_copies(spark):
    rng = np.random.default_rng(5)
    vocabulary = [f"w{i}" for i in range(3000)]
    rows = []
    for i in range(60):
        words = list(rng.choice(vocabulary, 200))
        rows.append((i, " ".join(words)))
        if i < 20:
            copy = list(words)
            copy[100] = "changed"
            rows.append((1000 + i, " ".join(copy)))
        if i < 5:
            rows.append((2000 + i, " ".join(words)))
    roots = {r.node: r.root for r in simhash.near_duplicates(spark.createDataFrame(rows, "id long, text string"), "id", F.col("text")).collect()}
    assert {k: v for k, v in roots.items() if k != v} == {1000 + i: i for i in range(20)} | {2000 + i: i for i in range(5)}


def test_empty_table(spark):
    docs = spark.createDataFrame([], "doc_id long, text string")
    assert simhash.simhash_groups(docs, "doc_id", F.col("text")).count() == 0
    assert simhash.near_duplicates(docs.withColumnRenamed("doc_id", "id"), "id", F.col("text")).count() == 0


def test_crowded_buckets_lose_no_link():
    """A chain of prints, each near to the next one only, a tight group and strangers, all in one bucket."""
    rng = np.random.default_rng(7)
    chain = [rng.integers(0, 2**64, size=4, dtype=np.uint64)]
    for step in range(40):
        chain.append(chain[-1].copy())
        chain[-1][step % 4] ^= np.uint64(0x1F << (step // 4 * 5))
    centre = rng.integers(0, 2**64, size=4, dtype=np.uint64)
    tight = [centre ^ np.array([1 << int(b), 0, 0, 0], dtype=np.uint64) for b in range(60)]
    prints = np.array([*chain, *tight, *rng.integers(0, 2**64, size=(30, 4), dtype=np.uint64)])
    prints = prints[rng.permutation(len(prints))]
    near = np.bitwise_count(prints[:, None] ^ prints[None]).sum(axis=2) <= 6
    plain = simhash.roots_of(len(prints), *np.nonzero(near))
    frame = pd.DataFrame({"bucket": 0, "id": np.arange(len(prints)), "print": [p.tobytes() for p in prints]})
    edges = pd.concat(simhash._wide_edges(4, 6, crowd=16)(iter([frame])))
    assert simhash.roots_of(len(prints), edges["a"].to_numpy(), edges["b"].to_numpy()).tolist() == plain.tolist()
    assert len(set(plain.tolist())) == 32


def test_near_duplicates_equal_brute_force_at_the_limit(spark):
    rng = np.random.default_rng(11)
    line = " ".join(f"common{i}" for i in range(12))
    rows = []
    for i in range(60):
        words = [f"d{i}w{k}" for k in range(104)]
        rows.append((10 * i, " ".join(words)))
        for c in range(1, 4):  # 2 to 5 changed words of 104 lie on both sides of 0.8
            other = list(words)
            for at in rng.choice(104, int(rng.integers(2, 6)), replace=False):
                other[at] = f"x{i}c{c}"
            rows.append((10 * i + c, " ".join(other)))
    rows += [(5000 + i, line + " " + " ".join(f"e{i}w{k}" for k in range(i % 40))) for i in range(80)]
    sets = [set(simhash.shingles(t, 5)) for _, t in rows]
    near = [(i, j) for i in range(len(rows)) for j in range(i) if 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j])]
    a, b = np.array(near).T
    up = simhash.roots_of(len(rows), a, b)
    plain = {rows[i][0]: rows[r][0] for i, r in enumerate(up) if i != r}
    found = simhash.near_duplicates(spark.createDataFrame(rows, "id long, text string"), "id", F.col("text")).collect()
    assert {r.node: r.root for r in found if r.node != r.root} == plain
    assert len(plain) > 50


def test_near_duplicates_go_through_the_ring_search(spark, monkeypatch):
    """Without a pair from the prefixes, copies within three bits are joined all the same; equal fingerprints of
    sets that are far apart are not."""
    words = [f"w{i}" for i in range(400)]
    rows = [(i, " ".join([*words[:200], f"x{i}", *words[200:]])) for i in range(4)]
    rows += [(10 + i, " ".join(["so"] * 60 + [f"{c}{i}" for c in "abcdefgh"])) for i in range(2)]
    prints = {i: simhash.fingerprint(simhash.hash_shingles(t, 5))[0] for i, t in rows}
    assert prints[10] == prints[11] and all(int(prints[0] ^ prints[i]).bit_count() <= 3 for i in range(4))
    monkeypatch.setattr(simhash, "_cross_pairs", lambda similarity, leaders: lambda frames: (f[["print", "print"]].set_axis(["a", "b"], axis=1).head(0) for f in frames))
    found = simhash.near_duplicates(spark.createDataFrame(rows, "id long, text string"), "id", F.col("text")).collect()
    assert {r.node: r.root for r in found if r.node != r.root} == {1: 0, 2: 0, 3: 0}


def test_short_edge_lists_take_few_jobs(spark):
    rng = np.random.default_rng(3)
    links = [(int(a), int(b)) for a, b in rng.integers(-150, 150, (220, 2))] + [(1000 + i, 1001 + i) for i in range(40)] + [(7, 7)]
    frame = spark.createDataFrame(links, "a long, b long")
    context = spark.sparkContext
    told = {}
    for at_once in (0, len(links) - 100, simhash.AT_ONCE):
        context.setJobGroup(f"components-{at_once}", "")
        told[at_once] = {(r.node, r.root) for r in simhash.components(frame, at_once=at_once).collect() if r.node != r.root}
    context._jsc.clearJobGroup()
    assert told[0] == told[len(links) - 100] == told[simhash.AT_ONCE] and (1040, 1000) in told[0]
    jobs = {k: len(context.statusTracker().getJobIdsForGroup(f"components-{k}")) for k in told}
    assert jobs[simhash.AT_ONCE] <= 8 < jobs[0] <= jobs[len(links) - 100], jobs
    assert simhash.components(frame.limit(0), at_once=simhash.AT_ONCE).count() == 0


def test_near_copies_take_no_rounds_for_few_links(spark):
    texts = [" ".join(f"{name}{k}" for k in range(40)) for name in "abcdefgh"]
    rows = [(i, text + tail) for i, (text, tail) in enumerate((t, x) for t in texts for x in ("", " one", " two"))]
    context = spark.sparkContext
    context.setJobGroup("near-copies", "")
    found = {(r.node, r.root) for r in simhash.near_duplicates(spark.createDataFrame(rows, "id long, text string"), "id", F.col("text")).collect() if r.node != r.root}
    context._jsc.clearJobGroup()
    assert found == {(i, i - i % 3) for i in range(24) if i % 3}
    assert len(jobs := context.statusTracker().getJobIdsForGroup("near-copies")) <= 75, len(jobs)
