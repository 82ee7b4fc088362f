import numpy as np
import pytest

from mdlseq.llm import neighbours


def brute(rows, k):
    rows = sorted({(i, tuple(v)) for i, v in rows if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v) and any(v)})
    out = {}
    for q, a in rows:
        if q % 50 == 0:
            scores = [(-(np.dot(a, b) / np.linalg.norm(a) / np.linalg.norm(b)), i) for i, b in rows if i != q]
            out[q] = [(i, -s) for s, i in sorted(scores, key=lambda x: (round(x[0], 12), x[1]))[:k]]
    return out


def search(spark, rows, k=5):
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>, score string")
    found = {}
    for r in neighbours.nearest_neighbours(frame, frame.where("vec_id % 50 = 0"), k).orderBy("query_id", "rank").collect():
        found.setdefault(r.query_id, []).append((r.vec_id, r.score))
        assert r["rank"] == len(found[r.query_id])
    return found


def test_recall_and_scores(spark):
    rng = np.random.default_rng(1)
    vectors = rng.normal(size=(3000, 64)).astype(np.float32).tolist()
    want = brute([(i, v) for i, v in enumerate(vectors)], 5)
    got = search(spark, [(i, v, "x") for i, v in enumerate(vectors)])
    assert got.keys() == want.keys() and all(len(x) == 5 for x in got.values())
    same = sum(len({i for i, _ in got[q]} & {i for i, _ in want[q]}) for q in want)
    assert same >= 0.95 * 5 * len(want)
    exact = {(q, i): s for q in want for i, s in want[q]}
    assert all(s == pytest.approx(exact[q, i], abs=1e-12) for q in got for i, s in got[q] if (q, i) in exact)


def test_common_vectors_ties_and_odd_rows(spark):
    rng = np.random.default_rng(2)
    hot = [1.0, 2.0, 3.0, 4.0]
    rows = [(i, hot if i % 3 else rng.normal(size=4).astype(np.float32).tolist()) for i in range(300)]
    rows += [(350, None), (400, [0.0] * 4), (450, [1.0, None, 2.0, 3.0]), (500, [float("nan")] * 4), (550, [float("inf"), 1.0, 1.0, 1.0]), (None, hot), (50, hot), (100, rows[100][1])]
    got, want = search(spark, [(i, v, "x") for i, v in rows]), brute([(i, v) for i, v in rows if (i, v) != (50, None)], 5)
    hot_query = [q for q in got if dict(rows[:300])[q] == hot]
    for q in hot_query:
        assert [i for i, _ in got[q]] == [i for i, _ in want[q]]


def test_few_and_none(spark):
    assert search(spark, [(0, [1.0, 0.0], "x"), (1, [0.5, 0.5], "x")]) == {0: [(1, pytest.approx(0.5**0.5))]}
    frame = spark.createDataFrame([], "vec_id long, embedding array<float>")
    assert neighbours.nearest_neighbours(frame, frame, 5).count() == 0


def test_shard_probing_is_exact():
    rng = np.random.default_rng(3)
    codes = rng.integers(0, 2**16, size=(500, 4)).astype(np.uint16)
    shard = neighbours.Shard(codes)
    for radius in (0, 5, 20, 30):
        apart = np.bitwise_count(codes ^ codes[7]).sum(axis=1)
        assert shard.within(codes[7], radius).tolist() == np.nonzero(apart <= radius)[0].tolist()


def test_large_and_small_components(spark):
    rows = [(0, [1e200, 1e200]), (1, [3e200, 0.0]), (2, [1e-200, 2e-200]), (3, [-1.0, -1.0])]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    found = [(r.vec_id, r.score) for r in neighbours.nearest_neighbours(frame, frame.where("vec_id = 0"), 3).orderBy("rank").collect()]
    assert [i for i, _ in found] == [2, 1, 3]
    assert [s for _, s in found] == pytest.approx([3 / 10**0.5, 0.5**0.5, -1.0])
