"""Nearest neighbours: recall against brute force, ties, and rows that take no part."""

import numpy as np

from rankprobe.llm import neighbours


def brute(rows, k=20):
    ids, v = np.array([r[0] for r in rows]), np.array([r[1] for r in rows], float)
    out = {}
    for i, x in zip(ids, v, strict=True):
        if i % 20 == 0:
            s = (v * x).sum(axis=1)
            order = [j for j in np.lexsort((ids, -s)) if ids[j] != i][:k]
            out[int(i)] = [(int(ids[j]), s[j]) for j in order]
    return out


def vectors_of(n, dims=16, seed=0):
    r = np.random.default_rng(seed)
    centres = r.standard_normal((5, dims)) * 2
    return [(i, [float(np.float32(x)) for x in centres[i % 5] + r.standard_normal(dims)]) for i in range(n)]


def run(spark, rows):
    v = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("cell", neighbours.F.lit(3))
    found = {}
    for r in neighbours.search(v, v.where("vec_id % 20 = 0")).orderBy("query_id", "rank").collect():
        found.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    return found


def test_recall_and_scores(spark, monkeypatch):
    monkeypatch.setattr(neighbours, "BLOCK_ROWS", 100)
    monkeypatch.setattr(neighbours, "GROUP_QUERIES", 7)
    rows = vectors_of(1500)
    got, want = run(spark, rows), brute(rows)
    assert got.keys() == want.keys()
    recall = np.mean([len({x[1] for x in got[q]} & {x[0] for x in want[q]}) / 20 for q in want])
    assert recall >= 0.9
    exact = {q: dict(w) for q, w in brute(rows, 1500).items()}
    for q, found in got.items():
        assert [x[0] for x in found] == list(range(1, 21))
        assert all(abs(exact[q][v] - s) < 1e-9 for _, v, s in found)
        assert found == sorted(found, key=lambda x: (-x[2], x[1]))


def test_exact_search_misses_nothing(spark, monkeypatch):
    """With all cells visited the answers are those of brute force, over several blocks and groups."""
    monkeypatch.setattr(neighbours, "BLOCK_ROWS", 64)
    monkeypatch.setattr(neighbours, "GROUP_QUERIES", 4)
    r = np.random.default_rng(8)
    x = r.standard_normal((300, 8))
    docs = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = {}
    for row in neighbours.search(docs, docs.where("vec_id % 20 = 0"), k=5, exact=True).collect():
        got.setdefault(row.query_id, {})[row.rank] = row.vec_id
    for q in range(0, 300, 20):
        scores = x @ x[q]
        scores[q] = -np.inf
        assert [got[q][k] for k in range(1, 6)] == np.argsort(-scores, kind="stable")[:5].tolist()


def test_copies_ties_and_unusable_rows(spark):
    rows = [(i, [1.0, 2.0, 3.0, 4.0]) for i in range(60)]
    rows += [(100, None), (120, []), (140, [0.0] * 4), (160, [1.0, None, 2.0, 3.0]), (180, [float("nan"), 1.0, 1.0, 1.0]), (200, [float("inf"), 1.0, 1.0, 1.0]), (220, [1.0, 2.0]), (None, [1.0] * 4)]
    got = run(spark, rows)
    assert got.keys() == {0, 20, 40}
    for q, found in got.items():
        assert [x[1] for x in found] == [i for i in range(60) if i != q][:20] and {x[2] for x in found} == {30.0}
    assert run(spark, rows[:5]) == {0: [(i, i, 30.0) for i in range(1, 5)]}
    assert run(spark, [(100, None)]) == {} and run(spark, [(1, [1.0, 2.0])]) == {}
    twice = run(spark, [(0, [1.0, 0.0]), (0, [0.5, 0.0]), (1, [1.0, 1.0]), (1, [2.0, 0.0])])
    assert [x[1] for x in twice[0]] == [1, 1] and [x[0] for x in twice[0]] == [1, 2]


def test_cells_are_visited_in_order():
    r = np.random.default_rng(2)
    books = neighbours.Codebooks(r.standard_normal((300, 8)), 6)
    counts = np.ones(36, int)
    for _ in range(5):
        q = r.standard_normal(8)
        order = books.visit(q, counts.tolist(), 36)
        sums = [books.first[c // 6] @ q[:4] + books.second[c % 6] @ q[4:] for c in order]
        assert len(order) == 36 and all(a >= b - 1e-12 for a, b in zip(sums, sums[1:]))
