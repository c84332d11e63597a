import numpy as np

from cellgraph.llm import cover_tree as ct
from cellgraph.runtime.staging import stage


def brute(q, q_rows, x, ids, rows, k):
    return ct._exact(q, q_rows, x, ids, rows, k)


def test_dual_tree_equals_brute_force_and_prunes():
    rng = np.random.default_rng(1)
    centres = rng.normal(size=(30, 8)) * 200
    x = np.floor(centres[rng.integers(0, 30, 3000)] + rng.normal(size=(3000, 8)) * 5)
    x[100:140] = x[0]  # ties
    rows, ids = np.arange(3000), np.arange(3000) // 2
    q_rows = np.arange(0, 3000, 37)
    s = ct.top_k(x[q_rows], q_rows, x, ids, rows, 5)
    assert s.best == brute(x[q_rows], q_rows, x, ids, rows, 5)
    assert s.pruned > 0


def test_cover_tree_invariants(monkeypatch):
    """Nesting, separation and covering of every level, and radii that cover what is below."""
    monkeypatch.setattr(ct, "LEAF", 3)
    rng = np.random.default_rng(2)
    x = np.concatenate([rng.normal(size=(3000, 3)) * 50, np.repeat(rng.normal(size=(10, 3)), 30, axis=0)])
    heads_at: dict[int, set[int]] = {}
    leaves = []

    def walk(node):
        assert ct.distances(x[node.points], node.centre).max(initial=0) <= node.radius + 1e-9
        if not node.children:
            return leaves.append(node)
        assert sorted(np.concatenate([c.points for c in node.children])) == sorted(node.points)
        assert node.children[0].head == node.head and len(node.children) > 1
        below = node.level - 1
        for c in node.children[1:]:
            assert ct.distances(x[[node.head]], x[c.head])[0] <= 2.0**node.level + 1e-9  # covered by its parent
            heads_at.setdefault(below, set()).add(c.head)
            assert c.level is None or c.level <= below
        for c in node.children:
            walk(c)

    root = ct.cover_tree(x)
    walk(root)
    levels, so_far = sorted(heads_at, reverse=True), {root.head}
    assert len(levels) > 3
    for level in levels:
        so_far |= heads_at[level]  # heads of a level are heads of all lower ones
        at = x[sorted(so_far)]
        d = np.sqrt(((at[:, None] - at[None]) ** 2).sum(-1)) + np.eye(len(at)) * 1e9
        assert d.min() > 2.0**level
    assert sorted(np.concatenate([n.points for n in leaves])) == list(range(len(x)))


def test_blocks_out_of_reach_get_no_queries(spark, monkeypatch):
    """Small blocks, so that queries travel: the same rows as brute force, and far fewer (query, block) pairs than all."""
    from pyspark.sql import functions as F

    monkeypatch.setattr(ct, "DATA_BLOCK", 128)
    monkeypatch.setattr(ct, "QUERY_BLOCK", 8)
    monkeypatch.setattr(ct, "LEAST_BLOCK", 16)
    rng = np.random.default_rng(4)
    middle = rng.normal(size=(20, 6)) * 3
    x = middle[rng.integers(0, 20, 2000)] + rng.normal(size=(2000, 6)) * 0.05
    x[1000:1700] = x[5]  # a third of the rows are one vector
    df = spark.createDataFrame([(i, v.tolist(), 1) for i, v in enumerate(x)], "vec_id long, embedding array<double>, row int")
    sent = []
    monkeypatch.setattr(ct, "stage", lambda d, label, *a, **k: (lambda out: sent.append(out.count()) or out if label == "queries-sent" else out)(stage(d, label, *a, **k)))
    got = sorted(tuple(r) for r in ct.search(df, F.col("vec_id") % 20 == 0).collect())
    ints = np.floor(256 * x)
    at = np.arange(0, 2000, 20)
    best = brute(ints[at], at, ints, np.arange(2000), np.arange(2000), 5)
    assert got == sorted((int(q), n + 1, i, -s) for q, found in zip(at, best) for n, (s, i, _) in enumerate(found))
    assert sent[0] == 100 and sent[1] < 100 * 10


def test_operator_with_odd_rows(spark):
    from pyspark.sql import functions as F

    nan, inf = float("nan"), float("inf")
    rows = [(0, [0.5, -0.25]), (50, [0.1, 0.2]), (1, None), (2, [None, 1.0]), (3, [nan, 1.0]), (4, [inf, 1.0]), (5, [0.5, -0.25]), (5, [0.5, -0.25]), (50, [0.1, 0.2]), (7, [1.0, 1.0, 1.0]), (100, [1e30, 1.0, 0.0]), (None, [1.0, 1.0]), (150, [])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = sorted(tuple(r) for r in ct.search(df, F.col("vec_id") % 50 == 0).where("query_id = 0").collect())
    a, b = (128, -64), (25, 51)
    dot = lambda u, v: sum(x * y for x, y in zip(u, v))
    want = sorted([(5, dot(a, a)), (5, dot(a, a)), (50, dot(a, b)), (50, dot(a, b))], key=lambda r: (-r[1], r[0]))
    assert got == [(0, i + 1, v, s) for i, (v, s) in enumerate(want)]
    assert ct.search(df.limit(0), F.col("vec_id") % 50 == 0).count() == 0
