"""Exact top-k inner products by dual-tree search on cover trees.

1. Rows are dealt into blocks by the nearest of some centres, which are chosen farthest first from a bounded sample;
   a block that is too large is cut by a hash.  Each block gets a cover tree, built once and written as one row.
2. Queries are dealt to the blocks they are nearest to by bound, and searched there: groups of queries get a cover
   tree of their own, both trees are walked together, and each query knows its k-th score so far.
3. A block whose centre and radius allow no score as good as that is left out for that query.  Queries go to the
   other blocks (data never moves again), are searched the same way, and the best of all blocks are merged.

A cover tree has levels: the heads of level i are more than 2**i apart, every point is within 2**i of one of them,
and heads of a level are heads of all lower levels; a head's parent is the nearest head one level up.  For a query node
with centre q and radius s and a data node with centre x and radius r no inner product exceeds
q.x + |q|r + |x|s + rs; the pair is pruned when that is below the worst k-th score of the query node's queries.

Components are integers, so scores are exact: in doubles while all sums stay below 2**53, in Python integers
beyond.

Defined results: vectors that are null or hold null or non-finite components take no part; only vectors of one
length are compared; ties go to the smaller vec_id (then to the earlier row); a row is never its own neighbour,
another row of the same vec_id may be; a score beyond 64 bits counts as the bound it passes; an empty table gives an
empty result; further columns are ignored, whatever their names.
"""

from __future__ import annotations

import pickle

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from cellgraph.runtime.staging import stage

#: Points in a leaf, about.
LEAF = 64
MOST = 2**63 - 1
DATA_BLOCK, QUERY_BLOCK = 16_384, 2_048
#: Rows of the sample that the centres are chosen from, and centres at most.
SAMPLE, CENTRES = 4_096, 1_024
#: Blocks of data at least, so that small tables use all tasks; each holds LEAST_BLOCK rows or more.
LEAST_BLOCKS, LEAST_BLOCK = 24, 512


def distances(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    return np.sqrt(((x - y) ** 2).sum(axis=1))


def farthest_first(x: np.ndarray, most: int) -> tuple[list[int], list[float], np.ndarray]:
    """Points, each the farthest from those before it; how far that was; and the nearest of them for each point."""
    heads, radii = [0], [float("inf")]
    nearest, owner = distances(x, x[0]), np.zeros(len(x), np.int64)
    while len(heads) < most and nearest.max() > 0:
        far = int(nearest.argmax())
        radii.append(float(nearest[far]))
        d = distances(x, x[far])
        closer = d < nearest
        owner[closer] = len(heads)
        nearest[closer] = d[closer]
        heads.append(far)
    return heads, radii, owner


class Node:
    """Points below a centre; ``radius`` covers them all, ``level`` is that of the centre as a head (None for leaves)."""

    __slots__ = ("centre", "children", "head", "level", "norm", "points", "radius")

    def __init__(self, x: np.ndarray, head: int, level: int | None, children: list[Node], points: np.ndarray):
        self.head, self.level, self.children, self.points = head, level, children, points
        self.centre = x[head]
        self.radius = float(distances(x[points], self.centre).max()) if len(points) else 0.0
        self.norm = float(np.sqrt((self.centre**2).sum()))


def cover_tree(x: np.ndarray) -> Node:
    """Heads of all levels by farthest-first choice: those chosen at more than 2**i are the heads of level i."""
    heads, radii, owner = farthest_first(x, max(1, -(-len(x) // LEAF)))
    levels = [None] + [int(np.ceil(np.log2(r))) - 1 for r in radii[1:]]  # the highest level at which it is a head
    below: list[list[int]] = [[] for _ in heads]
    for j in range(1, len(heads)):
        above = [i for i in range(j) if levels[i] is None or levels[i] > levels[j]]
        below[above[int(distances(x[[heads[i] for i in above]], x[heads[j]]).argmin())]].append(j)
    built: list[Node | None] = [None] * len(heads)
    for j in reversed(range(len(heads))):  # a head's children have been chosen after it
        node = Node(x, heads[j], None, [], np.flatnonzero(owner == j))
        for level in sorted({levels[c] for c in below[j]}):  # the head stands among its children of each level
            children = [node, *(built[c] for c in below[j] if levels[c] == level)]
            node = Node(x, heads[j], level + 1, children, np.concatenate([c.points for c in children]))
        built[j] = node
    return built[0]


class Search:
    """Both trees of one pair of blocks; ``run`` fills the k best of each query."""

    def __init__(self, queries: np.ndarray, query_rows: np.ndarray, data: np.ndarray, ids: np.ndarray, rows: np.ndarray, k: int):
        self.q, self.x, self.q_rows, self.ids, self.rows, self.k = queries, data, query_rows, ids, rows, k
        self.best: list[list[tuple]] = [[] for _ in queries]
        self.worst = np.full(len(queries), -np.inf)
        self.pruned = self.visited = 0

    def bounds(self, a: Node, nodes: list[Node]) -> np.ndarray:
        """Largest inner products that the node pairs can hold, with room for rounding."""
        c = np.array([n.centre for n in nodes]) @ a.centre
        r, norm = np.array([n.radius for n in nodes]), np.array([n.norm for n in nodes])
        b = c + a.norm * r + norm * a.radius + r * a.radius
        return b + 1e-9 * (np.abs(c) + (a.norm + a.radius) * (norm + r)) + 1e-6

    def walk(self, a: Node, nodes: list[Node]) -> None:
        bound = self.bounds(a, nodes)
        for i in np.argsort(-bound, kind="stable"):
            if bound[i] < self.worst[a.points].min():
                self.pruned += 1
                continue
            b = nodes[i]
            if a.children:
                for child in a.children:
                    self.walk(child, b.children or [b])
            elif b.children:
                self.walk(a, b.children)
            else:
                self.leaves(a.points, b.points)

    def leaves(self, at: np.ndarray, points: np.ndarray) -> None:
        self.visited += 1
        scores = self.q[at] @ self.x[points].T
        for i in np.flatnonzero(scores.max(axis=1) >= self.worst[at]):
            row, own = scores[i], self.q_rows[at[i]]
            near = np.flatnonzero(row >= self.worst[at[i]])
            if len(near) > 4 * self.k:
                near = near[row[near] >= np.partition(row[near], -self.k - 1)[-self.k - 1]]
            found = self.best[at[i]] + [(-int(row[j]), int(self.ids[points[j]]), int(self.rows[points[j]])) for j in near if self.rows[points[j]] != own]
            self.best[at[i]] = found = sorted(found)[: self.k]
            if len(found) == self.k:
                self.worst[at[i]] = -found[-1][0]


def top_k(queries, query_rows, data, ids, rows, k: int, tree: Node | None = None, worst: np.ndarray | None = None) -> Search:
    """The k best of ``data`` for each query; with ``worst``, only those that reach the score known for the query."""
    s = Search(queries, query_rows, data, ids, rows, k)
    if worst is not None:
        s.worst = np.where(np.isnan(worst), -np.inf, worst)
    if len(queries) and len(data):
        s.walk(cover_tree(queries), [tree or cover_tree(data)])
    return s


def _exact(queries, query_rows, data, ids, rows, k: int):
    """The same answers in Python integers, for components too large for doubles."""
    out = []
    for q, own in zip(queries, query_rows, strict=True):
        dot = lambda x: max(-MOST - 1, min(MOST, sum(int(a) * int(b) for a, b in zip(q, x, strict=True))))  # noqa: B023, E731
        out.append(sorted((-dot(x), int(i), int(r)) for x, i, r in zip(data, ids, rows, strict=True) if r != own)[:k])
    return out


def _build(scale: float):
    """Task over one block: its rows and their cover tree as bytes, its centre, radius and number of rows."""
    import pandas as pd

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        x = np.floor(scale * np.array(rows["v"].tolist(), float).reshape(len(rows), -1))
        tree = cover_tree(x)
        block = pickle.dumps((x, rows["vec_id"].to_numpy(), rows["row"].to_numpy(), tree), protocol=5)
        most = float(np.abs(x).max(initial=0))
        return pd.DataFrame([(*map(int, key), len(rows), tree.centre.tolist(), tree.radius, most, block)], columns=["size", "part", "cut", "n", "centre", "radius", "most", "tree"])

    return run


def _search(k: int, scale: float):
    """Task over some queries and the one block that they go to."""
    import pandas as pd

    def run(key: tuple, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        out = []
        if len(left) and len(right):
            q = np.floor(scale * np.array(left["v"].tolist(), float).reshape(len(left), -1))
            x, ids, rows, tree = pickle.loads(right["tree"].iloc[0])  # written by ``_build`` in this job
            args = (q, left["row"].to_numpy(), x, ids, rows, k)
            small = max(1, q.shape[1]) * max(1.0, np.abs(q).max(initial=0)) * max(1.0, float(right["most"].iloc[0])) < 2.0**53
            best = top_k(*args, tree, left["worst"].to_numpy(float)).best if small else _exact(*args)
            for query_id, query_row, found in zip(left["vec_id"], left["row"], best, strict=True):
                out += [(query_id, query_row, i, r, -s) for s, i, r in found]
        return pd.DataFrame(out, columns=["query_id", "query_row", "vec_id", "row", "score"]).astype("int64")

    return run


FOUND = "query_id long, query_row long, vec_id long, row long, score long"
TREE = "size int, part int, cut int, n long, centre array<double>, radius double, most double, tree binary"


def _nearest(table: dict[int, np.ndarray]):
    """Number of the nearest centre among those of a vector's length."""

    def run(batches):
        for frame in batches:
            part = np.zeros(len(frame), np.int64)
            for size, at in frame.groupby("size").indices.items():
                c = table[int(size)]
                v = np.array(frame["v"].iloc[at].tolist(), float).reshape(len(at), -1)
                part[at] = ((c**2).sum(axis=1)[None, :] - 2 * v @ c.T).argmin(axis=1) if size else 0
            yield frame.assign(part=part.astype("int32"))

    return run


def _bounds(blocks: dict[int, tuple], scale: float, homes: bool):
    """Blocks for each query: the one with the best bound (``homes``), or all others that its worst score does not rule out."""

    def run(batches):
        for frame in batches:
            picked = []
            for size, v, worst, home in zip(frame["size"], frame["v"], frame["worst"], frame["home"], strict=True):
                names, centres, radii = blocks[int(size)]
                q = np.floor(scale * np.asarray(v, float))
                norm = np.sqrt((q**2).sum())
                c = centres @ q
                slack = 1e-9 * (np.abs(c) + norm * (np.sqrt((centres**2).sum(axis=1)) + radii)) + 1e-6
                bound = c + norm * radii + slack
                if homes:
                    picked.append([names[int(bound.argmax())]])
                else:
                    keep = bound >= (-np.inf if np.isnan(worst) else worst)
                    picked.append([n for n, good in zip(names, keep, strict=True) if good and n != home])
            yield frame.assign(blocks=picked)

    return run


def search(vectors: DataFrame, is_query, k: int = 5, vector_col: str = "embedding", scale: float = 256.0) -> DataFrame:
    """The k best rows for each row that ``is_query`` holds for: query_id, rank, vec_id, score."""
    spark = vectors.sparkSession
    good = F.col("v").isNotNull() & F.forall("v", lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c) < F.lit(float("inf"))))
    all_rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col(vector_col).cast("array<double>").alias("v"), F.coalesce(is_query, F.lit(False)).alias("asks"))
    all_rows = all_rows.where(F.col("vec_id").isNotNull() & F.coalesce(good, F.lit(False))).withColumn("row", F.monotonically_increasing_id())
    all_rows = stage(all_rows.withColumn("size", F.size("v")), "vectors")
    lengths = all_rows.groupBy("size").agg(F.count("*").alias("n"), F.count_if("asks").alias("asked"))
    counts = {r["size"]: r["n"] for r in lengths.where("asked > 0").collect()}  # a length is at most that of an array
    if not counts:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    centres = {}
    for size, n in counts.items():
        some = all_rows.where(F.col("size") == size).orderBy(F.xxhash64("row", F.lit(5))).limit(SAMPLE).select("v").collect()
        x = np.array([r["v"] for r in some], float).reshape(len(some), -1)
        wanted = min(CENTRES, max(-(-n // (DATA_BLOCK // 2)), min(LEAST_BLOCKS, -(-n // LEAST_BLOCK)), 1))
        centres[size] = x[farthest_first(x, wanted)[0]] if size else x[:1]
    data = all_rows.where(F.col("size").isin(list(counts))).select("size", "vec_id", "row", "v", "asks")
    data = stage(data.mapInPandas(_nearest(centres), "size int, vec_id long, row long, v array<double>, asks boolean, part int"), "vectors-dealt")
    cuts = data.groupBy("size", "part").agg(F.ceil(F.count("*") / DATA_BLOCK).cast("int").alias("cuts"))  # CENTRES rows a length
    dealt = data.join(F.broadcast(cuts), ["size", "part"]).withColumn("cut", F.pmod(F.xxhash64("row", F.lit(1)), F.col("cuts")).cast("int"))
    trees = stage(dealt.groupBy("size", "part", "cut").applyInPandas(_build(scale), TREE).withColumn("block", F.monotonically_increasing_id()), "vector-trees")
    # Centre and radius of each block: one row for DATA_BLOCK vectors or a centre.
    known: dict[int, tuple] = {}
    for r in trees.select("size", "block", "centre", "radius").collect():
        names, points, radii = known.setdefault(r["size"], ([], [], []))
        names.append(r["block"])
        points.append(r["centre"])
        radii.append(r["radius"])
    known = {size: (names, np.array(points, float).reshape(len(names), -1), np.array(radii)) for size, (names, points, radii) in known.items()}
    nan, nowhere = F.lit(float("nan")), F.lit(-1).cast("long")
    schema = "size int, vec_id long, row long, v array<double>, worst double, home long, blocks array<long>"

    def visit(asks: DataFrame, homes: bool) -> DataFrame:
        sent = asks.mapInPandas(_bounds(known, scale, homes), schema).select("vec_id", "row", "v", "worst", F.explode("blocks").alias("block"))
        sent = stage(sent, "queries-sent")
        load = sent.groupBy("block").agg(F.ceil(F.count("*") / QUERY_BLOCK).cast("int").alias("groups"))  # a row a block
        left = sent.join(F.broadcast(load), "block").withColumn("group", F.pmod(F.xxhash64("row", F.lit(2)), F.col("groups")).cast("int")).drop("groups")
        right = trees.select("block", "most", "tree").join(F.broadcast(load), "block").withColumn("group", F.explode(F.sequence(F.lit(0), F.col("groups") - 1))).drop("groups")
        found = left.groupBy("block", "group").cogroup(right.groupBy("block", "group")).applyInPandas(_search(k, scale), FOUND)
        return stage(found, "queries-found").join(sent.select(F.col("row").alias("query_row"), "block").distinct(), "query_row") if homes else stage(found, "queries-found")

    asks = data.where("asks").select("size", "vec_id", "row", "v")
    first = visit(asks.select("*", nan.alias("worst"), nowhere.alias("home")), True)
    reached = first.groupBy("query_row").agg(F.count("*").alias("n"), F.min("score").cast("double").alias("least"), F.first("block").alias("at"))
    again = asks.join(reached, asks["row"] == reached["query_row"], "left")
    again = again.select("size", "vec_id", "row", "v", F.when(F.col("n") >= k, F.col("least")).otherwise(nan).alias("worst"), F.coalesce("at", nowhere).alias("home"))
    best = first.drop("block").select("query_id", "query_row", "vec_id", "row", "score").unionByName(visit(again, False))
    order = Window.partitionBy("query_row").orderBy(F.desc("score"), "vec_id", "row")
    return best.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op5_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), F.col("vec_id") % 50 == 0)


OP5_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.e, c.e)::BIGINT AS score
  FROM v q JOIN v c ON q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id
), r AS (
  SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank FROM s
)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""
