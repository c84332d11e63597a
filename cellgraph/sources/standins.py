"""Graphs made from the given tables, one for each kind of graph of the experiments.

Entity ids are key * 8 + type: 0 region, 1 nation, 2 customer, 3 supplier, 4 part, 5 order, 6 priority,
7 conversation turn.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from cellgraph.model import Graph
from cellgraph.operators.recode import recode_ids
from cellgraph.sources.tables import table

ANCHOR = r'<li><a href="/[^"]*">([^<]*)</a></li>'
HOST = r"^https?://([^/?#]+)"


def _both(links: DataFrame, *more: str) -> DataFrame:
    links = links.where("a <> b")
    there = links.select(F.col("a").alias("src"), F.col("b").alias("dst"), *more)
    return there.unionAll(links.select(F.col("b").alias("src"), F.col("a").alias("dst"), *more)).distinct()


def _pair(df: DataFrame, a: str, b: str) -> DataFrame:
    return df.selectExpr(f"CAST({a} AS BIGINT) AS a", f"CAST({b} AS BIGINT) AS b")


def entity_graph(spark: SparkSession, sf_dir: str) -> Graph:
    """Foreign-key links, priorities and conversation turns: hubs, one giant component and many small ones."""
    t = lambda name: table(spark, sf_dir, name)
    turn = Window.partitionBy("conv_id").orderBy("turn")
    turns = t("conversations").select((F.col("conv_id") * 64 + F.col("turn")).alias("a"), (F.col("conv_id") * 64 + F.lead("turn").over(turn)).alias("b"))
    items = t("lineitem")
    links = [
        _pair(t("nation"), "n_regionkey * 8", "n_nationkey * 8 + 1"),
        _pair(t("customer"), "c_nationkey * 8 + 1", "c_custkey * 8 + 2"),
        _pair(t("supplier"), "s_nationkey * 8 + 1", "s_suppkey * 8 + 3"),
        _pair(t("orders"), "o_custkey * 8 + 2", "o_orderkey * 8 + 5"),
        _pair(items, "l_orderkey * 8 + 5", "l_partkey * 8 + 4").distinct(),
        _pair(items, "l_orderkey * 8 + 5", "l_suppkey * 8 + 3").distinct(),
        _pair(t("orders"), "o_orderkey * 8 + 5", "CAST(substring(o_orderpriority, 1, 1) AS BIGINT) * 8 + 6"),
        _pair(turns.where("b IS NOT NULL"), "a * 8 + 7", "b * 8 + 7"),
    ]
    keys = [("region", "r_regionkey", 0), ("nation", "n_nationkey", 1), ("customer", "c_custkey", 2), ("supplier", "s_suppkey", 3), ("part", "p_partkey", 4), ("orders", "o_orderkey", 5)]
    vertices = [t(name).selectExpr(f"CAST({key} AS BIGINT) * 8 + {kind} AS id") for name, key, kind in keys]
    vertices.append(t("orders").selectExpr("CAST(substring(o_orderpriority, 1, 1) AS BIGINT) * 8 + 6 AS id").distinct())
    vertices.append(t("conversations").selectExpr("(conv_id * 64 + turn) * 8 + 7 AS id").distinct())
    return Graph(_union(vertices), _both(_union(links)))


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionAll(f)
    return out


def copurchase_graph(spark: SparkSession, sf_dir: str) -> Graph:
    """Parts that stand in the same order: dense, small diameter."""
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()
    other = items.withColumnRenamed("l_partkey", "dst")
    arcs = items.join(other, "l_orderkey").where("l_partkey <> dst").select(F.col("l_partkey").alias("src"), "dst").distinct()
    return Graph(table(spark, sf_dir, "part").select(F.col("p_partkey").cast("long").alias("id")), arcs)


def handoff_graph(spark: SparkSession, sf_dir: str) -> Graph:
    """User of an event to the user of the next event by event_id; weight counts."""
    e = table(spark, sf_dir, "events").select("event_id", "user_id")
    nxt = e.select((F.col("event_id") - 1).alias("event_id"), F.col("user_id").alias("dst"))
    arcs = e.join(nxt, "event_id").where("user_id <> dst").groupBy(F.col("user_id").alias("src"), "dst").agg(F.count("*").alias("weight"))
    return Graph(e.select(F.col("user_id").alias("id")).distinct(), arcs, directed=True, weight="weight")


def _road(keys: DataFrame) -> Graph:
    n = keys.agg(F.count("*").alias("n")).select(F.ceil(F.sqrt("n")).cast("long").alias("w"))
    cells = keys.crossJoin(F.broadcast(n))  # one row: the width of the lattice
    vertices = cells.select("id", (F.col("id") % F.col("w")).cast("double").alias("x"), F.expr("CAST(id div w AS DOUBLE)").alias("y"))
    right = cells.where("id % w <> w - 1 AND (7 * id + id div w) % 5 <> 0").select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"))
    down = cells.where("(11 * id + id div w) % 3 <> 0").select(F.col("id").alias("a"), (F.col("id") + F.col("w")).alias("b"))
    links = right.unionAll(down).join(keys.withColumnRenamed("id", "b"), "b", "left_semi").withColumn("weight", F.expr("1 + (31 * a + 17 * b) % 9"))
    return Graph(vertices, _both(links, "weight"), weight="weight")


def road_orders(spark: SparkSession, sf_dir: str) -> Graph:
    """A lattice of order keys with missing streets: large diameter, small degree, coordinates, lengths."""
    return _road(table(spark, sf_dir, "orders").select(F.col("o_orderkey").cast("long").alias("id")))


def road_parts(spark: SparkSession, sf_dir: str) -> Graph:
    return _road(table(spark, sf_dir, "part").select(F.col("p_partkey").cast("long").alias("id")))


def lattice_width(n: int) -> int:
    w = int(n**0.5)
    while w * w < n:
        w += 1
    return w


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Page id, url and host."""
    return table(spark, sf_dir, "pages").select(F.col("page_id").alias("id"), "url", F.regexp_extract("url", HOST, 1).alias("host"))


def web_anchor(spark: SparkSession, sf_dir: str) -> Graph:
    """A page links to the first page (by id) whose first anchor word is one of its own anchor words."""
    words = table(spark, sf_dir, "pages").select(F.col("page_id").alias("id"), F.regexp_extract_all("html", F.lit(ANCHOR), F.lit(1)).alias("w"))
    target = words.where(F.size("w") > 0).groupBy(F.get("w", F.lit(0)).alias("word")).agg(F.min("id").alias("dst"))
    arcs = words.select(F.col("id").alias("src"), F.explode("w").alias("word")).join(target, "word").where("src <> dst").select("src", "dst").distinct()
    return Graph(pages(spark, sf_dir), arcs, directed=True)


def web_host(spark: SparkSession, sf_dir: str) -> Graph:
    """Anchors, the next page of the same host and the first page of the host."""
    g, p = web_anchor(spark, sf_dir), pages(spark, sf_dir)
    by = Window.partitionBy("host").orderBy("id")
    first = p.groupBy("host").agg(F.min("id").alias("dst"))
    nxt = p.select(F.col("id").alias("src"), F.lead("id").over(by).alias("dst")).where("dst IS NOT NULL")
    to_first = p.join(first, "host").select(F.col("id").alias("src"), "dst").where("src <> dst")
    return Graph(g.vertices, g.edges.unionAll(nxt).unionAll(to_first).distinct(), directed=True)


def web_url(spark: SparkSession, sf_dir: str) -> Graph:
    """A page links to host/word for each of its anchors; targets are vertices of their own, numbered by name."""
    p = table(spark, sf_dir, "pages").select(F.col("page_id").alias("src"), F.regexp_extract("url", HOST, 1).alias("host"), F.explode(F.regexp_extract_all("html", F.lit(ANCHOR), F.lit(1))).alias("word"))
    named = p.select("src", F.concat_ws("/", "host", "word").alias("name")).distinct()
    ids = recode_ids(named.select("name"), "name", "dst").withColumn("dst", F.col("dst") + 1_000_000_001)
    own = table(spark, sf_dir, "pages").select(F.col("page_id").alias("id"))
    return Graph(own.unionAll(ids.select("dst")), named.join(ids, "name").select("src", "dst"), directed=True)


def conversation_chains(spark: SparkSession, sf_dir: str) -> Graph:
    """Consecutive turns: many small paths."""
    c = table(spark, sf_dir, "conversations").select("conv_id", "turn", (F.col("conv_id") * 64 + F.col("turn")).alias("id"))
    links = c.select(F.col("id").alias("a"), F.lead("id").over(Window.partitionBy("conv_id").orderBy("turn")).alias("b")).where("b IS NOT NULL")
    return Graph(c.select("id").distinct(), _both(links))


def dup_docs(spark: SparkSession, sf_dir: str) -> Graph:
    """Documents of one text linked to the first of them; most vertices are isolated."""
    d = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("id"), F.sha2(F.col("text"), 256).alias("key"))
    first = d.groupBy("key").agg(F.min("id").alias("b"))
    return Graph(d.select("id"), _both(d.join(first, "key").select(F.col("id").alias("a"), "b")))


def vector_plane(spark: SparkSession, sf_dir: str) -> DataFrame:
    """id, x and y of each vector: its first two components."""
    e = table(spark, sf_dir, "embeddings")
    return e.select(F.col("vec_id").alias("id"), F.col("embedding")[0].cast("double").alias("x"), F.col("embedding")[1].cast("double").alias("y"))


def random_graph(spark: SparkSession, n: int, average_degree: int = 20, seed: int = 1) -> Graph:
    """Undirected graph with hashed end points, for scalability runs."""
    links = spark.range(n * average_degree // 2).select(F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(n)).alias("a"), F.pmod(F.xxhash64("id", F.lit(seed + 1)), F.lit(n)).alias("b"))
    return Graph(spark.range(n), _both(links))
