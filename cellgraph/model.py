"""Graphs as two DataFrames, and what partitioners return."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Graph:
    """``vertices`` (id, ...) and ``edges`` (src, dst[, weight]).  An undirected graph holds both arcs of an edge."""

    vertices: DataFrame
    edges: DataFrame
    directed: bool = False
    weight: str | None = None

    def undirected(self) -> Graph:
        """Both arcs of every edge, once each; a parallel arc keeps the least weight."""
        if not self.directed:
            return self
        cols = ["src", "dst"] + ([self.weight] if self.weight else [])
        both = self.edges.select(*cols).unionByName(self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *cols[2:]))
        both = both.groupBy("src", "dst").agg(F.min(self.weight).alias(self.weight)) if self.weight else both.distinct()
        return replace(self, edges=both, directed=False)

    def reversed(self) -> Graph:
        rest = [c for c in self.edges.columns if c not in ("src", "dst")]
        return replace(self, edges=self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *rest))

    def clean(self) -> Graph:
        """Without self-loops, arcs of null ends and parallel arcs (the least weight stays)."""
        arcs = self.edges.where("src <> dst")
        arcs = arcs.groupBy("src", "dst").agg(F.min(self.weight).alias(self.weight)) if self.weight else arcs.select("src", "dst").distinct()
        return replace(self, edges=arcs)

    def induced(self, keep: Column) -> Graph:
        """The subgraph of the vertices for which ``keep`` holds."""
        inside = self.vertices.where(keep)
        ids = inside.select("id")
        arcs = self.edges.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi")
        return replace(self, vertices=inside, edges=arcs.select(*self.edges.columns))

    def with_out_degree(self) -> DataFrame:
        """Vertices with out_degree, isolated ones and sinks at 0."""
        degrees = self.edges.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("out_degree"))
        return self.vertices.join(degrees, "id", "left").withColumn("out_degree", F.coalesce("out_degree", F.lit(0)))

    def register(self, prefix: str) -> None:
        """Temporary views <prefix>_vertices and <prefix>_edges."""
        self.vertices.createOrReplaceTempView(f"{prefix}_vertices")
        self.edges.createOrReplaceTempView(f"{prefix}_edges")

    def validate(self) -> None:
        kinds = dict(self.vertices.dtypes)
        if kinds.get("id") != "bigint" or any(dict(self.edges.dtypes).get(c) != "bigint" for c in ("src", "dst")):
            raise ValueError("vertices need a BIGINT id, edges BIGINT src and dst")
        if self.weight and self.weight not in self.edges.columns:
            raise ValueError(f"edges have no column {self.weight}")


@dataclass(frozen=True)
class Blocks:
    """``assign`` (id, block): every vertex in exactly one block.  ``rounds`` says how they were found, ``connected`` that
    the partitioner makes connected blocks only, so that nobody needs to look, ``seconds`` what its phases took.
    """

    assign: DataFrame
    rounds: tuple[dict, ...] = ()
    connected: bool = False
    seconds: tuple[tuple[str, float], ...] = ()

    def sizes(self) -> DataFrame:
        return self.assign.groupBy("block").agg(F.count("*").alias("size"))
