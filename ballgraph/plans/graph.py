"""The undirected graph: a table of vertices and a table of arcs in both directions."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Graph:
    """``vertices(id)`` holds isolated vertices too; ``edges(src, dst)`` is symmetric, distinct, free of loops."""

    vertices: DataFrame
    edges: DataFrame
    counted: tuple[int, int] | None = None  # rows of both when they are written tables

    @property
    def arcs(self) -> DataFrame:
        return self.edges.where("src < dst")

    def validate(self, policy: str = "drop") -> Graph:
        """Edges whose ends are null or no vertices go, or raise under ``policy='fail'``."""
        named = self.edges.where("src is not null and dst is not null")
        for end in ("src", "dst"):
            named = named.join(self.vertices.withColumnRenamed("id", end), end, "left_semi")
        if policy == "fail" and self.edges.exceptAll(named.select("src", "dst")).limit(1).count():
            raise ValueError("edges with null or unknown ends")
        return Graph(self.vertices, named.select("src", "dst"))


def normalize(pairs: DataFrame, vertices: DataFrame | None = None) -> Graph:
    """A graph of ``pairs(src, dst)``; without ``vertices`` those are the ends."""
    ends = pairs.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst")).where("src is not null and dst is not null")
    loose = ends.where("src <> dst")
    both = loose.select(F.explode(F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))).alias("e"))
    edges = both.select("e.src", "e.dst").distinct()
    if vertices is None:
        vertices = ends.select(F.explode(F.array("src", "dst")).alias("id"))
    return Graph(vertices.select(F.col(vertices.columns[0]).cast("long").alias("id")).where("id is not null").distinct(), edges)


def settle(g: Graph) -> Graph:
    """``g`` written once and read back, the arcs of a vertex side by side. Methods that go over the edges in rounds should be given a settled graph.

    The arcs are rebalanced by source, which splits hubs that would make a partition too large.
    """
    from ballgraph.plans.state import Scratch

    scratch = Scratch(g.vertices.sparkSession, "graph")
    vertices = scratch.write(g.vertices, "vertices")
    n = scratch.observed["rows"]
    edges = scratch.write(g.edges.hint("rebalance", "src").sortWithinPartitions("src", "dst"), "edges")
    return Graph(vertices, edges, (n, scratch.observed["rows"]))


def degrees(g: Graph) -> DataFrame:
    counted = g.edges.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("deg"))
    return g.vertices.join(counted, "id", "left").select("id", F.coalesce("deg", F.lit(0)).cast("long").alias("deg"))


def adjacency(g: Graph) -> DataFrame:
    return g.edges.groupBy(F.col("src").alias("id")).agg(F.sort_array(F.collect_list("dst")).alias("nbrs"))


def shuffle_labels(g: Graph, n: int, seed: int = 1) -> Graph:
    """Ids 0..n-1 renamed by x -> a*x + b modulo n, a bijection; products stay below 2**63 for n < 2**31."""
    a = next(x for x in range(n // 2 + 1 + seed * 7919 % max(n, 1), 10 * n + 10 * seed + 7927) if math.gcd(x % n if n > 1 else 1, n) == 1) % max(n, 1) if n > 1 else 0
    to = lambda c: ((F.col(c) * a + seed) % n).cast("long")
    return Graph(g.vertices.select(to("id").alias("id")), g.edges.select(to("src").alias("src"), to("dst").alias("dst")))


def subgraph(g: Graph, ids: DataFrame) -> Graph:
    """The graph induced on ``ids(id)``."""
    keep = ids.select("id").distinct()
    edges = g.edges.join(keep.withColumnRenamed("id", "src"), "src", "left_semi").join(keep.withColumnRenamed("id", "dst"), "dst", "left_semi")
    return Graph(g.vertices.join(keep, "id", "left_semi"), edges.select("src", "dst"))


def component_of(labels: DataFrame, ids: DataFrame) -> DataFrame:
    """Rows of ``labels(id, component)`` in a component that holds one of ``ids(id)``."""
    named = labels.join(ids.select("id").distinct(), "id", "left_semi").select("component").distinct()
    return labels.join(named, "component", "left_semi").select("id", "component")


def index_vertices(pairs: DataFrame, left: str, right: str) -> tuple[DataFrame, DataFrame]:
    """String or composite keys as ids: ``(ids(key, id), pairs(src, dst))``; the id is a 60-bit hash of the key."""
    from ballgraph.functions.draws import text_draw

    keys = pairs.select(F.explode(F.array(F.col(left).cast("string"), F.col(right).cast("string"))).alias("key")).distinct()
    return keys.withColumn("id", text_draw(F.col("key"))), pairs.select(text_draw(F.col(left).cast("string")).alias("src"), text_draw(F.col(right).cast("string")).alias("dst"))
