"""Breadth-first search that pushes from small frontiers and pulls into large unvisited rests."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ballgraph.config import BROADCAST_ROWS
from ballgraph.operators.decompose import MOST_FOLDERS
from ballgraph.plans.graph import Graph, degrees
from ballgraph.plans.state import Scratch

SEARCH = "id long, dist int, parent long, source long"


def largest_degree(g: Graph) -> int:
    """The vertex of largest degree, the smallest id among equals; raises on an empty graph."""
    top = degrees(g).orderBy(F.desc("deg"), "id").limit(1).collect()
    if not top:
        raise ValueError("the graph has no vertex")
    return top[0]["id"]


def bfs(g: Graph, source: int, pull_threshold: float = 0.20, n: int | None = None, broadcast_rows: int = BROADCAST_ROWS, compact_vertices: int = 1_000_000) -> DataFrame:
    """``(id, dist, parent, source)`` of the vertices reached; the parent is the smallest id one level up.

    As in ``decompose``, targets are held against the last two levels only, and once half of more than
    ``compact_vertices`` vertices are done, the arcs of the others are written anew.
    """
    spark = g.vertices.sparkSession
    scratch = Scratch(spark, "bfs")
    n = g.vertices.count() if n is None else n
    seed = g.vertices.where(F.col("id") == source).select("id", F.lit(0).alias("dist"), F.col("id").alias("parent"), F.lit(source).cast("long").alias("source"))
    frontier = scratch.write(seed, "level0")
    size, paths = scratch.observed["rows"], [f"{scratch.root}/level0"]
    visited, level = frontier, 0
    near, size_near = frontier, size  # the last two levels: no other visited vertex is a neighbour of the frontier
    live, done, dropped = g.edges, size, 0  # arcs still of use, and vertices whose arcs are no more among them
    while size:
        side = frontier.select(F.col("id").alias("at"))
        side = F.broadcast(side) if size <= broadcast_rows else side
        if size > pull_threshold * n:
            waiting = live.join(visited.select(F.col("id").alias("src")), "src", "left_anti")
            met = waiting.join(side, F.col("dst") == F.col("at")).select(F.col("src").alias("id"), F.col("dst").alias("parent"))
        else:
            seen = near.select("id")
            seen = F.broadcast(seen) if size_near <= broadcast_rows else seen
            met = live.join(side, F.col("src") == F.col("at")).select(F.col("dst").alias("id"), F.col("src").alias("parent")).join(seen, "id", "left_anti")
        level += 1
        found = met.groupBy("id").agg(F.min("parent").alias("parent")).select("id", F.lit(level).alias("dist"), "parent", F.lit(source).cast("long").alias("source"))
        before, size_before = frontier, size
        frontier = scratch.write(found, f"level{level}")
        size = scratch.observed["rows"]
        near, size_near = frontier.unionByName(before), size + size_before
        done += size
        if size:
            paths.append(f"{scratch.root}/level{level}")
            visited = spark.read.schema(SEARCH).parquet(*paths)
            if len(paths) > MOST_FOLDERS:
                scratch.write(visited, f"merged{level}")
                paths = [f"{scratch.root}/merged{level}"]
                visited = spark.read.schema(SEARCH).parquet(*paths)
            if 2 * (done - size - dropped) > n - dropped > compact_vertices:
                dropped = done - size
                spent = visited.where(F.col("dist") < level).select(F.col("id").alias("src"))
                live = scratch.write(g.edges.join(spent, "src", "left_anti").select("src", "dst"), f"live{level}")
    return visited


def bfs_each(g: Graph, max_components: int = 200) -> DataFrame:
    """One search after the other, from the smallest vertex not reached; raises beyond ``max_components`` with edges.

    Isolated vertices name themselves and need no search.
    """
    spark = g.vertices.sparkSession
    scratch = Scratch(spark, "each")
    rest = scratch.write(g.edges, "edges")
    out = g.vertices.select("id").join(rest.select(F.col("src").alias("id")).distinct(), "id", "left_anti").select("id", F.col("id").alias("component"))
    parts, k = [], 0
    n = g.vertices.count()
    while (least := rest.agg(F.min("src")).first()[0]) is not None:
        if k >= max_components:
            raise RuntimeError(f"more than {max_components} components")
        found = scratch.write(bfs(Graph(g.vertices, rest), least, n=n).select("id", F.lit(least).cast("long").alias("component")), f"found{k}")
        parts.append(f"{scratch.root}/found{k}")
        rest = scratch.write(rest.join(found.select(F.col("id").alias("src")), "src", "left_anti"), f"rest{k}")
        k += 1
    return out.unionByName(spark.read.schema("id long, component long").parquet(*parts)) if parts else out
