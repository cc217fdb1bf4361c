"""Reading tables, edge lists and adjacency arrays; writing graphs and labels."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ballgraph.plans.graph import Graph


def load_table(spark: SparkSession, sf_dir: str, name: str, where: str | None = None) -> DataFrame:
    """A table, or its rows that meet a condition, which Parquet gets as a pushed filter."""
    table = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return table.where(where) if where else table


def read_edges(spark: SparkSession, path: str, fmt: str = "csv", comment: str = "#", sep: str = "\t") -> DataFrame:
    """An edge list ``(src, dst)`` from csv (comment lines, separated), json, orc or parquet."""
    if fmt == "csv":
        return spark.read.schema("src long, dst long").csv(path, sep=sep, comment=comment)
    return spark.read.format(fmt).load(path).select(F.col("src").cast("long"), F.col("dst").cast("long"))


def read_adjacency(offsets: DataFrame, targets: DataFrame) -> DataFrame:
    """``offsets(id, first)`` and ``targets(place, dst)`` of an adjacency array as ``(src, dst)``.

    A vertex owns the places from its own offset up to the next one's.
    """
    m = targets.agg(F.count(F.lit(1)).alias("m"))
    ends = offsets.select("id", "first", F.lead("first").over(Window.orderBy("id")).alias("next")).crossJoin(F.broadcast(m))
    owned = ends.withColumn("last", F.coalesce("next", "m") - 1).where("last >= first")
    places = owned.select(F.col("id").alias("src"), F.explode(F.sequence("first", "last")).alias("place"))
    return places.join(targets, "place").select("src", "dst")


def write_graph(g: Graph, table: str, buckets: int = 64) -> None:
    """Edges as a table bucketed and sorted by source, vertices bucketed by id: later joins need no shuffle of them."""
    g.edges.write.bucketBy(buckets, "src").sortBy("src").mode("overwrite").saveAsTable(f"{table}_edges")
    g.vertices.write.bucketBy(buckets, "id").sortBy("id").mode("overwrite").saveAsTable(f"{table}_vertices")


def read_graph(spark: SparkSession, table: str) -> Graph:
    return Graph(spark.table(f"{table}_vertices"), spark.table(f"{table}_edges"))


def write_labels(labels: DataFrame, path: str) -> None:
    labels.write.mode("overwrite").parquet(path)


def write_runs(runs: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Rows of measures (``measures.RUNS``, ``LEVELS`` or ``ROUNDS``) added to those that ``path`` has, as parquet or json."""
    runs.write.mode("append").format(fmt).save(path)


def register_graph(spark: SparkSession, g: Graph, name: str) -> None:
    g.vertices.createOrReplaceTempView(f"{name}_vertices")
    g.edges.createOrReplaceTempView(f"{name}_edges")
