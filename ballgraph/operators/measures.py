"""Cost and accuracy measures of graphs, decompositions and runs."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ballgraph.operators.contract import Run
from ballgraph.operators.decompose import filter_edges
from ballgraph.plans.graph import Graph, degrees

LEVELS = "level int, n long, m_dir long, inter_dir long, kept_dir long, rounds int, parts long, singletons long"
ROUNDS = "level int, round int, frontier long, inspected long, contested long, arrivals long, share double, mode string"
RUNS = "method string, graph string, beta double, cores int, trial int, phase string, seconds double"


def graph_stats(g: Graph) -> DataFrame:
    """One row: n, m (undirected), isolated, smallest, mean and largest degree."""
    return degrees(g).agg(
        F.count(F.lit(1)).alias("n"),
        (F.coalesce(F.sum("deg"), F.lit(0)) / 2).cast("long").alias("m"),
        F.count_if(F.col("deg") == 0).alias("isolated"),
        F.min("deg").alias("deg_min"),
        F.round(F.avg("deg"), 6).alias("deg_avg"),
        F.max("deg").alias("deg_max"),
    )


def degree_histogram(g: Graph) -> DataFrame:
    """Vertices by floor(log2(degree)); -1 holds the isolated ones."""
    bucket = F.when(F.col("deg") == 0, F.lit(-1)).otherwise(F.length(F.bin("deg")) - 1).cast("int")
    return degrees(g).groupBy(bucket.alias("log2_deg")).agg(F.count(F.lit(1)).alias("vertices"))


def decomposition_quality(g: Graph, claims: DataFrame, starts: DataFrame) -> DataFrame:
    """One row: parts, singletons, cut arcs, cut share and the largest radius found by the rounds."""
    parts = claims.groupBy("center").agg(F.count(F.lit(1)).alias("size"), F.max("claim_round").alias("last"))
    first = claims.where("id = center").select(F.col("id").alias("center"), F.col("claim_round").alias("first"))
    sized = parts.join(first, "center").agg(F.count(F.lit(1)).alias("parts"), F.count_if(F.col("size") == 1).alias("singletons"), F.max(F.col("last") - F.col("first")).cast("long").alias("radius"))
    cut = filter_edges(g.edges, claims).agg(F.count(F.lit(1)).alias("cut_dir"))
    total = g.edges.agg(F.count(F.lit(1)).alias("m_dir"))
    return sized.crossJoin(cut).crossJoin(total).select("parts", "singletons", "radius", "cut_dir", F.round(F.col("cut_dir") / F.greatest("m_dir", F.lit(1)), 6).alias("cut_share"))


def same_partition(a: DataFrame, b: DataFrame) -> bool:
    """Whether two labelings ``(id, component)`` part the vertices alike."""
    both = a.select("id", F.col("component").alias("a")).join(b.select("id", F.col("component").alias("b")), "id", "full")
    row = both.select("a", "b").distinct().agg(F.count(F.lit(1)).alias("n"), F.countDistinct("a").alias("na"), F.countDistinct("b").alias("nb"), F.count_if(F.col("a").isNull() | F.col("b").isNull()).alias("lone")).first()
    return row["n"] == row["na"] == row["nb"] and not row["lone"]


def level_stats(spark: SparkSession, run: Run) -> DataFrame:
    keys = [x.split()[0] for x in LEVELS.split(", ")]
    return spark.createDataFrame([tuple(r[k] for k in keys) for r in run.levels], LEVELS)


def round_stats(spark: SparkSession, run: Run) -> DataFrame:
    keys = [x.split()[0] for x in ROUNDS.split(", ")]
    return spark.createDataFrame([tuple(r[k] for k in keys) for r in run.rounds], ROUNDS)


def bound_report(run: Run, beta: float, tie: str) -> list[dict]:
    """Share of arcs left at each level against its expected bound, before and after duplicates go."""
    bound = beta if tie == "min" else 2 * beta
    return [{"level": r["level"], "bound": bound, "inter_share": r["inter_dir"] / r["m_dir"], "kept_share": r["kept_dir"] / r["m_dir"]} for r in run.levels]


def time_method(run: Callable[[], DataFrame], trials: int = 3) -> tuple[float, list[float]]:
    """Median of the wall seconds of ``trials`` runs, each written to no sink, and all of them."""
    seen = []
    for _ in range(trials):
        began = time.perf_counter()
        run().write.format("noop").mode("overwrite").save()
        seen.append(time.perf_counter() - began)
    return statistics.median(seen), seen


def phase_shares(seconds: dict[str, float]) -> dict[str, float]:
    total = sum(seconds.values())
    return {k: v / total if total else 0.0 for k, v in seconds.items()}


def speedup(one: float, many: float) -> float:
    return one / many if many else float("inf")


def speedup_vs_best_serial(serial: dict[str, float], parallel: dict[str, float]) -> float:
    """Seconds of the fastest serial method over those of the fastest parallel one."""
    return speedup(min(serial.values()), min(parallel.values()))


def frontier_shares(claims: DataFrame, n: int) -> DataFrame:
    """``(round, frontier, share)``: vertices claimed in each round, and their share of all, which decides between push and pull."""
    sizes = claims.groupBy(F.col("claim_round").alias("round")).agg(F.count(F.lit(1)).alias("frontier"))
    return sizes.withColumn("share", F.round(F.col("frontier") / F.lit(n), 6))


def stage_costs(spark: SparkSession, first_stage: int = 0) -> dict[str, float]:
    """Tasks, shuffled and spilled bytes of the finished stages from ``first_stage`` on, and the worst skew: longest task over the mean.

    Spark's own store of stages answers, which keeps the last ``spark.ui.retainedStages`` of them.
    """
    gateway, store = spark.sparkContext._gateway, spark.sparkContext._jsc.sc().statusStore()
    none = gateway.new_array(gateway.jvm.double, 0)
    stages = [s for s in _listed(store.stageList(None, False, False, none, None)) if s.stageId() >= first_stage and s.numCompleteTasks()]
    sums = {k: float(sum(getattr(s, f)() for s in stages)) for k, f in (("tasks", "numCompleteTasks"), ("shuffle_bytes", "shuffleWriteBytes"), ("memory_spilled", "memoryBytesSpilled"), ("disk_spilled", "diskBytesSpilled"))}
    skew = 1.0
    for s in stages:
        runs = [t.taskMetrics().get().executorRunTime() for t in _listed(store.taskList(s.stageId(), s.attemptId(), 100_000)) if t.taskMetrics().isDefined()] if s.numCompleteTasks() > 1 else []
        if sum(runs):
            skew = max(skew, max(runs) * len(runs) / sum(runs))
    return sums | {"stages": float(len(stages)), "skew": round(skew, 3)}


def _listed(seq) -> list:
    return [seq.apply(k) for k in range(seq.size())]
