"""Contracting balls to vertices, and connected components by doing so until no edge is left."""

from __future__ import annotations

import json
import time
from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ballgraph.config import RunConfig
from ballgraph.operators.decompose import Decomposition, decompose, exact_shift, filter_edges
from ballgraph.operators.schedules import exact_rank, start_times
from ballgraph.operators.tail import finish
from ballgraph.plans.graph import Graph, settle
from ballgraph.plans.state import Scratch

Decomposer = Callable[[Graph, RunConfig, int], Decomposition]


@dataclass
class Run:
    """Components with the record of levels and rounds that made them."""

    components: DataFrame
    levels: list[dict] = field(default_factory=list)
    rounds: list[dict] = field(default_factory=list)
    seconds: dict[str, float] = field(default_factory=dict)  # wall time by phase: init, push, pull, contract, tail

    def spend(self, phase: str, seconds: float) -> None:
        self.seconds[phase] = self.seconds.get(phase, 0.0) + seconds


def grow_balls(g: Graph, cfg: RunConfig, level: int) -> Decomposition:
    return decompose(g, start_times(g.vertices, cfg, level), cfg, level=level)


def grow_exact(g: Graph, cfg: RunConfig, level: int) -> Decomposition:
    """Balls by the exact shifted distance; needs a schedule with shifts."""
    timed = replace(cfg, schedule="exponential")
    found = exact_shift(g, start_times(g.vertices, timed, level))
    return Decomposition(found.select("id", "center", F.lit(0).cast("long").alias("frac"), F.floor(F.col("arrival") / 1_000_000).cast("int").alias("claim_round")))


def contract(g: Graph, claims: DataFrame, dedup: bool = True) -> DataFrame:
    """``(src, dst)`` arcs between centers of different balls; one for each pair unless ``dedup`` is off."""
    out = filter_edges(g.edges, claims).select(F.col("c_src").alias("src"), F.col("c_dst").alias("dst"))
    return out.distinct() if dedup else out


def contracted(g: Graph, found: Decomposition) -> DataFrame:
    """``(src, dst, copies)`` between centers: what the rounds have judged, or else a pass over all arcs."""
    if found.kept is not None:
        return found.kept
    return contract(g, found.claims, dedup=False).groupBy("src", "dst").agg(F.count(F.lit(1)).alias("copies"))


def renumber_dense(ids: DataFrame) -> DataFrame:
    """``(id, next_id)`` with next ids 0..k-1 in the order of ids."""
    return exact_rank(ids.select("id"), ["id"]).select("id", (F.col("rank") - 1).alias("next_id"))


def compose_labels(lower: DataFrame, upper: DataFrame) -> DataFrame:
    """``(id, label)``: the upper label of the lower label, the lower one itself where there is none."""
    up = upper.select(F.col("id").alias("label"), F.col("label").alias("__up"))
    return lower.join(up, "label", "left").select("id", F.coalesce("__up", "label").alias("label"))


def canonicalize(labels: DataFrame) -> DataFrame:
    """``(id, component)`` with each component named by its smallest id."""
    least = labels.groupBy("label").agg(F.min("id").alias("component"))
    return labels.join(least, "label").select("id", "component")


def contract_loop(g: Graph, cfg: RunConfig = RunConfig(), decomposer: Decomposer = grow_balls, at: str | None = None) -> Run:
    """Decompose, contract and go on with the contracted graph until it has no edge; then compose labels.

    Levels of up to ``local_rows`` counted rows run in one task with the same results. With a folder ``at``
    every finished level stays there, and a run of the same graph and settings that was broken off goes on
    after the last one.
    """
    spark = g.vertices.sparkSession
    scratch = Scratch(spark, "levels", at)
    g = g if g.counted else settle(g)
    vertices, edges, (n, m) = g.vertices, g.edges, g.counted
    run, maps = Run(vertices.select("id", F.col("id").alias("component"))), []
    level = 0
    while f"done{level}" in scratch.finished() if at else False:
        record = json.loads(spark.read.schema("record string").parquet(f"{scratch.root}/done{level}").first()[0])
        run.levels.append(record["level"])
        run.rounds += record["rounds"]
        maps.append(spark.read.schema("id long, label long").parquet(f"{scratch.root}/map{level}"))
        level += 1
        vertices = spark.read.schema("id long").parquet(f"{scratch.root}/vertices{level}")
        edges = spark.read.schema("src long, dst long, copies long").parquet(f"{scratch.root}/edges{level}").select("src", "dst")
        n, m = record["n"], record["m"]
    while m:
        if level >= cfg.max_levels:
            raise RuntimeError(f"edges are left after {level} levels")
        now = Graph(vertices, edges, (n, m))
        if level and m <= cfg.cutover_arcs:
            from ballgraph.operators.baselines import serial_forest

            maps.append(serial_forest(now).select("id", F.col("component").alias("label")))
            break
        if decomposer is grow_balls and n + m <= cfg.local_rows:
            began = time.perf_counter()
            label_map, levels, rounds = finish(now, cfg, level, scratch)
            run.spend("tail", time.perf_counter() - began)
            maps.append(label_map)
            run.levels += levels
            run.rounds += rounds
            break
        found = decomposer(now, cfg, level)
        for phase, seconds in found.seconds.items():
            run.spend(phase, seconds)
        began = time.perf_counter()
        claims = scratch.write(found.claims.select("id", "center", "claim_round"), f"claims{level}", parts=F.count_if(F.col("id") == F.col("center")))
        parts = scratch.observed["parts"]
        inter = contracted(now, found)
        label_map = claims.select("id", F.col("center").alias("label"))
        if cfg.renumber:
            dense = scratch.write(renumber_dense(claims.select(F.col("center").alias("id")).distinct()), f"dense{level}")
            names = dense.withColumnRenamed("id", "label")
            label_map = label_map.join(names, "label").select("id", F.col("next_id").alias("label"))
            for end in ("src", "dst"):
                inter = inter.join(dense.withColumnsRenamed({"id": end, "next_id": f"{end}_"}), end).drop(end).withColumnRenamed(f"{end}_", end)
        maps.append(scratch.write(label_map, f"map{level}") if at else label_map)
        if not cfg.dedup:
            inter = inter.select("src", "dst", F.lit(1).cast("long").alias("copies"), F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies")))).drop("col")
        together = inter.select("src", "dst", "copies").hint("rebalance", "src").sortWithinPartitions("src", "dst")
        kept = scratch.write(together, f"edges{level + 1}", rows=F.count(F.lit(1)), inter=F.sum("copies")).select("src", "dst")
        counts = scratch.observed
        drop = cfg.drop_singletons and not cfg.renumber  # dense names of two levels must not meet
        nxt = kept.select(F.col("src").alias("id")).distinct() if drop else label_map.select(F.col("label").alias("id")).distinct()
        next_vertices = scratch.write(nxt, f"vertices{level + 1}")
        run.levels.append({"level": level, "n": n, "m_dir": m, "inter_dir": counts["inter"], "kept_dir": counts["rows"], "rounds": len(found.rounds), "parts": parts, "singletons": parts - scratch.observed["rows"] if drop else 0})
        run.rounds += found.rounds
        vertices, n, edges, m = next_vertices, scratch.observed["rows"], kept, counts["rows"]
        if at:
            record = json.dumps({"level": run.levels[-1], "rounds": found.rounds, "n": n, "m": m})
            scratch.write(spark.createDataFrame([(record,)], "record string").coalesce(1), f"done{level}")
        level += 1
        run.spend("contract", time.perf_counter() - began)
    if maps:
        labels = maps[-1]
        for lower in reversed(maps[:-1]):
            labels = compose_labels(lower, labels)
        run.components = canonicalize(labels)
    return run


def connected_components(g: Graph, method: str = "contract", cfg: RunConfig = RunConfig(), **options) -> DataFrame:
    """``(id, component)`` by any method of the registry; a component is its smallest id."""
    if method == "contract":
        return contract_loop(g, cfg).components
    from ballgraph.operators.baselines import METHODS

    return METHODS[method](g, **options)


def component_sizes(components: DataFrame) -> DataFrame:
    return components.groupBy("component").agg(F.count(F.lit(1)).alias("size"))


def count_components(components: DataFrame) -> DataFrame:
    return components.agg(F.countDistinct("component").alias("components"))
