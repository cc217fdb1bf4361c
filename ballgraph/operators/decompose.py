"""Splitting a graph into balls grown at once from vertices that start at different times.

A round is one plan: the frontier's arcs give claims on neighbours, vertices that are due claim
themselves, visited vertices drop out, and an aggregate by vertex settles each contest. The
shuffle by vertex is the synchronisation point. Settled rows are appended to a table of claims, a
folder for each round, so the frontier of a round is one folder.

Two facts keep the work of a level in proportion to its arcs. All unvisited neighbours of a frontier are
claimed in its round, so the claim rounds of two neighbours differ by one at most: targets of a frontier's
arcs are unvisited or lie in the last two layers, and only these are held against them. And an arc is of no
use after its source has been expanded: once half of the vertices are done, the arcs of the others are
written anew (``compact_vertices``), so the rows read over all rounds stay a small multiple of the arcs.

With ``edge_mode`` ``inline`` an edge is judged in the round that expands its later end, whose own ball and
the other end's, one of the last two layers, are then known. The same aggregate that settles claims counts
the edges between two balls, so no pass over all arcs and no relabelling follow. Rounds that pull do not see
all arcs; theirs are judged afterwards by the same rule.

A round of a small rest costs the driver as much as one of a large frontier: plans, tasks and broadcasts of the
same number. Once the vertices and arcs left of a level over ``local_rows`` are counted at most that many, one task
runs the rounds that are left by the same rules (``tail.finish_rounds``). A graph within the limit keeps its rounds as jobs here.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ballgraph.config import RunConfig
from ballgraph.operators.schedules import MICRO
from ballgraph.operators.tail import finish_rounds
from ballgraph.plans.graph import Graph
from ballgraph.plans.state import Scratch

LAST = 1 << 62
#: Round folders that are read side by side before they are merged into one.
MOST_FOLDERS = 16
CLAIMS = "id long, center long, frac long, claim_round int"
#: A row of a round's table: a claim (``b`` null) on vertex ``a``, or ``copies`` arcs from ball ``a`` to ball ``b``, of which ``back`` count
#: the other way, too; ``arcs`` were looked at for it. One row without ``a`` counts the arcs that came to nothing.
ROUND = "a long, b long, center long, frac long, copies long, back long, arcs long, claim_round int"


@dataclass
class Decomposition:
    """``claims(id, center, frac, claim_round)``, a record of every round, and ``kept(src, dst, copies)`` between balls if judged inline."""

    claims: DataFrame
    rounds: list[dict] = field(default_factory=list)
    seconds: dict[str, float] = field(default_factory=dict)  # wall time of init, push and pull rounds, the rest's rounds in one task, and the filter
    kept: DataFrame | None = None


def decompose(g: Graph, starts: DataFrame, cfg: RunConfig = RunConfig(), n: int | None = None, level: int = 0) -> Decomposition:
    """Grow balls until every vertex is claimed; ``starts(id, start_round, frac)``.

    Claims that arrive in a round come before starts of that round. Contests go to the smallest
    ``frac`` of a center (tie ``min``) or to the smallest center (tie ``any``; under policy
    ``arbitrary`` to whichever row comes first). With direction ``hybrid`` a round whose frontier
    holds more than ``pull_threshold`` of all vertices lets unvisited vertices look for a frontier
    neighbour instead; both give the same claims under the smallest-center rule, and under policy
    ``arbitrary`` a vertex stops looking at the first one.
    """
    spark = g.vertices.sparkSession
    scratch = Scratch(spark, "claims")
    seconds, began = {"init": 0.0, "push": 0.0, "pull": 0.0, "rest": 0.0, "filter": 0.0}, time.perf_counter()
    starts = scratch.write(starts.select("id", "start_round", "frac"), "starts", rows=F.count(F.lit(1)), first=F.min("start_round"))
    total, t = scratch.observed["rows"], scratch.observed["first"]
    n = total if n is None else n
    inline = cfg.edge_mode == "inline"
    nobody = spark.createDataFrame([], CLAIMS)
    if not total:
        return Decomposition(nobody, kept=spark.createDataFrame([], "src long, dst long, copies long") if inline else None)
    visited = frontier = before = nobody
    done, rounds, later, paths, judged = 0, [], [], [], []
    size = size_before = 0
    live, dropped = g.edges, 0  # arcs still of use, and vertices whose arcs are no more among them
    spread = g.counted is not None and sum(g.counted) > cfg.local_rows > 0
    left = g.counted[1] if spread else 0  # no fewer arcs have a source that is not expanded
    seconds["init"] = time.perf_counter() - began
    while True:
        began = time.perf_counter()
        mode = "pull" if cfg.direction == "hybrid" and size > cfg.pull_threshold * n else "push"
        own = starts.where(F.col("start_round") == t)
        own = own.join(visited.select("id"), "id", "left_anti") if done else own
        claims = own.select(F.col("id").alias("a"), F.lit(None).cast("long").alias("b"), F.col("id").alias("center"), "frac", F.lit(LAST).alias("key"), F.lit(False).alias("before"), F.lit(0).cast("long").alias("arcs"))
        if size and mode == "pull":
            claims = claims.unionByName(_pull(live, frontier, visited, size, cfg))
        elif size:
            near = _sized(_layers(frontier, before), size + size_before, cfg)
            claims = claims.unionByName(_push(live, frontier, near, size, cfg, inline))
        table = _settle(claims, cfg).withColumn("claim_round", F.lit(t))
        claim = F.col("a").isNotNull() & F.col("b").isNull()
        new = scratch.write(table, f"round{t}", rows=F.count_if(claim), contested=F.count_if(claim & (F.col("copies") > 1)), arrivals=F.count_if(claim & (F.col("center") != F.col("a"))), between=F.count_if(F.col("b").isNotNull()), inspected=F.sum("arcs"))
        counts = scratch.observed
        if counts["between"]:
            judged.append(f"{scratch.root}/round{t}")
        before, size_before, size = frontier, size, counts["rows"]
        if size:
            paths.append(f"{scratch.root}/round{t}")
            frontier = _claimed(new)
            visited = _claimed(spark.read.schema(ROUND).parquet(*paths))
            if len(paths) > MOST_FOLDERS:
                scratch.write(visited.select(F.col("id").alias("a"), F.lit(None).cast("long").alias("b"), "center", "frac", F.lit(1).cast("long").alias("copies"), *(F.lit(0).cast("long").alias(c) for c in ("back", "arcs")), "claim_round"), f"merged{t}")
                paths = [f"{scratch.root}/merged{t}"]
                visited = _claimed(spark.read.schema(ROUND).parquet(*paths))
            done += size
        else:
            frontier = nobody
        rounds.append({"level": level, "round": t, "frontier": size, "inspected": counts["inspected"], "contested": counts["contested"], "arrivals": counts["arrivals"], "share": size / n, "mode": mode})
        seconds[mode] += time.perf_counter() - began
        if done >= total:
            break
        if mode == "push":
            left -= counts["inspected"]
        small = spread and total - done + size + left <= cfg.local_rows
        if small or 2 * (done - size - dropped) > total - dropped > cfg.compact_vertices >= 0:
            dropped = done - size
            spent = visited.where(F.col("claim_round") < t).select(F.col("id").alias("src"))
            live = scratch.write(live.join(spent, "src", "left_anti").select("src", "dst"), f"live{t}", rows=F.count(F.lit(1)))
            left = scratch.observed["rows"]
        if spread and total - done + size + left <= cfg.local_rows:
            began = time.perf_counter()
            waiting = starts.join(visited.select("id"), "id", "left_anti")
            _, later = finish_rounds(live, waiting, frontier, before, cfg, level, n, ROUND, scratch)
            visited = _claimed(spark.read.schema(ROUND).parquet(*paths, f"{scratch.root}/rest"))
            if scratch.observed["between"]:
                judged.append(f"{scratch.root}/rest")
            seconds["rest"] = time.perf_counter() - began
            break
        if size:
            t += 1
        else:  # nothing moves until the next unvisited vertex is due
            due = starts.join(visited.select("id"), "id", "left_anti") if paths else starts
            t = due.agg(F.min("start_round")).first()[0]
    kept = None
    if inline:
        began = time.perf_counter()
        pulled = [r["round"] - 1 for r in rounds if r["mode"] == "pull"]
        parts = []
        if not later:
            after = _judged_after(live, _layers(frontier, before), frontier, size, size_before, cfg)
            parts.append(_between(scratch.write(after, "after", inspected=F.sum("copies")).where("a <> b")))
            rounds[-1]["inspected"] += scratch.observed["inspected"]
        if pulled:
            parts.append(_judged_pulled(g.edges, visited, pulled))
        if judged:
            parts.append(_between(spark.read.schema(ROUND).parquet(*judged).where("b is not null")))
        kept = parts[0] if parts else spark.createDataFrame([], "src long, dst long, copies long")
        for part in parts[1:]:
            kept = kept.unionByName(part)
        kept = scratch.write(kept.groupBy("src", "dst").agg(F.sum("copies").alias("copies")), "kept")
        seconds["filter"] = time.perf_counter() - began
    return Decomposition(visited, rounds + later, seconds, kept)


def _claimed(table: DataFrame) -> DataFrame:
    return table.where("a is not null and b is null").select(F.col("a").alias("id"), "center", "frac", "claim_round")


def _sized(df: DataFrame, rows: int, cfg: RunConfig) -> DataFrame:
    """Broadcast a side whose counted rows are below the limit; beyond it leave the join to the shuffle."""
    return F.broadcast(df) if rows <= cfg.broadcast_rows else df


def _layers(frontier: DataFrame, before: DataFrame) -> DataFrame:
    """The last two layers: ball of a vertex, and whether it was claimed before the frontier."""
    mine = frontier.select(F.col("id").alias("a"), F.col("center").alias("c_dst"), F.lit(False).alias("before"))
    return mine.unionByName(before.select(F.col("id").alias("a"), F.col("center").alias("c_dst"), F.lit(True).alias("before")))


def _claims_of(frontier: DataFrame, cfg: RunConfig) -> DataFrame:
    key = "frac" if cfg.tie == "min" else "center"
    return frontier.select(F.col("id").alias("at"), "center", "frac", F.col(key).alias("key"))


def _reached(arcs: DataFrame, frontier: DataFrame, size: int, cfg: RunConfig) -> DataFrame:
    """The frontier's arcs: target ``a`` with the ball that comes along."""
    side = _claims_of(frontier, cfg)
    if cfg.hub_salt > 1 and size > cfg.broadcast_rows:
        arcs = arcs.withColumn("salt", F.pmod(F.xxhash64("dst"), F.lit(cfg.hub_salt)).cast("int"))
        side = side.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(cfg.hub_salt - 1))))
        joined = arcs.join(side, (F.col("src") == F.col("at")) & (arcs["salt"] == side["salt"]))
    else:
        joined = arcs.join(_sized(side, size, cfg), F.col("src") == F.col("at"))
    return joined.select(F.col("dst").alias("a"), "center", "frac", "key")


def _push(arcs: DataFrame, frontier: DataFrame, near: DataFrame, size: int, cfg: RunConfig, inline: bool) -> DataFrame:
    """Claims on unvisited targets and, inline, arcs to another ball of the last two layers; arcs of no use only count."""
    known = _reached(arcs, frontier, size, cfg).join(near, "a", "left")
    fresh, apart = F.col("c_dst").isNull(), F.col("c_dst") != F.col("center")
    if not inline:
        apart = F.lit(False)
    a = F.when(fresh, F.col("a")).when(apart, F.col("center"))
    return known.select(a.alias("a"), F.when(apart, F.col("c_dst")).alias("b"), "center", "frac", "key", F.coalesce("before", F.lit(False)).alias("before"), F.lit(1).cast("long").alias("arcs"))


def _pull(arcs: DataFrame, frontier: DataFrame, visited: DataFrame, size: int, cfg: RunConfig) -> DataFrame:
    """Unvisited vertices read their own arcs for far ends on the frontier, up to the first one under policy ``arbitrary``.

    Early exit needs the frontier in every task; beyond ``broadcast_rows`` all arcs of the unvisited are joined.
    """
    waiting = arcs.join(visited.select(F.col("id").alias("src")), "src", "left_anti").select("src", "dst")
    if cfg.policy == "arbitrary" and size <= cfg.broadcast_rows:
        ends = frontier.select("id", "center", "frac").toArrow().sort_by("id")  # counted: at most broadcast_rows rows
        shared = frontier.sparkSession.sparkContext.broadcast(tuple(ends.column(c).to_numpy() for c in ("id", "center", "frac")))
        found = waiting.mapInArrow(_look(shared), "a long, center long, frac long, arcs long").withColumn("key", F.col("center"))
    else:
        joined = waiting.join(_sized(_claims_of(frontier, cfg), size, cfg), F.col("dst") == F.col("at"), "left")
        found = joined.select(F.when(F.col("at").isNotNull(), F.col("src")).alias("a"), "center", "frac", "key", F.lit(1).cast("long").alias("arcs"))
    return found.select("a", F.lit(None).cast("long").alias("b"), "center", "frac", "key", F.lit(False).alias("before"), "arcs")


def _look(shared):
    """Arcs in runs of one source -> the first frontier neighbour of each run, and a row that counts the arcs looked at."""

    def run(batches):
        ids, centers, fracs = shared.value
        for b in batches:
            if not b.num_rows:
                continue
            src, dst = b.column(0).to_numpy(), b.column(1).to_numpy()
            starts = np.concatenate([[0], np.nonzero(src[1:] != src[:-1])[0] + 1])
            ends = np.append(starts[1:], len(src))
            still, skip, width, looked, who, where = np.arange(len(starts)), 0, 2, 0, [], []
            while len(still):
                place = (starts[still] + skip)[:, None] + np.arange(width)
                inside = place < ends[still][:, None]
                far = dst[np.minimum(place, len(dst) - 1)]
                at = np.minimum(np.searchsorted(ids, far), len(ids) - 1)
                hit = inside & (ids[at] == far)
                met, first = hit.any(axis=1), hit.argmax(axis=1)
                looked += int(np.where(met, first + 1, inside.sum(axis=1)).sum())
                who.append(src[starts[still[met]]])
                where.append(at[met, first[met]])
                skip += width
                still = still[~met & (ends[still] > starts[still] + skip)]
                width = min(2 * width, 256)
            who, where = np.concatenate(who), np.concatenate(where)
            nothing = pa.nulls(1, pa.int64())
            columns = [pa.array(who), pa.array(centers[where]), pa.array(fracs[where]), pa.array(np.zeros(len(who), np.int64))]
            columns = [pa.concat_arrays([c, x]) for c, x in zip(columns, [nothing, nothing, nothing, pa.array([looked], pa.int64())])]
            yield pa.RecordBatch.from_arrays(columns, ["a", "center", "frac", "arcs"])

    return run


def _settle(rows: DataFrame, cfg: RunConfig) -> DataFrame:
    """One claim for each vertex, and the arcs between two balls counted."""
    if cfg.policy == "arbitrary" and cfg.tie == "any":
        rows = rows.withColumn("key", F.when(F.col("key") == LAST, F.lit(1)).otherwise(F.lit(0)))
    return rows.groupBy("a", "b").agg(F.min_by("center", "key").alias("center"), F.min_by("frac", "key").alias("frac"), F.count(F.lit(1)).alias("copies"), F.count_if("before").alias("back"), F.sum("arcs").alias("arcs"))


def _between(rows: DataFrame) -> DataFrame:
    """``(src, dst, copies)`` of judged rows; those to the layer before stand for the arc the other way, too."""
    there = rows.select(F.col("a").alias("src"), F.col("b").alias("dst"), "copies")
    return there.unionByName(rows.where("back > 0").select(F.col("b").alias("src"), F.col("a").alias("dst"), F.col("back").alias("copies")))


def _judged_after(arcs: DataFrame, near: DataFrame, frontier: DataFrame, size: int, size_before: int, cfg: RunConfig) -> DataFrame:
    """Arcs of the last frontier, which has nothing left to claim, counted by the balls of their ends."""
    known = _reached(arcs, frontier, size, cfg).join(_sized(near, size + size_before, cfg), "a")
    return known.groupBy(F.col("center").alias("a"), F.col("c_dst").alias("b")).agg(F.count(F.lit(1)).alias("copies"), F.count_if("before").alias("back"))


def _judged_pulled(arcs: DataFrame, visited: DataFrame, layers: list[int]) -> DataFrame:
    """Arcs of layers whose round pulled, judged from their later end as in a round."""
    a = visited.where(F.col("claim_round").isin(layers)).select(F.col("id").alias("src"), F.col("center").alias("c_src"), F.col("claim_round").alias("r_src"))
    b = visited.select(F.col("id").alias("dst"), F.col("center").alias("c_dst"), F.col("claim_round").alias("r_dst"))
    known = arcs.join(a, "src").join(b, "dst").where("r_dst <= r_src and c_src <> c_dst")
    return _between(known.groupBy(F.col("c_src").alias("a"), F.col("c_dst").alias("b")).agg(F.count(F.lit(1)).alias("copies"), F.count_if(F.col("r_dst") < F.col("r_src")).alias("back")))


def filter_edges(edges: DataFrame, claims: DataFrame) -> DataFrame:
    """Arcs between different balls, as arcs between their centers (with repeats)."""
    a = claims.select(F.col("id").alias("src"), F.col("center").alias("c_src"))
    b = claims.select(F.col("id").alias("dst"), F.col("center").alias("c_dst"))
    return edges.join(a, "src").join(b, "dst").where("c_src <> c_dst").select("src", "dst", "c_src", "c_dst")


def exact_shift(g: Graph, starts: DataFrame, max_rounds: int = 10_000) -> DataFrame:
    """``(id, arrival, center)``: each vertex goes to the center whose ball arrives first, in millionths of a round.

    The definition itself, without rounds: labels are corrected until none changes, and only changed
    vertices send. Ties go to the smallest center. A start is ``start_round`` and the fraction that
    the top bits of ``frac`` hold.
    """
    scratch = Scratch(g.vertices.sparkSession, "shift")
    micro = (F.col("start_round").cast("long") * MICRO + F.floor(F.col("frac") / F.lit(1 << 40)) % MICRO).alias("arrival")
    state = scratch.write(starts.select("id", micro, F.col("id").alias("center")), "state0")
    changed = state
    for k in range(max_rounds):
        sent = g.edges.join(changed, g.edges.src == changed.id).select(F.col("dst").alias("id"), F.struct((F.col("arrival") + MICRO).alias("arrival"), "center").alias("s"))
        best = sent.groupBy("id").agg(F.min("s").alias("s"))
        mine = F.struct(F.col("arrival"), F.col("center"))
        joined = state.join(best, "id", "left")
        moved = F.col("s").isNotNull() & (F.col("s") < mine)
        after = joined.select("id", F.when(moved, F.col("s.arrival")).otherwise(F.col("arrival")).alias("arrival"), F.when(moved, F.col("s.center")).otherwise(F.col("center")).alias("center"), F.coalesce(moved, F.lit(False)).alias("moved"))
        state = scratch.write(after, f"state{k + 1}", moved=F.count_if("moved"))
        if k:
            scratch.drop(f"state{k}")
        if not scratch.observed["moved"]:
            return state.select("id", "arrival", "center")
        changed, state = state.where("moved").drop("moved"), state.drop("moved")
    raise RuntimeError("labels still change")
