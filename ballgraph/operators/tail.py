"""The levels that are left once a graph is small, in one task: the same draws, rounds, balls and labels.

Levels shrink geometrically, rounds do not get cheaper: a round of a few thousand arcs costs the launch of
a job and nothing else. Below ``RunConfig.local_rows`` counted rows (vertices and arcs) the rest of a run
is therefore one Arrow kernel. It keeps to the rules of ``decompose`` and ``contract``, so claims, levels
and rounds are those of the distributed path; tests hold both against each other. ``finish_rounds`` does the
same for the last rounds of a level that was too large: once its rest is counted small, one kernel grows it.
"""

from __future__ import annotations

import hashlib
import math
from decimal import ROUND_HALF_UP, Decimal

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ballgraph.config import RunConfig
from ballgraph.functions.draws import BITS
from ballgraph.operators.schedules import MICRO
from ballgraph.plans.graph import Graph

LABEL, LEVEL, ROUND = 0, 1, 2
ROWS = "kind int, id long, label long, figures array<long>"
LEVEL_KEYS = ("level", "n", "m_dir", "inter_dir", "kept_dir", "rounds", "parts", "singletons")
ROUND_KEYS = ("level", "round", "frontier", "inspected", "contested", "arrivals", "pull")
ARC, WAITING, FRONT, BEFORE = 0, 1, 2, 3


def _draws(kind: str, seed: int, level: int, ids: np.ndarray) -> np.ndarray:
    head = f"{kind}:{seed}:{level}:"
    return np.fromiter((int(hashlib.md5(f"{head}{v}".encode()).hexdigest()[:15], 16) for v in ids.tolist()), np.int64, len(ids))


def _half_up(x: float, digits: int) -> float:
    return float(Decimal(repr(x)).quantize(Decimal(1).scaleb(-digits), ROUND_HALF_UP))


def _starts(ids: np.ndarray, cfg: RunConfig, level: int) -> tuple[np.ndarray, np.ndarray]:
    """Start round and fraction of every vertex, as ``schedules.start_times`` draws them."""
    n, low = len(ids), _draws("f", cfg.seed, level, ids)
    if cfg.schedule.startswith("chunk"):
        drawn = _draws("p", cfg.seed, level, ids)
        if cfg.schedule == "chunk_exact":
            rank = np.empty(n, np.int64)
            rank[np.lexsort((ids, drawn))] = np.arange(1, n + 1)
        else:
            unit = (drawn.astype(np.float64) + 1.0) / float(1 << BITS)
            rank = np.minimum(1 + np.floor(unit * n).astype(np.int64), n)
        logs = {r: math.floor(math.log(float(r)) / cfg.beta) for r in np.unique(rank).tolist()}
        return np.fromiter((logs[r] for r in rank.tolist()), np.int64, n), low
    unit = (_draws("s", cfg.seed, level, ids).astype(np.float64) + 1.0) / float(1 << BITS)
    shift = [_half_up(-math.log(u) / cfg.beta, 6) for u in unit.tolist()]
    late = 0.0 if cfg.schedule == "literal" else max(shift)
    micro = np.array([int(_half_up((s if cfg.schedule == "literal" else late - s) * MICRO, 0)) for s in shift], np.int64)
    return micro // MICRO, (micro % MICRO) * (1 << 40) + low % (1 << 40)


def _grow(offsets: np.ndarray, targets: np.ndarray, start: np.ndarray, frac: np.ndarray, cfg: RunConfig, level: int, begun: tuple | None = None) -> tuple[np.ndarray, np.ndarray, list[tuple]]:
    """The center (by position) and claim round of every vertex, and a record of every round.

    ``begun`` are centers (-1: none yet), claim rounds and frontier after earlier rounds, and the vertices of the whole level.
    """
    n = len(start)
    rounds, degree = [], np.diff(offsets)
    center, when, frontier, of_level = begun or (np.full(n, -1, np.int64), np.full(n, -1, np.int64), np.empty(0, np.int64), n)
    order = np.argsort(start, kind="stable")
    order = order[center[order] < 0]
    due = start[order]
    last = np.iinfo(np.int64).max
    done, at = n - len(order), 0
    t = int(when[frontier[0]]) + 1 if len(frontier) else int(due[0])
    while True:
        pull = cfg.direction == "hybrid" and len(frontier) > cfg.pull_threshold * of_level
        inspected = int(degree[center < 0].sum() if pull else degree[frontier].sum())
        fan = degree[frontier]
        arcs = np.repeat(offsets[frontier] - (np.cumsum(fan) - fan), fan) + np.arange(fan.sum())
        reached, by = targets[arcs], np.repeat(center[frontier], fan)
        end = int(np.searchsorted(due, t, "right"))
        own, at = order[at:end], end
        vertex, claimant = np.concatenate([reached, own]), np.concatenate([by, own])
        rank = np.concatenate([frac[by] if cfg.tie == "min" else by, np.full(len(own), last)])
        free = center[vertex] < 0
        vertex, claimant, rank = vertex[free], claimant[free], rank[free]
        sort = np.lexsort((rank, vertex))
        new, first, claims = np.unique(vertex[sort], return_index=True, return_counts=True)
        center[new], when[new] = claimant[sort][first], t
        done += len(new)
        if done >= n and cfg.edge_mode == "inline":  # the last frontier's arcs are judged
            inspected += int(degree[new].sum())
        rounds.append((level, t, len(new), inspected, int((claims > 1).sum()), int((center[new] != new).sum()), int(pull)))
        if done >= n:
            return center, when, rounds
        frontier = new
        if len(new):
            t += 1
        else:
            while center[order[at]] >= 0:
                at += 1
            t = int(due[at])


def _levels(ids: np.ndarray, src: np.ndarray, dst: np.ndarray, cfg: RunConfig, level: int):
    """Labels of ``ids`` when no arc is left, and the figures of all levels and rounds."""
    names, position, final = ids, np.arange(len(ids)), ids.copy()
    figures: list[tuple[int, tuple]] = []
    while len(src) and level < cfg.max_levels:
        n, m = len(names), len(src)
        by_source = np.argsort(src, kind="stable")
        offsets = np.concatenate([[0], np.cumsum(np.bincount(src, minlength=n))])
        center, _, rounds = _grow(offsets, dst[by_source], *_starts(names, cfg, level), cfg, level)
        a, b = center[src], center[dst]
        cut = a != b
        a, b = a[cut], b[cut]
        inter = len(a)
        if cfg.dedup:
            pair = np.unique(a * n + b)
            a, b = pair // n, pair % n
        parts = np.unique(center)
        drop = cfg.drop_singletons and not cfg.renumber
        kept = np.unique(a) if drop else parts
        figures.append((LEVEL, (level, n, m, inter, len(a), len(rounds), len(parts), len(parts) - len(kept) if drop else 0)))
        figures += [(ROUND, r) for r in rounds]
        # a vertex whose ball is done keeps its center's name; the rest goes on by position
        label = np.arange(len(parts)) if cfg.renumber else names[parts]
        place = np.searchsorted(parts, center)
        onward = np.full(len(parts), -1, np.int64)
        onward[np.searchsorted(parts, kept)] = np.arange(len(kept))
        live = position >= 0
        final[live] = label[place[position[live]]]
        position[live] = onward[place[position[live]]]
        names = label[np.searchsorted(parts, kept)]
        src, dst = np.searchsorted(kept, a), np.searchsorted(kept, b)
        level += 1
    return final, figures


def _kernel(cfg: RunConfig, level: int):
    schema = pa.schema([("kind", pa.int32()), ("id", pa.int64()), ("label", pa.int64()), ("figures", pa.list_(pa.int64()))])

    def run(batches):
        taken = [(np.asarray(b.column(0)), np.asarray(b.column(1))) for b in batches]
        if not taken:
            return
        src, dst = (np.concatenate(side) for side in zip(*taken))
        lone = src == dst
        ids = np.unique(src[lone])
        src, dst = np.searchsorted(ids, src[~lone]), np.searchsorted(ids, dst[~lone])
        labels, figures = _levels(ids, src, dst, cfg, level)
        kinds, values = [k for k, _ in figures], [list(v) for _, v in figures]
        nothing = pa.nulls(len(kinds), pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array(kinds, pa.int32()), nothing, nothing, pa.array(values, pa.list_(pa.int64()))], schema=schema)
        for k in range(0, len(ids), 65536):
            part = slice(k, k + 65536)
            size = len(ids[part])
            yield pa.RecordBatch.from_arrays([pa.array(np.zeros(size, np.int32)), pa.array(ids[part]), pa.array(labels[part]), pa.nulls(size, pa.list_(pa.int64()))], schema=schema)

    return run


def finish(g: Graph, cfg: RunConfig, level: int, scratch) -> tuple[DataFrame, list[dict], list[dict]]:
    """``(id, label)`` after all levels from ``level`` on, and their level and round records.

    The caller has counted the rows of ``g``. Vertices travel as arcs to themselves, which a graph
    has none of. The records, a few for each level, are all that reaches the driver.
    """
    rows = g.edges.select("src", "dst").unionByName(g.vertices.select(F.col("id").alias("src"), F.col("id").alias("dst")))
    out = scratch.write(rows.repartition(1).mapInArrow(_kernel(cfg, level), ROWS), f"tail{level}")
    records = out.where(F.col("kind") != LABEL).select("kind", "figures").collect()
    levels = sorted((dict(zip(LEVEL_KEYS, r["figures"])) for r in records if r["kind"] == LEVEL), key=lambda x: x["level"])
    if levels[-1]["kept_dir"]:
        raise RuntimeError(f"edges are left after {cfg.max_levels} levels")
    sizes = {x["level"]: x["n"] for x in levels}
    rounds = []
    for r in sorted((dict(zip(ROUND_KEYS, r["figures"])) for r in records if r["kind"] == ROUND), key=lambda x: (x["level"], x["round"])):
        mode = "pull" if r.pop("pull") else "push"
        rounds.append(r | {"share": r["frontier"] / sizes[r["level"]], "mode": mode})
    return out.where(F.col("kind") == LABEL).select("id", "label"), levels, rounds


def _rest_kernel(cfg: RunConfig, level: int, of_level: int, columns: list[str]):
    """Arcs, waiting vertices and the last two layers -> rows of a round's table, and a row of figures for each round."""
    longs = [c for c in columns if c not in ("claim_round", "figures")]
    schema = pa.schema([*((c, pa.int64()) for c in longs), ("claim_round", pa.int32()), ("figures", pa.list_(pa.int64()))])

    def rows(size: int, **given) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(given[f.name], f.type) if f.name in given else pa.nulls(size, f.type) for f in schema], schema=schema)

    def run(batches):
        taken = [[np.asarray(c) for c in b.columns] for b in batches if b.num_rows]
        if not taken:
            return
        kind, a, b, c, d = (np.concatenate(side) for side in zip(*taken))
        arc, waiting, layer = kind == ARC, kind == WAITING, kind >= FRONT
        names = np.unique(np.concatenate([a[~arc], b[layer]]))  # vertices and the centers of the layers, which may be long done
        n = len(names)
        start, frac, center, when = np.zeros(n, np.int64), np.zeros(n, np.int64), np.arange(n), np.full(n, -1, np.int64)
        wait, known, ball = (np.searchsorted(names, x) for x in (a[waiting], a[layer], b[layer]))
        start[wait], frac[wait], center[wait] = b[waiting], c[waiting], -1
        center[known], when[known], frac[ball] = ball, d[layer], c[layer]
        src, dst = np.searchsorted(names, a[arc]), np.searchsorted(names, b[arc])
        if (names[np.minimum(src, n - 1)] != a[arc]).any() or (names[np.minimum(dst, n - 1)] != b[arc]).any():
            raise RuntimeError("an arc of the rest leaves it")
        by_source = np.argsort(src, kind="stable")
        offsets = np.concatenate([[0], np.cumsum(np.bincount(src, minlength=n))])
        front = np.searchsorted(names, np.sort(a[kind == FRONT]))
        center, when, rounds = _grow(offsets, dst[by_source], start, frac, cfg, level, (center, when, front, of_level))
        yield rows(len(rounds), figures=[list(map(int, r)) for r in rounds])
        for k in range(0, len(wait), 65536):
            at = wait[k : k + 65536]
            none = np.zeros(len(at), np.int64)
            yield rows(len(at), a=names[at], center=names[center[at]], frac=frac[center[at]], copies=none + 1, back=none, arcs=none, claim_round=when[at])
        if cfg.edge_mode != "inline":
            return
        judged = (center[src] != center[dst]) & (when[dst] <= when[src])  # from the later end
        pair, place, copies = np.unique(center[src[judged]] * n + center[dst[judged]], return_inverse=True, return_counts=True)
        back = np.bincount(place, when[dst[judged]] < when[src[judged]], len(pair)).astype(np.int64)
        for k in range(0, len(pair), 65536):
            part = slice(k, k + 65536)
            yield rows(len(pair[part]), a=names[pair[part] // n], b=names[pair[part] % n], copies=copies[part], back=back[part], arcs=np.zeros(len(pair[part]), np.int64))

    return run


def finish_rounds(arcs: DataFrame, waiting: DataFrame, frontier: DataFrame, before: DataFrame, cfg: RunConfig, level: int, of_level: int, table: str, scratch) -> tuple[DataFrame, list[dict]]:
    """The rounds that are left of a level, in one task: their claims and judged arcs as a round's table, and their records.

    ``arcs`` are those of the ``waiting(id, start_round, frac)`` and of the frontier, counted by the caller; ``table`` is the schema of
    a round's table. Of the layer before only ends of ``arcs`` are taken. The records, one for each round, are all that reaches the driver.
    """
    nothing = F.lit(None).cast("long")

    def tagged(df: DataFrame, kind: int, *columns) -> DataFrame:
        return df.select(F.lit(kind).alias("kind"), *(c.cast("long").alias(x) for x, c in zip("abcd", [*columns, nothing, nothing])))

    met = before.join(arcs.select(F.col("dst").alias("id")), "id", "left_semi")
    rows = tagged(arcs, ARC, F.col("src"), F.col("dst")).unionByName(tagged(waiting, WAITING, F.col("id"), F.col("start_round"), F.col("frac")))
    for layer, kind in ((frontier, FRONT), (met, BEFORE)):
        rows = rows.unionByName(tagged(layer, kind, *(F.col(x) for x in ("id", "center", "frac", "claim_round"))))
    rows = rows.select("kind", *(F.coalesce(x, F.lit(0)).alias(x) for x in "abcd"))
    schema = f"{table}, figures array<long>"
    columns = [x.split()[0] for x in schema.split(", ")]
    out = scratch.write(rows.repartition(1).mapInArrow(_rest_kernel(cfg, level, of_level, columns), schema), "rest", between=F.count_if(F.col("b").isNotNull()))
    records = [dict(zip(ROUND_KEYS, r["figures"])) for r in out.where("figures is not null").select("figures").collect()]
    rounds = []
    for r in sorted(records, key=lambda x: x["round"]):
        mode = "pull" if r.pop("pull") else "push"
        rounds.append(r | {"share": r["frontier"] / of_level, "mode": mode})
    return out, rounds
