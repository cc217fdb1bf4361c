"""The methods that ball contraction is compared with. All give ``(id, component)``, smallest id."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ballgraph.config import RunConfig
from ballgraph.functions.draws import text_draw, vertex_draw
from ballgraph.operators import traverse
from ballgraph.operators.contract import canonicalize, contract_loop
from ballgraph.operators.decompose import Decomposition
from ballgraph.plans.graph import Graph
from ballgraph.plans.state import Scratch

#: Arcs that a forest kernel holds before it reduces them.
HELD = 1 << 20


def forest_arcs(src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ids, the smallest id of each one's component, and places of the arcs of a spanning forest.

    Every root takes its smallest smaller neighbouring root by one arc, and trees are flattened by pointer
    jumping, until no arc joins two trees: union-find a round at a time, over whole arrays.
    """
    ids, ends = np.unique(np.concatenate([src, dst]), return_inverse=True)
    a, b = ends[: len(src)], ends[len(src) :]
    up, live, picked = np.arange(len(ids)), np.arange(len(src)), []
    while len(live):
        x, y = up[a[live]], up[b[live]]
        apart = x != y
        live, high, low = live[apart], np.maximum(x, y)[apart], np.minimum(x, y)[apart]
        if not len(live):
            break
        order = np.lexsort((low, high))
        first = order[np.concatenate([[True], np.diff(high[order]) != 0])]
        up[high[first]] = low[first]
        picked.append(live[first])
        while (up[up] != up).any():
            up = up[up]
    return ids, ids[up], np.concatenate(picked) if picked else np.zeros(0, np.int64)


def _forest_of(batches):
    """The arcs of a spanning forest of all batches, reduced as they come so that no more than a forest and ``HELD`` arcs are held."""
    src, dst, more = np.zeros(0, np.int64), np.zeros(0, np.int64), []
    for b in batches:
        more.append((b.column(0).to_numpy(), b.column(1).to_numpy()))
        if sum(len(x) for x, _ in more) >= HELD:
            src, dst = (np.concatenate([old, *(m[k] for m in more)]) for k, old in enumerate((src, dst)))
            keep, more = forest_arcs(src, dst)[2], []
            src, dst = src[keep], dst[keep]
    src, dst = (np.concatenate([old, *(m[k] for m in more)]) for k, old in enumerate((src, dst)))
    keep = forest_arcs(src, dst)[2]
    return src[keep], dst[keep]


def _local_forest(batches):
    src, dst = _forest_of(batches)
    for at in range(0, len(src), 65536):
        yield pa.RecordBatch.from_arrays([pa.array(src[at : at + 65536]), pa.array(dst[at : at + 65536])], ["src", "dst"])


def _local_labels(batches):
    ids, labels, _ = forest_arcs(*_forest_of(batches))
    for at in range(0, len(ids), 65536):
        yield pa.RecordBatch.from_arrays([pa.array(ids[at : at + 65536]), pa.array(labels[at : at + 65536])], ["id", "component"])


def _merged_forest(table: pa.Table) -> pa.Table:
    """The arcs ``(src, dst)`` of a spanning forest of one group's arcs."""
    src, dst = table.column("src").to_numpy(), table.column("dst").to_numpy()
    keep = forest_arcs(src, dst)[2]
    return pa.table({"src": src[keep], "dst": dst[keep]})


def _pairs(batch) -> zip:
    return zip(batch.column(0).to_pylist(), batch.column(1).to_pylist())


def _with_isolated(g: Graph, found: DataFrame) -> DataFrame:
    return g.vertices.join(found, "id", "left").select("id", F.coalesce("component", "id").alias("component"))


def serial_forest(g: Graph) -> DataFrame:
    """Union-find over all arcs in one task, then the root of every vertex: the sequential baseline."""
    return _with_isolated(g, g.arcs.repartition(1).mapInArrow(_local_labels, "id long, component long"))


def local_forests(g: Graph, partitions: int | None = None) -> DataFrame:
    """Arcs of forests: one of every partition as it lies, then one of every group of roots.

    The first step moves nothing and leaves at most a forest in each partition. The second deals what is left by
    the larger end, so one task owns a root and decides alone what becomes of its arcs, and merges each group.
    """
    p = partitions or max(2, int(g.vertices.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    own = g.arcs.select("src", "dst").mapInArrow(_local_forest, "src long, dst long")
    owner = F.pmod(F.xxhash64(F.greatest("src", "dst")), F.lit(p))
    return own.withColumn("owner", owner).groupBy("owner").applyInArrow(_merged_forest, "src long, dst long")


def forest_locked(g: Graph, partitions: int | None = None, gather_rows: int = HELD) -> DataFrame:
    """Union-find in every partition, then among the owners of roots, round by round until no arc joins two trees.

    In a round the task that owns a root hooks it to its smallest smaller neighbour, which no other task may
    do; trees are flattened and arcs inside a tree go. Forests of up to ``gather_rows`` counted arcs (16 bytes
    each) are joined in one task instead, as a round costs four jobs however few its arcs; 0: never.

    Larger forests are dealt by ranges of the larger end and flattened in each range: only vertices that more
    than one range has still join trees, so long paths along the ids leave little for the rounds.
    """
    from ballgraph.operators.hooking import hook_and_shrink

    scratch = Scratch(g.vertices.sparkSession, "forests")
    forests = scratch.write(local_forests(g, partitions), "forests")
    if scratch.observed["rows"] <= gather_rows:
        return _with_isolated(g, forests.repartition(1).mapInArrow(_local_labels, "id long, component long"))
    ranged = forests.select("src", "dst").repartitionByRange(F.greatest("src", "dst"))
    stars = scratch.write(ranged.mapInArrow(_local_labels, "id long, component long"), "stars")
    shared = stars.groupBy("id").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("id")
    rest = stars.where("id <> component").join(shared, "id", "left_semi").select(F.col("component").alias("src"), F.col("id").alias("dst"))
    rest = scratch.write(rest, "rest")
    if scratch.observed["rows"] <= gather_rows:
        joined = rest.repartition(1).mapInArrow(_local_labels, "id long, component long")
    else:
        joined = hook_and_shrink(rest)
    joined = scratch.write(joined, "joined").select(F.col("id").alias("component"), F.col("component").alias("least"))
    return _with_isolated(g, stars.join(joined, "component", "left").select("id", F.coalesce("least", "component").alias("component")).dropDuplicates(["id"]))


def spanning_forest(g: Graph) -> DataFrame:
    """The arcs ``(src, dst)`` of a spanning forest: local ones first, then the arcs by which roots hook, round by round."""
    scratch = Scratch(g.vertices.sparkSession, "spanning")
    live = local_forests(g).select(F.greatest("src", "dst").alias("hi"), F.least("src", "dst").alias("lo"), F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"))
    live, picked = scratch.write(live, "live0"), []
    for k in range(64):
        if not scratch.observed["rows"]:
            break
        hooks = live.groupBy(F.col("hi").alias("id")).agg(F.min(F.struct("lo", "src", "dst")).alias("h"))
        hooks = scratch.write(hooks.select("id", F.col("h.lo").alias("parent"), "h.src", "h.dst"), f"hooks{k}")
        picked.append(f"{scratch.root}/hooks{k}")
        up = jump_to_roots(hooks.select("id", "parent"), scratch, f"jump{k}").select(F.col("id").alias("k"), "parent")
        for end in ("hi", "lo"):
            live = live.join(up.withColumnsRenamed({"k": end, "parent": f"{end}_"}), end, "left").withColumn(end, F.coalesce(f"{end}_", end)).drop(f"{end}_")
        live = live.where("hi <> lo").select(F.greatest("hi", "lo").alias("hi"), F.least("hi", "lo").alias("lo"), "src", "dst")
        live = scratch.write(live, f"live{k + 1}")
    if not picked:
        return live.select("src", "dst")
    return live.sparkSession.read.schema("id long, parent long, src long, dst long").parquet(*picked).select("src", "dst")


def label_forest(forest: DataFrame) -> DataFrame:
    """Labels of the ends of forest arcs, by pointer jumping over trees rooted at small ids."""
    from ballgraph.operators.hooking import hook_and_shrink

    return hook_and_shrink(forest)


def jump_to_roots(parents: DataFrame, scratch: Scratch, name: str, limit: int = 64) -> DataFrame:
    """``parents(id, parent)`` with every parent a root, by doubling."""
    for k in range(limit):
        up = parents.select(F.col("id").alias("parent"), F.col("parent").alias("next"))
        doubled = parents.join(up, "parent", "left").select("id", F.coalesce("next", "parent").alias("parent"), (F.coalesce("next", "parent") != F.col("parent")).alias("moved"))
        parents = scratch.write(doubled, f"{name}_{k}", moved=F.count_if("moved")).select("id", "parent")
        if not scratch.observed["moved"]:
            return parents
    raise RuntimeError("parents do not settle")


def _forest_rounds(g: Graph, choose, limit: int, name: str) -> DataFrame:
    """Larger roots take a smaller root that ``choose`` picks among their live arcs; arcs inside a tree go."""
    scratch = Scratch(g.vertices.sparkSession, name)
    labels = g.vertices.select("id", F.col("id").alias("component"))
    live = scratch.write(g.arcs.select(F.col("dst").alias("hi"), F.col("src").alias("lo"), text_draw(F.concat_ws("-", "src", "dst")).alias("rank")), "live0")
    left = scratch.observed["rows"]
    for k in range(limit):
        if not left:
            return labels
        hooks = live.groupBy(F.col("hi").alias("id")).agg(choose.alias("parent"))
        parents = jump_to_roots(scratch.write(hooks, f"hooks{k}"), scratch, f"jump{k}")
        up = parents.select(F.col("id").alias("k"), "parent")
        for end in ("hi", "lo"):
            live = live.join(up.withColumnsRenamed({"k": end, "parent": f"{end}_"}), end, "left").withColumn(end, F.coalesce(f"{end}_", end)).drop(f"{end}_")
        live = live.where("hi <> lo").select(F.greatest("hi", "lo").alias("hi"), F.least("hi", "lo").alias("lo"), "rank")
        live = scratch.write(live, f"live{k + 1}")
        left = scratch.observed["rows"]
        named = parents.select(F.col("id").alias("component"), "parent")
        labels = scratch.write(labels.join(named, "component", "left").select("id", F.coalesce("parent", "component").alias("component")), f"labels{k}")
    raise RuntimeError(f"{left} arcs are still unverified after {limit} passes")


def forest_verified(g: Graph, max_passes: int = 64) -> DataFrame:
    """Optimistic hooking: any proposal is taken unchecked, then all arcs are verified and the rest redone.

    Hooks go from larger to smaller roots, so no cycle arises; the number of passes has a cap.
    """
    return _forest_rounds(g, F.any_value("lo"), max_passes, "verified")


def forest_reserved(g: Graph, max_passes: int = 64) -> DataFrame:
    """Arcs in a random priority order reserve roots; the first arc of each root commits, others retry."""
    return _forest_rounds(g, F.min_by("lo", "rank"), max_passes, "reserved")


def propagate(g: Graph, max_iter: int = 100_000) -> DataFrame:
    """Every vertex takes the smallest id among its own and its neighbours', until none changes; changed vertices send."""
    return propagate_from(g.vertices.select("id", F.col("id").alias("component")), g.edges, max_iter)


def propagate_from(labels: DataFrame, edges: DataFrame, max_iter: int = 100_000) -> DataFrame:
    scratch = Scratch(labels.sparkSession, "propagate")
    labels = scratch.write(labels.withColumn("moved", F.lit(True)), "labels0")
    for k in range(max_iter):
        if not scratch.observed.get("moved", 1):
            return labels.drop("moved")
        sent = edges.join(labels.where("moved").select(F.col("id").alias("src"), "component"), "src")
        best = sent.groupBy(F.col("dst").alias("id")).agg(F.min("component").alias("best"))
        joined = labels.drop("moved").join(best, "id", "left").select("id", F.least("component", "best").alias("component"), (F.coalesce("best", "component") < F.col("component")).alias("moved"))
        labels = scratch.write(joined, f"labels{k + 1}", moved=F.count_if("moved"))
        if k:
            scratch.drop(f"labels{k - 1}" if k > 1 else "labels0")
    raise RuntimeError("labels still change")


def hook_jump(g: Graph, variant: str = "basic", max_passes: int = 256) -> DataFrame:
    """Tree hooking with pointer jumping over all arcs in every pass; no arc is ever removed.

    ``basic`` hooks every root that has a smaller neighbouring parent and doubles pointers once;
    ``star_only`` doubles until all trees are stars before it hooks them.
    """
    scratch = Scratch(g.vertices.sparkSession, "hook")
    parents = scratch.write(g.vertices.select("id", F.col("id").alias("parent")), "parents")
    for k in range(max_passes):
        of = parents.select(F.col("id").alias("v"), F.col("parent").alias("p"))
        ends = g.edges.join(of.withColumnsRenamed({"v": "src", "p": "p_src"}), "src").join(of.withColumnsRenamed({"v": "dst", "p": "p_dst"}), "dst")
        hooks = ends.where("p_dst < p_src").groupBy(F.col("p_src").alias("id")).agg(F.min("p_dst").alias("hook"))
        hooked = parents.join(hooks, "id", "left").select("id", F.when((F.col("parent") == F.col("id")) & F.col("hook").isNotNull(), F.col("hook")).otherwise(F.col("parent")).alias("parent"))
        hooked = scratch.write(hooked, f"hooked{k}")
        if variant == "star_only":
            after = jump_to_roots(hooked, scratch, f"star{k}")
        else:
            up = hooked.select(F.col("id").alias("parent"), F.col("parent").alias("next"))
            after = hooked.join(up, "parent").select("id", F.col("next").alias("parent"))
        before = parents.withColumnRenamed("parent", "old")
        marked = after.join(before, "id").select("id", "parent", (F.col("parent") != F.col("old")).alias("moved"))
        parents = scratch.write(marked, f"parents{k}", moved=F.count_if("moved")).select("id", "parent")
        if not scratch.observed["moved"]:
            return parents.select("id", F.col("parent").alias("component"))
    raise RuntimeError("trees still change")


def flip_coins(g: Graph, cfg: RunConfig, level: int) -> Decomposition:
    """A claims table of random mates: tails vertices join their smallest heads neighbour, the others stay."""

    def heads(v: Column) -> Column:
        return vertex_draw("c", cfg.seed, level, v) % 2 == 0

    mates = g.edges.where(~heads(F.col("src")) & heads(F.col("dst"))).groupBy(F.col("src").alias("id")).agg(F.min("dst").alias("mate"))
    claims = g.vertices.join(mates, "id", "left").select("id", F.coalesce("mate", "id").alias("center"), F.lit(0).cast("long").alias("frac"), F.lit(0).alias("claim_round"))
    return Decomposition(claims)


def coin_flip(g: Graph, seed: int = 7, max_levels: int = 256) -> DataFrame:
    """Random mate contraction: vertices shrink by a constant factor a level, edges need not."""
    return contract_loop(g, RunConfig(seed=seed, max_levels=max_levels), flip_coins).components


def _visit(depth_first: bool):
    def run(batches):
        near: dict[int, list[int]] = {}
        for b in batches:
            for a, z in _pairs(b):
                near.setdefault(a, []).append(z)
        seen: dict[int, int] = {}
        for s in sorted(near):
            if s in seen:
                continue
            seen[s] = s
            queue, at = [s], 0
            while at < len(queue):
                v = queue.pop() if depth_first else queue[at]
                at += 0 if depth_first else 1
                for w in near[v]:
                    if w not in seen:
                        seen[w] = s
                        queue.append(w)
        ids = list(seen)
        for k in range(0, len(ids), 65536):
            part = ids[k : k + 65536]
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.int64()), pa.array([seen[v] for v in part], pa.int64())], ["id", "component"])

    return run


def bfs_serial(g: Graph) -> DataFrame:
    """Breadth-first search from every vertex not yet seen, in one task."""
    return _with_isolated(g, g.edges.repartition(1).mapInArrow(_visit(False), "id long, component long"))


def dfs_serial(g: Graph) -> DataFrame:
    """Depth-first search from every vertex not yet seen, in one task."""
    return _with_isolated(g, g.edges.repartition(1).mapInArrow(_visit(True), "id long, component long"))


def bfs_each(g: Graph, max_components: int = 200) -> DataFrame:
    return traverse.bfs_each(g, max_components)


def bfs_then_propagate(g: Graph) -> DataFrame:
    """One search from the vertex of largest degree (smallest id), then label propagation for the rest."""
    found = traverse.bfs(g, traverse.largest_degree(g))
    scratch = Scratch(g.vertices.sparkSession, "rest")
    reached = scratch.write(found.select("id"), "reached")
    rest = scratch.write(g.vertices.join(reached, "id", "left_anti"), "rest")
    least = reached.agg(F.min("id").alias("component"))
    first = reached.crossJoin(F.broadcast(least))
    if not scratch.observed["rows"]:
        return first
    edges = scratch.write(g.edges.join(rest.withColumnRenamed("id", "src"), "src", "left_semi"), "edges")
    return first.unionByName(propagate_from(rest.select("id", F.col("id").alias("component")), edges))


METHODS = {
    "serial_forest": serial_forest,
    "forest_locked": forest_locked,
    "forest_verified": forest_verified,
    "forest_reserved": forest_reserved,
    "bfs_each": bfs_each,
    "bfs_then_propagate": bfs_then_propagate,
    "propagate": propagate,
    "hook_jump": hook_jump,
    "coin_flip": coin_flip,
    "bfs_serial": bfs_serial,
    "dfs_serial": dfs_serial,
}
__all__ = ["METHODS", "canonicalize", "label_forest", "spanning_forest", *METHODS]
