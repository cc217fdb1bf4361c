"""Tree hooking with pointer jumping on a shrinking edge table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ballgraph.plans.state import Scratch


def hook_and_shrink(edges: DataFrame, max_rounds: int = 64) -> DataFrame:
    """``edges(src, dst)``, one direction or both -> ``(id, component)`` of every endpoint.

    Each round every root takes its smallest neighbouring root when that is smaller, roots are
    jumped twice, the edges are renamed to roots, and self-loops and doubles go. The number of
    rounds is logarithmic for the short trees of duplicate groups. Self-loops only name a vertex.
    Null endpoints are ignored.
    """
    spark = edges.sparkSession
    scratch = Scratch(spark, "hook")
    pairs = edges.select(F.col("src").cast("long"), F.col("dst").cast("long")).where("src is not null and dst is not null")
    live = scratch.write(
        pairs.select(F.greatest("src", "dst").alias("a"), F.least("src", "dst").alias("b")).distinct(),
        "live0",
        links=F.count_if(F.col("a") != F.col("b")),
    )
    labels = live.select(F.explode(F.array("a", "b")).alias("id")).distinct().withColumn("component", F.col("id"))
    left = scratch.observed["links"]
    for k in range(max_rounds):
        if not left:
            return labels
        both = live.where("a <> b").select(F.explode(F.array(F.struct("a", "b"), F.struct(F.col("b").alias("a"), F.col("a").alias("b")))).alias("e"))
        hooks = both.groupBy(F.col("e.a").alias("v")).agg(F.min("e.b").alias("m")).select("v", F.least("v", "m").alias("p"))
        hooks = scratch.write(hooks, f"hooks{k}")
        once = _jump(hooks)
        jumped = scratch.write(_jump(once), f"roots{k}")
        renamed = _rename(_rename(live.where("a <> b"), jumped, "a"), jumped, "b")
        renamed = renamed.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
        older = k
        live = scratch.write(renamed, f"live{k + 1}", links=F.count(F.lit(1)))
        left = scratch.observed["links"]
        labels = scratch.write(_rename(labels, jumped, "component"), f"labels{k}")
        for gone in [f"hooks{older}", f"roots{older}"] + ([f"live{older}", f"labels{older - 1}"] if older else []):
            scratch.drop(gone)
    raise RuntimeError(f"links are left after {max_rounds} rounds")


def _jump(parents: DataFrame) -> DataFrame:
    up = parents.select(F.col("v").alias("pv"), F.col("p").alias("pp"))
    return parents.join(up, parents.p == up.pv, "left").select("v", F.coalesce("pp", "p").alias("p"))


def _rename(df: DataFrame, roots: DataFrame, column: str) -> DataFrame:
    to = roots.select(F.col("v").alias(column), F.col("p").alias("__to"))
    rest = [c for c in df.columns if c != column]
    return df.join(to, column, "left").select(*rest, F.coalesce("__to", column).alias(column))
