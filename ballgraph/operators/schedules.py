"""When each vertex may start its ball, drawn from an exponential law or a permutation in chunks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ballgraph.functions.draws import unit, vertex_draw

MICRO = 1_000_000


def shifts_exponential(vertices: DataFrame, beta: float, seed: int = 7, level: int = 0, literal: bool = False) -> DataFrame:
    """``(id, shift, start_round, frac)``: the vertex with the largest shift starts first.

    Starts count in millionths of a round; ``frac`` orders vertices by what is left of the start
    below a whole round, then by a draw. ``literal`` starts at the shift itself, as an ablation.
    """
    shift = F.round(-F.log(unit(vertex_draw("s", seed, level, F.col("id")))) / F.lit(beta), 6)
    drawn = vertices.select("id", shift.alias("shift"))
    if literal:
        timed = drawn.withColumn("micro", F.round(F.col("shift") * MICRO).cast("long"))
    else:
        longest = drawn.agg(F.max("shift").alias("longest"))
        timed = drawn.crossJoin(F.broadcast(longest)).withColumn("micro", F.round((F.col("longest") - F.col("shift")) * MICRO).cast("long"))
    low = vertex_draw("f", seed, level, F.col("id")) % F.lit(1 << 40)
    return timed.select("id", "shift", F.floor(F.col("micro") / MICRO).cast("int").alias("start_round"), ((F.col("micro") % MICRO) * F.lit(1 << 40) + low).alias("frac"))


def shifts_chunked(vertices: DataFrame, beta: float, seed: int = 7, level: int = 0, rank: str = "hash") -> DataFrame:
    """``(id, rank, start_round, frac)``: chunks of a random permutation that grow like e**(beta*t).

    ``rank='exact'`` ranks the draws by a range sort in two passes; ``'hash'`` takes 1 + floor(u*n)
    and needs no sort. ``frac`` is a 60-bit draw.
    """
    draw = vertex_draw("p", seed, level, F.col("id"))
    if rank == "exact":
        ranked = exact_rank(vertices.select("id", draw.alias("draw")), ["draw", "id"]).select("id", "rank")
    else:
        n = vertices.agg(F.count(F.lit(1)).alias("n"))
        scaled = (1 + F.floor(unit(vertex_draw("p", seed, level, F.col("id"))) * F.col("n"))).cast("long")
        ranked = vertices.crossJoin(F.broadcast(n)).select("id", F.least(scaled, F.col("n")).alias("rank"))
    start = F.floor(F.log(F.col("rank").cast("double")) / F.lit(beta)).cast("int")
    return ranked.select("id", "rank", start.alias("start_round"), vertex_draw("f", seed, level, F.col("id")).alias("frac"))


def exact_rank(df: DataFrame, order: list[str]) -> DataFrame:
    """``df`` with ``rank`` from 1 in the order of ``order``: range partitions, then offsets of the partitions."""
    from pyspark.sql import Window

    from ballgraph.plans.state import materialize

    dealt = df.repartitionByRange(*order).withColumn("__part", F.spark_partition_id())
    dealt = materialize(dealt, "rank")
    sizes = dealt.groupBy("__part").agg(F.count(F.lit(1)).alias("__n"))
    before = sizes.select("__part", (F.sum("__n").over(Window.orderBy("__part")) - F.col("__n")).alias("__before"))
    inside = F.row_number().over(Window.partitionBy("__part").orderBy(*order))
    return dealt.withColumn("__in", inside).join(F.broadcast(before), "__part").withColumn("rank", F.col("__before") + F.col("__in")).drop("__part", "__in", "__before")


def start_times(vertices: DataFrame, cfg, level: int) -> DataFrame:
    if cfg.schedule == "chunk":
        return shifts_chunked(vertices, cfg.beta, cfg.seed, level)
    if cfg.schedule == "chunk_exact":
        return shifts_chunked(vertices, cfg.beta, cfg.seed, level, "exact")
    return shifts_exponential(vertices, cfg.beta, cfg.seed, level, cfg.schedule == "literal")


def schedule_stats(starts: DataFrame) -> DataFrame:
    return starts.agg(F.count(F.lit(1)).alias("n"), F.max("start_round").alias("last_round"), F.countDistinct("start_round").alias("rounds"))
