"""The registered graph queries with their DuckDB statements."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ballgraph.config import RunConfig
from ballgraph.functions import surface
from ballgraph.operators import baselines, measures, relational, schedules, traverse
from ballgraph.operators.contract import component_sizes, connected_components, contract, contract_loop, count_components, grow_exact
from ballgraph.operators.decompose import decompose, exact_shift
from ballgraph.plans import oracles
from ballgraph.plans.graph import Graph, component_of, settle
from ballgraph.plans.state import materialize
from ballgraph.sources.graphs import build as lazy_graph
from ballgraph.streaming import incremental

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

VARIANTS = {
    "min": RunConfig(beta=0.4, tie="min"),
    "any": RunConfig(beta=0.4, tie="any"),
    "hybrid": RunConfig(beta=0.4, tie="any", direction="hybrid"),
}
BASE = ["random1", "customer_order", "doc_lines", "copurchase", "grid3", "rmat"]
MORE = ["random5", "rmat_dense", "order_part", "geo", "doc_exact", "doc_benchmark", "page_host", "page_href", "conversation_chain", "session_chain", "line"]
#: Methods whose passes grow with the diameter or the number of components run on fitting graphs.
BASELINE_GRAPHS = {
    "serial_forest": ["random1", "doc_lines", "rmat"],
    "forest_locked": ["random1", "doc_lines", "rmat"],
    "forest_verified": ["random1", "doc_lines"],
    "forest_reserved": ["random1", "doc_lines"],
    "bfs_each": ["copurchase", "rmat_dense"],
    "bfs_then_propagate": ["rmat", "doc_lines"],
    "propagate": ["rmat", "doc_lines"],
    "hook_jump": ["random1", "doc_lines"],
    "coin_flip": ["random1", "doc_lines"],
    "bfs_serial": ["random1", "doc_lines"],
    "dfs_serial": ["random1", "doc_lines"],
}


def register(name: str, query: Query, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle:
        ORACLES[name] = oracle


def build(name: str, spark: SparkSession, sf_dir: str) -> Graph:
    return settle(lazy_graph(name, spark, sf_dir))


def _components(graph: str, cfg: RunConfig) -> Query:
    return lambda spark, sf_dir: connected_components(build(graph, spark, sf_dir), cfg=cfg)


for name, (query, oracle) in (relational.QUERIES | incremental.QUERIES).items():
    register(name, query, oracle)


def _level(graph: str, cfg: RunConfig, use) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = build(graph, spark, sf_dir)
        starts = schedules.start_times(g.vertices, cfg, 0)
        return use(g, decompose(g, starts, cfg).claims, starts)

    return query


def _judged(graph: str, cfg: RunConfig, columns: tuple[str, ...] = ("src", "dst")) -> Query:
    """Arcs between balls as the rounds judge them."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = build(graph, spark, sf_dir)
        return decompose(g, schedules.start_times(g.vertices, cfg, 0), cfg).kept.select(*columns)

    return query


def _claims(g, claims, starts) -> DataFrame:
    return claims.select("id", "center", "claim_round")


CONTRACTED = "SELECT DISTINCT a.center AS src, b.center AS dst FROM e JOIN cl a ON a.id = e.src JOIN cl b ON b.id = e.dst WHERE a.center <> b.center"
QUALITY = """, w AS (SELECT center, count(*) AS size, max(claim_round) - min(claim_round) AS radius FROM cl WHERE id <> -1 GROUP BY center),
c AS (SELECT count(*) AS cut FROM e JOIN cl a ON a.id = e.src JOIN cl b ON b.id = e.dst WHERE a.center <> b.center)
SELECT count(*)::BIGINT AS parts, count(*) FILTER (WHERE size = 1)::BIGINT AS singletons, max(radius)::BIGINT AS radius, (SELECT cut FROM c)::BIGINT AS cut_dir,
  round((SELECT cut FROM c)::DOUBLE / (SELECT count(*) FROM e), 6) AS cut_share FROM w"""
DUPLICATES = """SELECT count(*)::BIGINT AS inter_dir, count(DISTINCT (a.center, b.center))::BIGINT AS kept_dir
FROM e JOIN cl a ON a.id = e.src JOIN cl b ON b.id = e.dst WHERE a.center <> b.center"""


def _duplicates(g, claims, starts) -> DataFrame:
    every = contract(g, claims, dedup=False)
    return every.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("c")).agg(F.coalesce(F.sum("c"), F.lit(0)).cast("long").alias("inter_dir"), F.count(F.lit(1)).alias("kept_dir"))


for graph in ("random5", "rmat", "grid3"):
    for variant, cfg in VARIANTS.items():
        sql = oracles.claims_sql(graph, cfg.tie, cfg.beta)
        register(f"decomp_{variant}_{graph}", _level(graph, cfg, _claims), sql)
register("decomp_min_session_chain", _level("session_chain", VARIANTS["min"], _claims), oracles.claims_sql("session_chain", "min", 0.4))
for graph in ("grid3", "session_chain"):
    cfg = VARIANTS["any"]
    register(f"contract_level1_{graph}", _level(graph, cfg, lambda g, c, s: contract(g, c)), oracles.claims_sql(graph, "any", 0.4, CONTRACTED))
    register(f"contract_inline_{graph}", _judged(graph, cfg), oracles.claims_sql(graph, "any", 0.4, CONTRACTED))
    register(f"dup_edges_removed_{graph}", _level(graph, cfg, _duplicates), oracles.claims_sql(graph, "any", 0.4, DUPLICATES))
for variant in ("min", "any"):
    for graph in ("grid3", "session_chain"):
        register(f"quality_{variant}_{graph}", _level(graph, VARIANTS[variant], measures.decomposition_quality), oracles.claims_sql(graph, variant, 0.4, QUALITY.removeprefix(", ").replace("w AS", "w AS", 1)).replace("\nw AS", ",\nw AS", 1))


def _exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = build("random5", spark, sf_dir)
    return exact_shift(g, schedules.shifts_exponential(g.vertices, 0.2))


EXACT = """x(id, arrival, center) USING KEY (id) AS (
  SELECT id, start_round::BIGINT * 1000000 + (frac // 1099511627776) % 1000000, id FROM s
  UNION
  SELECT y.id, y.k.arrival, y.k.center FROM (
    SELECT e.dst AS id, min({'arrival': x.arrival + 1000000, 'center': x.center}) AS k FROM x JOIN e ON e.src = x.id GROUP BY e.dst) AS y
  JOIN recurring.x AS r ON r.id = y.id WHERE y.k < {'arrival': r.arrival, 'center': r.center}
)
SELECT id, arrival, center FROM x"""
register("exact_shift_random5", _exact, f"WITH RECURSIVE {oracles.graph_ctes('random5')},\n{oracles.starts_ctes(0.2, schedule='exponential')},\n{EXACT}")


def _starts(kind: str, columns: list[str]) -> Query:
    cfg = RunConfig(schedule=kind)
    return lambda spark, sf_dir: schedules.start_times(build("random5", spark, sf_dir).vertices, cfg, 0).select(*columns)


def _starts_sql(columns: str, **options) -> str:
    return f"WITH {oracles.graph_ctes('random5')},\n{oracles.starts_ctes(0.2, **options)}\nSELECT {columns} FROM s"


register("starts_chunk_random5", _starts("chunk", ["id", "rank", "start_round", "frac"]), _starts_sql("id, rank, start_round, frac"))
register("starts_chunk_exact_random5", _starts("chunk_exact", ["id", "rank", "start_round", "frac"]), _starts_sql("id, rank, start_round, frac", rank="exact"))
register("starts_exponential_random5", _starts("exponential", ["id", "shift", "start_round", "frac"]), _starts_sql("id, shift, start_round, frac", schedule="exponential"))
register(
    "start_histogram",
    lambda spark, sf_dir: _starts("chunk", ["start_round"])(spark, sf_dir).groupBy("start_round").agg(F.count(F.lit(1)).alias("vertices")),
    _starts_sql("start_round, count(*)::BIGINT AS vertices") + " GROUP BY start_round",
)

for graph in ("random5", "rmat", "copurchase", "customer_order", "doc_lines"):
    stats = f"""WITH {oracles.graph_ctes(graph)}, d AS (SELECT v.id, count(e.src) AS deg FROM v LEFT JOIN e ON e.src = v.id GROUP BY v.id)
    SELECT count(*)::BIGINT AS n, (coalesce(sum(deg), 0) // 2)::BIGINT AS m, count(*) FILTER (WHERE deg = 0)::BIGINT AS isolated, min(deg)::BIGINT AS deg_min,
      round(avg(deg), 6) AS deg_avg, max(deg)::BIGINT AS deg_max FROM d"""
    register(f"graph_stats_{graph}", lambda spark, sf_dir, g=graph: measures.graph_stats(build(g, spark, sf_dir)), stats)
    histogram = f"""WITH {oracles.graph_ctes(graph)}, d AS (SELECT v.id, count(e.src) AS deg FROM v LEFT JOIN e ON e.src = v.id GROUP BY v.id)
    SELECT CASE WHEN deg = 0 THEN -1 ELSE length(bin(deg)) - 1 END::INT AS log2_deg, count(*)::BIGINT AS vertices FROM d GROUP BY 1"""
    register(f"degree_histogram_{graph}", lambda spark, sf_dir, g=graph: measures.degree_histogram(build(g, spark, sf_dir)), histogram)
for graph in ("random1", "doc_lines"):
    sizes = oracles.components_sql(graph).replace("SELECT id, component FROM lab", "SELECT component, count(*)::BIGINT AS size FROM lab GROUP BY component")
    register(f"component_sizes_{graph}", lambda spark, sf_dir, g=graph: component_sizes(baselines.forest_locked(build(g, spark, sf_dir))), sizes)


def _rounds(graph: str, cfg: RunConfig) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        run = contract_loop(build(graph, spark, sf_dir), cfg)
        return measures.round_stats(spark, run).where("level = 0 and frontier > 0").select("round", "frontier", "arrivals")

    return query


register(
    "rounds_random5",
    _rounds("random5", VARIANTS["any"]),
    oracles.claims_sql("random5", "any", 0.4, "SELECT claim_round AS round, count(*)::BIGINT AS frontier, count(*) FILTER (WHERE id <> center)::BIGINT AS arrivals FROM cl WHERE id <> -1 GROUP BY 1"),
)


#: Levels that are held against SQL; later ones have a handful of edges.
LEVELS = 3


def _edges_left(graph: str, cfg: RunConfig) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        run = contract_loop(build(graph, spark, sf_dir), cfg)
        return measures.level_stats(spark, run).where(F.col("level") < LEVELS).select("level", "n", "m_dir", "inter_dir", "kept_dir", "parts")

    return query


for graph in ("grid3", "rmat", "random5", "session_chain"):
    register(f"edges_left_{graph}", _edges_left(graph, VARIANTS["any"]), oracles.levels_sql(graph, "any", 0.4, LEVELS))
register("edges_left_min_session_chain", _edges_left("session_chain", VARIANTS["min"]), oracles.levels_sql("session_chain", "min", 0.4, LEVELS))
SHARES = "SELECT claim_round AS round, count(*)::BIGINT AS frontier, round(count(*) / (SELECT count(*) FROM v)::DOUBLE, 6) AS share FROM cl WHERE id <> -1 GROUP BY 1"
BETWEEN = "SELECT a.center AS src, b.center AS dst, count(*)::BIGINT AS copies FROM e JOIN cl a ON a.id = e.src JOIN cl b ON b.id = e.dst WHERE a.center <> b.center GROUP BY 1, 2"
for graph in ("random5", "rmat", "session_chain"):
    register(f"frontier_share_{graph}", _level(graph, VARIANTS["any"], lambda g, c, s: measures.frontier_shares(c, g.counted[0])), oracles.claims_sql(graph, "any", 0.4, SHARES))
for graph in ("grid3", "session_chain"):
    register(f"level_map_{graph}", _level(graph, VARIANTS["any"], lambda g, c, s: c.select("id", F.col("center").alias("label"))), oracles.claims_sql(graph, "any", 0.4, "SELECT id, center AS label FROM cl WHERE id <> -1"))
    register(f"inter_edges_{graph}", _judged(graph, VARIANTS["any"], ("src", "dst", "copies")), oracles.claims_sql(graph, "any", 0.4, BETWEEN))
register("inter_edges_min_rmat", _judged("rmat", VARIANTS["min"], ("src", "dst", "copies")), oracles.claims_sql("rmat", "min", 0.4, BETWEEN))
register("inter_edges_hybrid_rmat", _judged("rmat", VARIANTS["hybrid"], ("src", "dst", "copies")), oracles.claims_sql("rmat", "any", 0.4, BETWEEN))
register(
    "schedule_stats_random5",
    lambda spark, sf_dir: schedules.schedule_stats(_starts("chunk", ["start_round"])(spark, sf_dir)),
    _starts_sql("count(*)::BIGINT AS n, max(start_round) AS last_round, count(DISTINCT start_round)::BIGINT AS rounds"),
)
register(
    "schedule_stats_exponential_random5",
    lambda spark, sf_dir: schedules.schedule_stats(_starts("exponential", ["start_round"])(spark, sf_dir)),
    _starts_sql("count(*)::BIGINT AS n, max(start_round) AS last_round, count(DISTINCT start_round)::BIGINT AS rounds", schedule="exponential"),
)


def _search(graph: str) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = build(graph, spark, sf_dir)
        return traverse.bfs(g, traverse.largest_degree(g)).select("id", "dist")

    return query


for graph in ("random5", "grid3", "copurchase", "rmat_dense"):
    top = "(SELECT v.id FROM v LEFT JOIN e ON e.src = v.id GROUP BY v.id ORDER BY count(e.src) DESC, v.id LIMIT 1)"
    register(f"bfs_dist_{graph}", _search(graph), oracles.bfs_sql(graph, top))

for graph in BASE:
    for variant, cfg in VARIANTS.items():
        register(f"cc_{variant}_{graph}", _components(graph, cfg), oracles.components_sql(graph))
for method, fitting in BASELINE_GRAPHS.items():
    for graph in fitting:
        register(f"{method}_{graph}", lambda spark, sf_dir, m=method, g=graph: baselines.METHODS[m](build(g, spark, sf_dir)), oracles.components_sql(graph))
register("hook_jump_stars_random1", lambda spark, sf_dir: baselines.hook_jump(build("random1", spark, sf_dir), "star_only"), oracles.components_sql("random1"))
register("label_forest_random1", lambda spark, sf_dir: baselines.label_forest(baselines.spanning_forest(build("random1", spark, sf_dir))), oracles.components_sql("random1"))
OPTIONS = {
    "cc_nodedup_random1": RunConfig(beta=0.4, dedup=False),
    "cc_renumber_random1": RunConfig(beta=0.4, renumber=True),
    "cc_exponential_random1": RunConfig(beta=0.4, schedule="exponential"),
    "cc_chunk_exact_random1": RunConfig(beta=0.4, schedule="chunk_exact"),
    "cc_beta10_random1": RunConfig(beta=0.1),
    "cc_beta20_random1": RunConfig(beta=0.2),
    "cc_beta30_random1": RunConfig(beta=0.3),
}
for name, cfg in OPTIONS.items():
    register(name, _components("random1", cfg), oracles.components_sql("random1"))
#: Rounds as jobs whatever the size: the path of a large graph.
SPREAD = {f"cc_spread_{variant}": replace(cfg, local_rows=0) for variant, cfg in VARIANTS.items()} | {
    "cc_spread_inline": RunConfig(beta=0.4, edge_mode="inline", local_rows=0),
    "cc_spread_arbitrary": RunConfig(beta=0.4, policy="arbitrary", local_rows=0),
    "cc_spread_cutover": RunConfig(beta=0.4, cutover_arcs=10_000, local_rows=0),
    "cc_spread_hub_salt": RunConfig(beta=0.4, broadcast_rows=0, hub_salt=4, local_rows=0),
}
for name, cfg in SPREAD.items():
    register(f"{name}_copurchase", _components("copurchase", cfg), oracles.components_sql("copurchase"))
register("cc_spread_hybrid_doc_lines", _components("doc_lines", SPREAD["cc_spread_hybrid"]), oracles.components_sql("doc_lines"))
register("cc_exact_shift_random1", lambda spark, sf_dir: contract_loop(build("random1", spark, sf_dir), RunConfig(beta=0.4), grow_exact).components, oracles.components_sql("random1"))
for graph in MORE:
    register(f"cc_hybrid_{graph}", _components(graph, replace(VARIANTS["hybrid"], allow_large_beta=True)), oracles.components_sql(graph))
register("cc_hybrid_embedding_nn", _components("embedding_nn", VARIANTS["hybrid"]))
#: Every option with rounds as jobs on a graph of low diameter.
SPREAD_OPTIONS = {
    "deferred": RunConfig(beta=0.4, edge_mode="deferred", local_rows=0),
    "nodedup": RunConfig(beta=0.4, dedup=False, local_rows=0),
    "renumber": RunConfig(beta=0.4, renumber=True, local_rows=0),
    "exponential": RunConfig(beta=0.4, schedule="exponential", local_rows=0),
    "chunk_exact": RunConfig(beta=0.4, schedule="chunk_exact", local_rows=0),
    "singletons": RunConfig(beta=0.4, drop_singletons=False, local_rows=0),
    "compact": RunConfig(beta=0.4, compact_vertices=0, local_rows=0),
    "first": RunConfig(beta=0.4, direction="hybrid", policy="arbitrary", local_rows=0),
}
for beta in (0.05, 0.4):
    register(f"cc_beta{round(100 * beta):02d}_random1", _components("random1", RunConfig(beta=beta)), oracles.components_sql("random1"))
for graph in ("random5", "rmat_dense", "order_part", "geo", "session_chain", "doc_exact", "doc_benchmark", "page_href", "conversation_chain", "line"):
    for variant in ("min", "any"):
        register(f"cc_{variant}_{graph}", _components(graph, VARIANTS[variant]), oracles.components_sql(graph))
MORE_BASELINES = {
    "customer_order": ["serial_forest", "forest_locked", "forest_verified", "forest_reserved", "propagate", "hook_jump", "coin_flip", "bfs_serial"],
    "random5": ["serial_forest", "forest_locked", "forest_reserved", "bfs_each", "bfs_then_propagate"],
    "grid3": ["serial_forest", "forest_locked"],
    "copurchase": ["serial_forest", "forest_locked", "bfs_then_propagate"],
    "line": ["serial_forest", "forest_locked"],
    "rmat": ["forest_reserved"],
}
for graph, names in MORE_BASELINES.items():
    for method in names:
        register(f"{method}_{graph}", lambda spark, sf_dir, m=method, g=graph: baselines.METHODS[m](build(g, spark, sf_dir)), oracles.components_sql(graph))


for graph in ("random1", "rmat"):
    register(f"forest_locked_rounds_{graph}", lambda spark, sf_dir, g=graph: baselines.forest_locked(build(g, spark, sf_dir), gather_rows=0), oracles.components_sql(graph))


def _some_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = baselines.forest_locked(build("random1", spark, sf_dir))
    return component_of(labels, spark.createDataFrame([(0,), (1,)], "id long"))


def _returned_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return connected_components(settle(lazy_graph("order_part", spark, sf_dir, where="l_returnflag = 'R' and l_linestatus = 'F'")), cfg=VARIANTS["any"])


def _renamed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return connected_components(settle(lazy_graph("random1", spark, sf_dir, renamed=3)), "forest_locked").groupBy("component").agg(F.count(F.lit(1)).alias("size")).groupBy("size").agg(F.count(F.lit(1)).alias("components"))


def _forest_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders of each market segment, as arcs of both directions: half of them make the forest."""
    tables = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("orders", "customer")}
    arcs = tables["orders"].join(tables["customer"], F.col("o_custkey") == F.col("c_custkey")).select("c_mktsegment", (F.col("o_orderkey") * 2).alias("a"), (F.col("o_custkey") * 2 + 1).alias("z"))
    both = arcs.select("c_mktsegment", F.col("a").alias("src"), F.col("z").alias("dst")).unionByName(arcs.select("c_mktsegment", F.col("z").alias("src"), F.col("a").alias("dst")))
    return both.groupBy("c_mktsegment").agg(surface.forest_size()("src", "dst").alias("arcs"))


def _table_function(spark: SparkSession, sf_dir: str) -> DataFrame:
    surface.register_functions(spark)
    materialize(build("geo", spark, sf_dir).edges).createOrReplaceTempView("bg_geo")
    return spark.sql("SELECT id, component FROM components_of(TABLE(bg_geo) WITH SINGLE PARTITION)")


def _view(spark: SparkSession, sf_dir: str) -> DataFrame:
    materialize(build("geo", spark, sf_dir).edges).createOrReplaceTempView("bg_geo_edges")
    surface.components_view(spark, "bg_geo_edges", "bg_geo_components", "forest_locked")
    return spark.sql("SELECT component, count(*) AS size FROM bg_geo_components GROUP BY component")


ENDS = oracles.components_sql("geo").replace("SELECT id, component FROM lab", "SELECT id, component FROM lab WHERE id IN (SELECT src FROM e)")
register("component_of_random1", _some_components, oracles.components_sql("random1").replace("SELECT id, component FROM lab", "SELECT id, component FROM lab WHERE component IN (SELECT component FROM lab WHERE id IN (0, 1))"))
register("cc_where_order_part", _returned_lines, oracles.components_sql("order_part").replace("FROM lineitem", "FROM lineitem WHERE l_returnflag = 'R' AND l_linestatus = 'F'"))
register("cc_renamed_random1", _renamed, "SELECT size, count(*)::BIGINT AS components FROM (" + oracles.components_sql("random1").replace("SELECT id, component FROM lab", "SELECT component, count(*)::BIGINT AS size FROM lab GROUP BY component") + ") GROUP BY size")
register("count_components_rmat", lambda spark, sf_dir: count_components(baselines.forest_locked(build("rmat", spark, sf_dir))), oracles.components_sql("rmat").replace("SELECT id, component FROM lab", "SELECT count(DISTINCT component)::BIGINT AS components FROM lab"))
register("udaf_forest_size", _forest_sizes, "SELECT c_mktsegment, count(*)::BIGINT AS arcs FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
register("udtf_components_of_geo", _table_function, ENDS)
register("sql_components_geo", _view, ENDS.replace("SELECT id, component FROM lab", "SELECT component, count(*)::BIGINT AS size FROM lab") + " GROUP BY component")
for name, cfg in SPREAD_OPTIONS.items():
    register(f"cc_spread_{name}_doc_lines", _components("doc_lines", cfg), oracles.components_sql("doc_lines"))
register("cc_spread_first_copurchase", _components("copurchase", SPREAD_OPTIONS["first"]), oracles.components_sql("copurchase"))
