"""Ball decomposition, contraction and baselines on worked examples and random graphs."""

import math
import random

import pytest
from oracle import differs, duck
from pyspark.sql import functions as F

from ballgraph import queries
from ballgraph.config import RunConfig
from ballgraph.operators import baselines, measures, schedules, traverse
from ballgraph.operators.contract import canonicalize, compose_labels, connected_components, contract, contract_loop, grow_exact, renumber_dense
from ballgraph.operators.decompose import _sized, decompose, exact_shift, filter_edges
from ballgraph.operators import hooking
from ballgraph.operators.hooking import hook_and_shrink
from ballgraph.plans import oracles
from ballgraph.plans.graph import Graph, adjacency, index_vertices, normalize, settle, shuffle_labels, subgraph
from ballgraph.sources import graphs, tables

FAST = RunConfig(beta=0.4)
SPREAD = RunConfig(beta=0.4, local_rows=0)


def graph(spark, edges, n=None, ids=None):
    ids = ids if ids is not None else range(n) if n is not None else None
    vertices = spark.createDataFrame([(i,) for i in ids], "id long") if ids is not None else None
    return normalize(spark.createDataFrame(edges, "src long, dst long"), vertices)


def starts(spark, rows):
    return spark.createDataFrame(rows, "id long, start_round int, frac long")


def claims(found):
    return {r["id"]: (r["center"], r["claim_round"]) for r in found.claims.collect()}


def labels(df):
    return {r["id"]: r["component"] for r in df.collect()}


def closure(n, edges):
    up = list(range(n))

    def root(v):
        while up[v] != v:
            v = up[v]
        return v

    for a, b in edges:
        a, b = root(a), root(b)
        up[max(a, b)] = min(a, b)
    return {v: root(v) for v in range(n)}


@pytest.mark.parametrize("tie", ["min", "any"])
def test_worked_example_rounds_and_contraction(spark, tie):
    g = graph(spark, [(0, 1), (1, 2), (2, 3), (3, 4), (4, 5), (6, 7)], 8)
    s = starts(spark, [(0, 0, 5), (4, 1, 3), (6, 1, 6)] + [(v, 9, 20 + v) for v in (1, 2, 3, 5, 7)])
    found = decompose(g, s, RunConfig(beta=0.4, tie=tie))
    assert claims(found) == {0: (0, 0), 1: (0, 1), 2: (0, 2), 4: (4, 1), 3: (4, 2), 5: (4, 2), 6: (6, 1), 7: (6, 2)}
    inter = {(r["src"], r["dst"]) for r in filter_edges(g.edges, found.claims).collect()}
    assert inter == {(2, 3), (3, 2)}
    assert {tuple(r) for r in found.kept.select("src", "dst", "copies").collect()} == {(0, 4, 1), (4, 0, 1)}
    assert {(r["src"], r["dst"]) for r in contract(g, found.claims).collect()} == {(0, 4), (4, 0)}


def test_worked_example_contest(spark):
    g = graph(spark, [(0, 1), (1, 2), (2, 3), (3, 4)], 5)
    s = starts(spark, [(0, 0, 5), (4, 0, 2), (1, 9, 7), (2, 9, 8), (3, 9, 9)])
    assert claims(decompose(g, s, RunConfig(beta=0.4, tie="min")))[2][0] == 4
    assert claims(decompose(g, s, RunConfig(beta=0.4, tie="any")))[2][0] == 0


def test_worked_example_reached_vertices_do_not_start(spark):
    g = graph(spark, [(0, 1), (1, 2)], 3)
    half = lambda f: f * 10_000 * (1 << 40)  # noqa: E731  hundredths of a round
    s = starts(spark, [(0, 0, half(50)), (1, 1, half(0)), (2, 1, half(10))])
    by_rounds = claims(decompose(g, s, RunConfig(beta=0.4, tie="min")))
    assert [by_rounds[v][0] for v in range(3)] == [0, 0, 2]
    assert {r["id"]: r["center"] for r in exact_shift(g, s).collect()} == {0: 0, 1: 1, 2: 2}


SHAPES = {
    "empty": ([], 0),
    "isolated": ([], 4),
    "one_edge": ([(0, 1)], 2),
    "loops_and_doubles": ([(0, 0), (0, 1), (1, 0), (0, 1), (2, 2)], 3),
    "star": ([(0, k) for k in range(1, 12)], 12),
    "complete": ([(a, b) for a in range(7) for b in range(a)], 7),
    "path": ([(k, k + 1) for k in range(11)], 12),
    "two": ([(0, 1), (1, 2), (3, 4)], 6),
}


@pytest.mark.parametrize("shape", SHAPES)
def test_all_methods_on_shapes(spark, shape):
    edges, n = SHAPES[shape]
    g, want = graph(spark, edges, n), closure(n, edges)
    assert labels(connected_components(g, cfg=RunConfig(beta=0.4, direction="hybrid"))) == want
    for name in ("serial_forest", "forest_locked", "dfs_serial"):
        assert labels(baselines.METHODS[name](g)) == want, name


def test_all_methods_agree_on_a_random_graph(spark):
    rng = random.Random(3)
    edges = [(rng.randrange(24), rng.randrange(24)) for _ in range(20)]
    g, want = graph(spark, edges, 24), closure(24, edges)
    for name, method in baselines.METHODS.items():
        if name != "bfs_each":  # one search for each component; see the test on two of them
            assert labels(method(g)) == want, name
    assert labels(baselines.hook_jump(g, "star_only")) == want
    assert labels(hook_and_shrink(g.edges)).items() <= want.items()
    forest = baselines.spanning_forest(g)
    assert forest.count() == 24 - len(set(want.values()))
    for cfg in (
        RunConfig(beta=0.4, schedule="chunk_exact", renumber=True),
        RunConfig(beta=0.4, schedule="chunk_exact", renumber=True, local_rows=0),
        RunConfig(beta=0.4, dedup=False, drop_singletons=False, policy="arbitrary", schedule="literal"),
        RunConfig(beta=0.4, broadcast_rows=0, hub_salt=3, tie="min", edge_mode="inline", local_rows=0),
    ):
        assert labels(connected_components(g, cfg=cfg)) == want, cfg
    assert labels(contract_loop(g, FAST, grow_exact).components) == want
    assert measures.same_partition(connected_components(g, cfg=SPREAD), baselines.propagate(g))


def test_one_search_for_each_component(spark):
    edges = [(0, 1), (1, 2), (4, 5)]
    assert labels(baselines.bfs_each(graph(spark, edges, 7))) == closure(7, edges)


def test_sparse_and_negative_ids(spark):
    g = graph(spark, [(-5, 10**15), (10**15, 7), (8, -9)], ids=[-5, 10**15, 7, 8, -9, 3])
    assert labels(connected_components(g, cfg=FAST)) == {-5: -5, 10**15: -5, 7: -5, 8: -9, -9: -9, 3: 3}


def test_settings_are_checked(spark):
    for bad in ({"beta": 0.5}, {"beta": 0.0}, {"beta": 1.0, "tie": "min"}, {"tie": "max"}, {"tie": "min", "direction": "hybrid"}):
        with pytest.raises(ValueError):
            RunConfig(**bad)
    RunConfig(beta=0.7, allow_large_beta=True)
    g = graph(spark, [(k, k + 1) for k in range(30)], 31)
    with pytest.raises(RuntimeError):
        contract_loop(g, RunConfig(beta=0.4, max_levels=0))
    with pytest.raises(RuntimeError):
        baselines.bfs_each(graph(spark, [(0, 1), (2, 3), (4, 5)], 6), 2)
    with pytest.raises(RuntimeError):
        baselines.forest_verified(g, 0)


def balls_apart(inter):
    return {tuple(r) for r in inter.groupBy("c_src", "c_dst").count().collect()}


@pytest.mark.parametrize("options", [{}, {"tie": "min"}, {"direction": "hybrid"}, {"direction": "hybrid", "policy": "arbitrary"}, {"direction": "hybrid", "broadcast_rows": 0}])
def test_edges_judged_in_the_rounds_are_those_of_a_pass_over_all(spark, small, options):
    """Rounds that push, pull, and both, with arcs dropped on the way; a vertex that looks for any neighbour reads fewer arcs."""
    g = settle(graphs.build("copurchase", spark, small))
    cfg = RunConfig(beta=0.2, compact_vertices=0, **options)
    found = decompose(g, schedules.start_times(g.vertices, cfg, 0), cfg)
    inter, m_dir = filter_edges(g.edges, found.claims), g.counted[1]
    assert balls_apart(inter) == {tuple(r) for r in found.kept.select("src", "dst", "copies").collect()}
    pulled = any(r["mode"] == "pull" for r in found.rounds)
    assert pulled == ("direction" in options)
    inspected = sum(r["inspected"] for r in found.rounds)
    assert inspected == m_dir if not pulled else inspected < (m_dir if options.get("policy") == "arbitrary" else 2 * m_dir)
    near = g.edges.join(found.claims.select(F.col("id").alias("src"), F.col("center").alias("a"), F.col("claim_round").alias("t")), "src")
    near = near.join(found.claims.select(F.col("id").alias("dst"), F.col("center").alias("b"), F.col("claim_round").alias("u")), "dst")
    grown = found.claims.where("id <> center").select(F.col("id").alias("dst"))
    assert near.where("a = b and u = t + 1").select("dst").distinct().exceptAll(grown).count() == 0 == grown.exceptAll(near.where("a = b and u = t + 1").select("dst").distinct()).count()


def test_invariants_of_a_decomposition(spark, small):
    g = graphs.build("session_chain", spark, small)
    cfg = RunConfig(beta=0.4, tie="min")
    s = schedules.start_times(g.vertices, cfg, 0)
    found = decompose(g, s, cfg)
    c = found.claims
    n, m_dir = g.vertices.count(), g.edges.count()
    assert c.count() == n == c.select("id").distinct().count()
    assert c.join(c.select(F.col("id").alias("center"), F.col("center").alias("own")), "center").where("center <> own").count() == 0
    assert c.join(s, "id").where("claim_round > start_round").count() == 0
    a = c.select(F.col("id").alias("src"), F.col("claim_round").alias("a"))
    b = c.select(F.col("id").alias("dst"), F.col("claim_round").alias("b"))
    assert g.edges.join(a, "src").join(b, "dst").where("b > a + 1").count() == 0
    assert sum(r["inspected"] for r in found.rounds) == m_dir
    assert s.agg(F.max("start_round")).first()[0] <= math.log(n) / 0.4 + 1
    inter = filter_edges(g.edges, c)
    assert balls_apart(inter) == {tuple(r) for r in found.kept.select("src", "dst", "copies").collect()}
    assert inter.join(inter.select(F.col("src").alias("dst"), F.col("dst").alias("src")), ["src", "dst"], "left_anti").count() == 0


def test_hybrid_equals_push_row_for_row(spark, small):
    g = graphs.build("copurchase", spark, small)
    push, pull = RunConfig(beta=0.2), RunConfig(beta=0.2, direction="hybrid")
    s = schedules.start_times(g.vertices, push, 0)
    a, b = decompose(g, s, push), decompose(g, s, pull)
    assert claims(a) == claims(b) and "pull" in {r["mode"] for r in b.rounds}


def test_cut_share_stays_under_its_bound_on_average(spark, small):
    g = graphs.build("line", spark, small)
    m_dir = g.edges.count()
    for tie, bound in (("min", 0.4), ("any", 0.8)):
        shares = []
        for seed in range(2):
            cfg = RunConfig(beta=0.4, tie=tie, seed=seed)
            shares.append(filter_edges(g.edges, decompose(g, schedules.start_times(g.vertices, cfg, 0), cfg).claims).count() / m_dir)
        assert sum(shares) / len(shares) <= bound


@pytest.mark.parametrize(
    "options",
    [
        {"tie": "min"},
        {"direction": "hybrid", "schedule": "exponential"},
        {"edge_mode": "deferred"},
        {"dedup": False, "drop_singletons": False, "schedule": "literal"},
        {"renumber": True, "schedule": "chunk_exact"},
    ],
)
def test_levels_in_one_task_are_those_of_the_rounds(spark, options):
    rng = random.Random(5)
    edges = [(k, k + 1) for k in range(40)] + [(50 + rng.randrange(12), 50 + rng.randrange(12)) for _ in range(30)]
    g = graph(spark, edges, 70)
    spread, local = (contract_loop(g, RunConfig(beta=0.4, local_rows=rows, **options)) for rows in (0, 1 << 20))
    assert local.levels == spread.levels and len(local.levels) > 1
    assert local.rounds == spread.rounds
    assert labels(local.components) == labels(spread.components)


@pytest.mark.parametrize(
    "options",
    [
        {"tie": "min"},
        {"tie": "any", "compact_vertices": 0},
        {"direction": "hybrid", "pull_threshold": 0.05},
        {"edge_mode": "deferred", "schedule": "exponential"},
    ],
)
def test_the_last_rounds_of_a_level_in_one_task_are_those_of_the_jobs(spark, options):
    rng = random.Random(8)
    edges = [(k, k + 1) for k in range(60)] + [(70 + rng.randrange(30), 70 + rng.randrange(30)) for _ in range(60)]
    g = settle(graph(spark, edges, 120))
    spread, late = RunConfig(beta=0.4, local_rows=0, **options), RunConfig(beta=0.4, local_rows=250, **options)
    assert sum(g.counted) > late.local_rows
    jobs, rest = (decompose(g, schedules.start_times(g.vertices, cfg, 0), cfg) for cfg in (spread, late))
    assert not jobs.seconds["rest"] and rest.seconds["rest"]
    assert rest.rounds == jobs.rounds
    assert sorted(map(tuple, rest.claims.collect())) == sorted(map(tuple, jobs.claims.collect()))
    if jobs.kept is not None:
        assert sorted(map(tuple, rest.kept.collect())) == sorted(map(tuple, jobs.kept.collect())) and jobs.kept.count()


def test_a_graph_within_the_limit_keeps_its_rounds_as_jobs(spark):
    g = settle(graph(spark, [(k, k + 1) for k in range(6)], 8))
    assert not decompose(g, schedules.start_times(g.vertices, FAST, 0), FAST).seconds["rest"]


def test_the_tail_takes_over_between_levels(spark, small):
    g = graphs.build("session_chain", spark, small)
    whole = contract_loop(g, FAST)
    late = contract_loop(g, RunConfig(beta=0.4, local_rows=whole.levels[0]["m_dir"]))
    assert late.levels == whole.levels and late.rounds == whole.rounds
    assert labels(late.components) == labels(whole.components)
    with pytest.raises(RuntimeError):
        contract_loop(g, RunConfig(beta=0.4, max_levels=1))


def test_levels_shrink_and_record(spark, small):
    run = contract_loop(graphs.build("session_chain", spark, small), RunConfig(beta=0.4))
    assert len(run.levels) > 1
    for upper, lower in zip(run.levels, run.levels[1:]):
        assert lower["m_dir"] == upper["kept_dir"] <= upper["inter_dir"] < upper["m_dir"] and lower["n"] < upper["n"]
    assert run.levels[-1]["kept_dir"] == 0
    assert all(r["kept_share"] <= r["inter_share"] for r in measures.bound_report(run, 0.4, "any"))
    assert measures.level_stats(spark, run).count() == len(run.levels)
    assert measures.round_stats(spark, run).count() == len(run.rounds)


def test_same_claims_whatever_the_partitions(spark, small):
    seen = []
    for n in ("2", "7"):
        spark.conf.set("spark.sql.shuffle.partitions", n)
        g = graphs.build("random1", spark, small)
        seen.append(claims(decompose(g, schedules.start_times(g.vertices, FAST, 0), FAST)))
    spark.conf.set("spark.sql.shuffle.partitions", "4")
    assert seen[0] == seen[1]


def test_renamed_vertices_give_the_same_partition(spark, small):
    g = graphs.build("random1", spark, small)
    n = g.vertices.count()
    renamed = shuffle_labels(g, n, seed=5)
    assert renamed.vertices.distinct().count() == n
    sizes = lambda x: sorted(r["n"] for r in connected_components(x, "forest_locked").groupBy("component").agg(F.count("*").alias("n")).collect())
    assert sizes(g) == sizes(renamed)


def test_searches(spark):
    g = graph(spark, [(0, 1), (1, 2), (2, 3), (0, 4), (4, 3), (5, 6)], 7)
    assert {r["id"]: r["dist"] for r in traverse.bfs(g, 0).collect()} == {0: 0, 1: 1, 4: 1, 2: 2, 3: 2}
    assert traverse.largest_degree(g) == 0


def test_graph_helpers(spark, tmp_path):
    g = graph(spark, [(0, 1), (1, 2), (None, 1), (3, 3)], ids=[0, 1, 2, 3, 9])
    assert {r["id"]: r["nbrs"] for r in adjacency(g).collect()} == {0: [1], 1: [0, 2], 2: [1]}
    assert subgraph(g, spark.createDataFrame([(0,), (1,)], "id long")).edges.count() == 2
    wrong = Graph(g.vertices, g.edges.unionByName(spark.createDataFrame([(0, 77)], "src long, dst long")))
    assert wrong.validate().edges.count() == 4
    with pytest.raises(ValueError):
        wrong.validate("fail")
    lower = spark.createDataFrame([(0, 1), (2, 5)], "id long, label long")
    upper = spark.createDataFrame([(1, 8)], "id long, label long")
    assert {r["id"]: r["label"] for r in compose_labels(lower, upper).collect()} == {0: 8, 2: 5}
    assert {r["id"]: r["component"] for r in canonicalize(spark.createDataFrame([(4, 9), (2, 9), (7, 1)], "id long, label long")).collect()} == {4: 2, 2: 2, 7: 7}
    assert {r["id"]: r["next_id"] for r in renumber_dense(spark.createDataFrame([(30,), (10,), (20,)], "id long")).collect()} == {10: 0, 20: 1, 30: 2}
    keys, pairs = index_vertices(spark.createDataFrame([("a", "b"), ("b", "c")], "x string, y string"), "x", "y")
    assert keys.count() == 3 and pairs.count() == 2
    offsets = spark.createDataFrame([(0, 0), (1, 2), (2, 2)], "id long, first long")
    targets = spark.createDataFrame([(0, 1), (1, 2), (2, 0)], "place long, dst long")
    assert {(r["src"], r["dst"]) for r in tables.read_adjacency(offsets, targets).collect()} == {(0, 1), (0, 2), (2, 0)}
    (tmp_path / "g.txt").write_text("# comment\n0\t1\n1\t2\n")
    assert tables.read_edges(spark, str(tmp_path / "g.txt")).count() == 2


@pytest.mark.parametrize("name", [n for n in graphs.GRAPHS if n in oracles.GRAPH_SQL])
def test_builders_match_sql(spark, small, name):
    g = graphs.build(name, spark, small)
    edges = duck(small, f"WITH {oracles.graph_ctes(name)} SELECT src, dst FROM e")
    vertices = duck(small, f"WITH {oracles.graph_ctes(name)} SELECT id FROM v")
    assert {(r["src"], r["dst"]) for r in g.edges.collect()} == set(map(tuple, edges.values.tolist()))
    assert {r["id"] for r in g.vertices.collect()} == set(vertices["id"])


@pytest.mark.parametrize("name", ["decomp_min_grid3", "decomp_any_rmat", "decomp_hybrid_random5", "exact_shift_random5", "starts_exponential_random5", "quality_min_session_chain", "bfs_dist_copurchase"])
def test_queries_match_sql(spark, small, name):
    assert not differs(spark, queries.QUERIES[name], queries.ORACLES[name], small)


def test_exponential_moments(spark):
    row = schedules.shifts_exponential(spark.range(20_000).withColumnRenamed("id", "id"), 0.2).agg(F.avg("shift"), F.stddev("shift"), F.min("start_round")).first()
    assert abs(row[0] - 5) < 0.2 and abs(row[1] - 5) < 0.3 and row[2] == 0


def test_frontier_moves_and_edges_stay(spark, small):
    """The plan of a push round has no shuffle above the edge table."""
    from ballgraph.operators.decompose import _layers, _push

    g = graphs.build("copurchase", spark, small)
    fixed = Graph(g.vertices, g.edges.repartition(4, "src").persist())
    fixed.edges.count()
    frontier = spark.createDataFrame([(1, 1, 5)], "id long, center long, frac long")
    plan = _push(fixed.edges, frontier, F.broadcast(_layers(frontier, frontier)), 1, FAST, True)._jdf.queryExecution().executedPlan().toString()
    fixed.edges.unpersist()
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan


def test_long_conversations_stay_apart_and_whole(spark, tmp_path):
    rows = [(0, t) for t in range(2500)] + [(1, t) for t in range(3)] + [(2, t) for t in (0, 1, 5, 6)] + [(2, -1), (2, 1)]
    spark.createDataFrame(rows, "conv_id long, turn long").write.parquet(str(tmp_path / "conversations.parquet"))
    g = graphs.conversation_chain(spark, str(tmp_path))
    sizes = connected_components(g, cfg=FAST).groupBy("component").count().collect()
    assert sorted(r["count"] for r in sizes) == [2, 3, 3, 2500] and g.vertices.count() == 2508
    short = {r["id"] for r in g.vertices.where("id >= 0").collect()}
    assert {0, 999, 1000, 1002, 2000, 2006} <= short and len(short) == 1007


def test_a_run_goes_on_after_its_last_finished_level(spark, small, tmp_path):
    g = settle(graphs.build("doc_lines", spark, small))
    cfg = RunConfig(beta=0.1, local_rows=0)
    whole = contract_loop(g, cfg, at=str(tmp_path / "run"))
    assert labels(whole.components) == labels(baselines.propagate(g))

    def never(*_):
        raise AssertionError("a finished level was grown again")

    again = contract_loop(g, cfg, never, at=str(tmp_path / "run"))
    assert again.levels == whole.levels and again.rounds == whole.rounds
    assert labels(again.components) == labels(whole.components)


def test_incremental_components_outlive_the_session(spark, tmp_path):
    from ballgraph.streaming.incremental import IncrementalComponents

    pairs = lambda rows: spark.createDataFrame(rows, "src long, dst long")
    first = IncrementalComponents(spark, str(tmp_path / "state"))
    first.update(pairs([(1, 2), (5, 6)]), 0)
    later = IncrementalComponents(spark, str(tmp_path / "state"))
    later.update(pairs([(7, 8)]), 0)  # a batch that is run again changes nothing
    later.update(pairs([(2, 5)]), 1)
    assert {tuple(r) for r in later.labels.collect()} == {(1, 1), (2, 1), (5, 1), (6, 1)}


def test_costs_of_stages_and_their_sink(spark, tmp_path):
    from ballgraph.sources.tables import write_runs

    spark.range(1000).repartition(4).groupBy((F.col("id") % 7).alias("k")).count().collect()
    costs = measures.stage_costs(spark)
    assert costs["tasks"] > 0 and costs["shuffle_bytes"] > 0 and costs["skew"] >= 1
    assert measures.speedup_vs_best_serial({"a": 8.0, "b": 6.0}, {"c": 3.0, "d": 2.0}) == 3.0
    for _ in range(2):
        write_runs(spark.createDataFrame([("m", "g", 0.2, 8, 0, "push", 1.5)], measures.RUNS), str(tmp_path / "runs"), "json")
    assert spark.read.json(str(tmp_path / "runs")).count() == 2


def test_items_in_documents_whatever_their_words(spark, tmp_path):
    docs = [(1, "a b c d e f"), (2, "xa b cy"), (3, None), (4, ""), (5, "b b b b b"), (6, "long one two three four end")]
    items = [(1, "a b"), (2, "a b c"), (3, ""), (4, None), (5, "b b b"), (6, "ne two three fo"), (7, "e f g"), (8, "d e"), (9, "a b c d e f"), (10, "b  b")]
    spark.createDataFrame(docs, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    want = {(2 * d, 2 * i + 1) for d, text in docs for i, item in items if text is not None and item is not None and item in text}
    for block in (100_000, 2):
        g = graphs.doc_benchmark(spark, str(tmp_path), block=block)
        assert {tuple(sorted(r, key=lambda v: v % 2)) for r in g.edges.collect()} == want


def test_nearest_vectors_do_not_depend_on_the_block(spark, small):
    whole, parts = (graphs.embedding_nn(spark, small, block=b) for b in (20_000, 20))
    assert {tuple(r) for r in whole.edges.collect()} == {tuple(r) for r in parts.edges.collect()}


def test_only_small_sides_pass_through_the_driver(spark):
    hinted = lambda rows: "strategy=broadcast" in _sized(spark.range(3), rows, RunConfig())._jdf.queryExecution().analyzed().toString()
    assert hinted(100_000) and not hinted(200_000)


def test_rmat_of_many_vertices_keeps_a_small_plan(spark, small):
    plan = graphs.rmat(spark, small, bits=23).edges._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("md5(") == 2
    assert differs(spark, lambda s, d: graphs.rmat(s, d, bits=20).edges, oracles.graph_ctes("rmat").replace("v AS", "WITH v AS", 1).replace(oracles._BITS, "20") + " SELECT src, dst FROM e", small) == ""


def test_nearest_vectors_take_a_kernel_and_leave_odd_rows_out(spark, tmp_path):
    rows = [(0, [1.0, 0.0], 0), (1, [0.9, 0.1], 0), (2, None, 0), (3, [1.0, None], 0), (4, [0.0, 1.0, 0.0], 0), (5, [float("nan"), 1.0], 0), (6, [1.0, 0.0], 0)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    g = graphs.embedding_nn(spark, str(tmp_path), block=3)
    assert {tuple(sorted(r)) for r in g.edges.collect()} == {(0, 6), (0, 1)} and g.vertices.count() == 7
    plan = g.edges._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" in plan and "zip_with" not in plan


def test_forests_of_long_paths_take_few_rounds(spark, monkeypatch):
    rng, kept = random.Random(15), []
    monkeypatch.setattr(hooking, "hook_and_shrink", lambda edges: kept.append(edges.count()) or hook_and_shrink(edges))
    path = [(k, k + 1) for k in range(4000) if k % 1000 != 999]
    g = graph(spark, path, n=4001)
    got = {r["id"]: r["component"] for r in baselines.forest_locked(g, gather_rows=0).collect()}
    assert got == {k: k // 1000 * 1000 for k in range(4001)} and sum(kept) < 100
    mixed = [(rng.randrange(600), rng.randrange(600)) for _ in range(400)]
    g = graph(spark, mixed, n=600)
    assert measures.same_partition(baselines.forest_locked(g, gather_rows=0), baselines.serial_forest(g))


def test_a_level_of_a_search_meets_the_last_two_only(spark, monkeypatch):
    plans, write = [], traverse.Scratch.write
    monkeypatch.setattr(traverse.Scratch, "write", lambda self, df, name, *a, **k: plans.append((name, " ".join(df.inputFiles()) + "/")) or write(self, df, name, *a, **k))
    g = graph(spark, [(k, k + 1) for k in range(8)] + [(0, 20), (20, 21)], n=23)
    for compact in (1_000_000, 0):
        got = {r["id"]: (r["dist"], r["parent"]) for r in traverse.bfs(g, 0, n=11, compact_vertices=compact).collect()}
        assert got == {0: (0, 0), **{k: (k, k - 1) for k in range(1, 9)}, 20: (1, 0), 21: (2, 20)}
    levels = [p for name, p in plans if name == "level6"]
    assert len(levels) == 2 and all("/level5/" in p and "/level3/" not in p for p in levels)
    assert any(name.startswith("live") for name, _ in plans)
