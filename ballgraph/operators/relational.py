"""The relational surface that graph work needs around it: joins, aggregates, windows, sets, functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ballgraph.operators.schedules import exact_rank
from ballgraph.plans.state import materialize
from ballgraph.sources.tables import load_table


def range_join(left: DataFrame, right: DataFrame, key: list[str], low: str, high: str, point: str, width: int) -> DataFrame:
    """Rows of ``right`` whose ``point`` lies in [low, high) of a ``left`` row, by equal keys and time buckets of ``width``."""
    spans = left.withColumn("__b", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor((F.col(high) - 1) / width))))
    dots = right.withColumn("__b", F.floor(F.col(point) / width))
    return spans.join(dots, [*key, "__b"]).where((F.col(point) >= F.col(low)) & (F.col(point) < F.col(high))).drop("__b")


def as_of_join(left: DataFrame, right: DataFrame, key: str, ts: str, value: str) -> DataFrame:
    """``left`` rows with the ``value`` of the latest ``right`` row of the same key no later than ``ts``.

    One union and one window by key; equal times take the largest value.
    """
    both = left.withColumn("__v", F.lit(None).cast(right.schema[value].dataType)).withColumn("__l", F.lit(True))
    other = right.groupBy(key, ts).agg(F.max(value).alias("__v")).withColumn("__l", F.lit(False))
    rows = both.unionByName(other, allowMissingColumns=True)
    order = Window.partitionBy(key).orderBy(ts, "__l").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn(value, F.last("__v", ignorenulls=True).over(order)).where("__l").drop("__v", "__l")


def top_k(df: DataFrame, order: list, k: int) -> DataFrame:
    return df.orderBy(*order).limit(k)


def _t(name: str):
    return lambda spark, sf_dir: load_table(spark, sf_dir, name)


orders, customer, nation, part, lineitem, events, supplier = (_t(x) for x in ("orders", "customer", "nation", "part", "lineitem", "events", "supplier"))


def _broadcast(s: SparkSession, d: str) -> DataFrame:
    n = nation(s, d).select("n_nationkey", "n_name")  # nations are few by definition of the schema
    return customer(s, d).join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("customers"))


def _merge(s: SparkSession, d: str) -> DataFrame:
    return orders(s, d).hint("merge").join(customer(s, d), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("orders"))


def _semi(s: SparkSession, d: str) -> DataFrame:
    return customer(s, d).join(orders(s, d), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


def _anti(s: SparkSession, d: str) -> DataFrame:
    return orders(s, d).join(lineitem(s, d), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey")


def _full(s: SparkSession, d: str) -> DataFrame:
    a = supplier(s, d).groupBy(F.col("s_nationkey").alias("k")).agg(F.count(F.lit(1)).alias("suppliers"))
    b = customer(s, d).groupBy(F.col("c_nationkey").alias("k")).agg(F.count(F.lit(1)).alias("customers"))
    return a.join(b, "k", "full").select("k", "suppliers", "customers")


def _theta(s: SparkSession, d: str) -> DataFrame:
    a = nation(s, d).select(F.col("n_nationkey").alias("a"))
    b = nation(s, d).select(F.col("n_nationkey").alias("b"))
    return a.join(b, F.col("a") < F.col("b")).groupBy("a").agg(F.count(F.lit(1)).alias("larger"))


def _seconds(c: str):
    return F.expr(f"timestampdiff(SECOND, TIMESTAMP_NTZ '1970-01-01', CAST({c} AS TIMESTAMP_NTZ))").alias("t")


def _range(s: SparkSession, d: str) -> DataFrame:
    e = events(s, d).select("event_id", "user_id", _seconds("ts"))
    left = e.select(F.col("event_id").alias("a"), "user_id", F.col("t").alias("low"), (F.col("t") + 1800).alias("high"))
    met = range_join(left, e.withColumnRenamed("event_id", "b"), ["user_id"], "low", "high", "t", 3600)
    return met.where("a <> b").groupBy("user_id").agg(F.count(F.lit(1)).alias("pairs"))


def _asof(s: SparkSession, d: str) -> DataFrame:
    e = events(s, d).select("event_id", F.col("user_id").alias("k"), _seconds("ts"))
    o = orders(s, d).select(F.col("o_custkey").alias("k"), _seconds("o_orderdate"), F.col("o_orderkey").alias("order_id"))
    return as_of_join(e, o, "k", "t", "order_id").select("event_id", "order_id")


def _interval(s: SparkSession, d: str) -> DataFrame:
    e = events(s, d).select("event_id", "user_id", _seconds("ts")).withColumn("z", F.col("t") + 600)
    spread = e.withColumn("b", F.explode(F.sequence(F.floor(F.col("t") / 600), F.floor(F.col("z") / 600))))
    x, y = spread.alias("x"), spread.alias("y")
    met = x.join(y, (F.col("x.user_id") == F.col("y.user_id")) & (F.col("x.b") == F.col("y.b")) & (F.col("x.event_id") < F.col("y.event_id")))
    met = met.where("x.t <= y.z and y.t <= x.z and x.b = floor(greatest(x.t, y.t) / 600)")
    return met.select(F.col("x.event_id").alias("a"), F.col("y.event_id").alias("b"))


def _distinct(s: SparkSession, d: str) -> DataFrame:
    return lineitem(s, d).groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))


def _sums(s: SparkSession, d: str, how: str) -> DataFrame:
    by = getattr(lineitem(s, d), how)("l_returnflag", "l_linestatus")
    return by.agg(F.grouping_id().cast("long").alias("g"), F.count(F.lit(1)).alias("lines"))


def _sets(s: SparkSession, d: str) -> DataFrame:
    lineitem(s, d).createOrReplaceTempView("bg_lineitem")
    return s.sql("SELECT l_returnflag, l_linestatus, count(*) AS lines FROM bg_lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")


def _pivot(s: SparkSession, d: str) -> DataFrame:
    return lineitem(s, d).groupBy("l_linenumber").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1)))


def _approx(s: SparkSession, d: str) -> DataFrame:
    return lineitem(s, d).agg(F.approx_count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_quantity", 0.5).alias("median"))


def _median(s: SparkSession, d: str) -> DataFrame:
    return lineitem(s, d).groupBy("l_returnflag").agg(F.median("l_quantity").alias("median"))


def _rank(s: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return orders(s, d).select("o_custkey", "o_orderkey", F.row_number().over(w).alias("place")).where("place <= 3")


def _lead(s: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return events(s, d).select("event_id", F.lead("event_id").over(w).alias("later"), F.lag("event_id").over(w).alias("earlier"))


def _running(s: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return orders(s, d).select("o_orderkey", F.count(F.lit(1)).over(w).alias("so_far"))


def _frame(s: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("t").rangeBetween(-86400, 0)
    return events(s, d).select("event_id", "user_id", _seconds("ts")).select("event_id", F.count(F.lit(1)).over(w).alias("day"))


def _prefix(s: SparkSession, d: str) -> DataFrame:
    return exact_rank(customer(s, d).select("c_custkey", "c_acctbal"), ["c_acctbal", "c_custkey"]).select("c_custkey", "rank")


def _top(s: SparkSession, d: str) -> DataFrame:
    sizes = orders(s, d).groupBy(F.col("o_custkey").alias("component")).agg(F.count(F.lit(1)).alias("size"))
    return top_k(sizes, [F.desc("size"), "component"], 10)


def _two(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    return customer(s, d).select(F.col("c_nationkey").alias("k")), supplier(s, d).select(F.col("s_nationkey").alias("k"))


def _strings(s: SparkSession, d: str) -> DataFrame:
    n = F.col("p_name")
    return part(s, d).select("p_partkey", F.upper(n).alias("up"), F.length(n).alias("n"), F.split(n, " ")[0].alias("first"), F.regexp_replace("p_brand", "[0-9]", "#").alias("brand"), F.contains(n, F.lit("a")).alias("has_a"), F.trim(F.concat(F.lit(" "), F.col("p_type"), F.lit(" "))).alias("kind"))


def _dates(s: SparkSession, d: str) -> DataFrame:
    t = F.col("o_orderdate")
    return orders(s, d).select("o_orderkey", F.year(t).alias("y"), F.date_trunc("month", t).cast("timestamp_ntz").alias("month"), F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ '1970-01-01', CAST(o_orderdate AS TIMESTAMP_NTZ))").alias("us"), (t + F.expr("INTERVAL 3 DAYS")).alias("due"))


def _maths(s: SparkSession, d: str) -> DataFrame:
    x = F.col("l_orderkey")
    return lineitem(s, d).select(x.alias("k"), F.floor(F.log(x + 1.0)).cast("long").alias("ln"), F.ceil(F.sqrt(x.cast("double"))).cast("long").alias("root"), F.pmod(x * 7, F.lit(13)).alias("m"), F.bitwise_not(x).alias("inv"), F.shiftleft(x, 2).alias("sl"), F.greatest(x, F.col("l_partkey")).alias("top")).distinct()


def _arrays(s: SparkSession, d: str) -> DataFrame:
    a = lineitem(s, d).groupBy("l_orderkey").agg(F.sort_array(F.collect_set("l_partkey")).alias("a"))
    return a.select("l_orderkey", F.size("a").cast("long").alias("n"), F.aggregate("a", F.lit(0).cast("long"), lambda t, x: t + x).alias("total"), F.exists("a", lambda x: x % 2 == 0).alias("even"), F.array_max("a").alias("top"), F.size(F.filter("a", lambda x: x < 100)).cast("long").alias("low"))


def _maps(s: SparkSession, d: str) -> DataFrame:
    m = F.create_map(F.lit("flag"), F.col("l_returnflag"), F.lit("status"), F.col("l_linestatus"))
    return lineitem(s, d).select(m.alias("m")).groupBy(F.col("m")["flag"].alias("flag"), F.element_at("m", "status").alias("status")).agg(F.count(F.lit(1)).alias("n"))


def _json(s: SparkSession, d: str) -> DataFrame:
    k = F.from_json("props", "k INT")["k"]
    return events(s, d).select(k.alias("k"), F.get_json_object("props", "$.k").alias("t")).groupBy("k", "t").agg(F.count(F.lit(1)).alias("n"))


def _nulls(s: SparkSession, d: str) -> DataFrame:
    c = F.nullif(F.col("c_nationkey"), F.lit(3))
    return customer(s, d).select("c_custkey", F.coalesce(c, F.lit(-1)).alias("k"), c.eqNullSafe(F.lit(None).cast("int")).alias("gone"), F.col("c_name").try_cast("int").alias("bad"))


def session_gap_edges(e: DataFrame, seconds: int = 1800) -> DataFrame:
    """``(src, dst)`` of events ``(event_id, user_id, t)`` of one user that are at most ``seconds`` apart, the smaller id first."""
    left = e.select(F.col("event_id").alias("a"), "user_id", F.col("t").alias("low"), (F.col("t") + seconds + 1).alias("high"))
    met = range_join(left, e.withColumnRenamed("event_id", "b"), ["user_id"], "low", "high", "t", 2 * seconds).where("a <> b")
    return met.select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).distinct()


def _gap(s: SparkSession, d: str) -> DataFrame:
    return session_gap_edges(events(s, d).select("event_id", "user_id", _seconds("ts")))


def _bitmap(s: SparkSession, d: str) -> DataFrame:
    """How many ids each bitmap of 32,768 places holds, built by partial aggregates."""
    ids = lineitem(s, d).select(F.col("l_orderkey").alias("id"))
    maps = ids.groupBy(F.bitmap_bucket_number("id").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("id")).alias("m"))
    return maps.select("bucket", F.bitmap_count("m").alias("ids"))


def _buckets(s: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return events(s, d).select("event_id", F.ntile(4).over(w).alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("share"), F.nth_value("event_id", 2).over(whole).alias("second"))


def hash_sample(df: DataFrame, key: str, percent: int) -> DataFrame:
    """The rows whose key hashes into the first ``percent`` of 100 buckets: the same ones on any cluster."""
    return df.where(F.conv(F.substring(F.md5(F.col(key).cast("string").cast("binary")), 1, 8), 16, 10).cast("long") % 100 < percent)


def _sample(s: SparkSession, d: str) -> DataFrame:
    return hash_sample(events(s, d).select("event_id"), "event_id", 10)


def _urls(s: SparkSession, d: str) -> DataFrame:
    u = F.col("url")
    return load_table(s, d, "pages").select("page_id", F.try_parse_url(u, F.lit("HOST")).alias("host"), F.try_parse_url(u, F.lit("PATH")).alias("path"), F.try_parse_url(u, F.lit("QUERY")).alias("query"))


def _recursive(s: SparkSession, d: str) -> DataFrame:
    """A recursive statement on a small table: nations reach the smaller ones of their region."""
    materialize(nation(s, d).select("n_nationkey", "n_regionkey"), "nation").createOrReplaceTempView("bg_nation")
    return s.sql("""WITH RECURSIVE r(a, b, k) AS (
      SELECT n_nationkey, n_nationkey, n_regionkey FROM bg_nation
      UNION ALL SELECT r.a, n.n_nationkey, r.k FROM r JOIN bg_nation n ON n.n_regionkey = r.k AND n.n_nationkey < r.b)
    SELECT a, min(b) AS component FROM r GROUP BY a""")


_F = "lineitem GROUP BY"
QUERIES = {
    "join_broadcast": (_broadcast, "SELECT n_name, count(*)::BIGINT AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name"),
    "join_merge": (_merge, "SELECT c_mktsegment, count(*)::BIGINT AS orders FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1"),
    "join_semi": (_semi, "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)"),
    "join_anti": (_anti, "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem WHERE l_orderkey IS NOT NULL)"),
    "join_full": (_full, """SELECT coalesce(a.k, b.k) AS k, suppliers, customers FROM (SELECT s_nationkey AS k, count(*)::BIGINT AS suppliers FROM supplier GROUP BY 1) a
      FULL JOIN (SELECT c_nationkey AS k, count(*)::BIGINT AS customers FROM customer GROUP BY 1) b ON a.k = b.k"""),
    "join_theta": (_theta, "SELECT a.n_nationkey AS a, count(*)::BIGINT AS larger FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey GROUP BY 1"),
    "join_range": (_range, """SELECT a.user_id, count(*)::BIGINT AS pairs FROM (SELECT event_id, user_id, epoch_us(ts) // 1000000 AS t FROM events) a
      JOIN (SELECT event_id, user_id, epoch_us(ts) // 1000000 AS t FROM events) b ON a.user_id = b.user_id AND b.t >= a.t AND b.t < a.t + 1800 AND a.event_id <> b.event_id GROUP BY 1"""),
    "join_asof": (_asof, """SELECT event_id, order_id FROM (SELECT event_id, user_id AS k, epoch_us(ts) // 1000000 AS t FROM events) e ASOF LEFT JOIN
      (SELECT o_custkey AS k, epoch_us(o_orderdate) // 1000000 AS t, max(o_orderkey) AS order_id FROM orders GROUP BY ALL) o ON e.k = o.k AND e.t >= o.t"""),
    "join_interval": (_interval, """SELECT a.event_id AS a, b.event_id AS b FROM (SELECT event_id, user_id, epoch_us(ts) // 1000000 AS t FROM events) a
      JOIN (SELECT event_id, user_id, epoch_us(ts) // 1000000 AS t FROM events) b ON a.user_id = b.user_id AND a.event_id < b.event_id AND abs(a.t - b.t) <= 600"""),
    "agg_distinct": (_distinct, f"SELECT l_returnflag, count(DISTINCT l_partkey)::BIGINT AS parts, count(DISTINCT l_suppkey)::BIGINT AS suppliers FROM {_F} 1"),
    "agg_rollup": (lambda s, d: _sums(s, d, "rollup"), f"SELECT l_returnflag, l_linestatus, grouping_id(l_returnflag, l_linestatus)::BIGINT AS g, count(*)::BIGINT AS lines FROM {_F} ROLLUP (l_returnflag, l_linestatus)"),
    "agg_cube": (lambda s, d: _sums(s, d, "cube"), f"SELECT l_returnflag, l_linestatus, grouping_id(l_returnflag, l_linestatus)::BIGINT AS g, count(*)::BIGINT AS lines FROM {_F} CUBE (l_returnflag, l_linestatus)"),
    "agg_grouping_sets": (_sets, f"SELECT l_returnflag, l_linestatus, count(*)::BIGINT AS lines FROM {_F} GROUPING SETS ((l_returnflag), (l_linestatus), ())"),
    "agg_pivot": (_pivot, """SELECT l_linenumber, nullif(count(*) FILTER (WHERE l_returnflag = 'A'), 0)::BIGINT AS "A", nullif(count(*) FILTER (WHERE l_returnflag = 'N'), 0)::BIGINT AS "N",
      nullif(count(*) FILTER (WHERE l_returnflag = 'R'), 0)::BIGINT AS "R" FROM lineitem GROUP BY 1"""),
    "agg_approx": (_approx, None),
    "agg_median": (_median, f"SELECT l_returnflag, median(l_quantity) AS median FROM {_F} 1"),
    "win_rank": (_rank, "SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey)::INT AS place FROM orders QUALIFY place <= 3"),
    "win_lead": (_lead, "SELECT event_id, lead(event_id) OVER w AS later, lag(event_id) OVER w AS earlier FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)"),
    "win_running": (_running, "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS UNBOUNDED PRECEDING)::BIGINT AS so_far FROM orders"),
    "win_range": (_frame, """SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY t RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW)::BIGINT AS day
      FROM (SELECT event_id, user_id, epoch_us(ts) // 1000000 AS t FROM events)"""),
    "win_exact_rank": (_prefix, "SELECT c_custkey, row_number() OVER (ORDER BY c_acctbal, c_custkey)::BIGINT AS rank FROM customer"),
    "topk_components": (_top, "SELECT o_custkey AS component, count(*)::BIGINT AS size FROM orders GROUP BY 1 ORDER BY size DESC, component LIMIT 10"),
    "set_union": (lambda s, d: _two(s, d)[0].union(_two(s, d)[1]).distinct(), "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier"),
    "set_intersect": (lambda s, d: _two(s, d)[0].intersectAll(_two(s, d)[1]), "SELECT c_nationkey AS k FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier"),
    "set_except": (lambda s, d: _two(s, d)[0].exceptAll(_two(s, d)[1]), "SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier"),
    "fn_string": (_strings, """SELECT p_partkey, upper(p_name) AS up, length(p_name)::INT AS n, string_split(p_name, ' ')[1] AS first, regexp_replace(p_brand, '[0-9]', '#', 'g') AS brand,
      contains(p_name, 'a') AS has_a, trim(' ' || p_type || ' ') AS kind FROM part"""),
    "fn_date": (_dates, "SELECT o_orderkey, year(o_orderdate)::INT AS y, date_trunc('month', o_orderdate)::TIMESTAMP AS month, epoch_us(o_orderdate) AS us, o_orderdate + INTERVAL 3 DAY AS due FROM orders"),
    "fn_math": (_maths, """SELECT DISTINCT l_orderkey AS k, floor(ln(l_orderkey + 1.0::DOUBLE))::BIGINT AS ln, ceil(sqrt(l_orderkey::DOUBLE))::BIGINT AS root, l_orderkey * 7 % 13 AS m,
      ~l_orderkey AS inv, l_orderkey << 2 AS sl, greatest(l_orderkey, l_partkey) AS top FROM lineitem"""),
    "fn_array": (_arrays, """SELECT l_orderkey, count(*)::BIGINT AS n, sum(l_partkey)::BIGINT AS total, bool_or(l_partkey % 2 = 0) AS even, max(l_partkey) AS top, count(*) FILTER (WHERE l_partkey < 100)::BIGINT AS low
      FROM (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) GROUP BY 1"""),
    "fn_map": (_maps, f"SELECT l_returnflag AS flag, l_linestatus AS status, count(*)::BIGINT AS n FROM {_F} 1, 2"),
    "fn_json": (_json, "SELECT json_extract(props, '$.k')::INT AS k, json_extract_string(props, '$.k') AS t, count(*)::BIGINT AS n FROM events GROUP BY 1, 2"),
    "fn_null": (_nulls, "SELECT c_custkey, coalesce(nullif(c_nationkey, 3), -1)::INT AS k, nullif(c_nationkey, 3) IS NULL AS gone, TRY_CAST(c_name AS INT) AS bad FROM customer"),
    "join_session_gap": (_gap, """SELECT DISTINCT a.event_id AS src, b.event_id AS dst FROM (SELECT event_id, user_id, epoch_us(ts) // 1000000 AS t FROM events) a
      JOIN (SELECT event_id, user_id, epoch_us(ts) // 1000000 AS t FROM events) b ON a.user_id = b.user_id AND a.event_id < b.event_id AND abs(a.t - b.t) <= 1800"""),
    "agg_bitmap": (_bitmap, "SELECT CASE WHEN l_orderkey > 0 THEN 1 + (l_orderkey - 1) // 32768 ELSE 0 END::BIGINT AS bucket, count(DISTINCT l_orderkey)::BIGINT AS ids FROM lineitem GROUP BY 1"),
    "win_buckets": (_buckets, """SELECT event_id, ntile(4) OVER w::INT AS quarter, round(percent_rank() OVER w, 6) AS share,
      nth_value(event_id, 2) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)"""),
    "sample_hash": (_sample, "SELECT event_id FROM events WHERE ('0x' || substr(md5(event_id::VARCHAR), 1, 8))::BIGINT % 100 < 10"),
    "fn_url": (_urls, """SELECT page_id, nullif(regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1), '') AS host, regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) AS path,
      nullif(regexp_extract(url, '[?]([^#]*)', 1), '') AS query FROM pages"""),
    "sql_recursive": (_recursive, "SELECT n_nationkey AS a, min(n_nationkey) OVER (PARTITION BY n_regionkey) AS component FROM nation"),
}
