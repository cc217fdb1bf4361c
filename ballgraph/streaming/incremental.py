"""Streams of events: components kept up to date, and windowed views, run to the end of what has arrived."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ballgraph.operators.hooking import hook_and_shrink
from ballgraph.plans.state import Scratch, shared_dir

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a file stream."""
    return spark.readStream.schema(EVENTS).option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/events.parquet*")


class IncrementalComponents:
    """Components under arriving edges; no deletions.

    A batch is relabelled by the labels so far, which contracts it; what joins different components
    is small, is solved alone, and its labels are composed onto the others. Every batch writes a new
    version named by its id, so a batch that is run again gives the same version. With a folder ``at``
    the versions outlive the session: the next one goes on from the last version that was finished.
    """

    def __init__(self, spark: SparkSession, at: str | None = None):
        self.scratch, self.labels, self.version = Scratch(spark, "incremental", at), None, None
        done = [int(name.removeprefix("labels")) for name in self.scratch.finished() if name.startswith("labels")]
        if done:
            self.version = max(done)
            self.labels = spark.read.schema("id long, component long").parquet(f"{self.scratch.root}/labels{self.version}")

    def update(self, edges: DataFrame, batch_id: int) -> None:
        if self.version is not None and batch_id <= self.version:
            return
        edges = self.scratch.write(edges.select(F.col("src").cast("long"), F.col("dst").cast("long")).where("src is not null and dst is not null"), f"edges{batch_id}")
        ends = edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
        old = self.labels if self.labels is not None else edges.sparkSession.createDataFrame([], "id long, component long")
        every = old.unionByName(ends.join(old, "id", "left_anti").select("id", F.col("id").alias("component")))
        named = edges
        for end in ("src", "dst"):
            up = every.select(F.col("id").alias(end), F.col("component").alias("__c"))
            named = named.join(up, end).drop(end).withColumnRenamed("__c", end)
        roots = hook_and_shrink(named.where("src <> dst").select("src", "dst").distinct())
        up = roots.select(F.col("id").alias("component"), F.col("component").alias("__c"))
        out = every.join(up, "component", "left").select("id", F.coalesce("__c", "component").alias("component"))
        self.labels, self.version = self.scratch.write(out, f"labels{batch_id}"), batch_id


def _drain(stream, **options) -> None:
    query = stream.trigger(availableNow=True).option("checkpointLocation", f"{shared_dir(options['spark'])}/stream-{uuid.uuid4().hex}").start()
    query.awaitTermination()


def _collected(spark: SparkSession, df: DataFrame, mode: str) -> DataFrame:
    """The result of a stream written batch by batch; in complete mode the last batch is the result."""
    scratch, seen = Scratch(spark, "stream"), []

    def keep(batch: DataFrame, batch_id: int) -> None:
        scratch.write(batch, f"batch{batch_id}")
        seen.append(f"{scratch.root}/batch{batch_id}")

    _drain(df.writeStream.foreachBatch(keep).outputMode(mode), spark=spark)
    paths = seen[-1:] if mode == "complete" else seen
    return spark.read.schema(df.schema).parquet(*paths) if paths else spark.createDataFrame([], df.schema)


def incremental_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users and event types joined by events, users 2k, types odd: components as events arrive."""
    kept = IncrementalComponents(spark)
    kinds = F.conv(F.substring(F.md5(F.concat_ws(":", "event_type", F.date_format("ts", "yyyy-MM-dd")).cast("binary")), 1, 14), 16, 10).cast("long") * 2 + 1
    pairs = event_stream(spark, sf_dir).select((F.col("user_id") * 2).alias("src"), kinds.alias("dst"))
    _drain(pairs.writeStream.foreachBatch(kept.update), spark=spark)
    return kept.labels.select("id", "component")


def _windowed(window):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = event_stream(spark, sf_dir)
        counted = rows.groupBy(window().alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
        return _collected(spark, counted, "complete").select(F.col("w.start").alias("start"), "event_type", "n")

    return query


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = event_stream(spark, sf_dir).withWatermark("ts", "10 days")
    counted = rows.groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return _collected(spark, counted, "complete").select("user_id", F.col("w.start").alias("start"), "n")


def dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stream united with itself, each event once."""
    one = event_stream(spark, sf_dir).withWatermark("ts", "3650 days")
    twice = one.unionByName(event_stream(spark, sf_dir).withWatermark("ts", "3650 days"))
    return _collected(spark, twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id"), "append")


def static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    customers = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    joined = event_stream(spark, sf_dir).join(customers, "user_id").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))
    return _collected(spark, joined, "complete")


def last_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Arcs between successive events of a user, with the last event of each user kept as state."""
    import pandas as pd

    def chain(key, parts, state):
        rows = pd.concat(list(parts)).sort_values(["ts", "event_id"])
        last = state.get[0] if state.exists else None
        ids = ([last] if last is not None else []) + rows["event_id"].tolist()
        state.update((int(ids[-1]),))
        yield pd.DataFrame({"src": ids[:-1], "dst": ids[1:]}, dtype="int64")

    rows = event_stream(spark, sf_dir).select("event_id", "ts", "user_id")
    arcs = rows.groupBy("user_id").applyInPandasWithState(chain, "src long, dst long", "last long", "append", "NoTimeout")
    return _collected(spark, arcs, "append")


def stream_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Views and the clicks of the same user within an hour after: two streams, each with a watermark."""
    views = event_stream(spark, sf_dir).where("event_type = 'view'").select(F.col("event_id").alias("view"), "user_id", F.col("ts").alias("v_ts")).withWatermark("v_ts", "2 days")
    clicks = event_stream(spark, sf_dir).where("event_type = 'click'").select(F.col("event_id").alias("click"), F.col("user_id").alias("u"), F.col("ts").alias("c_ts")).withWatermark("c_ts", "2 days")
    met = views.join(clicks, F.expr("user_id = u AND c_ts >= v_ts AND c_ts <= v_ts + INTERVAL 1 HOUR"))
    return _collected(spark, met.select("view", "click"), "append")


def late_events(spark: SparkSession, sf_dir: str, days: int = 5) -> DataFrame:
    """A replay with the later half of the events first: how many get in, and how many come too late for the watermark."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "ts")
    half = events.agg(F.expr("timestampadd(MICROSECOND, timestampdiff(MICROSECOND, min(ts), max(ts)) div 2, min(ts))").alias("h"))
    marked = events.crossJoin(F.broadcast(half)).withColumn("early", F.col("ts") < F.col("h")).drop("h")
    scratch = Scratch(spark, "replay")
    scratch.write(marked.where("not early").drop("early"), "in/part=0")
    rows = spark.readStream.schema("event_id long, ts timestamp, part int").option("recursiveFileLookup", "true").parquet(f"{scratch.root}/in")
    seen = rows.select("event_id", "ts").withWatermark("ts", f"{days} days").dropDuplicatesWithinWatermark(["event_id"])
    counts = {"kept": 0, "late": 0}

    def keep(batch: DataFrame, batch_id: int) -> None:
        counts["kept"] += batch.count()

    where = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    for part in (0, 1):  # the second run goes on from the first one's checkpoint
        if part:
            scratch.write(marked.where("early").drop("early"), "in/part=1")
        query = seen.writeStream.foreachBatch(keep).trigger(availableNow=True).option("checkpointLocation", where).start()
        query.awaitTermination()
        counts["late"] += sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])
    return spark.createDataFrame([(counts["kept"], counts["late"])], "kept long, late long")


_KIND = "('0x' || substr(md5(event_type || ':' || strftime(ts, '%Y-%m-%d')), 1, 14))::BIGINT * 2 + 1"
_ORACLE = f"""WITH RECURSIVE p AS MATERIALIZED (SELECT DISTINCT user_id * 2 AS src, {_KIND} AS dst FROM events),
e AS MATERIALIZED (SELECT src, dst FROM p UNION SELECT dst, src FROM p),
lab(id, component) USING KEY (id) AS (SELECT DISTINCT src, src FROM e UNION
  SELECT e.dst, min(lab.component) FROM lab JOIN e ON e.src = lab.id JOIN recurring.lab AS r ON r.id = e.dst WHERE lab.component < r.component GROUP BY e.dst)
SELECT id, component FROM lab"""
QUERIES = {
    "stream_incremental_components": (incremental_components, _ORACLE),
    "stream_tumbling": (_windowed(lambda: F.window("ts", "1 day")), "SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type, count(*)::BIGINT AS n FROM events GROUP BY 1, 2"),
    "stream_sliding": (_windowed(lambda: F.window("ts", "1 day", "6 hours")), """SELECT make_timestamp((epoch_us(ts) // 21600000000 - k) * 21600000000) AS start, event_type, count(*)::BIGINT AS n
      FROM events, range(4) AS t(k) GROUP BY 1, 2"""),
    "stream_session": (sessions, """WITH a AS (SELECT user_id, ts, event_id, coalesce(ts - lag(ts) OVER w >= INTERVAL 30 MINUTE, true)::INT AS s FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
      b AS (SELECT *, sum(s) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM a) SELECT user_id, min(ts) AS start, count(*)::BIGINT AS n FROM b GROUP BY user_id, k"""),
    "stream_dedup": (dedup, "SELECT event_id, user_id FROM events"),
    "stream_static_join": (static_join, "SELECT c_mktsegment, count(*)::BIGINT AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1"),
    "stream_stream_join": (stream_join, """SELECT v.event_id AS view, c.event_id AS click FROM events v JOIN events c ON v.user_id = c.user_id AND v.event_type = 'view' AND c.event_type = 'click'
      AND c.ts >= v.ts AND c.ts <= v.ts + INTERVAL 1 HOUR"""),
    "stream_late_dropped": (late_events, """WITH b AS (SELECT min(ts) AS lo, max(ts) AS hi FROM events), h AS (SELECT lo + to_microseconds((epoch_us(hi) - epoch_us(lo)) // 2) AS h, hi FROM b)
      SELECT count(*) FILTER (WHERE NOT late)::BIGINT AS kept, count(*) FILTER (WHERE late)::BIGINT AS late FROM (SELECT ts < h AND ts < hi - INTERVAL 5 DAY AS late FROM events, h)"""),
    "stream_last_event": (last_events, "SELECT event_id AS src, later AS dst FROM (SELECT event_id, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS later FROM events) WHERE later IS NOT NULL"),
}
