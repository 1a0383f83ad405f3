"""Streams of events: windowed demand, joins in an interval, and labels that follow falling weights.

All streams read the events as files and end when these are read (``availableNow``); results are tables in the
shared folder, written by micro-batch, so that a batch that is repeated replaces its own rows.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from catchment.operators import delta, nearest
from catchment.operators.model import Network
from catchment.plans import oracles as sql
from catchment.plans.scratch import Scratch
from catchment.sources import networks

SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def events(spark: SparkSession, sf_dir: str, delay: str = "10 minutes") -> DataFrame:
    """The events table as a stream of files."""
    rows = spark.readStream.schema(SCHEMA).option("pathGlobFilter", "events*.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def finished(stream: DataFrame, mode: str, scratch: Scratch, each: Callable[[DataFrame, int], None] | None = None) -> DataFrame:
    """Run a stream over what there is. In complete mode the last batch stands for all; in the others batches add up."""
    out = f"{scratch.root}/batches"

    def write(batch: DataFrame, k: int) -> None:
        at = out if mode == "complete" else f"{out}/batch={k}"
        batch.write.mode("overwrite").parquet(at)

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{scratch.root}/state").trigger(availableNow=True).foreachBatch(each or write).start()
    query.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(out) if each is None else stream


def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = events(spark, sf_dir).groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("events"), F.round(F.sum("value"), 4).alias("total"))
    return finished(counts.select(F.col("window.start").alias("hour"), "events", "total"), "complete", Scratch(spark))


def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = events(spark, sf_dir).groupBy(F.window("ts", "2 hours", "1 hour"), "event_type").agg(F.count("*").alias("events"))
    return finished(counts.select(F.col("window.start").alias("start"), "event_type", "events"), "complete", Scratch(spark))


def stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions of a user: events less than a day apart."""
    counts = events(spark, sf_dir).groupBy("user_id", F.session_window("ts", "24 hours").alias("s")).agg(F.count("*").alias("events"))
    return finished(counts.select("user_id", F.col("s.start").alias("start"), "events"), "complete", Scratch(spark))


def stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every event once, although the stream brings each twice."""
    twice = events(spark, sf_dir).withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2))))
    once = twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id")
    return finished(once, "append", Scratch(spark)).select("event_id", "user_id")


def stream_join_interval(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Purchases at most two hours after a click of the same user."""
    a = events(spark, sf_dir).where("event_type = 'click'").select(F.col("event_id").alias("click"), F.col("user_id").alias("u"), F.col("ts").alias("clicked"))
    b = events(spark, sf_dir).where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", "ts")
    pairs = a.join(b, F.expr("u = user_id AND ts > clicked AND ts <= clicked + INTERVAL 2 HOURS")).select("click", "purchase")
    return finished(pairs, "append", Scratch(spark)).select("click", "purchase")


def stream_static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events counted by the facility class of their user."""
    g = networks.walk(spark, sf_dir)
    rows = events(spark, sf_dir).withColumn("vid", F.col("user_id") + networks.PERSON).join(g.sites, "vid")
    return finished(rows.groupBy("is_facility").agg(F.count("*").alias("events")), "complete", Scratch(spark))


def drops(spark: SparkSession, sf_dir: str, n_roads: int) -> DataFrame:
    """Event k lowers road (k mod n) + 1 to its value in cents, where that is lower."""
    return events(spark, sf_dir).select("ts", (F.col("event_id") % n_roads + 1).alias("eid"), networks.cents(F.col("value")).alias("w_new"))


def _least(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
    least = min(state.get[0] if state.exists else 1 << 62, *(int(b["w_new"].min()) for b in batches))
    state.update((least,))
    yield pd.DataFrame({"eid": [key[0]], "w_new": [least]})


def road_state(spark: SparkSession, sf_dir: str, n_roads: int) -> DataFrame:
    """The least weight that any drop has set for each road, from keyed state."""
    kept = drops(spark, sf_dir, n_roads).groupBy("eid").applyInPandasWithState(_least, "eid long, w_new long", "w_new long", "update", GroupStateTimeout.NoTimeout)
    return finished(kept, "update", Scratch(spark)).groupBy("eid").agg(F.min("w_new").alias("w_new"))


def stream_road_state(spark: SparkSession, sf_dir: str) -> DataFrame:
    return road_state(spark, sf_dir, 1000)


def follow(g: Network, labels: DataFrame, stream: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """Labels after a stream of drops ``eid, w_new``: each micro-batch lowers its roads together and updates what changes.

    A drop that is no lower than the road's weight does nothing, so late and repeated drops do no harm; a rise is not a drop and is ignored. Roads and labels are
    tables by micro-batch beside the stream's checkpoint in ``scratch``: a batch reads those of the batch before it and overwrites its own, so a stream that is
    started again goes on from where it ended, whatever the driver remembers.
    """
    scratch = scratch or Scratch(g.spark)
    read, schema = g.spark.read, {"roads": g.roads.schema, "labels": labels.schema}

    def at(name: str, k: int) -> str:
        return f"{scratch.root}/{name}/{k}"

    def of(name: str, k: int) -> DataFrame:
        return read.schema(schema[name]).parquet(at(name, k))

    if not scratch.exists("labels/-1"):
        g.roads.write.mode("overwrite").parquet(at("roads", -1))
        labels.write.mode("overwrite").parquet(at("labels", -1))

    def each(batch: DataFrame, k: int) -> None:
        low = batch.groupBy("eid").agg(F.min("w_new").alias("w_new"))
        roads = of("roads", k - 1).join(low, "eid", "left").withColumn("w_to", F.least("w", F.coalesce("w_new", "w"))).drop("w_new")
        held = g.with_roads(g.scratch.table(roads.select("eid", "u", "v", "w", "w_to", "modifiable")))
        members = held.roads.where("w_to < w").select(F.lit(0).cast("long").alias("combo"), "eid")
        before = of("labels", k - 1)
        delta.merged(before, delta.evaluate_sets_all(held, before, members)).write.mode("overwrite").parquet(at("labels", k))
        held.roads.withColumn("w", F.col("w_to")).select(*g.roads.columns).write.mode("overwrite").parquet(at("roads", k))
        (scratch.spark.createDataFrame([(k,)], "k long")).write.mode("overwrite").parquet(f"{scratch.root}/last")

    finished(stream, "append", scratch, each)
    last = read.schema("k long").parquet(f"{scratch.root}/last").first()["k"] if scratch.exists("last") else -1
    return of("labels", last)


def stream_labels_after_drops(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = networks.walk(spark, sf_dir)
    return follow(g, g.scratch.table(nearest.all_sources(g)), drops(spark, sf_dir, g.roads.count()).select("eid", "w_new"))


def stream_late_dropped(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Days counted in append mode, where a second file brings the events of before the middle day, all later than the watermark allows: none of them counts."""
    scratch = Scratch(spark)
    rows = spark.read.parquet(f"{sf_dir}/events.parquet").select(*[c.split(" ")[0] for c in SCHEMA.split(", ")])
    rows = rows.withColumn("ts", F.col("ts").cast("timestamp"))
    cut = rows.agg(F.date_trunc("day", F.timestamp_seconds((F.unix_seconds(F.min("ts")) + F.unix_seconds(F.max("ts"))) / 2)).alias("cut"))
    sides = rows.join(F.broadcast(cut), F.lit(True))
    folder = f"{scratch.root}/in"
    for late in (False, True):  # a run of the stream for each file, going on from its checkpoint
        side = F.col("ts") < F.col("cut") if late else F.col("ts") >= F.col("cut")
        sides.where(side).drop("cut").coalesce(1).write.mode("append").parquet(folder)
        on_time = spark.readStream.schema(SCHEMA).parquet(folder).withWatermark("ts", "10 minutes")
        counts = on_time.groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("events"))
        found = finished(counts.select(F.col("window.start").alias("day"), "events"), "append", scratch)
    return found.select("day", "events")


QUERIES = {f.__name__: f for f in (stream_tumbling, stream_sliding, stream_session, stream_dedup, stream_join_interval, stream_static_join, stream_road_state, stream_labels_after_drops, stream_late_dropped)}
_LOW = "SELECT r.eid, r.u, r.v, least(r.w, coalesce(e.w, r.w)) AS w FROM roads r LEFT JOIN (SELECT event_id % (SELECT count(*) FROM roads) + 1 AS eid, min(CAST(round(value * 100) AS BIGINT)) AS w FROM events GROUP BY 1) e USING (eid)"
ORACLES = {
    "stream_tumbling": "SELECT date_trunc('hour', ts) AS hour, count(*) AS events, round(sum(value), 4) AS total FROM events GROUP BY 1",
    "stream_sliding": "SELECT s AS start, event_type, count(*) AS events FROM (SELECT event_type, unnest([date_trunc('hour', ts), date_trunc('hour', ts) - INTERVAL 1 HOUR]) AS s FROM events) GROUP BY 1, 2",
    "stream_session": """WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 24 HOURS THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
  n AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, min(ts) AS start, count(*) AS events FROM n GROUP BY user_id, k""",
    "stream_dedup": "SELECT event_id, user_id FROM events",
    "stream_join_interval": "SELECT a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 HOURS WHERE a.event_type = 'click' AND b.event_type = 'purchase'",
    "stream_static_join": "SELECT (5000000000 + user_id) % 10 = 0 AS is_facility, count(*) AS events FROM events GROUP BY 1",
    "stream_road_state": "SELECT event_id % 1000 + 1 AS eid, min(CAST(round(value * 100) AS BIGINT)) AS w_new FROM events GROUP BY 1",
    "stream_late_dropped": """WITH c AS (SELECT date_trunc('day', make_timestamp(CAST(floor((floor(epoch(min(ts))) + floor(epoch(max(ts)))) / 2 * 1000000) AS BIGINT))) AS cut, max(ts) AS last FROM events)
  SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS day, count(*) AS events FROM events, c WHERE ts >= cut AND date_trunc('day', ts) + INTERVAL 1 DAY <= last - INTERVAL 10 MINUTE GROUP BY 1""",
    "stream_labels_after_drops": sql.query("SELECT * FROM l2", sql.walk(), sql.arcs(f"({_LOW})"), sql.labels("l2")),
}
