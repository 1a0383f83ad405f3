"""Relational operators around the methods: one SQL text for Spark and for the oracle, over views of the network and its labels."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from catchment.operators import nearest
from catchment.operators.model import Network
from catchment.plans import oracles as sql
from catchment.sources.networks import cents, corridor, corridor_positions, read

T = sql.TARGET
#: The views, for DuckDB.
EXTRA = (
    "c_sites AS (SELECT * FROM sites)", "c_roads AS (SELECT eid, u, v, w FROM roads)", "c_arcs AS (SELECT src, dst, w, eid FROM arcs)", "c_labels AS (SELECT * FROM labels)",
    "c_users AS (SELECT l.vid, l.d, l.owner, p.nation, p.cents FROM labels l JOIN pos p USING (vid) WHERE NOT p.is_facility)",
    "c_pos AS (SELECT vid, nation, cents, is_facility FROM pos)",
)

_N = "JOIN nation ON n_nationkey = nation JOIN region ON r_regionkey = n_regionkey"
TEXTS: dict[str, str] = {
    "utilisation_rollup": f"SELECT r_name, n_name, count(*) AS users, CAST(sum(d) AS BIGINT) AS total, CAST(grouping(n_name) AS BIGINT) AS level FROM c_users {_N} GROUP BY ROLLUP (r_name, n_name)",
    "utilisation_cube": "SELECT nation, c_mktsegment, count(*) AS users FROM c_users JOIN customer ON c_custkey + 1000000000 = vid GROUP BY CUBE (nation, c_mktsegment)",
    "utilisation_grouping_sets": f"SELECT r_name, owner, count(*) AS users FROM c_users {_N} GROUP BY GROUPING SETS ((r_name), (owner), ())",
    "utilisation_pivot": "SELECT owner, count(CASE WHEN d < 10000 THEN 1 END) AS near, count(CASE WHEN d BETWEEN 10000 AND 100000 THEN 1 END) AS middle, count(CASE WHEN d > 100000 THEN 1 END) AS far FROM c_users GROUP BY owner",
    "owner_distinct": "SELECT nation, count(DISTINCT owner) AS owners FROM c_users GROUP BY nation",
    "distance_rank_in_cell": "SELECT vid, owner, CAST(rank() OVER (PARTITION BY owner ORDER BY d) AS BIGINT) AS r, CAST(dense_rank() OVER (PARTITION BY owner ORDER BY d) AS BIGINT) AS dr FROM c_users",
    "ntile_parts": "SELECT vid, CAST(ntile(5) OVER (PARTITION BY nation ORDER BY vid) AS BIGINT) AS part FROM c_users",
    "running_demand": "SELECT vid, owner, count(*) OVER (PARTITION BY owner ORDER BY d, vid ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS served FROM c_users",
    "band_counts_range_frame": "SELECT vid, owner, count(*) OVER (PARTITION BY owner ORDER BY d RANGE BETWEEN 10000 PRECEDING AND 10000 FOLLOWING) AS around FROM c_users",
    "lead_lag_gaps": "SELECT vid, nation, cents - (lag(cents) OVER n) AS before, (lead(cents) OVER n) - cents AS behind, first_value(vid) OVER n AS first FROM c_pos WINDOW n AS (PARTITION BY nation ORDER BY cents, vid)",
    "semi_served_nations": "SELECT n_nationkey, n_name FROM nation WHERE EXISTS (SELECT 1 FROM c_users u WHERE u.nation = n_nationkey AND u.d > 100000)",
    "anti_unreached": "SELECT s.vid FROM c_sites s WHERE NOT EXISTS (SELECT 1 FROM c_labels l WHERE l.vid = s.vid)",
    "outer_zero_catchment": "SELECT s.vid AS facility, count(u.vid) AS users FROM c_sites s LEFT JOIN c_users u ON u.owner = s.vid WHERE s.is_facility GROUP BY s.vid HAVING count(u.vid) = 0",
    "theta_road_pairs": "SELECT a.eid AS a, b.eid AS b FROM c_roads a JOIN c_roads b ON a.u = b.u AND a.eid < b.eid WHERE a.w >= b.w",
    "range_join_bound": f"SELECT r.eid, count(*) AS reachable FROM c_roads r JOIN c_users t ON t.vid = r.u JOIN c_users u ON u.nation = t.nation AND u.d > t.d WHERE t.owner = {T} GROUP BY r.eid",
    "topk_users_per_cell": "SELECT owner, vid, d, k FROM (SELECT owner, vid, d, CAST(row_number() OVER (PARTITION BY owner ORDER BY d DESC, vid) AS BIGINT) AS k FROM c_users) AS ranked WHERE k <= 3",
    "full_outer_gateways": "SELECT coalesce(a.owner, b.owner) AS owner, a.n AS near, b.n AS far FROM (SELECT owner, count(*) AS n FROM c_users WHERE d < 5000 GROUP BY owner) a FULL OUTER JOIN (SELECT owner, count(*) AS n FROM c_users WHERE d > 200000 GROUP BY owner) b ON a.owner = b.owner",
    "lookup_by_region": f"SELECT r_name, count(*) AS users, CAST(max(d) AS BIGINT) AS farthest FROM c_users {_N} GROUP BY r_name HAVING count(*) > 10 ORDER BY r_name",
    "border_roads": "SELECT r.eid, r.w FROM c_roads r JOIN c_labels a ON a.vid = r.u JOIN c_labels b ON b.vid = r.v WHERE a.owner <> b.owner",
    "set_operations": "(SELECT vid FROM c_users WHERE d < 50000 INTERSECT SELECT vid FROM c_users WHERE nation < 5) UNION ALL (SELECT vid FROM c_users WHERE nation = 7 EXCEPT SELECT vid FROM c_users WHERE d > 50000)",
    "multiset_operations": "SELECT owner FROM c_users WHERE nation < 3 EXCEPT ALL SELECT owner FROM c_users WHERE nation < 3 AND d > 20000",
    "conditional_class": "SELECT vid, CASE WHEN d = 0 THEN 'here' WHEN d < 10000 THEN 'near' WHEN d IN (10000, 100000) THEN 'edge' ELSE 'far' END AS class, nullif(d, 0) AS d, coalesce(nullif(owner, 2000000001), -1) AS other FROM c_users",
    "string_labels": "SELECT vid, concat_ws('-', lpad(CAST(owner AS VARCHAR(20)), 12, '0'), upper(substring(n_name, 1, 3))) AS tag FROM c_users JOIN nation ON n_nationkey = nation WHERE n_name LIKE '%A%'",
    # the product of two decimals is exact in both engines, the quotient is not
    "decimal_weights": "SELECT owner, CAST(sum(CAST(CAST(cents AS DECIMAL(16,0)) * CAST(0.01 AS DECIMAL(3,2)) AS DECIMAL(18,2))) AS DECIMAL(18,2)) AS balance FROM c_users GROUP BY owner",
}
#: The same results in other words, for texts that need not be the same in both engines.
OTHERWISE: dict[str, str] = {
    "utilisation_rollup": f"SELECT r_name, n_name, count(*) AS users, CAST(sum(d) AS BIGINT) AS total, 0 AS level FROM c_users {_N} GROUP BY r_name, n_name UNION ALL SELECT r_name, NULL, count(*), CAST(sum(d) AS BIGINT), 1 FROM c_users {_N} GROUP BY r_name UNION ALL SELECT NULL, NULL, count(*), CAST(sum(d) AS BIGINT), 1 FROM c_users {_N}",
    "utilisation_grouping_sets": f"SELECT r_name, NULL AS owner, count(*) AS users FROM c_users {_N} GROUP BY r_name UNION ALL SELECT NULL, owner, count(*) FROM c_users GROUP BY owner UNION ALL SELECT NULL, NULL, count(*) FROM c_users",
    "utilisation_pivot": "SELECT owner, count(*) FILTER (d < 10000) AS near, count(*) FILTER (d >= 10000 AND d <= 100000) AS middle, count(*) FILTER (d > 100000) AS far FROM c_users GROUP BY owner",
    "owner_distinct": "SELECT nation, count(*) AS owners FROM (SELECT DISTINCT nation, owner FROM c_users) GROUP BY nation",
    "distance_rank_in_cell": "SELECT u.vid, u.owner, 1 + (SELECT count(*) FROM c_users x WHERE x.owner = u.owner AND x.d < u.d) AS r, 1 + (SELECT count(DISTINCT x.d) FROM c_users x WHERE x.owner = u.owner AND x.d < u.d) AS dr FROM c_users u",
    "running_demand": "SELECT u.vid, u.owner, (SELECT count(*) FROM c_users x WHERE x.owner = u.owner AND (x.d < u.d OR x.d = u.d AND x.vid <= u.vid)) AS served FROM c_users u",
    "band_counts_range_frame": "SELECT u.vid, u.owner, (SELECT count(*) FROM c_users x WHERE x.owner = u.owner AND x.d BETWEEN u.d - 10000 AND u.d + 10000) AS around FROM c_users u",
    "semi_served_nations": "SELECT n_nationkey, n_name FROM nation WHERE n_nationkey IN (SELECT nation FROM c_users WHERE d > 100000)",
    "anti_unreached": "SELECT vid FROM c_sites WHERE vid NOT IN (SELECT vid FROM c_labels)",
    "outer_zero_catchment": "SELECT vid AS facility, 0 AS users FROM c_sites WHERE is_facility AND vid NOT IN (SELECT owner FROM c_users)",
    "topk_users_per_cell": "SELECT owner, vid, d, 1 + n AS k FROM (SELECT u.owner, u.vid, u.d, (SELECT count(*) FROM c_users x WHERE x.owner = u.owner AND (x.d > u.d OR x.d = u.d AND x.vid < u.vid)) AS n FROM c_users u) WHERE n < 3",
    "border_roads": "SELECT eid, w FROM c_roads WHERE (SELECT owner FROM c_labels WHERE vid = u) <> (SELECT owner FROM c_labels WHERE vid = v)",
    "set_operations": "SELECT DISTINCT vid FROM c_users WHERE d < 50000 AND nation < 5 UNION ALL SELECT DISTINCT vid FROM c_users WHERE nation = 7 AND d <= 50000",
    "multiset_operations": "SELECT owner FROM c_users WHERE nation < 3 AND d <= 20000",
    "decimal_weights": "SELECT owner, CAST(round(sum(cents) / 100.0, 2) AS DECIMAL(18,2)) AS balance FROM c_users GROUP BY owner",
}


def run(spark: SparkSession, sf_dir: str, text: str, g: Network, labels: DataFrame) -> DataFrame:
    pos = corridor_positions(spark, sf_dir).withColumnRenamed("at", "cents")
    users = labels.join(pos.where(~F.col("is_facility")), "vid").select("vid", "d", "owner", "nation", "cents")
    views = {"c_sites": g.sites, "c_roads": g.roads.select("eid", "u", "v", "w"), "c_arcs": g.arcs.select("src", "dst", "w", "eid"), "c_labels": labels, "c_users": users, "c_pos": pos}
    for table in ("nation", "region", "customer"):
        views[table] = spark.read.parquet(f"{sf_dir}/{table}.parquet")
    for name, view in views.items():
        view.createOrReplaceTempView(name)
    return spark.sql(text)


def _labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = corridor(spark, sf_dir)
    return g.scratch.table(nearest.all_sources(g))


def distance_percentiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Percentiles of the distance to the nearest facility, by nation."""
    users = corridor_positions(spark, sf_dir).where(~F.col("is_facility")).join(_labels(spark, sf_dir), "vid")
    return users.groupBy("nation").agg(F.percentile("d", F.lit(0.5)).alias("median"), F.round(F.percentile("d", F.lit(0.9)), 6).alias("p90"))


def approx_distinct_users(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "events", "event_type", "user_id").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users"))


def asof_last_drop(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For every event, the weight that the last event before it set on the same road: as-of by order and a running last. Event k is about road k mod 1,000."""
    order = Window.partitionBy("road").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    events = read(spark, sf_dir, "events", "event_id", "ts", "value").withColumn("road", F.col("event_id") % 1000)
    return events.select("event_id", "road", F.last(cents(F.col("value")), ignorenulls=True).over(order).alias("w_before"))


def array_adjacency(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Neighbours of each vertex as an array in order of (weight, id), and what arrays tell of it."""
    arcs = corridor(spark, sf_dir).arcs.groupBy("src").agg(F.array_sort(F.collect_list(F.struct("w", "dst"))).alias("near"))
    light = F.filter("near", lambda x: x["w"] < 1000)
    total = F.aggregate("near", F.lit(0).cast("long"), lambda s, x: s + x["w"])
    ids = F.transform("near", lambda x: x["dst"].cast("string"))
    return arcs.select(F.col("src").alias("vid"), F.array_join(ids, ",").alias("near"), F.size("near").cast("long").alias("n"), F.size(light).cast("long").alias("light"), total.alias("total"), F.exists("near", lambda x: x["w"] >= 100000).alias("border"))


def map_weights(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Weights of a vertex's roads as a map by neighbour."""
    held = corridor(spark, sf_dir).arcs.groupBy("src").agg(F.map_from_entries(F.collect_list(F.struct("dst", "w"))).alias("m"))
    first = F.array_min(F.map_keys("m"))
    return held.select(F.col("src").alias("vid"), first.alias("first"), F.element_at("m", first).alias("w"), F.size(F.map_filter("m", lambda k, w: w > 1000)).cast("long").alias("heavy"), F.size("m").cast("long").alias("n"))


def json_props(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A field of the events' JSON, by path and through a typed struct."""
    events = read(spark, sf_dir, "events", "event_id", "props")
    return events.select("event_id", F.get_json_object("props", "$.k").alias("k"), F.from_json("props", "k string").getField("k").alias("typed"))


def date_buckets(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = read(spark, sf_dir, "events", "ts", "value").groupBy(F.date_trunc("day", "ts").alias("day"))
    return events.agg(F.count("*").alias("events"), F.round(F.sum("value"), 4).alias("total"))


FRAMES = {f.__name__: f for f in (distance_percentiles, approx_distinct_users, asof_last_drop, array_adjacency, map_weights, json_props, date_buckets)}
FRAME_ORACLES = {
    "distance_percentiles": sql.query("SELECT nation, quantile_cont(d, 0.5) AS median, round(quantile_cont(d, 0.9), 6) AS p90 FROM labels JOIN pos USING (vid) WHERE NOT is_facility GROUP BY nation", sql.corridor(), sql.arcs(), sql.labels()),
    "asof_last_drop": "WITH e AS (SELECT event_id, event_id % 1000 AS road, CAST(round(value * 100) AS BIGINT) AS w, row_number() OVER (ORDER BY ts, event_id) AS k FROM events) SELECT a.event_id, a.road, b.w AS w_before FROM e a ASOF LEFT JOIN e b ON a.road = b.road AND a.k > b.k",
    "array_adjacency": sql.query("SELECT src AS vid, string_agg(dst, ',' ORDER BY w, dst) AS near, count(*) AS n, count(*) FILTER (w < 1000) AS light, CAST(sum(w) AS BIGINT) AS total, max(w) >= 100000 AS border FROM arcs GROUP BY src", sql.corridor(), sql.arcs()),
    "map_weights": sql.query("SELECT src AS vid, min(dst) AS first, arg_min(w, dst) AS w, count(*) FILTER (w > 1000) AS heavy, count(*) AS n FROM arcs GROUP BY src", sql.corridor(), sql.arcs()),
    "json_props": "SELECT event_id, json_extract_string(props, '$.k') AS k, json_extract_string(props, '$.k') AS typed FROM events",
    "date_buckets": "SELECT date_trunc('day', ts)::TIMESTAMP AS day, count(*) AS events, round(sum(value), 4) AS total FROM events GROUP BY 1",
}
