"""Networks over the given tables. Vertex ids are ``prefix * 10**9 + key``: customer 1, supplier 2, order 3, part 4, event user 5, vector 6."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from catchment.operators.model import Network, around, draw_targets, make_roads, make_sites
from catchment.plans.scratch import Scratch

CUSTOMER, SUPPLIER, ORDER, PART, PERSON, VECTOR = (k * 10**9 for k in range(1, 7))
#: Weight of the road between the last site of a nation and the first of the next; of a shortcut, by quantity.
BORDER, SHORTCUT = 100_000, 10_000
#: Rows, counted, up to which one side of a join is broadcast.
FEW = 200_000


def read(spark: SparkSession, sf_dir: str, table: str, *columns: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet").select(*columns)


def cents(value: Column) -> Column:
    return F.round(value * 100).cast("long")


def corridor_positions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``vid, nation, at, is_facility`` of customers and suppliers; ``at`` is the balance in cents."""
    users = read(spark, sf_dir, "customer", "c_custkey", "c_nationkey", "c_acctbal")
    shops = read(spark, sf_dir, "supplier", "s_suppkey", "s_nationkey", "s_acctbal")
    a = users.select((F.col("c_custkey") + CUSTOMER).alias("vid"), F.col("c_nationkey").alias("nation"), cents(F.col("c_acctbal")).alias("at"), F.lit(False).alias("is_facility"))
    b = shops.select((F.col("s_suppkey") + SUPPLIER).alias("vid"), F.col("s_nationkey").alias("nation"), cents(F.col("s_acctbal")).alias("at"), F.lit(True).alias("is_facility"))
    return a.union(b)


def corridor(spark: SparkSession, sf_dir: str) -> Network:
    """Road-like: sites of a nation in a row by position, nations in a row, some shortcuts."""
    scratch = Scratch(spark)
    at = corridor_positions(spark, sf_dir)
    order = Window.partitionBy("nation").orderBy("at", "vid")
    row = at.select("vid", "nation", "at", F.lead("vid").over(order).alias("next"), F.lead("at").over(order).alias("next_at"), F.row_number().over(order).alias("k"))
    steps = row.where(F.col("next").isNotNull()).select(F.col("vid").alias("u"), F.col("next").alias("v"), F.greatest(F.col("next_at") - F.col("at"), F.lit(1)).alias("w"))
    ends = at.groupBy("nation").agg(F.min_by("vid", F.struct("at", "vid")).alias("first"), F.max_by("vid", F.struct("at", "vid")).alias("last"))
    border = ends.select(F.col("last").alias("u"), F.lead("first").over(Window.orderBy("nation")).alias("v"), F.lit(BORDER).cast("long").alias("w")).where(F.col("v").isNotNull())
    lines = scratch.table(read(spark, sf_dir, "lineitem", "l_orderkey", "l_suppkey", "l_quantity", "l_discount").where("l_discount >= 0.095 and l_quantity >= 49").drop("l_discount"))
    orders = read(spark, sf_dir, "orders", "o_orderkey", "o_custkey")
    # one line in some 480 remains: orders need not move to meet few of them, and no sort to meet many
    lines = F.broadcast(lines) if lines.count() <= FEW else lines.hint("shuffle_hash")
    cut = lines.join(orders, lines["l_orderkey"] == orders["o_orderkey"]).groupBy((F.col("o_custkey") + CUSTOMER).alias("u"), (F.col("l_suppkey") + SUPPLIER).alias("v")).agg((F.min(cents(F.col("l_quantity"))) * (SHORTCUT // 100)).alias("w"))
    g = Network(make_sites(at, F.col("is_facility")), make_roads(steps.union(border).union(cut), scratch), scratch, at.select("vid", F.col("nation").cast("long").alias("block")))
    return g.settled()


def freight(spark: SparkSession, sf_dir: str) -> Network:
    """Low diameter: orders and their parts; parts of size 1 are facilities."""
    scratch = Scratch(spark)
    lines = read(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_quantity")
    parts = read(spark, sf_dir, "part", "p_partkey", "p_size")
    pairs = lines.join(parts, lines["l_partkey"] == parts["p_partkey"]).select((F.col("l_orderkey") + ORDER).alias("u"), (F.col("l_partkey") + PART).alias("v"), F.col("l_quantity").cast("long").alias("w"), (F.col("p_size") == 1).alias("f"))
    ids = pairs.select(F.col("u").alias("vid"), F.lit(False).alias("f")).union(pairs.select("v", "f")).distinct()
    return Network(make_sites(ids, F.col("f")), make_roads(pairs, scratch), scratch).settled()


def trade(spark: SparkSession, sf_dir: str) -> Network:
    """Dense, with many ties: customers and the suppliers of their order lines."""
    scratch = Scratch(spark)
    lines = read(spark, sf_dir, "lineitem", "l_orderkey", "l_suppkey", "l_quantity")
    orders = read(spark, sf_dir, "orders", "o_orderkey", "o_custkey")
    pairs = lines.join(orders, lines["l_orderkey"] == orders["o_orderkey"]).select((F.col("o_custkey") + CUSTOMER).alias("u"), (F.col("l_suppkey") + SUPPLIER).alias("v"), F.col("l_quantity").cast("long").alias("w"))
    at = corridor_positions(spark, sf_dir)
    return Network(make_sites(at, F.col("is_facility")), make_roads(pairs, scratch), scratch).settled()


def walk(spark: SparkSession, sf_dir: str) -> Network:
    """Streaming: users of consecutive events."""
    scratch = Scratch(spark)
    events = read(spark, sf_dir, "events", "event_id", "ts", "user_id", "value")
    # consecutive events need one order; partitions are days, and a day's last event meets the next day's first
    day = Window.partitionBy("day").orderBy("ts", "event_id")
    rows = events.withColumn("day", F.to_date("ts"))
    inner = rows.select((F.lag("user_id").over(day) + PERSON).alias("u"), (F.col("user_id") + PERSON).alias("v"), (cents(F.col("value")) + 1).alias("w"))
    last = rows.groupBy("day").agg(F.max_by("user_id", F.struct("ts", "event_id")).alias("last"), F.min_by(F.struct("user_id", "value"), F.struct("ts", "event_id")).alias("first"))
    over = last.select((F.lag("last").over(Window.orderBy("day")) + PERSON).alias("u"), (F.col("first.user_id") + PERSON).alias("v"), (cents(F.col("first.value")) + 1).alias("w"))
    ids = events.select((F.col("user_id") + PERSON).alias("vid")).distinct()
    return Network(make_sites(ids, F.col("vid") % 10 == 0), make_roads(inner.union(over).where("u is not null"), scratch), scratch).settled()


def similarity(spark: SparkSession, sf_dir: str, neighbours: int = 4, block: int = 512) -> Network:
    """Vectors and their nearest by distance, the queries in blocks of vectors against all others."""
    import numpy as np
    import pyarrow as pa

    scratch = Scratch(spark)
    rows = read(spark, sf_dir, "embeddings", "vec_id", "embedding")
    n = rows.count()
    blocks = max(1, -(-n // block))
    dealt = rows.withColumn("b", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)))
    every = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long")))
    left, right = dealt.withColumn("a", every), dealt.withColumnRenamed("b", "a").withColumn("b", every)

    def near(one: pa.Table, two: pa.Table) -> pa.Table:
        x, y = (np.array(t.column("embedding").to_pylist(), np.float64).reshape(t.num_rows, -1) for t in (one, two))
        a, b = one.column("vec_id").to_numpy(), two.column("vec_id").to_numpy()
        out = []
        for i in range(len(a)):
            d = np.sqrt(((y - x[i]) ** 2).sum(axis=1))
            order = [j for j in np.lexsort((b, d))[: neighbours + 1] if b[j] != a[i]][:neighbours]
            out += [(int(a[i]), int(b[j]), float(d[j])) for j in order]
        cols = list(zip(*out, strict=True)) or [[], [], []]
        return pa.table({"u": pa.array(cols[0], pa.int64()), "v": pa.array(cols[1], pa.int64()), "d": pa.array(cols[2], pa.float64())})

    found = left.groupBy("a", "b").cogroup(right.groupBy("a", "b")).applyInArrow(near, "u long, v long, d double")
    best = found.withColumn("k", F.row_number().over(Window.partitionBy("u").orderBy("d", "v"))).where(F.col("k") <= neighbours)
    pairs = best.select((F.col("u") + VECTOR).alias("u"), (F.col("v") + VECTOR).alias("v"), F.round(F.col("d") * 1e6).cast("long").alias("w"))
    return Network(make_sites(rows.select((F.col("vec_id") + VECTOR).alias("vid")), F.col("vid") % 25 == 0), make_roads(pairs, scratch), scratch).settled()


def sample(spark: SparkSession, sf_dir: str, count: int = 100) -> Network:
    """Part of the corridor that is small enough for enumeration: the ``count`` vertices nearest to the first drawn target."""
    from catchment.operators.nearest import distances_from

    g = corridor(spark, sf_dir)
    return around(g, distances_from(g, draw_targets(g, 1)[0]).select("vid", "d"), count)


#: The coverage gadget's target, and the offset of the private facility of a part.
TARGET, PRIVATE = 8 * 10**9, 9 * 10**9


def coverage_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``s, e``: suppliers as sets of the parts of a common line."""
    lines = read(spark, sf_dir, "lineitem", "l_suppkey", "l_partkey")
    return lines.select((F.col("l_suppkey") + SUPPLIER).alias("s"), (F.col("l_partkey") + PART).alias("e")).distinct()


def coverage(spark: SparkSession, sf_dir: str) -> Network:
    from catchment.operators.hardness import from_coverage

    return from_coverage(coverage_sets(spark, sf_dir), Scratch(spark)).settled()


NETWORKS = {"corridor": corridor, "freight": freight, "trade": trade, "walk": walk, "similarity": similarity, "sample": sample, "coverage": coverage}
