"""Edge distances and upper bounds on what an upgrade can reach."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .model import Network


def edge_distance(roads: DataFrame, from_target: DataFrame) -> DataFrame:
    """Roads with ``edist``, the smaller distance of their ends from the target, and ``pmax`` of the nearer end."""
    a = from_target.select(F.col("vid").alias("u"), F.col("d").alias("tu"), F.col("pmax").alias("pu"))
    b = from_target.select(F.col("vid").alias("v"), F.col("d").alias("tv"), F.col("pmax").alias("pv"))
    ends = roads.join(a, "u", "left").join(b, "v", "left")
    # the nearer end; of two at equal distance the one with the greater path maximum
    near = F.least(F.struct(F.col("tu").alias("d"), (-F.col("pu")).alias("p")), F.struct(F.col("tv").alias("d"), (-F.col("pv")).alias("p")))
    near = F.when(F.col("tu").isNull(), F.struct(F.col("tv").alias("d"), (-F.col("pv")).alias("p"))).when(F.col("tv").isNull(), F.struct(F.col("tu").alias("d"), (-F.col("pu")).alias("p"))).otherwise(near)
    return ends.withColumn("near", near).withColumns({"edist": F.col("near.d"), "pmax": -F.col("near.p")}).where("edist is not null").drop("tu", "tv", "pu", "pv", "near")


def bound_at(g: Network, labels: DataFrame, facility: int, size: int, edist: int) -> int:
    """Demand that the facility holds or could win by a road at distance ``edist``: one aggregate."""
    users = labels.join(g.sites.where(~F.col("is_facility")).select("vid", "demand"), "vid")
    free = (F.col("owner") != facility) & (F.struct("d", "owner") > F.struct(F.lit(edist).cast("long"), F.lit(facility).cast("long")))
    return size + users.where(free).agg(F.coalesce(F.sum("demand"), F.lit(0))).first()[0]


def superset(g: Network, labels: DataFrame, facility: int, edist: int) -> DataFrame:
    """``vid`` of all users that the facility could hold after an upgrade at distance ``edist``."""
    users = labels.join(g.sites.where(~F.col("is_facility")).select("vid"), "vid")
    own = F.col("owner") == facility
    return users.where(own | (F.struct("d", "owner") > F.struct(F.lit(edist).cast("long"), F.lit(facility).cast("long")))).select("vid")


def upper_bounds(g: Network, labels: DataFrame, facility: int, size: int, candidates: DataFrame) -> DataFrame:
    """Candidates with ``ub``: suffix sums of demand over the users' labels, by range partitions and their totals."""
    users = labels.join(g.sites.where(~F.col("is_facility")).select("vid", "demand"), "vid").where(F.col("owner") != facility)
    users = users.groupBy("d", "owner").agg(F.sum("demand").alias("demand"))
    asked = candidates.select(F.col("edist").alias("d")).distinct().select("d", F.lit(facility).cast("long").alias("owner"), F.lit(0).cast("long").alias("demand"), F.lit(True).alias("asked"))
    both = users.select("d", "owner", "demand", F.lit(False).alias("asked")).unionByName(asked)
    dealt = g.scratch.table(both.repartitionByRange("d", "owner").withColumn("part", F.spark_partition_id()))
    after = Window.orderBy(F.desc("part")).rowsBetween(Window.unboundedPreceding, -1)
    totals = dealt.groupBy("part").agg(F.sum("demand").alias("n")).select("part", F.coalesce(F.sum("n").over(after), F.lit(0)).alias("base"))
    behind = F.coalesce(F.sum("demand").over(Window.partitionBy("part").orderBy(F.desc("d"), F.desc("owner"), "asked").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    bound = dealt.join(F.broadcast(totals), "part").select(F.col("d").alias("edist"), "asked", (F.col("base") + behind + F.lit(size)).alias("ub"))
    return candidates.join(bound.where("asked").drop("asked"), "edist")
