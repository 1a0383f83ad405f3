"""A distance index, facility by vertex, rebuilt after every change: a stand-in for index-based nearest search."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .delta import from_every_facility
from .model import Network, numbered
from .nearest import graph_of
from .relax import settle


def build(g: Network) -> DataFrame:
    """``facility, vid, d`` for every facility and every vertex it reaches without passing another facility."""
    seeds = g.sites.where("is_facility").select(F.col("vid").alias("k"), "vid", F.lit(0).cast("long").alias("d"), F.lit(0).cast("long").alias("t"))
    found = settle(graph_of(g), seeds, lanes=None)
    return found.select(F.col("k").alias("facility"), "vid", "d")


def nearest(table: DataFrame) -> DataFrame:
    """``vid, d, owner`` from the index."""
    best = table.groupBy("vid").agg(F.min(F.struct("d", F.col("facility").alias("owner"))).alias("m"))
    return best.select("vid", "m.d", "m.owner")


def sizes(g: Network, candidates: DataFrame, facility: int) -> DataFrame:
    """``eid, size`` of each candidate, from an index built anew for it."""
    ways = F.array(F.struct(F.col("u").alias("src"), F.col("v").alias("dst")), F.struct(F.col("v").alias("src"), F.col("u").alias("dst")))
    runs = from_every_facility(g, candidates.select("eid", "u", "v", "w_to"))
    # a run for each candidate and facility; its name is a number of its own, since ids may be of any size
    runs = g.scratch.table(numbered(runs, ["eid", "f"], g.scratch, "k"))
    overlay = runs.select("k", F.explode(ways).alias("way"), F.col("w_to").alias("w")).select("k", "way.src", "way.dst", "w")
    seeds = runs.select("k", F.col("f").alias("vid"), F.lit(0).cast("long").alias("d"), F.lit(0).cast("long").alias("t"))
    found = settle(graph_of(g, overlay=overlay), seeds, lanes=None)
    rows = found.join(runs.select("k", "eid", F.col("f").alias("owner")), "k").select("eid", "owner", "vid", "d")
    owner = rows.groupBy("eid", "vid").agg(F.min(F.struct("d", "owner")).alias("m")).where(F.col("m.owner") == facility)
    users = g.sites.where(~F.col("is_facility")).select("vid", "demand")
    size = owner.join(users, "vid").groupBy("eid").agg(F.sum("demand").alias("size"))
    return candidates.select("eid").join(size, "eid", "left").select("eid", F.coalesce("size", F.lit(0)).cast("long").alias("size"))
