"""The network: sites and roads as tables, and operations that make one network from another.

``sites: vid, is_facility, demand``; ``roads: eid, u, v, w, w_to, modifiable`` with u < v, one row a pair.
``w_to`` is the weight an upgrade lowers a road to. All ids, weights and demands are longs.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from catchment.plans.scratch import Scratch


@dataclass(frozen=True)
class Network:
    """``block``: ``vid, block``, which puts neighbouring vertices into one block, where the network has such locality; ``n_roads``: at most so many roads, if counted."""

    sites: DataFrame
    roads: DataFrame
    scratch: Scratch
    block: DataFrame | None = None
    n_roads: int | None = None

    @property
    def spark(self) -> SparkSession:
        return self.sites.sparkSession

    @property
    def arcs(self) -> DataFrame:
        """Both directions of every road: ``src, dst, w, eid, saving`` (-1 where the road cannot be upgraded)."""
        saving = F.when(F.col("modifiable"), F.col("w") - F.col("w_to")).otherwise(F.lit(-1)).cast("long")
        ways = F.array(F.struct(F.col("u").alias("src"), F.col("v").alias("dst")), F.struct(F.col("v").alias("src"), F.col("u").alias("dst")))
        return self.roads.select("w", "eid", saving.alias("saving"), F.explode(ways).alias("way")).select("way.src", "way.dst", "w", "eid", "saving")

    def with_roads(self, roads: DataFrame) -> Network:
        return replace(self, roads=roads)

    def settled(self) -> Network:
        """The same network, its tables written once and its roads counted."""
        roads = self.scratch.table(self.roads)
        return replace(self, sites=self.scratch.table(self.sites), roads=roads, n_roads=roads.count())


def numbered(df: DataFrame, order: list[str], scratch: Scratch, name: str = "eid") -> DataFrame:
    """Rows numbered from 1 in the given order, without a global sort in one task: sorted range partitions, their counts, and the places of rows, written with them."""
    # an id has the partition in the bits above 33 and the row's place in it below
    dealt = scratch.table(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_at", F.monotonically_increasing_id()))
    dealt = dealt.withColumn("_part", F.shiftright("_at", 33)).withColumn("_at", F.col("_at").bitwiseAND((1 << 33) - 1))
    counts = dealt.groupBy("_part").agg(F.count("*").alias("_n"))
    before = counts.select("_part", F.coalesce(F.sum("_n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_base"))
    return dealt.join(F.broadcast(before), "_part").withColumn(name, (F.col("_base") + F.col("_at") + 1).cast("long")).drop("_part", "_at", "_base")


def make_roads(pairs: DataFrame, scratch: Scratch) -> DataFrame:
    """Canonical roads from ``u, v, w``: ends in order, loops dropped, the least weight of parallel roads, numbered by (u, v)."""
    ends = pairs.select(F.least("u", "v").cast("long").alias("u"), F.greatest("u", "v").cast("long").alias("v"), F.col("w").cast("long").alias("w"))
    roads = ends.where("u < v and w >= 0").groupBy("u", "v").agg(F.min("w").alias("w"))
    return numbered(roads, ["u", "v"], scratch).select("eid", "u", "v", "w", F.lit(0).cast("long").alias("w_to"), F.lit(True).alias("modifiable"))


def make_sites(ids: DataFrame, is_facility: Column, demand: Column | int = 1) -> DataFrame:
    demand = F.lit(demand) if isinstance(demand, int) else demand
    return ids.select(F.col("vid").cast("long").alias("vid"), is_facility.alias("is_facility"), demand.cast("long").alias("demand"))


def upgrade(g: Network, eids: list[int]) -> Network:
    """The network after the named roads were lowered; they cannot be upgraded again."""
    hit = F.col("eid").isin(*eids) & F.col("modifiable") if eids else F.lit(False)
    roads = g.roads.withColumn("w", F.when(hit, F.least("w", "w_to")).otherwise(F.col("w"))).withColumn("modifiable", F.col("modifiable") & ~hit)
    return g.with_roads(roads)


def with_modifiable(g: Network, condition: Column) -> Network:
    return g.with_roads(g.roads.withColumn("modifiable", condition))


def with_fraction(g: Network, share: float) -> Network:
    """Upgrades lower a road to the given share of its weight."""
    return g.with_roads(g.roads.withColumn("w_to", F.floor(F.col("w") * F.lit(share)).cast("long")))


SPLIT = 7 * 10**9


def to_zero_form(g: Network) -> Network:
    """An equal network whose upgrades all lower to zero: a road with a rest weight is split at a new vertex without demand.

    The new vertex has id ``SPLIT + eid``; the part from the smaller end keeps the road's id and can be upgraded, the other, with
    the rest weight, has the negated id and cannot.
    """
    whole = g.roads.where(~F.col("modifiable") | (F.col("w_to") == 0))
    cut = g.roads.where(F.col("modifiable") & (F.col("w_to") > 0)).withColumn("mid", F.col("eid") + F.lit(SPLIT))
    zero = F.lit(0).cast("long")
    near = F.struct("eid", F.col("u"), F.col("mid").alias("v"), (F.col("w") - F.col("w_to")).alias("w"), zero.alias("w_to"), F.lit(True).alias("modifiable"))
    far = F.struct((-F.col("eid")).alias("eid"), F.col("v").alias("u"), F.col("mid").alias("v"), F.col("w_to").alias("w"), zero.alias("w_to"), F.lit(False).alias("modifiable"))
    parts = cut.select(F.explode(F.array(near, far)).alias("r")).select("r.*")
    sites = g.sites.unionByName(cut.select(F.col("mid").alias("vid"), F.lit(False).alias("is_facility"), zero.alias("demand")))
    return replace(g, sites=sites, roads=whole.unionByName(parts), block=None, n_roads=None)


def induced(g: Network, vids: DataFrame) -> Network:
    """The subnetwork of the vertices in ``vids`` (column ``vid``)."""
    keep = vids.select("vid").distinct()
    roads = g.roads.join(keep.withColumnRenamed("vid", "u"), "u", "left_semi").join(keep.withColumnRenamed("vid", "v"), "v", "left_semi")
    return replace(g, sites=g.sites.join(keep, "vid", "left_semi"), roads=roads.select("eid", "u", "v", "w", "w_to", "modifiable"))


def drawn(key: str, seed: int = 0) -> Column:
    """A digest to order or deal rows by at random, the same in every engine and run."""
    return F.md5(F.concat(F.lit(f"{seed}:"), F.col(key).cast("string")).cast("binary"))


def bucket(key: str, n: int, seed: int = 0) -> Column:
    """One of ``n`` buckets of even size, at random."""
    return F.conv(F.substring(drawn(key, seed), 1, 8), 16, 10).cast("long") % F.lit(n)


def nested_parts(g: Network, parts: int = 5, seed: int = 0) -> list[Network]:
    """Growing subnetworks of 1/parts, 2/parts, ... of the vertices, chosen at random."""
    return [induced(g, g.sites.where(bucket("vid", parts, seed) <= k)) for k in range(parts)]


def places(g: Network, seed: int = 0) -> DataFrame:
    """``vid, demand, place``: the vertices in a random order, from 1."""
    order = g.sites.select("vid", "demand", drawn("vid", seed).alias("draw"))
    return g.scratch.table(numbered(order, ["draw", "vid"], g.scratch, "place").select("vid", "demand", "place"))


def assign_facilities(g: Network, count: int, seed: int = 0, order: DataFrame | None = None) -> Network:
    """``count`` vertices drawn from all are the facilities; all others are users. ``order``: the ``places`` of that seed, if they are there."""
    order = places(g, seed) if order is None else order
    return replace(g, sites=order.select("vid", (F.col("place") <= count).alias("is_facility"), "demand"))


def draw_targets(g: Network, runs: int, seed: int = 0) -> list[int]:
    """Facilities at random: the same draw in every run."""
    rows = g.sites.where("is_facility").orderBy(drawn("vid", seed), "vid").limit(runs).collect()
    return [r["vid"] for r in rows]


def around(g: Network, distances: DataFrame, count: int) -> Network:
    """The subnetwork of the ``count`` vertices that are nearest by ``distances: vid, d``, ties by id: connected, since it holds a shortest path to each."""
    return induced(g, distances.orderBy("d", "vid").limit(count)).settled()
