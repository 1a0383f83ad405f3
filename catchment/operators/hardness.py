"""Hardness in data: maximum coverage as an instance of the problem, and witnesses that size is neither monotone nor submodular."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catchment.plans.scratch import Scratch

from . import delta
from .greedy import candidates_of
from .model import Network, make_roads

#: The target, and the offset of an element's private facility.
TARGET, PRIVATE = 8 * 10**9, 5 * 10**9


def from_coverage(sets: DataFrame, scratch: Scratch) -> Network:
    """Sets ``s, e`` as a network: the target is 4 from every set vertex (the only roads to upgrade), a set 1 from its elements, an element 2 from a facility of its own.

    Elements have demand 1, sets 0: so the target's catchment counts the covered elements.
    """
    s, e = sets.select("s").distinct(), sets.select("e").distinct()
    lit = lambda n: F.lit(n).cast("long")
    sites = s.select(F.col("s").alias("vid"), F.lit(False).alias("is_facility"), lit(0).alias("demand"))
    sites = sites.union(e.select("e", F.lit(False), lit(1))).union(e.select(F.col("e") + PRIVATE, F.lit(True), lit(0)))
    sites = sites.union(sites.sparkSession.range(1).select(lit(TARGET), F.lit(True), lit(0)))
    pairs = s.select(lit(TARGET).alias("u"), F.col("s").alias("v"), lit(4).alias("w")).union(sets.select("s", "e", lit(1))).union(e.select("e", F.col("e") + PRIVATE, lit(2)))
    roads = make_roads(pairs, scratch).withColumn("modifiable", (F.col("u") == TARGET) | (F.col("v") == TARGET))
    return Network(sites, roads, scratch)


def coverage_greedy(sets: DataFrame, budget: int) -> list[tuple[int, int]]:
    """(set, elements newly covered) by the classical greedy; ties by set id. One row a round comes to the driver."""
    left, out = sets.distinct(), []
    for _ in range(budget):
        top = left.groupBy("s").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "s").first()
        if top is None:
            break
        out.append((top["s"], top["n"]))
        left = left.join(left.where(F.col("s") == top["s"]).select("e"), "e", "left_anti")
    return out


def shrinking_edges(g: Network, labels: DataFrame, facility: int) -> DataFrame:
    """``eid, gain`` of the roads whose upgrade loses users: size is not monotone."""
    return delta.gains(delta.evaluate(g, labels, candidates_of(g)), facility).where("gain < 0")


def adjacent(g: Network) -> DataFrame:
    """``a, b``: pairs of modifiable roads that share an end, a < b. Rows grow with the squares of the vertices' degrees."""
    ends = g.roads.where("modifiable").select("eid", F.explode(F.array("u", "v")).alias("x"))
    one, two = ends.select(F.col("eid").alias("a"), "x"), ends.select(F.col("eid").alias("b"), "x")
    return one.join(two, "x").where("a < b").select("a", "b").distinct()


def super_additive_pairs(g: Network, labels: DataFrame, facility: int, pairs: DataFrame) -> DataFrame:
    """``a, b, gain_a, gain_b, gain_ab`` of those among the ``pairs`` (``a, b``) that gain more together than apart: size is not submodular."""
    eids = pairs.select(F.col("a").alias("eid")).union(pairs.select("b")).distinct()
    one = delta.gains(delta.evaluate(g, labels, candidates_of(g).join(eids, "eid", "left_semi")), facility)
    single = g.scratch.table(eids.join(one, "eid", "left").select("eid", F.coalesce("gain", F.lit(0)).alias("gain")))
    a, b = single.select(F.col("eid").alias("a"), F.col("gain").alias("gain_a")), single.select(F.col("eid").alias("b"), F.col("gain").alias("gain_b"))
    rows = g.scratch.table(pairs.select("a", "b").join(a, "a").join(b, "b").withColumn("combo", F.xxhash64("a", "b")))
    both = delta.gains(delta.evaluate_sets(g, labels, rows.select("combo", F.explode(F.array("a", "b")).alias("eid"))), facility, "combo")
    joined = rows.join(both, "combo", "left").select("a", "b", "gain_a", "gain_b", F.coalesce("gain", F.lit(0)).alias("gain_ab"))
    return joined.where("gain_ab > gain_a + gain_b")
