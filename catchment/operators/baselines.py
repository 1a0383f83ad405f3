"""Heuristics and exact enumeration to compare with."""

from __future__ import annotations

from math import comb

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import delta
from .model import Network, drawn, upgrade
from .nearest import all_sources, size_of


def heaviest(g: Network, budget: int) -> DataFrame:
    """The modifiable roads of greatest weight, ties by id; the target plays no part."""
    return g.roads.where("modifiable").orderBy(F.desc("w"), "eid").limit(budget)


def random_edges(g: Network, budget: int, seed: int = 0) -> DataFrame:
    """Modifiable roads at random: a floor for comparison."""
    return g.roads.where("modifiable").orderBy(drawn("eid", seed), "eid").limit(budget)


def nearby(g: Network, target: int, budget: int) -> DataFrame:
    """Roads that join the target to its neighbours, then to their neighbours, and so on; in order of (hop, id).

    Each vertex counts with the road of least id that leads to it from the hop before.
    """
    seen = g.spark.createDataFrame([(target, 0)], "vid long, hop int")
    arcs = g.arcs.select("src", "dst", "eid", (F.col("saving") >= 0).alias("modifiable"))
    out, picked = None, 0
    for hop in range(1, 1 << 20):
        front = seen.where(F.col("hop") == hop - 1).select(F.col("vid").alias("src"))
        near = arcs.join(front, "src").join(seen.select(F.col("vid").alias("dst")), "dst", "left_anti").groupBy("dst").agg(F.min(F.struct("eid", "modifiable")).alias("m"))
        seen = g.scratch.table(seen.union(near.select("dst", F.lit(hop))))
        step = near.where("m.modifiable").select(F.col("m.eid").alias("eid"), F.lit(hop).alias("hop")).distinct().orderBy("eid").limit(budget - picked)
        step = g.scratch.table(step)
        out, added = step if out is None else out.union(step), step.count()
        picked += added
        if picked >= budget or not seen.where(F.col("hop") == hop).limit(1).count():
            break
    return g.roads.where("modifiable").join(F.broadcast(out), "eid").orderBy("hop", "eid")


def gain_of(g: Network, target: int, eids: list[int]) -> tuple[int, int]:
    """Catchment size before and after lowering the roads, by two full sweeps."""
    before = size_of(all_sources(g), g.sites, target)
    return before, size_of(all_sources(upgrade(g, eids)), g.sites, target)


def sets_of(g: Network, budget: int, max_sets: int) -> DataFrame:
    """``combo, eid``: members of all sets of up to ``budget`` modifiable roads. Fails beyond ``max_sets`` sets."""
    roads = g.roads.where(F.col("modifiable") & (F.col("w_to") < F.col("w"))).select("eid")
    n = roads.count()
    total = sum(comb(n, k) for k in range(1, budget + 1))
    if total > max_sets:
        raise ValueError(f"{total} sets of up to {budget} of {n} roads; the limit is {max_sets}")
    now = roads.select(F.array("eid").alias("members"))
    every = now
    for _ in range(budget - 1):
        now = now.join(roads, F.element_at("members", -1) < F.col("eid")).select(F.concat("members", F.array("eid")).alias("members"))
        every = every.union(now)
    # the set itself is its name: a hash of its members in order
    return every.select(F.xxhash64("members").alias("combo"), "members")


def enumerate_best(g: Network, labels: DataFrame, target: int, budget: int, *, max_sets: int = 200_000) -> DataFrame:
    """``b, size, members``: the best set of at most b roads for each b up to the budget; ties by fewer, then smaller ids."""
    size = size_of(labels, g.sites, target)
    sets = g.scratch.table(sets_of(g, budget, max_sets))
    changed = delta.evaluate_sets(g, labels, sets.select("combo", F.explode("members").alias("eid")))
    gain = delta.gains(changed, target, "combo")
    scored = sets.join(gain, "combo", "left").select("members", (F.lit(size) + F.coalesce("gain", F.lit(0))).alias("size"))
    empty = g.spark.createDataFrame([([], size)], "members array<long>, size long")
    scored = g.scratch.table(scored.unionByName(empty))
    bs = g.spark.range(1, budget + 1).withColumnRenamed("id", "b")
    fits = scored.join(F.broadcast(bs), F.size("members") <= F.col("b"))
    best = fits.groupBy("b").agg(F.min(F.struct((-F.col("size")).alias("s"), F.size("members").alias("n"), "members")).alias("m"))
    return best.select("b", (-F.col("m.s")).alias("size"), "m.members")
