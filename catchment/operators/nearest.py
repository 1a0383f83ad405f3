"""Nearest facilities, catchments, and point queries."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .model import Network
from .relax import Graph, settle



def zero() -> Column:
    return F.lit(0).cast("long")


def graph_of(g: Network, **more) -> Graph:
    """Kernel view of a network with its facilities pinned."""
    pinned = g.sites.where("is_facility").select("vid")
    return free_graph(g, pinned=pinned, **more)


def free_graph(g: Network, arcs: DataFrame | None = None, pinned: DataFrame | None = None, **more) -> Graph:
    """Kernel view of a network, or of part of its arcs, without pinned vertices unless given."""
    arcs = g.arcs.select("src", "dst", "w", "saving") if arcs is None else arcs
    return Graph(arcs, pinned, g.scratch, g.block, n_arcs=None if g.n_roads is None else 2 * g.n_roads, **more)


def all_sources(g: Network, *, ties: str = "lowest_id", target: int | None = None, kernel: str = "auto") -> DataFrame:
    """``vid, d, owner`` of every vertex that a facility reaches, by one sweep from all facilities.

    Equal distances go to the lowest facility id, or with ``target_first`` / ``target_last`` to the target before / after all others.
    """
    tie = F.col("vid")
    if ties != "lowest_id":
        tie = F.when(F.col("vid") == target, F.lit(-1 if ties == "target_first" else 1 << 62).cast("long")).otherwise(tie)
    seeds = g.sites.where("is_facility").select(zero().alias("k"), "vid", zero().alias("d"), tie.alias("t"))
    found = settle(graph_of(g), seeds, kernel=kernel)
    owner = F.col("t") if ties == "lowest_id" else F.when(F.col("t").isin(-1, 1 << 62), F.lit(target)).otherwise(F.col("t"))
    return found.select("vid", "d", owner.alias("owner"))


def per_user(g: Network, *, kernel: str = "auto") -> DataFrame:
    """The baseline: one sweep from each user, ended by the facilities around it. Same result for users as ``all_sources``."""
    facilities = g.sites.where("is_facility").select("vid")
    arcs = g.arcs.join(facilities.select(F.col("vid").alias("src")), "src", "left_anti").select("src", "dst", "w", "saving")
    seeds = g.sites.where(~F.col("is_facility")).select(F.col("vid").alias("k"), "vid", zero().alias("d"), zero().alias("t"))
    reached = settle(free_graph(g, arcs), seeds, kernel=kernel, lanes=None)
    best = reached.join(facilities, "vid", "left_semi").groupBy("k").agg(F.min(F.struct("d", F.col("vid").alias("owner"))).alias("m"))
    return best.select(F.col("k").alias("vid"), "m.d", "m.owner")


def catchment(labels: DataFrame, sites: DataFrame, facility: int) -> DataFrame:
    """``vid, d`` of the users of a facility."""
    own = labels.where(F.col("owner") == facility)
    return own.join(sites.where(~F.col("is_facility")).select("vid"), "vid", "left_semi").select("vid", "d")


def size_of(labels: DataFrame, sites: DataFrame, facility: int) -> int:
    own = labels.where(F.col("owner") == facility).join(sites.where(~F.col("is_facility")), "vid")
    return own.agg(F.coalesce(F.sum("demand"), zero())).first()[0]


def utilisation(labels: DataFrame, sites: DataFrame) -> DataFrame:
    """``owner, size``: demand served by every facility, those without users included."""
    users = labels.join(sites.where(~F.col("is_facility")).select("vid", "demand"), "vid")
    sizes = users.groupBy("owner").agg(F.sum("demand").alias("size"))
    return sites.where("is_facility").select(F.col("vid").alias("owner")).join(sizes, "owner", "left").select("owner", F.coalesce("size", zero()).alias("size"))


def underused(labels: DataFrame, sites: DataFrame, k: int) -> DataFrame:
    """The ``k`` facilities of least demand, ties by id."""
    return utilisation(labels, sites).orderBy("size", "owner").limit(k)


def distances_from(g: Network, source: int, *, kernel: str = "auto") -> DataFrame:
    """``vid, d, pmax`` of every vertex reached from ``source``; ``pmax``: the greatest saving on a shortest path to it, -1 where none can be upgraded."""
    seeds = g.sites.where(F.col("vid") == source).select(zero().alias("k"), "vid", zero().alias("d"), F.lit(1).cast("long").alias("t"))
    return settle(free_graph(g), seeds, mode="pmax", kernel=kernel).select("vid", "d", (-F.col("t")).alias("pmax"))


def distance(g: Network, source: int, target: int) -> int | None:
    row = distances_from(g, source).where(F.col("vid") == target).first()
    return row["d"] if row else None


def shortest_path(g: Network, source: int, target: int) -> list[int]:
    """Vertices of a shortest path with the fewest hops, the smallest predecessor at each step; empty if there is none.

    Distance and hops are swept together as one number, so that every step back has fewer hops also along roads of weight zero, and cannot go in a circle.
    The path's own vertices come to the driver, a row a step.
    """
    sites = g.sites.count()  # no shortest path has as many hops
    arcs = g.arcs.select("src", "dst", (F.col("w") * F.lit(sites) + 1).alias("w"), "saving")
    seeds = g.sites.where(F.col("vid") == source).select(zero().alias("k"), "vid", zero().alias("d"), F.lit(1).cast("long").alias("t"))
    found = g.scratch.table(settle(free_graph(g, arcs), seeds, mode="pmax").select("vid", "d"))
    if not found.where(F.col("vid") == target).limit(1).count():
        return []
    tight = arcs.join(found.select(F.col("vid").alias("src"), F.col("d").alias("from")), "src").join(found.select(F.col("vid").alias("dst"), F.col("d").alias("upto")), "dst")
    back = g.scratch.table(tight.where("from + w = upto").groupBy("dst").agg(F.min("src").alias("src")))
    path = [target]
    while path[-1] != source:
        path.append(back.where(F.col("dst") == path[-1]).first()["src"])
    return path[::-1]


def path_steps(g: Network, source: int, target: int) -> DataFrame:
    """``step, vid, d``: the path's vertices and their distances from the source."""
    path = g.spark.createDataFrame(list(enumerate(shortest_path(g, source, target))), "step int, vid long")
    return path.join(distances_from(g, source).select("vid", "d"), "vid").select("step", "vid", "d")


def neighbours(g: Network, vertex: int) -> DataFrame:
    return g.arcs.where(F.col("src") == vertex).select(F.col("dst").alias("vid"), "w", "eid")


def within_hops(g: Network, vertex: int, hops: int) -> DataFrame:
    """``vid, hop`` of the vertices at most ``hops`` roads away."""
    arcs = g.arcs.select("src", "dst", F.lit(1).cast("long").alias("w"), "saving")
    seeds = g.sites.where(F.col("vid") == vertex).select(zero().alias("k"), "vid", zero().alias("d"), F.lit(1).cast("long").alias("t"))
    found = settle(free_graph(g, arcs), seeds, mode="pmax")
    return found.where(F.col("d") <= hops).select("vid", F.col("d").alias("hop"))


def least_reachable(n: int, u: np.ndarray, v: np.ndarray) -> np.ndarray:
    """The smallest vertex reachable from each of ``n``: roads hook roots onto smaller ones, and pointers are halved until nothing changes."""
    top = np.arange(n)
    while len(u):
        a, b = top[u], top[v]
        apart = a != b
        u, v, a, b = u[apart], v[apart], a[apart], b[apart]
        np.minimum.at(top, np.maximum(a, b), np.minimum(a, b))
        while (top[top] != top).any():
            top = top[top]
    return top


def _components_at_once(g: Network) -> DataFrame:
    """The same in one task, which holds three numbers a road, for networks of any diameter."""
    rows = g.sites.select("vid", F.lit(None).cast("long").alias("v")).union(g.roads.select("u", "v"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, ends = [], []
        for batch in batches:
            road = batch.column(1).is_valid()
            ids.append(batch.column(0).filter(pc.invert(road)).to_numpy(zero_copy_only=False).copy())
            ends.append(np.stack([c.filter(road).to_numpy(zero_copy_only=False) for c in batch.columns]).astype(np.int64))
        vid = np.sort(np.concatenate([np.empty(0, np.int64), *ids]))
        u, v = np.searchsorted(vid, np.concatenate([np.empty((2, 0), np.int64), *ends], axis=1))
        found = vid[least_reachable(len(vid), u, v)]
        for at in range(0, len(vid), 1 << 16):
            yield pa.RecordBatch.from_arrays([pa.array(x[at : at + (1 << 16)]) for x in (vid, found)], ["vid", "component"])

    return rows.repartition(1).mapInArrow(run, "vid long, component long")


#: Roads above which a network whose components are asked for is swept as jobs.
AT_ONCE_ROADS = 8_000_000


def components(g: Network) -> DataFrame:
    """``vid, component``: the smallest vertex id that is reachable."""
    if (g.roads.count() if g.n_roads is None else g.n_roads) <= AT_ONCE_ROADS:
        return _components_at_once(g)
    free = free_graph(g, g.arcs.select("src", "dst", zero().alias("w"), "saving"))
    seeds = g.sites.select(zero().alias("k"), "vid", zero().alias("d"), F.col("vid").alias("t"))
    return settle(free, seeds).select("vid", F.col("t").alias("component"))


def largest_component(g: Network) -> Network:
    from .model import induced

    found = g.scratch.table(components(g))
    top = found.groupBy("component").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "component").limit(1)
    return induced(g, found.join(F.broadcast(top), "component"))
