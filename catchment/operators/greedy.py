"""Budgeted growth of a facility's catchment, one road a round.

The variants of the search are settings of one loop: which roads a round inspects and in which order (``inspect``), which are dropped
before (``prune``), and how a road's effect is computed (``update``). All variants choose the same roads while some
road gains, because they compete by (size, edge distance, id) in the same order.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bounds, delta, index, prune
from .model import Network, upgrade
from .nearest import all_sources, distances_from, size_of

PICKS = "run long, round int, eid long, u long, v long, w long, w_to long, edist long, size_before long, size_after long, gain long"
TRACE = "run long, round int, verdict string, edges long"


@dataclass
class Run:
    """What a search did. ``picks`` and ``trace`` are rows of at most budget and budget times the number of verdicts."""

    network: Network
    target: int
    before: DataFrame
    after: DataFrame
    rows: list[tuple] = field(default_factory=list)
    counts: list[tuple] = field(default_factory=list)
    #: Seconds of each round; whether the search went over its limit.
    seconds: list[float] = field(default_factory=list)
    stopped: bool = False
    #: Of each round, if asked for: roads evaluated, dropped and bounded, labels touched, vertices swept.
    costs: list[tuple[int, int, int, int, int]] = field(default_factory=list)

    @property
    def picks(self) -> DataFrame:
        return self.network.spark.createDataFrame(self.rows, PICKS)

    @property
    def trace(self) -> DataFrame:
        return self.network.spark.createDataFrame(self.counts, TRACE)

    @property
    def gain(self) -> int:
        return sum(r[-1] for r in self.rows)

    @property
    def eids(self) -> list[int]:
        return [r[2] for r in self.rows]


def candidates_of(g: Network) -> DataFrame:
    return g.roads.where(F.col("modifiable") & (F.col("w_to") < F.col("w"))).select("eid", "u", "v", "w", "w_to", (F.col("w") - F.col("w_to")).alias("saving"))


def explain_round(g: Network, labels: DataFrame, target: int) -> DataFrame:
    """``eid, edist, ub, size, verdict`` of every modifiable road in a round with both rules: what is known of it, and why it would not be bought."""
    size = size_of(labels, g.sites, target)
    found = bounds.edge_distance(candidates_of(g), distances_from(g, target))
    found = delta.with_ends(found, labels)
    verdict = F.when(prune.unowned(target), "unowned").when(prune.dominated(), "dominated").otherwise("evaluated")
    found = g.scratch.table(found.select("eid", "u", "v", "w", "w_to", "edist", verdict.alias("verdict")))
    kept = found.where("verdict = 'evaluated'")
    gain = delta.gains(delta.evaluate(g, labels, kept), target)
    rows = bounds.upper_bounds(g, labels, target, size, found.select("eid", "edist", "verdict")).join(gain, "eid", "left")
    after = F.when(F.col("verdict") == "evaluated", F.lit(size) + F.coalesce("gain", F.lit(0)))
    return rows.select("eid", "edist", "ub", after.alias("size"), "verdict")


def inspected(g: Network, labels: DataFrame, target: int, inspect: str, rules: tuple[str, ...]) -> tuple[DataFrame, int, list[tuple[str, int]], DataFrame | None]:
    """The round's roads with ``edist`` and ``verdict``, the number of those kept, how many roads each rule dropped, and the paths from the target, if any were swept; the first rule that applies gives the verdict."""
    found = candidates_of(g)
    verdict = F.lit("kept")
    paths = distances_from(g, target) if inspect != "cell" or "dominance" in rules else None
    if "dominance" in rules:
        verdict = F.when(prune.dominated(), "dominated").otherwise(verdict)
    if inspect == "cell":
        found = delta.with_donor(found, labels).withColumn("edist", F.col("dd"))
        if paths is not None:
            found = found.join(paths.select(F.col("vid").alias("donor"), "pmax"), "donor", "left")
        verdict = F.when(prune.no_donor(target), "not donor").otherwise(verdict)
    else:
        found = bounds.edge_distance(found, paths)
    if "ownership" in rules:
        found = delta.with_ends(found, labels)
        verdict = F.when(prune.unowned(target), "unowned").otherwise(verdict)
    found = g.scratch.table(found.select("eid", "u", "v", "w", "w_to", "saving", "edist", verdict.alias("verdict")))
    counts = {r["verdict"]: r["count"] for r in found.groupBy("verdict").count().collect()}
    return found, counts.pop("kept", 0), sorted(counts.items()), paths


def round_costs(g: Network, labels: DataFrame, target: int, size: int, inspect: str, found: DataFrame, paths: DataFrame | None, tried: list[DataFrame], before: int | None) -> tuple[int, int, int, int, int]:
    """Roads evaluated, dropped and bounded, labels touched and vertices swept, as ``search`` counts them: up to the first distance with roads whose bound is no more than the best size at smaller ones.

    ``tried``: ``edist, size, touched`` of the evaluated roads, batch by batch, each of whole distances; ``before``: the best size before the last batch, which did not end the round.
    """
    n_open, end = candidates_of(g).count(), None
    if inspect == "cell":
        found = found.where("verdict = 'kept'")
    if inspect != "all":
        levels = g.scratch.table(bounds.upper_bounds(g, labels, target, size, found.select("edist").distinct()))
        top, level = before, -1
        while True:
            # a best road after the other; each ends the round at a smaller distance
            end = None if top is None else levels.where((F.col("ub") <= top) & (F.col("edist") > level)).agg(F.min("edist")).first()[0]
            more = tried[-1].where(F.lit(True) if top is None else F.col("size") > top)
            more = more if end is None else more.where(F.col("edist") < end)
            best = more.groupBy("edist").agg(F.max("size").alias("size")).orderBy("edist").first()
            if best is None:
                break
            level, top = best["edist"], best["size"]
    ahead = (lambda df: df) if end is None else (lambda df: df.where(F.col("edist") < end))
    n = {r["verdict"]: r["count"] for r in ahead(found).groupBy("verdict").count().collect()}
    evaluated, inspected_ = n.get("kept", 0), sum(n.values())
    dropped = n_open - found.count() if inspect == "cell" else inspected_ - evaluated
    bounded = 0 if end is None else n_open - inspected_ - (dropped if inspect == "cell" else 0)
    touched = sum(ahead(t).agg(F.coalesce(F.sum("touched"), F.lit(0))).first()[0] for t in tried)
    swept = 0 if inspect == "cell" else (paths if end is None else paths.where(F.col("d") <= end)).count()
    return evaluated, dropped, bounded, int(touched), swept


def _sizes(g: Network, labels: DataFrame, batch: DataFrame, target: int, size: int, update: str) -> tuple[DataFrame, DataFrame | None]:
    """``eid, size`` of a batch and, if incremental, its changed labels."""
    if update == "recompute":
        return delta.sizes_recomputed(g, batch, target), None
    if update == "index":
        return index.sizes(g, batch, target), None
    changed = delta.evaluate(g, labels, batch)
    gain = delta.gains(changed, target)
    return batch.select("eid").join(gain, "eid", "left").select("eid", (F.lit(size) + F.coalesce("gain", F.lit(0))).alias("size")), changed


def solve(g: Network, target: int, budget: int = 4, *, inspect: str = "cell", rules: tuple[str, ...] = ("ownership", "dominance"), update: str = "incremental", on_stall: str = "spend", batch: int = 64, growth: int = 2, run: int = 0, limit_s: float = float("inf"), costs: bool = False) -> Run:
    """Lower up to ``budget`` roads so that the target's catchment grows.

    ``inspect``: 'all' roads at once; by 'distance' from the target in batches, until the bound of the next batch is no more
    than the best size; 'cell', the same with distances read from labels of the roads' better-served ends, for roads that
    the target's own cell gives out. A search over ``limit_s`` seconds ends, between two batches, without the round it is in. ``on_stall``: 'spend' buys the best remaining road even if nothing gains, 'stop' ends.
    ``costs``: count what each round costs as ``search`` does, with batches of whole distances.
    A budget of 0, no modifiable road or a facility that is not in the network gives a run without picks.
    """
    labels = g.scratch.table(all_sources(g))
    done, until = Run(g, target, labels, labels), time.time() + limit_s
    size = size_of(labels, g.sites, target)
    for k in range(1, budget + 1):
        began = time.time()
        roads, total, dropped, paths = inspected(g, labels, target, inspect, rules)
        found, tried, before = roads.where("verdict = 'kept'").drop("verdict"), [], None
        best, best_changed, evaluated, last, take = None, None, 0, None, batch
        while evaluated < total:
            if time.time() > until:
                done.stopped, done.after, done.network = True, labels, g
                return done
            part = found if inspect == "all" else found.where("true" if last is None else f"edist > {last[0]} or edist = {last[0]} and eid > {last[1]}").orderBy("edist", "eid").limit(take)
            if costs and inspect != "all":
                part = found.where(F.col("edist").between(-1 if last is None else last[0] + 1, part.agg(F.max("edist")).first()[0]))
            part = part if inspect == "all" else g.scratch.table(part)
            ends = part.agg(F.count("*"), F.min("edist"), F.max(F.struct("edist", "eid"))).first()
            if best is not None and inspect != "all" and bounds.bound_at(g, labels, target, size, ends[1]) <= best["size"]:
                break
            sizes, changed = _sizes(g, labels, part, target, size, update)
            if costs:
                touched = changed.groupBy("eid").agg(F.count("*").alias("touched")) if changed is not None else sizes.select("eid", F.lit(0).alias("touched"))
                tried.append(g.scratch.table(part.select("eid", "edist").join(sizes, "eid").join(touched, "eid", "left").select("edist", "size", F.coalesce("touched", F.lit(0)).alias("touched"))))
                before = best["size"] if best else None
            top = part.join(sizes, "eid").orderBy(F.desc("size"), "edist", "eid").first()
            if best is None or (-top["size"], top["edist"], top["eid"]) < (-best["size"], best["edist"], best["eid"]):
                best, best_changed = top, changed
            evaluated, last, take = evaluated + ends[0], (ends[2][0], ends[2][1]), take * growth
        done.counts += [(run, k, verdict, n) for verdict, n in (*dropped, ("evaluated", evaluated), ("bounded", total - evaluated))]
        if best is None or best["size"] <= size and on_stall == "stop":
            break
        seconds = time.time() - began
        if costs:
            done.costs.append(round_costs(g, labels, target, size, inspect, roads, paths, tried, before))
        began = time.time() - seconds  # what counting takes is not the search's
        done.rows.append((run, k, best["eid"], best["u"], best["v"], best["w"], best["w_to"], best["edist"], size, best["size"], best["size"] - size))
        if best_changed is None:
            best_changed = delta.evaluate(g, labels, found.where(F.col("eid") == best["eid"]))
        winner = best_changed.where(F.col("eid") == best["eid"]).select("vid", "d", "owner")
        labels = g.scratch.table(delta.merged(labels, winner))
        g = upgrade(g, [best["eid"]])
        size = best["size"]
        done.seconds.append(time.time() - began)
    done.after, done.network = labels, g
    return done


#: The methods by name, as settings of ``solve``.
VARIANTS: dict[str, dict] = {
    "exhaustive": {"inspect": "all", "rules": ()},
    "distance": {"inspect": "distance", "rules": ()},
    "rule1": {"inspect": "distance", "rules": ("ownership",)},
    "rules12": {"inspect": "distance", "rules": ("ownership", "dominance")},
    "cell": {"inspect": "cell", "rules": ()},
    "recompute": {"inspect": "distance", "rules": ("ownership", "dominance"), "update": "recompute"},
    "index": {"inspect": "distance", "rules": ("ownership", "dominance"), "update": "index"},
}


def first_edge_all(g: Network, labels: DataFrame) -> DataFrame:
    """``owner, eid, gain``: the best first road of every facility with a gaining one, from one evaluation of all roads."""
    found = candidates_of(g)
    changed = delta.evaluate(g, labels, found)
    # a road helps its donor's owner only, so each road competes for one facility
    won = changed.where(~F.col("old_owner").eqNullSafe(F.col("owner"))).groupBy("owner", "eid").agg(F.sum("demand").alias("gain"))
    near = delta.with_donor(found, labels).select("eid", F.col("dd").alias("edist"))
    best = won.join(near, "eid").where("gain > 0").groupBy("owner").agg(F.min(F.struct((-F.col("gain")).alias("g"), "edist", "eid")).alias("m"))
    return best.select("owner", "m.eid", (-F.col("m.g")).alias("gain"))


def gain_matrix(changed: DataFrame) -> DataFrame:
    """``eid, facility, change``: what each candidate does to every facility it touches."""
    plus = changed.select("eid", F.col("owner").alias("facility"), "demand")
    minus = changed.where("old_owner is not null").select("eid", F.col("old_owner").alias("facility"), (-F.col("demand")).alias("demand"))
    return plus.unionAll(minus).groupBy("eid", "facility").agg(F.sum("demand").alias("change")).where("change <> 0")
