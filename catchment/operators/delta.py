"""Incremental labels after roads get faster: only what changes is touched.

Candidates are evaluated side by side, each under its own key. A candidate starts from its better-served end: that end
proposes its label over the lowered road to the other, and improvements spread from there, capped by the base labels.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .model import Network
from .nearest import graph_of
from .relax import settle


def with_ends(candidates: DataFrame, labels: DataFrame) -> DataFrame:
    """Candidates with the labels of both ends: ``du, ou, dv, ov`` (null where an end is not reached)."""
    a = labels.select(F.col("vid").alias("u"), F.col("d").alias("du"), F.col("owner").alias("ou"))
    b = labels.select(F.col("vid").alias("v"), F.col("d").alias("dv"), F.col("owner").alias("ov"))
    return candidates.join(a, "u", "left").join(b, "v", "left")


def with_donor(candidates: DataFrame, labels: DataFrame) -> DataFrame:
    """Candidates with ``donor, receiver, dd, donor_owner``: the donor is the end with the smaller (d, owner)."""
    ends = with_ends(candidates, labels)
    left = F.col("dv").isNull() | (F.struct("du", "ou") <= F.struct("dv", "ov"))
    left = F.col("du").isNotNull() & left
    pick = lambda a, b: F.when(left, F.col(a)).otherwise(F.col(b))
    out = ends.withColumns({"donor": pick("u", "v"), "receiver": pick("v", "u"), "dd": pick("du", "dv"), "donor_owner": pick("ou", "ov")})
    return out.where("dd is not null").drop("du", "ou", "dv", "ov")


def evaluate(g: Network, labels: DataFrame, candidates: DataFrame, *, kernel: str = "auto") -> DataFrame:
    """``eid, vid, d, owner, old_owner, demand``: the vertices whose label changes if the candidate alone is lowered.

    ``candidates: eid, u, v, w_to``. ``demand`` is 0 for facilities.
    """
    donors = with_donor(candidates, labels).join(g.sites.where("is_facility").select(F.col("vid").alias("receiver")), "receiver", "left_anti")
    seeds = donors.select(F.col("eid").alias("k"), F.col("receiver").alias("vid"), (F.col("dd") + F.col("w_to")).alias("d"), F.col("donor_owner").alias("t"))
    caps = labels.select("vid", "d", F.col("owner").alias("t"))
    return _changed(g, labels, settle(graph_of(g, caps=caps), seeds, kernel=kernel, lanes=None)).withColumnRenamed("k", "eid")


def _changed(g: Network, labels: DataFrame, settled: DataFrame) -> DataFrame:
    users = g.sites.where(~F.col("is_facility")).select("vid", "demand")
    rows = settled.join(users, "vid").join(labels.select("vid", F.col("owner").alias("old_owner")), "vid", "left")
    return rows.select("k", "vid", "d", F.col("t").alias("owner"), "old_owner", "demand")


def evaluate_sets(g: Network, labels: DataFrame, members: DataFrame, *, kernel: str = "auto") -> DataFrame:
    """The same for sets of roads lowered together: ``members: combo, eid``; result keyed by ``combo``."""
    roads = members.join(g.roads.select("eid", "u", "v", "w_to"), "eid")
    ways = F.array(F.struct(F.col("u").alias("src"), F.col("v").alias("dst")), F.struct(F.col("v").alias("src"), F.col("u").alias("dst")))
    overlay = roads.select(F.col("combo").alias("k"), F.explode(ways).alias("way"), F.col("w_to").alias("w")).select("k", "way.src", "way.dst", "w")
    start = overlay.join(labels.select(F.col("vid").alias("src"), "d", "owner"), "src")
    start = start.join(g.sites.where("is_facility").select(F.col("vid").alias("dst")), "dst", "left_anti")
    seeds = start.select("k", F.col("dst").alias("vid"), (F.col("d") + F.col("w")).alias("d"), F.col("owner").alias("t"))
    caps = labels.select("vid", "d", F.col("owner").alias("t"))
    return _changed(g, labels, settle(graph_of(g, caps=caps, overlay=overlay), seeds, kernel=kernel, lanes=None)).withColumnRenamed("k", "combo")


def gains(changed: DataFrame, facility: int, key: str = "eid") -> DataFrame:
    """``key, gain``: the change of the facility's demand, for the candidates that change anything."""
    signed = F.when((F.col("owner") == facility) & ~F.col("old_owner").eqNullSafe(F.lit(facility)), F.col("demand"))
    signed = signed.when((F.col("owner") != facility) & F.col("old_owner").eqNullSafe(F.lit(facility)), -F.col("demand")).otherwise(0)
    return changed.groupBy(key).agg(F.sum(signed).alias("gain"))


def after_decrease(g: Network, labels: DataFrame, eids: list[int]) -> DataFrame:
    """Labels of the whole network after the named roads were lowered, from the old labels and the changes alone."""
    rows = g.spark.createDataFrame([(0, e) for e in eids], "combo long, eid long")
    return merged(labels, evaluate_sets_all(g, labels, rows))


def evaluate_sets_all(g: Network, labels: DataFrame, members: DataFrame) -> DataFrame:
    """Changed labels ``vid, d, owner`` of one set, uncounted vertices included."""
    return evaluate_sets(g, labels, members).select("vid", "d", "owner")


def merged(labels: DataFrame, changed: DataFrame) -> DataFrame:
    """Base labels with the changed ones (``vid, d, owner``) put in."""
    new = changed.select("vid", F.col("d").alias("nd"), F.col("owner").alias("no"))
    both = labels.join(new, "vid", "full")
    return both.select("vid", F.coalesce("nd", "d").alias("d"), F.coalesce("no", "owner").alias("owner"))


#: Facilities that the ablations start from for every candidate, at most.
ABLATION_FACILITIES = 100_000


def from_every_facility(g: Network, candidates: DataFrame) -> DataFrame:
    """Candidates with ``f``, once for each facility: the cost of an ablation, so guarded."""
    listed = g.sites.where("is_facility").agg(F.collect_list("vid").alias("all"))
    if (n := g.sites.where("is_facility").count()) > ABLATION_FACILITIES:
        raise ValueError(f"{n} facilities; ablations take {ABLATION_FACILITIES} at most")
    return candidates.join(F.broadcast(listed), F.lit(True)).select(*candidates.columns, F.explode("all").alias("f"))


def recomputed(g: Network, candidates: DataFrame) -> DataFrame:
    """``eid, vid, d, owner`` of every vertex for every candidate, each by a full sweep: the ablation without incremental labels."""
    ways = F.array(F.struct(F.col("u").alias("src"), F.col("v").alias("dst")), F.struct(F.col("v").alias("src"), F.col("u").alias("dst")))
    overlay = candidates.select(F.col("eid").alias("k"), F.explode(ways).alias("way"), F.col("w_to").alias("w")).select("k", "way.src", "way.dst", "w")
    runs = from_every_facility(g, candidates.select("eid"))
    seeds = runs.select(F.col("eid").alias("k"), F.col("f").alias("vid"), F.lit(0).cast("long").alias("d"), F.col("f").alias("t"))
    found = settle(graph_of(g, overlay=overlay), seeds, lanes=None)
    return found.select(F.col("k").alias("eid"), "vid", "d", F.col("t").alias("owner"))


def sizes_recomputed(g: Network, candidates: DataFrame, facility: int) -> DataFrame:
    """``eid, size`` by full sweeps."""
    users = g.sites.where(~F.col("is_facility")).select("vid", "demand")
    own = recomputed(g, candidates).where(F.col("owner") == facility).join(users, "vid")
    return candidates.select("eid").join(own.groupBy("eid").agg(F.sum("demand").alias("size")), "eid", "left").select("eid", F.coalesce("size", F.lit(0)).cast("long").alias("size"))
