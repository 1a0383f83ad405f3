"""Registered queries of the catchment engine and their DuckDB oracles.

Networks and base labels are built once a session and scale directory and kept as written tables.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from catchment.functions import metrics, udfs
from catchment.operators import baselines, bounds, delta, greedy, hardness, index, model, nearest, prune, search
from catchment.operators.model import Network
from catchment.operators.relax import settle
from catchment.plans import experiments, relational
from catchment.plans import oracles as sql
from catchment.sources import files, networks
from catchment.streaming import drops

T = sql.TARGET
_sessions: dict[tuple[str, str, str], object] = {}
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def kept(spark: SparkSession, sf_dir: str, name: str, make: Callable[[], object]):
    """What ``make`` returns, once for each application, directory and name."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _sessions:
        _sessions[key] = make()
    return _sessions[key]


def forget() -> None:
    """Build everything anew from now on."""
    _sessions.clear()


def net(spark: SparkSession, sf_dir: str, name: str = "corridor") -> Network:
    return kept(spark, sf_dir, name, lambda: networks.NETWORKS[name](spark, sf_dir))


def labels(spark: SparkSession, sf_dir: str, name: str = "corridor") -> DataFrame:
    g = net(spark, sf_dir, name)
    return kept(spark, sf_dir, f"labels of {name}", lambda: g.scratch.table(nearest.all_sources(g)))


def local(spark: SparkSession, sf_dir: str) -> Network:
    """The corridor where only roads that touch the target's nation can be upgraded: an example of a modifiable subset, used by no other query."""
    g = net(spark, sf_dir)
    nation = F.broadcast(g.block.where(F.col("vid") == T).select("block"))
    inside = g.block.join(nation, "block").select("vid")
    marked = g.roads.join(inside.withColumn("a", F.lit(True)), F.col("u") == inside["vid"], "left").drop("vid")
    marked = marked.join(inside.withColumn("b", F.lit(True)), F.col("v") == inside["vid"], "left").drop("vid")
    near = F.coalesce(F.col("a"), F.col("b"), F.lit(False))
    return kept(spark, sf_dir, "local corridor", lambda: g.with_roads(g.scratch.table(marked.withColumn("modifiable", near).drop("a", "b"))))


def query(oracle: str | None = None):
    def add(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[f.__name__] = f
        if oracle:
            ORACLES[f.__name__] = oracle
        return f

    return add


CORRIDOR = (sql.corridor(), sql.arcs(), sql.labels())
ALL = (*CORRIDOR, sql.CANDS)
NATION = f"""near_nation AS (SELECT nation FROM pos WHERE vid = {T}),
cands AS (SELECT eid, u, v, w FROM roads WHERE u IN (SELECT vid FROM pos WHERE nation IN (SELECT nation FROM near_nation)) OR v IN (SELECT vid FROM pos WHERE nation IN (SELECT nation FROM near_nation)))"""

# Networks


@query(sql.query("SELECT * FROM sites", sql.corridor()))
def corridor_sites(spark: SparkSession, sf_dir: str) -> DataFrame:
    return net(spark, sf_dir).sites


def _network_query(name: str) -> None:
    oracle = None if name == "similarity" else sql.query("SELECT eid, u, v, w FROM roads", getattr(sql, name)())

    @query(oracle)
    def roads(spark: SparkSession, sf_dir: str) -> DataFrame:
        return net(spark, sf_dir, name).roads.select("eid", "u", "v", "w")

    QUERIES[f"{name}_roads"] = QUERIES.pop("roads")
    if oracle:
        ORACLES[f"{name}_roads"] = ORACLES.pop("roads")


for _name in ("corridor", "freight", "trade", "walk", "similarity", "coverage"):
    _network_query(_name)


@query(sql.query("SELECT src AS vid, count(*) AS degree, min(w) AS least FROM arcs GROUP BY src", sql.corridor(), sql.arcs()))
def arcs_degree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return net(spark, sf_dir).arcs.groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("degree"), F.min("w").alias("least"))


@query(sql.query("SELECT degree, count(*) AS vertices FROM (SELECT src, count(*) AS degree FROM arcs GROUP BY src) GROUP BY degree", sql.freight(), sql.arcs()))
def degree_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    degree = net(spark, sf_dir, "freight").arcs.groupBy("src").agg(F.count("*").alias("degree"))
    return degree.groupBy("degree").agg(F.count("*").alias("vertices"))


# Sweeps


@query(sql.query("SELECT * FROM labels", *CORRIDOR))
def nearest_corridor(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest.all_sources(net(spark, sf_dir))


@query(sql.query("SELECT * FROM labels", sql.freight(), sql.arcs(), sql.labels()))
def nearest_freight(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest.all_sources(net(spark, sf_dir, "freight"))


@query(sql.query("SELECT * FROM labels", sql.trade(), sql.arcs(), sql.labels()))
def nearest_trade_ties(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest.all_sources(net(spark, sf_dir, "trade"))


@query(sql.query("SELECT * FROM labels", sql.trade(), sql.arcs(), sql.labels()))
def nearest_trade_waves(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest.all_sources(net(spark, sf_dir, "trade"), kernel="waves")


@query(sql.query("SELECT labels.* FROM labels JOIN sites USING (vid) WHERE NOT is_facility", *CORRIDOR))
def nearest_per_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest.per_user(net(spark, sf_dir))


@query(sql.query("SELECT * FROM labels", *CORRIDOR))
def nearest_in_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The sweep over nation blocks, each divided to hold 2,000 arcs at most: several supersteps."""
    g = net(spark, sf_dir)
    seeds = g.sites.where("is_facility").select(nearest.zero().alias("k"), "vid", nearest.zero().alias("d"), F.col("vid").alias("t"))
    return settle(nearest.graph_of(g), seeds, kernel="blocks", block_arcs=2000).select("vid", "d", F.col("t").alias("owner"))


@query(sql.query(f"SELECT vid, d FROM labels JOIN sites USING (vid) WHERE owner = {T} AND NOT is_facility", *CORRIDOR))
def catchment_of_target(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest.catchment(labels(spark, sf_dir), net(spark, sf_dir).sites, T)


_UTILISATION = "SELECT f.vid AS owner, CAST(count(u.vid) AS BIGINT) AS size FROM sites f LEFT JOIN (SELECT l.vid, l.owner FROM labels l JOIN sites s USING (vid) WHERE NOT s.is_facility) u ON u.owner = f.vid WHERE f.is_facility GROUP BY f.vid"


@query(sql.query(_UTILISATION, *CORRIDOR))
def utilisation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest.utilisation(labels(spark, sf_dir), net(spark, sf_dir).sites)


@query(sql.query(f"{_UTILISATION} ORDER BY size, owner LIMIT 10", *CORRIDOR))
def underused_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest.underused(labels(spark, sf_dir), net(spark, sf_dir).sites, 10)


@query(sql.query("SELECT vid, d FROM tdist", sql.corridor(), sql.arcs(), sql.distances()))
def target_distance(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest.distances_from(net(spark, sf_dir), T).select("vid", "d")


@query(sql.query("SELECT (SELECT d FROM tdist WHERE vid = 1000000003) AS length, 1000000003 AS first, 2000000001 AS last, true AS tight", sql.corridor(), sql.arcs(), sql.distances()))
def path_explain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A shortest path, shown by its ends, the sum of its roads' weights, which must be the distance, and whether every step is a road that is tight."""
    g = net(spark, sf_dir)
    steps = nearest.path_steps(g, 1000000003, T).selectExpr("step", "vid as dst", "d", "lag(vid) over (order by step) as src", "lag(d) over (order by step) as before")
    ends = steps.agg(F.min_by("dst", "step").alias("first"), F.max_by("dst", "step").alias("last"), F.count("src").alias("n"))
    roads = g.arcs.join(F.broadcast(steps.where("src is not null")), ["src", "dst"]).agg(F.sum("w").alias("length"), F.count("*").alias("m"), F.bool_and(F.col("before") + F.col("w") == F.col("d")).alias("tight"))
    return ends.join(roads, ends["n"] == roads["m"]).select("length", "first", "last", "tight")


@query(sql.query("SELECT vid, component FROM comp", sql.trade(), sql.arcs(), """comp(vid, component) USING KEY (vid) AS (SELECT vid, vid FROM sites
  UNION SELECT a.dst, min(t.component) FROM comp t JOIN arcs a ON a.src = t.vid JOIN recurring.comp r ON r.vid = a.dst WHERE t.component < r.component GROUP BY a.dst)"""))  # fmt: skip
def components(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest.components(net(spark, sf_dir, "trade"))


@query(sql.query("SELECT vid, min(hop) AS hop FROM walkers GROUP BY vid", sql.corridor(), sql.arcs(), f"walkers(vid, hop) AS (SELECT {T}, CAST(0 AS BIGINT) UNION SELECT a.dst, w.hop + 1 FROM walkers w JOIN arcs a ON a.src = w.vid WHERE w.hop < 4)"))
def khop_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest.within_hops(net(spark, sf_dir), T, 4)


@query(sql.query(f"SELECT dst AS vid, w, eid FROM arcs WHERE src = {T}", sql.corridor(), sql.arcs()))
def neighbours_of_target(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest.neighbours(net(spark, sf_dir), T)


# Upgrade forms

_TOP3 = "SELECT eid FROM roads ORDER BY w DESC, eid LIMIT 3"


def _top3(g: Network) -> list[int]:
    return [r["eid"] for r in baselines.heaviest(g, 3).select("eid").collect()]


@query(sql.query("SELECT * FROM l2", sql.corridor(), sql.arcs(f"(SELECT eid, u, v, CASE WHEN eid IN ({_TOP3}) THEN 0 ELSE w END AS w FROM roads)"), sql.labels("l2")))
def upgrade_zero(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = net(spark, sf_dir)
    return nearest.all_sources(model.upgrade(g, _top3(g)))


@query(sql.query("SELECT * FROM l2", sql.corridor(), sql.arcs(f"(SELECT eid, u, v, CASE WHEN eid IN ({_TOP3}) THEN 0 ELSE w END AS w FROM roads)"), sql.labels("l2")))
def incremental_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same from the old labels and the changes alone."""
    g = net(spark, sf_dir)
    return delta.after_decrease(g, labels(spark, sf_dir), _top3(g))


@query(sql.query("SELECT * FROM l2", sql.corridor(), sql.arcs(f"(SELECT eid, u, v, CASE WHEN eid IN ({_TOP3}) THEN w // 4 ELSE w END AS w FROM roads)"), sql.labels("l2")))
def upgrade_fraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = model.with_fraction(net(spark, sf_dir), 0.25)
    return nearest.all_sources(model.upgrade(g, _top3(g)))


@query(ORACLES["upgrade_fraction"])
def zero_form_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same through the form whose upgrades lower to zero; its extra vertices are left out."""
    g = net(spark, sf_dir)
    z = model.to_zero_form(model.with_fraction(g, 0.25))
    return nearest.all_sources(model.upgrade(z, _top3(g))).join(g.sites.select("vid"), "vid", "left_semi")


@query(sql.query("SELECT eid, u, v, w FROM cands", sql.corridor(), NATION))
def modifiable_subset(spark: SparkSession, sf_dir: str) -> DataFrame:
    return local(spark, sf_dir).roads.where("modifiable").select("eid", "u", "v", "w")


# One round

_ENDS = "SELECT c.eid, least(a.d, b.d) AS edist FROM cands c JOIN tdist a ON a.vid = c.u JOIN tdist b ON b.vid = c.v"


def _with_distance(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = net(spark, sf_dir)
    return bounds.edge_distance(greedy.candidates_of(g), nearest.distances_from(g, T))


@query(sql.query(_ENDS, *ALL, sql.distances()))
def edge_distance(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _with_distance(spark, sf_dir).select("eid", "edist")


_BOUNDS = f"""SELECT e.eid, e.edist, CAST((SELECT count(*) FROM labels l JOIN sites s USING (vid) WHERE NOT s.is_facility AND
  (l.owner = {T} OR l.d > e.edist OR l.d = e.edist AND l.owner > {T})) AS BIGINT) AS ub FROM ({_ENDS}) e"""


@query(sql.query(_BOUNDS, *ALL, sql.distances()))
def upper_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    g, found = net(spark, sf_dir), labels(spark, sf_dir)
    size = nearest.size_of(found, g.sites, T)
    return bounds.upper_bounds(g, found, T, size, _with_distance(spark, sf_dir).select("eid", "edist"))


@query(sql.query(f"SELECT l.vid FROM labels l JOIN sites s USING (vid) WHERE NOT s.is_facility AND (l.owner = {T} OR l.d > 50000 OR l.d = 50000 AND l.owner > {T})", *CORRIDOR))
def switch_superset(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bounds.superset(net(spark, sf_dir), labels(spark, sf_dir), T, 50_000)


@query(sql.query(f"SELECT c.eid FROM roads c JOIN labels a ON a.vid = c.u JOIN labels b ON b.vid = c.v WHERE a.owner = {T} OR b.owner = {T}", *CORRIDOR))
def rule_ownership(spark: SparkSession, sf_dir: str) -> DataFrame:
    return prune.ownership(greedy.candidates_of(net(spark, sf_dir)), labels(spark, sf_dir), T).select("eid")


# the heaviest road on any shortest path to the near end, swept along with the distance
_PATHS = f"""best(vid, c) USING KEY (vid) AS (SELECT CAST({T} AS BIGINT), CAST(1000000000 AS BIGINT)
  UNION SELECT a.dst, min((t.c // 10000000000 + a.w) * 10000000000 + 1000000000 - greatest(1000000000 - t.c % 10000000000, a.w)) FROM best t JOIN arcs a ON a.src = t.vid LEFT JOIN recurring.best r ON r.vid = a.dst
    WHERE r.c IS NULL OR (t.c // 10000000000 + a.w) * 10000000000 + 1000000000 - greatest(1000000000 - t.c % 10000000000, a.w) < r.c GROUP BY a.dst)"""


@query(sql.query("SELECT eid FROM roads JOIN best x ON x.vid = u JOIN best y ON y.vid = v WHERE 1000000000 - least(x.c, y.c) % 10000000000 < w", sql.corridor(), sql.arcs(), _PATHS))
def rule_dominance(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = net(spark, sf_dir)
    return prune.dominance(bounds.edge_distance(greedy.candidates_of(g), nearest.distances_from(g, T))).select("eid")


@query(sql.query(f"SELECT eid FROM roads JOIN labels a ON a.vid = u JOIN labels b ON b.vid = v WHERE least(a.d * {sql.K} + a.owner, b.d * {sql.K} + b.owner) % {sql.K} = {T}", *CORRIDOR))
def rule_donor(spark: SparkSession, sf_dir: str) -> DataFrame:
    return prune.donor(greedy.candidates_of(net(spark, sf_dir)), labels(spark, sf_dir), T).select("eid")


_KEYED = (*ALL, sql.changed_labels("lab"))
_MOVES = f"SELECT t.k AS eid, t.vid, t.c // {sql.K} AS d, t.c % {sql.K} AS owner, l.owner AS old_owner FROM lab t JOIN labels l USING (vid) JOIN sites s USING (vid) WHERE NOT s.is_facility"


def _moves(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = net(spark, sf_dir)
    return g.scratch.table(delta.evaluate(g, labels(spark, sf_dir), greedy.candidates_of(g)))


@query(sql.query(_MOVES, *_KEYED))
def affected_region(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _moves(spark, sf_dir).select("eid", "vid", "d", "owner", "old_owner")


_SIZES = f"SELECT c.eid, CAST((SELECT count(*) FROM labels JOIN sites USING (vid) WHERE owner = {T} AND NOT is_facility) + coalesce(t.gain, 0) AS BIGINT) AS size FROM cands c LEFT JOIN (SELECT eid, sum(CAST(owner = {T} AS INT) - CAST(old_owner = {T} AS INT)) AS gain FROM ({_MOVES}) GROUP BY eid) t USING (eid)"
#: Every road's size by a sweep from scratch: shares nothing with the way of the operators.
_SIZES_SWEPT = f"SELECT c.eid, CAST(count(t.vid) AS BIGINT) AS size FROM cands c LEFT JOIN (SELECT k, vid FROM lab JOIN sites USING (vid) WHERE NOT is_facility AND c % {sql.K} = {T}) t ON t.k = c.eid GROUP BY c.eid"


@query(sql.query(_SIZES, *_KEYED))
def edge_sizes_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    g, found = net(spark, sf_dir), labels(spark, sf_dir)
    size = nearest.size_of(found, g.sites, T)
    gain = delta.gains(_moves(spark, sf_dir), T)
    return greedy.candidates_of(g).select("eid").join(gain, "eid", "left").select("eid", (F.lit(size) + F.coalesce("gain", F.lit(0))).alias("size"))


@query(sql.query(_SIZES_SWEPT, *ALL, sql.keyed_labels("lab", "cands")))
def edge_sizes_recomputed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same by a full sweep for every road."""
    g = net(spark, sf_dir)
    return search.sizes_swept(g, T) if search.fits(g) else delta.sizes_recomputed(g, greedy.candidates_of(g), T)


_MATRIX = f"""SELECT eid, facility, CAST(sum(n) AS BIGINT) AS change FROM (SELECT eid, owner AS facility, 1 AS n FROM ({_MOVES}) UNION ALL SELECT eid, old_owner, -1 FROM ({_MOVES})) GROUP BY eid, facility HAVING sum(n) <> 0"""


@query(sql.query(_MATRIX, *_KEYED))
def gain_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return greedy.gain_matrix(_moves(spark, sf_dir))


@query(sql.query(f"SELECT eid, change AS gain FROM ({_MATRIX}) WHERE change < 0 AND facility = {T}", *_KEYED))
def shrinking_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hardness.shrinking_edges(net(spark, sf_dir), labels(spark, sf_dir), T)


@query(sql.query(f"SELECT facility, CAST(max(-change) AS BIGINT) AS loss, count(*) AS roads FROM ({_MATRIX}) WHERE change < 0 GROUP BY facility", *_KEYED))
def edge_losses(spark: SparkSession, sf_dir: str) -> DataFrame:
    lost = greedy.gain_matrix(_moves(spark, sf_dir)).where("change < 0")
    return lost.groupBy("facility").agg(F.max(-F.col("change")).alias("loss"), F.count("*").alias("roads"))


@query(
    sql.query(
        f"SELECT owner, arg_min(eid, (edist, eid)) AS eid, gain FROM (SELECT m.facility AS owner, m.eid, m.change AS gain, max(m.change) OVER (PARTITION BY m.facility) AS top, least(a.d, b.d) AS edist "
        f"FROM ({_MATRIX}) m JOIN cands c USING (eid) JOIN labels a ON a.vid = c.u JOIN labels b ON b.vid = c.v WHERE m.change > 0) WHERE gain = top GROUP BY owner, gain",
        *_KEYED,
    )
)
def first_edge_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    return greedy.first_edge_all(net(spark, sf_dir), labels(spark, sf_dir))


@query()
def super_additive_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Among all pairs of roads that share an end."""
    g = net(spark, sf_dir)
    return hardness.super_additive_pairs(g, labels(spark, sf_dir), T, hardness.adjacent(g))


# Greedy

_PICKED = ("round", "eid", "u", "v", "w", "edist", "size_before", "size_after", "gain")


def _picked(spark: SparkSession, sf_dir: str, runs: list[tuple[int, str, int, int]]) -> DataFrame:
    """Rounds of searches over the corridor with all roads modifiable."""
    g = net(spark, sf_dir)
    return experiments.compare_runs(g, runs).where("round > 0 and finished")


def _greedy_query(variant: str, budget: int) -> None:
    @query(sql.greedy(budget))
    def picks(spark: SparkSession, sf_dir: str) -> DataFrame:
        return _picked(spark, sf_dir, [(0, variant, T, budget)]).select(*_PICKED)

    QUERIES[f"greedy_{variant}"], ORACLES[f"greedy_{variant}"] = QUERIES.pop("picks"), ORACLES.pop("picks")


for _variant, _budget in {"exhaustive": 4, "distance": 4, "rule1": 4, "rules12": 4, "cell": 4, "recompute": 4, "index": 1}.items():
    _greedy_query(_variant, _budget)


@query(sql.greedy(2))
def greedy_as_jobs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The search for networks of any size: each step of it is a job over the network."""
    return greedy.solve(net(spark, sf_dir), T, 2, batch=8, **greedy.VARIANTS["distance"]).picks.select(*_PICKED)


@query()
def greedy_trace_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Roads evaluated, dropped by a rule and left by the bound, by variant and round."""
    rows = _picked(spark, sf_dir, [(0, v, T, 4) for v in ("exhaustive", "distance", "rule1", "rules12", "cell")])
    return rows.select("method", "round", "eid", "evaluated", "dropped", "bounded", "touched", "swept")


@query(sql.greedy_of_targets(2, 3))
def greedy_multi_target(spark: SparkSession, sf_dir: str) -> DataFrame:
    drawn = model.draw_targets(net(spark, sf_dir), 3)
    return _picked(spark, sf_dir, [(i, "rules12", t, 2) for i, t in enumerate(drawn)]).select("run", "target", *_PICKED)


@query(f"SELECT round AS budget, CAST(sum(gain) OVER (ORDER BY round) AS BIGINT) AS gain FROM ({sql.greedy(4)})")
def greedy_budget_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Greedy picks for a budget begin those for a greater one, so one run answers all budgets."""
    return metrics.budget_curve(_picked(spark, sf_dir, [(0, "rules12", T, 4)])).select("budget", "gain")


@query(f"SELECT run, target, CAST(sum(CASE WHEN round <= 1 THEN gain END) AS BIGINT) AS b1, CAST(sum(CASE WHEN round <= 2 THEN gain END) AS BIGINT) AS b2 FROM ({sql.greedy_of_targets(2, 3)}) GROUP BY run, target")
def gain_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Gain by target (rows) and budget (columns)."""
    drawn = model.draw_targets(net(spark, sf_dir), 3)
    curve = metrics.by_budget(_picked(spark, sf_dir, [(i, "rules12", t, 2) for i, t in enumerate(drawn)]), [1, 2])
    return curve.groupBy("run", "target").pivot("budget", [1, 2]).agg(F.sum("gain")).withColumnsRenamed({"1": "b1", "2": "b2"})


_RUNNING = "SELECT round, eid, gain, CAST(sum(gain) OVER (ORDER BY round) AS BIGINT) AS total, nth_value(eid, 2) OVER (ORDER BY round ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second, round(percent_rank() OVER (ORDER BY gain), 6) AS place FROM "


@query(f"{_RUNNING} ({sql.greedy(4)})")
def running_gain(spark: SparkSession, sf_dir: str) -> DataFrame:
    _picked(spark, sf_dir, [(0, "rules12", T, 4)]).createOrReplaceTempView("c_picks")
    return spark.sql(f"{_RUNNING} c_picks")


# Baselines


@query(sql.query("SELECT eid, u, v, w FROM roads ORDER BY w DESC, eid LIMIT 4", sql.corridor()))
def heaviest_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.heaviest(net(spark, sf_dir), 4).select("eid", "u", "v", "w")


@query(
    sql.query(
        "SELECT hop, eid FROM (SELECT h.vid, h.hop, min(a.eid) AS eid FROM hops h JOIN arcs a ON a.dst = h.vid JOIN hops p ON p.vid = a.src AND p.hop = h.hop - 1 GROUP BY h.vid, h.hop) ORDER BY hop, eid LIMIT 8",
        sql.corridor(), sql.arcs(),
        f"walkers(vid, hop) AS (SELECT {T}, CAST(0 AS BIGINT) UNION SELECT a.dst, w.hop + 1 FROM walkers w JOIN arcs a ON a.src = w.vid WHERE w.hop < 5)",
        "hops AS (SELECT vid, CAST(min(hop) AS INTEGER) AS hop FROM walkers GROUP BY vid)",
    )
)
def nearby_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.nearby(net(spark, sf_dir), T, 8).select("hop", "eid")


@query(sql.query("SELECT eid, w FROM roads ORDER BY md5('0:' || eid), eid LIMIT 4", sql.corridor()))
def random_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.random_edges(net(spark, sf_dir), 4).select("eid", "w")


_SAMPLE = (
    sql.corridor(), sql.arcs(), sql.distances("sdist", source=sql.target(0)),
    "ssites AS (SELECT s.* FROM sites s JOIN (SELECT vid FROM sdist ORDER BY d, vid LIMIT 100) USING (vid))",
    "sroads AS (SELECT * FROM roads WHERE u IN (SELECT vid FROM ssites) AND v IN (SELECT vid FROM ssites))", sql.arcs("sroads", "sarcs"),
    "sets AS (SELECT row_number() OVER (ORDER BY a, b) AS k, a, b FROM (SELECT eid AS a, CAST(NULL AS BIGINT) AS b FROM sroads UNION ALL SELECT x.eid, y.eid FROM sroads x JOIN sroads y ON x.eid < y.eid UNION ALL SELECT NULL, NULL))",
    f"""slab(k, vid, c) USING KEY (k, vid) AS (SELECT e.k, s.vid, s.vid FROM sets e, ssites s WHERE s.is_facility
  UNION SELECT t.k, x.dst, min(t.c + CASE WHEN x.eid IN (e.a, coalesce(e.b, e.a)) THEN 0 ELSE x.w END * {sql.K}) FROM slab t JOIN sets e USING (k) JOIN sarcs x ON x.src = t.vid LEFT JOIN recurring.slab r ON r.k = t.k AND r.vid = x.dst
    WHERE (r.c IS NULL OR t.c + CASE WHEN x.eid IN (e.a, coalesce(e.b, e.a)) THEN 0 ELSE x.w END * {sql.K} < r.c) AND x.dst NOT IN (SELECT vid FROM ssites WHERE is_facility) GROUP BY t.k, x.dst)""",
    f"scored AS (SELECT e.k, e.a, e.b, CASE WHEN a IS NULL THEN 0 WHEN b IS NULL THEN 1 ELSE 2 END AS n, coalesce(z.size, 0) AS size FROM sets e LEFT JOIN (SELECT k, count(*) AS size FROM slab JOIN ssites USING (vid) WHERE NOT is_facility AND c % {sql.K} = {sql.target(0)} GROUP BY k) z USING (k))",
)


@query(sql.query("SELECT m AS b, size, concat_ws(',', a, b) AS members FROM (SELECT m, scored.*, row_number() OVER (PARTITION BY m ORDER BY size DESC, n, a, b) AS place FROM scored, (SELECT unnest([1, 2]) AS m) WHERE n <= m) WHERE place = 1", *_SAMPLE))
def exact_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The best set of at most one and two roads of the sample, over all sets."""
    g = net(spark, sf_dir, "sample")
    best = baselines.enumerate_best(g, labels(spark, sf_dir, "sample"), model.draw_targets(g, 1)[0], 2)
    return best.select("b", "size", F.concat_ws(",", "members").alias("members"))


@query(sql.query("SELECT l.vid, l.d, l.owner FROM labels l", *CORRIDOR))
def index_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    return index.nearest(index.build(net(spark, sf_dir)))


@query(sql.query("SELECT s, count(*) AS covered FROM members GROUP BY s ORDER BY covered DESC, s LIMIT 1", sql.coverage()))
def coverage_greedy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first round of the search on the hardness gadget picks the set that covers most."""
    rows = experiments.compare(net(spark, sf_dir, "coverage"), [hardness.TARGET], 1, ("distance",)).where("round > 0")
    return rows.select(F.least("u", "v").alias("s"), F.col("gain").alias("covered"))


@query(
    sql.query(
        f"SELECT b.eid, CAST(b.edist AS BIGINT) AS edist, b.ub, CASE WHEN v.verdict = 'evaluated' THEN z.size END AS size, v.verdict FROM ({_BOUNDS}) b JOIN ({_SIZES}) z USING (eid) JOIN "
        f"(SELECT c.eid, CASE WHEN a.owner <> {T} AND e.owner <> {T} THEN 'unowned' WHEN 1000000000 - least(x.c, y.c) % 10000000000 >= c.w THEN 'dominated' ELSE 'evaluated' END AS verdict "
        "FROM cands c JOIN labels a ON a.vid = c.u JOIN labels e ON e.vid = c.v JOIN best x ON x.vid = c.u JOIN best y ON y.vid = c.v) v USING (eid)",
        *_KEYED, sql.distances(), _PATHS,
    )
)
def explain_round(spark: SparkSession, sf_dir: str) -> DataFrame:
    return greedy.explain_round(net(spark, sf_dir), labels(spark, sf_dir), T)


def _file_query(kind: str) -> None:
    @query(sql.query("SELECT eid, u, v, w FROM roads", sql.corridor()))
    def file(spark: SparkSession, sf_dir: str) -> DataFrame:
        return files.round_trip(net(spark, sf_dir), kind)

    QUERIES[f"road_file_{kind}"], ORACLES[f"road_file_{kind}"] = QUERIES.pop("file"), ORACLES.pop("file")


for _kind in ("text", "csv", "json", "parquet", "roadfile"):
    _file_query(_kind)

# Measures


_NEAR2 = "SELECT eid FROM (SELECT h.vid, h.hop, min(a.eid) AS eid FROM hops h JOIN arcs a ON a.dst = h.vid JOIN hops p ON p.vid = a.src AND p.hop = h.hop - 1 GROUP BY h.vid, h.hop) ORDER BY hop, eid LIMIT 2"
_HOPS = (
    f"walkers(vid, hop) AS (SELECT {T}, CAST(0 AS BIGINT) UNION SELECT a.dst, w.hop + 1 FROM walkers w JOIN arcs a ON a.src = w.vid WHERE w.hop < 5)",
    "hops AS (SELECT vid, CAST(min(hop) AS INTEGER) AS hop FROM walkers GROUP BY vid)",
)


def _with_lowered(name: str, chosen: str) -> tuple[str, ...]:
    return sql.arcs(f"(SELECT eid, u, v, CASE WHEN eid IN ({chosen}) THEN 0 ELSE w END AS w FROM roads)", f"arcs_{name}"), sql.labels(f"l_{name}", f"arcs_{name}")


_HEURISTICS = {"heaviest": "SELECT eid FROM roads ORDER BY w DESC, eid LIMIT 2", "nearby": _NEAR2, "random": "SELECT eid FROM roads ORDER BY md5('0:' || eid), eid LIMIT 2"}
_OWN = f"(SELECT count(*) FROM %s JOIN sites USING (vid) WHERE owner = {T} AND NOT is_facility)"


@query(
    sql.query(
        " UNION ALL ".join([f"SELECT '{m}' AS method, 2 AS budget, CAST({_OWN % f'l_{m}'} - {_OWN % 'labels'} AS BIGINT) AS gain" for m in _HEURISTICS]) + " UNION ALL SELECT 'rules12', 2, CAST((SELECT size FROM pick_2) - (SELECT size FROM size_0) AS BIGINT)",
        *ALL, *_HOPS, *(x for m, c in _HEURISTICS.items() for x in _with_lowered(m, c)), sql.rounds(2),
    )
)
def gain_by_method(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _picked(spark, sf_dir, [(0, m, T, 2) for m in (*_HEURISTICS, "rules12")])
    return metrics.by_budget(rows, [2]).select("method", "budget", "gain")


@query(sql.query(f"SELECT facility, change FROM ({_MATRIX}) WHERE eid = (SELECT eid FROM pick_1) AND facility <> {T}", *_KEYED, sql.rounds(1)))
def relief_by_facility(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.relief(greedy.solve(net(spark, sf_dir), T, 1))


@query(sql.query(f"SELECT b.eid, CAST(b.ub - z.size AS BIGINT) AS slack FROM ({_BOUNDS}) b JOIN ({_SIZES}) z USING (eid)", *_KEYED, sql.distances()))
def bound_tightness(spark: SparkSession, sf_dir: str) -> DataFrame:
    b, z = QUERIES["upper_bounds"](spark, sf_dir), QUERIES["edge_sizes_all"](spark, sf_dir)
    return b.join(z, "eid").select("eid", (F.col("ub") - F.col("size")).alias("slack"))


@query()
def speedup_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _picked(spark, sf_dir, [(0, m, T, 4) for m in experiments.GREEDY])
    return metrics.speedups(metrics.by_budget(rows, [4]).withColumn("network", F.lit("corridor")))


_GROWTH = f"SELECT CAST(0 AS BIGINT) AS run, budget, gain, gain / CAST(first_value(gain) OVER (ORDER BY budget) AS DOUBLE) AS ratio, regr_slope(gain, budget) OVER () AS slope FROM ({ORACLES['greedy_budget_curve']})"


@query(f"SELECT run, budget, gain, round(ratio, 6) AS ratio, round(slope, 6) AS slope FROM ({_GROWTH})")
def growth_ratios(spark: SparkSession, sf_dir: str) -> DataFrame:
    curve = metrics.budget_curve(_picked(spark, sf_dir, [(0, "rules12", T, 4)]))
    return metrics.growth(curve, "budget", "gain").select("run", "budget", "gain", F.round("ratio", 6).alias("ratio"), F.round("slope", 6).alias("slope"))


# Set view of a change

_L2 = (*ALL, sql.rounds(1), sql.arcs("(SELECT eid, u, v, CASE WHEN eid IN (SELECT eid FROM pick_1) THEN 0 ELSE w END AS w FROM roads)", "arcs_z"), sql.labels("l2", "arcs_z"))
_BEFORE, _AFTER = (f"SELECT vid FROM {t} JOIN sites USING (vid) WHERE owner = {T} AND NOT is_facility" for t in ("labels", "l2"))


def _sides(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    run = kept(spark, sf_dir, "one round", lambda: greedy.solve(net(spark, sf_dir), T, 1))
    sites = net(spark, sf_dir).sites
    return nearest.catchment(run.before, sites, T).select("vid"), nearest.catchment(run.after, sites, T).select("vid")


@query(sql.query(f"{_AFTER} EXCEPT {_BEFORE}", *_L2))
def gained_users(spark: SparkSession, sf_dir: str) -> DataFrame:
    before, after = _sides(spark, sf_dir)
    return after.subtract(before)


@query(sql.query(f"{_BEFORE} EXCEPT {_AFTER}", *_L2))
def lost_users(spark: SparkSession, sf_dir: str) -> DataFrame:
    before, after = _sides(spark, sf_dir)
    return before.subtract(after)


@query(sql.query(f"{_BEFORE} INTERSECT {_AFTER}", *_L2))
def kept_users(spark: SparkSession, sf_dir: str) -> DataFrame:
    before, after = _sides(spark, sf_dir)
    return before.intersect(after)


@query(sql.query(f"{_BEFORE} UNION {_AFTER}", *_L2))
def union_of_catchments(spark: SparkSession, sf_dir: str) -> DataFrame:
    before, after = _sides(spark, sf_dir)
    return before.union(after).distinct()


def _relational(name: str, text: str, ctes: tuple[str, ...], network: str) -> None:
    @query(sql.query(relational.OTHERWISE.get(name, text), *ctes))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return relational.run(spark, sf_dir, text, net(spark, sf_dir, network), labels(spark, sf_dir, network))

    QUERIES[name], ORACLES[name] = QUERIES.pop("run"), ORACLES.pop("run")


for _name, _text in relational.TEXTS.items():
    _relational(_name, _text, (*CORRIDOR, *relational.EXTRA), "corridor")

QUERIES |= relational.FRAMES | udfs.QUERIES | drops.QUERIES | experiments.QUERIES
ORACLES |= relational.FRAME_ORACLES | udfs.ORACLES | drops.ORACLES
