"""The experiment workloads, re-expressed on the networks of the given tables. Sizes are parameters; the defaults are those of the registered queries.

Runs of one network go side by side (``search.runs_on``) where it fits a block, else one after the other as Spark jobs (``greedy.solve``). Each has its own clock
and limit: a run that goes over it is stopped there, and has no seconds.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from catchment.functions import metrics
from catchment.operators import baselines, greedy, model, nearest, search
from catchment.operators.model import Network
from catchment.plans.scratch import Scratch
from catchment.sources import networks

GREEDY = ("exhaustive", "distance", "rule1", "rules12", "cell")
HEURISTICS = ("heaviest", "nearby", "random")
BUDGETS = (1, 2, 4, 8, 16)
#: Seconds after which a run is stopped.
LIMIT_S = 21_600.0
#: Vertices to a facility, where facilities are drawn from all vertices.
FACILITY_SHARES = (64, 32, 16, 8, 4)


def measured(g: Network, run: int, method: str, target: int, budget: int, limit_s: float) -> list[tuple]:
    """Rows of one run of Spark jobs, as ``search`` gives them: seconds apart, a network beyond one block has the same rows (but ``recompute`` and ``index`` touch no counted labels here)."""
    began, size = time.time(), nearest.size_of(g.scratch.table(nearest.all_sources(g)), g.sites, target)
    head, rows = (run, method, target, budget), []
    rows.append((*head, 0, *[None] * 6, size, size, 0, 0, 0, 0, 0, 0, 0.0, True))
    if method in HEURISTICS:
        picks = {"heaviest": lambda: baselines.heaviest(g, budget), "nearby": lambda: baselines.nearby(g, target, budget), "random": lambda: baselines.random_edges(g, budget)}[method]().collect()
        seconds = time.time() - began
        for k in range(1, len(picks) + 1):
            after = baselines.gain_of(g, target, [p["eid"] for p in picks[:k]])[1]
            rows.append((*head, k, *(picks[k - 1][c] for c in ("eid", "u", "v", "w", "w_to")), None, size, after, after - size, 0, 0, 0, 0, 0, seconds if k == 1 else 0.0, True))
            size = after
        return rows
    done = greedy.solve(g, target, budget, **greedy.VARIANTS[method], limit_s=limit_s, costs=True)
    rows += [(*head, r[1], *r[2:], *costs, seconds, True) for r, costs, seconds in zip(done.rows, done.costs, done.seconds, strict=True)]
    if done.stopped:
        rows.append((*head, len(done.rows) + 1, *[None] * 6, size, size, 0, 0, 0, 0, 0, 0, None, False))
    return rows


def compare(g: Network, targets: list[int], budget: int, methods: tuple[str, ...], *, limit_s: float = LIMIT_S) -> DataFrame:
    """Rows of every round of all methods and targets."""
    return compare_runs(g, [(i, m, t, budget) for i, t in enumerate(targets) for m in methods], limit_s=limit_s)


def compare_runs(g: Network, runs: list[tuple[int, str, int, int]], *, limit_s: float = LIMIT_S) -> DataFrame:
    """Rows of every round of the runs ``(run, method, target, budget)``."""
    if search.fits(g):
        return g.scratch.table(search.runs_on(g, runs, limit_s=limit_s))
    return g.spark.createDataFrame([row for r in runs for row in measured(g, *r, limit_s)], search.ROWS)


def compare_over(asked: list[tuple[Network, list[tuple[int, str, int, int]]]], *, limit_s: float = LIMIT_S) -> list[DataFrame]:
    """Rows of every round of the runs of each network, all side by side where every network fits a block."""
    if not all(search.fits(g) for g, _ in asked):
        return [compare_runs(g, runs, limit_s=limit_s) for g, runs in asked]
    rows = asked[0][0].scratch.table(search.runs_over(asked, limit_s=limit_s))
    return [rows.where(F.col("net") == i).select(*search.NAMES) for i in range(len(asked))]


_runs: dict[tuple, DataFrame] = {}


def once(make: Callable[..., DataFrame]) -> Callable[..., DataFrame]:
    """The rows of a workload, run once an application, directory and settings: queries for its gain and for its time look at the same runs."""

    def kept(spark: SparkSession, sf_dir: str, **settings) -> DataFrame:
        key = (spark.sparkContext.applicationId, make.__name__, sf_dir, str(sorted(settings.items())))
        if key not in _runs:
            _runs[key] = Scratch(spark, "runs").table(make(spark, sf_dir, **settings))
        return _runs[key]

    return kept


@once
def methods_on_networks(spark: SparkSession, sf_dir: str, *, names: tuple[str, ...] = ("corridor", "freight", "trade", "walk"), targets: int = 5, budget: int = 4, methods: tuple[str, ...] = GREEDY + HEURISTICS, limit_s: float = LIMIT_S) -> DataFrame:
    """Rows by network, method, target and budget up to ``budget``: gain, seconds and costs."""
    parts = []
    for name in names:
        g = networks.NETWORKS[name](spark, sf_dir)
        rows = compare(g, model.draw_targets(g, targets), budget, methods, limit_s=limit_s)
        parts.append(metrics.by_budget(rows, [b for b in BUDGETS if b <= budget]).withColumn("network", F.lit(name)))
    return metrics.union_all(parts)


def experiment_gain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean gain of all methods on all networks."""
    return metrics.mean_gain(methods_on_networks(spark, sf_dir))


def experiment_time(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean seconds and costs of all methods on all networks."""
    return metrics.mean_cost(methods_on_networks(spark, sf_dir))


def experiment_speedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many times faster each method is than each other, over the networks that both finished."""
    return metrics.speedups(methods_on_networks(spark, sf_dir).where(F.col("method").isin(*GREEDY) & (F.col("budget") == 4)))


@once
def against_exact(spark: SparkSession, sf_dir: str, *, budget: int = 3, methods: tuple[str, ...] = ("rules12", "heaviest", "nearby"), limit_s: float = LIMIT_S) -> DataFrame:
    """Rows of greedy, heuristics and enumeration on the sample: ``method, budget, gain, seconds``; enumeration is dealt by first road, its seconds are the sum."""
    g = networks.sample(spark, sf_dir)
    target = model.draw_targets(g, 1)
    shares = spark.sparkContext.defaultParallelism
    runs = [(0, m, t, budget) for t in target for m in (*methods, "exact")]
    rows = g.scratch.table(search.runs_on(g, runs, limit_s=limit_s, exact_shares=shares))
    best = rows.where("method = 'exact' and round > 0").groupBy("run", "target", "round").agg(F.max("gain").alias("gain"), F.sum("seconds").alias("seconds"))
    budgets = [F.lit(b) for b in range(1, budget + 1)]
    best = best.withColumn("budget", F.explode(F.array(*budgets))).where("round <= budget").groupBy("run", "target", "budget").agg(F.greatest(F.max("gain"), F.lit(0)).alias("gain"), F.max_by("seconds", "round").alias("seconds"))
    others = metrics.by_budget(rows.where("method <> 'exact'"), list(range(1, budget + 1)))
    columns = ("method", "run", "budget", "gain", "seconds")
    return best.withColumn("method", F.lit("exact")).select(*columns).unionByName(others.select(*columns)).withColumn("network", F.lit("sample"))


def experiment_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Gain of greedy and heuristics on the sample, and how many times greater the best gain is."""
    rows = against_exact(spark, sf_dir)
    return metrics.gain_ratio(rows, rows.where("method = 'exact'").select("network", "run", "budget", F.col("gain").alias("best")))


def experiment_exact_time(spark: SparkSession, sf_dir: str) -> DataFrame:
    return against_exact(spark, sf_dir).groupBy("method", "budget").agg(F.sum("seconds").alias("seconds"))


@once
def by_budgets(spark: SparkSession, sf_dir: str, *, names: tuple[str, ...] = ("corridor", "walk"), targets: int = 5, methods: tuple[str, ...] = ("distance", "rule1", "rules12", "heaviest", "nearby")) -> DataFrame:
    """One run at the greatest budget has all smaller ones as its beginnings."""
    parts = []
    for name in names:
        g = networks.NETWORKS[name](spark, sf_dir)
        rows = compare(g, model.draw_targets(g, targets), max(BUDGETS), methods)
        parts.append(metrics.by_budget(rows, list(BUDGETS)).withColumn("network", F.lit(name)))
    return metrics.union_all(parts)


def experiment_budget_gain(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.mean_gain(by_budgets(spark, sf_dir))


def experiment_budget_time(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.mean_cost(by_budgets(spark, sf_dir))


@once
def by_facilities(spark: SparkSession, sf_dir: str, *, targets: int = 5, budget: int = 4, methods: tuple[str, ...] = ("distance", "rule1", "rules12", "heaviest", "nearby")) -> DataFrame:
    """Facilities drawn from all vertices, five numbers of them."""
    g = networks.corridor(spark, sf_dir)
    n, order = g.sites.count(), model.places(g)
    counts = [-(-n // share) for share in FACILITY_SHARES]
    parts = [model.assign_facilities(g, count, order=order) for count in counts]
    rows = compare_over([(part, [(i, m, t, budget) for i, t in enumerate(model.draw_targets(part, targets)) for m in methods]) for part in parts])
    return metrics.union_all([metrics.by_budget(r, [budget]).withColumn("facilities", F.lit(count).cast("long")) for r, count in zip(rows, counts, strict=True)])


def experiment_facilities_gain(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.mean_gain(by_facilities(spark, sf_dir), ("facilities", "method"))


def experiment_facilities_time(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.mean_cost(by_facilities(spark, sf_dir), ("facilities", "method"))


@once
def update_ablation(spark: SparkSession, sf_dir: str, *, targets: int = 3, budget: int = 4) -> DataFrame:
    """Incremental labels against labels from scratch (all rounds) and a rebuilt index (one round)."""
    g = networks.corridor(spark, sf_dir)
    drawn = model.draw_targets(g, targets)
    runs = [(i, m, t, budget) for i, t in enumerate(drawn) for m in ("rules12", "recompute")] + [(0, "index", t, 1) for t in drawn[:1]]
    rows, index = compare_runs(g, runs), F.col("method") == "index"
    return metrics.by_budget(rows.where(~index), [1, budget]).unionByName(metrics.by_budget(rows.where(index), [1]))


def experiment_update_gain(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.mean_gain(update_ablation(spark, sf_dir), ("method", "budget"))


def experiment_update_time(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.mean_cost(update_ablation(spark, sf_dir), ("method", "budget"))


@once
def by_size(spark: SparkSession, sf_dir: str, *, parts: int = 5, targets: int = 3, budget: int = 4) -> DataFrame:
    """Nested parts of the vertices, each its largest component."""
    g, out = networks.corridor(spark, sf_dir), []
    if search.fits(g):
        rows = g.scratch.table(search.runs_over([(g, [(i, "rules12", i, budget) for i in range(targets)])] * parts, parts=parts))
        return metrics.by_budget(rows.withColumn("part", F.col("net") + 1), [budget], ("part", "vertices", "roads"))
    for k, part in enumerate(model.nested_parts(g, parts)):
        whole = nearest.largest_component(replace(part, block=None)).settled()
        rows = compare(whole, model.draw_targets(whole, targets), budget, ("rules12",))
        size = F.lit(whole.sites.count()).cast("long")
        out.append(metrics.by_budget(rows, [budget]).withColumns({"part": F.lit(k + 1), "vertices": size, "roads": F.lit(whole.n_roads).cast("long")}))
    return metrics.union_all(out)


def experiment_size_gain(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.mean_gain(by_size(spark, sf_dir), ("part", "vertices", "roads"))


def experiment_size_time(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.mean_cost(by_size(spark, sf_dir), ("part", "vertices", "roads"))


def experiment_underused(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The application: grow the tenth of the facilities that serves least. ``facility, size, gain``."""
    g = networks.corridor(spark, sf_dir)
    found = g.scratch.table(nearest.all_sources(g))
    low = nearest.underused(found, g.sites, -(-g.sites.where("is_facility").count() // 10)).collect()
    rows = compare(g, [r["owner"] for r in low], 4, ("rules12",))
    return rows.groupBy(F.col("target").alias("facility")).agg(F.min_by("size_after", "round").alias("size"), F.sum("gain").alias("gain"))


QUERIES = {
    f.__name__: f
    for f in (
        experiment_gain, experiment_time, experiment_speedup, experiment_exact, experiment_exact_time, experiment_budget_gain, experiment_budget_time, experiment_facilities_gain,
        experiment_facilities_time, experiment_update_gain, experiment_update_time, experiment_size_gain, experiment_size_time, experiment_underused,
    )
}
