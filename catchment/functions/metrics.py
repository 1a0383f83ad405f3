"""Cost and accuracy measures over runs, as tables."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from catchment.operators import greedy


def union_all(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def budget_curve(picks: DataFrame) -> DataFrame:
    """``run, budget, gain``: the gain of every budget up to the number of rounds, from one run's picks."""
    so_far = Window.partitionBy("run").orderBy("round").rowsBetween(Window.unboundedPreceding, 0)
    return picks.select("run", F.col("round").alias("budget"), F.sum("gain").over(so_far).alias("gain"))


def by_budget(rows: DataFrame, budgets: list[int], keys: tuple[str, ...] = ()) -> DataFrame:
    """Of the rows of runs: gain and costs at every asked budget, from one run's rounds; a run that is over early keeps what it has."""
    asked = F.broadcast(rows.sparkSession.createDataFrame([(b,) for b in budgets], "at int"))
    within = rows.join(asked, F.col("round") <= F.col("at"))
    total = within.groupBy(*keys, "method", "run", "target", F.col("at").alias("budget"))
    sums = [F.sum(c).alias(c) for c in ("gain", "evaluated", "dropped", "touched", "swept")]
    # a run that was stopped has no time, as it has no result
    return total.agg(*sums, F.when(F.bool_and("finished"), F.sum("seconds")).alias("seconds"))


def mean_gain(results: DataFrame, keys: tuple[str, ...] = ("network", "method", "budget")) -> DataFrame:
    """Mean, spread and quartiles of the gain over targets."""
    quartile = [F.percentile("gain", F.lit(q)).alias(n) for q, n in ((0.25, "lower"), (0.5, "median"), (0.75, "upper"))]
    return results.groupBy(*keys).agg(F.count("*").alias("runs"), F.round(F.avg("gain"), 6).alias("mean"), F.round(F.stddev("gain"), 6).alias("spread"), *quartile)


def mean_cost(results: DataFrame, keys: tuple[str, ...] = ("network", "method", "budget")) -> DataFrame:
    """Mean seconds of the runs that ended (null if none did), and the machine-independent costs: roads evaluated and dropped, labels touched, vertices swept."""
    return results.groupBy(*keys).agg(F.avg("seconds").alias("seconds"), F.count_if(F.col("seconds").isNull()).alias("stopped"), *[F.round(F.avg(c), 6).alias(c) for c in ("evaluated", "dropped", "touched", "swept")])


def speedups(results: DataFrame) -> DataFrame:
    """``slow, fast, ratio``: ratio of mean seconds, averaged over the networks and budgets that both methods finished."""
    mean = results.where("seconds is not null").groupBy("network", "method", "budget").agg(F.avg("seconds").alias("s"))
    a, b = mean.select("network", "budget", F.col("method").alias("slow"), F.col("s").alias("s1")), mean.select("network", "budget", F.col("method").alias("fast"), F.col("s").alias("s2"))
    pairs = a.join(b, ["network", "budget"]).where("slow <> fast")
    return pairs.groupBy("slow", "fast").agg(F.avg(F.col("s1") / F.col("s2")).alias("ratio"))


def growth(results: DataFrame, by: str, value: str) -> DataFrame:
    """Values as ratios to the first setting, and the slope of a line through them."""
    order = Window.partitionBy("run").orderBy(by)
    rows = results.withColumn("ratio", F.col(value) / F.first(value).over(order))
    slope = F.regr_slope(F.col(value), F.col(by)).over(Window.partitionBy("run"))
    return rows.withColumn("slope", slope).select("run", by, value, "ratio", "slope")


def gain_ratio(results: DataFrame, exact: DataFrame) -> DataFrame:
    """Exact gain over a method's, where both exist (``exact: network, run, budget, best``)."""
    both = results.join(exact, ["network", "run", "budget"])
    return both.groupBy("network", "method", "budget").agg(F.avg("gain").alias("gain"), F.avg("best").alias("best"), F.round(F.avg(F.col("best") / F.nullif(F.col("gain"), F.lit(0))), 6).alias("ratio"))


def relief(run: greedy.Run) -> DataFrame:
    """``facility, change``: what all other facilities lost (below 0) or won in a run."""
    users = run.network.sites.where(~F.col("is_facility")).select("vid", "demand")
    a, b = run.before.select("vid", F.col("owner").alias("old")), run.after.select("vid", F.col("owner").alias("new"))
    moved = a.join(b, "vid", "full").where(~F.col("old").eqNullSafe(F.col("new"))).join(users, "vid")
    parts = moved.select(F.col("new").alias("facility"), "demand").unionAll(moved.select("old", -F.col("demand")))
    change = parts.where("facility is not null").groupBy("facility").agg(F.sum("demand").alias("change"))
    return change.where((F.col("change") != 0) & (F.col("facility") != run.target))
