"""Connected components of a link table by alternating star contractions.

Every round rewrites the links so that each vertex points at a smaller one, first among its larger
neighbours, then among its smaller ones, until nothing changes; the links then form stars around each
component's smallest vertex. Rounds grow with the logarithm of the vertex count. Both steps shuffle
pre-aggregated minima and the links themselves; nothing is brought to the driver but a count and a checksum.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import Scratch


def _signature(links: DataFrame) -> tuple:
    row = links.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("s")).first()
    return row["n"], row["s"]


def _large_star(links: DataFrame) -> DataFrame:
    both = links.union(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
    return both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()


def _small_star(links: DataFrame) -> DataFrame:
    down = links.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = down.groupBy("u").agg(F.min("v").alias("m"))
    moved = down.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.union(least.select("u", F.col("m").alias("v"))).where("u <> v").distinct()


def components(links: DataFrame, scratch: Scratch, *, max_rounds: int = 60) -> DataFrame:
    """``vertex, component`` for every vertex with a link to another; ``links`` has long columns ``u``, ``v``.

    Null ends, loops and repeated links are ignored; without links the result is empty.
    """
    now = scratch.table(links.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "links-0")
    seen = _signature(now)
    for k in range(1, max_rounds + 1):
        if not seen[0]:
            break
        now = scratch.table(_small_star(_large_star(now)), f"links-{k}")
        scratch.drop(f"links-{k - 1}")
        if (found := _signature(now)) == seen:
            break
        seen = found
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    tops = now.select(F.col("v").alias("vertex"), F.col("v").alias("component")).distinct()
    return now.select(F.col("u").alias("vertex"), F.col("v").alias("component")).union(tops)
