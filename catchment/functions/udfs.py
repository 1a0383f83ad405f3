"""User-defined surface: a table function for combinations, a grouped aggregate, and their SQL names. None of them runs in a relaxation."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations as choose

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType



@F.udtf(returnType="members array<bigint>")
class Combinations:
    """All sets of ``k`` of the given ids."""

    def eval(self, ids: list[int], k: int) -> Iterator[tuple[list[int]]]:
        for c in choose(sorted(ids or []), k):
            yield (list(c),)


@F.pandas_udf(DoubleType())
def gini(sizes: pd.Series) -> float:
    """Inequality of catchment sizes: 0 where all are equal. Nulls are left out; an empty group is 0."""
    x = np.sort(sizes.dropna().to_numpy(float))
    n, total = len(x), x.sum()
    return float(2 * (np.arange(1, n + 1) * x).sum() / (n * total) - (n + 1) / n) if n and total else 0.0


def register(spark: SparkSession) -> None:
    spark.udtf.register("combinations", Combinations)
    spark.udf.register("gini", gini)


def udtf_combinations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of suppliers of a nation, from the table function."""
    register(spark)
    spark.read.parquet(f"{sf_dir}/supplier.parquet").groupBy("s_nationkey").agg(F.collect_list("s_suppkey").alias("ids")).createOrReplaceTempView("c_suppliers")
    return spark.sql("SELECT s_nationkey, c.members[0] AS a, c.members[1] AS b FROM c_suppliers, LATERAL combinations(ids, 2) c")


def udaf_gini(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Inequality of the number of customers over nations, by market segment."""
    sizes = spark.read.parquet(f"{sf_dir}/customer.parquet").groupBy("c_mktsegment", "c_nationkey").agg(F.count("*").alias("n"))
    return sizes.groupBy("c_mktsegment").agg(F.round(gini("n"), 6).alias("gini"))


def pandas_vector_distance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distance of every vector to vector 0, in Arrow batches."""
    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding")
    origin = np.array(rows.where("vec_id = 0").first()["embedding"], float)

    @F.pandas_udf(DoubleType())
    def away(v: pd.Series) -> pd.Series:
        return v.map(lambda x: float(np.sqrt(((np.asarray(x, float) - origin) ** 2).sum())))

    return rows.select("vec_id", F.round(away("embedding"), 6).alias("distance"))


QUERIES = {f.__name__: f for f in (udtf_combinations, udaf_gini, pandas_vector_distance)}
ORACLES = {
    "udtf_combinations": "SELECT a.s_nationkey, a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey",
    "udaf_gini": """WITH s AS (SELECT c_mktsegment, c_nationkey, count(*) AS n FROM customer GROUP BY 1, 2), r AS (SELECT *, row_number() OVER (PARTITION BY c_mktsegment ORDER BY n) AS k FROM s)
  SELECT c_mktsegment, round(2.0 * sum(k * n) / (count(*) * sum(n)) - (count(*) + 1.0) / count(*), 6) AS gini FROM r GROUP BY c_mktsegment""",
    "pandas_vector_distance": "SELECT e.vec_id, round(sqrt(list_sum(list_transform(list_zip(e.embedding, o.embedding), lambda p: (CAST(p[1] AS DOUBLE) - CAST(p[2] AS DOUBLE)) ** 2))), 6) AS distance FROM embeddings e, (SELECT embedding FROM embeddings WHERE vec_id = 0) o",
}
