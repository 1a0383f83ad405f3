"""Streams that are started again, and tables that keep their partitioning."""

from pyspark.sql import functions as F
from test_engine import A, as_dict, network, sweep

from catchment.operators import nearest
from catchment.plans.scratch import Scratch
from catchment.sources import files
from catchment.streaming import drops


def test_labels_go_on_after_a_restart(spark, tmp_path):
    g = network(spark, A)
    labels = g.scratch.table(nearest.all_sources(g))
    scratch, folder, weights = Scratch(spark, "follow"), tmp_path / "in", [w for *_, w in A]
    folder.mkdir()
    for k, lowered in enumerate(([(1, 2), (5, 1), (5, 4)], [(2, 0), (1, 9)], [])):
        spark.createDataFrame(lowered, "eid long, w_new long").coalesce(1).write.mode("append").parquet(str(folder))
        for eid, w in lowered:
            weights[eid - 1] = min(weights[eid - 1], w)
        stream = spark.readStream.schema("eid long, w_new long").parquet(str(folder))
        found = drops.follow(g, labels, stream, scratch)  # each call knows nothing of the one before
        assert as_dict(found) == sweep([(u, v, w) for (u, v, _), w in zip(A, weights, strict=True)]), k


def test_arcs_keep_their_buckets(spark):
    g = network(spark, A)
    spark.sql("DROP TABLE IF EXISTS c_bucketed_arcs")
    files.save_arcs(g, "c_bucketed_arcs", 4)
    arcs = spark.table("c_bucketed_arcs")
    assert sorted(map(tuple, arcs.collect())) == sorted(map(tuple, g.arcs.collect()))
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        plan = arcs.join(arcs.select("src", F.col("w").alias("x")), "src")._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.sql("DROP TABLE c_bucketed_arcs")
    assert "hashpartitioning" not in plan
