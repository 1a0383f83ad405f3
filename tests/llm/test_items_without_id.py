"""Benchmark items without an id, against the registered oracle."""

import duckdb
import pyarrow as pa
from pyspark.sql import functions as F

from catchment.llm import decontamination, registry

DOCS = [(1, "a b c d e f g h i j k l m"), (2, "x a short one y"), (3, "nothing here"), (4, "q r s t u v w x y z q a b c d e f g h i j"), (5, None)]
ITEMS = [(None, "a b c d e f g h i j k"), (None, "short one"), (7, "q r s t u v w x y z"), (8, "b c d e f g h i j k l"), (None, None)]


def test_items_without_id_are_hit_and_cut(spark):
    docs = spark.createDataFrame(DOCS, "doc_id long, text string").withColumn("n_chars", F.length("text"))
    items = spark.createDataFrame(ITEMS, "item_id long, text string")
    con = duckdb.connect()
    for name, rows, key in (("documents", DOCS, "doc_id"), ("benchmark", ITEMS, "item_id")):
        con.register(name, pa.table({key: pa.array([r[0] for r in rows], pa.int64()), "text": pa.array([r[1] for r in rows], pa.string())}))
    wanted = sorted(con.execute(registry.ORACLES["op10_decontamination"]).fetchall())
    assert wanted[1][2:4] == (2, 0) and wanted[1][5]
    for block_bytes in (1 << 20, 12):
        found = decontamination.contaminated(docs, items, block_bytes=block_bytes).drop("spans")
        assert sorted(tuple(r) for r in found.collect()) == wanted
    left = {r.doc_id: r.text for r in decontamination.decontaminated(docs, items).collect()}
    assert left[2].split() == ["x", "a", "y"] and left[3] == "nothing here"
