"""Road files: the text format of public road networks, CSV and JSON edge lists, and sinks."""

from __future__ import annotations

import os
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

from catchment.operators.model import Network, make_roads
from catchment.plans.scratch import Scratch

EDGES = "u long, v long, w long"


def read_text_graph(spark: SparkSession, path: str) -> DataFrame:
    """``u, v, w`` of the ``a u v w`` lines of a text graph; comments and the problem line are passed over, other lines are an error."""
    lines = spark.read.text(path).where(F.col("value").rlike(r"^a\s"))
    part = F.split(F.trim("value"), r"\s+")
    return lines.select(*[part[i + 1].cast("long").alias(c) for i, c in enumerate("uvw")])


def write_text_graph(roads: DataFrame, path: str) -> None:
    """Both directions of every road as ``a`` lines, many files side by side."""
    ways = F.explode(F.array(F.struct("u", "v"), F.struct(F.col("v").alias("u"), F.col("u").alias("v"))))
    both = roads.select("w", ways.alias("x"))
    both.select(F.concat_ws(" ", F.lit("a"), "x.u", "x.v", "w").alias("value")).write.mode("overwrite").text(path)


class RoadFiles(DataSource):
    """``spark.read.format("roadfile")``: text graphs of a mounted folder, one partition a file, parsed in batches by the workers."""

    @classmethod
    def name(cls) -> str:
        return "roadfile"

    def schema(self) -> str:
        return EDGES

    def reader(self, schema: StructType) -> RoadReader:
        return RoadReader(self.options["path"])


class RoadReader(DataSourceReader):
    def __init__(self, path: str) -> None:
        if "://" in path and not path.startswith("file:"):
            raise ValueError(f"{path} is not on a mounted file system")
        self.path = "/" + path.removeprefix("file:").lstrip("/") if path.startswith("file:") else path

    def partitions(self) -> list[InputPartition]:
        files = sorted(f for f in os.listdir(self.path) if not f.startswith((".", "_"))) if os.path.isdir(self.path) else [""]
        return [InputPartition(os.path.join(self.path, f) if f else self.path) for f in files]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        held: list[tuple[int, ...]] = []
        with open(partition.value) as lines:
            for line in lines:
                if line.startswith("a "):
                    held.append(tuple(map(int, line.split()[1:4])))
                if len(held) >= 65_536:
                    yield _batch(held)
                    held = []
        if held:
            yield _batch(held)


def _batch(rows: list[tuple[int, ...]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], ["u", "v", "w"])


def read_edges(spark: SparkSession, path: str, kind: str) -> DataFrame:
    """``u, v, w`` from CSV with a header, JSON lines or Parquet; a malformed row fails the read."""
    if kind == "parquet":
        return spark.read.parquet(path).select("u", "v", "w")
    reader = spark.read.schema(EDGES).option("mode", "FAILFAST")
    return reader.option("header", True).csv(path) if kind == "csv" else reader.json(path)


def write_edges(roads: DataFrame, path: str, kind: str) -> None:
    out = roads.select("u", "v", "w").write.mode("overwrite")
    out.option("header", True).csv(path) if kind == "csv" else out.format(kind).save(path)


def save_arcs(g: Network, table: str, buckets: int) -> None:
    """Arcs as a table bucketed and sorted by source, so that joins of a frontier on the source do not move them."""
    g.arcs.write.bucketBy(buckets, "src").sortBy("src").mode("overwrite").saveAsTable(table)


def round_trip(g: Network, kind: str) -> DataFrame:
    """The network's roads, written and read again in a format: ``text`` (or, through the data source, ``roadfile``), ``csv``, ``json`` or ``parquet``."""
    scratch = Scratch(g.spark, "files")
    path = f"{scratch.root}/{kind}"
    if kind in ("text", "roadfile"):
        write_text_graph(g.roads, path)
        if kind == "text":
            pairs = read_text_graph(g.spark, path)
        else:
            g.spark.dataSource.register(RoadFiles)
            pairs = g.spark.read.format("roadfile").load(path)
    else:
        write_edges(g.roads, path, kind)
        pairs = read_edges(g.spark, path, kind)
    return make_roads(pairs, scratch).select("eid", "u", "v", "w")
