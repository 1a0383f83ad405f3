"""Tables written in the folder that driver and executors share; they cut lineage and survive a lost executor."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


class Scratch:
    """A folder of intermediate tables under ``spark.checkpoint.dir`` (a temporary folder only in local mode, where that is unset)."""

    def __init__(self, spark: SparkSession, label: str = "catchment") -> None:
        top = spark.conf.get("spark.checkpoint.dir", None)
        if not top and not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        top = top or f"file://{tempfile.gettempdir()}/catchment-shared"
        self.spark, self.root, self.made = spark, f"{top.rstrip('/')}/{label}-{uuid.uuid4().hex}", 0

    def table(self, df: DataFrame) -> DataFrame:
        """Write ``df`` and return it as read back."""
        self.made += 1
        path = f"{self.root}/{self.made}"
        df.write.parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def exists(self, name: str) -> bool:
        at = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}")
        return at.getFileSystem(self.spark._jsc.hadoopConfiguration()).exists(at)

    def drop(self) -> None:
        at = self.spark._jvm.org.apache.hadoop.fs.Path(self.root)
        at.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(at, True)
