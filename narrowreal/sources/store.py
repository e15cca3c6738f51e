"""Shared scratch space, and columns kept as planes on disk.

A stored column is a Parquet table of its planes: filters become comparisons that Spark pushes to the files, an operator on j planes
reads j columns, and encoding is paid once.
"""

from __future__ import annotations

import os
import tempfile
import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from narrowreal.operators.encoded import Encoded, encode
from narrowreal.plans.spec import ColumnSpec


def scratch_root(spark: SparkSession) -> str:
    """The shared folder named by ``spark.checkpoint.dir``; a temporary one only in local mode where that is unset (tests)."""
    sc = spark.sparkContext
    root = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not root:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        sc.setCheckpointDir(os.path.join(tempfile.gettempdir(), "narrowreal-scratch"))
        root = sc.getCheckpointDir()
    return root.rstrip("/")


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh folder for one table."""
    return f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex}"


def stored(df: DataFrame, col: str, spec: ColumnSpec, path: str | None = None) -> Encoded:
    """Write ``df`` with ``col`` as planes and read it back."""
    e = encode(df, col, spec)
    path = path or scratch(df.sparkSession, f"planes-{col}")
    e.df.write.parquet(path)
    return e.on(df.sparkSession.read.schema(e.df.schema).parquet(path))


@dataclass
class StoredColumn:
    """A stored column with statistics that are taken from its planes when first asked for."""

    planes: Encoded
    _common: float | None = None

    def common(self) -> float:
        """The most frequent value, ties to the smallest: one row to the driver."""
        if self._common is None:
            e = self.planes
            counts = e.df.where(e.valid).groupBy(*e.names).count().withColumn("v", e.value())
            self._common = counts.agg(F.max_by("v", F.struct("count", -F.col("v")))).first()[0]
        return self._common

    def extreme(self, kind: str) -> float:
        return self.planes.extreme(kind).first().value


_KEPT: dict[tuple, StoredColumn] = {}


def kept(spark: SparkSession, key: tuple, df: DataFrame, col: str, spec: ColumnSpec) -> StoredColumn:
    """The stored column of that key in this application, written when first asked for; written anew if its folder is gone."""
    key = (spark.sparkContext.applicationId, *key)
    if key in _KEPT:
        path = spark._jvm.org.apache.hadoop.fs.Path(_KEPT[key].planes.df.inputFiles()[0])
        if path.getFileSystem(spark._jsc.hadoopConfiguration()).exists(path):
            return _KEPT[key]
    _KEPT[key] = StoredColumn(stored(df, col, spec))
    return _KEPT[key]
