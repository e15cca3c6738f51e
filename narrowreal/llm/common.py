"""Helpers shared by the training-data operators: table access, shared scratch space, label splits."""

from __future__ import annotations

import gc
import os
import tempfile
import uuid

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Read one input table with Spark's own reader (the store may be one that only Spark can open)."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_root(spark: SparkSession) -> str:
    """The shared folder named by ``spark.checkpoint.dir``; a temporary one only where that is unset (tests)."""
    sc = spark.sparkContext
    root = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not root:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        sc.setCheckpointDir(os.path.join(tempfile.gettempdir(), "narrowreal-scratch"))
        root = sc.getCheckpointDir()
    return root.rstrip("/")


def scratch_path(spark: SparkSession, name: str) -> str:
    return f"{scratch_root(spark)}/narrowreal-{name}-{uuid.uuid4().hex}"


def cut(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared scratch folder and read it again: lineage ends there and survives executor loss."""
    spark = df.sparkSession
    path = scratch_path(spark, name)
    df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def discard(*tables: DataFrame) -> None:
    """Delete tables made by ``cut`` that nothing reads any more."""
    for df in tables:
        path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df._scratch)
        path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def free_shuffles(spark: SparkSession) -> None:
    """Let Spark's cleaner find the plans of ended jobs now, so that their shuffle files go before the next large shuffle."""
    gc.collect()
    spark.range(1).count()  # Spark holds the plan of the last job until another one has run
    release(spark)


def release(spark: SparkSession) -> str:
    """Give the system back what the driver holds and does not use: Python's and Arrow's memory, the JVM's heap, and what its compilers and
    planners have freed outside the heap, which the C library keeps otherwise. Says what the last step did; nothing where this JVM lacks it."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    jvm, new = spark._jvm, spark.sparkContext._gateway.new_array
    jvm.System.gc()

    def array(kind, *values):
        out = new(kind, len(values))
        for i, v in enumerate(values):
            out[i] = v
        return out

    try:
        named = jvm.java.lang.Class.forName
        types = [named(x) for x in ("javax.management.ObjectName", "java.lang.String", "[Ljava.lang.Object;", "[Ljava.lang.String;")]
        invoke = named("javax.management.MBeanServer").getMethod("invoke", array(jvm.java.lang.Class, *types))
        server = jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer()
        commands = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand")
        return invoke.invoke(server, array(jvm.java.lang.Object, commands, "systemTrimNativeHeap", None, None))
    except Exception:  # another JVM: its C library keeps what it likes
        return ""


def held_out(doc_id: Column) -> Column:
    """True for the fold whose labels are never learned from: crc32 of the id's text, modulo 5, is 0. A null id counts as held out."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(True))


def training_rows(docs: DataFrame, labels: DataFrame, label: str, per_class: tuple[int, int]) -> DataFrame:
    """At most ``per_class`` labelled rows (label 0, label 1) outside the held-out fold, picked by a hash of the id.

    The bound is a parameter of the classifier, so the rows can be collected at any scale. Null ids, texts
    or labels take no part; of rows with one doc_id the least text does.
    """
    usable = labels.select("doc_id", F.col(label).cast("int").alias("y")).where(
        F.col("doc_id").isNotNull() & F.col("y").isin(0, 1) & ~held_out(F.col("doc_id"))
    )
    order = [F.xxhash64("doc_id"), F.col("doc_id")]
    picked = usable.where("y = 0").orderBy(*order).limit(per_class[0]).unionAll(usable.where("y = 1").orderBy(*order).limit(per_class[1]))
    met = docs.select("doc_id", "text").where("text is not null").join(F.broadcast(picked), "doc_id")
    return met.groupBy("doc_id", "y").agg(F.min("text").alias("text")).select("doc_id", "text", "y")
