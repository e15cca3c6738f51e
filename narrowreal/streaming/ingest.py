"""Structured Streaming over the events files: windows on encoded columns and segment ingest.

Streams run to the end of what is there (available-now trigger) into Parquet or memory; state is bounded by the watermark.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import TimestampNTZType

from narrowreal.operators import segments
from narrowreal.operators.encoded import Encoded, encode
from narrowreal.plans.spec import ColumnSpec
from narrowreal.sources.store import scratch


def events_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream, whether it is one file or a folder of part files."""
    path = f"{sf_dir}/events.parquet"
    reader = spark.readStream.schema(spark.read.parquet(path).schema)
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    folder = at.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(at).isDirectory()
    found = reader.parquet(path) if folder else reader.option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return found.withColumn("ts", instant(F.col("ts"))) if isinstance(found.schema["ts"].dataType, TimestampNTZType) else found


def instant(ts: Column) -> Column:
    """A wall-clock time taken as UTC, as the instant that watermarks need, whatever the session's zone is."""
    return F.convert_timezone(F.lit("UTC"), F.current_timezone(), ts).cast("timestamp")


def wall_clock(ts: Column) -> Column:
    return F.convert_timezone(F.current_timezone(), F.lit("UTC"), ts.cast("timestamp_ntz"))


def encoded_stream(spark: SparkSession, sf_dir: str, spec: ColumnSpec) -> Encoded:
    """The stream with ``value`` as planes; the range is given, as a stream cannot be scanned first."""
    return encode(events_stream(spark, sf_dir), "value", spec)


def finish(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run to completion and read the result."""
    spark = df.sparkSession
    checkpoint = scratch(spark, "stream-state")
    if mode == "append":
        out = scratch(spark, "stream-out")
        df.writeStream.format("parquet").option("path", out).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(df.schema).parquet(out)
    out = scratch(spark, "stream-out")

    def replace(batch: DataFrame, _: int) -> None:
        batch.write.mode("overwrite").parquet(out)

    df.writeStream.outputMode(mode).foreachBatch(replace).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(out)


def ingest_segments(stream: DataFrame, col: str, spec: ColumnSpec, order_by: str, folder: str, seg_rows: int = 1 << 16, ts: str | None = None) -> None:
    """Each micro-batch becomes segments with their own ranges; a batch that runs again replaces its own folder."""

    def add(batch: DataFrame, number: int) -> None:
        segments.encode(batch, col, spec, order_by, seg_rows, ts).write.mode("overwrite").parquet(f"{folder}/batch={number}")

    stream.writeStream.foreachBatch(add).option("checkpointLocation", scratch(stream.sparkSession, "ingest-state")).trigger(availableNow=True).start().awaitTermination()


def running_code_sums(key: str, code: str) -> tuple[Callable, str, str]:
    """A stateful function (count and code sum a key) for applyInPandasWithState."""

    def update(k: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n, total = state.get if state.exists else (0, 0)
        for f in frames:
            n, total = n + len(f), total + int(f[code].sum())
        state.update((n, total))
        yield pd.DataFrame({key: [k[0]], "n": [n], "code_sum": [total]})

    return update, f"{key} long, n long, code_sum long", "n long, total long"
