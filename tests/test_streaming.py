"""The events stream over both layouts of a table."""

import shutil

import pytest

from narrowreal.plans.spec import ColumnSpec
from narrowreal.streaming import ingest


@pytest.mark.parametrize("layout", ["file", "folder"])
def test_stream_reads_all_events(spark, sf, tmp_path, layout):
    want = spark.read.parquet(f"{sf}/events.parquet")
    if layout == "file":
        shutil.copy(f"{sf}/events.parquet", tmp_path / "events.parquet")
        shutil.copy(f"{sf}/events.parquet", tmp_path / "events_old.parquet")  # another table
    else:
        want.repartition(4).write.parquet(str(tmp_path / "events.parquet"))
    got = ingest.finish(ingest.events_stream(spark, str(tmp_path)).select("event_id", "value"))
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.select("event_id", "value").collect()))
    e = ingest.encoded_stream(spark, str(tmp_path), ColumnSpec(2, 0.0, 1e6))
    assert ingest.finish(e.df.groupBy().count(), "complete").first()["count"] == want.count()
