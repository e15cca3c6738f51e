"""The driver gives memory back between stages: each stage of the pipeline asks for it before it plans anything, and the JVM trims its native heap."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from narrowreal.llm import common


def test_native_heap_is_trimmed(spark):
    said = common.release(spark)
    if not said:
        pytest.skip("this JVM has no command for it")
    assert "Trim native heap" in said


def test_every_stage_begins_with_it(spark, monkeypatch):
    class Planned(Exception):
        pass

    def planned(*_, **__):
        raise Planned

    for name, stage in corpus_pipeline.STAGES:
        calls = []
        monkeypatch.setattr(corpus_pipeline, "release", lambda s, calls=calls: calls.append(s))
        for module, first in (("quality", "train"), ("line_dedup", "dedup"), ("near_duplicates", "keep_one"), ("decontaminate", "clean"), ("bpe", "round_trip")):
            monkeypatch.setattr(getattr(corpus_pipeline, module), first, planned)
        with pytest.raises(Planned):
            stage(spark, spark.range(1).select(F.col("id").alias("doc_id"), F.lit("a").alias("text")), "/root/testdata/sf0.001")
        assert calls == [spark], name
