"""The join of the classes that still stand: one shuffle for both sides, the same pairs with and without a broadcast; flags of the lines to confirm."""

import random

import pytest
from pyspark.sql import functions as F

from narrowreal.llm import line_dedup


def _classes(spark):
    rng = random.Random(5)
    sets = [sorted(rng.sample(range(40), rng.randint(2, 9))) for _ in range(120)]
    rows = [(k, len(s), 0, 0, s[: len(s) - -(-80 * len(s) // 100) + 1]) for k, s in enumerate(sets)]
    return rows, spark.createDataFrame(rows, "id long, n int, b long, c long, p array<int>")


@pytest.mark.parametrize("most", [-1, 1_000_000])
def test_late_pairs(spark, monkeypatch, most):
    monkeypatch.setattr(line_dedup, "BROADCAST_IDS", most)
    rows, classes = _classes(spark)
    gone = set(range(3, 120, 7))
    got = line_dedup._late_pairs(classes, spark.createDataFrame([(i,) for i in gone], "id long"))
    want = set()
    for i, n, _, _, p in rows:
        for e, m, _, _, q in rows:
            need = -(-80 * (n + m) // 180)
            if e < i and i not in gone and min(n, m) >= 4 and 100 * min(n, m) >= 80 * max(n, m):
                if any(t == u and min(n - x, m - y) >= need for x, t in enumerate(p) for y, u in enumerate(q)):
                    want.add((i, e))
    assert want and set(map(tuple, got.collect())) == want


def test_both_sides_are_one_shuffle(spark, tmp_path):
    _classes(spark)[1].write.parquet(f"{tmp_path}/classes")
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        pairs = line_dedup._late_pairs(spark.read.parquet(f"{tmp_path}/classes"), spark.createDataFrame([(3,)], "id long"))
        pairs.collect()
        plan = pairs._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    lists = [x for x in plan[: plan.find("== Initial Plan ==")].split("\n") if "Exchange hashpartitioning(token" in x]
    assert len(lists) == 2 and sum("ReusedExchange" in x for x in lists) == 1


def test_flags_pass_what_is_named_and_little_else(spark):
    """140,000 named lines, as many as check_l has: a table of 2^17 let two of three others pass."""
    keys = spark.range(400_000).select("id", (F.col("id") % 50).cast("int").alias("line_no"))
    passed = keys.where(line_dedup._flags(keys.where("id < 140000"), "id", "line_no")).select("id")
    assert passed.where("id < 140000").count() == 140_000
    assert passed.count() < 140_000 + 0.15 * 260_000
