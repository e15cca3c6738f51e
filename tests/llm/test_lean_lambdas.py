"""Line dedup's lambdas are interpreted: they take values from tables without casts or branches, and the bitmaps are the parities of the words' low bits."""

import random

from pyspark.sql import functions as F

from narrowreal.llm import line_dedup


def test_bitmaps_are_parities(spark):
    rng = random.Random(4)
    sets = [[rng.getrandbits(63) for _ in range(n)] for n in (1, 5, 63, 64, 65, 200)]
    rows = spark.createDataFrame([(k, len(t), t) for k, t in enumerate(sets)], "k int, n int, t array<long>")
    for r in rows.select("t", "n", *line_dedup._bitmaps()).collect():
        low = wide = 0
        for x in r.t:
            low ^= 1 << (x & 63)
            wide ^= (1 << (x & 63)) * (r.n > line_dedup.WIDE and x >> 6 & 1)
        assert (r.b % (1 << 64), r.c % (1 << 64)) == (low, wide)


def test_no_casts_of_values_and_no_branches_in_lambdas(spark):
    docs = spark.range(9).select(F.col("id").alias("doc_id"), F.expr("repeat('a b ', cast(id as int))").alias("text"))
    made = line_dedup._sets(line_dedup._lines(line_dedup._texts(docs)), F.array(F.lit(1).cast("long")))
    plan = made.select("t", *line_dedup._bitmaps())._jdf.queryExecution().optimizedPlan().toString()
    lambdas = [x.split("lambdafunction(")[1] for line in plan.split("\n") for x in line.split(" AS ") if "lambdafunction(" in x]
    assert len(lambdas) >= 2 and not any("as bigint)" in x or "if (" in x for x in lambdas)
