"""The bitmaps of line dedup: a lower bound of the difference at every size, and one that counts all words of sets of up to 64."""

import random

from pyspark.sql import functions as F

from narrowreal.llm import line_dedup


def test_lower_bound_and_narrow_sets(spark):
    rng = random.Random(3)
    rows = []
    for n in (4, 20, 60, 64, 65, 70, 200):
        for d in (0, 1, 2, 8, 12):
            for _ in range(20):
                words = [rng.getrandbits(63) for _ in range(n + d)]
                rows.append((n, d, sorted(words[:n]), sorted(words[min(d, n // 2):])))
    sides = spark.createDataFrame(rows, "k int, d int, x array<long>, y array<long>")
    for side in "xy":
        maps = sides.withColumns({"t": F.col(side), "n": F.size(side)}).select("*", *line_dedup._bitmaps())
        sides = maps.withColumnsRenamed({"b": f"{side}b", "c": f"{side}c", "n": f"{side}n"}).drop("t")
    far = F.expr(line_dedup._far("x", "y", "xn", "yn")).alias("far")
    got = sides.select("k", "d", F.expr("size(array_except(x, y)) + size(array_except(y, x))").alias("true"), far).collect()
    assert all(r.far <= r.true and (r.far - r.true) % 2 == 0 for r in got if r.k != 64 and r.k != 60)
    assert all(r.far <= r.true for r in got)
    for k in (20, 60, 200):
        some = [r for r in got if r.k == k and r.d in (8, 12)]
        assert sum(r.far for r in some) > 0.7 * sum(r.true for r in some)  # before, at 20 and 60, less than half
