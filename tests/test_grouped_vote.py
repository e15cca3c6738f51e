"""The grouped vote has no majority to rely on: ties, nulls, negative values, and the query against its SQL."""

import duckdb

from narrowreal import surface


def test_grouped_vote_is_the_most_frequent_value(spark, tmp_path):
    rows = [("a", v) for v in (1.5, 7.0, 7.9, 1.0, 3.0, 4.0, 5.0)]  # 1 and 7 tie, neither has half
    rows += [("b", v) for v in (-0.5, -0.1, 9.0, 8.0, 256.5, 512.0, 0.25)]  # 0 three times, -1 twice
    rows += [("c", v) for v in (None, None, 2.0)] + [("d", None), (None, 300.0), (None, 44.0), (None, 43.0)]
    rows += [("e", v) for v in (-2.0, -2.5, -2.9, 254.0, 253.5)]  # -3 twice, -2, 254 and 253 once
    spark.createDataFrame(rows, "event_type string, value double").write.parquet(f"{tmp_path}/events.parquet")
    got = {r.event_type: r.voted for r in surface.r_udf_grouped(spark, str(tmp_path)).collect()}
    assert got == {"a": 1, "b": 0, "c": None, "d": None, None: 44, "e": -3}
    c = duckdb.connect()
    c.sql(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    assert got == dict(c.sql(surface.SQL["r_udf_grouped"]).fetchall())


def test_grouped_vote_agrees_with_its_sql(spark):
    for sf in ("sf0.001", "sf0.01", "sf0.1"):
        c = duckdb.connect()
        c.sql(f"CREATE VIEW events AS SELECT * FROM '/root/testdata/{sf}/events.parquet'")
        got = surface.r_udf_grouped(spark, f"/root/testdata/{sf}").collect()
        assert sorted(map(tuple, got)) == sorted(c.sql(surface.SQL["r_udf_grouped"]).fetchall())
