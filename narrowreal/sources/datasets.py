"""Derived views: narrow-real columns with the properties of the measured data sets the methods are meant for.

Each view is one SQL text (row_id, v) that Spark and DuckDB both run; {name} stands for a table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

D = lambda x: f"CAST({x} AS DOUBLE)"
_CHARGE = f"l_extendedprice * ({D(1)} - l_discount)"

#: name: (SQL, decimal digits, tables)
VIEWS: dict[str, tuple[str, int, tuple[str, ...]]] = {
    "value": ("SELECT event_id AS row_id, value AS v FROM {events}", 2, ("events",)),
    "price": ("SELECT l_orderkey * 10 + l_linenumber AS row_id, l_extendedprice AS v FROM {lineitem}", 2, ("lineitem",)),
    "quantity": ("SELECT l_orderkey * 10 + l_linenumber AS row_id, l_quantity AS v FROM {lineitem}", 0, ("lineitem",)),
    "discount": ("SELECT l_orderkey * 10 + l_linenumber AS row_id, l_discount AS v FROM {lineitem}", 2, ("lineitem",)),
    "totalprice": ("SELECT o_orderkey AS row_id, o_totalprice AS v FROM {orders}", 2, ("orders",)),
    "acctbal": ("SELECT c_custkey AS row_id, c_acctbal AS v FROM {customer}", 2, ("customer",)),
    "retail": ("SELECT p_partkey AS row_id, p_retailprice AS v FROM {part}", 1, ("part",)),
    "d_spike": (f"SELECT event_id AS row_id, CASE WHEN event_id % 100 = 0 THEN floor(value * {D(1000000)} + {D(0.5)}) / {D(100)} ELSE value END AS v FROM {{events}}", 2, ("events",)),
    "d_spike_both": (
        f"SELECT event_id AS row_id, CASE WHEN event_id % 100 = 0 THEN floor(value * {D(1000000)} + {D(0.5)}) / {D(100)} WHEN event_id % 100 = 1 THEN -(floor(value * {D(1000000)} + {D(0.5)}) / {D(100)}) ELSE value END AS v FROM {{events}}",
        2,
        ("events",),
    ),
    "d_cluster": (
        f"SELECT vec_id * 64 + pos AS row_id, CASE WHEN (vec_id * 64 + pos) % 100 = 0 THEN {D(0)} WHEN (vec_id * 64 + pos) % 100 = 50 THEN {D(400)} ELSE floor(({D(40.7)} + {D(0.09)} * abs(e)) * {D(1000000)}) / {D(1000000)} END AS v FROM {{exploded}}",
        6,
        ("exploded",),
    ),
    "d_zero": (f"SELECT vec_id * 64 + pos AS row_id, floor(e * {D(1000000)}) / {D(1000000)} AS v FROM {{exploded}}", 6, ("exploded",)),
    "d_two": (f"SELECT vec_id * 64 + pos AS row_id, floor((e + {D(2)}) * {D(1000000)}) / {D(1000000)} AS v FROM {{exploded}}", 6, ("exploded",)),
    "d_unit5": (f"SELECT vec_id * 64 + pos AS row_id, floor(e * {D(100000)}) / {D(100000)} AS v FROM {{exploded}}", 5, ("exploded",)),
    "d_charge": (f"SELECT l_orderkey * 10 + l_linenumber AS row_id, floor({_CHARGE} * ({D(1)} + l_tax) * {D(1000000)}) / {D(1000000)} AS v FROM {{lineitem}}", 6, ("lineitem",)),
    "d_disc4": (f"SELECT l_orderkey * 10 + l_linenumber AS row_id, floor({_CHARGE} * {D(10000)}) / {D(10000)} AS v FROM {{lineitem}}", 4, ("lineitem",)),
    "d_null": ("SELECT event_id AS row_id, CASE WHEN event_id % 7 = 0 THEN NULL ELSE value END AS v FROM {events}", 2, ("events",)),
    "d_const": (f"SELECT event_id AS row_id, {D(3.14)} AS v FROM {{events}}", 2, ("events",)),
}
#: The stand-ins of the experiments, in the order of their reports.
STAND_INS = ("d_cluster", "d_charge", "d_zero", "d_spike", "d_unit5", "retail", "d_disc4", "value")
_EXPLODED = "(SELECT vec_id, CAST(unnest(range(0, len(embedding))) AS BIGINT) AS pos, CAST(unnest(embedding) AS DOUBLE) AS e FROM embeddings)"


def spike_sql(percent: int) -> str:
    """events.value with that share of rows ten thousand times as large."""
    return f"SELECT event_id AS row_id, CASE WHEN event_id % 100 < {percent} THEN floor(value * {D(1000000)} + {D(0.5)}) / {D(100)} ELSE value END AS v FROM {{events}}"


def run(spark: SparkSession, sf_dir: str, sql: str, tables: tuple[str, ...]) -> DataFrame:
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    frames = {t: read(t) if t != "exploded" else read("embeddings").select("vec_id", F.posexplode("embedding").alias("pos", "e")).withColumn("e", F.col("e").cast("double")) for t in tables}
    return spark.sql(sql, **frames)


def view(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    sql, _, tables = VIEWS[name]
    return run(spark, sf_dir, sql, tables)


def digits(name: str) -> int:
    return VIEWS[name][1]


def duck(sql: str) -> str:
    """The text for DuckDB, where tables are views of their own names."""
    import re

    return re.sub(r"\{(\w+)\}", lambda m: _EXPLODED if m[1] == "exploded" else m[1], sql)
