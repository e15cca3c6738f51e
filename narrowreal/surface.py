"""The relational and streaming surface around the methods, exercised through encoded columns.

Float operands come from planes and are decoded for result rows only; sums of money are integers of the last digit.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from narrowreal.functions import sqlfuncs
from narrowreal.operators import segments
from narrowreal.operators.encoded import Encoded, encode
from narrowreal.plans.predicate import Pred, among, between
from narrowreal.plans.spec import ColumnSpec
from narrowreal.sources import segment_source
from narrowreal.streaming import ingest

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def table(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


def enc(spark: SparkSession, sf: str, name: str, col: str, p: int = 2, keep: list[str] = ()) -> Encoded:
    return encode(table(spark, sf, name).select(*keep, col), col, ColumnSpec(p))


def units(c: Column | str, p: int = 2) -> Column:
    """A p-digit value as an integer of its last digit."""
    return F.floor((F.col(c) if isinstance(c, str) else c) * 10.0**p + 0.5).cast("long")


U = lambda c: f"CAST(floor({c} * CAST(100 AS DOUBLE) + CAST(0.5 AS DOUBLE)) AS BIGINT)"

# -- readers ---------------------------------------------------------------------------------------------------------------
_SCAN = "SELECT event_id, value FROM events WHERE value > 20"


def _reread(kind: str) -> Query:
    def run(spark, sf):
        path = ingest.scratch(spark, f"scan-{kind}")
        rows = table(spark, sf, "events").select("event_id", "value")
        rows.write.format(kind).options(**({"header": "true"} if kind == "csv" else {})).save(path)
        back = spark.read.format(kind).schema("event_id long, value double").options(**({"header": "true"} if kind == "csv" else {})).load(path)
        return encode(back, "value", ColumnSpec(2)).where(Pred(">", 20.0)).decode().select("event_id", "value")

    return run


for _k in ("csv", "json", "orc"):
    query(f"r_scan_{_k}", _SCAN)(_reread(_k))


@query("r_scan_parquet", _SCAN)
def r_scan_parquet(spark, sf):
    """Planes written to Parquet and filtered there: the rewritten predicate is pushed to the files, only planes are read."""
    path = ingest.scratch(spark, "planes")
    e = enc(spark, sf, "events", "value", keep=["event_id"])
    e.df.write.parquet(path)
    return e.on(spark.read.schema(e.df.schema).parquet(path)).where(Pred(">", 20.0)).decode().select("event_id", "value")


@query("r_scan_source", _SCAN)
def r_scan_source(spark, sf):
    """The segment source with the filter pushed into its reader."""
    segment_source.register(spark)
    path = ingest.scratch(spark, "segments")
    segments.encode(table(spark, sf, "events"), "value", ColumnSpec(2), "event_id", 4096).write.parquet(path)
    key = "spark.sql.python.filterPushdown.enabled"
    before = spark.conf.get(key, "false")
    spark.conf.set(key, "true")
    try:
        found = spark.read.format("narrowreal").option("path", path).load().where("value > 20")
        found = found.select(F.col("key").alias("event_id"), "value")
        found._jdf.queryExecution().executedPlan()  # planned while pushing is on
        return found
    finally:
        spark.conf.set(key, before)


# -- scalar functions --------------------------------------------------------------------------------------------------------
@query("r_project_math", "SELECT event_id, CAST(floor(value / 2) AS BIGINT) AS half, CAST(value > 10 AS INTEGER) AS big FROM events")
def r_project_math(spark, sf):
    e = enc(spark, sf, "events", "value", keep=["event_id"])
    return e.df.select("event_id", F.floor(e.value() / 2).alias("half"), e.condition(Pred(">", 10.0)).cast("int").alias("big"))


@query("r_string_fn", "SELECT p_partkey, upper(p_name) AS name, length(p_brand) AS n, replace(p_type, 'E', '3') AS kind FROM part WHERE p_retailprice < 950")
def r_string_fn(spark, sf):
    e = enc(spark, sf, "part", "p_retailprice", 1, ["p_partkey", "p_name", "p_brand", "p_type"])
    return e.where(Pred("<", 950.0)).df.select("p_partkey", F.upper("p_name").alias("name"), F.length("p_brand").cast("long").alias("n"), F.replace("p_type", F.lit("E"), F.lit("3")).alias("kind"))


@query("r_date_fn", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, CAST(date_trunc('month', o_orderdate) AS DATE) AS first_day FROM orders WHERE o_totalprice >= 400000")
def r_date_fn(spark, sf):
    e = enc(spark, sf, "orders", "o_totalprice", 2, ["o_orderkey", "o_orderdate"])
    return e.where(Pred(">=", 400000.0)).df.select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.trunc("o_orderdate", "month").alias("first_day"))


@query("r_json_props", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events WHERE value < 5")
def r_json_props(spark, sf):
    return enc(spark, sf, "events", "value", keep=["event_id", "props"]).where(Pred("<", 5.0)).df.select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("r_array_fn", "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS up FROM embeddings")
def r_array_fn(spark, sf):
    return table(spark, sf, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("up"))


@query("r_map_fn", "SELECT event_type, max(event_id) AS last FROM events GROUP BY event_type")
def r_map_fn(spark, sf):
    one = table(spark, sf, "events").groupBy("event_type").agg(F.max("event_id").alias("last")).select(F.create_map("event_type", "last").alias("m"))
    return one.select(F.explode("m").alias("event_type", "last"))


@query("r_case_when", "SELECT CASE WHEN value < 5 THEN 'low' WHEN value < 50 THEN 'mid' ELSE 'high' END AS band, count(*) AS n FROM events GROUP BY 1")
def r_case_when(spark, sf):
    e = enc(spark, sf, "events", "value")
    band = F.when(e.condition(Pred("<", 5.0)), "low").when(e.condition(Pred("<", 50.0)), "mid").otherwise("high")
    return e.df.groupBy(band.alias("band")).agg(F.count("*").alias("n"))


# -- predicates ---------------------------------------------------------------------------------------------------------------
@query("r_pred_tree", "SELECT event_id FROM events WHERE (value > 10 AND NOT value BETWEEN 15 AND 20) OR value = 4.29")
def r_pred_tree(spark, sf):
    return enc(spark, sf, "events", "value", keep=["event_id"]).where((Pred(">", 10.0) & ~between(15.0, 20.0)) | Pred("=", 4.29)).df.select("event_id")


@query("r_in_list", "SELECT event_id FROM events WHERE value IN (4.29, 5.55, 10, 99.999)")
def r_in_list(spark, sf):
    return enc(spark, sf, "events", "value", keep=["event_id"]).where(among([4.29, 5.55, 10.0, 99.999])).df.select("event_id")


@query("r_like", "SELECT p_partkey FROM part WHERE p_name LIKE '%ring%' AND p_retailprice > 950.5")
def r_like(spark, sf):
    return enc(spark, sf, "part", "p_retailprice", 1, ["p_partkey", "p_name"]).where(Pred(">", 950.5)).df.where("p_name like '%ring%'").select("p_partkey")


@query("r_null_logic", "SELECT count(*) AS rows, count(v) AS known, count_if(v > 10) AS over, count_if(NOT v > 10) AS not_over, count_if(v IS NULL) AS missing FROM (SELECT CASE WHEN event_id % 7 = 0 THEN NULL ELSE value END AS v FROM events)")
def r_null_logic(spark, sf):
    v = table(spark, sf, "events").select(F.when(F.col("event_id") % 7 != 0, F.col("value")).alias("v"))
    e = encode(v, "v", ColumnSpec(2))
    over = e.condition(Pred(">", 10.0))
    return e.df.agg(F.count("*").alias("rows"), F.count_if(e.valid).alias("known"), F.count_if(over).alias("over"), F.count_if(~over).alias("not_over"), F.count_if(~e.valid).alias("missing"))


# -- joins ----------------------------------------------------------------------------------------------------------------------
_OC = "SELECT o_orderkey, c_mktsegment, o_totalprice FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_totalprice > 300000"


def _orders_customers(hint: str) -> Query:
    def run(spark, sf):
        e = enc(spark, sf, "orders", "o_totalprice", 2, ["o_orderkey", "o_custkey"]).where(Pred(">", 300000.0))
        c = table(spark, sf, "customer").select("c_custkey", "c_mktsegment")
        return e.on(e.df.join(c.hint(hint), F.col("o_custkey") == F.col("c_custkey"))).decode().select("o_orderkey", "c_mktsegment", "o_totalprice")

    return run


for _k, _h in (("merge", "merge"), ("hash", "shuffle_hash")):
    query(f"r_join_{_k}", _OC)(_orders_customers(_h))


@query("r_join_broadcast", "SELECT c_custkey, n_name, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE c_acctbal < 0")
def r_join_broadcast(spark, sf):
    e = enc(spark, sf, "customer", "c_acctbal", 2, ["c_custkey", "c_nationkey"]).where(Pred("<", 0.0))
    small = F.broadcast(table(spark, sf, "nation")), F.broadcast(table(spark, sf, "region"))  # 25 and 5 rows
    met = e.df.join(small[0], F.col("c_nationkey") == F.col("n_nationkey")).join(small[1], F.col("n_regionkey") == F.col("r_regionkey"))
    return met.select("c_custkey", "n_name", "r_name")


for _k, _j in (("left", "LEFT"), ("full", "FULL")):

    @query(f"r_join_{_k}", f"SELECT c_custkey, o_orderkey FROM customer {_j} JOIN (SELECT * FROM orders WHERE o_totalprice > 480000) ON o_custkey = c_custkey AND c_acctbal > 5000")
    def r_join_outer(spark, sf, how=_k):
        e = enc(spark, sf, "orders", "o_totalprice", 2, ["o_orderkey", "o_custkey"]).where(Pred(">", 480000.0))
        c = enc(spark, sf, "customer", "c_acctbal", 2, ["c_custkey"])
        flagged = c.df.withColumn("rich", c.condition(Pred(">", 5000.0))).select("c_custkey", "rich")
        return flagged.join(e.df, (F.col("o_custkey") == F.col("c_custkey")) & F.col("rich"), how).select("c_custkey", "o_orderkey")


for _k, _w in (("semi", "EXISTS"), ("anti", "NOT EXISTS")):

    @query(f"r_join_{_k}", f"SELECT c_custkey FROM customer WHERE {_w} (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 450000)")
    def r_join_semi(spark, sf, how=f"left_{_k}"):
        e = enc(spark, sf, "orders", "o_totalprice", 2, ["o_custkey"]).where(Pred(">", 450000.0))
        return table(spark, sf, "customer").select("c_custkey").join(e.df, F.col("o_custkey") == F.col("c_custkey"), how)


@query("r_join_cross", "SELECT r_name, n_name FROM region CROSS JOIN nation")
def r_join_cross(spark, sf):
    return F.broadcast(table(spark, sf, "region").select("r_name")).crossJoin(table(spark, sf, "nation").select("n_name"))  # 5 by 25 rows


@query("r_join_on_planes", "SELECT l_orderkey, l_linenumber, p_partkey FROM lineitem JOIN part ON floor(l_extendedprice * 10 + 0.5) / 10 = p_retailprice WHERE l_extendedprice < 1000 AND l_extendedprice = floor(l_extendedprice * 10 + 0.5) / 10")
def r_join_on_planes(spark, sf):
    """Equality of values as equality of planes, both sides in one layout: nothing is decoded."""
    spec = ColumnSpec(2, 0.0, 1000.0)
    x = encode(table(spark, sf, "lineitem").where("l_extendedprice < 1000").select("l_orderkey", "l_linenumber", "l_extendedprice"), "l_extendedprice", spec, "k")
    y = encode(table(spark, sf, "part").where("p_retailprice < 1000").select("p_partkey", "p_retailprice"), "p_retailprice", spec, "k")
    return x.df.join(y.df, x.names).select("l_orderkey", "l_linenumber", "p_partkey")


@query("r_join_range", "SELECT p_brand, count(*) AS n FROM part JOIN supplier ON s_acctbal BETWEEN p_retailprice - 2 AND p_retailprice + 2 GROUP BY p_brand")
def r_join_range(spark, sf):
    """Band join: both sides meet by cells of the band's width (each left row looks at its cell and its neighbours), then the exact test."""
    p = table(spark, sf, "part").select("p_brand", "p_retailprice").withColumn("cell", F.floor(F.col("p_retailprice") / 4).cast("long"))
    p = p.withColumn("cell", F.explode(F.array(F.col("cell") - 1, F.col("cell"), F.col("cell") + 1)))
    s = table(spark, sf, "supplier").select("s_acctbal").withColumn("cell", F.floor(F.col("s_acctbal") / 4).cast("long"))
    return p.join(s, "cell").where("s_acctbal between p_retailprice - 2 and p_retailprice + 2").groupBy("p_brand").agg(F.count("*").alias("n"))


@query("r_join_interval", "SELECT a.event_id AS first_id, b.event_id AS next_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 30 MINUTE")
def r_join_interval(spark, sf):
    ev = table(spark, sf, "events").select("event_id", "user_id", "ts")
    cell = F.floor(F.unix_timestamp("ts") / 1800).cast("long")
    a = ev.select(F.col("event_id").alias("first_id"), "user_id", F.col("ts").alias("t0"), F.explode(F.array(cell, cell + 1)).alias("cell"))
    b = ev.select(F.col("event_id").alias("next_id"), "user_id", F.col("ts").alias("t1"), cell.alias("cell"))
    return a.join(b, ["user_id", "cell"]).where("t1 > t0 and t1 <= t0 + interval 30 minutes").select("first_id", "next_id")


@query("r_join_asof", "SELECT o.event_id, e.event_id AS error_id FROM (SELECT * FROM events WHERE event_type <> 'error') o ASOF LEFT JOIN (SELECT user_id, ts, event_id FROM events WHERE event_type = 'error') e ON o.user_id = e.user_id AND o.ts >= e.ts")
def r_join_asof(spark, sf):
    """Union and a running last value: one shuffle by key, no pairs."""
    ev = table(spark, sf, "events").select("event_id", "user_id", "ts", "event_type")
    marked = ev.withColumn("error_id", F.when(F.col("event_type") == "error", F.col("event_id")))
    w = Window.partitionBy("user_id").orderBy("ts", F.col("error_id").isNull()).rowsBetween(Window.unboundedPreceding, 0)
    return marked.withColumn("error_id", F.last("error_id", True).over(w)).where("event_type <> 'error'").select("event_id", "error_id")


# -- aggregates -------------------------------------------------------------------------------------------------------------------
@query("r_agg_basic", f"SELECT l_returnflag, l_linestatus, count(*) AS n, sum({U('l_extendedprice')})::BIGINT AS cents, min(l_extendedprice) AS lo, max(l_extendedprice) AS hi FROM lineitem GROUP BY ALL")
def r_agg_basic(spark, sf):
    e = enc(spark, sf, "lineitem", "l_extendedprice", 2, ["l_returnflag", "l_linestatus"])
    s = F.struct(*e.names)
    got = e.df.groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum(units(e.value())).alias("cents"), F.min(s).alias("a"), F.max(s).alias("b"))
    value = lambda c: F.round(reduce(Column.__add__, [F.shiftleft(F.col(f"{c}.{n}").cast("long"), sh) for n, sh in zip(e.names, e.lay.shifts)], F.lit(e.lay.base).cast("long")) * 2.0**-e.lay.f, 2)
    return got.select("l_returnflag", "l_linestatus", "n", "cents", value("a").alias("lo"), value("b").alias("hi"))


@query("r_agg_distinct", "SELECT l_returnflag, count(DISTINCT l_extendedprice) AS prices, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY l_returnflag")
def r_agg_distinct(spark, sf):
    e = enc(spark, sf, "lineitem", "l_extendedprice", 2, ["l_returnflag", "l_suppkey"])
    return e.df.groupBy("l_returnflag").agg(F.countDistinct(*e.names).alias("prices"), F.countDistinct("l_suppkey").alias("suppliers"))


def _cents(spark, sf) -> DataFrame:
    e = enc(spark, sf, "lineitem", "l_extendedprice", 2, ["l_returnflag", "l_linestatus"])
    return e.df.select("l_returnflag", "l_linestatus", units(e.value()).alias("c"))


_SUMS = f"count(*) AS n, sum({U('l_extendedprice')})::BIGINT AS cents FROM lineitem GROUP BY"
_AGGS = (F.count, "n"), (F.sum, "cents")


@query("r_rollup", f"SELECT l_returnflag, l_linestatus, {_SUMS} ROLLUP (l_returnflag, l_linestatus)")
def r_rollup(spark, sf):
    return _cents(spark, sf).rollup("l_returnflag", "l_linestatus").agg(F.count("c").alias("n"), F.sum("c").alias("cents"))


@query("r_cube", f"SELECT l_returnflag, l_linestatus, {_SUMS} CUBE (l_returnflag, l_linestatus)")
def r_cube(spark, sf):
    return _cents(spark, sf).cube("l_returnflag", "l_linestatus").agg(F.count("c").alias("n"), F.sum("c").alias("cents"))


@query("r_grouping_sets", f"SELECT l_returnflag, l_linestatus, {_SUMS} GROUPING SETS ((l_returnflag), (l_linestatus))")
def r_grouping_sets(spark, sf):
    flag, status = F.col("l_returnflag"), F.col("l_linestatus")
    return _cents(spark, sf).groupingSets([[flag], [status]], flag, status).agg(F.count("c").alias("n"), F.sum("c").alias("cents"))


@query("r_pivot", "SELECT l_returnflag, count_if(l_linestatus = 'F') AS f, count_if(l_linestatus = 'O') AS o FROM lineitem WHERE l_quantity > 25 GROUP BY l_returnflag")
def r_pivot(spark, sf):
    e = enc(spark, sf, "lineitem", "l_quantity", 0, ["l_returnflag", "l_linestatus"]).where(Pred(">", 25.0))
    got = e.df.groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1)))
    return got.select("l_returnflag", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o"))


@query("r_having", f"SELECT l_suppkey, sum({U('l_extendedprice')})::BIGINT AS cents FROM lineitem GROUP BY l_suppkey HAVING sum({U('l_extendedprice')}) > 3000000000")
def r_having(spark, sf):
    e = enc(spark, sf, "lineitem", "l_extendedprice", 2, ["l_suppkey"])
    return e.df.groupBy("l_suppkey").agg(F.sum(units(e.value())).alias("cents")).where("cents > 3000000000")


@query("r_mode", "SELECT event_type, first(value ORDER BY c DESC, value) AS v FROM (SELECT event_type, value, count(*) AS c FROM events GROUP BY ALL) GROUP BY event_type")
def r_mode(spark, sf):
    e = enc(spark, sf, "events", "value", keep=["event_type"])
    counts = e.df.groupBy("event_type", e.code().alias("c")).count()
    best = counts.groupBy("event_type").agg(F.min(F.struct((-F.col("count")).alias("n"), "c")).alias("m"))
    return best.select("event_type", F.round(F.col("m.c") * 2.0**-e.lay.f, 2).alias("v"))


@query("r_max_by", "SELECT user_id, arg_max(event_id, (value, event_id)) AS event_id FROM events GROUP BY user_id")
def r_max_by(spark, sf):
    e = enc(spark, sf, "events", "value", keep=["user_id", "event_id"])
    return e.df.groupBy("user_id").agg(F.max_by("event_id", F.struct(*e.names, "event_id")).alias("event_id"))


@query("r_approx_distinct", f"SELECT count(DISTINCT CAST(floor(l_extendedprice * CAST(256 AS DOUBLE)) AS BIGINT)) AS exact, true AS near FROM lineitem")
def r_approx_distinct(spark, sf):
    """The sketch's count of distinct codes against the exact one: within five standard errors."""
    e = enc(spark, sf, "lineitem", "l_extendedprice", 2)
    got = e.df.agg(F.approx_count_distinct(e.code(), 0.02).alias("about"), F.countDistinct(*e.names).alias("exact"))
    return got.select("exact", (F.abs(F.col("about") - F.col("exact")) <= 0.1 * F.col("exact")).alias("near"))


@query("r_approx_percentile", "SELECT CAST(q AS DOUBLE) AS q, true AS near FROM (VALUES (0.25), (0.5), (0.75)) t(q)")
def r_approx_percentile(spark, sf):
    """Approximate percentiles of the codes: their true ranks are within a thousandth of what was asked for."""
    e, asked = enc(spark, sf, "lineitem", "l_extendedprice", 2), [0.25, 0.5, 0.75]
    found = F.broadcast(e.df.agg(F.percentile_approx(e.code(), asked, 10_000).alias("found")))  # one row
    at = lambda i: F.col("found")[i]
    counts = [F.count_if(F.col("c") < at(i)).alias(f"below{i}") for i in range(3)] + [F.count_if(F.col("c") <= at(i)).alias(f"upto{i}") for i in range(3)]
    ranks = e.df.select(e.code().alias("c")).crossJoin(found).agg(F.count("*").alias("n"), *counts)
    near = lambda i, q: (F.col(f"below{i}") <= (q + 0.001) * F.col("n")) & (F.col(f"upto{i}") >= (q - 0.001) * F.col("n"))
    return ranks.select(F.inline(F.array(*(F.struct(F.lit(q).alias("q"), near(i, q).alias("near")) for i, q in enumerate(asked)))))


@query("r_percentile_planes", "SELECT q, v FROM (SELECT unnest([0.25, 0.5, 0.9]) AS q, unnest(quantile_disc(l_extendedprice, [0.25, 0.5, 0.9])) AS v FROM lineitem)")
def r_percentile_planes(spark, sf):
    """Exact discrete percentiles digit by digit: a histogram of at most 256 bins a plane and quantile, k passes, no sort."""
    e = enc(spark, sf, "lineitem", "l_extendedprice", 2)
    n = e.df.where(e.valid).count()
    rows = []
    for q in (0.25, 0.5, 0.9):
        import math

        rank, prefix, code = max(1, math.ceil(q * n)), F.lit(True), e.lay.base
        for name, shift in zip(e.names, e.lay.shifts):
            for r in e.df.where(prefix).groupBy(F.col(name).alias("b")).count().orderBy("b").collect():  # at most 256 rows
                if rank <= r["count"]:
                    break
                rank -= r["count"]
            prefix, code = prefix & (F.col(name) == r.b), code + (int(r.b) << shift)
        rows.append((q, round(code * 2.0**-e.lay.f, 2)))
    return spark.createDataFrame(rows, "q double, v double").withColumn("q", F.col("q").cast("decimal(3,2)"))


# -- windows ----------------------------------------------------------------------------------------------------------------------
@query("r_win_rank", "SELECT event_id, rank() OVER w AS r, dense_rank() OVER w AS d, row_number() OVER (PARTITION BY user_id ORDER BY value DESC, event_id) AS n FROM events WINDOW w AS (PARTITION BY user_id ORDER BY value DESC)")
def r_win_rank(spark, sf):
    e = enc(spark, sf, "events", "value", keep=["user_id", "event_id"])
    down = [F.col(n).desc() for n in e.names]  # planes in order sort as values do
    w = Window.partitionBy("user_id").orderBy(*down)
    full = Window.partitionBy("user_id").orderBy(*down, "event_id")
    return e.df.select("event_id", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("d"), F.row_number().over(full).cast("long").alias("n"))


@query("r_win_lag", "SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def r_win_lag(spark, sf):
    e = enc(spark, sf, "events", "value", keep=["user_id", "event_id", "ts"])
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return e.df.withColumn("__v", e.value()).select("event_id", F.lag("__v").over(w).alias("before"), F.lead("__v").over(w).alias("after"))


@query("r_win_rows", f"SELECT event_id, sum({U('value')}) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)::BIGINT AS cents FROM events")
def r_win_rows(spark, sf):
    e = enc(spark, sf, "events", "value", keep=["user_id", "event_id", "ts"])
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    return e.df.select("event_id", F.sum(units(e.value())).over(w).alias("cents"))


@query("r_win_range", f"SELECT o_orderkey, sum({U('o_totalprice')}) OVER (PARTITION BY o_custkey ORDER BY CAST(epoch(o_orderdate) AS BIGINT) RANGE BETWEEN 2592000 PRECEDING AND CURRENT ROW)::BIGINT AS cents FROM orders")
def r_win_range(spark, sf):
    e = enc(spark, sf, "orders", "o_totalprice", 2, ["o_orderkey", "o_custkey", "o_orderdate"])
    w = Window.partitionBy("o_custkey").orderBy(F.unix_timestamp("o_orderdate")).rangeBetween(-2_592_000, 0)
    return e.df.select("o_orderkey", F.sum(units(e.value())).over(w).alias("cents"))


@query("r_win_ntile", "SELECT event_id, ntile(4) OVER (PARTITION BY user_id ORDER BY value, event_id) AS t FROM events")
def r_win_ntile(spark, sf):
    e = enc(spark, sf, "events", "value", keep=["user_id", "event_id"])
    return e.df.select("event_id", F.ntile(4).over(Window.partitionBy("user_id").orderBy(*e.names, "event_id")).cast("long").alias("t"))


@query("r_win_first_last", "SELECT DISTINCT user_id, first_value(value) OVER w AS a, last_value(value) OVER w AS b FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def r_win_first_last(spark, sf):
    e = enc(spark, sf, "events", "value", keep=["user_id", "event_id", "ts"])
    order, v = F.struct("ts", "event_id"), e.value()
    return e.df.groupBy("user_id").agg(F.min_by(v, order).alias("a"), F.max_by(v, order).alias("b"))


# -- order and sets ----------------------------------------------------------------------------------------------------------------
@query("r_sort_planes", "SELECT o_orderkey, o_totalprice, CAST(row_number() OVER (ORDER BY o_totalprice, o_orderkey) - 1 AS BIGINT) AS place FROM orders")
def r_sort_planes(spark, sf):
    """Global order by planes: a range shuffle, then places from the counts of the ranges before (a row a partition)."""
    e = enc(spark, sf, "orders", "o_totalprice", 2, ["o_orderkey"])
    path = ingest.scratch(spark, "sorted")
    ranged = e.df.repartitionByRange(*e.names, "o_orderkey").withColumn("part", F.spark_partition_id())
    ranged.write.parquet(path)
    ranged = spark.read.schema(ranged.schema).parquet(path)
    counts = ranged.groupBy("part").count()
    before = counts.withColumn("before", F.coalesce(F.sum("count").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    w = Window.partitionBy("part").orderBy(*e.names, "o_orderkey")
    placed = ranged.join(F.broadcast(before.select("part", "before")), "part").withColumn("place", F.row_number().over(w) - 1 + F.col("before"))
    return placed.select("o_orderkey", e.value().alias("o_totalprice"), F.col("place").cast("long").alias("place"))


@query("r_topk_planes", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 100")
def r_topk_planes(spark, sf):
    """Plane 1 alone tells a threshold that at least k rows reach; only rows at or over it are sorted."""
    k = 100
    e = enc(spark, sf, "orders", "o_totalprice", 2, ["o_orderkey"])
    left, edge = k, 0
    for r in e.df.groupBy(F.col(e.names[0]).alias("b")).count().orderBy(F.desc("b")).collect():  # at most 256 rows
        edge, left = r.b, left - r["count"]
        if left <= 0:
            break
    near = e.df.where(F.col(e.names[0]) >= F.lit(edge))
    return e.on(near.orderBy(*[F.col(n).desc() for n in e.names], "o_orderkey").limit(k)).decode().select("o_orderkey", "o_totalprice")


@query("r_limit", "SELECT event_id, value FROM events ORDER BY event_id LIMIT 10")
def r_limit(spark, sf):
    e = enc(spark, sf, "events", "value", keep=["event_id"])
    return e.on(e.df.orderBy("event_id").limit(10)).decode().select("event_id", "value")


def _balances(spark, sf, hundreds: bool) -> tuple[DataFrame, DataFrame, Encoded]:
    spec = ColumnSpec(2, -1000.0, 10000.0)
    a = encode(table(spark, sf, "customer").select(F.floor(F.col("c_acctbal") / 100).cast("double").alias("b")), "b", spec)
    b = encode(table(spark, sf, "supplier").select(F.floor(F.col("s_acctbal") / 100).cast("double").alias("b")), "b", spec)
    return a.df, b.df, a


_SETS = "SELECT floor(c_acctbal / 100) AS b FROM customer {} SELECT floor(s_acctbal / 100) AS b FROM supplier"
for _k, _s, _f in (("union", "UNION ALL", DataFrame.unionAll), ("union_distinct", "UNION", lambda a, b: a.unionAll(b).distinct()), ("intersect", "INTERSECT", DataFrame.intersect), ("except", "EXCEPT", DataFrame.subtract)):

    @query(f"r_{_k}", _SETS.format(_s))
    def r_sets(spark, sf, f=_f):
        """Set operations on planes; one layout on both sides makes equal values equal rows."""
        a, b, e = _balances(spark, sf, True)
        return e.on(f(a, b)).decode().select("b")


@query("r_bitmap_and_or", "SELECT count_if(a AND b) AS both, count_if(a OR b) AS either FROM (SELECT value > 20 AS a, event_type = 'click' AS b FROM events)")
def r_bitmap_and_or(spark, sf):
    """Filters exported as bitmaps a bucket of row ids, joined and counted."""
    e = enc(spark, sf, "events", "value", keep=["event_id", "event_type"])

    def bitmap(cond: Column, name: str) -> DataFrame:
        return e.df.where(cond).groupBy(F.bitmap_bucket_number("event_id").alias("k")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("event_id")).alias(name))

    a, b = bitmap(e.condition(Pred(">", 20.0)), "m"), bitmap(F.col("event_type") == "click", "m")
    either = a.unionAll(b).groupBy("k").agg(F.bitmap_or_agg("m").alias("o"), F.bitmap_and_agg("m").alias("x"), F.count("*").alias("n"))
    return either.agg(F.sum(F.when(F.col("n") == 2, F.bitmap_count("x")).otherwise(0)).alias("both"), F.sum(F.bitmap_count("o")).alias("either"))


# -- streams ------------------------------------------------------------------------------------------------------------------------
_SPEC = ColumnSpec(2, 0.0, 1_000_000.0)


def _stream(spark, sf) -> Encoded:
    e = ingest.encoded_stream(spark, sf, _SPEC)
    return e.on(e.df.withColumn("c", e.code()).withWatermark("ts", "10 minutes"))


_CODE = "CAST(floor(value * CAST(256 AS DOUBLE)) AS BIGINT)"


def _windowed(df: DataFrame, slide: str | None = None) -> DataFrame:
    got = df.groupBy(F.window("ts", "6 hours", slide), "event_type").agg(F.count("*").alias("n"), F.sum("c").alias("code_sum"))
    return got.select(F.col("window.start").alias("start"), "event_type", "n", "code_sum")


def _clock(df: DataFrame) -> DataFrame:
    return df.withColumn("start", ingest.wall_clock(F.col("start")))


@query("r_stream_tumbling", f"SELECT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') AS start, event_type, count(*) AS n, sum({_CODE})::BIGINT AS code_sum FROM events GROUP BY 1, 2")
def r_stream_tumbling(spark, sf):
    return _clock(ingest.finish(_windowed(_stream(spark, sf).df), "complete"))


@query("r_stream_sliding", f"SELECT start, event_type, count(*) AS n, sum({_CODE})::BIGINT AS code_sum FROM (SELECT *, time_bucket(INTERVAL 3 HOUR, ts, TIMESTAMP '1970-01-01') - d * INTERVAL 3 HOUR AS start FROM events, range(2) t(d)) GROUP BY 1, 2")
def r_stream_sliding(spark, sf):
    return _clock(ingest.finish(_windowed(_stream(spark, sf).df, "3 hours"), "complete"))


@query("r_stream_session", "SELECT user_id, count(*) AS sessions, CAST(sum(n) AS BIGINT) AS events FROM (SELECT user_id, s, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 2 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY ALL) GROUP BY user_id")
def r_stream_session(spark, sf):
    df = _stream(spark, sf).df
    sessions = ingest.finish(df.groupBy(F.session_window("ts", "2 hours"), "user_id").agg(F.count("*").alias("n")).select("session_window.start", "user_id", "n"), "complete")
    return sessions.groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("events"))


@query("r_stream_dedup", "SELECT DISTINCT user_id, event_type, value FROM events")
def r_stream_dedup(spark, sf):
    e = ingest.encoded_stream(spark, sf, _SPEC)
    got = e.df.select("user_id", "event_type", *e.names).dropDuplicates()
    return e.on(ingest.finish(got)).decode().select("user_id", "event_type", "value")


_TUMBLING = f"SELECT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') AS start, event_type, count(*) AS n, sum({_CODE})::BIGINT AS code_sum FROM events GROUP BY 1, 2"


@query("r_stream_late", f"SELECT * FROM ({_TUMBLING}) WHERE start + INTERVAL 6 HOUR <= (SELECT max(ts) - INTERVAL 10 MINUTE FROM events)")
def r_stream_late(spark, sf):
    """Windows closed by the watermark in append mode: a subset of the batch windows, each whole."""
    return _clock(ingest.finish(_windowed(_stream(spark, sf).df)))


@query("r_stream_stateful", f"SELECT user_id, count(*) AS n, sum({_CODE})::BIGINT AS code_sum FROM events GROUP BY user_id")
def r_stream_stateful(spark, sf):
    e = ingest.encoded_stream(spark, sf, _SPEC)
    update, out, state = ingest.running_code_sums("user_id", "c")
    grouped = e.df.select("user_id", e.code().alias("c")).groupBy("user_id").applyInPandasWithState(update, out, state, "update", "NoTimeout")
    return ingest.finish(grouped, "update")


@query("r_stream_static_join", "SELECT n_name, count(*) AS n FROM events JOIN customer ON user_id = c_custkey JOIN nation ON c_nationkey = n_nationkey WHERE value > 20 GROUP BY n_name")
def r_stream_static_join(spark, sf):
    e = ingest.encoded_stream(spark, sf, _SPEC).where(Pred(">", 20.0))
    who = table(spark, sf, "customer").join(F.broadcast(table(spark, sf, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name")
    return ingest.finish(e.df.join(who, F.col("user_id") == F.col("c_custkey")).groupBy("n_name").agg(F.count("*").alias("n")), "complete")


@query("r_stream_segments", "SELECT event_id, value FROM events WHERE value > 20")
def r_stream_segments(spark, sf):
    folder = ingest.scratch(spark, "stream-segments")
    ingest.ingest_segments(ingest.events_stream(spark, sf), "value", ColumnSpec(2), "event_id", folder, 4096, "ts")
    s = spark.read.schema(segments.fields()).parquet(folder)
    got = segments.values_where(s, Pred(">", 20.0))
    return got.select(F.col("key").alias("event_id"), "value")


# -- functions ------------------------------------------------------------------------------------------------------------------------
@query("r_udf_scalar", "SELECT event_id, CAST(floor(value * CAST(256 AS DOUBLE)) AS BIGINT) AS code, value FROM events")
def r_udf_scalar(spark, sf):
    sqlfuncs.register(spark)
    return spark.sql("SELECT event_id, nr_encode(value, 2) AS code, nr_decode(nr_encode(value, 2), 2) AS value FROM {e}", e=table(spark, sf, "events"))


@query("r_udf_grouped", "SELECT event_type, CAST(first(b ORDER BY c DESC, b) AS INTEGER) AS voted FROM (SELECT event_type, CAST(floor(value) AS BIGINT) % 256 AS b, count(*) AS c FROM events GROUP BY ALL) GROUP BY event_type")
def r_udf_grouped(spark, sf):
    counted = table(spark, sf, "events").groupBy("event_type", (F.floor("value") % 256).cast("int").alias("b")).agg(F.count("*").alias("c"))
    return counted.groupBy("event_type").agg(sqlfuncs.nr_vote("b", "c").alias("voted"))  # at most 512 counts a group reach the function


@query("r_udtf_unpack", "SELECT event_id AS row_id, value FROM events")
def r_udtf_unpack(spark, sf):
    sqlfuncs.register(spark)
    runs = table(spark, sf, "events").select("event_id", F.floor(F.col("value") * 256.0).cast("long").alias("c")).groupBy(F.expr("event_id div 1000").alias("g")).agg(F.sort_array(F.collect_list(F.struct("event_id", "c"))).alias("x"))
    runs = runs.select(F.col("x")[0]["event_id"].alias("first_row"), F.col("x.c").alias("codes"))
    return spark.sql("SELECT u.row_id, u.value FROM {r} r, LATERAL nr_unpack(r.first_row, 2, r.codes) u", r=runs)


@query("r_sql_functions", "SELECT event_type, sum(CAST(floor(value * CAST(256 AS DOUBLE)) AS BIGINT))::BIGINT AS code_sum FROM events GROUP BY event_type")
def r_sql_functions(spark, sf):
    sqlfuncs.register(spark)
    return spark.sql("SELECT event_type, sum(nr_encode(value, 2)) AS code_sum FROM {e} GROUP BY event_type", e=table(spark, sf, "events"))


# -- integer and one-bit columns --------------------------------------------------------------------------------------------------------
@query("r_docs_chars", "SELECT lang, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars, max(n_chars) AS most FROM documents WHERE n_chars > 1000 GROUP BY lang")
def r_docs_chars(spark, sf):
    e = enc(spark, sf, "documents", "n_chars", 0, ["lang"]).where(Pred(">", 1000.0))
    return e.df.groupBy("lang").agg(F.count("*").alias("n"), F.sum(e.code()).alias("chars"), F.max(e.code()).alias("most"))


@query("r_labels_share", "SELECT count(*) AS n, CAST(sum(quality) AS BIGINT) AS good, CAST(sum(toxic) AS BIGINT) AS toxic FROM labels")
def r_labels_share(spark, sf):
    e = encode(table(spark, sf, "labels"), "quality", ColumnSpec(0, 0.0, 1.0))
    t = encode(e.df, "toxic", ColumnSpec(0, 0.0, 1.0))
    return t.df.agg(F.count("*").alias("n"), F.sum(e.names[0]).alias("good"), F.sum(t.names[0]).alias("toxic"))


@query("r_conv_turns", "SELECT role, count(*) AS n, max(turn) AS last FROM conversations WHERE turn >= 2 GROUP BY role")
def r_conv_turns(spark, sf):
    e = enc(spark, sf, "conversations", "turn", 0, ["role"]).where(Pred(">=", 2.0))
    return e.df.groupBy("role").agg(F.count("*").alias("n"), F.max(e.code()).alias("last"))
