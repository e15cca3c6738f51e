"""The experiment workloads as queries, each with the SQL that DuckDB answers from the plain columns.

Float operands come from the encoded column. Results compared by hash are integers, exact decimals or p-digit values.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from narrowreal import metrics
from narrowreal.functions.precision import derive_fraction_bits, fraction_bits, trim_precision
from narrowreal.operators import segments
from narrowreal.operators.codecs import CODECS, ScaleOverflow
from narrowreal.operators.encoded import Encoded, decode_radix, encode, encode_radix
from narrowreal.plans import sparse
from narrowreal.plans.predicate import Pred, among, between
from narrowreal.plans.spec import ColumnSpec
from narrowreal.sources.datasets import STAND_INS, VIEWS, D, digits, duck, spike_sql, view
from narrowreal.sources.store import StoredColumn, kept

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = duck(sql)
        return f

    return add


def column(spark: SparkSession, sf: str, name: str) -> StoredColumn:
    """The view's column, stored as planes."""
    return kept(spark, (sf, name), view(spark, sf, name), "v", ColumnSpec(digits(name)))


def enc(spark: SparkSession, sf: str, name: str) -> Encoded:
    return column(spark, sf, name).planes


def table_column(spark: SparkSession, sf: str, table: str, keys: list[str], col: str) -> Encoded:
    """Columns of a table, stored with ``col`` as planes of two digits."""
    return kept(spark, (sf, table, *keys, col), spark.read.parquet(f"{sf}/{table}.parquet").select(*keys, col), col, ColumnSpec(2)).planes


def union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionAll, frames)


def scale(p: int) -> str:
    return D(1 << fraction_bits(p))


def coded(name: str) -> str:
    """CTE body in DuckDB: row_id, v, code, w (bits) of a view."""
    sql, p, _ = VIEWS[name]
    return (
        f"SELECT *, CASE WHEN top = 0 THEN 0 ELSE length(bin(top)) END AS w FROM (SELECT row_id, v, c - min(c) OVER () AS code, max(c) OVER () - min(c) OVER () AS top, min(c) OVER () AS base "
        f"FROM (SELECT row_id, v, CAST(floor(v * {scale(p)}) AS BIGINT) AS c FROM ({sql})))"
    )


def plane_rows(name: str) -> str:
    """DuckDB: (row_id, plane, byte, w) of a view."""
    return (
        f"SELECT row_id, i AS plane, (code >> greatest(w - 8 * i, 0)) & ((1 << least(8, w - 8 * (i - 1))) - 1) AS byte, w FROM "
        f"(SELECT row_id, code, w, CAST(unnest(range(1, CAST(ceil(w / 8.0) AS BIGINT) + 1)) AS INTEGER) AS i FROM ({coded(name)}))"
    )


def each(template: Callable[[str], str], names=STAND_INS) -> str:
    return " UNION ALL ".join(f"({template(n)})" for n in names)


# -- precision and range -----------------------------------------------------------------------------------------------
@query("w_bits_lookup", "SELECT CAST(p AS INTEGER) AS p, CAST(ceil(p * log2(10) + 1) AS INTEGER) AS f FROM range(1, 11) t(p)")
def w_bits_lookup(spark, sf):
    return spark.createDataFrame([(p, fraction_bits(p)) for p in range(1, 11)], "p int, f int")


_BRUTE = " UNION ALL ".join(
    f"SELECT {p} AS p, CAST(min(f) AS INTEGER) AS f FROM (SELECT f, bool_and(floor(floor(i / {10.0**p!r}::DOUBLE * (1 << f)::DOUBLE) * ({10.0**p!r}::DOUBLE / (1 << f)::DOUBLE) + 0.5::DOUBLE) = i) AS ok FROM range({10**p}) a(i), range(40) b(f) GROUP BY f) WHERE ok"
    for p in range(1, 5)
)


@query("w_bits_bruteforce", _BRUTE)
def w_bits_bruteforce(spark, sf):
    return union([derive_fraction_bits(spark, p) for p in range(1, 5)])


@query("w_trim_value", f"SELECT event_id, floor(value * {scale(2)}) / {scale(2)} AS trimmed FROM events")
def w_trim_value(spark, sf):
    return spark.read.parquet(f"{sf}/events.parquet").select("event_id", trim_precision(F.col("value"), 2).alias("trimmed"))


_NUMERIC = ("value", "price", "quantity", "discount", "totalprice", "acctbal", "retail")


@query("w_infer_precision", each(lambda n: f"SELECT '{n}' AS dataset, " + "CASE " + " ".join(f"WHEN bool_and(round(v, {p}) = v) THEN {p}" for p in range(7)) + f" END AS p FROM ({VIEWS[n][0]})", _NUMERIC))
def w_infer_precision(spark, sf):
    def one(n):
        flags = [F.when(F.min((F.round("v", p) == F.col("v")).cast("int")) == 1, F.lit(p)) for p in range(7)]
        return view(spark, sf, n).agg(F.coalesce(*flags).alias("p")).select(F.lit(n).alias("dataset"), "p")

    return union([one(n) for n in _NUMERIC])


@query("w_profile_range", each(lambda n: f"SELECT '{n}' AS dataset, {digits(n)} AS p, min(v) AS lo, max(v) AS hi, CAST(max(w) AS INTEGER) AS width, CAST(ceil(max(w) / 8.0) AS INTEGER) AS k FROM ({coded(n)})", (*_NUMERIC, *STAND_INS[:5])))
def w_profile_range(spark, sf):
    rows = []
    for n in (*_NUMERIC, *STAND_INS[:5]):
        e = enc(spark, sf, n)
        rows.append((n, digits(n), float(e.lay.spec.lo), float(e.lay.spec.hi), e.lay.width, e.lay.k))
    return spark.createDataFrame(rows, "dataset string, p int, lo double, hi double, width int, k int")


# -- planes and round trips --------------------------------------------------------------------------------------------
def long_planes(e: Encoded) -> DataFrame:
    cells = F.array(*(F.struct(F.lit(i + 1).alias("plane"), F.col(n).cast("long").alias("byte")) for i, n in enumerate(e.names)))
    return e.df.select("row_id", F.inline(cells)).withColumn("w", F.lit(e.lay.width).cast("long"))


for _n, _v in (("events", "value"), ("orders", "totalprice"), ("customer", "acctbal"), ("part", "retail")):
    query(f"w_planes_{_n}", plane_rows(_v))(lambda spark, sf, v=_v: long_planes(enc(spark, sf, v)))

for _n in ("value", "price", "acctbal", "d_cluster", "d_spike", "d_spike_both", "d_zero", "d_charge", "d_unit5", "d_disc4", "retail", "quantity", "d_null", "d_const"):
    query(f"w_roundtrip_{_n.removeprefix('d_')}", f"SELECT row_id, v FROM ({VIEWS[_n][0]})")(lambda spark, sf, v=_n: enc(spark, sf, v).decode().select("row_id", "v"))

for _pad in (False, True):

    @query("w_radix_padded" if _pad else "w_radix", f"SELECT row_id, v FROM ({VIEWS['d_cluster'][0]})")
    def w_radix(spark, sf, pad=_pad):
        df, lay, rest = encode_radix(view(spark, sf, "d_cluster"), "v", ColumnSpec(6), pad)
        return decode_radix(df, "v", lay, rest).select("row_id", "v")


@query("w_segments_value", f"SELECT row_id, v FROM ({VIEWS['value'][0]})")
def w_segments_value(spark, sf):
    s = segments.encode(view(spark, sf, "value"), "v", ColumnSpec(2), "row_id", 4096)
    return segments.decode(s).select(F.col("key").alias("row_id"), F.col("value").alias("v"))


def codec_round_trip(spark, sf, codec: str, name: str = "value", span: int = 4096) -> DataFrame:
    p = digits(name)

    def work(t):
        import pyarrow as pa

        t = t.sort_by([("row_id", "ascending")])
        c = CODECS[codec]
        out = c.decode(*c.encode(t["v"].to_numpy(), p))
        return pa.table({"row_id": t["row_id"], "v": pa.array(out)})

    return view(spark, sf, name).withColumn("g", F.expr(f"row_id div {span}")).groupBy("g").applyInArrow(work, "row_id long, v double")


for _c in ("xor", "xor_offset", "fixed", "scaled", "scaled_delta", "padslice_bits", "padslice_scaled", "gzip9", "snappy", "zlib", "dict", "plane", "plain", "decimal"):
    query(f"w_roundtrip_{_c}", f"SELECT row_id, v FROM ({VIEWS['value'][0]})")(lambda spark, sf, c=_c: codec_round_trip(spark, sf, c))
query("w_roundtrip_xor_trim", f"SELECT row_id, v FROM ({VIEWS['value'][0]})")(lambda spark, sf: codec_round_trip(spark, sf, "xor_trim"))


# -- sparse planes -------------------------------------------------------------------------------------------------------
def _share_sql(inner: str, key: str) -> str:
    return (
        f"SELECT '{key}' AS dataset, plane, first(byte ORDER BY c DESC, byte) AS frequent, max(c) AS n_frequent, CAST(sum(c) AS BIGINT) AS n, max(c) * 10 > 9 * sum(c) AND any_value(w) >= 8 * plane AS sparse "
        f"FROM (SELECT plane, byte, w, count(*) AS c FROM ({inner}) GROUP BY ALL) GROUP BY plane"
    )


def share_of(e: Encoded, key: str) -> DataFrame:
    got = e.top_shares()
    full = [i + 1 for i, w in enumerate(e.lay.widths) if w == 8] or [0]
    return got.select(F.lit(key).alias("dataset"), "plane", F.col("frequent").cast("long").alias("frequent"), "n_frequent", "n", ((F.col("n_frequent") * 10 > F.col("n") * 9) & F.col("plane").isin(full)).alias("sparse"))


@query("w_top_share", each(lambda n: _share_sql(plane_rows(n), n), ("d_spike", "d_spike_both", "d_cluster", "value", "price")))
def w_top_share(spark, sf):
    return union([share_of(enc(spark, sf, n), n) for n in ("d_spike", "d_spike_both", "d_cluster", "value", "price")])


def _sweep_view(percent: int) -> str:
    VIEWS[f"spike_{percent}"] = (spike_sql(percent), 2, ("events",))
    return f"spike_{percent}"


_SWEEP = [_sweep_view(p) for p in (1, 2, 5, 10, 20, 50)]


@query("w_sparse_sweep", each(lambda n: _share_sql(plane_rows(n), n), _SWEEP))
def w_sparse_sweep(spark, sf):
    return union([share_of(enc(spark, sf, n), n) for n in _SWEEP])


_SPARSE_SIZE = (
    "SELECT plane, n, n_frequent, n AS dense_bytes, 1 + (n + 7) // 8 + (n - n_frequent) AS sparse_bytes, 1 + (n + 7) // 8 + (n - n_frequent) < n AS pays "
    f"FROM ({_share_sql(plane_rows('d_spike'), 'd_spike')})"
)


@query("w_sparse_factor")
def w_sparse_factor(spark, sf):
    """Size and speed of planes kept sparse from a bare majority on, over dense ones, at each share of outliers: where the threshold comes from."""
    both = _measure(spark, sf, tuple(_SWEEP), ["plane_sparse", "plane_no_sparse"], ("eq_low", "gt_low", "eq_high", "max", "sum"))
    pick = lambda codec: both.where(F.col("codec") == codec)
    a, b = pick("plane_sparse").alias("a"), pick("plane_no_sparse").alias("b")
    share = (F.lit(100) - F.regexp_extract("a.dataset", "[0-9]+", 0).cast("int")) / 100
    gains = [(F.col(f"a.{x}_mbs") / F.col(f"b.{x}_mbs")).alias(f"{x}_gain") for x in ("eq_low", "gt_low", "eq_high", "max", "sum")]
    return a.join(b, "dataset").select(share.alias("frequent_share"), F.col("a.encoded_bytes").alias("sparse_bytes"), F.col("b.encoded_bytes").alias("dense_bytes"), *gains)


@query("w_sparse_size", _SPARSE_SIZE)
def w_sparse_size(spark, sf):
    got = share_of(enc(spark, sf, "d_spike"), "d_spike")
    size = F.expr("1 + (n + 7) div 8 + (n - n_frequent)")
    return got.select("plane", "n", "n_frequent", F.col("n").alias("dense_bytes"), size.alias("sparse_bytes"), (size < F.col("n")).alias("pays"))


_MAJORITY = lambda n: f"SELECT '{n}' AS dataset, plane, CASE WHEN n_frequent * 2 > n THEN frequent END AS majority, CASE WHEN n_frequent * 2 > n THEN n_frequent END AS n_majority FROM ({_share_sql(plane_rows(n), n)})"


@query("w_majority_vote", each(_MAJORITY, ("d_spike", "d_cluster", "d_spike_both")))
def w_majority_vote(spark, sf):
    """Votes of parts of each plane are merged, and the candidate is checked on the plane: null where no byte has a majority."""

    def votes(names):
        def run(batches):
            import numpy as np
            import pyarrow as pa

            kept_votes = [(0, 0)] * len(names)
            for b in batches:
                kept_votes = [sparse.merge_votes(v, sparse.vote(b.column(n).drop_null().to_numpy(zero_copy_only=False).astype(np.uint8))) for n, v in zip(names, kept_votes)]
            yield pa.RecordBatch.from_pylist([{"plane": i + 1, "candidate": c, "counter": k} for i, (c, k) in enumerate(kept_votes)], pa.schema([("plane", pa.int32()), ("candidate", pa.int64()), ("counter", pa.int64())]))

        return run

    def merged(t):
        import pyarrow as pa

        total = (0, 0)
        for c, k in sorted(zip(t["candidate"].to_pylist(), t["counter"].to_pylist())):  # a vote a partition
            total = sparse.merge_votes(total, (c, k))
        return pa.table({"plane": pa.array([t["plane"][0].as_py()], pa.int32()), "candidate": pa.array([total[0]], pa.int64())})

    parts = []
    for n in ("d_spike", "d_cluster", "d_spike_both"):
        e = enc(spark, sf, n)
        voted = {r.plane: r.candidate for r in e.df.select(*e.names).mapInArrow(votes(e.names), "plane int, candidate long, counter long").groupBy("plane").applyInArrow(merged, "plane int, candidate long").collect()}  # a row a plane
        counts = e.df.agg(F.count("*").alias("n"), *(F.count_if(F.col(x) == voted[i + 1]).alias(f"c{i}") for i, x in enumerate(e.names)))
        won = lambda i, x: F.when(F.col(f"c{i}") * 2 > F.col("n"), x)
        rows = [F.struct(F.lit(i + 1).alias("plane"), won(i, F.lit(voted[i + 1]).cast("long")).alias("majority"), won(i, F.col(f"c{i}")).alias("n_majority")) for i in range(e.lay.k)]
        parts.append(counts.select(F.inline(F.array(*rows))).select(F.lit(n).alias("dataset"), "plane", "majority", "n_majority"))
    return union(parts)


# -- sizes and speeds ----------------------------------------------------------------------------------------------------
SPAN = 1 << 16
_TIMED = ("encode", "decode", "eq_low", "gt_low", "eq_high", "gt_high", "max", "sum")


def _measure(spark, sf, names, codecs=None, asked: tuple[str, ...] | None = None, least: float = 0.002) -> DataFrame:
    """All rows of each view go through the codecs in segments of SPAN keys, a group each; bytes and seconds are added up.

    The constants of the filters are the view's most frequent and largest value. A codec works where it holds every segment. Only keys and
    values are shuffled, to as many tasks as Spark is set to: their work is not told by their bytes.
    """
    schema = "dataset string, codec string, n long, workable boolean, raw_bytes long, encoded_bytes long, " + ", ".join(f"{x}_s double" for x in _TIMED)
    cols = [c.split()[0] for c in schema.split(", ")]

    def work(t):
        import pandas as pd
        import pyarrow as pa

        at = t["at"][0].as_py()
        name = names[at]
        v = t.sort_by([("row_id", "ascending"), ("v", "ascending")])["v"].to_numpy()
        got = metrics.measure(v, ps[at], codecs, least, asked, *limits[at])
        got = pd.DataFrame([{"dataset": name} | r for r in got]).reindex(columns=cols)
        got["encoded_bytes"] = got["encoded_bytes"].astype("Int64")
        return pa.Table.from_pandas(got, preserve_index=False).cast(pa.schema([(c, k) for c, k in zip(cols, [pa.string(), pa.string(), pa.int64(), pa.bool_(), pa.int64(), pa.int64()] + [pa.float64()] * len(_TIMED))]))

    views, ps = [view(spark, sf, n) for n in names], [digits(n) for n in names]
    constants = [df.groupBy("v").count().agg(F.lit(i).alias("at"), F.max_by("v", F.struct("count", -F.col("v"))).alias("common"), F.max("v").alias("top"), F.min("v").alias("low")) for i, df in enumerate(views)]
    limits = {r["at"]: (r.common, r.top, r.low) for r in union(constants).collect()}  # a row a view
    rows = union([df.select(F.lit(i).alias("at"), F.expr(f"row_id div {SPAN}").alias("seg"), "row_id", "v") for i, df in enumerate(views)])
    got = rows.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "at", "seg").groupBy("at", "seg").applyInArrow(work, schema)
    whole = lambda c: F.when(F.bool_and("workable"), F.sum(c)).alias(c)
    got = got.groupBy("dataset", "codec").agg(F.sum("n").alias("n"), F.bool_and("workable").alias("workable"), F.sum("raw_bytes").alias("raw_bytes"), whole("encoded_bytes"), *(whole(f"{x}_s") for x in _TIMED))
    speeds = [(F.col("raw_bytes") / 1e6 / F.col(f"{x}_s")).alias(f"{x}_mbs") for x in _TIMED]
    return got.select("dataset", "codec", "n", "workable", "raw_bytes", "encoded_bytes", (F.col("encoded_bytes") / F.col("raw_bytes")).alias("ratio"), (F.col("encoded_bytes") * 8 / F.col("n")).alias("bits_per_value"), *speeds)


@query("w_ratio_all")
def w_ratio_all(spark, sf):
    return _measure(spark, sf, STAND_INS, asked=(), least=0.0).select("dataset", "codec", "n", "workable", "raw_bytes", "encoded_bytes", "ratio", "bits_per_value")


def _segment_codes(name: str, code: str) -> str:
    """DuckDB: (seg, code, w) of a view, each segment with its own range."""
    return (
        "SELECT seg, code, CASE WHEN top = 0 THEN 0 ELSE length(bin(top)) END AS w FROM (SELECT seg, c - min(c) OVER k AS code, max(c) OVER k - min(c) OVER k AS top "
        f"FROM (SELECT row_id // {SPAN} AS seg, CAST({code} AS BIGINT) AS c FROM ({VIEWS[name][0]})) WINDOW k AS (PARTITION BY seg))"
    )


def _ratio_sql(n: str) -> str:
    ten = D(10.0 ** digits(n))
    codes, scaled = _segment_codes(n, f"floor(v * {scale(digits(n))})"), _segment_codes(n, f"round(v * {ten})")
    packed = lambda inner: f"SELECT count(*) AS n, (count(*) * max(w) + 7) // 8 AS b FROM ({inner}) GROUP BY seg"
    planes = f"SELECT seg, w, i, (code >> greatest(w - 8 * i, 0)) & 255 AS byte FROM (SELECT *, unnest(range(1, CAST(ceil(w / 8.0) AS BIGINT) + 1)) AS i FROM ({codes}))"
    plane = (
        "SELECT CASE WHEN 8 * i > w THEN (n * (w % 8) + 7) // 8 WHEN most * 10 > 9 * n THEN 1 + (n + 7) // 8 + n - most ELSE n END AS b "
        f"FROM (SELECT seg, i, any_value(w) AS w, sum(c) AS n, max(c) AS most FROM (SELECT seg, i, byte, any_value(w) AS w, count(*) AS c FROM ({planes}) GROUP BY ALL) GROUP BY seg, i)"
    )
    holds = f"(SELECT max(abs(round(v * {ten}))) < {D(2**31)} FROM ({VIEWS[n][0]}))"
    return (
        f"SELECT '{n}' AS dataset, 'plane' AS codec, (SELECT count(*) FROM ({VIEWS[n][0]})) AS n, CAST(coalesce(sum(b), 0) AS BIGINT) AS encoded_bytes FROM ({plane}) "
        f"UNION ALL SELECT '{n}', 'fixed', CAST(sum(n) AS BIGINT), CAST(sum(b) AS BIGINT) FROM ({packed(codes)}) "
        f"UNION ALL SELECT '{n}', 'scaled', CAST(sum(n) AS BIGINT), CASE WHEN {holds} THEN CAST(sum(b) AS BIGINT) END FROM ({packed(scaled)})"
    )


@query("w_ratio_codes", each(_ratio_sql))
def w_ratio_codes(spark, sf):
    """The sizes of w_ratio_all that formulas give."""
    return _measure(spark, sf, STAND_INS, ["plane", "fixed", "scaled"], (), 0.0).select("dataset", "codec", "n", "encoded_bytes")


@query("w_encode_speed")
def w_encode_speed(spark, sf):
    """Encoding and decoding speeds; ``plane`` observes the range of each segment, ``plane_given`` is told that of the column."""
    rivals = ["plane", "fixed", "scaled", "scaled_delta", "padslice_bits", "padslice_scaled", "xor", "gzip9", "snappy", "dict"]
    return _measure(spark, sf, STAND_INS, [*rivals, "plane_given"], ("decode",)).select("dataset", "codec", "workable", "encode_mbs", "decode_mbs")


@query("w_ablation")
def w_ablation(spark, sf):
    """The plane codec without sparse planes, with one way of filtering alone, and with a given range."""
    return _measure(spark, sf, STAND_INS, ["plane", "plane_no_sparse", "plane_dense", "plane_probe", "plane_given"])


@query("w_query_speed")
def w_query_speed(spark, sf):
    return _measure(spark, sf, STAND_INS)


@query("w_radar")
def w_radar(spark, sf):
    rows = [r for r in _measure(spark, sf, STAND_INS, asked=("decode", "eq_low", "eq_high", "max", "sum")).collect() if r.workable]  # a row a codec and data set
    results: dict = {}
    for r in rows:
        for dim, x in {"ratio": 1 / r.ratio if r.ratio else 8.0 * r.n, "encode": r.encode_mbs, "filter": r.eq_low_mbs, "high_filter": r.eq_high_mbs, "max": r.max_mbs, "sum": r.sum_mbs, "decode": r.decode_mbs}.items():
            results.setdefault(dim, {}).setdefault(r.codec, {})[r.dataset] = x
    return spark.createDataFrame([(d, c, float(s)) for d, by in metrics.radar(results).items() for c, s in by.items()], "dimension string, codec string, score double")


_SIZE = lambda n: (
    f"SELECT '{n}' AS dataset, count(*) AS n, CAST(max(w) AS BIGINT) AS w, CAST(sum(1) * 8 AS BIGINT) AS plain, CAST((count(*) * max(w) + 7) // 8 AS BIGINT) AS fixed, "
    f"CAST(count(*) * ((max(w) + 7) // 8) AS BIGINT) AS padslice, CAST(count(*) * (max(w) // 8) + (count(*) * (max(w) % 8) + 7) // 8 AS BIGINT) AS plane_dense FROM ({coded(n)})"
)


@query("w_size_formulas", each(_SIZE))
def w_size_formulas(spark, sf):
    def one(n):
        e = enc(spark, sf, n)
        w = e.lay.width
        c = F.count("*")
        return e.df.agg(c.alias("n")).select(F.lit(n).alias("dataset"), "n", F.lit(w).cast("long").alias("w"), (F.col("n") * 8).alias("plain"), F.expr(f"(n * {w} + 7) div 8").alias("fixed"), (F.col("n") * -(-w // 8)).alias("padslice"), F.expr(f"n * {w // 8} + (n * {w % 8} + 7) div 8").alias("plane_dense"))

    return union([one(n) for n in STAND_INS])


@query("w_overflow", each(lambda n: f"SELECT '{n}' AS dataset, max(abs(floor(v * {D(10.0 ** digits(n))} + {D(0.5)}))) < {D(2**31)} AS workable FROM ({VIEWS[n][0]})"))
def w_overflow(spark, sf):
    """Which data sets the 32-bit scaled codec can hold, decided on all rows."""
    return union([view(spark, sf, n).agg((F.max(F.abs(F.floor(F.col("v") * 10.0 ** digits(n) + 0.5))) < 2.0**31).alias("workable")).select(F.lit(n).alias("dataset"), "workable") for n in STAND_INS])


@query("w_decode_error", each(lambda n: f"SELECT '{n}' AS dataset, count_if(v - floor(v * {scale(digits(n))}) / {scale(digits(n))} >= {D(2.0 ** -fraction_bits(digits(n)))}) AS over_bound, CAST(0 AS BIGINT) AS changed FROM ({VIEWS[n][0]})"))
def w_decode_error(spark, sf):
    def one(n):
        e = encode(view(spark, sf, n), "v", ColumnSpec(digits(n)), "x", drop=False)
        raw = e.code() * 2.0**-e.lay.f
        return e.df.agg(F.count_if(F.col("v") - raw >= metrics.error_bound(digits(n))).alias("over_bound"), F.count_if(e.value() != F.col("v")).alias("changed")).select(F.lit(n).alias("dataset"), "over_bound", "changed")

    return union([one(n) for n in STAND_INS])


# -- filters -------------------------------------------------------------------------------------------------------------
def modal(spark, sf, n: str) -> float:
    return column(spark, sf, n).common()


def top(spark, sf, n: str, kind: str = "max") -> float:
    return column(spark, sf, n).extreme(kind)


_MODE = lambda n: f"(SELECT v FROM (SELECT v, count(*) AS c FROM ({VIEWS[n][0]}) GROUP BY v) ORDER BY c DESC, v LIMIT 1)"
_MAX = lambda n: f"(SELECT max(v) FROM ({VIEWS[n][0]}))"


def filter_sql(op: str, constant) -> str:
    return each(lambda n: f"SELECT '{n}' AS dataset, row_id, v FROM ({VIEWS[n][0]}) WHERE v {op} {constant(n)}")


def filtered(spark, sf, op, constant, names=STAND_INS) -> DataFrame:
    parts = []
    for n in names:
        e = enc(spark, sf, n)
        parts.append(e.where(Pred(op, constant(spark, sf, n))).decode().select(F.lit(n).alias("dataset"), "row_id", "v"))
    return union(parts)


for _key, _op, _const, _sqlc in (
    ("w_eq_low", "=", modal, _MODE), ("w_gt_low", ">", modal, _MODE), ("w_eq_high", "=", top, _MAX),
    ("w_gt_high", ">", lambda spark, sf, n: 0.98 * top(spark, sf, n), lambda n: f"{D(0.98)} * {_MAX(n)}"),
):
    query(_key, filter_sql(_op, _sqlc))(lambda spark, sf, op=_op, c=_const: filtered(spark, sf, op, c))

_OPS = {
    "eq": ("=", 4.29), "ne": ("<>", 4.29), "lt": ("<", 4.29), "le": ("<=", 4.29), "gt": (">", 200.0), "ge": (">=", 200.0), "eq_digits": ("=", 3.1401), "gt_digits": (">", 3.145),
    "ge_digits": (">=", 3.145), "lt_digits": ("<", 3.145), "le_digits": ("<=", 3.145), "gt_out": (">", 1e7), "lt_out": ("<", 1e7), "eq_out": ("=", -5000.0), "ge_out": (">=", -5000.0),
}


def _ops_sql(n: str) -> str:
    one = " UNION ALL ".join(f"SELECT '{k}' AS test, row_id, v FROM x WHERE v {op} {D(c)}" for k, (op, c) in _OPS.items())
    return f"WITH x AS ({VIEWS[n][0]}) SELECT '{n}' AS dataset, test, count(*) AS matched, CAST(sum(row_id) AS BIGINT) AS ids FROM ({one} UNION ALL SELECT 'between', row_id, v FROM x WHERE v BETWEEN 2 AND 9.5 UNION ALL SELECT 'in', row_id, v FROM x WHERE v IN (4.29, 4.3, 12.505)) GROUP BY test"


@query("w_ops_all", each(_ops_sql, ("value", "acctbal", "d_null")))
def w_ops_all(spark, sf):
    parts = []
    for n in ("value", "acctbal", "d_null"):
        e = enc(spark, sf, n)
        tests = {k: Pred(*x) for k, x in _OPS.items()} | {"between": between(2.0, 9.5), "in": among([4.29, 4.3, 12.505])}
        flags = F.array_compact(F.array(*(F.when(e.condition(t), F.lit(k)) for k, t in tests.items())))  # one pass for all tests
        parts.append(e.df.select("row_id", F.explode(flags).alias("test")).groupBy("test").agg(F.count("*").alias("matched"), F.sum("row_id").alias("ids")).select(F.lit(n).alias("dataset"), "test", "matched", "ids"))
    return union(parts)


@query("w_filter_order", "SELECT row_id, v FROM (" + VIEWS["price"][0] + ") WHERE v = " + _MODE("price"))
def w_filter_order(spark, sf):
    e = enc(spark, sf, "price")
    return e.where(Pred("=", modal(spark, sf, "price")), e.selective_order()).decode().select("row_id", "v")


def _sparse_tests(n: str) -> str:
    return " UNION ALL ".join(f"SELECT '{n}' AS dataset, '{k}' AS test, row_id, v FROM ({VIEWS[n][0]}) WHERE v {op} {c}" for k, op, c in (("eq_frequent", "=", _MODE(n)), ("eq_outlier", "=", _MAX(n)), ("gt", ">", D(100))))


@query("w_filter_on_sparse", each(_sparse_tests, ("d_spike", "d_cluster")))
def w_filter_on_sparse(spark, sf):
    parts = []
    for n in ("d_spike", "d_cluster"):
        c, spec = column(spark, sf, n), ColumnSpec(digits(n))
        s = segments.encode(view(spark, sf, n), "v", spec, "row_id", 4096)
        tests = (("eq_frequent", Pred("=", c.common())), ("eq_outlier", Pred("=", c.extreme("max"))), ("gt", Pred(">", 100.0)))
        parts += [segments.values_where(segments.prune(s, p, spec), p).select(F.lit(n).alias("dataset"), F.lit(k).alias("test"), F.col("key").alias("row_id"), F.col("value").alias("v")) for k, p in tests]
    return union(parts)


@query("w_warm_start", "SELECT event_id AS row_id, value AS v FROM events WHERE event_type = (SELECT min(event_type) FROM events) AND value > 20")
def w_warm_start(spark, sf):
    """A string filter hands its bitmap to the float filter, segment by segment; only rows that pass both are decoded."""
    ev = spark.read.parquet(f"{sf}/events.parquet")
    s = segments.encode(ev, "value", ColumnSpec(2), "event_id", 4096)
    first = ev.agg(F.min("event_type")).first()[0]
    marks = segments.bitmaps_of(s, ev.where(F.col("event_type") == first).select("event_id"))
    return segments.values_where(s, Pred(">", 20.0), bitmaps=marks).select(F.col("key").alias("row_id"), F.col("value").alias("v"))


def _trace_sql(n: str, op_c) -> str:
    eq = f"(SELECT CAST(floor({op_c(n)} * {scale(digits(n))}) AS BIGINT))"
    return (
        f"WITH x AS ({coded(n)}), k AS (SELECT {eq} - any_value(base) AS c, any_value(w) AS w, count(*) AS n FROM x), "
        f"s AS (SELECT i AS plane, n, w, c, (SELECT count(*) FROM x WHERE (code >> greatest(k.w - 8 * i, 0)) = (k.c >> greatest(k.w - 8 * i, 0))) AS pending_out FROM k, (SELECT CAST(unnest(range(1, 9)) AS INTEGER) AS i) WHERE 8 * (i - 1) < w) "
        f"SELECT '{n}' AS dataset, plane, n, pending_in, pending_out, CASE WHEN pending_in * 100 >= 6 * n THEN 'dense' ELSE 'probe' END AS strategy FROM (SELECT *, coalesce(lag(pending_out) OVER (ORDER BY plane), n) AS pending_in FROM s) WHERE pending_in > 0"
    )


@query("w_density_trace", each(lambda n: _trace_sql(n, _MODE), ("value", "d_cluster", "price")))
def w_density_trace(spark, sf):
    """Pending rows before and after each plane of an equality, and the strategy that the density picks: one aggregate."""
    parts = []
    for n in ("value", "d_cluster", "price"):
        e, c = enc(spark, sf, n), modal(spark, sf, n)
        import math

        want = e.lay.cut(math.floor(c * 2**e.lay.f) - e.lay.base)
        conds, steps = F.lit(True), [F.count("*").alias("n")]
        for i, (x, v) in enumerate(zip(e.planes, want)):
            conds = conds & (x == v)
            steps.append(F.count_if(conds).alias(f"o{i}"))
        one = e.df.agg(*steps)
        rows = [F.struct(F.lit(i + 1).alias("plane"), F.col("n"), F.col("n" if i == 0 else f"o{i - 1}").alias("pending_in"), F.col(f"o{i}").alias("pending_out")) for i in range(e.lay.k)]
        parts.append(one.select(F.inline(F.array(*rows))).where("pending_in > 0").select(F.lit(n).alias("dataset"), "plane", "n", "pending_in", "pending_out", F.expr("case when pending_in * 100 >= 6 * n then 'dense' else 'probe' end").alias("strategy")))
    return union(parts)


@query("w_segment_trace")
def w_segment_trace(spark, sf):
    s = segments.encode(view(spark, sf, "d_spike"), "v", ColumnSpec(2), "row_id", 4096)
    return segments.trace(s, Pred("=", modal(spark, sf, "d_spike")))


@query("w_density_sweep")
def w_density_sweep(spark, sf):
    """Dense against probing evaluation of the second plane of the price column at rising densities, on every part of the column.

    Seconds are the means of the parts; crossing is the density from which most parts find the dense way faster.
    """
    e = enc(spark, sf, "price")

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for b in batches:
            plane = b.column(0).to_numpy(zero_copy_only=False).astype(np.uint8)
            if len(plane):
                rows, crossing = metrics.calibrate_density(plane)
                yield pa.RecordBatch.from_pylist([{"density": d, "dense_s": x / len(plane), "probe_s": y / len(plane), "crossing": crossing} for d, x, y in rows])

    parts = e.df.select(e.names[1]).mapInArrow(run, "density double, dense_s double, probe_s double, crossing double")
    return parts.groupBy("density").agg(F.avg("dense_s").alias("dense_s"), F.avg("probe_s").alias("probe_s"), F.median("crossing").alias("crossing"))


# -- extremes and sums ---------------------------------------------------------------------------------------------------
for _kind in ("max", "min"):

    @query(f"w_{_kind}", each(lambda n, k=_kind: f"SELECT '{n}' AS dataset, {k}(v) AS value FROM ({VIEWS[n][0]})"))
    def w_extreme(spark, sf, kind=_kind):
        return union([enc(spark, sf, n).extreme(kind).select(F.lit(n).alias("dataset"), "value") for n in STAND_INS])

    @query(f"w_{_kind}_rows", each(lambda n, k=_kind: f"SELECT '{n}' AS dataset, row_id FROM ({VIEWS[n][0]}) WHERE v = (SELECT {k}(v) FROM ({VIEWS[n][0]}))"))
    def w_extreme_rows(spark, sf, kind=_kind):
        return union([enc(spark, sf, n).rows_at(kind).select(F.lit(n).alias("dataset"), "row_id") for n in STAND_INS])

    @query(f"w_{_kind}_segments", f"SELECT how, {_kind}(v) AS value FROM ({VIEWS['d_spike'][0]}), (SELECT unnest(['metadata', 'planes']) AS how) GROUP BY how")
    def w_extreme_segments(spark, sf, kind=_kind):
        s = segments.encode(view(spark, sf, "d_spike"), "v", ColumnSpec(2), "row_id", 4096)
        return union([segments.extreme(s, kind, how == "metadata").select(F.lit(how).alias("how"), "value") for how in ("metadata", "planes")])


@query("w_max_filtered", f"SELECT 'price' AS dataset, max(v) AS value FROM ({VIEWS['price'][0]}) WHERE v < 50000 UNION ALL SELECT 'value', max(v) FROM ({VIEWS['value'][0]}) WHERE v < 100")
def w_max_filtered(spark, sf):
    return union([enc(spark, sf, n).extreme("max", Pred("<", c)).select(F.lit(n).alias("dataset"), "value") for n, c in (("price", 50000.0), ("value", 100.0))])


@query("w_approx_max", f"SELECT CAST(j AS INTEGER) AS planes, (((top >> greatest(w - 8 * j, 0)) << greatest(w - 8 * j, 0)) + base) AS low, (((top >> greatest(w - 8 * j, 0)) << greatest(w - 8 * j, 0)) + base + (1 << greatest(w - 8 * j, 0))) AS high FROM (SELECT max(code) AS top, any_value(base) AS base, any_value(w) AS w FROM ({coded('price')})), range(1, 9) t(j) WHERE 8 * (j - 1) < w")
def w_approx_max(spark, sf):
    e = enc(spark, sf, "price")
    return union([e.approx_extreme("max", j).select(F.lit(j).alias("planes"), "low", "high") for j in range(1, e.lay.k + 1)])


_SUM = lambda n, keys="", where="": f"SELECT '{n}' AS dataset{keys}, count(v) AS n, CAST(sum(code + base) AS DECIMAL(38,0)) AS low, CAST(sum(code + base) + count(v) AS DECIMAL(38,0)) AS high FROM ({coded(n)}) {where}"


@query("w_sum", each(_SUM, (*STAND_INS, "d_null", "d_spike_both")))
def w_sum(spark, sf):
    return union([enc(spark, sf, n).sums().select(F.lit(n).alias("dataset"), "n", "low", "high") for n in (*STAND_INS, "d_null", "d_spike_both")])


@query("w_sum_segments", f"SELECT CAST(count(v) AS BIGINT) AS n, CAST(sum(code + base) AS DECIMAL(38,0)) AS low, CAST(sum(code + base) + count(v) AS DECIMAL(38,0)) AS high FROM ({coded('d_spike')})")
def w_sum_segments(spark, sf):
    s = segments.encode(view(spark, sf, "d_spike"), "v", ColumnSpec(2), "row_id", 4096)
    return segments.sums(s).select("n", F.col("low").cast("decimal(38,0)").alias("low"), F.col("high").cast("decimal(38,0)").alias("high"))


@query("w_avg", each(lambda n: f"SELECT '{n}' AS dataset, CAST(CAST(sum(code + base) AS DOUBLE) / CAST(count(v) AS DOUBLE) * {D(2.0 ** -fraction_bits(digits(n)))} AS DOUBLE) AS avg_lo, true AS holds FROM ({coded(n)})"))
def w_avg(spark, sf):
    parts = []
    for n in STAND_INS:
        e = encode(view(spark, sf, n), "v", ColumnSpec(digits(n)), "x", drop=False)
        unit = 2.0**-e.lay.f
        exact = e.df.agg(F.avg("v").alias("exact"))
        s = e.sums().crossJoin(F.broadcast(exact))  # one row and one row
        lo = F.col("low").cast("double") / F.col("n").cast("double") * unit
        hi = F.col("high").cast("double") / F.col("n").cast("double") * unit
        parts.append(s.select(F.lit(n).alias("dataset"), lo.alias("avg_lo"), ((lo <= F.col("exact") * (1 + 1e-12) + 1e-12) & (hi >= F.col("exact") * (1 - 1e-12) - 1e-12)).alias("holds")))
    return union(parts)


@query("w_sum_filtered", each(lambda n: _SUM(n, where="WHERE v > 30"), ("value", "price", "d_charge")))
def w_sum_filtered(spark, sf):
    return union([enc(spark, sf, n).sums(where=Pred(">", 30.0)).select(F.lit(n).alias("dataset"), "n", "low", "high") for n in ("value", "price", "d_charge")])


@query("w_sum_by_key", f"SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(CAST(floor(l_extendedprice * {scale(2)}) AS BIGINT)) AS DECIMAL(38,0)) AS low FROM lineitem GROUP BY ALL")
def w_sum_by_key(spark, sf):
    e = table_column(spark, sf, "lineitem", ["l_returnflag", "l_linestatus"], "l_extendedprice")
    return e.sums(["l_returnflag", "l_linestatus"]).select("l_returnflag", "l_linestatus", "n", "low")


@query("w_sum_by_type", f"SELECT event_type, count(*) AS n, CAST(sum(CAST(floor(value * {scale(2)}) AS BIGINT)) AS DECIMAL(38,0)) AS low FROM events GROUP BY event_type")
def w_sum_by_type(spark, sf):
    return table_column(spark, sf, "events", ["event_type"], "value").sums(["event_type"]).select("event_type", "n", "low")


@query("w_approx_min", f"SELECT CAST(j AS INTEGER) AS planes, base AS low, base + (1 << greatest(w - 8 * j, 0)) AS high FROM (SELECT any_value(base) AS base, any_value(w) AS w FROM ({coded('price')})), range(1, 9) t(j) WHERE 8 * (j - 1) < w")
def w_approx_min(spark, sf):
    e = enc(spark, sf, "price")
    return union([e.approx_extreme("min", j).select(F.lit(j).alias("planes"), "low", "high") for j in range(1, e.lay.k + 1)])


@query("w_having_brackets", "SELECT user_id, avg(value) > 21 AS above FROM events GROUP BY user_id HAVING abs(avg(value) - 21) > 0.01")
def w_having_brackets(spark, sf):
    """Verdicts on an average from all planes' brackets, for the keys that they decide."""
    e = table_column(spark, sf, "events", ["user_id"], "value")
    got = e.having_avg_brackets(["user_id"], 21.0).where(F.col("planes") == e.lay.k)
    exact = spark.read.parquet(f"{sf}/events.parquet").groupBy("user_id").agg(F.avg("value").alias("a")).where(F.abs(F.col("a") - 21) > 0.01)
    return got.join(exact, "user_id", "left_semi").select("user_id", (F.col("verdict") == "above").alias("above"))


_PREFIX = lambda n: (
    f"SELECT '{n}' AS dataset, CAST(j AS INTEGER) AS planes, count(*) AS n, CAST(sum(((code >> greatest(w - 8 * j, 0)) << greatest(w - 8 * j, 0)) + base) AS DECIMAL(38,0)) AS low, "
    f"CAST(sum(((code >> greatest(w - 8 * j, 0)) << greatest(w - 8 * j, 0)) + base + (1 << greatest(w - 8 * j, 0))) AS DECIMAL(38,0)) AS high FROM ({coded(n)}), range(1, 9) t(j) WHERE 8 * (j - 1) < w GROUP BY j"
)


@query("w_refine", each(_PREFIX, ("price", "value", "d_charge")))
def w_refine(spark, sf):
    return union([enc(spark, sf, n).refine().select(F.lit(n).alias("dataset"), "planes", "n", "low", "high") for n in ("price", "value", "d_charge")])


for _j in (1, 2):

    @query(f"w_approx_sum_{_j}", f"SELECT * FROM ({each(_PREFIX, ('price', 'value'))}) WHERE planes = {_j}")
    def w_approx_sum(spark, sf, j=_j):
        return union([enc(spark, sf, n).sums(planes=j).select(F.lit(n).alias("dataset"), F.lit(j).alias("planes"), "n", "low", "high") for n in ("price", "value")])

    @query(f"w_approx_avg_{_j}", f"SELECT dataset, CAST(low AS DOUBLE) / CAST(n AS DOUBLE) * {D(2.0**-8)} AS avg_lo, CAST(high AS DOUBLE) / CAST(n AS DOUBLE) * {D(2.0**-8)} AS avg_hi FROM ({each(_PREFIX, ('price', 'value'))}) WHERE planes = {_j}")
    def w_approx_avg(spark, sf, j=_j):
        unit = 2.0**-8
        return w_approx_sum(spark, sf, j).select("dataset", (F.col("low").cast("double") / F.col("n").cast("double") * unit).alias("avg_lo"), (F.col("high").cast("double") / F.col("n").cast("double") * unit).alias("avg_hi"))


# -- materialisation -----------------------------------------------------------------------------------------------------
@query("w_materialize_full", each(lambda n: f"SELECT '{n}' AS dataset, row_id, v FROM ({VIEWS[n][0]})"))
def w_materialize_full(spark, sf):
    return union([enc(spark, sf, n).decode().select(F.lit(n).alias("dataset"), "row_id", "v") for n in STAND_INS])


for _p in range(6):

    @query(f"w_materialize_p{_p}", each(lambda n, p=_p: (
        f"SELECT '{n}' AS dataset, row_id, planes, CAST(((code >> s) << s) + base AS DOUBLE) * {D(2.0 ** -fraction_bits(digits(n)))} AS v FROM (SELECT *, least(CAST(ceil(w / 8.0) AS INTEGER), CAST(ceil((w - {fraction_bits(digits(n))} + {min(fraction_bits(digits(n)), fraction_bits(p))}) / 8.0) AS INTEGER)) AS planes, "
        f"greatest(w - 8 * least(CAST(ceil(w / 8.0) AS INTEGER), CAST(ceil((w - {fraction_bits(digits(n))} + {min(fraction_bits(digits(n)), fraction_bits(p))}) / 8.0) AS INTEGER)), 0) AS s FROM ({coded(n)}))"
    ), ("d_unit5", "price")))
    def w_materialize(spark, sf, p=_p):
        def one(n):
            e = enc(spark, sf, n)
            j = e.lay.planes_for(p)
            return e.df.select(F.lit(n).alias("dataset"), "row_id", F.lit(j).alias("planes"), (e.code(j) * 2.0**-e.lay.f).alias("v"))

        return union([one(n) for n in ("d_unit5", "price")])


@query("w_precision_curve")
def w_precision_curve(spark, sf):
    """Planes read, bytes read and seconds of reading, filtering and summing the stored column at each number of digits."""
    e, rows = enc(spark, sf, "price"), []
    n = e.df.count()
    raw = 8 * n / 1e6
    for d, need, planes in metrics.precision_curve(e.lay):
        cut_at = e.value(d)
        work = {
            "read": lambda: e.df.select(e.code(planes).alias("c")).agg(F.bit_xor("c")).collect(),  # noqa: B023
            "filter": lambda: e.df.where(cut_at > 50_000.0).agg(F.count("*")).collect(),  # noqa: B023
            "sum": lambda: e.sums(planes=planes).collect(),  # noqa: B023
        }
        seconds = {k: metrics.timed(w, 0.0)[0] for k, w in work.items()}
        rows.append((d, need, planes, n * sum(e.lay.widths[:planes]) // 8, *(raw / s for s in seconds.values())))
    return spark.createDataFrame(rows, "digits int, bits int, planes int, bytes long, read_mbs double, filter_mbs double, sum_mbs double")


@query("w_having_avg", "SELECT user_id FROM (SELECT user_id, sum(CAST(floor(value * CAST(100 AS DOUBLE) + CAST(0.5 AS DOUBLE)) AS BIGINT)) AS s, count(*) AS n FROM events GROUP BY user_id) WHERE s > 2100 * n")
def w_having_avg(spark, sf):
    e = table_column(spark, sf, "events", ["user_id"], "value")
    return e.having_avg_above(["user_id"], 21.0)


@query("w_slice_rows", "SELECT event_id AS row, value FROM events WHERE event_id BETWEEN 500 AND 999")
def w_slice_rows(spark, sf):
    s = segments.encode(spark.read.parquet(f"{sf}/events.parquet"), "value", ColumnSpec(2), "event_id", 256)
    return segments.slice_rows(s, 500, 999)


@query("w_slice_gapped", "SELECT 'orders' AS dataset, o_orderkey * 10 AS row, o_totalprice AS value FROM orders WHERE o_orderkey * 10 BETWEEN 45 AND 1005 UNION ALL SELECT 'lineitem', l_orderkey, l_extendedprice FROM lineitem WHERE l_orderkey BETWEEN 100 AND 240")
def w_slice_gapped(spark, sf):
    """Slices of keys with gaps, and of keys that repeat."""
    orders = spark.read.parquet(f"{sf}/orders.parquet").select((F.col("o_orderkey") * 10).alias("k"), F.col("o_totalprice").alias("v"))
    lines = spark.read.parquet(f"{sf}/lineitem.parquet").select(F.col("l_orderkey").alias("k"), F.col("l_extendedprice").alias("v"))
    one = lambda name, df, first, last: segments.slice_rows(segments.encode(df, "v", ColumnSpec(2), "k", 100), first, last).select(F.lit(name).alias("dataset"), "row", "value")
    return union([one("orders", orders, 45, 1005), one("lineitem", lines, 100, 240)])


@query("w_value_at", "SELECT event_id AS row, value FROM events WHERE event_id = 777")
def w_value_at(spark, sf):
    s = segments.encode(spark.read.parquet(f"{sf}/events.parquet"), "value", ColumnSpec(2), "event_id", 256)
    return segments.value_at(s, 777)


@query("w_slice_time", "SELECT event_id, value FROM events WHERE ts >= (SELECT min(ts) + INTERVAL 1 DAY FROM events) AND ts <= (SELECT min(ts) + INTERVAL 3 DAY FROM events) AND value > 10")
def w_slice_time(spark, sf):
    """Segments whose times overlap the interval are filtered with the bitmap of the rows within it."""
    ev = spark.read.parquet(f"{sf}/events.parquet")
    first = ev.agg(F.min("ts").alias("t")).select(F.expr("t + interval 1 day").alias("lo"), F.expr("t + interval 3 days").alias("hi")).first()
    at = lambda t: F.lit(str(t)).cast(ev.schema["ts"].dataType)  # noqa: E731 - wall clock, whatever the zone of the session
    s = segments.encode(ev, "value", ColumnSpec(2, 0.0, 1e6), "event_id", 4096, ts="ts")
    s = segments.within(s, at(first.lo).cast("timestamp"), at(first.hi).cast("timestamp"))
    marks = segments.bitmaps_of(s, ev.where((F.col("ts") >= at(first.lo)) & (F.col("ts") <= at(first.hi))).select("event_id"))
    return segments.values_where(s, Pred(">", 10.0), bitmaps=marks).select(F.col("key").alias("event_id"), "value")


# -- end-to-end device queries -------------------------------------------------------------------------------------------
@query("w_last_loc", "SELECT user_id, event_id, value, c_acctbal FROM (SELECT user_id, event_id, value, row_number() OVER (PARTITION BY user_id ORDER BY ts DESC, event_id DESC) AS r FROM events) JOIN customer ON user_id = c_custkey WHERE r = 1")
def w_last_loc(spark, sf):
    """Latest reading of every device; floats travel as planes and are decoded for the result rows alone."""
    e = table_column(spark, sf, "events", ["user_id", "event_id", "ts"], "value")
    c = table_column(spark, sf, "customer", ["c_custkey"], "c_acctbal")
    latest = e.df.groupBy("user_id").agg(F.max_by(F.struct("event_id", *e.names), F.struct("ts", "event_id")).alias("x")).select("user_id", "x.*")
    met = latest.join(c.df, F.col("user_id") == F.col("c_custkey"))
    return met.select("user_id", "event_id", e.value().alias("value"), c.value().alias("c_acctbal"))


@query("w_low_fuel", "SELECT l_partkey, p_brand, n, CAST(latest AS DATE) AS latest FROM (SELECT l_partkey, count(*) AS n, max(l_shipdate) AS latest FROM lineitem WHERE l_discount < 0.03 GROUP BY l_partkey) JOIN part ON l_partkey = p_partkey")
def w_low_fuel(spark, sf):
    e = table_column(spark, sf, "lineitem", ["l_partkey", "l_shipdate"], "l_discount")
    low = e.where(Pred("<", 0.03)).df.groupBy("l_partkey").agg(F.count("*").alias("n"), F.max("l_shipdate").cast("date").alias("latest"))
    part = spark.read.parquet(f"{sf}/part.parquet").select("p_partkey", "p_brand")
    return low.join(part, F.col("l_partkey") == F.col("p_partkey")).select("l_partkey", "p_brand", "n", "latest")


@query("w_high_load", "SELECT o_orderkey, c_name, n_name, o_totalprice FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey WHERE o_totalprice > 450000")
def w_high_load(spark, sf):
    e = table_column(spark, sf, "orders", ["o_orderkey", "o_custkey"], "o_totalprice")
    hits = e.where(Pred(">", 450000.0))
    c = spark.read.parquet(f"{sf}/customer.parquet").select("c_custkey", "c_name", "c_nationkey")
    n = spark.read.parquet(f"{sf}/nation.parquet").select("n_nationkey", "n_name")
    met = hits.df.join(c, F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))  # 25 nations
    return met.select("o_orderkey", "c_name", "n_name", e.value().alias("o_totalprice"))


@query("w_float_share")
def w_float_share(spark, sf):
    """Wall-clock seconds of the three queries, and one core's seconds of a float filter on all rows of their column."""
    import time

    rows = []
    for key, n in (("w_last_loc", "value"), ("w_low_fuel", "discount"), ("w_high_load", "totalprice")):
        start = time.perf_counter()
        QUERIES[key](spark, sf).count()
        total = time.perf_counter() - start
        for m in _measure(spark, sf, (n,), ["plane", "xor", "plain"], ("gt_low",)).collect():  # a row a codec
            part = m.raw_bytes / 1e6 / m.gt_low_mbs
            rows.append((key, m.codec, total, part, metrics.float_share(part, total)))
    return spark.createDataFrame(rows, "query string, codec string, total_s double, float_s double, share double")
