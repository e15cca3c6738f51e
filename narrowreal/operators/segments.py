"""Segments as a DataFrame: encoding a table, and the operators on it. One narrow pass each, after pruning on metadata."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from narrowreal.functions.precision import fraction_bits
from narrowreal.plans import segment as seg
from narrowreal.plans.predicate import Pred
from narrowreal.plans.spec import ColumnSpec, ceil_digits, floor_digits

META = [c.split()[0] for c in seg.SCHEMA.split(", ") if ":" not in c and not c.startswith("plane_")]


def fields() -> StructType:
    return StructType.fromDDL(seg.SCHEMA)


def _arrow(rows: list[dict], schema: StructType) -> pa.RecordBatch:
    return pa.RecordBatch.from_pylist(rows, to_arrow_schema(schema))


def reading(segments: DataFrame, planes: int | None = None, keys: bool = False) -> DataFrame:
    """Metadata, the first ``planes`` planes and, if asked for, row keys: files give no more columns than these."""
    n = seg.PLANES if planes is None else min(planes, seg.PLANES)
    more = [c for c in segments.columns if c not in META and not c.startswith("plane_")]
    return segments.select(*[c for c in META if keys or c != "keys"], *[f"plane_{i + 1}" for i in range(n)], *more)


def encode(df: DataFrame, col: str, spec: ColumnSpec, order_by: str, seg_rows: int = 1 << 20, ts: str | None = None, threshold: float = 0.9) -> DataFrame:
    """Segments of at most seg_rows rows of ``col`` in order of their keys (longs, which may have gaps and repeat).

    Rows go to ranges of (key, value) and stream through their task in order, so a key that many rows share is split too. seg_id
    ascends with the keys. With no range in the specification each segment takes its own, so no scan for it comes first.
    A null key raises an error.
    """
    key = F.coalesce(F.col(order_by).cast("long"), F.raise_error(F.lit("a key is null")).cast("long"))
    columns = [key.alias("k"), F.col(col).cast("double").alias("v"), (F.col(ts).cast("timestamp") if ts else F.lit(None).cast("timestamp")).alias("ts")]
    out = fields()

    def make(t: pa.Table, number: int) -> dict:
        v, k = t["v"], t["k"].to_numpy()
        valid = None if not v.null_count else np.array(v.is_valid())
        values = v.to_numpy() if valid is None else np.where(valid, v.to_numpy(), 0.0)
        stamps = [x for x in t["ts"].to_pylist() if x is not None] if ts else None
        return seg.flat(seg.encode(values, spec, number, int(k[0]), valid, threshold, stamps or None, k))

    def run(batches):
        from pyspark import TaskContext

        part, number, held, size = TaskContext.get().partitionId(), 0, [], 0
        for b in batches:
            held.append(b)
            size += b.num_rows
            while size >= seg_rows:
                t = pa.Table.from_batches(held)
                yield _arrow([make(t.slice(0, seg_rows), (part << 32) + number)], out)
                number, size = number + 1, size - seg_rows
                held = t.slice(seg_rows).to_batches()
        if size:
            yield _arrow([make(pa.Table.from_batches(held), (part << 32) + number)], out)

    return df.select(*columns).repartitionByRange("k", "v").sortWithinPartitions("k", "v").mapInArrow(run, out)


def each(segments: DataFrame, work: Callable[[seg.Segment], Iterator[dict] | list[dict]], schema: str) -> DataFrame:
    """Rows that ``work`` gives for each segment."""
    out = StructType.fromDDL(schema)

    def run(batches):
        for b in batches:
            for row in b.to_pylist():
                rows = list(work(seg.Segment(row)))
                if rows:
                    yield _arrow(rows, out)

    return segments.mapInArrow(run, out)


def cells(segments: DataFrame, work: Callable[[seg.Segment], tuple[np.ndarray, np.ndarray]]) -> DataFrame:
    """(seg_id, position, key, value) of the rows that ``work`` names, a batch of arrays a segment."""

    def run(batches):
        for b in batches:
            for row in b.to_pylist():
                s = seg.Segment(row)
                at, v = work(s)
                if len(at):
                    ids = np.full(len(at), s.row["seg_id"], np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(at.astype(np.int32)), pa.array(s.keys()[at]), pa.array(v, from_pandas=True)], ["seg_id", "position", "key", "value"])

    return segments.mapInArrow(run, "seg_id long, position int, key long, value double")


def prune(segments: DataFrame, pred: Pred, spec: ColumnSpec) -> DataFrame:
    """Segments that can hold a match, by their extremes: plain comparisons that Spark pushes to the files."""
    if pred.op == "and":
        for x in pred.parts:
            segments = prune(segments, x, spec)
        return segments
    if pred.op in ("or", "not", "<>"):
        return segments
    c, p = pred.value, spec.precision
    if math.isnan(c):
        return segments.where("false")
    if math.isinf(c):
        return segments
    low, high = floor_digits(c, p), ceil_digits(c, p)
    if pred.op == "=" and low != high:
        return segments.where("false")
    c = math.floor(float(high if pred.op in (">=", "<") else low) * 2 ** fraction_bits(p))
    tests = {"=": f"min_code <= {c} and max_code >= {c}", ">": f"max_code > {c}", ">=": f"max_code >= {c}", "<": f"min_code < {c}", "<=": f"min_code <= {c}"}
    return segments.where(tests[pred.op])


def where(segments: DataFrame, pred: Pred, strategy: str = "adaptive", threshold: float = seg.DENSITY, bitmaps: DataFrame | None = None) -> DataFrame:
    """(seg_id, rows): bitmap of the matching rows of each segment; ``bitmaps`` (seg_id, rows) is a warm start."""
    segments = reading(segments)
    if bitmaps is not None:
        segments = segments.join(bitmaps.select("seg_id", F.col("rows").alias("warm")), "seg_id")

    out = StructType.fromDDL("seg_id long, n int, matched long, rows binary")

    def run(batches):
        for b in batches:
            rows = []
            for row in b.to_pylist():
                s = seg.Segment(row)
                m = s.where(pred, seg.mask(row["warm"], s.n) if "warm" in row else None, strategy, threshold)
                rows.append({"seg_id": row["seg_id"], "n": s.n, "matched": int(m.sum()), "rows": seg.bits(m)})
            yield _arrow(rows, out)

    return segments.mapInArrow(run, out)


def bitmaps_of(segments: DataFrame, keys: DataFrame, most: int = 1_000_000) -> DataFrame:
    """(seg_id, rows): bitmap of the rows whose key is among ``keys`` (one column), for a warm start.

    A key finds its segments by their first and last keys, which are broadcast while they are no more than ``most``.
    """
    span = segments.select("seg_id", "first_row", "last_row")
    span = F.broadcast(span) if span.count() <= most else span
    named = keys.select(F.col(keys.columns[0]).cast("long").alias("k")).where("k is not null").distinct()
    at = named.join(span, F.col("k").between(F.col("first_row"), F.col("last_row"))).groupBy("seg_id").agg(F.collect_list("k").alias("ks"))  # no more than the segment has

    def run(batches):
        for b in batches:
            rows = []
            for row, ks in zip(b.drop_columns(["ks"]).to_pylist(), b.column("ks")):
                rows.append(seg.bits(np.isin(seg.Segment(row).keys(), ks.values.to_numpy())))
            yield pa.RecordBatch.from_arrays([b.column("seg_id"), pa.array(rows, pa.binary())], ["seg_id", "rows"])

    return reading(segments, 0, keys=True).join(at, "seg_id").mapInArrow(run, "seg_id long, rows binary")


def values_where(segments: DataFrame, pred: Pred, strategy: str = "adaptive", bitmaps: DataFrame | None = None) -> DataFrame:
    """(seg_id, position, key, value) of matching rows only: only matches are decoded. ``bitmaps``: a warm start."""
    segments = reading(segments, keys=True)
    if bitmaps is not None:
        segments = segments.join(bitmaps.select("seg_id", F.col("rows").alias("warm")), "seg_id")

    def work(s: seg.Segment):
        at = np.flatnonzero(s.where(pred, seg.mask(s.row["warm"], s.n) if "warm" in s.row else None, strategy))
        return at, s.values(rows=at)

    return cells(segments, work)


def trace(segments: DataFrame, pred: Pred, strategy: str = "adaptive", threshold: float = seg.DENSITY) -> DataFrame:
    """What the filter touched in each segment, plane by plane."""

    def work(s: seg.Segment):
        stats = seg.Stats()
        s.where(pred, strategy=strategy, threshold=threshold, stats=stats)
        return [{"seg_id": s.row["seg_id"]} | p for p in stats.planes]

    return each(reading(segments), work, "seg_id long, plane int, n int, pending_in long, examined long, density double, strategy string, matched_out long, pending_out long")


def extreme(segments: DataFrame, kind: str = "max", use_metadata: bool = True) -> DataFrame:
    """(value): from metadata alone, or forced on the planes (one row a segment to one aggregate)."""
    pick = F.max if kind == "max" else F.min
    if use_metadata:
        code = f"{kind}_code"
        return segments.where("n > n_null").agg(pick(F.expr(f"floor({code} * power(2D, -f) * power(10D, p) + 0.5D) / power(10D, p)")).alias("value"))
    parts = each(reading(segments), lambda s: [{"value": s.extreme(kind)[0]}], "value double")
    return parts.agg(pick("value").alias("value"))


def sums(segments: DataFrame, planes: int | None = None, pred: Pred | None = None) -> DataFrame:
    """(n, low, high) in units of 2^-f: each segment adds its own base. Without a filter only the first ``planes`` planes are read."""

    def work(s: seg.Segment):
        n, low, high = s.sums(planes if planes is None else min(planes, s.lay.k), s.where(pred) if pred else None)
        return [{"n": n, "low": low, "high": high}]

    return each(reading(segments, None if pred else planes), work, "n long, low long, high long").agg(F.sum("n").alias("n"), F.sum(F.col("low").cast("decimal(38,0)")).alias("low"), F.sum(F.col("high").cast("decimal(38,0)")).alias("high"))


def decode(segments: DataFrame, digits: int | None = None) -> DataFrame:
    """(seg_id, position, key, value). With fewer digits only the planes are read that the widest segment needs for them."""
    planes = None
    if digits is not None:
        need = f"least(cast(ceil(width / 8) as int), cast(ceil((width - f + least(f, {fraction_bits(digits)})) / 8) as int))"
        planes = segments.agg(F.max(F.when(F.col("p") > digits, F.expr(need)).otherwise(seg.PLANES))).first()[0]  # metadata only
    return cells(reading(segments, planes, keys=True), lambda s: (np.arange(s.n), s.values(digits)))


def slice_rows(segments: DataFrame, first: int, last: int) -> DataFrame:
    """(row, value) of the rows with keys first..last, whether keys are dense, have gaps or repeat: other segments are pruned, other rows not decoded."""
    near = reading(segments.where((F.col("first_row") <= last) & (F.col("last_row") >= first)), keys=True)

    def work(s: seg.Segment):
        at = s.rows_between(first, last)
        return at, s.values(rows=at)

    return cells(near, work).select(F.col("key").alias("row"), "value")


def value_at(segments: DataFrame, key: int) -> DataFrame:
    """(row, value) of one key."""
    return slice_rows(segments, key, key)


def within(segments: DataFrame, lo, hi) -> DataFrame:
    """Segments that overlap the time interval."""
    return segments.where((F.col("ts_max") >= F.lit(lo)) & (F.col("ts_min") <= F.lit(hi)))


def sizes(segments: DataFrame) -> DataFrame:
    """(seg_id, n, width, bytes, sparse_planes)."""
    return each(reading(segments), lambda s: [{"seg_id": s.row["seg_id"], "n": s.n, "width": s.lay.width, "bytes": s.size_bytes(), "sparse_planes": sum(p["kind"] == "sparse" for p in s.row["planes"])}], "seg_id long, n int, width int, bytes long, sparse_planes int")
