"""``spark.read.format("narrowreal")`` over a folder of segments (Parquet), answering pushed filters from the planes.

Options: ``path`` (a folder that driver and executors share, opened with pyarrow), ``column`` (name of the value column),
``digits`` (read fewer planes). Each row group is a partition: its segments' metadata come first, and planes are read of those
segments alone whose extremes leave room for the pushed comparisons, and only as many as the digits need.
Pushing needs spark.sql.python.filterPushdown.enabled.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.dataset as ds
import pyarrow.fs as fs
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual

from narrowreal.plans import segment as seg
from narrowreal.plans.predicate import Pred, normalise
from narrowreal.plans.spec import ColumnSpec, Layout

_OPS = {EqualTo: "=", GreaterThan: ">", GreaterThanOrEqual: ">=", LessThan: "<", LessThanOrEqual: "<="}


class SegmentSource(DataSource):
    @classmethod
    def name(cls):
        return "narrowreal"

    def schema(self):
        return f"seg_id long, position int, key long, {self.options.get('column', 'value')} double"

    def reader(self, schema):
        return SegmentReader(self.options)


class SegmentReader(DataSourceReader):
    def __init__(self, options):
        self.path, self.column = options["path"], options.get("column", "value")
        self.digits = int(options["digits"]) if "digits" in options else None
        self.preds: list[Pred] = []

    def pushFilters(self, filters):
        for f in filters:
            if type(f) in _OPS and f.attribute == (self.column,) and self.digits is None:
                self.preds.append(Pred(_OPS[type(f)], float(f.value)))
            else:
                yield f

    def _store(self):
        return fs.FileSystem.from_uri(self.path if "://" in self.path else f"file://{self.path.removeprefix('file:')}")

    def partitions(self):
        """A row group each: large files are read by many tasks."""
        store, path = self._store()
        parts = []
        for fragment in ds.dataset(path, filesystem=store, format="parquet", exclude_invalid_files=True).get_fragments():
            parts += [InputPartition((fragment.path, g.id)) for g in fragment.row_groups]
        return parts or [InputPartition(None)]

    def _possible(self, row: dict) -> bool:
        """Whether the segment's extremes leave room for a match."""
        if row["n"] == row["n_null"]:
            return not self.preds
        lay = Layout(row["p"], row["f"], row["base_code"], row["width"], row["min_code"], row["max_code"], ColumnSpec(row["p"]))
        return all(normalise(p.op, p.value, lay)[0] != "none" for p in self.preds)

    def read(self, partition):
        if partition.value is None:
            return
        store, _ = self._store()
        file, group = partition.value
        part = ds.ParquetFileFormat().make_fragment(file, filesystem=store, row_groups=[group])
        meta = part.to_table(columns=["seg_id", "n", "n_null", "p", "f", "base_code", "width", "min_code", "max_code"]).to_pylist()
        asked = [r["seg_id"] for r in meta if self._possible(r)]
        if not asked:  # no plane is read
            return
        planes = seg.PLANES
        if self.digits is not None:
            planes = max(len(Layout(r["p"], r["f"], 0, r["width"], 0, 0, ColumnSpec(r["p"])).widths) if self.digits >= r["p"] else Layout(r["p"], r["f"], 0, r["width"], 0, 0, ColumnSpec(r["p"])).planes_for(self.digits) for r in meta)
        columns = [c for c in part.physical_schema.names if not c.startswith("plane_") or int(c[6:]) <= planes]
        for b in part.to_batches(columns=columns, filter=ds.field("seg_id").isin(asked), batch_size=4):
            for row in b.to_pylist():
                s = seg.Segment(row)
                rows = s.valid if self.preds else np.ones(s.n, bool)
                for p in self.preds:
                    rows = s.where(p, rows)
                at = np.flatnonzero(rows)
                if len(at):
                    v = s.values(self.digits, at)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), row["seg_id"])), pa.array(at.astype(np.int32)), pa.array(s.keys()[at]), pa.array(v, from_pandas=True)], ["seg_id", "position", "key", self.column])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(SegmentSource)
