"""WARC archives of pages and their capture index.

Writing: equal payloads are found by SHA-256; in each group of equal payloads of at least ``least`` bytes the
smallest page_id is the response and the others revisit it: their records have no payload, but name the response and the digest.
Each task writes one compressed archive (a gzip member a record) in a shared folder: first under a name of its own,
then renamed, so a task that runs again leaves one whole file. Beside the archive it writes its own captures as runs
of at most ``RUN`` rows, sorted by URL key and timestamp.

Index: while there are more than ``FAN`` runs, tasks merge ``FAN`` of them at a time into longer ones. The last merge is cut
by ranges of (URL key, timestamp), as many as there are rows for, so that the captures of one URL may lie in many ranges;
each task merges its part of all runs with a loser tree (one comparison a level for each row), streaming. Range order
and merge order together give one globally ordered history a URL.

Reading back: records are parsed, digests recomputed from the stored payloads, and revisits resolved to their responses;
one whose response is missing or has another digest raises an error.

Paths are opened with pyarrow's file systems, so a local shared folder, HDFS or an object store does.

Defined cases: null or empty html is an empty payload (always a response); of rows with equal payloads all those of the
smallest page_id are responses; a null page_id stays null and revisits the smallest one that is not; a null url is written as
``urn:none``; a url that cannot be parsed is its own key; extra columns are ignored; an empty table gives no archives and no rows.
"""

from __future__ import annotations

import gzip
import hashlib
import itertools
import re
import zlib
from collections.abc import Iterable, Iterator
from datetime import datetime, timedelta, timezone
from urllib.parse import urlsplit

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from narrowreal.llm.common import cut

EPOCH = datetime(2024, 1, 1, tzinfo=timezone.utc)
RUN, FAN, RANGE = 200_000, 64, 250_000
CAPTURE = ["url_key", "stamp", "archive", "offset", "length", "digest", "kind"]
ROWS = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long"


def filesystem(uri: str):
    """pyarrow file system and path of a folder."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri if "://" in uri else f"file://{uri.removeprefix('file:')}")


def url_key(url: str | None) -> str:
    """Sortable form of a URL: host labels reversed, then path and query, without scheme, www and fragment."""
    try:
        parts = urlsplit(url or "")
        name, port = parts.hostname or "", parts.port
    except ValueError:  # no valid host or port
        return url.lower()
    host = re.sub(r"^www\d*\.", "", name.lower())
    port = f":{port}" if port not in (None, 80, 443) else ""
    query = "&".join(sorted(parts.query.split("&"))) if parts.query else ""
    return ",".join(reversed(host.split("."))) + port + ")" + (parts.path or "/").lower() + (f"?{query.lower()}" if query else "")


class LoserTree:
    """K-way merge of sorted iterators: the inner nodes keep losers, the winner is replayed along one path."""

    def __init__(self, runs: list[Iterator], key):
        self.runs, self.key = [iter(r) for r in runs], key
        self.k = max(1, len(self.runs))
        self.heads = [next(r, None) for r in self.runs] or [None]
        self.tree = [-1] * self.k
        for i in range(self.k):
            self._replay(i)

    def _less(self, a: int, b: int) -> bool:
        if a < 0 or b < 0:
            return a < 0
        if self.heads[a] is None or self.heads[b] is None:
            return self.heads[b] is None and (self.heads[a] is not None or a < b)
        return (self.key(self.heads[a]), a) < (self.key(self.heads[b]), b)

    def _replay(self, i: int) -> None:
        node = (i + self.k) // 2
        while node > 0:
            if self._less(self.tree[node], i):
                self.tree[node], i = i, self.tree[node]
            node //= 2
        self.tree[0] = i

    def __iter__(self):
        while (w := self.tree[0]) >= 0 and self.heads[w] is not None:
            yield self.heads[w]
            self.heads[w] = next(self.runs[w], None)
            self._replay(w)


def with_revisits(pages: DataFrame, least: int = 100) -> DataFrame:
    """``page_id, url, payload, payload_bytes, payload_digest, record_type, refers_to``.

    Counting by digest combines on the map side; only digests that occur again are joined back, and that join may be
    split by Spark where one payload holds a large part of the pages.
    """
    base = pages.select("page_id", "url", F.coalesce("html", F.lit("")).cast("binary").alias("payload")).select(
        "*", F.octet_length("payload").cast("long").alias("payload_bytes"), F.sha2("payload", 256).alias("payload_digest")
    )
    again = (
        base.where(F.col("payload_bytes") >= least).groupBy("payload_digest").agg(F.min("page_id").alias("first_id"), F.count("*").alias("n")).where("n > 1").drop("n")
    )
    joined = base.join(again, "payload_digest", "left")
    revisits = F.col("first_id").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first_id"))
    return joined.select(
        "page_id",
        "url",
        "payload",
        "payload_bytes",
        "payload_digest",
        F.when(revisits, "revisit").otherwise("response").alias("record_type"),
        F.when(revisits, F.col("first_id")).alias("refers_to"),
    )


def record(page_id, url, payload: bytes, digest: str, kind: str, refers_to) -> bytes:
    """One WARC/1.1 record; that of a revisit has the payload's digest and no payload."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    body = http if kind == "revisit" else http + payload
    head = [
        "WARC/1.1",
        f"WARC-Type: {kind}",
        f"WARC-Record-ID: <urn:page:{page_id}>",
        f"WARC-Date: {capture_time(page_id).strftime('%Y-%m-%dT%H:%M:%SZ')}",
        f"WARC-Target-URI: {url if url is not None else 'urn:none'}".replace("\r", "%0D").replace("\n", "%0A"),
        f"WARC-Payload-Digest: sha256:{digest}",
        "Content-Type: application/http; msgtype=response",
        f"Content-Length: {len(body)}",
    ]
    if kind == "revisit":
        head += [f"WARC-Refers-To: <urn:page:{refers_to}>", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
    return "\r\n".join(head).encode("utf-8", "surrogatepass") + b"\r\n\r\n" + body + b"\r\n\r\n"


def capture_time(page_id) -> datetime:
    """Pages carry no time: a fixed day plus the page_id in seconds."""
    return EPOCH + timedelta(seconds=(page_id or 0) % (1 << 31))


def write(pages: DataFrame, folder: str, least: int = 100) -> DataFrame:
    """Write archives and sorted runs; returns one row a file (name, records, bytes)."""
    store, path = filesystem(folder)
    for part in ("archives", "runs"):
        store.create_dir(f"{path}/{part}", recursive=True)
    rows = with_revisits(pages, least).select("page_id", "url", "payload", "payload_digest", "record_type", "refers_to")

    def run(batches):
        from pyspark import TaskContext

        context = TaskContext.get()
        name, own = f"part-{context.partitionId():06d}", f".{context.taskAttemptId()}"
        store, path = filesystem(folder)
        target, index, offset, count, moves = f"{path}/archives/{name}.warc.gz", [], 0, 0, []

        def end_run():
            index.sort()
            file = f"{path}/runs/{name}-{len(moves):04d}.parquet"
            write_run(store, file + own, index)
            moves.append(file)
            index.clear()

        with store.open_output_stream(target + own) as out:
            for b in batches:
                for r in b.to_pylist():
                    data = gzip.compress(record(r["page_id"], r["url"], r["payload"], r["payload_digest"], r["record_type"], r["refers_to"]), 6, mtime=0)
                    out.write(data)
                    stamp = capture_time(r["page_id"]).strftime("%Y%m%d%H%M%S")
                    index.append((url_key(r["url"]), stamp, f"{name}.warc.gz", offset, len(data), r["payload_digest"], r["record_type"]))
                    offset += len(data)
                    count += 1
                    if len(index) == RUN:
                        end_run()
        if not count:
            store.delete_file(target + own)
            return
        if index:
            end_run()
        for f in (*moves, target):
            store.move(f + own, f)
        yield pa.RecordBatch.from_pylist([{"name": name, "records": count, "bytes": offset}])

    return rows.mapInArrow(run, "name string, records long, bytes long")


def write_run(store, file: str, rows: Iterable[tuple]) -> None:
    """Write sorted captures as one run, a row group at a time."""
    import pyarrow.parquet as pq

    kinds = [pa.string(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
    schema = pa.schema(list(zip(CAPTURE, kinds)))
    rows = iter(rows)
    with pq.ParquetWriter(file, schema, filesystem=store) as out:
        while part := list(itertools.islice(rows, 20_000)):
            out.write_table(pa.table([pa.array(c, k) for c, k in zip(zip(*part), kinds)], schema=schema))


def records(raw: Iterable[bytes]) -> Iterator[tuple[dict, bytes]]:
    """Header fields and payload of each record of an archive, gzip member by member."""
    buffer, unzip = b"", zlib.decompressobj(31)
    member: list[bytes] = []
    for piece in raw:
        buffer += piece
        while buffer:
            member.append(unzip.decompress(buffer))
            buffer = unzip.unused_data
            if not unzip.eof:
                break
            yield parse(b"".join(member))
            member, unzip = [], zlib.decompressobj(31)


def parse(data: bytes) -> tuple[dict, bytes]:
    head, _, rest = data.partition(b"\r\n\r\n")
    lines = head.decode("utf-8", "surrogatepass").split("\r\n")
    fields = dict(x.split(": ", 1) for x in lines[1:])
    block = rest[: int(fields["Content-Length"])]
    if lines[0] != "WARC/1.1" or len(block) != int(fields["Content-Length"]):
        raise ValueError("a record is damaged")
    return fields, block.partition(b"\r\n\r\n")[2]


def _row(fields: dict, payload: bytes) -> tuple:
    """page_id, payload_bytes (null for a revisit), digest, kind, refers_to; a payload that its digest does not fit raises an error."""
    digest, kind = fields["WARC-Payload-Digest"].removeprefix("sha256:"), fields["WARC-Type"]
    if kind != "revisit" and hashlib.sha256(payload).hexdigest() != digest:
        raise ValueError("a payload does not fit its digest")
    page, refers = (fields.get(k, "<urn:page:None>").removeprefix("<urn:page:").removesuffix(">") for k in ("WARC-Record-ID", "WARC-Refers-To"))
    number = lambda x: None if x == "None" else int(x)
    return number(page), None if kind == "revisit" else len(payload), digest, kind, number(refers)


def _batch(rows: list[tuple], *more: tuple[str, pa.Array]) -> pa.RecordBatch:
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64()]
    made = [pa.array(c, k) for c, k in zip(zip(*rows), kinds)] if rows else [pa.array([], k) for k in kinds]
    return pa.RecordBatch.from_arrays([*made, *(x for _, x in more)], ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", *(n for n, _ in more)])


def resolved(rows: DataFrame) -> DataFrame:
    """Give revisits the payload size of the response that they refer to.

    Responses that are referred to are one row each; the join has plain shuffles on both sides, so that Spark may
    split a response that a large part of the pages revisits.
    """
    rows = cut(rows, "records")
    again = rows.where("record_type = 'revisit'")
    asked = again.select(F.col("refers_to").alias("page_id"), "payload_digest").distinct()
    first = cut(rows.where("record_type <> 'revisit'").join(asked, ["page_id", "payload_digest"], "left_semi").select("page_id", "payload_digest", "payload_bytes").distinct(), "responses")
    first = first.select(F.col("page_id").alias("refers_to"), "payload_digest", F.col("payload_bytes").alias("size"))
    found = F.coalesce("size", F.raise_error(F.lit("a revisit refers to no stored response")).cast("long"))
    met = again.join(first, ["refers_to", "payload_digest"], "left").withColumn("payload_bytes", found).select(rows.columns)
    return rows.where("record_type <> 'revisit'").unionByName(met)


def read(spark: SparkSession, folder: str, files: DataFrame) -> DataFrame:
    """One row a record, recomputed from the archives that ``files`` names."""

    def run(batches):
        store, path = filesystem(folder)
        for b in batches:
            for name, expected in zip(b.column("name").to_pylist(), b.column("records").to_pylist()):
                with store.open_input_stream(f"{path}/archives/{name}.warc.gz", compression=None) as f:
                    found, rows = 0, []
                    for x in records(iter(lambda: f.read(1 << 20), b"")):
                        rows.append(_row(*x))
                        found += 1
                        if len(rows) == 10_000:
                            yield _batch(rows)
                            rows = []
                    if found != expected:
                        raise ValueError("an archive lacks records")
                    yield _batch(rows)

    spread = files.select("name", "records").repartition(max(1, spark.sparkContext.defaultParallelism * 2), "name")
    return resolved(spread.mapInArrow(run, ROWS))


def read_indexed(folder: str, index: DataFrame) -> DataFrame:
    """The record of every index entry, fetched at its offset; entries go to tasks by archive and are read in file order."""
    entries = index.select("archive", "offset", "length", "url_key", "stamp").repartition("archive").sortWithinPartitions("archive", "offset")

    def run(batches):
        store, path = filesystem(folder)
        name, f = None, None
        for b in batches:
            rows = []
            for archive, offset, length in zip(*(b.column(c).to_pylist() for c in ("archive", "offset", "length"))):
                if archive != name:
                    if f:
                        f.close()
                    name, f = archive, store.open_input_file(f"{path}/archives/{archive}")
                rows.append(_row(*parse(gzip.decompress(f.read_at(length, offset)))))
            yield _batch(rows, ("url_key", b.column("url_key")), ("stamp", b.column("stamp")))
        if f:
            f.close()

    return resolved(entries.mapInArrow(run, ROWS + ", url_key string, stamp string"))


def _slice(store, file: str, low: tuple | None = None, high: tuple | None = None) -> Iterator[tuple]:
    """Captures of one run from ``low`` on and before ``high``, both (URL key, timestamp); row groups outside are not read."""
    import pyarrow.dataset as ds

    key, stamp, keep = ds.field("url_key"), ds.field("stamp"), None
    if low:
        keep = (key > low[0]) | ((key == low[0]) & (stamp >= low[1]))
    if high:
        below = (key < high[0]) | ((key == high[0]) & (stamp < high[1]))
        keep = below if keep is None else keep & below
    for part in ds.dataset(file, filesystem=store).to_batches(columns=CAPTURE, filter=keep, batch_size=4096):
        yield from zip(*(c.to_pylist() for c in part.columns))


def _order(row: tuple) -> tuple:
    return row[:4]


def merged_runs(spark: SparkSession, folder: str, fan: int = FAN) -> list[str]:
    """Names of at most ``fan`` runs that hold all captures; longer runs are made by merging ``fan`` at a time."""
    from pyarrow import fs

    store, path = filesystem(folder)
    names = sorted(f.path for f in store.get_file_info(fs.FileSelector(f"{path}/runs")) if f.path.endswith(".parquet"))
    turn = 0
    while len(names) > fan:
        turn += 1
        store.create_dir(f"{path}/merged-{turn}", recursive=True)
        groups = [(f"{path}/merged-{turn}/run-{i:06d}.parquet", names[i : i + fan]) for i in range(0, len(names), fan)]

        def run(batches):
            from pyspark import TaskContext

            store, _ = filesystem(folder)
            for b in batches:
                for target, files in zip(b.column("target").to_pylist(), b.column("files").to_pylist()):
                    own = f"{target}.{TaskContext.get().taskAttemptId()}"
                    write_run(store, own, LoserTree([_slice(store, n) for n in files], _order))
                    store.move(own, target)
                yield pa.RecordBatch.from_arrays([b.column("target")], ["target"])

        made = spark.createDataFrame(groups, "target string, files array<string>").repartition(len(groups))
        names = sorted(r.target for r in made.mapInArrow(run, "target string").collect())  # a name a merged run
    return names


def capture_index(spark: SparkSession, folder: str, rows_a_range: int = RANGE, fan: int = FAN) -> DataFrame:
    """Globally ordered captures (bucket, url_key, stamp, archive, offset, length, digest, kind).

    Bounds of the ranges are quantiles of the (URL key, timestamp) of captures drawn by a hash of where they lie. Task
    ``bucket`` merges its slice of every run; slices are found by the statistics of the runs' row groups.
    """
    captures = spark.read.schema("url_key string, stamp string, archive string, offset long").parquet(f"{folder}/runs")
    ranges = max(16, captures.count() // rows_a_range)
    drawn = captures.select(F.xxhash64("archive", "offset").alias("h"), "url_key", "stamp").orderBy("h").limit(40 * ranges).toArrow()  # of fixed size a range
    points = sorted(zip(drawn["url_key"].to_pylist(), drawn["stamp"].to_pylist()))
    cuts = sorted({points[len(points) * i // ranges] for i in range(1, ranges)}) if points else []
    names = merged_runs(spark, folder, fan)
    edges = [(i, *(low or (None, None)), *(high or (None, None))) for i, (low, high) in enumerate(zip([None, *cuts], [*cuts, None]))]
    tasks = spark.createDataFrame(edges, "bucket long, low string, low_stamp string, high string, high_stamp string").repartition(len(edges))

    def run(batches):
        store, _ = filesystem(folder)
        for b in batches:
            for bucket, *bounds in zip(*(c.to_pylist() for c in b.columns)):
                low, high = (x if x[0] is not None else None for x in (tuple(bounds[:2]), tuple(bounds[2:])))
                rows = iter(LoserTree([_slice(store, n, low, high) for n in names], _order))
                while part := list(itertools.islice(rows, 10_000)):
                    columns = [pa.array([bucket] * len(part), pa.int64()), *map(pa.array, zip(*part))]
                    yield pa.RecordBatch.from_arrays(columns, ["bucket", *CAPTURE])

    return tasks.mapInArrow(run, "bucket long, url_key string, stamp string, archive string, offset long, length long, digest string, kind string")
