"""Content-addressed store of token-id streams.

Layout under one folder: ``staged/kind=1`` (Parquet: digest, number of ids, body), each distinct chunk once; ``recipes/``
(Parquet, ascending doc_id: doc_id, shard, position, n_tokens, start, root, digests, sizes); ``manifest/`` (Parquet: one row
per shard of recipes with the Merkle root of its documents' roots, number of documents and of ids, and first id position);
``store/`` (Parquet, one row: the Merkle root of the shards' roots and their number).

Encoding: a document's ids, with the end id after them, are cut where a rolling hash over the last ``WINDOW``
ids has its low bits at zero, so equal passages give equal chunks wherever they stand. A chunk is named by
the SHA-256 of its ids as little-endian unsigned 32-bit integers and stored with two bytes an id where all ids
fit. Chunks meet by digest in one shuffle, after each task has dropped its own repeats;
a chunk that a third of all documents share therefore costs a row a task.
Starts come from sums per shard, of which there are as many as partitions.

Reading: every chunk is read from the files, its digest is checked against its body, and its length and crc32 are
taken; recipes look these up by digest, and a document's crc32 is combined from its chunks' by the linearity of
the code. The Merkle root over the recipe's digests is checked as well, and before anything is read ``verify`` builds the tree of
each shard of recipes again and holds it against the manifest and the store's root, so lost, doubled or changed
recipes are found. ``restore`` gives the ids themselves. Joins by digest have plain shuffles on both sides, so that Spark may
split a chunk that a large part of the documents share.

The tokenizers library encodes: its pre-tokenisation is reproduced and tested for every code point, its model
encodes each distinct word, and a bounded memory keeps words met before. No word holds white space, so texts are cut there first, and only
tokens that the memory lacks are cut into words.

Defined cases: null or empty text is the end id alone; rows with equal doc_id keep their own recipes, in the order of
a digest of their ids; a null doc_id comes first; an empty table gives empty folders with the schema; extra columns are
ignored.
"""

from __future__ import annotations

import hashlib
import zlib
from array import array

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from narrowreal.llm import bpe

#: Fixed values of the file format.
WINDOW, MEAN, LEAST, MOST = 16, 256, 64, 2048
RECIPE, CHUNK = 0, 1
#: Tokens of several words and of more characters than this are not kept in memory.
LONGEST = 40
MANIFEST, STORE = "shard int, documents long, ids long, first long, root binary", "root binary, shards long"


def _gears(size: int) -> np.ndarray:
    """A 64-bit word for each id, from a fixed mixing rule."""
    x = np.arange(1, size + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def cuts(ids: np.ndarray, gears: np.ndarray) -> list[int]:
    """Ends of the chunks of one stream."""
    n = len(ids)
    if n <= LEAST:
        return [n]
    g = gears[ids]
    h, k = g.copy(), 1
    while k < WINDOW:  # windows of k ids become windows of 2 k
        h[k:] = h[k:] + (h[:-k] << np.uint64(k))
        k *= 2
    marks = np.flatnonzero((h >> np.uint64(24)) % np.uint64(MEAN) == 0) + 1
    ends, at = [], 0
    for m in [*marks.tolist(), n]:
        while m - at > MOST:
            at += MOST
            ends.append(at)
        if m - at >= LEAST or m == n and m > at:
            at = m
            ends.append(at)
    return ends


def merkle(digests: list[bytes]) -> bytes:
    """Root of the binary tree over the digests; leaves and nodes have different prefixes."""
    level = [hashlib.sha256(b"\0" + d).digest() for d in digests] or [hashlib.sha256(b"").digest()]
    while len(level) > 1:
        level = [hashlib.sha256(b"\1" + b"".join(level[i : i + 2])).digest() for i in range(0, len(level), 2)]
    return level[0]


class _Words(dict):
    """Ids of tokens, which are what stands between white space, as bytes.

    A token that is one word and missing is encoded by the library and kept; one of several words has the ids of these, and is kept once the
    memory knew them all. At most ``keep`` tokens are kept, in two generations of half that size. When the younger one is full, it becomes the older
    one, and tokens that are met again come back from there, so those in use are not encoded anew.
    """

    def __init__(self, model, vocab: bpe.Vocabulary, parts, keep: int):
        self.tokenize, self.keep, self.parts, self.older, self.encoded = model.tokenize, keep, parts, {}, 0
        self.symbols = {b: c for b, c in enumerate(bpe.byte_symbols()) if chr(b) != c}
        self.packed = [array("I", [i]).tobytes() for i in range(vocab.size)]

    def __missing__(self, token) -> bytes:
        if isinstance(token, int):  # an added token
            return self.packed[token]
        if (ids := self.older.get(token)) is None:
            if not (token.isascii() and token.isalpha()) and len(words := self.parts(token)) > 1:
                before = self.encoded
                ids = b"".join([self[w] for w in words])
                if self.encoded > before or len(token) > LONGEST:
                    return ids
            else:
                seen = token if token.isascii() and token.isprintable() else token.encode("utf-8", "surrogatepass").decode("latin-1").translate(self.symbols)
                packed = self.packed
                ids = b"".join([packed[t.id] for t in self.tokenize(seen)])
                self.encoded += 1
        if len(self) >= self.keep // 2:
            self.older = dict(self)
            self.clear()
        self[token] = ids
        return ids


class LibraryEncoder:
    """Encodes words with the tokenizers library's model."""

    def __init__(self, vocab: bpe.Vocabulary, text: str, keep: int = 800_000):
        from tokenizers import Tokenizer

        self.vocab, self.split = vocab, bpe.Splitter(vocab)
        self.known = _Words(Tokenizer.from_str(text).model, vocab, self.split.parts, keep)

    def batch(self, texts: list[str | None]):
        known = self.known.__getitem__
        for t in texts:
            yield b"".join(map(known, self.split.tokens(t)))


def write(docs: DataFrame, folder: str, tokenizer: str, end_id: int = 2) -> None:
    """Encode ``docs`` (doc_id, text) with the tokenizer file's text and write the store."""
    spark = docs.sparkSession
    vocab = bpe.Vocabulary(tokenizer)
    shared = spark.sparkContext.broadcast((vocab, tokenizer))
    key = docs.schema["doc_id"].dataType.simpleString()

    def run(batches):
        from pyspark import TaskContext

        vocab, text = shared.value
        encoder, gears = bpe.kept(LibraryEncoder, vocab, text), _gears(vocab.size)
        part, row, seen = TaskContext.get().partitionId(), 0, set()
        end = np.array([end_id], "<u4").tobytes()
        names = ["kind", "key", "doc_id", "n", "sizes", "body"]

        def out(rows, ids):
            kinds, keys, ns, sizes, bodies = zip(*rows)
            return pa.RecordBatch.from_arrays(
                [pa.array(kinds, pa.int32()), pa.array(keys, pa.binary()), ids, pa.array(ns, pa.int64()), pa.array(sizes, pa.list_(pa.int32())), pa.array(bodies, pa.binary())], names
            )

        for b in batches:
            id_column, rows, at = b.column("doc_id"), [], []
            size = 0
            for i, raw in enumerate(encoder.batch(b.column("text").to_pylist())):
                raw += end
                ids, view = np.frombuffer(raw, "<u4"), memoryview(raw)
                ends = cuts(ids, gears)
                digests, start = [], 0
                for e in ends:
                    digest = hashlib.sha256(view[4 * start : 4 * e]).digest()
                    digests.append(digest)
                    if digest not in seen:
                        if len(seen) > 500_000:
                            seen.clear()
                        seen.add(digest)
                        body = ids[start:e].astype("<u2" if vocab.size <= 65536 else "<u4").tobytes()
                        rows.append((CHUNK, digest, e - start, None, body))
                        at.append(None)
                        size += len(body)
                    start = e
                sizes = np.diff([0, *ends]).tolist()
                rows.append((RECIPE, f"{part}/{row}".encode(), len(ids), sizes, merkle(digests) + b"".join(digests)))
                at.append(i)
                row += 1
                if size > 4_000_000:
                    yield out(rows, id_column.take(pa.array(at, pa.int64())))
                    rows, at, size = [], [], 0
            if rows:
                yield out(rows, id_column.take(pa.array(at, pa.int64())))

    both = docs.select("doc_id", "text").mapInArrow(run, f"kind int, key binary, doc_id {key}, n long, sizes array<int>, body binary")
    staged = f"{folder}/staged"
    # tasks have dropped their own repeats, so a digest comes at most a few times a task; no second combining before the shuffle
    one = both.repartition("kind", "key").dropDuplicates(["kind", "key"]).select("kind", "key", "doc_id", "n", "sizes", "body")
    one.write.partitionBy("kind").option("compression", "zstd").parquet(staged)
    recipes = spark.read.schema(one.schema).parquet(staged).where(F.col("kind") == RECIPE)
    numbered = (
        recipes.select("doc_id", F.col("n").alias("n_tokens"), "sizes", F.substring("body", 1, 32).alias("root"), F.expr("substring(body, 33)").alias("digests"))
        .repartitionByRange(F.col("doc_id").asc_nulls_first(), F.sha2("digests", 256))
        .withColumn("shard", F.spark_partition_id())
    )
    plain = f"{folder}/numbered"
    numbered.write.parquet(plain)
    numbered = spark.read.schema(numbered.schema).parquet(plain)
    sums = numbered.groupBy("shard").agg(F.sum("n_tokens").alias("ids"), F.count("*").alias("documents"))
    firsts = sums.withColumn("first", F.sum("ids").over(Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1))).na.fill(0, ["first"])
    within = Window.partitionBy("shard").orderBy(F.col("doc_id").asc_nulls_first(), F.sha2("digests", 256))
    placed = (
        numbered.join(F.broadcast(firsts.select("shard", "first")), "shard")  # a row a partition
        .withColumn("start", F.col("first") + F.coalesce(F.sum("n_tokens").over(within.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
        .withColumn("position", F.row_number().over(within))
        .select("doc_id", "shard", "position", "n_tokens", "start", "root", "digests", "sizes")
        .sortWithinPartitions("shard", "position")
    )
    placed.write.parquet(f"{folder}/recipes")
    trees(spark, folder, key).write.parquet(f"{folder}/manifest")
    rows = _manifest(spark, folder)
    spark.createDataFrame([(store_root(rows), len(rows))], STORE).coalesce(1).write.parquet(f"{folder}/store")


class Tree:
    """Merkle root of leaves that come one by one; holds one node a level."""

    def __init__(self):
        self.levels: list[bytes | None] = []

    def add(self, leaf: bytes) -> None:
        node = hashlib.sha256(b"\0" + leaf).digest()
        for k, left in enumerate(self.levels):
            if left is None:
                self.levels[k] = node
                return
            self.levels[k], node = None, hashlib.sha256(b"\1" + left + node).digest()
        self.levels.append(node)

    def root(self) -> bytes:
        node = b""
        for left in self.levels:
            if left is not None:
                node = hashlib.sha256(b"\1" + left + node).digest() if node else left
        return node or hashlib.sha256(b"").digest()


def trees(spark: SparkSession, folder: str, key: str = "bigint") -> DataFrame:
    """(shard, documents, ids, first, root) of every shard, made from the recipes; a shard's roots stream through one task in their order."""

    def run(batches):
        shard, tree, documents, ids, first = None, Tree(), 0, 0, 0
        row = lambda: pa.RecordBatch.from_pylist([{"shard": shard, "documents": documents, "ids": ids, "first": first, "root": tree.root()}], schema=kind)
        kind = pa.schema([("shard", pa.int32()), ("documents", pa.int64()), ("ids", pa.int64()), ("first", pa.int64()), ("root", pa.binary())])
        for b in batches:
            for s, position, n, start, root in zip(*(b.column(c).to_pylist() for c in ("shard", "position", "n_tokens", "start", "root"))):
                if s != shard:
                    if documents:
                        yield row()
                    shard, tree, documents, ids, first = s, Tree(), 0, 0, start
                if start != first + ids:
                    raise ValueError("recipes are out of order")
                documents += 1
                ids += n
                tree.add(b"%d %d " % (position, n) + root)
        if documents:
            yield row()

    found = recipes(spark, folder, key).select("shard", "position", "n_tokens", "start", "root").repartition("shard").sortWithinPartitions("shard", "position")
    return found.mapInArrow(run, MANIFEST)


def _manifest(spark: SparkSession, folder: str) -> list:
    return spark.read.schema(MANIFEST).parquet(f"{folder}/manifest").orderBy("shard", "root").collect()  # a row a partition


def store_root(rows: list) -> bytes:
    return merkle([b"%d %d %d %d " % (r.shard, r.documents, r.ids, r.first) + bytes(r.root) for r in rows])


def verify(spark: SparkSession, folder: str, key: str = "bigint") -> None:
    """Raise ValueError unless recipes, manifest and the store's root belong together."""
    rows = _manifest(spark, folder)
    kept = spark.read.schema(STORE).parquet(f"{folder}/store").collect()
    if [(bytes(r.root), r.shards) for r in kept] != [(store_root(rows), len(rows))]:
        raise ValueError("the manifest is damaged")
    made = trees(spark, folder, key).orderBy("shard", "root").collect()  # a row a partition
    if made != rows:
        raise ValueError("recipes are damaged or missing")


def chunks(spark: SparkSession, folder: str) -> DataFrame:
    """(digest, n, body) of every stored chunk."""
    stored = spark.read.schema("key binary, n long, body binary, kind int").parquet(f"{folder}/staged").where(F.col("kind") == CHUNK)
    return stored.select(F.col("key").alias("digest"), "n", "body")


def recipes(spark: SparkSession, folder: str, key: str = "bigint") -> DataFrame:
    return spark.read.schema(
        f"doc_id {key}, shard int, position int, n_tokens long, start long, root binary, digests binary, sizes array<int>"
    ).parquet(f"{folder}/recipes")


def _ids_of(body: bytes, n: int) -> np.ndarray:
    return np.frombuffer(body, "<u2" if len(body) == 2 * n else "<u4").astype("<u4")


def checked_chunks(spark: SparkSession, folder: str) -> DataFrame:
    """(digest, n, crc) of every chunk, from its file; a body that its name does not fit raises an error."""

    def run(batches):
        for b in batches:
            crcs = []
            for d, n, body in zip(*(b.column(c).to_pylist() for c in ("digest", "n", "body"))):
                raw = _ids_of(body, n).tobytes()
                if hashlib.sha256(raw).digest() != d or len(raw) != 4 * n:
                    raise ValueError(f"chunk {d.hex()} is damaged")
                crcs.append(zlib.crc32(raw))
            yield pa.RecordBatch.from_arrays([b.column("digest"), b.column("n"), pa.array(crcs, pa.int64())], ["digest", "n", "crc"])

    return chunks(spark, folder).mapInArrow(run, "digest binary, n long, crc long")


def _shift_tables(levels: int = 36) -> np.ndarray:
    """tables[k][byte][value]: a crc's state after 2**k zero bytes, by bytes of the state."""
    base = np.zeros((4, 256), np.uint32)
    step = [zlib.crc32(bytes([v])) ^ zlib.crc32(b"\0") for v in range(256)]  # linear part of one byte
    for byte in range(4):
        v = np.arange(256, dtype=np.uint32) << np.uint32(8 * byte)
        base[byte] = np.array(step, np.uint32)[v & np.uint32(255)] ^ (v >> np.uint32(8))
    tables = [base]
    for _ in range(levels - 1):
        t = tables[-1]
        tables.append(np.stack([_apply(t, _apply(base * 0 + t, np.arange(256, dtype=np.uint32) << np.uint32(8 * k))) for k in range(4)]))
    return np.stack(tables)


def _apply(t: np.ndarray, c: np.ndarray) -> np.ndarray:
    return t[0][c & 255] ^ t[1][(c >> 8) & 255] ^ t[2][(c >> 16) & 255] ^ t[3][c >> 24]


def combined_crc(crcs: np.ndarray, after: np.ndarray, starts: np.ndarray, tables: np.ndarray) -> np.ndarray:
    """crc32 of each document from its chunks' crcs and the bytes that follow each chunk in the document."""
    c = crcs.astype(np.uint32)
    for k in range(len(tables)):
        bit = (after >> k) & 1 == 1
        if bit.any():
            c[bit] = _apply(tables[k], c[bit])
    return np.bitwise_xor.reduceat(c, starts)


def read_digests(spark: SparkSession, folder: str, key: str = "bigint") -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32), verified, from the files."""
    verify(spark, folder, key)
    found = recipes(spark, folder, key)

    def spread(batches):
        for b in batches:
            cols = [[] for _ in range(6)]
            take = []
            for i, (start, n, root, digests, sizes) in enumerate(zip(*(b.column(c).to_pylist() for c in ("start", "n_tokens", "root", "digests", "sizes")))):
                parts = [digests[k : k + 32] for k in range(0, len(digests), 32)]
                if merkle(parts) != root or len(parts) != len(sizes) or sum(sizes) != n:
                    raise ValueError("a recipe is damaged")
                take += [i] * len(parts)
                cols[0] += [start] * len(parts)
                cols[1] += [n] * len(parts)
                cols[2] += range(len(parts))
                cols[3] += parts
                cols[4] += sizes
                cols[5] += np.cumsum(sizes[::-1])[::-1].tolist()
            kinds = [pa.int64(), pa.int64(), pa.int32(), pa.binary(), pa.int32(), pa.int64()]
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id").take(pa.array(take, pa.int64())), *(pa.array(c, k) for c, k in zip(cols, kinds))],
                ["doc_id", "start", "n_tokens", "seq", "digest", "size", "left"],
            )

    uses = found.select("doc_id", "start", "n_tokens", "root", "digests", "sizes").mapInArrow(
        spread, f"doc_id {key}, start long, n_tokens long, seq int, digest binary, size int, left long"
    )
    met = uses.join(checked_chunks(spark, folder), "digest", "left")
    per = met.groupBy("doc_id", "start", "n_tokens").agg(
        F.collect_list(F.struct("crc", (F.col("left") - F.col("size")).alias("after"))).alias("chunks"), F.count_if(F.col("n") == F.col("size")).alias("good")
    )

    def fold(batches):
        tables = _shift_tables()
        for b in batches:
            lists = b.column("chunks")
            offsets = lists.offsets.to_numpy()
            if (np.diff(offsets) != b.column("good").to_numpy()).any():
                raise ValueError("a chunk is missing")
            flat = lists.values
            crc = flat.field("crc").to_numpy(zero_copy_only=False)
            after = 4 * flat.field("after").to_numpy(zero_copy_only=False)
            starts = offsets[:-1]
            total = combined_crc(crc, after, starts, tables) if len(starts) else np.zeros(0)
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id"), b.column("start"), b.column("n_tokens"), pa.array(total.astype(np.int64))], ["doc_id", "start", "n_tokens", "ids_crc32"]
            )

    return per.mapInArrow(fold, f"doc_id {key}, start long, n_tokens long, ids_crc32 long")


def restore(spark: SparkSession, folder: str, key: str = "bigint") -> DataFrame:
    """(doc_id, start, ids): every document's ids from the store, verified."""
    verify(spark, folder, key)
    each = F.expr("transform(sequence(0, length(digests) div 32 - 1), i -> substring(digests, cast(i * 32 + 1 as int), 32))")
    uses = recipes(spark, folder, key).select("doc_id", "start", "n_tokens", F.posexplode_outer(each).alias("seq", "digest"))
    met = uses.join(chunks(spark, folder), "digest", "left")
    per = met.groupBy("doc_id", "start", "n_tokens").agg(F.sort_array(F.collect_list(F.struct("seq", "digest", "n", "body"))).alias("parts"))

    def join(batches):
        for b in batches:
            out = []
            for parts, n in zip(b.column("parts"), b.column("n_tokens").to_pylist()):
                pieces = []
                for x in parts.as_py():
                    piece = _ids_of(x["body"] or b"", x["n"] or 0)
                    if hashlib.sha256(piece.tobytes()).digest() != x["digest"]:
                        raise ValueError("a chunk is damaged or missing")
                    pieces.append(piece)
                out.append(np.concatenate(pieces).astype(np.int64))
                if len(out[-1]) != n:
                    raise ValueError("a document lacks ids")
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("start"), pa.array(out, pa.list_(pa.int64()))], ["doc_id", "start", "ids"])

    return per.mapInArrow(join, f"doc_id {key}, start long, ids array<long>")
