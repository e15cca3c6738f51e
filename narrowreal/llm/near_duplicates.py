"""Near-duplicate documents by MinHash with tensored banding, verified on full shingle sets.

A document's set is its distinct shingles of ``size`` words (lower-case A-Z, separated by ASCII white space). Two small
collections of ``SIDE`` group hashes (``ROWS`` minhashes each) are computed; the SIDE * SIDE table keys are the pairs of
one group of each collection, so 100 tables of 4 rows cost 40 minhashes instead of 400. A pair of likeness 0.8
meets in no table with probability 7e-5, of likeness 0.9 with 1e-7.

Equal sets are one class from the start. Each class sends its keys (two integers and its size) to one shuffle; keys of one
class go. No group of near copies is expanded into all its pairs: each class is first compared with its pivot, the class with the
most company among those that share a bucket with it. What is linked is one component. In a few rounds, each class whose buckets hold
other components meets one member of one of them, drawn by lot. Classes that their pivot's component still does not hold then
meet all classes of the same pivot, block against block inside a task, which gives out no more links than join the
components of the blocks; last, classes of different pivots that share a bucket and are still apart meet as pairs.
Pairs in one component need no comparison, as the component is asked for.
Every link is confirmed on the full sets (64-bit shingle hashes). Components come from alternating star contraction.

Defined cases: null or empty text has an empty set and links with nothing; fewer words than ``size`` are one shingle; rows
of equal doc_id are one document; a null doc_id takes no part and is its own (null) component; extra columns are
ignored; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from narrowreal.llm.common import cut, discard, release

SIDE, ROWS = 10, 2
BLOCK, ROUNDS = 128, 3
EDGES = 1_000_000
_M = np.uint64(0xFF51AFD7ED558CCD)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(33))) * _M
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(32))


def _seeds() -> tuple[np.ndarray, np.ndarray]:
    k = np.arange(1, 2 * SIDE * ROWS + 1, dtype=np.uint64)
    return _mix(k * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1), _mix(k + np.uint64(1 << 40))


class Shingler:
    """Distinct shingle hashes of texts, with a bounded memory of word hashes."""

    def __init__(self, size: int, keep: int = 400_000):
        self.size, self.keep, self.known = size, keep, {}

    def __call__(self, text: str | None) -> np.ndarray:
        words = (text or "").encode("utf-8", "surrogatepass").lower().split()
        if not words:
            return np.zeros(0, np.uint64)
        known = self.known
        new = {w for w in words if w not in known}  # not a difference of key views, which walks all of known
        if new:
            if len(known) + len(new) > self.keep:
                known.clear()
                new = set(words)
            known.update((w, xxhash.xxh64_intdigest(w)) for w in new)
        h = np.array([known[w] for w in words], np.uint64)
        k = min(self.size, len(h))
        out = np.full(len(h) - k + 1, k, np.uint64)
        for i in range(k):
            out = _mix(out * np.uint64(31) + h[i : len(h) - k + 1 + i])
        return np.unique(out)


def signatures(docs: DataFrame, size: int) -> DataFrame:
    """(doc_id, n, set_key, a, b): set size, digest of the set and both collections of group hashes."""
    key = docs.schema["doc_id"].dataType.simpleString()

    def run(batches):
        shingle, (odd, add) = Shingler(size), _seeds()
        for b in batches:
            ns, keys, sides = [], [], ([], [])
            for t in b.column("text").to_pylist():
                s = shingle(t)
                ns.append(len(s))
                keys.append(hashlib.blake2b(s.tobytes(), digest_size=16).digest())
                if len(s):
                    m = np.array([(s * o + c).min() for o, c in zip(odd, add)], np.uint64).reshape(2, SIDE, ROWS)
                    g = _mix(_mix(m[:, :, 0]) * np.uint64(3) + m[:, :, 1] + np.arange(SIDE, dtype=np.uint64)).view(np.int64)
                    sides[0].append(g[0])
                    sides[1].append(g[1])
                else:
                    sides[0].append([])
                    sides[1].append([])
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id"), pa.array(ns, pa.int32()), pa.array(keys, pa.binary()), *(pa.array(x, pa.list_(pa.int64())) for x in sides)], ["doc_id", "n", "set_key", "a", "b"]
            )

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {key}, n int, set_key binary, a array<long>, b array<long>")


def _shared_keys(rows: DataFrame) -> DataFrame:
    """Rows (key, id, n) whose key occurs in another row too; streams over sorted partitions, holding one row."""

    def run(batches):
        held, before = None, False  # the last row of the batch before, and whether its key had occurred
        for b in batches:
            if not b.num_rows:
                continue
            t = pa.Table.from_batches([b] if held is None else [held, b]).combine_chunks()
            key = t["key"].to_numpy()
            same = key[1:] == key[:-1]
            first = np.concatenate([[before], same])
            keep = first | np.concatenate([same, [False]])
            out = t.slice(0, len(key) - 1).filter(pa.array(keep[:-1]))
            held, before = t.slice(len(key) - 1).to_batches()[0], bool(first[-1])
            yield from out.to_batches()
        if held is not None and before:
            yield held

    return rows.repartition("key").sortWithinPartitions("key").mapInArrow(run, rows.schema)


def components(edges: DataFrame) -> DataFrame:
    """(id, comp) of every node that an edge (u, v) touches: comp is the smallest node reachable.

    Alternating stars: bigger neighbours hang on the smallest neighbour, then nodes on their smallest smaller one, until nothing
    changes. Few edges go through few tasks (one for each EDGES of them), many through as many as the session has.
    """
    edges, seen = cut(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u <> v").distinct(), "edges"), None
    width = 4 + edges.count() // EDGES
    few = (lambda df: df.coalesce(width)) if width < int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions")) else (lambda df: df)
    edges = few(edges)
    while True:
        both = edges.unionAll(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = few(both.groupBy("u").agg(F.min("v").alias("m"))).select("u", F.least("u", "m").alias("m"))
        hung = few(both.where("v > u").join(least, "u")).select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = few(hung.unionAll(least.where("m < u").select("u", F.col("m").alias("v"))).distinct())
        low = few(large.groupBy("u").agg(F.min("v").alias("m")))
        moved = few(large.join(low, "u")).where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        edges = cut(few(moved.unionAll(low.select("u", F.col("m").alias("v"))).distinct()), "stars")
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == seen:
            return edges.select(F.col("u").alias("id"), F.col("v").alias("comp")).unionAll(edges.select(F.col("v").alias("id"), F.col("v").alias("comp")).distinct())
        seen = now


def _fits(a: str, b: str, percent: int) -> Column:
    return F.expr(f"100 * least({a}, {b}) >= {percent} * greatest({a}, {b})")


def _confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (u, v) whose full sets are alike enough."""
    met = pairs.join(sets.select(F.col("id").alias("u"), F.col("h").alias("hu")), "u").join(sets.select(F.col("id").alias("v"), F.col("h").alias("hv")), "v")
    common = met.select("u", "v", F.size(F.array_intersect("hu", "hv")).alias("both"), (F.size("hu") + F.size("hv")).alias("total"))
    return common.where(f"100 * both >= {percent} * (total - both)").select("u", "v")


def _merged(labels: DataFrame, links: DataFrame, name: str) -> DataFrame:
    """Labels (id, pivot, comp) after links between components."""
    if links.isEmpty():
        return labels
    found = components(links).select(F.col("id").alias("comp"), F.col("comp").alias("low"))
    return cut(labels.join(found, "comp", "left").select("id", "pivot", F.coalesce("low", "comp").alias("comp")), name)


def _between(pairs: DataFrame, labels: DataFrame) -> DataFrame:
    """Links (u, v) between classes as links between their components, each once."""
    of = lambda x: labels.select(F.col("id").alias(x), F.col("comp").alias(f"c{x}"))
    both = pairs.join(of("u"), "u").join(of("v"), "v").where("cu <> cv")
    return both.select(F.greatest("cu", "cv").alias("u"), F.least("cu", "cv").alias("v")).distinct()


def _split_buckets(known: DataFrame, labels: DataFrame) -> DataFrame:
    """(key, id, n, comp, pivot, c0, c1) of the buckets that hold more than one component; c0 and c1 are two of them."""
    here = known.select("key", "id", "n").join(labels, "id")
    mixed = here.groupBy("key").agg(F.min("comp").alias("c0"), F.max("comp").alias("c1")).where("c0 <> c1")
    return here.join(mixed, "key")


def _round(alive: DataFrame, labels: DataFrame, sets: DataFrame, percent: int, turn: int) -> DataFrame:
    """The labels after each class whose buckets hold other components has met one member of one of them."""
    lot = F.xxhash64("id", F.lit(turn))
    ends = alive.groupBy("key").agg(*(F.min_by(F.when(F.col("comp") == F.col(c), F.struct("id", "n")), F.when(F.col("comp") == F.col(c), lot)).alias(f"r{c}") for c in ("c0", "c1")))
    other = F.when(F.col("comp") == F.col("c0"), F.col("rc1")).otherwise(F.col("rc0"))
    met = alive.join(ends, "key").select("id", "n", other.alias("x")).select("id", "n", F.col("x.id").alias("v"), F.col("x.n").alias("m")).where(_fits("n", "m", percent))
    one = met.groupBy("id").agg(F.min_by("v", F.xxhash64("v", F.lit(turn))).alias("v"))
    pairs = one.select(F.greatest("id", "v").alias("u"), F.least("id", "v").alias("v")).distinct()
    links = cut(_between(_confirmed(pairs, sets, percent), labels), "round-links")
    return _merged(labels, links, "labels")


def _block_links(labels: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Links between components, from classes of one pivot that its own component does not hold yet.

    Within a pivot's group, blocks of about BLOCK stragglers (not in the pivot's component) meet blocks of about BLOCK members;
    a pair of blocks is one row, compared inside its task, and no more links come out than join its components.
    """
    home = labels.select(F.col("id").alias("pivot"), F.col("comp").alias("home"))
    rows = labels.join(home, "pivot").withColumn("astray", F.col("comp") != F.col("home"))
    count = rows.groupBy("pivot").agg(F.count("*").alias("size"), F.count_if("astray").alias("lost")).where("lost > 0")
    id_type = labels.schema["id"].dataType.simpleString()
    full = rows.join(count, "pivot").join(sets, "id").select("pivot", "size", "lost", "astray", F.struct("id", "comp", "h").alias("x"))

    def blocks(df: DataFrame, total: str, name: str) -> DataFrame:
        number = F.pmod(F.xxhash64("x.id"), F.ceil(F.col(total) / BLOCK).cast("long")).alias("block")
        return df.groupBy("pivot", number, F.ceil(F.col("size") / BLOCK).cast("long").alias("wide")).agg(F.collect_list("x").alias(name))

    # the pairs of one pivot's blocks are dealt to as many tasks as it has blocks
    xs = blocks(full.where("astray"), "lost", "xs").select("pivot", "xs", F.explode(F.sequence(F.lit(0).cast("long"), F.col("wide") - 1)).alias("block"))
    met = xs.join(blocks(full, "size", "ys").drop("wide"), ["pivot", "block"]).select("xs", "ys")

    def compare(batches):
        for b in batches:
            for xs, ys in zip(b.column("xs"), b.column("ys")):
                (xc, xh), (yc, yh) = (_columns(z.values) for z in (xs, ys))
                links = _forest(xc, xh, yc, yh, percent)
                if links:
                    kind = xs.values.field("comp").type
                    us, vs = zip(*links)
                    yield pa.RecordBatch.from_arrays([pa.array(us, kind), pa.array(vs, kind)], ["u", "v"])

    return met.mapInArrow(compare, f"u {id_type}, v {id_type}").distinct()


def _columns(values) -> tuple[list, list[np.ndarray]]:
    lists = values.field("h")
    flat, at = lists.values.to_numpy(), lists.offsets.to_numpy()
    return values.field("comp").to_pylist(), [flat[i:j] for i, j in zip(at[:-1], at[1:])]


def _forest(xc: list, xh: list[np.ndarray], yc: list, yh: list[np.ndarray], percent: int) -> list[tuple]:
    """Links between the components of two blocks, each with the smallest it reaches. Memory is linear in the sets."""
    root: dict = {}

    def top(c):
        while (r := root.get(c, c)) != c:
            c = r
        return c

    words = np.concatenate(yh) if yh else np.zeros(0, np.int64)
    owner = np.repeat(np.arange(len(yh)), [len(h) for h in yh])
    order = np.argsort(words, kind="stable")
    words, owner, sizes = words[order], owner[order], np.array([len(h) for h in yh])
    for c, h in zip(xc, xh):
        low, high = np.searchsorted(words, h, "left"), np.searchsorted(words, h, "right")
        n = high - low
        at = np.repeat(low - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum()) if len(n) else np.zeros(0, np.int64)
        both = np.bincount(owner[at], minlength=len(yh))
        for j in np.flatnonzero(100 * both >= percent * (len(h) + sizes - both)):
            a, b = top(c), top(yc[j])
            if a != b:
                root[max(a, b)] = min(a, b)
    return [(c, top(c)) for c in {*xc, *yc} if top(c) != c]


def find(docs: DataFrame, size: int = 5, percent: int = 80) -> DataFrame:
    """(doc_id, n_shingles, component_id) of every row."""
    signed = cut(signatures(docs, size), "signatures")
    classes = (
        signed.where("n > 0 and doc_id is not null")
        .groupBy("set_key")
        .agg(F.min("doc_id").alias("id"), F.min_by(F.struct("n", "a", "b"), "doc_id").alias("s"))
        .select("set_key", "id", "s.*")
    )
    tensor = F.expr("flatten(transform(a, (x, i) -> transform(b, (y, j) -> xxhash64(x, y, i, j))))")
    keys = classes.select("id", "n", F.explode_outer(tensor).alias("key")).select("key", "id", "n")
    shared = cut(_shared_keys(keys), "shared-keys")
    release(docs.sparkSession)
    wanted = shared.select("id").distinct()
    id_type = docs.schema["doc_id"].dataType.simpleString()

    def full(batches):
        shingle = Shingler(size)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("id"), pa.array([shingle(t).view(np.int64) for t in b.column("text").to_pylist()], pa.list_(pa.int64()))], ["id", "h"])

    texts = docs.select(F.col("doc_id").alias("id"), "text").join(wanted, "id", "left_semi")
    sets = cut(texts.mapInArrow(full, f"id {id_type}, h array<long>"), "sets")
    # the pivot of a class: of all that share a bucket with it, the one with the most company
    crowd = shared.groupBy("key").agg(F.count("*").alias("c"))
    fame = shared.join(crowd, "key").groupBy("id").agg(F.sum("c").alias("fame"))
    known = cut(shared.join(fame, "id"), "fame")
    best = known.groupBy("key").agg(F.max(F.struct("fame", F.col("id").alias("v"), F.col("n").alias("m"))).alias("l"))
    pivots = cut(known.join(best, "key").groupBy("id").agg(F.max("l").alias("l"), F.first("n").alias("n")).select("id", "n", F.col("l.v").alias("pivot"), F.col("l.m").alias("m")), "pivots")
    pairs = pivots.where("id <> pivot").where(_fits("n", "m", percent)).select(F.greatest("id", "pivot").alias("u"), F.least("id", "pivot").alias("v")).distinct()
    links = cut(_confirmed(pairs, sets, percent), "pivot-links")
    release(docs.sparkSession)
    labels = pivots.select("id", "pivot").join(components(links), "id", "left").withColumn("comp", F.coalesce("comp", "id"))
    labels = cut(labels, "labels")
    for turn in range(ROUNDS + 2):
        release(docs.sparkSession)
        alive = cut(_split_buckets(known, labels), "split-buckets")
        if alive.isEmpty():  # every bucket is in one component
            break
        if turn < ROUNDS:
            labels = _round(alive, labels, sets, percent, turn)
        elif turn == ROUNDS:
            labels = _merged(labels, cut(_block_links(labels, sets, percent), "block-links"), "labels")
        else:  # classes of different pivots that share a bucket and are still apart
            other = alive.select("key", F.col("id").alias("v"), F.col("n").alias("m"), F.col("comp").alias("c"), F.col("pivot").alias("q"))
            met = alive.join(other, "key").where("comp <> c and pivot <> q and id > v").where(_fits("n", "m", percent))
            more = cut(_between(_confirmed(met.select(F.col("id").alias("u"), "v").distinct(), sets, percent), labels), "last-links")
            labels = _merged(labels, more, "labels")
        discard(alive)
    # written first: the join below then has a plain shuffle on both sides, which Spark may split where one text has many copies
    reached = cut(classes.join(labels, "id", "left").select("set_key", F.coalesce("comp", "id").alias("class")), "classes")
    discard(sets, known, pivots, shared)
    found = signed.select("doc_id", "n", "set_key").join(reached, "set_key", "left")
    alone = (F.col("n") == 0) | F.col("doc_id").isNull()
    return found.select("doc_id", F.col("n").cast("long").alias("n_shingles"), F.when(alone, F.col("doc_id")).otherwise(F.coalesce("class", "doc_id")).alias("component_id"))


def keep_one(docs: DataFrame, size: int = 5, percent: int = 80) -> DataFrame:
    """``docs`` with one document of each group: that of the smallest id. Rows without an id stay."""
    kept = find(docs, size, percent).where("doc_id = component_id").select("doc_id").distinct()
    return docs.join(kept, "doc_id", "left_semi").select(docs.columns).unionByName(docs.where("doc_id is null"))


#: Exact all-pairs comparison with components, for two-word shingles and 80 %.
SQL = r"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT doc_id, CASE WHEN len(w) < 2 THEN w ELSE list_distinct([w[i] || ' ' || w[i + 1] for i in range(1, len(w))]) END AS h FROM d),
x AS (SELECT doc_id, len(h) AS n, unnest(h) AS e FROM s),
p AS (SELECT a.doc_id AS u, b.doc_id AS v FROM x a JOIN x b ON a.e = b.e AND a.doc_id < b.doc_id AND 100 * least(a.n, b.n) >= 80 * greatest(a.n, b.n)
      GROUP BY a.doc_id, b.doc_id HAVING 100 * count(*) >= 80 * (any_value(a.n) + any_value(b.n) - count(*))),
e AS (SELECT u, v FROM p UNION ALL SELECT v, u FROM p),
r(doc_id, c) AS (SELECT doc_id, doc_id FROM d UNION SELECT e.v, r.c FROM r JOIN e ON e.u = r.doc_id),
m AS (SELECT doc_id, min(c) AS component_id FROM r GROUP BY doc_id)
SELECT s.doc_id, CAST(len(h) AS BIGINT) AS n_shingles, component_id, s.doc_id = component_id AS kept FROM s JOIN m ON s.doc_id = m.doc_id
"""
