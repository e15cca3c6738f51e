"""Line deduplication by an exact set-similarity join. Only DataFrame and SQL functions.

A line's set is its distinct words (lower case, separated by white space). A line goes when an earlier line, in order of
doc_id and line number, has a set of likeness ``PERCENT`` / 100 or more; whether the earlier line stays does not matter.
Of sets of one to three words only equal ones are alike.

Words are ordered by rarity over all documents: counts in 2^19 hash buckets (a table of fixed size) give each word one of 16
classes on a logarithmic scale, and (class, hash) is one 63-bit integer, so sorting integers sorts by rarity, the rarest first.
Lines with equal sets are one class, kept by its first occurrence. Of alike classes the n - ceil(0.8 n) + 1 rarest words of
each hold one of the other's; classes meet by such words, and length, positional and bitmap filters drop pairs that cannot
reach the overlap.

No large group of near copies is expanded into all its pairs. In the list of a word that is a long one each class first meets the earliest class and
the ``NEAR`` classes before it, while the list streams by; the most promising of these is confirmed on full sets, which
settles nearly all members of such groups. Only classes that are still standing are then compared with every earlier class in
the lists of their words. All candidates are confirmed on full sets.

Defined cases: null text stays null; an empty line, and the lines of an empty text, stay; rows of equal doc_id and text
are one document; a null doc_id comes first; a text that loses all lines becomes empty; extra columns stay as
they are, and ``n_chars`` follows the new text; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegralType, LongType

from narrowreal.llm.common import cut, discard, free_shuffles

PERCENT, NEAR = 80, 4
BUCKETS, CLASSES, FLAGS = 1 << 19, 16, 1 << 20
#: Lines named as gone that may be broadcast (4 bytes each, a document counts as 8 lines); beyond them texts are shuffled.
BROADCAST_LINES = 4_000_000
#: Ids of classes that may be broadcast (8 bytes each).
BROADCAST_IDS = 1_000_000
#: Classes of more than one line that may be broadcast (24 bytes each).
BROADCAST_CLASSES = 250_000
#: All documents are counted for the order of rarity. Their counts are put on the scale of this many documents, on which the last class begins at ``COMMON``.
RARITY_DOCS, COMMON = 40_000, 1 << 11
#: Classes in an eighth of a word's list that make the list a long one.
LONG = 64
#: Sets of more words than this have a bitmap of half their words too, so two of them are compared in 128 bits.
WIDE = 64
_HASH = (1 << 59) - 1


def rarity_table(docs: DataFrame) -> Column:
    """The class of the number of words that fall in a bucket, 0 for the rarest. Here words end at blanks and line ends alone, which costs no match: any order will do."""
    words = docs.select(F.explode(F.split(F.lower(F.replace("text", F.lit("\n"), F.lit(" "))), " ")).alias("w")).select(_bucket(F.xxhash64("w")).alias("b"))
    # eight buckets are a row, as more of a smaller table stays in a core's cache
    each = [F.count(F.when(F.col("b").bitwiseAND(7) == k, 1)).alias(f"n{k}") for k in range(8)]
    counts = words.groupBy(F.shiftright("b", 3).alias("at")).agg(*each).toArrow()  # at most BUCKETS / 8 rows
    size = np.ones((BUCKETS // 8, 8))
    size[counts["at"].to_numpy()] = np.maximum(1, np.stack([counts[f"n{k}"].to_numpy() for k in range(8)], axis=1))
    size = size.ravel()
    level = np.log2(np.minimum(size * min(1.0, RARITY_DOCS / max(1, docs.count())), COMMON))
    level = ((level - level.min()) * (CLASSES - 0.01) / max(1e-9, level.max() - level.min())).astype(np.uint8)
    return _longs(level.tolist())


def _longs(values: list[int]) -> Column:
    """A constant array. Its small values are shared objects, and a lambda, which is interpreted, takes them without a cast; without nulls, what it gives is sorted as plain integers."""
    ansi = SparkSession.active().conf.get("spark.sql.ansi.enabled") == "true"  # elsewhere Spark takes a cast of text for one that may give null
    return F.split(F.lit(",".join(map(str, values))), ",").cast(ArrayType(LongType(), containsNull=not ansi))


def _bucket(h: Column) -> Column:
    return h.bitwiseAND(BUCKETS - 1).cast("int")


def _hashes(line: str) -> Column:
    """The distinct words of a line of ``_lines`` as hashes; what is between two blanks, or at an end, is no word."""
    return F.array_remove(F.array_distinct(F.transform(F.split(line, " "), lambda w: F.xxhash64(w))), F.xxhash64(F.lit("")))


def _texts(docs: DataFrame) -> DataFrame:
    """(doc_id, rk, text), in lower case and with blanks for white space inside a line; rk tells rows of equal doc_id and other text apart."""
    odd = " or ".join(f"contains(text, '{c}')" for c in ("\\t", "\\u000b", "\\u000c", "\\r"))
    plain = F.expr(f"lower(if({odd}, translate(text, '\\t\\u000b\\u000c\\r', '    '), text))")
    return docs.select("doc_id", F.xxhash64("doc_id", "text").alias("rk"), plain.alias("text"))


def _lines(texts: DataFrame) -> DataFrame:
    """(doc_id, rk, line_no, line) of every line of ``_texts``."""
    return texts.select("doc_id", "rk", F.posexplode_outer(F.split("text", "\n")).alias("line_no", "line"))


def _sets(lines: DataFrame, table: Column) -> DataFrame:
    """The words of each line as sorted integers t (class of rarity and hash), their number n and two hashes of t."""
    coded = F.transform("h", lambda h: F.shiftleft(table[h.bitwiseAND(BUCKETS - 1)], 59).bitwiseOR(h.bitwiseAND(_HASH)))
    got = lines.withColumn("h", _hashes("line")).withColumns({"n": F.size("h"), "t": F.sort_array(coded)})
    return got.withColumns({"c1": F.xxhash64("t", F.lit(1)), "c2": F.xxhash64("t", F.lit(2))}).drop("line", "h")


def _need(a: str, b: str) -> str:
    """Least overlap of sets of sizes a and b."""
    return f"(({PERCENT} * ({a} + {b}) + {99 + PERCENT}) div {100 + PERCENT})"


def _bitmaps() -> list[Column]:
    """A bit a word in 64, each word turning its bit over: sets that differ in d words differ in at most d bits; so do both parts of large sets together."""
    bits = [1 << k for k in range(63)] + [-(1 << 63)]
    turned = lambda table, x: F.aggregate("t", F.lit(0).cast("long"), lambda a, y: a.bitwiseXOR(_longs(table)[y.bitwiseAND(x)]))
    wide = F.when(F.col("n") > WIDE, turned([0] * 64 + bits, 127)).otherwise(F.lit(0).cast("long"))
    return [turned(bits, 63).alias("b"), wide.alias("c")]


def _far(x: str, y: str, n: str, m: str) -> str:
    """A lower bound of the number of words that two classes of sizes n and m do not share."""
    return f"if(least({n}, {m}) > {WIDE}, bit_count({x}c ^ {y}c) + bit_count({x}b ^ {x}c ^ {y}b ^ {y}c), bit_count({x}b ^ {y}b))"


def _fits(x: str, y: str, size: str = "{}n") -> str:
    """What two classes that share a word must fulfil, ``x`` and ``y`` before their columns; what is left from the first common word on bounds the overlap."""
    n, m = size.format(x), size.format(y)
    need, far = _need(n, m), _far(x, y, n, m)
    return f"(100 * least({n}, {m}) >= {PERCENT} * greatest({n}, {m}) and least({n} - {x}i, {m} - {y}i) >= {need} and {far} <= {n} + {m} - 2 * {need})"


def _flags(rows: DataFrame, *key: str) -> Column:
    """A test that all of ``rows`` pass and most other keys fail: a bit for each hash of a key, in a table of fixed size (it may only save work)."""
    at = F.pmod(F.xxhash64(*key), F.lit(FLAGS)).cast("int")
    hit = rows.select(at.alias("b")).distinct().toArrow()  # at most FLAGS rows
    bits = np.zeros(FLAGS, np.uint8)
    bits[hit["b"].to_numpy()] = 1
    table = _longs(np.packbits(bits, bitorder="little").view("<i8").tolist())
    return F.getbit(F.get(table, F.shiftright(at, 6)), at.bitwiseAND(63)) == 1


def _named_sets(pairs: DataFrame, numbered: DataFrame, docs: DataFrame) -> DataFrame:
    """(id, t) of the classes in ``pairs`` (id, e), rows of ``numbered``: full sets, made again from the lines.

    The documents, then the lines are picked before the join: only they are split and shuffled, and the tables of flags are in the plan of one scan alone.
    """
    named = pairs.select("id").unionAll(pairs.select(F.col("e").alias("id"))).distinct()
    where = cut(numbered.select("id", "rk", "line_no").join(named, "id", "left_semi"), "named")
    picked = _lines(_texts(docs).where(_flags(where, "rk"))).where(_flags(where, "rk", "line_no"))
    lines = cut(picked.drop("doc_id"), "named-lines")
    sets = cut(lines.join(where, ["rk", "line_no"]).select("id", _hashes("line").alias("t")).dropDuplicates(["id"]), "named-sets")
    discard(lines, where)
    return sets


def _alike(pairs: DataFrame, sets: DataFrame, name: str) -> DataFrame:
    """Of pairs (id, e), the ids with an alike e, written as ``name``."""
    met = pairs.join(sets, "id").join(sets.select(F.col("id").alias("e"), F.col("t").alias("u")), "e")
    both = met.select("id", F.size(F.array_intersect("t", "u")).alias("k"), (F.size("t") + F.size("u")).alias("s"))
    return cut(both.where(f"100 * k >= {PERCENT} * (s - k)").select("id").distinct(), name)


def _few(ids: DataFrame) -> DataFrame:
    """Ids to be broadcast if there are at most ``BROADCAST_IDS``, so that what meets them is not shuffled."""
    return F.broadcast(ids) if ids.count() <= BROADCAST_IDS else ids


def _late_pairs(classes: DataFrame, early: DataFrame, *more: Column) -> DataFrame:
    """Pairs (id, e) of each class that is not in ``early`` and the earlier classes in the lists of its words that fit; ``more`` columns of the join's sides l and r.

    Of two classes the larger is l, as far as sizes differ. The first word that both have is early in the smaller one, r, so no other rows of it are
    needed there, and the commoner words of two classes do not meet. Both sides of the join are one shuffle, read twice: a plain filter of one side
    would go below the shuffle and make it another one, a filter that names the partition stays above. The lowest bit of ``n`` tells that a class stands.
    """
    met = classes.where("n >= 4").join(_few(early.select("id", F.lit(1).alias("early"))), "id", "left")
    rows = met.select("id", F.expr("2 * n + 1 - coalesce(early, 0)").alias("n"), "b", "c", F.posexplode_outer("p").alias("i", "x"))
    rows = rows.where(" and ".join(f"{x} is not null" for x in ("id", "n", "b", "c", "i", "x"))).withColumn("token", _token("x")).drop("x").repartition("token")
    m = "shiftright(n, 1)"
    first = rows.where(f"if(spark_partition_id() >= 0, i <= {m} - {_need(m, m)}, false)")
    order = "shiftright(l.n, 1) >= shiftright(r.n, 1) and (shiftright(l.n, 1) > shiftright(r.n, 1) or l.id > r.id)"
    stands = "if(l.id > r.id, l.n, r.n) & 1 = 1"
    both = rows.alias("l").join(first.alias("r"), F.expr(f"l.token = r.token and {order} and {stands} and {_fits('l.', 'r.', 'shiftright({}n, 1)')}"))
    return both.select(F.expr("greatest(l.id, r.id)").alias("id"), F.expr("least(l.id, r.id)").alias("e"), *more).distinct()


def _token(x: str) -> Column:
    """32 bits of a word find candidates."""
    return F.hash(x)


def _long_lists(rows: DataFrame) -> DataFrame:
    """Rows of the words whose lists hold many classes (about 8 * ``LONG``), told by an eighth of the classes."""
    words = rows.where("xxhash64(id) & 7 = 0").groupBy("token").count().where(F.col("count") >= LONG)
    return rows.join(_few(cut(words.select("token"), "long-lists")), "token", "left_semi")


def _later_matches(classes: DataFrame, docs: DataFrame, lines: DataFrame | None = None) -> DataFrame:
    """Ids of the classes that an earlier class is like. Ids are in order of first occurrence. ``lines`` has the rows of ``classes`` and maybe others."""
    lines = classes if lines is None else lines
    words = classes.where("n >= 4").select("id", "n", "b", "c", F.posexplode_outer("p").alias("i", "x")).where("x is not null")
    rows = _long_lists(words.withColumn("token", _token("x")).drop("x"))
    by = Window.partitionBy("token").orderBy("id")
    own = F.struct("id", "n", "b", "c", "i")
    seen = {f"s{k}": F.lag(own, k).over(by) for k in range(1, NEAR + 1)} | {"s0": F.first(own).over(by.rowsBetween(Window.unboundedPreceding, 0))}
    met = [f"if(id > s{k}.id and {_fits('', f's{k}.')}, struct(s{k}.id as e, {_far('', f's{k}.', 'n', f's{k}.n')} as far), null)" for k in range(NEAR + 1)]
    listed = rows.withColumns(seen).select("id", F.expr(f"array_compact(array({', '.join(met)}))").alias("met")).where("size(met) > 0")
    listed = cut(listed, "neighbours")
    free_shuffles(classes.sparkSession)
    short = listed.select("id", F.explode_outer("met").alias("x")).select("id", "x.e", "x.far")
    best = cut(short.groupBy("id").agg(F.min_by("e", "far").alias("e")), "nearest")
    sets = _named_sets(best, lines, docs)
    early = _alike(best, sets, "early-matches")
    discard(listed, best, sets)
    free_shuffles(classes.sparkSession)
    far = F.expr(f"cast({_far('l.', 'r.', 'shiftright(l.n, 1)', 'shiftright(r.n, 1)')} as short)").alias("far")
    rest = cut(_late_pairs(classes, early, far), "pairs")
    free_shuffles(classes.sparkSession)
    sets = _named_sets(rest, lines, docs)
    # a class needs one match: its most promising candidate mostly is one, all others are for classes without
    late = _alike(rest.groupBy("id").agg(F.min_by("e", F.struct("far", "e")).alias("e")), sets, "late-matches")
    last = _alike(rest.select("id", "e").join(_few(late), "id", "left_anti"), sets, "last-matches")
    discard(rest, sets)
    return early.unionAll(late).unionAll(last)


def _numbered(every: DataFrame) -> DataFrame:
    """The lines with words and id, a number in order of doc_id, rk and line_no.

    Where doc_id is an integer without nulls and repeats, the number is made of it and of line_no; else, and where it would
    not fit, lines are sorted, after repeated rows of one document have been put together.
    """
    lines = every.where("n > 0")
    if isinstance(every.schema["doc_id"].dataType, IntegralType):
        each = every.where("line_no = 0").groupBy("doc_id").agg((F.count("*") > 1).alias("odd"))  # every text has a first line
        low, high, odd = each.agg(F.min("doc_id"), F.max("doc_id"), F.max(F.col("odd") | F.col("doc_id").isNull())).first()
        bits = (every.agg(F.max("line_no")).first()[0] or 0).bit_length()
        if odd is False and high - low < 1 << (62 - bits):
            return lines.withColumn("id", F.shiftleft(F.col("doc_id").cast("long") - F.lit(low).cast("long"), bits) + F.col("line_no"))
    at = ["doc_id", "rk", "line_no"]
    return cut(lines.dropDuplicates(at).repartitionByRange(*at).sortWithinPartitions(*at).withColumn("id", F.monotonically_increasing_id()), "numbered")


def marked(docs: DataFrame) -> DataFrame:
    """(doc_id, rk, gone): the numbers of the lines that go, for every document that has text."""
    table = rarity_table(docs)
    length = f"n - (({PERCENT} * n + 99) div 100) + 1"
    prefix = F.expr(f"if(n >= 4, slice(t, 1, cast({length} as int)), null)")
    made = _sets(_lines(_texts(docs)), table)
    every = cut(made.select("doc_id", "rk", "line_no", "c1", "c2", "n", prefix.alias("p"), *_bitmaps()), "lines")
    lines = _numbered(every)
    again = cut(lines.groupBy("c1", "c2").agg(F.min("id").alias("first"), F.count("*").alias("k")).where("k > 1").drop("k"), "again")
    free_shuffles(docs.sparkSession)
    few = again.count() <= BROADCAST_CLASSES
    # a class of one line has no row in ``again``; without a shuffle it is less to pick the first lines anew than to write them
    firsts = again.select(F.col("c1").alias("k1"), F.col("c2").alias("k2"), "first")
    met = lines.join(F.broadcast(firsts) if few else firsts, F.expr("c1 = k1 and c2 ^ k2 = 0L"), "left")  # one long is the key, which is found faster than two
    classes = met.where("first is null or id = first").select(lines.columns)
    classes = classes if few else cut(classes, "classes")
    free_shuffles(docs.sparkSession)
    near = _later_matches(classes, docs, lines)
    # lines that go are of a class that has others or is like an earlier one (all of it goes then): only these are joined
    alike = lines.select("id", "c1", "c2").join(_few(near), "id", "left_semi").select("c1", "c2", F.lit(-1).cast("long").alias("first"))
    verdict = cut(again.unionAll(alike), "verdict")
    flagged = lines.where(_flags(verdict, "c1")).select("doc_id", "rk", "line_no", "id", "c1", "c2").join(verdict, ["c1", "c2"])
    gone = cut(flagged.where("id != first").groupBy("doc_id", "rk").agg(F.collect_set("line_no").alias("gone")), "gone")
    discard(every, again, verdict, *(x for x in (lines, classes) if hasattr(x, "_scratch")))
    return gone


def dedup(docs: DataFrame) -> DataFrame:
    """``docs`` with the lines that stay; ``n_chars``, where it is a column, follows."""
    row = docs.select(F.struct(*docs.columns).alias("row"), "doc_id", "text", F.xxhash64("doc_id", "text").alias("rk"))
    gone = marked(docs).select("rk", F.col("doc_id").alias("id"), "gone")
    if (gone.agg(F.sum(F.size("gone") + 8)).first()[0] or 0) <= BROADCAST_LINES:
        gone = F.broadcast(gone)
    met = row.join(gone, (row.rk == gone.rk) & row.doc_id.eqNullSafe(gone.id), "left")
    text = F.when(F.col("gone").isNull(), F.col("text")).otherwise(F.expr("array_join(filter(split(text, '\\n'), (x, i) -> not array_contains(gone, i)), '\\n')"))
    new = met.select("row.*", text.alias("__text"))
    out = {"text": F.col("__text")} | ({"n_chars": F.char_length("__text").cast(docs.schema["n_chars"].dataType)} if "n_chars" in docs.columns else {})
    return new.withColumns(out).drop("__text").select(docs.columns)


def report(docs: DataFrame) -> DataFrame:
    """doc_id, n_lines (before), n_chars and text_sha256 of what stays, one row a document."""
    kept = dedup(docs.select("doc_id", "text", F.size(F.split("text", "\n")).alias("n_lines")))
    return kept.select("doc_id", F.coalesce("n_lines", F.lit(0)).cast("long").alias("n_lines"), F.char_length(F.coalesce("text", F.lit(""))).cast("long").alias("n_chars"), F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("text_sha256"))


#: The same result from exact word counts, a prefix join and full comparison.
SQL = rf"""
WITH l AS (SELECT doc_id, len(string_split(text, chr(10))) AS n_lines, unnest(string_split(text, chr(10))) AS line, unnest(range(1, len(string_split(text, chr(10))) + 1)) AS line_no FROM documents WHERE text IS NOT NULL),
o AS (SELECT *, row_number() OVER (ORDER BY doc_id, line_no) AS o, list_sort(list_distinct([x for x in regexp_split_to_array(lower(line), '[ \t-\r]+') if x <> ''])) AS s FROM l),
c AS (SELECT s, len(s) AS n, min(o) AS first FROM o WHERE len(s) > 0 GROUP BY s),
t AS (SELECT first, n, unnest(s) AS w FROM c WHERE n >= 4),
f AS (SELECT w, count(*) AS df FROM t GROUP BY w),
p AS (SELECT first, n, w FROM (SELECT first, n, t.w, row_number() OVER (PARTITION BY first ORDER BY df, t.w) AS r FROM t JOIN f ON t.w = f.w) WHERE r <= n - ({PERCENT} * n + 99) // 100 + 1),
q AS (SELECT DISTINCT a.first AS later, b.first AS earlier FROM p a JOIN p b ON a.w = b.w AND a.first > b.first AND 100 * least(a.n, b.n) >= {PERCENT} * greatest(a.n, b.n)),
k AS (SELECT later, len(list_intersect(a.s, b.s)) AS met, a.n + b.n AS total FROM q JOIN c a ON a.first = later JOIN c b ON b.first = earlier),
g AS (SELECT DISTINCT later FROM k WHERE 100 * met >= {PERCENT} * (total - met)),
v AS (SELECT doc_id, n_lines, line, line_no, len(o.s) > 0 AND (o.o <> c.first OR g.later IS NOT NULL) AS gone FROM o LEFT JOIN c ON o.s = c.s LEFT JOIN g ON c.first = g.later),
a AS (SELECT doc_id, any_value(n_lines) AS n_lines, coalesce(string_agg(line, chr(10) ORDER BY line_no) FILTER (WHERE NOT coalesce(gone, false)), '') AS kept FROM v GROUP BY doc_id)
SELECT d.doc_id, CAST(coalesce(n_lines, 0) AS BIGINT) AS n_lines, CAST(length(coalesce(kept, '')) AS BIGINT) AS n_chars, sha256(coalesce(kept, '')) AS text_sha256 FROM documents d LEFT JOIN a ON d.doc_id = a.doc_id
"""
