"""Benchmark decontamination by winnowing. Only DataFrame and SQL functions.

A benchmark item's windows are its runs of ``WINDOW`` consecutive words (an item of fewer words is one window). A text
that holds such a window shares all of its k-grams of ``GRAM`` words; of every WINDOW - GRAM + 1 consecutive k-gram
hashes the smallest is kept on both sides, so the two sides have a fingerprint in common: no shared window is
missed. Items shorter than a window are looked up by all runs of their length.

Texts with a fingerprint in common with the benchmark are the candidates; there a hit is extended: windows are compared
in full, word by word, and the words inside any occurrence are counted once. Equal texts are examined once: hits are
kept by a digest of the text and joined back, so many copies of one document cost no more than one.

The benchmark is broadcast only while its windows, written out, have no more than ``broadcast_bytes``; beyond that Spark
shuffles both sides by fingerprint. Digests of candidate texts and the hits are written first and broadcast while they are no more than
``broadcast_rows``; beyond that both sides of the join are plain shuffles, which Spark may split where a text has many copies.

Defined cases: null or empty texts have no words; a text of no words is not contaminated; items without words
or with null id match nothing or name no item; repeated rows get equal results; extra columns are ignored.
"""

from __future__ import annotations

from string import ascii_lowercase, ascii_uppercase

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from narrowreal.llm.common import cut

# explode_outer throughout: for explode, Spark adds a filter on the array and pushes it below the projections that
# build the array, so that lambdas would compute their inputs again for each element.
WINDOW, GRAM = 13, 6
#: Fixed value: what separates words once A-Z are lower case.
BETWEEN = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def words(text: Column, exact: bool) -> Column:
    """Words of a text. Not exact: in Unicode lower case, which is faster and keeps equal words equal."""
    low = F.translate(text, ascii_uppercase, ascii_lowercase) if exact else F.lower(text)
    return F.filter(F.split(low, BETWEEN), lambda x: x != "")


def _grams(hashes: str, n: int) -> str:
    parts = ", ".join(f"{hashes}[i + {k}]" for k in range(n))
    return f"if(size({hashes}) < {n}, cast(array() as array<bigint>), transform(sequence(0, size({hashes}) - {n}), i -> xxhash64({n}, {parts})))"


def with_fingerprints(df: DataFrame, text: str, short: list[int], least: int = 0) -> DataFrame:
    """Add ``fps``: the winnowed hashes of texts of WINDOW words or more, and all runs of the ``short`` lengths."""
    df = df.withColumn("__w", words(F.col(text), exact=False)).withColumn("__h", F.transform("__w", lambda x: F.xxhash64(x)))
    df = df.withColumn("__g", F.expr(f"if(size(__h) < {WINDOW}, cast(array() as array<bigint>), {_grams('__h', GRAM)})"))
    span = WINDOW - GRAM + 1
    picks = f"if(size(__g) = 0, __g, transform(sequence(1, size(__g) - {span - 1}), i -> array_min(slice(__g, i, {span}))))"
    runs = [picks] + [_grams("__h", n) for n in short]
    return df.withColumn("fps", F.expr(f"array_distinct(concat({', '.join(runs)}))")).drop("__w", "__h", "__g")


def windows(df: DataFrame, lengths: list[int], own: bool) -> DataFrame:
    """A row for each run of words in ``w``: ``pos``, ``n`` and ``run``. own: only an item's own window length."""
    each = [f"transform(sequence(1, size(w) - {n} + 1), i -> struct(i as pos, {n} as n, array_join(slice(w, i, {n}), ' ') as run))" for n in lengths]
    asked = [f"size(w) >= {n}" if n == WINDOW or not own else f"size(w) = {n}" for n in lengths]
    none = "cast(array() as array<struct<pos: int, n: int, run: string>>)"
    lists = ", ".join(f"if({a}, {e}, {none})" for a, e in zip(asked, each))
    return df.select(*[c for c in df.columns if c != "w"], F.explode_outer(F.expr(f"concat({lists})")).alias("x")).select("*", "x.*").drop("x").where("pos is not null")


def hits(docs: DataFrame, benchmark: DataFrame, broadcast_bytes: int = 64_000_000, broadcast_rows: int = 500_000) -> DataFrame:
    """(doc columns, key, n_words, n_hit, items): for every row of ``docs``."""
    items = benchmark.select("item_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("w", words(F.col("text"), exact=True)).where("size(w) > 0")
    about = items.agg(F.sum(F.octet_length("text").cast("long") * F.least(F.size("w"), F.lit(WINDOW))).alias("bytes"), F.collect_set(F.least(F.size("w"), F.lit(WINDOW))).alias("lengths")).first()
    lengths = sorted(about.lengths or [])  # at most WINDOW values
    short = [n for n in lengths if n < WINDOW]
    held = F.broadcast if (about.bytes or 0) <= broadcast_bytes else (lambda x: x)
    few = lambda df, weight: F.broadcast(df) if (df.agg(F.sum(weight)).first()[0] or 0) <= broadcast_rows else df
    marks = with_fingerprints(items.select("text"), "text", short).select(F.explode_outer("fps").alias("fp")).distinct()
    runs = windows(items.select("item_id", "w"), lengths or [WINDOW], own=True).select("item_id", "n", "run", F.xxhash64("run").alias("h")).distinct()
    base = docs.withColumn("__text", F.coalesce("text", F.lit(""))).withColumn("__key", F.unhex(F.md5(F.col("__text").cast("binary"))))
    keys = (
        with_fingerprints(base.select("__key", "__text"), "__text", short)
        .select("__key", F.explode_outer("fps").alias("fp"))
        .join(held(marks), "fp", "left_semi")
        .select("__key")
        .distinct()
    )
    keys = few(cut(keys, "candidates"), F.lit(1))
    suspects = base.select("__key", "__text").join(keys, "__key", "left_semi").dropDuplicates(["__key"])
    found = (
        windows(suspects.select("__key", words(F.col("__text"), exact=True).alias("w")), lengths or [WINDOW], own=False)
        .withColumn("h", F.xxhash64("run"))
        .join(held(runs), ["h", "n", "run"])
        .groupBy("__key")
        .agg(F.collect_set(F.struct("pos", "n")).alias("spans"), F.array_sort(F.collect_set(F.col("item_id").cast("string"))).alias("items"))
        .select("__key", F.expr("size(array_distinct(flatten(transform(spans, s -> sequence(s.pos, s.pos + s.n - 1)))))").cast("long").alias("n_hit"), "items")
    )
    found = few(cut(found, "hits"), F.size("items"))
    counted = base.withColumn("n_words", F.size(words(F.col("__text"), exact=False)).cast("long")).drop("__text")
    return counted.join(found, "__key", "left").withColumns(
        {"n_hit": F.coalesce("n_hit", F.lit(0).cast("long")), "items": F.coalesce("items", F.expr("cast(array() as array<string>)"))}
    )


def contaminated(least_share: int = 20) -> Column:
    """Hit words are a twentieth of all words or more."""
    return (F.col("n_hit") > 0) & (least_share * F.col("n_hit") >= F.col("n_words"))


def report(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The digest columns, one row a document."""
    got = hits(docs.select("doc_id", "text"), benchmark)
    return got.select(
        "doc_id",
        "n_words",
        "n_hit",
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ",").cast("binary"), 256).alias("items_sha256"),
        contaminated().alias("contaminated"),
    )


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """``docs`` without the contaminated ones, with its own columns."""
    own = docs.select(F.struct(*docs.columns).alias("row"), "text")  # so that no column of docs clashes
    return hits(own, benchmark).where(~contaminated()).select("row.*")


SQL = rf"""
WITH d AS (SELECT doc_id, row_number() OVER () AS r, regexp_extract_all(translate(coalesce(text, ''), '{ascii_uppercase}', '{ascii_lowercase}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), '{ascii_uppercase}', '{ascii_lowercase}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
bl AS (SELECT item_id, w, least({WINDOW}, len(w)) AS n FROM b WHERE len(w) > 0),
bw AS (SELECT DISTINCT item_id, n, array_to_string(w[i:i + n - 1], ' ') AS run FROM (SELECT *, unnest(range(1, len(w) - n + 2)) AS i FROM bl)),
dw AS (SELECT r, i, n, array_to_string(w[i:i + n - 1], ' ') AS run FROM (SELECT r, w, l.n, unnest(range(1, len(w) - l.n + 2)) AS i FROM d, (SELECT DISTINCT n FROM bl) l WHERE len(w) >= l.n)),
h AS (SELECT r, i, n, item_id FROM dw JOIN bw USING (n, run)),
c AS (SELECT r, count(DISTINCT p) AS n_hit FROM (SELECT r, unnest(range(i, i + n)) AS p FROM h) GROUP BY r),
t AS (SELECT r, count(*) AS n_items, string_agg(s, ',' ORDER BY s) AS items FROM (SELECT DISTINCT r, CAST(item_id AS VARCHAR) AS s FROM h) GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(items, '')) AS items_sha256,
       coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM d LEFT JOIN c USING (r) LEFT JOIN t USING (r)
"""
