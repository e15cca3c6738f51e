"""Document fingerprints: one-permutation MinHash with optimal densification and packed low-order bits.

Only DataFrame and SQL functions. Every five-word shingle is hashed once; its top bits name one of ``BINS`` bins and the
smallest hash stays in each. One sentinel a bin is sorted in with the hashes, so the first value of each run of the sorted
array gives all bins in order, full or empty. An empty bin asks bins that independent hashes of (bin, attempt) name and takes the
value of the first full one (the hashes depend on nothing else, so two documents fill alike); where hundreds of attempts fail, that of
the next full bin. The low ``BITS`` bits of
the bins make the fingerprint; the share of equal values has the expected chance matches taken out:
(share - 2^-BITS) / (1 - 2^-BITS), not below 0.

The next document in ascending doc_id is found without a global sort: rows go to ranges of doc_id whose bounds are
quantiles (values of the table itself); the first rows of each range also go to the range before it, the first of all to
the last, so one window a range sees every successor.

Defined cases: null text is empty; an empty text has an empty fingerprint, of likeness 1 to an empty one and 0 to others;
fewer than five words are one shingle; a null doc_id comes first; rows of equal doc_id follow by the hash of their
texts; a lone document is its own next; extra columns are ignored; an empty table gives no rows; a doc_id
that is not an integer raises TypeError.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import ByteType, IntegerType, LongType, ShortType

BINS, BITS, WORDS = 128, 8, 5
RANGE_BYTES = 64_000_000
_BIN_SHIFT = 63 - (BINS.bit_length() - 1)
_LOW = (1 << _BIN_SHIFT) - 1


def with_fingerprint(df: DataFrame, text: str, name: str) -> DataFrame:
    """Add ``name``, an array of the low bits of all bins (empty for a text without words).

    Steps are columns of their own, so that lambdas refer to values and not to expressions to be computed again.
    """
    w, h, v, s, d = (f"__{name}_{x}" for x in "whvsd")
    df = df.withColumn(w, F.expr(f"filter(split(lower(`{text}`), '[ \\\\t-\\\\r]+'), x -> x <> '')"))
    df = df.withColumn(h, F.transform(w, lambda x: F.xxhash64(x)))
    grams = ", ".join(f"{h}[i + {k}]" for k in range(WORDS))
    df = df.withColumn(
        v,
        F.expr(
            f"case when size({w}) = 0 then array() when size({w}) < {WORDS} then array(xxhash64({h}) & {2**63 - 1}) "
            f"else transform(sequence(0, size({h}) - {WORDS}), i -> xxhash64({grams}) & {2**63 - 1}) end"
        ),
    )
    sentinels = f"transform(sequence(0, {BINS - 1}), b -> shiftleft(cast(b as bigint), {_BIN_SHIFT}) | {_LOW})"
    df = df.withColumn(s, F.expr(f"sort_array(concat({v}, {sentinels}))"))
    df = df.withColumn(d, F.expr(f"filter({s}, (x, i) -> i = 0 or shiftright(x, {_BIN_SHIFT}) <> shiftright({s}[i - 1], {_BIN_SHIFT}))"))
    found = lambda tries, at=f"cast(pmod(xxhash64(b, t), {BINS}) as int)": f"get(filter(transform(sequence(0, {tries - 1}), t -> {d}[{at}]), y -> y & {_LOW} <> {_LOW}), 0)"
    after = f"(b + t) % {BINS}"
    low = lambda x: f"cast({x} & {(1 << BITS) - 1} as smallint)"
    dense = f"transform({d}, (x, b) -> case when x & {_LOW} <> {_LOW} then {low('x')} else {low(f'coalesce({found(12)}, {found(3 * BINS)}, {found(BINS, after)})')} end)"
    return df.withColumn(name, F.expr(f"case when size({w}) = 0 then cast(array() as array<smallint>) else {dense} end")).drop(w, h, v, s, d)


def packed(name: str) -> Column:
    """The fingerprint as hexadecimal digits, BITS bits a bin."""
    return F.expr(f"lower(array_join(transform(`{name}`, x -> lpad(hex(x), {BITS // 4}, '0')), ''))")


def likeness(a: str, b: str) -> Column:
    """Estimated likeness of two fingerprints, bias corrected."""
    chance = 2.0**-BITS
    equal = f"aggregate(zip_with(`{a}`, `{b}`, (x, y) -> if(x = y, 1, 0)), 0, (n, x) -> n + x)"
    return F.expr(
        f"case when size(`{a}`) = 0 or size(`{b}`) = 0 then if(size(`{a}`) = size(`{b}`), 1D, 0D) "
        f"else greatest(0D, ({equal} / {BINS}D - {chance}D) / {1 - chance}D) end"
    )


def range_of(key: str, bounds: list[int]) -> Column:
    """Number of the range that ``key`` falls in, by halving steps over the ascending bounds."""
    steps = max(1, (len(bounds) - 1).bit_length())
    padded = bounds[1:] + [2**63 - 1] * ((1 << steps) - len(bounds))
    table = "array(" + ", ".join(f"{x}L" if x > -(2**63) else "-9223372036854775807L - 1L" for x in padded) + ")"
    halves = "array(" + ", ".join(str(1 << k) for k in reversed(range(steps))) + ")"
    return F.expr(f"aggregate({halves}, 0, (lo, s) -> if({table}[lo + s - 1] <= `{key}` and lo + s < {len(bounds)}, lo + s, lo))")


def with_next(df: DataFrame, columns: list[str], ranges: int) -> DataFrame:
    """Add ``next_<column>`` of the row that follows in ascending doc_id."""
    df = df.withColumn("__key", F.coalesce(F.col("doc_id").cast("long"), F.lit(-(2**63))))
    shares = F.array(*(F.lit(i / ranges) for i in range(ranges)))
    found = df.agg(F.min("__key").alias("least"), F.percentile_approx("__key", shares, 10_000).alias("cuts")).first()
    if found.least is None:
        bounds = [0]
    else:
        bounds = sorted({found.least, *found.cuts})
    last = len(bounds) - 1
    starts = "array(" + ", ".join(f"{x}L" if x > -(2**63) else "-9223372036854775807L - 1L" for x in bounds) + ")"
    placed = df.withColumn("__range", range_of("__key", bounds)).withColumn(
        "__at",
        F.explode_outer(
            F.expr(
                f"if({starts}[__range] = __key, array(struct(__range as r, false as copy), struct(if(__range = 0, {last}, __range - 1) as r, true as copy)), "
                "array(struct(__range as r, false as copy)))"
            )
        ),
    )
    placed = placed.withColumns({"__range": F.col("__at.r"), "__copy": F.col("__at.copy")}).drop("__at")
    order = Window.partitionBy("__range").orderBy("__copy", "__key", F.xxhash64("text"))
    return placed.withColumns({f"next_{c}": F.lead(c).over(order) for c in columns}).where("not __copy").drop("__range", "__copy", "__key")


def fingerprint_pairs(docs: DataFrame, ranges: int | None = None) -> DataFrame:
    """Fingerprint of every text, of its edited text, and the likeness to the edited and to the next one."""
    spark = docs.sparkSession
    if not isinstance(docs.schema["doc_id"].dataType, (ByteType, ShortType, IntegerType, LongType)):
        raise TypeError("doc_id must be an integer")
    if ranges is None:  # of about RANGE_BYTES of text
        size = docs.agg(F.sum(F.octet_length("text").cast("long"))).first()[0] or 0
        ranges = max(8, int(spark.conf.get("spark.sql.shuffle.partitions")), size // RANGE_BYTES)
    base = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    base = with_next(with_fingerprint(base, "text", "own"), ["text", "own"], ranges)
    base = base.withColumn("n_chars", F.char_length("text").cast("long"))
    half = F.floor(F.col("n_chars") / 2).cast("int")
    edited = F.concat(F.substring("text", F.lit(1), (F.col("n_chars") - half).cast("int")), F.substring("next_text", F.lit(1), half))
    both = with_fingerprint(base.withColumn("edited", edited), "edited", "changed")
    return both.select(
        "doc_id",
        "n_chars",
        F.sha2(F.col("edited").cast("binary"), 256).alias("edited_sha256"),
        packed("own").alias("fingerprint"),
        packed("changed").alias("edited_fingerprint"),
        likeness("own", "changed").alias("near_edited"),
        likeness("own", "next_own").alias("near_next"),
    )
