"""The order of rarity counts the words of all documents, also of more than ``RARITY_DOCS``."""

import numpy as np
from pyspark.sql import functions as F

from narrowreal.llm import line_dedup


def _classes(spark, docs):
    return np.array(spark.range(1).select(line_dedup.rarity_table(docs).alias("t")).first().t)


def test_every_document_counts(spark):
    n = line_dedup.RARITY_DOCS * 3 // 2
    docs = spark.range(n).select("id", F.expr("concat('All p', id div 2, '\nq', id div 64)").alias("text"))
    words = docs.selectExpr("explode(array('all', concat('p', id div 2), concat('q', id div 64))) as w")
    exact = words.groupBy(F.expr(f"cast(xxhash64(w) & {line_dedup.BUCKETS - 1} as int)").alias("b")).count().collect()
    size = np.ones(line_dedup.BUCKETS)
    for r in exact:
        size[r.b] = r["count"]
    level = np.log2(np.minimum(size / 1.5, line_dedup.COMMON))
    want = ((level - level.min()) * (line_dedup.CLASSES - 0.01) / (level.max() - level.min())).astype(int)
    got = _classes(spark, docs)
    assert (got == want).all() and got.min() == 0 and got.max() == line_dedup.CLASSES - 1


def test_a_word_of_few_documents_is_told_from_one_of_none(spark):
    """Two documents in 100,000 hold it: a sample of 40,000 mostly holds one or none of them."""
    docs = spark.range(100_000).select("id", F.expr("concat('all w', id div 2)").alias("text"))
    got = _classes(spark, docs)
    at = spark.range(50_000).selectExpr(f"cast(xxhash64(concat('w', id)) & {line_dedup.BUCKETS - 1} as int) as b").toPandas()["b"].to_numpy()
    rest = np.delete(got, np.unique(at))
    assert (got[at] > 0).all() and (rest > 0).sum() <= 1
