"""What line dedup saves: a bounded sample for the order of words, and lists met by neighbours only where they are long."""

import random

from narrowreal.llm import line_dedup
from tests.llm.test_short_lines import brute


def _texts():
    rng = random.Random(9)
    words = [f"w{i}" for i in range(400)]
    base = [rng.sample(words, rng.choice((5, 12, 30, 70, 90, 140))) for _ in range(12)]
    lines = [list(x) for x in base for _ in range(8)]
    for x in lines:
        x[rng.randrange(len(x))] = rng.choice(words)
        rng.shuffle(x)
    joined = [rng.choice((" ", "  ", "\t", " \r")).join(x).upper() for x in lines] + ["", " ", "\x0b", "one  Two", "two one\t"]
    rng.shuffle(joined)
    return ["\n".join(joined[k : k + 3]) for k in range(0, len(joined), 3)]


def _dedup(spark, texts):
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    return [r.text for r in line_dedup.dedup(docs).orderBy("doc_id").collect()]


def test_any_sample_and_any_long_lists_give_the_same(spark, monkeypatch):
    texts = _texts()
    want = brute(texts)
    assert sum(a != b for a, b in zip(want, texts)) > 10
    for docs, long in ((40_000, 64), (5, 1)):
        monkeypatch.setattr(line_dedup, "RARITY_DOCS", docs)
        monkeypatch.setattr(line_dedup, "LONG", long)
        assert _dedup(spark, texts) == want


def test_only_long_lists_are_met_by_neighbours(spark):
    rows = [(i, 0) for i in range(2000)] + [(i, 1 + i // 20) for i in range(2000)]
    got = line_dedup._long_lists(spark.createDataFrame(rows, "id long, token int"))
    assert {r.token for r in got.collect()} == {0} and got.count() == 2000
