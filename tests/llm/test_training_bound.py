"""The quality classifier's training rows reach the driver as features."""

from narrowreal.llm import quality


def test_training_rows_are_features(spark, monkeypatch):
    texts = [(i, ("good word %d" if i % 2 else "BAD!! %d ??") % (i % 50)) for i in range(6000)]
    docs = spark.createDataFrame(texts, "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i, _ in texts], "doc_id long, quality int")
    seen = []
    fit = quality.fit
    monkeypatch.setattr(quality, "fit", lambda data, *a, **k: seen.extend(data) or fit(data[:50], *a, **k))
    quality.train(docs, labels)
    assert [sum(row[2] == y for row in seen) for y in (0, 1)] == [2000, 2000]
    make = quality.Features(1 << 15)
    want = {(tuple(s), tuple(sorted(i)), k % 2) for k, t in texts for s, i in [make(t)]}
    assert {(tuple(s), tuple(sorted(i.tolist())), y) for s, i, y in seen} <= want
