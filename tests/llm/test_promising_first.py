"""Of the candidates of a class that still stands the most promising one is confirmed first, so groups of near copies leave few pairs for the last round."""

from narrowreal.llm import line_dedup
from narrowreal.llm.common import cut


def test_a_group_beside_an_unlike_earliest_class(spark, monkeypatch):
    rows = [(i, 10, min(i, 1), 0, [1, 2, 3]) for i in range(30)]
    classes = spark.createDataFrame(rows, "id long, n int, b long, c long, p array<int>")
    sets = spark.createDataFrame([(i, [w + 100 * min(i, 1) for w in range(10)]) for i in range(30)], "id long, t array<int>")
    monkeypatch.setattr(line_dedup, "_named_sets", lambda pairs, classes, docs: cut(sets, "sets"))
    counts, alike = {}, line_dedup._alike

    def spy(pairs, sets, name):
        counts[name] = pairs.count()
        return alike(pairs, sets, name)

    monkeypatch.setattr(line_dedup, "_alike", spy)
    got = {r.id for r in line_dedup._later_matches(classes, None).collect()}
    assert got == set(range(2, 30))
    assert counts == {"early-matches": 0, "late-matches": 29, "last-matches": 1}  # else all 435 pairs in the last one
