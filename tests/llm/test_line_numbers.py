"""Line dedup numbers lines by doc_id and line number where doc_id is plain, else by sorting; classes and pairs are the same by either way."""

import pytest
from pyspark.sql import functions as F

from narrowreal.llm import line_dedup
from tests.llm.test_line_work import _dedup, _texts
from tests.llm.test_short_lines import brute


def _lines(spark, rows, kind="long"):
    return spark.createDataFrame([(*r, 1) for r in rows], f"doc_id {kind}, rk long, line_no int, n int")


def test_plain_ids_need_no_sort(spark):
    got = line_dedup._numbered(_lines(spark, [(-5, 9, 0), (-5, 9, 1), (7, 2, 0), (7, 2, 4), (8, 1, 0)]))
    assert "RepartitionByExpression" not in got._jdf.queryExecution().optimizedPlan().toString() and not hasattr(got, "_scratch")
    rows = got.orderBy("id").collect()
    assert [(r.doc_id, r.line_no) for r in rows] == [(-5, 0), (-5, 1), (7, 0), (7, 4), (8, 0)] and len({r.id for r in rows}) == 5 and rows[0].id >= 0


@pytest.mark.parametrize("rows, kind", [
    ([(1, 5, 0), (1, 5, 0), (2, 3, 0)], "long"),  # one document twice
    ([(1, 5, 0), (1, 4, 0), (None, 3, 0)], "long"),  # equal doc_id and other text, null
    ([(-(1 << 63), 5, 0), ((1 << 63) - 1, 4, 0)], "long"),
    ([("a", 5, 0), ("b", 4, 0)], "string"),
])
def test_other_ids_are_sorted(spark, rows, kind):
    got = line_dedup._numbered(_lines(spark, rows, kind)).orderBy("id").collect()
    want = sorted(set(rows), key=lambda r: (r[0] is not None, r[0] or 0, *r[1:]) if kind == "long" else r)
    assert [(r.doc_id, r.rk, r.line_no) for r in got] == want and len({r.id for r in got}) == len(want)


@pytest.mark.parametrize("most", [-1, 250_000])
def test_classes_with_and_without_a_broadcast(spark, monkeypatch, most):
    monkeypatch.setattr(line_dedup, "BROADCAST_CLASSES", most)
    texts = _texts()
    texts += texts[:3]
    assert _dedup(spark, texts) == brute(texts)


def test_commoner_words_do_not_meet(spark):
    """Classes of 20 words that share the last words of their prefixes alone: at least 18 shared words are needed, so one of the first three is shared."""
    rows = [(i, 20, 0, 0, [100 * i, 100 * i + 1, 100 * i + 2, 1, 2]) for i in range(1, 40)]
    pairs = line_dedup._late_pairs(spark.createDataFrame(rows, "id long, n int, b long, c long, p array<long>"), spark.createDataFrame([(99,)], "id long"))
    assert pairs.count() == 0
    plan = pairs._jdf.queryExecution().optimizedPlan().toString()
    late = [x for x in plan.split("\n") if "Filter" in x and "SPARK_PARTITION_ID" in x.upper()]
    assert len(late) == 1 and plan.index("SPARK_PARTITION_ID") < plan.rindex("RepartitionByExpression")


def test_tables_of_constants_hold_no_nulls(spark):
    table = spark.range(1).select(F.transform(F.array(F.lit(0).cast("long")), lambda x: line_dedup._longs([3, 4])[x]).alias("t"))
    assert not table.schema["t"].dataType.containsNull  # else their sort compares objects
