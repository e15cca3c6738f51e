"""Defined cases of the training-data operators: wrappers and comments in pages, damaged stores, null and repeated ids, empty tables, and registered queries against SQL."""

import math
import os

import duckdb
import pytest
from pyspark.sql import functions as F

from narrowreal.llm import bpe, decontaminate, fingerprint, html_text, line_dedup, near_duplicates, quality, queries, token_store, toxicity, warc
from narrowreal.llm.common import scratch_path

SF = "/root/testdata/sf0.001"
ARTICLE = "<h1>Title</h1><p>" + "word one two three " * 20 + "</p><p>Short.</p><p>" + "more text of it " * 15 + "</p>"
WANT = "Title\n\n" + ("word one two three " * 20).strip() + "\n\nShort.\n\n" + ("more text of it " * 15).strip()
NAV = "<nav><a href=x>Menu</a></nav>"


@pytest.mark.parametrize(
    "body",
    [
        f'{NAV}<div class="layout no-sidebar"><article>{ARTICLE}</article></div><footer>x</footer>',
        f'{NAV}<div class="share-your-story"><article>{ARTICLE}</article></div>',
        f'{NAV}<div class="share-your-story">{ARTICLE}</div><div class=ad>Buy this now</div>',
        f"<form>{NAV}<div>{ARTICLE}</div><input></form>",
        f"{NAV}<article>{ARTICLE}<section id=reactions><h2>Reader reactions</h2><p>I liked it a lot and so on</p></section></article>",
        f"{NAV}<article>{ARTICLE}<section id=zz><h2>Comments (12)</h2><p>I liked it a lot and so on</p></section></article>",
        f'{NAV}<article>{ARTICLE}<div class="newsletter"><form><p>Subscribe now</p></form></div></article>',
        f'<div class="page comments-open">{NAV}<main>{ARTICLE}</main></div>',
    ],
)
def test_wrappers_stay_and_comments_go(body):
    assert html_text.main_text(f"<html><body>{body}</body></html>") == WANT


def test_short_last_section_without_article():
    last = "A plain last paragraph that ends the text with enough words to count as content of it."
    assert html_text.main_text(f"<body>{NAV}<div>{ARTICLE * 4}</div><div><p>{last}</p></div></body>").endswith(last)


def test_deep_nesting_is_linear():
    import tracemalloc

    tracemalloc.start()
    assert html_text.main_text("<div>" * 8000 + "<p>deep text</p>" + "</div>" * 8000) == "deep text"
    assert tracemalloc.get_traced_memory()[1] < 20e6
    tracemalloc.stop()


def _docs(spark, rows, kind="doc_id long, text string"):
    return spark.createDataFrame(rows, kind)


def test_lost_or_changed_recipes_are_found(spark):
    docs = _docs(spark, [(i, f"some words of document {i} and more") for i in range(40)])
    for harm in ("lost", "doubled", "manifest"):
        folder = scratch_path(spark, "store-harm")
        token_store.write(docs, folder, queries.tokenizer_text())
        assert token_store.read_digests(spark, folder).count() == 40
        recipes = spark.read.parquet(f"{folder}/recipes")
        if harm == "manifest":
            kept = spark.read.parquet(f"{folder}/manifest").withColumn("documents", F.col("documents") + 1).toPandas()
            spark.createDataFrame(kept, token_store.MANIFEST).write.mode("overwrite").parquet(f"{folder}/manifest")
        else:
            path = folder.removeprefix("file:") + "/recipes"
            file = max((f for f in os.listdir(path) if f.endswith(".parquet")), key=lambda f: os.path.getsize(f"{path}/{f}"))
            if harm == "lost":
                os.remove(f"{path}/{file}")
            else:
                recipes.limit(3).write.mode("append").parquet(f"{folder}/recipes")
        with pytest.raises(Exception, match="damaged|out of order"):
            token_store.read_digests(spark, folder).count()


def test_shard_tree_is_a_merkle_tree():
    for n in (0, 1, 2, 4, 8):
        leaves = [bytes([i]) * 3 for i in range(n)]
        tree = token_store.Tree()
        for x in leaves:
            tree.add(x)
        assert tree.root() == token_store.merkle(leaves)
    roots = set()
    for n in range(1, 12):
        tree = token_store.Tree()
        for i in range(n):
            tree.add(bytes([i]))
        roots.add(tree.root())
    assert len(roots) == 11


def test_toxicity_scores_by_hand(spark):
    rows = [(i, ("nasty idiots go away" if i % 3 == 0 else "a calm and kind text") + f" number {i}") for i in range(120)]
    labels = _docs(spark, [(i, int(i % 3 == 0)) for i in range(120)], "doc_id long, toxic int")
    docs = _docs(spark, rows)
    model = toxicity.train(docs, labels, buckets=1 << 12)
    probe = rows[:6] + [(-1, ""), (-2, "idiotts " * 30), (-3, "one"), (-4, "kind text " * 40 + "nasty idiots")]
    got = {r.doc_id: r.score for r in toxicity.score(_docs(spark, probe), model).collect()}
    for i, t in probe:
        words = toxicity._WORD.findall(t.lower())
        best = 0.0
        for k, (a, b) in enumerate(toxicity._windows(len(words), model.window)):
            if words:
                ids = [x for w in words[a:b] for x in toxicity.subword_buckets(w, len(model.weight), model.n_min, model.n_max)]
                mean = sum(float(model.weight[x]) for x in ids) / len(ids)
                best = mean if k == 0 else max(best, mean)
        assert got[i] == pytest.approx(1 / (1 + math.exp(-(best + model.bias))), abs=1e-6)
    assert got[-2] > 0.5 > got[1]  # an unseen spelling shares the subwords


def test_null_and_repeated_ids(spark):
    same = "one two three four five six seven eight nine ten eleven twelve"
    rows = [(None, same), (None, None), (1, same), (2, same + " x"), (2, "other text\nother text"), (3, None), (4, "")]
    docs = _docs(spark, rows).withColumn("kept", F.lit("clash"))
    near = near_duplicates.find(docs, 2).collect()
    assert len(near) == 7 and {r.component_id for r in near if r.doc_id == 2} == {1} and sum(r.component_id is None for r in near) == 2
    assert near_duplicates.keep_one(docs, 2).count() == 5  # the two without an id, 1, 3 and 4
    assert fingerprint.fingerprint_pairs(docs).count() == 7
    lines = line_dedup.report(docs).collect()
    assert len(lines) == 7 and sorted(r.n_chars for r in lines if r.doc_id == 2) == [0, 10]
    assert decontaminate.report(docs, _docs(spark, [(1, same)], "item_id long, text string")).where("contaminated").count() == 3
    labels = _docs(spark, [(1, 1, 1), (None, 0, 0), (2, 0, 0)], "doc_id long, toxic int, quality int")
    for scored in (toxicity.score(docs, toxicity.train(docs, labels, buckets=1 << 10)), quality.score(docs, quality.train(docs, labels))):
        assert scored.where("score between 0 and 1").count() == 7
    assert bpe.round_trip(docs, bpe.Vocabulary(queries.tokenizer_text()), ["doc_id"]).count() == 7
    with pytest.raises(TypeError):
        fingerprint.fingerprint_pairs(_docs(spark, [("a", "b")], "doc_id string, text string"))


def test_empty_tables(spark):
    none = _docs(spark, [], "doc_id long, text string")
    labels = _docs(spark, [], "doc_id long, toxic int, quality int")
    assert html_text.extract(_docs(spark, [], "page_id long, url string, html string")).count() == 0
    assert toxicity.score(none, toxicity.train(none, labels, buckets=1 << 10)).count() == 0
    assert quality.score(none, quality.train(none, labels)).count() == 0
    assert bpe.round_trip(none, bpe.Vocabulary(queries.tokenizer_text()), ["doc_id"]).count() == 0
    assert line_dedup.report(none).count() == 0 and near_duplicates.keep_one(none, 2).count() == 0


def test_missing_response_of_a_revisit(spark):
    big = "<p>" + "e" * 200 + "</p>"
    pages = _docs(spark, [(1, "u", big), (2, "v", big)], "page_id long, url string, html string")
    folder = scratch_path(spark, "warc-lost")
    files = warc.write(pages.coalesce(1), folder)
    assert files.count() == 1
    index = warc.capture_index(spark, folder)
    assert {r.page_id: r.payload_bytes for r in warc.read_indexed(folder, index).collect()} == {1: 207, 2: 207}
    with pytest.raises(Exception, match="no stored response"):
        warc.read_indexed(folder, index.where("kind = 'revisit'")).collect()


@pytest.mark.parametrize("name", ["op2_near_duplicates", "op6_line_dedup"])
def test_registered_queries_against_sql(spark, name):
    got = queries.queries()[name](spark, SF)
    c = duckdb.connect()
    c.execute(f"CREATE VIEW documents AS SELECT * FROM '{SF}/documents.parquet'")
    assert sorted(map(tuple, got.collect())) == sorted(c.sql(f"SELECT {', '.join(got.columns)} FROM ({queries.oracle_sql()[name]})").fetchall())
