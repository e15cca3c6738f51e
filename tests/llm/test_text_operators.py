"""HTML text, near duplicates, fingerprints, line dedup, classifiers, decontamination and the pipeline, against brute force."""

import hashlib
import itertools
import random
import re
import zlib

import duckdb
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from narrowreal.llm import decontaminate, fingerprint, html_text, line_dedup, near_duplicates, quality, queries, toxicity
from narrowreal.llm.common import cut, table

SF = "/root/testdata/sf0.001"
RNG = random.Random(4)
WORDS = [f"{a}{b}" for a in "kalo mire tesu nodi pari".split() for b in range(60)]


def text(n: int) -> str:
    return " ".join(RNG.choice(WORDS) for _ in range(n))


def edited(t: str, k: int) -> str:
    w = t.split()
    for i in RNG.sample(range(len(w)), k):
        w[i] = "zz" + str(RNG.randint(0, 10**6))
    return " ".join(w)


BASE = [text(80) for _ in range(6)]
TEXTS = [None, "", "  \n ", "one", "One", "one two", BASE[0], BASE[0].upper(), BASE[0], *(edited(BASE[0], k) for k in (1, 2, 3, 4, 5, 8)), *(edited(BASE[1], 3) for _ in range(30)), *BASE[1:], "x" * 20_000, "café É " * 40]


def frame(spark, texts=TEXTS):
    rows = [(i, t, "kept", i * 10) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, "doc_id long, text string, n string, key long").repartition(4)  # clashing extra names


def shingles(t, k):
    w = (t or "").encode().lower().split()
    return frozenset(tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))) if w else frozenset()


def brute_components(texts, k):
    sets = [shingles(t, k) for t in texts]
    label = list(range(len(texts)))
    changed = True
    pairs = [(i, j) for i, j in itertools.combinations(range(len(sets)), 2) if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j])]
    while changed:
        changed = False
        for i, j in pairs:
            m = min(label[i], label[j])
            if label[i] != m or label[j] != m:
                label[i] = label[j] = m
                changed = True
    return sets, label


@pytest.mark.parametrize("k", [2, 5])
def test_near_duplicates(spark, k):
    sets, label = brute_components(TEXTS, k)
    got = {r.doc_id: r for r in near_duplicates.find(frame(spark), k).collect()}
    assert [got[i].component_id for i in range(len(TEXTS))] == label
    assert [got[i].n_shingles for i in range(len(TEXTS))] == [len(s) for s in sets]
    kept = near_duplicates.keep_one(frame(spark), k)
    assert kept.columns == frame(spark).columns
    assert sorted(r.doc_id for r in kept.collect()) == sorted(i for i, c in enumerate(label) if i == c)
    assert near_duplicates.find(frame(spark).where("false"), k).count() == 0


def test_near_duplicates_star_and_chain(spark):
    """A hub that most are near, members too far from it but near each other, and a chain."""
    hub = text(100)
    far = edited(hub, 11)
    chain = [text(100)]
    for _ in range(6):
        chain.append(edited(chain[-1], 4))
    texts = [hub, *(edited(hub, 4) for _ in range(40)), *(edited(far, 1) for _ in range(10)), *chain, *(edited(hub, 12) for _ in range(10))]
    _, label = brute_components(texts, 2)
    got = {r.doc_id: r.component_id for r in near_duplicates.find(frame(spark, texts), 2).collect()}
    assert [got[i] for i in range(len(texts))] == label


def test_components(spark):
    edges = [(i, i + 1) for i in range(0, 40)] + [(100, 200), (200, 300), (50, 300)]
    got = {r.id: r.comp for r in near_duplicates.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {**{i: 0 for i in range(41)}, 50: 50, 100: 50, 200: 50, 300: 50}


def test_fingerprints(spark):
    n = len(TEXTS)
    for ranges in (1, 3, 50):
        got = {r.doc_id: r for r in fingerprint.fingerprint_pairs(frame(spark), ranges).collect()}
        assert len(got) == n
        for i, t in enumerate(TEXTS):
            t, follow = t or "", TEXTS[(i + 1) % n] or ""
            e = t[: len(t) - len(t) // 2] + follow[: len(t) // 2]
            assert got[i].edited_sha256 == hashlib.sha256(e.encode()).hexdigest() and got[i].n_chars == len(t)
            assert 0 <= got[i].near_edited <= 1 and 0 <= got[i].near_next <= 1
    same = {got[i].fingerprint for i in (6, 7, 8)}  # equal but for case
    assert len(same) == 1 and got[6].near_next == 1.0 and got[0].near_next == 1.0
    assert fingerprint.fingerprint_pairs(frame(spark).where("false")).count() == 0
    long = [text(600) for _ in range(40)]
    est = {r.doc_id: r.near_edited for r in fingerprint.fingerprint_pairs(frame(spark, long)).collect()}
    err = []
    for i, t in enumerate(long):
        follow = long[(i + 1) % 40]
        a, b = shingles(t, 5), shingles(t[: len(t) - len(t) // 2] + follow[: len(t) // 2], 5)
        err.append(est[i] - len(a & b) / len(a | b))
    assert abs(sum(err) / 40) < 0.03 and max(map(abs, err)) < 0.2


def brute_lines(texts):
    """Every line with a word goes if an earlier one's set is alike."""
    sets, out = {}, []  # by size, to skip sets that cannot be alike
    for t in texts:
        if t is None:
            out.append(None)
            continue
        keep = []
        for line in t.split("\n"):
            s = frozenset(x for x in re.split("[ \t-\r]+", line.lower()) if x)
            near = (o for m, of in sets.items() if 100 * min(m, len(s)) >= 80 * max(m, len(s)) for o in of)
            if not s or not any(100 * len(s & o) >= 80 * len(s | o) for o in near):
                keep.append(line)
            if s:
                sets.setdefault(len(s), set()).add(s)
        out.append("\n".join(keep))
    return out


def test_line_dedup(spark):
    lines = [text(RNG.randint(3, 30)) for _ in range(30)]
    texts = [None, "", "\n\n", "one", "a b c d\nA  b c d\nd c b a\na b c e"]
    for _ in range(40):
        picked = [RNG.choice(lines) if RNG.random() < 0.5 else edited(RNG.choice(lines), 1) for _ in range(RNG.randint(1, 6))]
        texts.append("\n".join(picked + [""] * RNG.randint(0, 1)))
    want = brute_lines(texts)
    docs = frame(spark, texts).withColumn("n_chars", F.length("text").cast("long"))
    out = line_dedup.dedup(docs)
    got = {r.doc_id: r for r in out.collect()}
    assert out.columns == docs.columns and len(got) == len(texts)
    for i, w in enumerate(want):
        assert got[i].text == w, i
        assert got[i].n_chars == (None if w is None else len(w))
    assert line_dedup.dedup(docs.where("false")).count() == 0
    assert sum(a != b for a, b in zip(want, texts)) > 20


def _duck(sql, **tables):
    c = duckdb.connect()
    for name, df in tables.items():
        c.register(name, df.toArrow())
    return sorted(map(tuple, c.sql(sql).fetchall()), key=str)


def test_decontamination(spark):
    items = [text(30), text(14), text(9), text(13), None, "", "..."]
    bench = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    w = items[0].split()
    texts = [
        None, "", "!!", items[0].upper(), "start " + " - ".join(w[5:18]) + " end", " ".join(w[5:17]) + " end", text(40) + " " + items[2] + " " + text(40), items[2], items[1] + " " + items[3],
        text(300) + " " + " ".join(w[:13]), text(900) + " " + items[1], "É " + items[3] + " é", items[0], items[0],
    ]
    docs = frame(spark, texts)
    cols = ["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"]
    got = sorted((tuple(r[c] for c in cols) for r in decontaminate.report(docs, bench).collect()), key=str)
    assert got == _duck(f"SELECT {', '.join(cols)} FROM ({decontaminate.SQL})", documents=docs, benchmark=bench)
    clean = decontaminate.clean(docs, bench)
    assert clean.columns == docs.columns
    assert {r.doc_id for r in clean.collect()} == {g[0] for g in got if not g[5]}
    shuffled = decontaminate.hits(docs.select("doc_id", "text"), bench, broadcast_bytes=0, broadcast_rows=0)
    assert {(r.doc_id, r.n_hit) for r in shuffled.collect()} == {(g[0], g[2]) for g in got}
    assert decontaminate.report(docs, bench.where("false")).where("n_hit > 0").count() == 0
    assert decontaminate.report(docs.where("false"), bench).count() == 0


PAGE = (
    '<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t="</p>";</script></head><body class="has-sidebar"><nav><ul><li><a href="/a">Menu</a></ul></nav>'
    '<div class="ad">Buy &amp; buy</div><header>Site</header><article><h1>Head&eacute; &lt;1&gt;</h1><p><b>First\n  line.<br><p>Second <i>par</i>agraph that goes on &#8212; long.</p>'
    '<aside>Side</aside><p>Short.</p><div class="comments"><p>Reader says</p></div><form>Name <input></form></article><footer>&copy; foot</footer></body></html>'
)


def test_html_text(spark):
    want = "Headé <1>\n\nFirst line.\n\nSecond paragraph that goes on — long.\n\nShort."
    rows = [(1, "u", PAGE), (2, None, None), (3, "u", ""), (4, "u", PAGE), (5, "u", "plain words"), (6, "u", PAGE[:-14]), (7, "u", "<div id=content><p>Only one long block of text here, no article.</p></div><div class=footer>x</div>"), (8, "u", "<<>&#xZZ;</p")]
    got = {r.page_id: r for r in html_text.extract(spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("text", F.lit("clash"))).collect()}
    assert [got[i].text for i in (1, 2, 3, 4, 5, 6)] == [want, "", "", want, "plain words", want]
    assert got[7].text == "Only one long block of text here, no article." and got[1].n_chars == len(want) and len(got) == 8
    big = "<article>" + "<p>word &amp; word</p>" * 20_000 + "</article>"
    assert html_text.main_text(big).count("word & word") == 20_000


def test_pages_give_their_articles(spark):
    """On the given pages: every paragraph of the article, nothing of menu, advert and footer."""
    for r in spark.read.parquet(f"{SF}/pages.parquet").collect():
        body = re.search(r"<article>(.*)</article>", r.html, re.S)[1]
        want = [re.sub(r"\s+", " ", re.sub(r"<[^>]*>", " ", x)).strip() for x in re.split(r"<p>|</p>|</?h\d>", body)]
        import html

        assert html_text.main_text(r.html).split("\n\n") == [html.unescape(x) for x in want if x]


def _held_out(spark, scored, label, threshold):
    labels = {r.doc_id: r[label] for r in table(spark, "/root/testdata/sf0.01", "labels").collect()}
    rows = [(r.score >= threshold, labels[r.doc_id]) for r in scored.collect() if r.doc_id in labels and zlib.crc32(str(r.doc_id).encode()) % 5 == 0]
    return sum(p == y for p, y in rows) / len(rows)


def test_classifiers(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = table(spark, sf, "documents"), table(spark, sf, "labels")
    odd = spark.createDataFrame([(-1, None), (-2, ""), (-3, "a " * 50_000), (-3, "a " * 50_000)], "doc_id long, text string")
    both = docs.select("doc_id", "text").unionAll(odd)
    t = toxicity.score(both, toxicity.train(docs, labels))
    q = quality.score(both.withColumn("score", F.lit("clash")), quality.train(docs, labels))
    for scored, label, threshold, least in ((t, "toxic", 0.5, 0.92), (q, "quality", 0.3, 0.97)):
        scored = cut(scored, "scores")
        assert scored.count() == both.count() and scored.where("score is null or score < 0 or score > 1").count() == 0
        assert len({r.score for r in scored.where("doc_id = -3").collect()}) == 1
        assert _held_out(spark, scored, label, threshold) >= least
    empty = labels.where("false")
    assert {r.score for r in quality.score(odd, quality.train(docs, empty)).collect()} and toxicity.score(odd, toxicity.train(docs, empty)).count() == 4


def test_factorisation_identity():
    import numpy as np

    rng = np.random.default_rng(3)
    m = quality.Machine(0.3, rng.normal(size=30), rng.normal(size=(30, 4)))
    stats, ids = rng.normal(size=quality.N_STATS), np.array([20, 25, 29])
    x = np.zeros(30)
    x[: quality.N_STATS], x[ids] = stats, 1 / np.sqrt(3)
    pairs = sum(x[i] * x[j] * (m.factors[i] @ m.factors[j]) for i, j in itertools.combinations(range(30), 2))
    assert m.logit(stats, ids) == pytest.approx(0.3 + x @ m.linear + pairs)


def test_pipeline_stages(spark):
    docs = table(spark, SF, "documents")
    kept = docs
    for name, stage in corpus_pipeline.STAGES:
        before, kept = kept, cut(stage(spark, kept, SF), name)
        if name != "bpe":
            assert kept.columns == docs.columns
        rows = {r.doc_id: r for r in before.collect()}
        got = {r.doc_id: r for r in kept.collect()}
        assert set(got) <= set(rows)
        order = sorted(rows)
        if name == "line_dedup":
            assert [got[i].text for i in order] == brute_lines([rows[i].text for i in order])
        if name == "near_dedup":
            _, label = brute_components([rows[i].text for i in order], 2)
            assert sorted(got) == [i for k, i in enumerate(order) if label[k] == k]
        if name == "decontaminate":
            bad = _duck(f"SELECT doc_id FROM ({decontaminate.SQL}) WHERE contaminated", documents=before, benchmark=table(spark, SF, "benchmark"))
            assert set(rows) - set(got) == {b[0] for b in bad}
        if name == "bpe":
            assert set(got) == set(rows)
    assert corpus_pipeline.run(spark, SF).count() == kept.count()


def test_every_operator_is_registered():
    found = queries.queries()
    assert sorted(int(k[2:].split("_")[0]) for k in found) == list(range(1, 11))
