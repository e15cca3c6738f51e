"""Line dedup of lines with one or two distinct words, against a brute force without a lower bound on words."""

import re

import corpus_pipeline
from narrowreal.llm import line_dedup
from narrowreal.llm.common import cut, table


def brute(texts):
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


def test_short_lines_go(spark):
    texts = ["les.\nRead more\nno\n\nno", "Les.\nmore read\n\none line stays", "no no no no no\nread less\nRead\n \nread more read more", None, ""]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    got = {r.doc_id: r.text for r in line_dedup.dedup(docs).collect()}
    want = ["les.\nRead more\nno\n", "\none line stays", "read less\nRead\n ", None, ""]
    assert [got[i] for i in range(len(texts))] == want == brute(texts)


def test_line_stage_of_the_pipeline(spark):
    docs = cut(table(spark, "/root/testdata/sf0.001", "documents"), "documents")
    rows = sorted((r.doc_id, r.text) for r in docs.collect())
    got = {r.doc_id: r.text for r in corpus_pipeline.line_stage(spark, docs, "").collect()}
    assert [got[i] for i, _ in rows] == brute([t for _, t in rows])
