"""BPE, token store and WARC archives against the library and plain Python."""

import hashlib
import random
import zlib

import numpy as np
import pytest
from tokenizers import Tokenizer

from narrowreal.llm import bpe, queries, token_store, warc
from narrowreal.llm.common import scratch_path

ODD = [None, "", " \n ", "a<|endoftext|>b <|startoftext|>", "ΣΑΣ J̌ İ 123 don't hahahahaha aaaaaaaa", "x" * 50_000, "漢字かな   é é", "same", "same"]


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_str(queries.tokenizer_text())


def frame(spark, texts):
    return spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, n_tokens string").repartition(3)


def test_bpe_equals_library(spark, sf, library):
    texts = ODD + [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    got = {r.doc_id: r for r in bpe.round_trip(frame(spark, texts), bpe.Vocabulary(queries.tokenizer_text()), ["doc_id"]).collect()}
    for i, t in enumerate(texts):
        ids = library.encode(t or "", add_special_tokens=False).ids
        assert got[i].n_tokens == len(ids)
        assert got[i].ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert got[i].decoded_sha256 == hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest()


def test_bpe_every_code_point(library):
    encoder = bpe.Encoder(bpe.Vocabulary(queries.tokenizer_text()))
    texts = ["".join(f"aB{chr(c)}Cd " for c in range(k, k + 64) if not 0xD800 <= c < 0xE000) for k in range(1, 0x20000, 64)]
    for t, got in zip(texts, encoder.batch(texts)):
        assert np.frombuffer(got, "<u4").tolist() == library.encode(t, add_special_tokens=False).ids


def test_merge_order_with_early_ranks():
    """A product that joins a pair of lower rank gives that rank its turn first, as merging word by word does."""
    merges = [("b", "c"), ("ab", "a"), ("a", "b"), ("c</w>", "x"), ("a", "a")]
    spec_vocab = {}
    for s in [*bpe.byte_symbols(), *(c + "</w>" for c in bpe.byte_symbols()), *(a + b for a, b in merges)]:
        spec_vocab.setdefault(s, len(spec_vocab))
    v = object.__new__(bpe.Vocabulary)
    v.size = len(spec_vocab)
    symbols = bpe.byte_symbols()
    v.inner = np.array([spec_vocab[c] for c in symbols])
    v.last = np.array([spec_vocab[c + "</w>"] for c in symbols])
    pairs = np.array([(spec_vocab[a], spec_vocab[b], spec_vocab[a + b]) for a, b in merges])
    keys = pairs[:, 0] * v.size + pairs[:, 1]
    v.key_ranks = np.argsort(keys)
    v.keys = keys[v.key_ranks]
    v.left, v.right, v.product = pairs.T
    v.early = frozenset({2})
    ranks = {(a, b): (r, c) for r, (a, b, c) in enumerate(pairs.tolist())}

    def plain(word):
        ids = [*v.inner[list(word[:-1])].tolist(), int(v.last[word[-1]])]
        while hits := [(ranks[p][0], i) for i, p in enumerate(zip(ids, ids[1:])) if p in ranks]:
            _, i = min(hits)
            ids[i : i + 2] = [ranks[ids[i], ids[i + 1]][1]]
        return ids

    rng = random.Random(3)
    words = [bytes(rng.choice(b"abc") for _ in range(rng.randint(1, 12))) for _ in range(500)]
    assert [x.tolist() for x in bpe.merge_words(words, v)] == [plain(w) for w in words]


def test_token_store_round_trip(spark, library):
    rng = random.Random(5)
    shared = " ".join(rng.choice(["alpha", "beta", "gamma", "delta"]) + str(rng.randint(0, 99)) for _ in range(900))
    texts = ODD + [shared + f" tail {i}" for i in range(20)] + ["head " + shared]
    docs = frame(spark, texts)
    folder = scratch_path(spark, "store-test")
    token_store.write(docs, folder, queries.tokenizer_text())
    ids = [library.encode(t or "", add_special_tokens=False).ids + [2] for t in texts]
    starts = np.cumsum([0, *map(len, ids)])
    got = {r.doc_id: r for r in token_store.read_digests(spark, folder).collect()}
    assert len(got) == len(texts)
    for i, x in enumerate(ids):
        assert (got[i].start, got[i].n_tokens, got[i].ids_crc32) == (starts[i], len(x), zlib.crc32(np.array(x, "<u4").tobytes()))
    assert {r.doc_id: r.ids for r in token_store.restore(spark, folder).collect()} == dict(enumerate(ids))
    stored = token_store.chunks(spark, folder)
    assert stored.count() == stored.select("digest").distinct().count()
    assert sum(r.n for r in stored.collect()) < 0.5 * sum(map(len, ids))  # the shared passage is stored about once
    folder = scratch_path(spark, "store-empty")
    token_store.write(docs.where("false"), folder, queries.tokenizer_text())
    assert token_store.read_digests(spark, folder).count() == 0


def test_warc_round_trip(spark, sf):
    rows = [(r.page_id, r.url, r.html) for r in spark.read.parquet(f"{sf}/pages.parquet").collect()]
    big = "<p>" + "é" * 60 + "</p>"
    rows += [(9001, None, None), (9002, "http://x.org/", ""), (9005, "http://x.org/b", big), (9003, "http://x.org/a#f", big), (9004, "https://www.x.org/a", "short"), (9006, "http://x.org/a", "short"), *((9100 + i, u, big) for i, u in enumerate(["http://x:abc/", "http://[bad/", "http://x:99999/a"]))]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(5)
    folder = scratch_path(spark, "warc-test")
    files = warc.write(pages, folder).collect()
    assert sum(f.records for f in files) == len(rows)
    index = warc.capture_index(spark, folder, rows_a_range=3, fan=2)
    got = {r.page_id: r for r in warc.read_indexed(folder, index).collect()}
    again = {r.page_id: r for r in warc.read(spark, folder, spark.createDataFrame(files)).collect()}
    first = {}
    for p, _, h in sorted(rows, key=lambda r: r[0]):
        data = (h or "").encode()
        old = first.setdefault(data, p) if len(data) >= 100 else p
        want = (len(data), hashlib.sha256(data).hexdigest(), "response" if old == p else "revisit", None if old == p else old)
        for g in (got, again):
            assert (g[p].payload_bytes, g[p].payload_digest, g[p].record_type, g[p].refers_to) == want
    ordered = [(r.url_key, r.stamp) for r in sorted(index.collect(), key=lambda r: r.bucket)]
    assert ordered == sorted(ordered) and len(ordered) == len(rows)
    empty = scratch_path(spark, "warc-empty")
    assert warc.write(pages.where("false"), empty).count() == 0
    assert warc.read_indexed(empty, warc.capture_index(spark, empty)).count() == 0


def test_loser_tree():
    rng = random.Random(1)
    for k in (0, 1, 2, 3, 7):
        runs = [sorted(rng.randint(0, 30) for _ in range(rng.randint(0, 20))) for _ in range(k)]
        assert list(warc.LoserTree([iter(r) for r in runs], key=lambda x: x)) == sorted(x for r in runs for x in r)
