"""Toxicity score from subword-bag embeddings.

A word is the bag of its own hash bucket and of its character n-grams, so an unseen spelling shares most of
its vectors with the spellings seen in training. A window of words is the average of its subword vectors;
a linear softmax over {clean, toxic} reads that average. Embeddings and softmax are trained jointly in
numpy on the driver, over a bounded sample of labelled rows (at most ``per_class`` clean and toxic ones).

A long document would drown two insults in a plain average of all of it, so the average is taken over
windows of ``window`` words (half overlapping, whole text covered) and the most toxic window gives the
document's score; in training the same window carries the gradient.

Because averaging and softmax are linear, scoring keeps one number per distinct word: its summed logit
difference over its subwords. Scoring is one narrow pass, one dictionary look-up per word.

Defined cases: null or empty text is an average of nothing and gets the bias alone; repeated rows get equal
scores; extra columns are ignored; an empty label table gives an untrained model (all scores 0.5).
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from narrowreal.llm.common import training_rows

_WORD = re.compile(r"\w+", re.UNICODE)


@dataclass
class SubwordModel:
    """Trained weights folded to one logit difference per bucket."""

    weight: np.ndarray
    bias: float
    window: int
    n_min: int = 3
    n_max: int = 5


def subword_buckets(word: str, buckets: int, n_min: int, n_max: int) -> list[int]:
    """Hash buckets of the marked word and of its character n-grams."""
    marked = f"<{word}>"
    size = len(marked)
    grams = dict.fromkeys([marked, *[marked[i : i + n] for n in range(n_min, n_max + 1) for i in range(size - n + 1)]])
    digest = xxhash.xxh32_intdigest
    return [digest(g.encode("utf-8", "surrogatepass")) % buckets for g in grams]


def _windows(n: int, width: int) -> list[tuple[int, int]]:
    step = max(1, width // 2)
    return [(0, n)] if n <= width else [(i, min(n, i + width)) for i in range(0, n - width + step, step)]


def fit(
    rows: list[tuple[str, int]], buckets: int = 1 << 20, dim: int = 6, window: int = 4, epochs: int = 4, rate: float = 0.4, start: float = 1.0, n_min: int = 3, n_max: int = 6, seed: int = 7
) -> SubwordModel:
    """Train embeddings and softmax jointly with Adagrad on (text, label) rows."""
    rng = np.random.default_rng(seed)
    emb = rng.uniform(-1 / dim, 1 / dim, (buckets, dim)).astype(np.float32)
    soft = rng.uniform(-0.5, 0.5, (2, dim)).astype(np.float32)
    bias = np.zeros(2, np.float32)
    g_emb, g_soft, g_bias = np.full(buckets, 1e-6, np.float32), 1e-6, 1e-6
    places: dict[str, int] = {}
    lists: list[np.ndarray] = []
    documents = []  # word numbers; subwords are kept once a word
    for text, y in rows:
        words = _WORD.findall(text.lower())
        for w in words:
            if w not in places:
                places[w] = len(lists)
                lists.append(np.array(subword_buckets(w, buckets, n_min, n_max), np.int32))
        if words:
            documents.append((np.array([places[w] for w in words], np.int32), y))
    sizes = np.array([len(x) for x in lists] or [0], np.int64)
    flat, offset = np.concatenate(lists) if lists else np.zeros(0, np.int32), np.concatenate([[0], np.cumsum(sizes)])

    def subwords(words: np.ndarray) -> np.ndarray:
        n = sizes[words]
        return flat[np.repeat(offset[words] - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum())]

    # start from what single subwords tell: shrunken log-odds of their documents in one dimension, read by the softmax
    seen, totals = np.zeros((2, buckets), np.float32), np.ones(2)
    for words, y in documents:
        seen[y, np.unique(subwords(np.unique(words)))] += 1
        totals[y] += 1
    odds = np.log((seen[1] + 0.5) / totals[1]) - np.log((seen[0] + 0.5) / totals[0])
    both = seen.sum(0)
    emb[:, 0] = start * odds * both / (both + 3)
    soft[:, 0] = -0.5, 0.5
    del seen, odds, both
    for epoch in range(epochs):
        step = rate * (1 - epoch / epochs) + 0.02
        for k in rng.permutation(len(documents)):
            words, y = documents[k]
            own, back_to = np.unique(words, return_inverse=True)
            n = sizes[own]
            score = np.add.reduceat(emb[subwords(own)] @ (soft[1] - soft[0]), np.concatenate([[0], np.cumsum(n)[:-1]])).astype(np.float64)
            total, count = (np.concatenate([[0.0], np.cumsum(x[back_to])]) for x in (score, n))
            spans = np.array(_windows(len(words), window))
            best = int(np.argmax((total[spans[:, 1]] - total[spans[:, 0]]) / (count[spans[:, 1]] - count[spans[:, 0]])))
            own = subwords(words[spans[best, 0] : spans[best, 1]])
            mean = emb[own].mean(0)
            logit = soft @ mean + bias
            p = np.exp(logit - logit.max())
            p /= p.sum()
            p[y] -= 1
            back = p @ soft
            g_soft += float((p * p).sum() * (mean * mean).sum())
            g_bias += float((p * p).sum())
            soft -= step / np.sqrt(g_soft) * np.outer(p, mean)
            bias -= step / np.sqrt(g_bias) * p
            uniq, n = np.unique(own, return_counts=True)
            share = (n / len(own)).astype(np.float32)
            g_emb[uniq] += share * share * float((back * back).mean())
            emb[uniq] -= (step * share / np.sqrt(g_emb[uniq]))[:, None] * back
    return SubwordModel((emb @ (soft[1] - soft[0])).astype(np.float32), float(bias[1] - bias[0]), window, n_min, n_max)


class Scorer:
    """Scores texts with a bounded memory of word sums."""

    def __init__(self, model: SubwordModel, keep: int = 400_000):
        self.model, self.keep = model, keep
        self._forget()

    def _forget(self) -> None:
        self.known: dict[str, int] = {}
        self.sums = np.zeros((2, 4096))

    def _add(self, words: set[str]) -> None:
        m = self.model
        if len(self.known) + len(words) > self.keep:
            self._forget()
        for word in words:
            if word not in self.known:
                ids = subword_buckets(word, len(m.weight), m.n_min, m.n_max)
                k = self.known[word] = len(self.known)
                if k >= self.sums.shape[1]:
                    self.sums = np.concatenate([self.sums, np.zeros_like(self.sums)], axis=1)
                self.sums[:, k] = m.weight[ids].sum(), len(ids)

    def __call__(self, text: str | None) -> float:
        words = _WORD.findall((text or "").lower())
        best = 0.0
        if words:
            at = [self.known.get(w, -1) for w in words]
            if -1 in at:
                self._add(set(words))
                at = [self.known[w] for w in words]
            sums = np.zeros((2, len(words) + 1))
            np.cumsum(self.sums[:, at], axis=1, out=sums[:, 1:])
            spans = np.array(_windows(len(words), self.model.window))
            over = sums[:, spans[:, 1]] - sums[:, spans[:, 0]]
            best = float((over[0] / over[1]).max())
        return float(1 / (1 + np.exp(-np.clip(best + self.model.bias, -60, 60))))


_KEPT: list = []


def _kept(model: SubwordModel) -> Scorer:
    """The scorer of this Python worker: it keeps the words it knows from one task to the next of the same model."""
    if not _KEPT or _KEPT[0].model is not model:
        _KEPT[:] = [Scorer(model)]
    return _KEPT[0]


def train(docs: DataFrame, labels: DataFrame, per_class: tuple[int, int] = (4000, 2000), **options) -> SubwordModel:
    """Fit on at most ``per_class`` labelled rows (clean, toxic), none from the held-out fold."""
    rows = training_rows(docs, labels, "toxic", per_class).toArrow().sort_by("doc_id").to_pylist()
    return fit([(r["text"], r["y"]) for r in rows], **options)


def score(docs: DataFrame, model: SubwordModel) -> DataFrame:
    """(doc_id, score) for every row; only these two columns are read."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        scorer = _kept(shared.value)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array([scorer(t.as_py()) for t in b.column("text")], pa.float64())], ["doc_id", "score"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, score double")
