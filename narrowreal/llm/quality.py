"""Quality score from a factorisation machine.

Features are hashed words, structure statistics (shares of upper case, digits, marks, repeats, line shape) and
metadata (length). The machine adds to its linear part the pairwise interactions of all features through
rank-``rank`` vectors, evaluated in linear time: for each rank, half the difference between the square of
the sum and the sum of squares.

Trained with Adagrad in numpy on the driver, over a bounded sample of labelled rows (at most ``per_class`` of each class),
never from the held-out fold; labels, lang, source and doc_id are not inputs.

Defined cases: null or empty text has all statistics 0 and no words; repeated rows get equal scores; extra
columns are ignored; without labels every score is 0.5.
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

_MARK = re.compile(r"[!-/:-@\[-`{-~]")
_UPPER = re.compile(r"[A-ZÀ-ÖØ-Þ]")
_DIGIT = re.compile(r"[0-9]")
#: How many structure and metadata features structure() returns.
N_STATS = 14


def structure(text: str, words: list[str]) -> list[float]:
    """Shares and logarithms that describe the shape of a text, each about 0 to 1."""
    n, w = max(1, len(text)), max(1, len(words))
    lines = text.split("\n")
    distinct = len(set(words))
    again = sum(map(str.__eq__, words, words[1:]))
    ends = sum(x[-1:] in ".,;:" for x in words)
    doubled = sum(len(x) > 2 and x[-1] == x[-2] and not x[-1].isalnum() for x in words)
    alone = sum(not any(map(str.isalnum, x)) for x in words) / w
    upper = len(_UPPER.findall(text))
    return [
        1.0 if text else 0.0,
        upper / n * 2,
        len(_DIGIT.findall(text)) / n * 4,
        len(_MARK.findall(text)) / n * 4,
        distinct / w,
        again / w,
        ends / w,
        doubled / w,
        alone,
        n / w / 20,
        len(set(lines)) / len(lines),
        np.log1p(len(lines)) / 6,
        np.log1p(w) / 10,
        np.log1p(len(text)) / 12,
    ]


@dataclass
class Machine:
    """Bias, linear weights and interaction vectors; statistics come first, then word buckets."""

    bias: float
    linear: np.ndarray
    factors: np.ndarray

    def logit(self, stats: np.ndarray, buckets: np.ndarray) -> float:
        """Linear time in the number of features, by the sum-of-squares identity."""
        v, k = self.factors, len(stats)
        x = 1 / np.sqrt(max(1, len(buckets)))
        lin = stats @ self.linear[:k] + x * self.linear[buckets].sum()
        vs, vw = stats[:, None] * v[:k], v[buckets]
        both = vs.sum(0) + x * vw.sum(0)
        return float(self.bias + lin + 0.5 * ((both * both).sum() - (vs * vs).sum() - x * x * (vw * vw).sum()))


class Features:
    """Statistics and the distinct word buckets of a text, with a bounded memory of word hashes."""

    def __init__(self, buckets: int, keep: int = 400_000):
        self.buckets, self.keep, self.known = buckets, keep, {}

    def _word(self, word: str) -> int:
        if len(self.known) >= self.keep:
            self.known.clear()
        got = self.known[word] = N_STATS + xxhash.xxh32_intdigest(word.encode("utf-8", "surrogatepass")) % self.buckets
        return got

    def __call__(self, text: str | None) -> tuple[np.ndarray, np.ndarray]:
        text = text or ""
        words = text.split()
        known, add = self.known, self._word
        ids = {known.get(w) or add(w) for w in set(words)}
        return np.array(structure(text, words), np.float64), np.fromiter(ids, np.int64, len(ids))


def fit(data: list[tuple[np.ndarray, np.ndarray, int]], buckets: int = 1 << 15, rank: int = 4, epochs: int = 8, rate: float = 0.15, l2: float = 1e-5, seed: int = 11) -> Machine:
    """Train on (statistics, word buckets, label) rows."""
    rng = np.random.default_rng(seed)
    size = N_STATS + buckets
    m = Machine(0.0, np.zeros(size), rng.normal(0, 0.02, (size, rank)))
    gb, gl, gv = 1e-3, np.full(size, 1e-3), np.full((size, rank), 1e-3)
    base = np.arange(N_STATS)
    for _ in range(epochs):
        for k in rng.permutation(len(data)):
            stats, ids, y = data[k]
            at = np.concatenate([base, ids])
            x = np.concatenate([stats, np.full(len(ids), 1 / np.sqrt(max(1, len(ids))))])
            v = m.factors[at]
            both = x @ v
            z = m.bias + x @ m.linear[at] + 0.5 * ((both * both).sum() - ((x[:, None] * v) ** 2).sum())
            d = 1 / (1 + np.exp(-np.clip(z, -30, 30))) - y
            gb += d * d
            m.bias -= rate * d / np.sqrt(gb)
            g = d * x + l2 * m.linear[at]
            gl[at] += g * g
            m.linear[at] -= rate * g / np.sqrt(gl[at])
            g = d * (x[:, None] * both - v * (x * x)[:, None]) + l2 * v
            gv[at] += g * g
            m.factors[at] -= 0.3 * rate * g / np.sqrt(gv[at])
    return m


def train(docs: DataFrame, labels: DataFrame, per_class: tuple[int, int] = (2000, 2000), buckets: int = 1 << 15, **options) -> Machine:
    """Fit on at most ``per_class`` labelled rows (label 0, label 1), none from the held-out fold.

    Texts become features where they lie; the driver holds statistics and bucket numbers alone.
    """

    def run(batches):
        make = Features(buckets)
        for b in batches:
            made = [make(t.as_py()) for t in b.column("text")]
            stats, ids = pa.array([s for s, _ in made], pa.list_(pa.float64())), pa.array([i for _, i in made], pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("y"), stats, ids], ["doc_id", "y", "stats", "ids"])

    key = docs.schema["doc_id"].dataType.simpleString()
    rows = training_rows(docs, labels, "quality", per_class).mapInArrow(run, f"doc_id {key}, y int, stats array<double>, ids array<int>").toArrow().sort_by("doc_id")
    data = [(s.values.to_numpy(), i.values.to_numpy().astype(np.int64), y) for s, i, y in zip(rows["stats"], rows["ids"], rows["y"].to_pylist())]
    del rows
    pa.default_memory_pool().release_unused()
    return fit(data, buckets, **options)


def score(docs: DataFrame, machine: Machine) -> DataFrame:
    """``docs`` with a column ``score`` added (an own one of that name is replaced); one narrow pass."""
    shared = docs.sparkSession.sparkContext.broadcast(machine)
    docs = docs.drop("score")

    def run(batches):
        machine = shared.value
        make = Features(len(machine.linear) - N_STATS)
        for b in batches:
            z = np.array([machine.logit(*make(t.as_py())) for t in b.column("text")], np.float64)
            p = 1 / (1 + np.exp(-np.clip(z, -60, 60)))
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(p)], [*b.schema.names, "score"])

    from pyspark.sql.types import DoubleType, StructType

    return docs.mapInArrow(run, StructType([*docs.schema.fields]).add("score", DoubleType()))
