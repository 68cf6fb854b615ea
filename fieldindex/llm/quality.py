"""Text quality by a generalised additive model with pairwise interactions.

A text becomes a few measures of its bytes, words and lines; each is cut into quantile bins. Boosting
goes round the features again and again, each time adding a shallow tree over the bins of one feature
alone, so that the sum of a feature's trees is a lookup table; the pairs with the largest remaining gain
then get tables of two features the same way. A score is the logistic of the tables' entries, added up.

Learns from at most MOST labelled documents of each class; scores all. Defined results: a null or empty
text has measures of zero and is scored like any other; with no labels of a class the score is the other
class's share; repeated documents score alike, so there are no ties; texts of any length are read whole; other columns
are not read, whatever their names; an empty table gives no rows.
"""

from __future__ import annotations

from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._labelled import labelled_sample, remainder
from ._shared import byte_texts, discard, table, text_slices
from .toxicity import _kept

MOST = {0: 6000, 1: 12000}
BINS, PAIR_BINS, PAIRS, ROUNDS, PAIR_ROUNDS, RATE = 32, 8, 6, 150, 60, 0.1
THRESHOLD = 0.3
FEATURES = ["bytes", "words", "word_length", "distinct", "top_share", "repeats", "upper", "digits", "bars", "bangs", "signs", "stops", "wide", "lines", "line_repeats", "longest_word"]
_SIGNS = np.frombuffer(b"#$%&*+<=>@\\^_`{}~", np.uint8)


def measures(text: bytes) -> list[float]:
    n = len(text)
    if not n:
        return [0.0] * len(FEATURES)
    hist = np.bincount(np.frombuffer(text, np.uint8), minlength=256)
    words = text.lower().split()
    m = max(1, len(words))
    distinct = set(words)
    lines = text.split(b"\n")
    repeats = sum(map(eq, words, words[1:]))
    sampled = max(map(len, distinct), default=0)
    # words that stand next to or two after themselves show loops; the largest share shows word lists
    share = sum(map(eq, words, words[2:]))
    return [
        np.log1p(n), np.log1p(len(words)), sum(map(len, words)) / m, len(distinct) / m, share / m, repeats / m, hist[65:91].sum() / n, hist[48:58].sum() / n,
        hist[124] / m, hist[33] / m, hist[_SIGNS].sum() / m, (hist[44] + hist[46]) / m, hist[192:].sum() / n, np.log1p(len(lines)), 1 - len(set(lines)) / len(lines), float(sampled),
    ]


class AdditiveModel:
    """bias + a table for each feature + a table for each chosen pair."""

    def __init__(self):
        self.edges: list[np.ndarray] = []
        self.tables: list[np.ndarray] = []
        self.pairs: list[tuple[int, int]] = []
        self.pair_edges: list[np.ndarray] = []
        self.pair_tables: list[np.ndarray] = []
        self.bias = 0.0

    @staticmethod
    def bins(x: np.ndarray, edges: list[np.ndarray]) -> np.ndarray:
        return np.column_stack([np.searchsorted(e, x[:, j], side="right") for j, e in enumerate(edges)]) if len(x) else np.zeros((0, len(edges)), np.int64)

    def fit(self, x: np.ndarray, y: np.ndarray, weight: np.ndarray | None = None) -> AdditiveModel:
        n = np.ones(len(y)) if weight is None else weight
        share = float(np.clip(np.average(y, weights=n) if len(y) else 0.5, 1e-6, 1 - 1e-6))
        self.bias = float(np.log(share / (1 - share)))
        if len(set(y.tolist())) < 2:
            return self
        cut = lambda k: [np.unique(np.quantile(x[:, j], np.linspace(0, 1, k + 1)[1:-1])) for j in range(x.shape[1])]
        self.edges, self.pair_edges = cut(BINS), cut(PAIR_BINS)
        b, p = self.bins(x, self.edges), self.bins(x, self.pair_edges)
        self.tables = [np.zeros(len(e) + 1) for e in self.edges]
        f = np.full(len(y), self.bias)
        for _ in range(ROUNDS):
            for j, t in enumerate(self.tables):
                step = RATE * _tree(*_sums(b[:, j], len(t), f, y, n))
                t += step
                f += step[b[:, j]]
        gains = []
        for i in range(x.shape[1]):
            for j in range(i):
                shape = (len(self.pair_edges[i]) + 1, len(self.pair_edges[j]) + 1)
                g, h = _sums(p[:, i] * shape[1] + p[:, j], shape[0] * shape[1], f, y, n)
                gains.append((-_best_cross(g.reshape(shape), h.reshape(shape))[0], i, j))
        self.pairs = [(i, j) for _, i, j in sorted(gains)[:PAIRS]]
        shapes = [(len(self.pair_edges[i]) + 1, len(self.pair_edges[j]) + 1) for i, j in self.pairs]
        self.pair_tables = [np.zeros(s) for s in shapes]
        for _ in range(PAIR_ROUNDS):
            for (i, j), s, t in zip(self.pairs, shapes, self.pair_tables, strict=True):
                g, h = _sums(p[:, i] * s[1] + p[:, j], s[0] * s[1], f, y, n)
                step = RATE * _best_cross(g.reshape(s), h.reshape(s))[1]
                t += step
                f += step[p[:, i], p[:, j]]
        return self

    def margins(self, x: np.ndarray) -> np.ndarray:
        f = np.full(len(x), self.bias)
        if self.tables and len(x):
            b, p = self.bins(x, self.edges), self.bins(x, self.pair_edges)
            for j, t in enumerate(self.tables):
                f += t[b[:, j]]
            for (i, j), t in zip(self.pairs, self.pair_tables, strict=True):
                f += t[p[:, i], p[:, j]]
        return f

    def scores(self, texts: list[bytes]) -> np.ndarray:
        x = np.array([measures(t) for t in texts], float).reshape(-1, len(FEATURES))
        return 1 / (1 + np.exp(-np.clip(self.margins(x), -30, 30)))


def _sums(cell: np.ndarray, n: int, f: np.ndarray, y: np.ndarray, weight: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Gradient and curvature of the weighted logistic loss, summed by cell."""
    p = 1 / (1 + np.exp(-f))
    return np.bincount(cell, weight * (y - p), n), np.bincount(cell, weight * p * (1 - p), n)


def _value(g, h):
    return g / (h + 1.0)


def _tree(g: np.ndarray, h: np.ndarray, leaves: int = 4) -> np.ndarray:
    """A tree of a few leaves over ordered bins: the leaf with the best cut is cut next."""
    parts, out = [(0, len(g))], np.zeros(len(g))
    cg, ch = np.concatenate([[0], np.cumsum(g)]), np.concatenate([[0], np.cumsum(h)])
    worth = lambda a, b: (cg[b] - cg[a]) ** 2 / (ch[b] - ch[a] + 1.0)
    while len(parts) < leaves:
        best = (1e-9, None, None)
        for a, b in parts:
            if b - a > 1:
                at = np.arange(a + 1, b)
                gain = worth(a, at) + worth(at, b) - worth(a, b)
                k = int(np.argmax(gain))
                if gain[k] > best[0]:
                    best = (float(gain[k]), (a, b), int(at[k]))
        if best[1] is None:
            break
        parts.remove(best[1])
        parts += [(best[1][0], best[2]), (best[2], best[1][1])]
    for a, b in parts:
        out[a:b] = _value(cg[b] - cg[a], ch[b] - ch[a])
    return out


def _best_cross(g: np.ndarray, h: np.ndarray) -> tuple[float, np.ndarray]:
    """The best cut of a grid into four quadrants: (gain, the quadrants' values)."""
    cg, ch = (np.pad(np.cumsum(np.cumsum(v, 0), 1), ((1, 0), (1, 0))) for v in (g, h))
    if min(g.shape) < 2:
        return 0.0, np.zeros(g.shape)
    a, b = np.arange(1, g.shape[0])[:, None], np.arange(1, g.shape[1])[None, :]
    quads = []
    for c in (cg, ch):
        one, two, three = c[a, b], c[a, -1] - c[a, b], c[-1, b] - c[a, b]
        quads.append([one, two, three, c[-1, -1] - one - two - three])
    gain = sum(q ** 2 / (w + 1.0) for q, w in zip(*quads, strict=True)) - cg[-1, -1] ** 2 / (ch[-1, -1] + 1.0)
    i, j = np.unravel_index(int(np.argmax(gain)), gain.shape)
    v = [_value(q[i, j], w[i, j]) for q, w in zip(*quads, strict=True)]
    out = np.empty(g.shape)
    out[:i + 1, :j + 1], out[:i + 1, j + 1:], out[i + 1:, :j + 1], out[i + 1:, j + 1:] = v
    return float(gain[i, j]), out


def fit_quality(docs: DataFrame, labels: DataFrame, modulus: int = 5, held_out: int = 0, most: dict[int, int] = MOST) -> AdditiveModel:
    sample = labelled_sample(docs, labels, "quality", modulus, held_out, most)

    def run(batches):
        for b in batches:
            x = [measures(t) for t in byte_texts(b.column(0))]
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.list_(pa.float64())), b.column(1), b.column(2), b.column(3)], ["x", "label", "doc_id", "weight"])

    got = sample.select("text", "label", "doc_id", "weight").mapInArrow(run, "x array<double>, label int, doc_id long, weight double").toArrow()
    discard(sample)
    order = np.argsort(got.column(2).to_numpy(), kind="stable")
    x = np.array(got.column(0).to_pylist(), float).reshape(-1, len(FEATURES))[order]
    return AdditiveModel().fit(x, got.column(1).to_numpy()[order].astype(float), got.column(3).to_numpy()[order])


def score_quality(docs: DataFrame, model: AdditiveModel) -> DataFrame:
    """doc_id, score of every document."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for b in batches:
            for i, texts in text_slices(b.column(1)):
                yield pa.RecordBatch.from_arrays([b.column(0).slice(i, len(texts)), pa.array(sent.value.scores(texts))], ["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, score double")


def keep_good(docs: DataFrame, model: AdditiveModel, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of docs, all columns, that score at the threshold or above."""
    return _kept(docs, model.scores, lambda s: s >= threshold, model)


def op6_quality(spark, sf_dir: str) -> DataFrame:
    """Quality score of every document."""
    docs = table(spark, sf_dir, "documents")
    scored = score_quality(docs, fit_quality(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", (remainder(5) == 0).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
