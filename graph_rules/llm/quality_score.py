"""Quality classifier: an additive model with pairwise interactions, learned by cyclic boosting.

Each text becomes a few ratios.  Every feature is cut into quantile bins; rounds of boosting visit one
feature at a time and add a shallow tree over its bins to that feature's lookup table.  Then the pairs
that explain most of what is left get two-dimensional tables in the same way.  A score is the sum
of looked-up values, by vectorised additions, through the logistic function.

The model is fitted on the driver on a bounded, seeded sample of ``TRAIN_ROWS`` expected labelled
rows, of which only the counts are collected.

Defined results: null and empty texts get the score of their (zero) counts; very long texts are counted whole; null labels are not learned from;
without labels, or with one class only, the score is the smoothed base rate; repeated rows are scored each, rows that repeat an id learn with each of its labels;
equal gains go to the first cut; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import itertools

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, functions as F

from ..plans.staging import Staged
from .text_stats import COUNTS, text_counts

TRAIN_ROWS, BINS, PAIR_BINS, PAIRS, ROUNDS, PAIR_ROUNDS, RATE = 20_000, 64, 16, 6, 150, 60, 0.1
THRESHOLD = 0.7


def features(counts: pd.DataFrame) -> np.ndarray:
    c = {k: counts[k].to_numpy(float) for k in COUNTS}
    words, chars, lines = np.maximum(c["n_words"], 1), np.maximum(c["word_chars"], 1), np.maximum(c["n_lines"], 1)
    return np.column_stack([
        c["n_symbols"] / chars, c["word_chars"] / words, c["n_repeat_words"] / words, c["n_ends_marked"] / words, c["n_upper"] / chars,
        c["n_dup_lines"] / lines, c["n_digits"] / chars, c["n_punct"] / chars, c["n_distinct_words"] / words, c["n_capital_words"] / words,
        c["n_short_words"] / words, np.log1p(c["n_words"]), np.log1p(c["n_words"] / lines)])


def _leaves(g: np.ndarray, h: np.ndarray, depth: int, least: float = 2.0, ridge: float = 1.0) -> np.ndarray:
    """Newton steps of a tree over ordered bins, from sums of gradients and curvatures."""
    a, b = np.cumsum(g)[:-1], np.cumsum(h)[:-1]
    if depth and len(a):
        gain = a**2 / (b + ridge) + (g.sum() - a) ** 2 / (h.sum() - b + ridge) - g.sum() ** 2 / (h.sum() + ridge)
        gain[(b < least) | (h.sum() - b < least)] = -1
        k = int(gain.argmax())
        if gain[k] > 1e-9:
            return np.concatenate([_leaves(g[: k + 1], h[: k + 1], depth - 1), _leaves(g[k + 1:], h[k + 1:], depth - 1)])
    return np.full(len(g), g.sum() / (h.sum() + ridge))


def _quadrants(g: np.ndarray, h: np.ndarray, least: float = 2.0, ridge: float = 1.0) -> tuple[float, np.ndarray]:
    """Gain and Newton steps of the best cross cut of a grid."""
    G, H = g.cumsum(0).cumsum(1), h.cumsum(0).cumsum(1)
    parts = []
    for s in (G, H):
        q = s[:-1, :-1]
        parts.append((q, s[:-1, -1:] - q, s[-1:, :-1] - q, s[-1, -1] - s[:-1, -1:] - s[-1:, :-1] + q))
    gain = sum(np.where(b > least, a**2 / (b + ridge), 0) for a, b in zip(*parts, strict=True)) - G[-1, -1] ** 2 / (H[-1, -1] + ridge)
    i, j = np.unravel_index(int(gain.argmax()), gain.shape)
    out = np.zeros_like(g)
    for a in (slice(0, i + 1), slice(i + 1, None)):
        for b in (slice(0, j + 1), slice(j + 1, None)):
            if h[a, b].sum() > least:
                out[a, b] = g[a, b].sum() / (h[a, b].sum() + ridge)
    return float(gain[i, j]), out


class AdditiveModel:
    """Lookup tables by feature and by pair of features."""

    def fit(self, x: np.ndarray, y: np.ndarray) -> AdditiveModel:
        n, p = x.shape
        rate = (y.sum() + 1) / (n + 2)
        self.base = float(np.log(rate / (1 - rate)))
        self.edges = [np.unique(np.quantile(x[:, i], np.linspace(0, 1, BINS + 1)[1:-1])) if n else np.zeros(0) for i in range(p)]
        self.coarse = [e[:: max(1, -(-len(e) // (PAIR_BINS - 1)))] for e in self.edges]
        self.tables = [np.zeros(len(e) + 1) for e in self.edges]
        self.pairs: dict[tuple[int, int], np.ndarray] = {}
        if n < 2 or y.min() == y.max():
            return self
        bins = self._bins(x, self.edges)
        f = np.full(n, self.base)
        for _ in range(ROUNDS):
            for i in range(p):
                g, h = self._sums(f, y, bins[i], len(self.tables[i]))
                step = RATE * _leaves(g, h, 2)
                self.tables[i] += step
                f += step[bins[i]]
        coarse = self._bins(x, self.coarse)
        shape = [len(e) + 1 for e in self.coarse]
        cell = {(i, j): coarse[i] * shape[j] + coarse[j] for i, j in itertools.combinations(range(p), 2) if shape[i] > 1 and shape[j] > 1}
        gains = {k: _quadrants(*(s.reshape(shape[k[0]], shape[k[1]]) for s in self._sums(f, y, c, shape[k[0]] * shape[k[1]])))[0] for k, c in cell.items()}
        self.pairs = {k: np.zeros((shape[k[0]], shape[k[1]])) for k in sorted(gains, key=gains.get, reverse=True)[:PAIRS]}
        for _ in range(PAIR_ROUNDS):
            for k, table in self.pairs.items():
                _, step = _quadrants(*(s.reshape(table.shape) for s in self._sums(f, y, cell[k], table.size)))
                table += RATE * step
                f += RATE * step.ravel()[cell[k]]
        return self

    @staticmethod
    def _bins(x: np.ndarray, edges: list[np.ndarray]) -> list[np.ndarray]:
        return [np.searchsorted(e, x[:, i], "left") for i, e in enumerate(edges)]

    @staticmethod
    def _sums(f: np.ndarray, y: np.ndarray, bins: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
        p = 1 / (1 + np.exp(-f))
        return np.bincount(bins, y - p, size), np.bincount(bins, p * (1 - p), size)

    def score(self, x: np.ndarray) -> np.ndarray:
        f = np.full(len(x), self.base)
        for table, b in zip(self.tables, self._bins(x, self.edges), strict=True):
            f += table[b]
        coarse = self._bins(x, self.coarse)
        for (i, j), table in self.pairs.items():
            f += table[coarse[i], coarse[j]]
        return 1 / (1 + np.exp(-f))


def score_quality(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality",
                  label_id: str = "doc_id", train_rows: int = TRAIN_ROWS) -> DataFrame:
    """(doc_id, score) of every row of ``docs``; ``labels`` holds the rows to learn from."""
    counts = Staged(text_counts(docs, id_col, text_col), "quality-counts").df
    known = labels.where(F.col(label_col).isin(0, 1) & F.col(label_id).isNotNull()).select(
        F.col(label_id).alias("doc_id"), F.col(label_col).cast("int").alias("__y"))
    n = known.count()
    chosen = known.where(F.pmod(F.xxhash64(F.lit(3), F.col("doc_id")), F.lit(1_000_000)) < min(1.0, train_rows / max(n, 1)) * 1_000_000)
    sample = counts.join(chosen, "doc_id").orderBy("doc_id", "__y", *COUNTS).toPandas()  # ``train_rows`` expected rows of numbers
    model = AdditiveModel().fit(features(sample), sample["__y"].to_numpy(float))
    shipped = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("double")
    def score(*columns: pd.Series) -> pd.Series:
        return pd.Series(shipped.value.score(features(pd.DataFrame(dict(zip(COUNTS, columns, strict=True))))))

    return counts.select("doc_id", score(*COUNTS).alias("score"))
