"""Quality of documents by a generalised additive model with pairwise interactions.

Every feature is cut into bins at quantiles. Boosting goes round the features in turn: a shallow
tree over the bins of one feature is fitted to the present gradient and a part of it is added to
that feature's lookup table. Then the pairs of features whose two-way trees would gain most get
tables of their own in the same way. A score is the sum of one table entry for each feature and
pair, looked up for a whole batch at once, through the logistic function.

Features are counts and rates of the text alone. The model is fitted on the driver from the features
of at most FIT_ROWS labelled documents, taken by digest of their id among those with a label and not
held out; without any it scores 0.5.

Odd rows: a null or empty text has features of zeros and a score like any other; repeated rows are
scored alike; a null id counts as held out; null labels are not learned from.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame

from . import labelled

FIT_ROWS, THRESHOLD = 12_000, 0.3
BINS, ROUNDS, PAIRS, PAIR_ROUNDS, RATE, PENALTY = 32, 60, 8, 30, 0.15, 5.0

_CLASS = np.zeros(0x3000, np.uint8)
#: Characters counted each for itself.
MARKS = "!?.,;:|%#$&*@<>{}[]()=/\\_-\"'"


def _classes() -> np.ndarray:
    """Code point -> 0 other, 1 lower, 2 upper, 3 digit, 4 space, 5 line feed, 6... a mark of its own."""
    if not _CLASS.any():
        for c in range(len(_CLASS)):
            ch = chr(c)
            _CLASS[c] = 5 if ch == "\n" else 4 if ch.isspace() else 3 if ch.isdigit() else 2 if ch.isupper() else 1 if ch.isalpha() else 0
        for n, ch in enumerate(MARKS):
            _CLASS[ord(ch)] = 6 + n
    return _CLASS


NAMES = ["chars", "words", "word_length", "lines", "line_length", "distinct_words", "repeated_neighbours", "distinct_lines", "longest_word", "lower", "upper", "digits", "spaces", "other", "short_words", "capital_words", *[f"mark_{ord(m)}" for m in MARKS]]


def features(text: str) -> list[float]:
    codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    kinds = np.bincount(_classes()[np.minimum(codes, len(_CLASS) - 1)], minlength=6 + len(MARKS))
    n = max(len(codes), 1)
    words = text.split()
    lines = text.split("\n")
    w = max(len(words), 1)
    sizes = np.fromiter(map(len, words), np.int64, len(words))
    same = sum(map(str.__eq__, words, words[1:])) if len(words) > 1 else 0
    return [
        float(np.log1p(len(codes))), float(np.log1p(len(words))), len(codes) / w, float(np.log1p(len(lines))), float(np.log1p(len(codes) / len(lines))),
        len(set(words)) / w, same / w, len(set(lines)) / len(lines), float(np.log1p(sizes.max(initial=0))), kinds[1] / n, kinds[2] / n, kinds[3] / n, kinds[4] / n, kinds[0] / n,
        float((sizes <= 3).sum()) / w, sum(map(str.istitle, words)) / w, *(kinds[6:] / w).tolist(),
    ]


class AdditiveModel:
    """Lookup tables by feature and by pair of features."""

    def __init__(self, bins: int = BINS, rounds: int = ROUNDS, pairs: int = PAIRS, pair_rounds: int = PAIR_ROUNDS, rate: float = RATE, penalty: float = PENALTY) -> None:
        self.bins, self.rounds, self.n_pairs, self.pair_rounds, self.rate, self.penalty = bins, rounds, pairs, pair_rounds, rate, penalty
        self.start, self.edges, self.tables, self.pairs = 0.0, [], [], []

    def binned(self, x: np.ndarray) -> np.ndarray:
        return np.column_stack([np.searchsorted(e, x[:, f], "right") for f, e in enumerate(self.edges)]) if len(self.edges) else np.empty((len(x), 0), np.int64)

    def _shallow(self, g: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, float]:
        """A tree of at most three leaves over ordered bins: its value in each bin, and its gain."""
        value, gain, parts = np.zeros(len(g)), 0.0, [(0, len(g))]
        for _ in range(2):
            best = (0.0, None, 0)
            for lo, hi in parts:
                if hi - lo < 2:
                    continue
                cg, ch = np.cumsum(g[lo:hi]), np.cumsum(h[lo:hi])
                left, right = cg[:-1] ** 2 / (ch[:-1] + self.penalty), (cg[-1] - cg[:-1]) ** 2 / (ch[-1] - ch[:-1] + self.penalty)
                gains = left + right - cg[-1] ** 2 / (ch[-1] + self.penalty)
                k = int(np.argmax(gains))
                if gains[k] > best[0] + 1e-12:
                    best = (float(gains[k]), (lo, hi), lo + k + 1)
            if best[1] is None:
                break
            parts.remove(best[1])
            parts += [(best[1][0], best[2]), (best[2], best[1][1])]
            gain += best[0]
        for lo, hi in parts:
            value[lo:hi] = g[lo:hi].sum() / (h[lo:hi].sum() + self.penalty)
        return value, gain

    def _quarters(self, g: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, float]:
        """A tree over two features: one cut of the first, then one of the second on either side."""
        value, best = np.zeros_like(g), 0.0
        for cut in range(1, g.shape[0]):
            parts, gain = [], 0.0
            for rows in (slice(0, cut), slice(cut, None)):
                cg, ch = np.cumsum(g[rows].sum(axis=0)), np.cumsum(h[rows].sum(axis=0))
                each = cg[:-1] ** 2 / (ch[:-1] + self.penalty) + (cg[-1] - cg[:-1]) ** 2 / (ch[-1] - ch[:-1] + self.penalty)
                k = int(np.argmax(each))
                gain += each[k]
                parts += [(rows, slice(0, k + 1), cg[k] / (ch[k] + self.penalty)), (rows, slice(k + 1, None), (cg[-1] - cg[k]) / (ch[-1] - ch[k] + self.penalty))]
            if gain > best + 1e-12:
                best, value = gain, np.zeros_like(g)
                for r, c, v in parts:
                    value[r, c] = v
        return value, best

    def fit(self, x: np.ndarray, y: np.ndarray) -> AdditiveModel:
        if not len(y) or y.min() == y.max():
            self.start = 0.0 if not len(y) else float(np.log((y.sum() + 1) / (len(y) - y.sum() + 1)))
            return self
        p = y.mean()
        self.start = float(np.log(p / (1 - p)))
        self.edges = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, self.bins + 1)[1:-1])) for f in range(x.shape[1])]
        b = self.binned(x)
        self.tables = [np.zeros(len(e) + 1) for e in self.edges]
        f = np.full(len(y), self.start)
        for _ in range(self.rounds):
            for k, t in enumerate(self.tables):
                p = 1 / (1 + np.exp(-f))
                step = self.rate * self._shallow(np.bincount(b[:, k], y - p, len(t)), np.bincount(b[:, k], p * (1 - p), len(t)))[0]
                t += step
                f += step[b[:, k]]
        # Pairs are looked for and kept on coarser bins of at most 8.
        coarse = [np.minimum(np.arange(len(t)) * 8 // max(len(t), 1), 7) for t in self.tables]
        c = [m[b[:, k]] for k, m in enumerate(coarse)]
        p = 1 / (1 + np.exp(-f))
        gains = []
        for i in range(len(c)):
            for j in range(i + 1, len(c)):
                flat = c[i] * 8 + c[j]
                gains.append((self._quarters(np.bincount(flat, y - p, 64).reshape(8, 8), np.bincount(flat, p * (1 - p), 64).reshape(8, 8))[1], i, j))
        chosen = sorted(gains, key=lambda s: (-s[0], s[1:]))[: self.n_pairs]
        self.pairs = [(i, j, np.zeros((8, 8))) for _, i, j in chosen]
        for _ in range(self.pair_rounds):
            for i, j, t in self.pairs:
                p = 1 / (1 + np.exp(-f))
                flat = c[i] * 8 + c[j]
                t += self.rate * self._quarters(np.bincount(flat, y - p, 64).reshape(8, 8), np.bincount(flat, p * (1 - p), 64).reshape(8, 8))[0]
                f = self.raw(b)
        return self

    def raw(self, b: np.ndarray) -> np.ndarray:
        out = np.full(len(b), self.start)
        for k, t in enumerate(self.tables):
            out += t[b[:, k]]
        for i, j, t in self.pairs:
            out += t[np.minimum(b[:, i] * 8 // len(self.tables[i]), 7), np.minimum(b[:, j] * 8 // len(self.tables[j]), 7)]
        return out

    def predict(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-self.raw(self.binned(x))))


def fitted(docs: DataFrame, labels: DataFrame, rows: int = FIT_ROWS) -> AdditiveModel:
    x, y, _ = labelled.features_of(labelled.sample(docs, labels, "quality", rows), features)
    return AdditiveModel().fit(x, y)


def quality(docs: DataFrame, model: AdditiveModel, at: float = THRESHOLD, keep: bool = False) -> DataFrame:
    """doc_id, held_out, score (higher: label 1 likelier) and predicted; with ``keep`` all columns of ``docs`` too."""
    return labelled.scored(docs, features, model.predict, at, keep=keep)
