"""Toxicity of documents by gradient-boosted trees over dense features, with isotonic calibration.

Features: how dense words of a lexicon are, and how strong; how near a second person is to them;
capitals; punctuation; words written to hide what they are. The lexicon has a few fixed words and
those that the labelled documents show: words, and beginnings of words, with a high ratio of toxic
documents to others, counted over one half of the sample. The trees learn from the other half, the
calibration from every third of that, which the trees do not see.

The model is fitted on the driver from the features of at most FIT_ROWS labelled documents, taken by
digest of their id among those with a label and not held out; words are counted by Spark and all that
show the ratio are kept, which the bounded sample bounds. Without labelled rows of both kinds the score is 0.

Odd rows: a null or empty text has features of zeros and a score like any other; repeated rows are
scored alike; a null id counts as held out; null labels are not learned from.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import labelled
from .slices import mapped

FIT_ROWS, THRESHOLD, LEAST_DOCS, LEAST_RATIO = 12_000, 0.5, 3, 1.5
ROUNDS, DEPTH, RATE, BINS, PENALTY = 60, 3, 0.2, 32, 1.0
#: Common words of abuse in the four languages, to start from.
SEEDS = frozenset("idiot stupid moron loser scum trash pathetic worthless disgusting clown dumb fool jerk idioten dumm dummkopf arschloch trottel connard salaud crétin imbécile abruti tonto estúpido imbécil basura".split())
#: Words of the second person in the four languages.
YOU = frozenset("you your yours yourself du dich dir dein deine ihr euch sie ihnen tu te toi ton ta tes vous votre vos tú ti usted ustedes vosotros vuestro".split())
EDGES = re.compile(r"^\W+|\W+$")
HIDDEN = re.compile(r"[^\W\d_]+[\d$@*#!]+[^\W\d_]+")
SWAPPED = str.maketrans("013457$@!", "oieastsai")
NEAR, STEMS = 3, (4, 5)
UNKNOWN = (0.0, False)


def words_of(text: str) -> list[str]:
    return [EDGES.sub("", w) for w in text.lower().split()]


def terms_of(words: list[str]) -> set[str]:
    """Words, and beginnings of words marked with a caret."""
    kinds = set(words)
    kinds.discard("")
    return kinds | {"^" + w[:n] for w in kinds for n in STEMS if len(w) > n}


def lexicon(rows: DataFrame) -> dict[str, float]:
    """term -> log ratio, from documents with y: counted over distinct terms of each document."""

    def exploded(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            for text, y in zip(pdf["text"].tolist(), pdf["y"].tolist(), strict=True):
                found = list(terms_of(words_of(text or "")))
                yield pd.DataFrame({"term": found, "y": np.full(len(found), y, np.int32)})

    n = rows.agg(F.count(F.lit(1)), F.coalesce(F.sum("y"), F.lit(0))).first()
    if not n[1] or n[0] == n[1]:
        return dict.fromkeys(SEEDS, 3.0)
    counted = mapped(rows.select("text", "y"), exploded, "term string, y int").groupBy("term").agg(F.sum("y").alias("a"), F.sum(1 - F.col("y")).alias("b"))
    ratio = F.log((F.col("a") + 0.5) / (n[1] + 1.0)) - F.log((F.col("b") + 0.5) / (n[0] - n[1] + 1.0))
    strong = counted.filter((F.col("a") >= LEAST_DOCS) & (ratio >= LEAST_RATIO)).select("term", ratio.alias("r")).collect()
    return dict.fromkeys(SEEDS, 3.0) | {x["term"]: float(x["r"]) for x in strong}


NAMES = ["words", "hits", "hit_rate", "weight", "weight_rate", "strongest", "kinds", "near_you", "you_rate", "stem_rate", "upper", "shouted", "exclaimed", "asked", "hidden", "hidden_hits", "punctuation"]


class Features:
    def __init__(self, found: dict[str, float]) -> None:
        self.whole = {t: w for t, w in found.items() if not t.startswith("^")}
        self.stems = {t[1:]: w for t, w in found.items() if t.startswith("^")}
        self.known: dict[str, tuple[float, bool]] = {}

    def weigh(self, word: str) -> tuple[float, bool]:
        """A word's weight in the lexicon, and whether only a beginning of it is there."""
        got = self.known.get(word)
        if got is None:
            w = self.whole.get(word, 0.0)
            stem = 0.0 if w else max((self.stems.get(word[:n], 0.0) for n in STEMS if len(word) > n), default=0.0)
            got = (w or stem, not w) if w or stem else UNKNOWN
            if len(self.known) > 100_000:
                self.known.clear()
            self.known[word] = got
        return got

    def __call__(self, text: str) -> list[float]:
        raw = text.split()
        words = words_of(text)
        n = max(len(words), 1)
        weights = [self.weigh(w) for w in words]
        hits = [k for k, (w, _) in enumerate(weights) if w > 0]
        you = [k for k, w in enumerate(words) if w in YOU]
        close = 0
        if hits and you:
            at = np.searchsorted(you, hits)
            y = np.array(you)
            near = np.minimum(np.abs(y[np.minimum(at, len(y) - 1)] - hits), np.abs(y[np.maximum(at - 1, 0)] - hits))
            close = int((near <= NEAR).sum())
        hidden = HIDDEN.findall(text) if any(c in text for c in "013457$@*#!") else []
        opened = sum(self.weigh(h.lower().translate(SWAPPED))[0] > 0 for h in hidden)
        total = sum(weights[k][0] for k in hits)
        letters = max(len(text), 1)
        return [
            float(np.log1p(len(words))), float(len(hits)), len(hits) / n, total, total / n, max((weights[k][0] for k in hits), default=0.0), float(len({words[k] for k in hits})), close / n, len(you) / n,
            sum(weights[k][1] for k in hits) / n, sum(map(str.isupper, raw)) / n, sum(len(w) > 3 and w.isupper() for w in raw) / n, text.count("!") / n, text.count("?") / n, len(hidden) / n, float(opened),
            sum(map(text.count, ".,;:!?*#$%&|")) / letters,
        ]


class BoostedTrees:
    """Regression trees on binned features, each fitted to the gradient of the logistic loss."""

    def __init__(self, rounds: int = ROUNDS, depth: int = DEPTH, rate: float = RATE, bins: int = BINS, penalty: float = PENALTY) -> None:
        self.rounds, self.depth, self.rate, self.bins, self.penalty = rounds, depth, rate, bins, penalty
        self.start, self.edges, self.trees = -30.0, [], []

    def binned(self, x: np.ndarray) -> np.ndarray:
        return np.column_stack([np.searchsorted(e, x[:, f], "right") for f, e in enumerate(self.edges)])

    def _tree(self, b: np.ndarray, g: np.ndarray, h: np.ndarray) -> list[tuple]:
        """Levels of a complete tree: (feature, cut) for each inner node, then the leaves' values."""
        node, levels = np.zeros(len(g), np.int64), []
        for depth in range(self.depth):
            n = 1 << depth
            best = [(0.0, 0, self.bins + 1)] * n
            for f in range(b.shape[1]):
                width = len(self.edges[f]) + 1
                flat = node * width + b[:, f]
                cg = np.bincount(flat, g, n * width).reshape(n, width).cumsum(axis=1)
                ch = np.bincount(flat, h, n * width).reshape(n, width).cumsum(axis=1)
                if width < 2:
                    continue
                left = cg[:, :-1] ** 2 / (ch[:, :-1] + self.penalty)
                right = (cg[:, -1:] - cg[:, :-1]) ** 2 / (ch[:, -1:] - ch[:, :-1] + self.penalty)
                gain = left + right - cg[:, -1:] ** 2 / (ch[:, -1:] + self.penalty)
                for k in range(n):
                    at = int(np.argmax(gain[k]))
                    if gain[k, at] > best[k][0] + 1e-12:
                        best[k] = (float(gain[k, at]), f, at)
            levels.append((np.array([x[1] for x in best]), np.array([x[2] for x in best])))
            node = self._down(b, node, levels[-1])
        n = 1 << self.depth
        leaves = np.bincount(node, g, n) / (np.bincount(node, h, n) + self.penalty)
        return [*levels, leaves * self.rate]

    @staticmethod
    def _down(b: np.ndarray, node: np.ndarray, level: tuple) -> np.ndarray:
        feature, cut = level
        return node * 2 + (b[np.arange(len(b)), feature[node]] > cut[node])

    def _value(self, b: np.ndarray, tree: list) -> np.ndarray:
        node = np.zeros(len(b), np.int64)
        for level in tree[:-1]:
            node = self._down(b, node, level)
        return tree[-1][node]

    def fit(self, x: np.ndarray, y: np.ndarray) -> BoostedTrees:
        if not len(y) or y.min() == y.max():
            return self
        p = y.mean()
        self.start = float(np.log(p / (1 - p)))
        self.edges = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, self.bins + 1)[1:-1])) for f in range(x.shape[1])]
        for k, e in enumerate(self.edges):  # rare features: zero against the rest, and quantiles of the rest
            rest = x[x[:, k] > 0, k]
            if len(rest):
                self.edges[k] = np.unique(np.concatenate([e, [np.nextafter(0.0, 1.0)], np.quantile(rest, np.linspace(0, 1, 9)[:-1])]))
        b = self.binned(x)
        f = np.full(len(y), self.start)
        for _ in range(self.rounds):
            p = 1 / (1 + np.exp(-f))
            self.trees.append(self._tree(b, y - p, p * (1 - p)))
            f += self._value(b, self.trees[-1])
        return self

    def raw(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.start)
        if self.trees:
            b = self.binned(x)
            for t in self.trees:
                out += self._value(b, t)
        return out


class Isotonic:
    """The rising step function nearest to the labels, by pooling neighbours that fall; linear between steps."""

    def __init__(self) -> None:
        self.x = self.y = None

    def fit(self, x: np.ndarray, y: np.ndarray) -> Isotonic:
        pools: list[list[float]] = []
        for v, label in sorted(zip(x.tolist(), y.tolist(), strict=True)):
            pools.append([label, 1.0, v, v])
            while len(pools) > 1 and pools[-2][0] * pools[-1][1] >= pools[-1][0] * pools[-2][1]:
                top = pools.pop()
                pools[-1] = [pools[-1][0] + top[0], pools[-1][1] + top[1], pools[-1][2], top[3]]
        if pools:
            self.x = np.array([e for p in pools for e in (p[2], p[3])])
            self.y = np.array([p[0] / p[1] for p in pools for _ in (0, 1)])
        return self

    def __call__(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-x)) if self.x is None else np.interp(x, self.x, self.y)


class Model:
    def __init__(self, features: Features, trees: BoostedTrees, calibration: Isotonic) -> None:
        self.features, self.trees, self.calibration = features, trees, calibration

    def predict(self, x: np.ndarray) -> np.ndarray:
        return np.clip(self.calibration(self.trees.raw(x)), 0.0, 1.0)


def fitted(docs: DataFrame, labels: DataFrame, rows: int = FIT_ROWS) -> Model:
    known = labelled.sample(docs, labels, "toxic", rows)
    found = Features(lexicon(known.filter("turn = 0")))
    x, y, _ = labelled.features_of(known.filter("turn = 1"), found)
    third = np.arange(len(y)) % 3 == 0
    trees = BoostedTrees().fit(x[~third], y[~third])
    calibration = Isotonic()
    if trees.trees and len(y[third]) >= 50 and y[third].min() < y[third].max():
        calibration.fit(trees.raw(x[third]), y[third])
    return Model(found, trees, calibration)


def toxicity(docs: DataFrame, model: Model, at: float = THRESHOLD, keep: bool = False) -> DataFrame:
    """doc_id, held_out, score (higher: toxic likelier) and predicted; with ``keep`` all columns of ``docs`` too."""
    return labelled.scored(docs, model.features, model.predict, at, keep=keep)
