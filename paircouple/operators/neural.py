"""A feed-forward model of the next word from the n-1 before it, and smoothed n-gram frequencies beside it.

Vectors of the words before are laid side by side, pass a hidden layer and give a softmax over the
whole vocabulary, so a target costs as many dot products as there are words: the vocabulary is checked
against PARAMETERS. Parameters are few and are broadcast each round; partitions of the text train from
the same ones, each over all its text in mini-batches, and their parameters are averaged by words seen.
"""

from __future__ import annotations

import dataclasses
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import scratch
from ..functions import numbers
from . import contexts, kernel

#: Parameters that the driver may hold and send.
PARAMETERS = 20_000_000


@dataclasses.dataclass(frozen=True)
class Config:
    n: int = 3
    dim: int = 16
    hidden: int = 32
    rate: float = 0.1
    batch: int = 64
    rounds: int = 6
    #: Words of text that one partition trains on in a round.
    slice_words: int = 200_000
    seed: int = 42


def started(size: int, cfg: Config) -> list[np.ndarray]:
    draw = np.random.default_rng(cfg.seed)
    wide = (cfg.n - 1) * cfg.dim
    return [draw.normal(0, 0.1, (size, cfg.dim)), draw.normal(0, wide**-0.5, (wide, cfg.hidden)), np.zeros(cfg.hidden), draw.normal(0, cfg.hidden**-0.5, (cfg.hidden, size)), np.zeros(size)]


def forward(p: list[np.ndarray], before: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The words before as one vector, the hidden layer, and log probabilities of every word."""
    c, h, b, u, d = p
    x = c[before].reshape(len(before), -1)
    a = np.tanh(x @ h + b)
    s = a @ u + d
    s -= s.max(axis=1, keepdims=True)
    s -= np.log(np.exp(s).sum(axis=1, keepdims=True))
    return x, a, s


def gradients(p: list[np.ndarray], before: np.ndarray, word: np.ndarray) -> tuple[list[np.ndarray], float]:
    """Of the mean loss of a mini-batch, and the summed loss."""
    c, h, _, u, _ = p
    x, a, logp = forward(p, before)
    at = np.arange(len(word))
    loss = -logp[at, word].sum()
    g = np.exp(logp)
    g[at, word] -= 1
    g /= len(word)
    ga = (g @ u.T) * (1 - a**2)
    gx = (ga @ h.T).reshape(-1, c.shape[1])
    gc = np.zeros_like(c)
    np.add.at(gc, before.ravel(), gx)
    return [gc, x.T @ ga, ga.sum(axis=0), a.T @ g, g.sum(axis=0)], float(loss)


class Trainer:
    """Parameters in single precision that take steps: what ``gradients`` gives, times a rate, without dense copies of it.

    The outputs and their bias are one matrix, as a last hidden unit of 1 has them. Scores are turned into shares in
    place, and what each row of them is divided by goes into the small matrices beside them.
    """

    def __init__(self, p: list[np.ndarray], batch: int) -> None:
        self.c, self.h, self.b = (np.array(x, np.float32) for x in p[:3])
        self.u = np.ascontiguousarray(np.vstack([p[3], p[4][None]]), np.float32)
        self.scores, self.change, self.ones = np.empty((batch, self.u.shape[1]), np.float32), np.empty_like(self.u), np.ones((self.u.shape[1], 1), np.float32)

    def step(self, before: np.ndarray, word: np.ndarray, rate: float) -> float:
        """A mini-batch of at most ``batch`` words; the summed loss before the step."""
        n, at = len(word), np.arange(len(word))
        x = self.c.take(before, axis=0).reshape(n, -1)
        a = np.ones((n, len(self.u)), np.float32)
        a[:, :-1] = np.tanh(x @ self.h + self.b)
        s = np.matmul(a, self.u, out=self.scores[:n])
        s -= s.max(axis=1, keepdims=True)
        own = s[at, word].astype(np.float64)
        np.exp(s, out=s)
        z = s @ self.ones
        loss = float((np.log(z[:, 0].astype(np.float64)) - own).sum())
        ga = ((s @ self.u[:-1].T) / z - self.u[:-1].T[word]) / n * (1 - a[:, :-1] ** 2)
        self.u -= np.matmul((a * (rate / n / z)).T, s, out=self.change)
        for k, w in enumerate(word.tolist()):
            self.u[:, w] += (rate / n) * a[k]
        gx = (ga @ self.h.T).reshape(-1, self.c.shape[1])
        self.h -= rate * (x.T @ ga)
        self.b -= rate * ga.sum(axis=0)
        kernel.add(self.c, before.ravel(), -rate * gx)
        return loss

    def parameters(self) -> list[np.ndarray]:
        return [x.astype(np.float64) for x in (self.c, self.h, self.b, self.u[:-1], self.u[-1])]


def _grams(lists: list, n: int) -> np.ndarray:
    rows = [np.lib.stride_tricks.sliding_window_view(np.asarray(x, np.int64), n) for x in lists if len(x) >= n]
    return np.concatenate(rows) if rows else np.empty((0, n), np.int64)


def fitted(encoded: DataFrame, size: int, cfg: Config = Config()) -> list[np.ndarray]:
    """Parameters after all rounds; each round takes the next part of every partition's share of the text."""
    now = started(size, cfg)
    if sum(x.size for x in now) > PARAMETERS:
        raise ValueError(f"a vocabulary of {size} words has more than {PARAMETERS} parameters")
    spark = encoded.sparkSession
    words = encoded.agg(F.coalesce(F.sum(F.size("ids")), F.lit(0))).first()[0]
    parts = max(1, -(-words // cfg.slice_words))
    dealt, path = scratch.written(encoded.withColumn("part", F.pmod(numbers.draw("neural", F.col("doc_id")), F.lit(parts)).cast("int")).select("part", "doc_id", "ids").repartitionById(parts, F.col("part")).sortWithinPartitions("doc_id", "ids"), "neural-parts")
    for r in range(cfg.rounds):
        sent = spark.sparkContext.broadcast(now)
        rate = cfg.rate * (1 - r / cfg.rounds)

        def run(batches: Iterator[pd.DataFrame], sent=sent, rate=rate, r=r) -> Iterator[pd.DataFrame]:
            p, seen = Trainer(sent.value, cfg.batch), 0
            order = np.random.default_rng([cfg.seed, r])
            for pdf in batches:
                grams = _grams(pdf["ids"].tolist(), cfg.n)
                grams = grams[order.permutation(len(grams))]
                for lo in range(0, len(grams), cfg.batch):
                    g = grams[lo : lo + cfg.batch]
                    p.step(g[:, :-1], g[:, -1], rate)
                seen += len(grams)
            if seen:
                yield pd.DataFrame({"seen": [seen], "body": [np.concatenate([x.ravel() for x in p.parameters()]).tobytes()]})

        by_part = dealt.repartitionById(parts, F.col("part")).sortWithinPartitions("doc_id", "ids").select("ids").mapInPandas(run, "seen long, body binary")
        total, summed = 0, None
        for row in by_part.toLocalIterator():  # one partition's parameters at a time
            x = np.frombuffer(row["body"], np.float64) * row["seen"]
            total, summed = total + row["seen"], x if summed is None else summed + x
        sent.destroy()
        if summed is None:
            break
        flat, fresh = summed / total, []
        for x in now:
            fresh.append(flat[: x.size].reshape(x.shape).copy())
            flat = flat[x.size :]
        now = fresh
    scratch.dropped(spark, path)
    return now


def perplexity(encoded: DataFrame, params: list[np.ndarray], n: int) -> DataFrame:
    """perplexity and words of a text under the model."""
    sent = encoded.sparkSession.sparkContext.broadcast([x.astype(np.float32) for x in params])

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            grams = _grams(pdf["ids"].tolist(), n)
            lost = 0.0
            for lo in range(0, len(grams), 1024):
                g = grams[lo : lo + 1024]
                lost -= float(forward(sent.value, g[:, :-1])[2][np.arange(len(g)), g[:, -1]].sum())
            yield pd.DataFrame({"lost": [lost], "n": [len(grams)]})

    got = encoded.select("ids").mapInPandas(run, "lost double, n long").agg(F.sum("lost").alias("lost"), F.coalesce(F.sum("n"), F.lit(0)).alias("words"))
    return got.select(F.exp(F.col("lost") / F.col("words")).alias("perplexity"), "words")


def frequency_perplexity(train: DataFrame, held: DataFrame, size: int, n: int) -> DataFrame:
    """perplexity and words under relative frequencies after n-1 words, every word counted once more."""
    grams = contexts.ngrams(train, n)
    history = grams.groupBy(F.slice("gram", 1, n - 1).alias("history")).agg(F.sum("count").alias("all"))
    asked = contexts.ngrams(held, n).withColumnRenamed("count", "times").withColumn("history", F.slice("gram", 1, n - 1))
    p = (F.coalesce("count", F.lit(0)) + 1) / (F.coalesce("all", F.lit(0)) + size)
    met = asked.join(grams, "gram", "left").join(history, "history", "left").select("times", F.log(p).alias("l"))
    return met.agg(F.exp(-F.sum(F.col("l") * F.col("times")) / F.sum("times")).alias("perplexity"), F.coalesce(F.sum("times"), F.lit(0)).alias("words"))


def compared(train: DataFrame, held: DataFrame, vocab: DataFrame, cfg: Config = Config()) -> DataFrame:
    """model, perplexity, words on a text that neither model has seen."""
    size = vocab.count()
    params = fitted(train, size, cfg)
    out = perplexity(held, params, cfg.n).select(F.lit("neural").alias("model"), "perplexity", "words")
    for n in range(2, cfg.n + 1):
        out = out.unionByName(frequency_perplexity(train, held, size, n).select(F.lit(f"{n}-gram frequencies").alias("model"), "perplexity", "words"))
    return out


def word_vectors(params: list[np.ndarray], vocab: DataFrame) -> DataFrame:
    """word, vec."""
    rows = vocab.sparkSession.createDataFrame([(k, [float(y) for y in x]) for k, x in enumerate(params[0])], "word_id long, vec array<double>")
    return vocab.select("word", "word_id").join(rows, "word_id").select("word", "vec")
