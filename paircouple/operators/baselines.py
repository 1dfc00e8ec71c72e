"""Methods named as background: one-hot, latent semantics, topics, PPMI vectors, class trees, typed contexts, graph relations, retrofitting, Spark's own skip-gram, projections."""

from __future__ import annotations

import dataclasses
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import scratch
from ..functions import numbers, text
from . import contexts, corpus, spectral, trainer


def one_hot(vocab: DataFrame) -> DataFrame:
    """word_id, size, at: a vector of ``size`` dimensions that is 1 at ``at``; distinct words have cosine 0."""
    return vocab.join(F.broadcast(vocab.agg(F.count(F.lit(1)).alias("size")))).select("word", "word_id", "size", F.col("word_id").alias("at"))


def _terms(docs: DataFrame, min_df: int):
    """All words of min_df documents or more, and the rows of the term matrix (tf, tfidf)."""
    from pyspark.ml.feature import IDF, CountVectorizer

    words = docs.select("doc_id", text.words(F.col("text")).alias("words"))
    counted = CountVectorizer(inputCol="words", outputCol="tf", minDF=min_df, vocabSize=2**31 - 1).fit(words)
    tf, _ = scratch.written(counted.transform(words).select("doc_id", "tf"), "terms")
    return counted.vocabulary, IDF(inputCol="tf", outputCol="tfidf").fit(tf).transform(tf)


def lsa_vectors(docs: DataFrame, dim: int = 16, min_df: int = 5) -> DataFrame:
    """word, vec: right singular vectors of the weighted document-term matrix, scaled by the singular values.

    Terms are the words of ``min_df`` documents or more; a weight is the count in the document times the log of how rare the word is.
    """
    found = docs.select(F.explode(F.array_distinct(text.words(F.col("text")))).alias("word")).groupBy("word").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= min_df)
    vocab, _ = scratch.written(corpus.dense_ids(found, [F.desc("n"), F.asc("word")], "word_id"), "terms")
    n, size = docs.count(), vocab.count()
    rarity = np.log((n + 1) / (vocab.orderBy("word_id").select("n").toArrow()["n"].to_numpy().astype(np.float64) + 1))  # a number for each term, as many as the basis has rows

    def weighed(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            counts = [np.unique(x, return_counts=True) for x in pdf["ids"].tolist()]
            yield pd.DataFrame({"ids": [at.astype(np.int32) for at, _ in counts], "xs": [times * rarity[at] for at, times in counts]})

    rows, path = scratch.written(corpus.encoded(docs, vocab).select("ids").mapInPandas(weighed, "ids array<int>, xs array<double>"), "term-rows")
    v, s = spectral.right_vectors(rows, size, dim)
    scratch.dropped(docs.sparkSession, path)
    return spectral.as_frame(docs, v, s).join(vocab.select("word", "word_id"), "word_id").select("word", "vec")


def lda_vectors(docs: DataFrame, topics: int = 8, min_df: int = 5, seed: int = 1) -> DataFrame:
    """word, vec: a word's share of each topic."""
    from pyspark.ml.clustering import LDA

    words, rows = _terms(docs, min_df)
    m = LDA(k=topics, maxIter=5, seed=seed, featuresCol="tf").fit(rows).topicsMatrix().toArray()
    m = m / np.maximum(m.sum(axis=1, keepdims=True), 1e-12)
    return docs.sparkSession.createDataFrame([(w, [float(x) for x in r]) for w, r in zip(words, m, strict=True)], "word string, vec array<double>")


def ppmi_vectors(encoded: DataFrame, dim: int = 16, window: int = 4) -> DataFrame:
    """word_id, vec: singular vectors of the PPMI matrix, scaled by the roots of its singular values; a row holds a word's distinct neighbours."""
    rows, path, entries = contexts.ppmi(contexts.cooccurrence(encoded, window, rows=True), rows=True)

    def last(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([max((int(at[x > 0].max()) for _, _, at, x in entries(b) if x.any()), default=0)])], ["last"])

    size = (rows.mapInArrow(last, "last long").agg(F.max("last")).first()[0] or 0) + 1
    v, s = spectral.right_vectors(rows, size, dim, symmetric=entries)
    scratch.dropped(encoded.sparkSession, path)
    return spectral.as_frame(encoded, v, np.sqrt(s))


def spark_skipgram(docs: DataFrame, dim: int = 16, min_count: int = 5, window: int = 8, seed: int = 1) -> DataFrame:
    """word, vec of Spark's own skip-gram with hierarchical softmax."""
    from pyspark.ml.feature import Word2Vec
    from pyspark.ml.functions import vector_to_array

    rows = docs.select(text.words(F.col("text")).alias("words"))
    m = Word2Vec(vectorSize=dim, minCount=min_count, windowSize=window, inputCol="words", outputCol="v", seed=seed, maxIter=1, numPartitions=4).fit(rows)
    return m.getVectors().select("word", vector_to_array("vector").alias("vec"))


def retrofit(vectors: DataFrame, edges: DataFrame, iters: int = 10, alpha: float = 1.0) -> DataFrame:
    """word_id, vec: vectors drawn towards the mean of their neighbours (a, b, both ways) while held by their own start."""
    both = edges.select("a", "b").union(edges.select("b", "a")).toDF("a", "b").filter("a <> b").distinct()
    now, path = vectors.select("word_id", "vec"), None
    for _ in range(iters):
        long = both.join(now.withColumnRenamed("word_id", "b"), "b").select("a", F.posexplode("vec").alias("d", "x"))
        mean = long.groupBy("a", "d").agg(F.avg("x").alias("m")).groupBy("a").agg(F.map_from_entries(F.collect_list(F.struct("d", "m"))).alias("m"))
        moved = vectors.join(mean.withColumnRenamed("a", "word_id"), "word_id", "left").select("word_id", F.when(F.col("m").isNull(), F.col("vec")).otherwise(F.transform("vec", lambda x, d: (alpha * x + F.col("m")[d]) / (alpha + 1))).alias("vec"))
        now, new_path = scratch.written(moved, "retrofit")
        if path:
            scratch.dropped(vectors.sparkSession, path)
        path = new_path
    return now


def typed_contexts(triples: DataFrame, size: int = 4000) -> tuple[DataFrame, DataFrame]:
    """Of (word, rel, ctx): encoded runs of word, context, word, context ... and the vocabulary of both.

    A context is its relation and its word in one. Words have the count 0, so only contexts are drawn as negatives.
    Runs of about ``size`` triples are dealt by md5, whatever the word.
    """
    t = triples.filter("word IS NOT NULL AND rel IS NOT NULL AND ctx IS NOT NULL").select("word", F.concat("rel", F.lit(":"), "ctx").alias("context"))
    words = t.select("word").distinct().select("word", F.lit(0).cast("long").alias("n"))
    contexts_ = t.groupBy(F.col("context").alias("word")).agg(F.count(F.lit(1)).alias("n"))
    vocab = corpus.dense_ids(words.unionByName(contexts_), [F.desc("n"), F.asc("word")], "word_id").select("word", F.col("word_id").cast("long").alias("word_id"), "n")
    vocab, _ = scratch.written(vocab, "typed-vocabulary")
    ids = vocab.select("word", "word_id")
    runs = max(1, t.count() // size)
    pairs_ = t.join(ids.toDF("word", "a"), "word").join(ids.toDF("context", "b"), "context").groupBy("a", "b").agg(F.count(F.lit(1)).alias("n"))
    each = pairs_.select("a", "b", F.explode(F.sequence(F.lit(1), F.col("n").cast("int"))).alias("k")).withColumn("order", numbers.draw("typed", F.col("a"), F.col("b"), F.col("k")))
    text_ = each.groupBy((F.col("order") % runs).alias("doc_id")).agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("order", "a", "b", "k"))), lambda s: F.array(s["a"], s["b"]))).alias("ids"))
    return text_, vocab


def typed_context_vectors(triples: DataFrame, cfg: trainer.Config) -> DataFrame:
    """word, vec: each word predicts its typed contexts."""
    runs, vocab = typed_contexts(triples)
    m = trainer.fit_joint(runs, {}, dataclasses.replace(cfg, arch="typed"), vocab, runs)
    return m.vectors().join(triples.select("word").distinct(), "word", "left_semi").select("word", "vec")


def graph_joint(docs: DataFrame, triples: DataFrame, cfg: trainer.Config, rate: float = 0.02, ratio: float = 0.2) -> DataFrame:
    """word, vec: windows of text and graph triples (word, rel, ctx) train the same vectors; relations have vectors too."""
    t = triples.select(F.col("word").alias("wt"), F.concat(F.lit("rel:"), "rel").alias("rel"), F.col("ctx").alias("wr"))
    vocab, _ = scratch.written(corpus.vocabulary(docs, cfg.min_count), "graph-vocabulary")
    both = trainer.with_relations(vocab, t)
    return trainer.fit_joint(docs, {"graph": t}, dataclasses.replace(cfg, rates={"graph": rate}, ratios={"graph": ratio}), both).vectors().select("word", "vec")


#: Words that the class tree takes: its merges are cubic in the classes, so it is built for the frequent words alone.
TREE_WORDS = 2000


def merged_classes(n: np.ndarray) -> list[tuple[int, int]]:
    """Merges of classes, best first, by the least loss of mutual information between neighbouring classes; n counts bigrams."""
    p = n / max(n.sum(), 1.0)
    live, merges = list(range(len(p))), []

    def part(joint: np.ndarray, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        return np.where(joint > 0, joint * np.log2(np.where(joint > 0, joint, 1) / np.maximum(left * right, 1e-300)), 0.0)

    while len(live) > 1:
        q = p[np.ix_(live, live)]
        left, right = q.sum(axis=1), q.sum(axis=0)
        w = part(q, left[:, None], right[None, :])
        alone = w.sum(axis=1) + w.sum(axis=0) - np.diag(w)
        best = None
        for i in range(len(live) - 1):
            j = np.arange(i + 1, len(live))
            rows, cols = q[i] + q[j], (q[:, i][:, None] + q[:, j]).T
            gl, gr = left[i] + left[j], right[i] + right[j]
            wr, wc = part(rows, gl[:, None], right[None, :]), part(cols, left[None, :], gr[:, None])
            own = q[i, i] + q[i, j] + q[j, i] + q[j, j]
            k = np.arange(len(j))
            new = wr.sum(axis=1) - wr[:, i] - wr[k, j] + wc.sum(axis=1) - wc[:, i] - wc[k, j] + part(own, gl, gr)
            lost = alone[i] + alone[j] - w[i, j] - w[j, i] - new
            m = int(lost.argmin())
            if best is None or lost[m] < best[0] - 1e-15:
                best = lost[m], i, i + 1 + m
        _, i, j = best
        a, b = live[i], live[j]
        p[a] += p[b]
        p[:, a] += p[:, b]
        merges.append((a, b))
        del live[j]
    return merges


def class_tree(encoded: DataFrame, vocab: DataFrame, words: int = 100) -> DataFrame:
    """word, path: the way from the root of a binary tree of word classes; words of like neighbours share a beginning.

    Bigrams are counted in Spark over all text; the tree of the ``words`` most frequent words is made in one task.
    """
    if words > TREE_WORDS:
        raise ValueError(f"more than {TREE_WORDS} words")
    ids = F.col("ids")
    two = F.transform(F.sequence(F.lit(0), F.size(ids) - 2), lambda i: F.struct(F.get(ids, i).alias("a"), F.get(ids, i + 1).alias("b")))
    counts = encoded.filter(F.size(ids) > 1).select(F.inline(two)).filter((F.col("a") < words) & (F.col("b") < words)).groupBy("a", "b").agg(F.count(F.lit(1)).alias("n"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        size = int(pdf[["a", "b"]].to_numpy().max()) + 1
        n = np.zeros((size, size))
        n[pdf["a"], pdf["b"]] = pdf["n"]
        below: dict[int, list[int]] = {k: [k] for k in range(size)}
        paths = [""] * size
        for a, b in merged_classes(n):
            for bit, side in (("0", a), ("1", b)):
                for k in below[side]:
                    paths[k] = bit + paths[k]
            below[a] += below.pop(b)
        return pd.DataFrame({"word_id": range(size), "path": paths})

    tree = counts.withColumn("all", F.lit(1)).groupBy("all").applyInPandas(run, "word_id long, path string")
    return vocab.select("word", "word_id").join(tree, "word_id").select("word", "path")


def affinities(distances: np.ndarray, perplexity: float) -> np.ndarray:
    """Row by row the shares of the other points, with the bandwidth that gives the perplexity."""
    n = len(distances)
    p = np.zeros((n, n))
    for i in range(n):
        d = np.delete(distances[i], i)
        lo, hi, beta = 0.0, np.inf, 1.0
        for _ in range(100):
            e = np.exp(-(d - d.min()) * beta)
            q = e / e.sum()
            entropy = -(q * np.log2(np.maximum(q, 1e-300))).sum()
            if abs(entropy - np.log2(perplexity)) < 1e-6:
                break
            lo, hi = (beta, hi) if entropy > np.log2(perplexity) else (lo, beta)
            beta = beta * 2 if hi == np.inf else (lo + hi) / 2
        p[i, np.arange(n) != i] = q
    return p


def affinity_table(vectors: DataFrame, perplexity: float = 15.0, most: int = 5000) -> DataFrame:
    """i, j, p: the share that word i gives word j. At most ``most`` vectors, as it compares all with all in one task."""
    if vectors.limit(most + 1).count() > most:
        raise ValueError(f"more than {most} points")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("word")
        x, words = np.array(pdf["vec"].tolist(), np.float64), pdf["word"].to_numpy()
        p = affinities(((x[:, None] - x[None]) ** 2).sum(axis=2), min(perplexity, (len(pdf) - 1) / 3))
        i, j = np.nonzero(~np.eye(len(pdf), dtype=bool))
        return pd.DataFrame({"i": words[i], "j": words[j], "p": p[i, j]})

    return vectors.select("word", "vec", F.lit(1).alias("all")).groupBy("all").applyInPandas(run, "i string, j string, p double")


def tsne_points(x: np.ndarray, perplexity: float = 15.0, iters: int = 500, seed: int = 42) -> tuple[np.ndarray, list[float]]:
    """Points in the plane and the divergence by iteration."""
    d = ((x[:, None, :] - x[None, :, :]) ** 2).sum(axis=2)
    p = affinities(d, perplexity)
    p = np.maximum((p + p.T) / (2 * len(x)), 1e-12)
    y = np.random.default_rng(seed).normal(0, 1e-4, (len(x), 2))
    speed, gain, losses = np.zeros_like(y), np.ones_like(y), []
    for t in range(iters):
        near = 1 / (1 + ((y[:, None, :] - y[None, :, :]) ** 2).sum(axis=2))
        np.fill_diagonal(near, 0)
        q = np.maximum(near / near.sum(), 1e-12)
        pull = (p * (4.0 if t < 100 else 1.0) - q) * near
        g = 4 * (np.diag(pull.sum(axis=1)) - pull) @ y
        gain = np.where(np.sign(g) != np.sign(speed), gain + 0.2, np.maximum(gain * 0.8, 0.01))
        speed = (0.5 if t < 100 else 0.8) * speed - 20.0 * gain * g
        y = y + speed
        y -= y.mean(axis=0)
        losses.append(float((p * np.log(p / q)).sum()))
    return y, losses


def project(vectors: DataFrame, method: str = "tsne", perplexity: float = 15.0, iters: int = 500, seed: int = 42, most: int = 5000) -> DataFrame:
    """word, x, y of at most ``most`` vectors (t-SNE is quadratic, so more is an error), or by PCA of any number."""
    if method == "pca":
        from pyspark.ml.feature import PCA
        from pyspark.ml.functions import array_to_vector, vector_to_array

        v = vectors.select("word", array_to_vector(F.col("vec").cast("array<double>")).alias("v"))
        out = PCA(k=2, inputCol="v", outputCol="p").fit(v).transform(v).select("word", vector_to_array("p").alias("p"))
        return out.select("word", F.col("p")[0].alias("x"), F.col("p")[1].alias("y"))
    if vectors.limit(most + 1).count() > most:
        raise ValueError(f"more than {most} points: choose fewer words or method='pca'")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("word")
        y, _ = tsne_points(np.array(pdf["vec"].tolist(), np.float64), min(perplexity, (len(pdf) - 1) / 3), iters, seed)
        return pd.DataFrame({"word": pdf["word"].to_numpy(), "x": y[:, 0], "y": y[:, 1]})

    return vectors.select("word", "vec", F.lit(1).alias("all")).groupBy("all").applyInPandas(run, "word string, x double, y double")
