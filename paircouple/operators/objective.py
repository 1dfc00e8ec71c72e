"""The pair objective: negatives, labels, loss and gradients; and the window objective beside it."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .. import scratch

from ..functions import numbers
from . import corpus


def negatives(pairs: DataFrame, size: int, k: int = 10, seed: int = 42, avoid_positive: bool = False) -> DataFrame:
    """inst_id, wt, wr, label: each pair as it is (1) and with wr replaced by k words drawn evenly from ``size`` (0).

    ``pairs`` has inst_id, wt, wr. wt is kept. A drawn word may be wr itself unless avoid_positive.
    """
    drawn = lambda j: numbers.draw(seed, F.col("inst_id"), j) % size
    other = F.transform(F.sequence(F.lit(1), F.lit(k)), lambda j: F.struct(drawn(j).alias("wr"), F.lit(0).alias("label")))
    every = F.concat(F.array(F.struct(F.col("wr").cast("long").alias("wr"), F.lit(1).alias("label"))), other)
    out = pairs.withColumn("own", F.col("wr")).select("inst_id", "wt", "own", F.inline(every))
    return (out.filter((F.col("label") == 1) | (F.col("wr") != F.col("own"))) if avoid_positive else out).drop("own")


def noise_ranges(vocab: DataFrame, power: float = 0.75) -> DataFrame:
    """word_id, lo, hi: each word's share of [0, 1) by its count to a power, in order of id, for draws by range join."""
    w = F.pow(F.col("n").cast("double"), F.lit(power))
    total = vocab.agg(F.sum(w).alias("all"))
    c = corpus.running(vocab.select("word_id", w.alias("w")), [F.asc("word_id")], F.col("w"), "upto").join(F.broadcast(total))
    return c.select("word_id", ((F.col("upto") - F.col("w")) / F.col("all")).alias("lo"), (F.col("upto") / F.col("all")).alias("hi"))


def in_ranges(asked: DataFrame, ranges: DataFrame, bins: int = 256, upto: float = 1.0) -> DataFrame:
    """Rows with u in [0, upto), and word_id of the range that holds it; ranges meet bin by bin, not all with all.

    The bin of a number never falls as the number grows, and edges and rows are binned alike, so that rounding
    parts no row from its range; which range holds a row is told by the edges themselves. Ranges are many rows more
    once they are cut into bins than the planner takes them for, so they are never sent to all tasks.
    """
    bin_of = lambda x: F.least(F.floor(x / upto * bins), F.lit(bins - 1).cast("long"))
    held = ranges.withColumn("bin", F.explode(F.sequence(bin_of(F.col("lo")), bin_of(F.col("hi")))))
    return asked.withColumn("bin", bin_of(F.col("u"))).join(held.hint("merge"), "bin").filter((F.col("u") >= F.col("lo")) & (F.col("u") < F.col("hi"))).drop("bin", "lo", "hi")


def powered_negatives(pairs: DataFrame, ranges: DataFrame, k: int = 10, seed: int = 42, bins: int | None = None) -> DataFrame:
    """inst_id, j, wt, wr: k words for each pair drawn by their share; as many bins as ranges, so that a draw meets few of them."""
    bins = bins or max(256, ranges.count())
    asked = pairs.select("inst_id", "wt", F.explode(F.sequence(F.lit(1), F.lit(k))).alias("j")).withColumn("u", numbers.uniform(seed, F.col("inst_id"), F.col("j")))
    return in_ranges(asked, ranges, bins).select("inst_id", "j", "wt", F.col("word_id").alias("wr"))


def with_vectors(instances: DataFrame, vectors: DataFrame, out: DataFrame | None = None) -> DataFrame:
    """Instances with vt and vr, the vectors of their two words; the second is from ``out`` if that is given."""
    a = vectors.select(F.col("word_id").alias("wt"), F.col("vec").alias("vt"))
    b = (vectors if out is None else out).select(F.col("word_id").alias("wr"), F.col("vec").alias("vr"))
    return instances.join(a, "wt").join(b, "wr").withColumn("x", numbers.dot(F.col("vt"), F.col("vr")))


def pair_loss(instances: DataFrame, vectors: DataFrame, out: DataFrame | None = None) -> DataFrame:
    """Instances with loss: the logistic loss of the label under the dot product of the two vectors."""
    return with_vectors(instances, vectors, out).withColumn("loss", numbers.logistic_loss(F.col("x"), F.col("label"))).drop("vt", "vr", "x")


def pair_gradients(instances: DataFrame, vectors: DataFrame) -> DataFrame:
    """word_id, dim, g: the summed gradient, (f - l) times the vector at the other end, for both ends."""
    e = with_vectors(instances, vectors).withColumn("e", numbers.sigmoid(F.col("x")) - F.col("label"))
    ends = F.array(F.struct(F.col("wt").alias("word_id"), F.col("vr").alias("v")), F.struct(F.col("wr").alias("word_id"), F.col("vt").alias("v")))
    return e.select("e", F.inline(ends)).select("word_id", "e", F.posexplode("v").alias("dim", "y")).groupBy("word_id", "dim").agg(F.sum(F.col("e") * F.col("y").cast("double")).alias("g"))


def pair_step(instances: DataFrame, vectors: DataFrame, rate: float) -> DataFrame:
    """Vectors after one full-batch step."""
    g = pair_gradients(instances, vectors).groupBy("word_id").agg(F.map_from_entries(F.collect_list(F.struct("dim", "g"))).alias("g"))
    return vectors.join(g, "word_id", "left").select("word_id", F.when(F.col("g").isNull(), F.col("vec")).otherwise(F.transform("vec", lambda x, d: x - rate * F.coalesce(F.col("g")[d], F.lit(0.0)))).alias("vec"))


#: Words that the exact softmax may send to every task: it is a test of the sampled objective, not a way to train.
SOFTMAX_WORDS = 100_000


def softmax(pairs: DataFrame, vectors: DataFrame) -> DataFrame:
    """wt, wr, log_p: the exact log probability of wr given wt over the whole vocabulary - for small vocabularies, as a test."""
    if vectors.limit(SOFTMAX_WORDS + 1).count() > SOFTMAX_WORDS:
        raise ValueError(f"more than {SOFTMAX_WORDS} words: take the sampled loss")
    heads = pairs.select("wt").distinct().join(vectors.toDF("wt", "vt"), "wt")
    every = heads.join(F.broadcast(vectors.toDF("v", "vv"))).select("wt", numbers.dot(F.col("vt"), F.col("vv")).alias("s"))
    # Sums over bands of scores, each about its own edge, keep one pass within the range of doubles.
    band = every.groupBy("wt", F.ceil(F.col("s") / 512).alias("band")).agg(F.sum(F.exp(F.col("s") - F.ceil(F.col("s") / 512) * 512)).alias("e"))
    parts = band.groupBy("wt").agg(F.collect_list(F.struct((F.log("e") + F.col("band") * 512).alias("l"))).alias("p")).withColumn("top", F.array_max(F.transform("p", lambda x: x["l"])))
    whole = parts.select("wt", (F.col("top") + F.log(F.aggregate("p", F.lit(0.0), lambda a, x: a + F.exp(x["l"] - F.col("top"))))).alias("z"))
    met = with_vectors(pairs, vectors).select("wt", "wr", "x")
    return met.join(whole, "wt").select("wt", "wr", (F.col("x") - F.col("z")).alias("log_p"))


def log_likelihood(pairs: DataFrame, vectors: DataFrame) -> DataFrame:
    """One row: the sum of log p(wr | wt) over pairs divided by the size of the vocabulary."""
    return softmax(pairs, vectors).agg(F.sum("log_p").alias("s")).join(F.broadcast(vectors.agg(F.count(F.lit(1)).alias("t")))).select((F.col("s") / F.col("t")).alias("log_likelihood"))


#: Bytes of vectors that are sent to every task, which then scores windows where they are cut; larger ones are joined.
HELD_BYTES = 64 << 20


def _held(*frames: DataFrame):
    """Ids in order and vectors of each frame, broadcast; None if they exceed HELD_BYTES."""
    heavy = 0
    for v in frames:
        n, wide = v.agg(F.count(F.lit(1)), F.coalesce(F.max(F.size("vec")), F.lit(0))).first()
        heavy += n * (wide + 1) * 8
    if heavy > HELD_BYTES:
        return None
    out = []
    for v in frames:
        t = v.select(F.col("word_id").cast("long").alias("word_id"), F.col("vec").cast("array<double>").alias("vec")).toArrow().sort_by("word_id")
        out.append((t["word_id"].to_numpy(), t["vec"].combine_chunks().flatten().to_numpy().reshape(len(t), -1)))
    return frames[0].sparkSession.sparkContext.broadcast(out)


def _places(ids: np.ndarray, words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where words stand among ids in order, and which of them do."""
    at = np.minimum(np.searchsorted(ids, words), max(len(ids) - 1, 0))
    return at, ids[at] == words if len(ids) else np.zeros(len(words), bool)


def _lists(column: pa.Array) -> tuple[np.ndarray, pa.Array]:
    """The row of each entry of a column of arrays, and the entries."""
    return np.repeat(np.arange(len(column)), np.diff(column.offsets.to_numpy())), column.flatten()


def _means(b: pa.RecordBatch, ids: np.ndarray, m: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The mean of each context's vectors, and of how many it is."""
    row, words = _lists(b.column("ctx"))
    at, has = _places(ids, words.to_numpy())
    row, at = row[has], at[has]
    n, h = np.bincount(row, minlength=len(b)), np.zeros((len(b), m.shape[1]))
    if len(row):
        h[n > 0] = np.add.reduceat(m[at], np.flatnonzero(np.r_[True, row[1:] != row[:-1]]), axis=0) / n[n > 0, None]
    return h, n


def _asked(b: pa.RecordBatch, held: list) -> tuple[np.ndarray, ...]:
    """Means, and of each word asked of: its window, its place among the outputs, its label and its score."""
    h, n = _means(b, *held[0])
    row, rows = _lists(b.column("asked"))
    at, has = _places(held[1][0], rows.field("wr").to_numpy())
    has &= n[row] > 0
    row, at, label = row[has], at[has], rows.field("label").to_numpy()[has]
    return h, row, at, label, (h[row] * held[1][1][at]).sum(axis=1)


def context_mean(windows: DataFrame, vectors: DataFrame) -> DataFrame:
    """inst_id, dim, h: the mean of the context's vectors."""
    held = _held(vectors)
    if held is None:
        long = windows.select("inst_id", F.explode("ctx").alias("word_id")).join(vectors, "word_id").select("inst_id", F.posexplode("vec").alias("dim", "x"))
        return long.groupBy("inst_id", "dim").agg(F.avg("x").alias("h"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            h, n = _means(b, *held.value[0])
            has, wide = np.flatnonzero(n), h.shape[1]
            yield pa.RecordBatch.from_arrays([b.column("inst_id").take(pa.array(np.repeat(has, wide))), pa.array(np.tile(np.arange(wide, dtype=np.int32), len(has))), pa.array(h[has].ravel())], ["inst_id", "dim", "h"])

    fields = [windows.schema["inst_id"], T.StructField("dim", T.IntegerType()), T.StructField("h", T.DoubleType())]
    return windows.select("inst_id", "ctx").mapInArrow(run, T.StructType(fields))


def _window_scores(windows: DataFrame, vectors_in: DataFrame, vectors_out: DataFrame) -> tuple[DataFrame, DataFrame]:
    """inst_id, slot, wr, label, dim, h, o; and inst_id, slot, wr, label, x: the mean of the context against each word asked of, by joins."""
    h = context_mean(windows, vectors_in)
    out = vectors_out.select(F.col("word_id").alias("wr"), F.posexplode("vec").alias("dim", "o"))
    both = windows.select("inst_id", F.inline("asked")).join(h, "inst_id").join(out, ["wr", "dim"])
    return both, both.groupBy("inst_id", "wr", "label", "slot").agg(F.sum(F.col("h") * F.col("o")).alias("x"))


def window_loss(windows: DataFrame, vectors_in: DataFrame, vectors_out: DataFrame) -> DataFrame:
    """mean_loss, instances: over all words asked of, the logistic loss of the label under the mean of the context."""
    held = _held(vectors_in, vectors_out)
    if held is None:
        _, x = _window_scores(windows, vectors_in, vectors_out)
        return x.agg(F.avg(numbers.logistic_loss(F.col("x"), F.col("label"))).alias("mean_loss"), F.count(F.lit(1)).alias("instances"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            _, _, _, label, x = _asked(b, held.value)
            lost = (np.maximum(x, 0) - x * label + np.log1p(np.exp(-np.abs(x)))).sum()
            yield pa.RecordBatch.from_arrays([pa.array([float(lost)]), pa.array([len(x)], pa.int64())], ["lost", "n"])

    got = windows.select("ctx", "asked").mapInArrow(run, "lost double, n long").agg(F.sum("lost").alias("lost"), F.coalesce(F.sum("n"), F.lit(0)).alias("instances"))
    return got.select((F.col("lost") / F.nullif("instances", F.lit(0))).alias("mean_loss"), "instances")


def _window_gradients(windows: DataFrame, vectors_in: DataFrame, vectors_out: DataFrame) -> tuple[DataFrame, DataFrame]:
    """word_id, dim, g for the input and for the output vectors. A task adds up its windows and sends a row for each word it met."""
    held = _held(vectors_in, vectors_out)
    if held is None:
        return _joined_gradients(windows, vectors_in, vectors_out)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        (ids_in, w), (ids_out, o) = held.value
        sums, met = [np.zeros_like(w), np.zeros_like(o)], [np.zeros(len(w), bool), np.zeros(len(o), bool)]

        def add(side: int, at: np.ndarray, g: np.ndarray) -> None:
            if len(at):
                order = np.argsort(at, kind="stable")
                rows, first = np.unique(at[order], return_index=True)
                sums[side][rows] += np.add.reduceat(g[order], first, axis=0)
                met[side][rows] = True

        for b in batches:
            h, row, at, label, x = _asked(b, held.value)
            small = np.exp(-np.abs(x))
            e = np.where(x >= 0, 1 / (1 + small), small / (1 + small)) - label
            add(1, at, e[:, None] * h[row])
            gh, served = np.zeros_like(h), np.zeros(len(b), bool)
            if len(row):
                first = np.flatnonzero(np.r_[True, row[1:] != row[:-1]])
                gh[row[first]], served[row[first]] = np.add.reduceat(e[:, None] * o[at], first, axis=0), True
            near, words = _lists(b.column("ctx"))
            size = np.bincount(near, minlength=len(b))
            here, has = _places(ids_in, words.to_numpy())
            has &= served[near]
            add(0, here[has], gh[near[has]] / size[near[has], None])
        for side, ids in ((0, ids_in), (1, ids_out)):
            at = np.flatnonzero(met[side])
            for lo in range(0, len(at), 16_384):
                k = at[lo : lo + 16_384]
                g = sums[side][k]
                body = pa.ListArray.from_arrays(pa.array(np.arange(len(k) + 1, dtype=np.int32) * g.shape[1]), pa.array(g.ravel()))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(k), side, np.int32)), pa.array(ids[k]), body], ["side", "word_id", "g"])

    parts = windows.select("ctx", "asked").mapInArrow(run, "side int, word_id long, g array<double>")
    summed, _ = scratch.written(parts.select("side", "word_id", F.posexplode("g").alias("dim", "g")).groupBy("side", "word_id", "dim").agg(F.sum("g").alias("g")), "window-gradients")
    return tuple(summed.filter(F.col("side") == side).drop("side") for side in (0, 1))


def _joined_gradients(windows: DataFrame, vectors_in: DataFrame, vectors_out: DataFrame) -> tuple[DataFrame, DataFrame]:
    both, x = _window_scores(windows, vectors_in, vectors_out)
    err = x.withColumn("e", numbers.sigmoid(F.col("x")) - F.col("label"))
    g = err.select("inst_id", "slot", "e").join(both, ["inst_id", "slot"])
    g_out = g.groupBy(F.col("wr").alias("word_id"), "dim").agg(F.sum(F.col("e") * F.col("h")).alias("g"))
    g_h = g.groupBy("inst_id", "dim").agg(F.sum(F.col("e") * F.col("o")).alias("gh"))
    c = windows.select("inst_id", F.size("ctx").alias("c"), F.explode("ctx").alias("word_id"))
    return c.join(g_h, "inst_id").groupBy("word_id", "dim").agg(F.sum(F.col("gh") / F.col("c")).alias("g")), g_out


def cbow_step(windows: DataFrame, vectors_in: DataFrame, vectors_out: DataFrame, rate: float) -> tuple[DataFrame, DataFrame]:
    """One full-batch step of the window objective, as joins and sums.

    windows: inst_id, ctx, asked: an array of slot, wr, label (the target and its negatives). The mean of
    the context predicts wr; its error reaches every word of the context in equal parts.
    """
    return joint_step(windows, {}, vectors_in, vectors_out, rate)


def joint_step(windows: DataFrame, sources: dict[str, tuple[DataFrame, float]], vectors_in: DataFrame, vectors_out: DataFrame, rate: float) -> tuple[DataFrame, DataFrame]:
    """One full-batch step of windows and pairs from the same vectors; sources: name -> (inst_id, wt, wr, label; their rate)."""
    g_in, g_out = _window_gradients(windows, vectors_in, vectors_out)
    moves = g_in.withColumn("g", F.col("g") * rate)
    for rows, own in sources.values():
        moves = moves.unionByName(pair_gradients(rows, vectors_in).withColumn("g", F.col("g") * own))
    if sources:
        moves = moves.groupBy("word_id", "dim").agg(F.sum("g").alias("g"))
    return _moved(vectors_in, moves, 1.0), _moved(vectors_out, g_out, rate)


def joint_objective(windows: DataFrame, sources: dict[str, DataFrame], vectors_in: DataFrame, vectors_out: DataFrame) -> DataFrame:
    """term, mean_loss, instances: the text, each source, and their sum ('joint'). Rates weigh the terms, in the steps, not here."""
    one = lambda name, rows: rows.agg(F.avg("l").alias("mean_loss"), F.count(F.lit(1)).alias("instances")).select(F.lit(name).alias("term"), "mean_loss", "instances")
    terms = window_loss(windows, vectors_in, vectors_out).select(F.lit("text").alias("term"), "mean_loss", "instances")
    for name, rows in sources.items():
        terms = terms.unionByName(one(name, pair_loss(rows, vectors_in).select(F.col("loss").alias("l"))))
    return terms.unionByName(terms.agg(F.sum("mean_loss").alias("mean_loss"), F.sum("instances").alias("instances")).select(F.lit("joint").alias("term"), "mean_loss", "instances"))


def _moved(vectors: DataFrame, g: DataFrame, rate: float) -> DataFrame:
    m = g.groupBy("word_id").agg(F.map_from_entries(F.collect_list(F.struct("dim", "g"))).alias("g"))
    return vectors.join(m, "word_id", "left").select("word_id", F.when(F.col("g").isNull(), F.col("vec")).otherwise(F.transform("vec", lambda x, d: x - rate * F.coalesce(F.col("g")[d], F.lit(0.0)))).alias("vec"))


def nce_loss(instances: DataFrame, vectors: DataFrame, k: int, size: int) -> DataFrame:
    """The parent estimator: the logistic loss of the score less log(k q), q even over ``size`` words."""
    import math

    return with_vectors(instances, vectors).withColumn("loss", numbers.logistic_loss(F.col("x") - math.log(k / size), F.col("label"))).drop("vt", "vr", "x")


def ranking_loss(instances: DataFrame, vectors: DataFrame, margin: float = 1.0) -> DataFrame:
    """inst_id, loss: by how much each drawn word fails to score a margin less than the true one, summed."""
    x = with_vectors(instances, vectors).select("inst_id", "label", "x")
    true = x.filter("label = 1").select("inst_id", F.col("x").alias("t"))
    return x.filter("label = 0").join(true, "inst_id").groupBy("inst_id").agg(F.sum(F.greatest(margin - F.col("t") + F.col("x"), F.lit(0.0))).alias("loss"))
