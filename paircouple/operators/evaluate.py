"""Measures: cosine, rank correlation, the sweep over rates and what is read off it; neighbours and analogies."""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from concurrent.futures import ThreadPoolExecutor
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .. import scratch
from ..functions import numbers
from . import corpus


def with_ranks(df: DataFrame, col: str, name: str, *part: str) -> DataFrame:
    """``name``: the rank of ``col`` in its part, from 1; ties share the mean of their ranks. No task ranks all rows:
    values are counted, then summed in order over ranges."""
    keys = [*part, col]
    n = df.groupBy(*keys).agg(F.count(F.lit(1)).alias("__n"))
    upto = corpus.running(n, [F.asc(k) for k in keys], F.col("__n"), "__upto")
    if part:
        before = upto.groupBy(*part).agg(F.min(F.col("__upto") - F.col("__n")).alias("__before"))
        same = [F.col(f"__p{i}").eqNullSafe(F.col(p)) for i, p in enumerate(part)]
        upto = upto.join(before.withColumnsRenamed({p: f"__p{i}" for i, p in enumerate(part)}), reduce(lambda x, y: x & y, same)).withColumn("__upto", F.col("__upto") - F.col("__before"))
    ranks = upto.select(*[F.col(k).alias(f"__k{i}") for i, k in enumerate(keys)], (F.col("__upto") - (F.col("__n") - 1) / 2.0).alias(name))
    return df.join(ranks, reduce(lambda x, y: x & y, [F.col(f"__k{i}").eqNullSafe(F.col(k)) for i, k in enumerate(keys)])).drop(*[f"__k{i}" for i in range(len(keys))])


def spearman(scores: DataFrame, a: str, b: str, *part: str) -> DataFrame:
    """One row for each part: rho (null where one side is constant) and covered (pairs)."""
    held = scores.filter(F.col(a).isNotNull() & F.col(b).isNotNull()).select(*part, F.col(a).cast("double").alias("__x"), F.col(b).cast("double").alias("__y"))
    held, _ = scratch.written(held, "ranked-scores")
    r = with_ranks(with_ranks(held, "__x", "__a", *part), "__y", "__b", *part)
    spread = F.stddev_pop("__a") * F.stddev_pop("__b")
    return r.groupBy(*part).agg((F.covar_pop("__a", "__b") / F.nullif(spread, F.lit(0.0))).alias("rho"), F.count(F.lit(1)).alias("covered"))


def judged(vectors: DataFrame, gold: DataFrame, oov: str = "skip") -> DataFrame:
    """w1, w2, gold, cosine. Pairs with an unknown word are skipped, or get 0 with oov='zero'."""
    how = "left" if oov == "zero" else "inner"
    a, b = vectors.select(F.col("word").alias("w1"), F.col("vec").alias("v1")), vectors.select(F.col("word").alias("w2"), F.col("vec").alias("v2"))
    return gold.join(a, "w1", how).join(b, "w2", how).select("w1", "w2", "gold", F.coalesce(numbers.cosine(F.col("v1"), F.col("v2")), F.lit(0.0)).alias("cosine"))


def evaluate(vectors: DataFrame, gold: DataFrame, oov: str = "skip") -> DataFrame:
    """rho of cosine similarity against the judged scores, and covered."""
    return spearman(judged(vectors, gold, oov), "gold", "cosine")


def alpha_sweep(fit: Callable[[float], DataFrame], alphas: Sequence[float], golds: dict[str, DataFrame], source: str, together: int = 4) -> DataFrame:
    """source, alpha, gold_set, rho, covered; ``fit`` trains at a rate and gives word, vec. Put 0 among the rates for the baseline.

    So many rates are trained at a time, each as jobs of its own.
    """
    with ThreadPoolExecutor(together) as pool:
        trained = list(pool.map(fit, alphas))
    scores = None
    for alpha, vectors in zip(alphas, trained, strict=True):
        for name, gold in golds.items():
            one = judged(vectors, gold).select(F.lit(float(alpha)).alias("alpha"), F.lit(name).alias("gold_set"), "gold", "cosine")
            scores = one if scores is None else scores.unionByName(one)
    # All rates and sets are ranked in the same few jobs, each as a part; a part without known pairs has no row there.
    every = scores.sparkSession.createDataFrame([(float(a), g) for a in alphas for g in golds], "alpha double, gold_set string")
    got = every.join(spearman(scores, "gold", "cosine", "alpha", "gold_set"), ["alpha", "gold_set"], "left")
    return got.select(F.lit(source).alias("source"), "alpha", "gold_set", "rho", F.coalesce("covered", F.lit(0).cast("long")).alias("covered"))


def best_alpha(sweep: DataFrame, chosen_on: str | None = None) -> DataFrame:
    """The best rate of each source and set, its gain over rate 0, and how it was selected: on the test set itself,
    or with ``chosen_on`` by the rho of that gold set, whose values are then left out of what is reported."""
    w = Window.partitionBy("source", "gold_set").orderBy(F.desc("rho"), "alpha")
    base = sweep.filter("alpha = 0").select("source", "gold_set", F.col("rho").alias("baseline"))
    if chosen_on is None:
        top = sweep.withColumn("nth", F.row_number().over(w)).filter("nth = 1")
    else:
        rate = sweep.filter(F.col("gold_set") == chosen_on).withColumn("nth", F.row_number().over(w)).filter("nth = 1").select("source", "alpha")
        top = sweep.filter(F.col("gold_set") != chosen_on).join(rate, ["source", "alpha"])
    return top.join(base, ["source", "gold_set"], "left").select("source", "gold_set", "alpha", "rho", (F.col("rho") - F.col("baseline")).alias("gain"), F.lit("test" if chosen_on is None else "dev").alias("selected_on"))


def turnover(sweep: DataFrame) -> DataFrame:
    """The least rate, of those above the best one, at which a source falls below its baseline; null if none."""
    base = sweep.filter("alpha = 0").select("source", "gold_set", F.col("rho").alias("baseline"))
    best = best_alpha(sweep).select("source", "gold_set", F.col("alpha").alias("best"))
    j = sweep.join(base, ["source", "gold_set"]).join(best, ["source", "gold_set"])
    return j.groupBy("source", "gold_set").agg(F.min(F.when((F.col("alpha") > F.col("best")) & (F.col("rho") < F.col("baseline")), F.col("alpha"))).alias("first_below"))


def pair_agreement(pairs: DataFrame, vectors: DataFrame) -> DataFrame:
    """Mean cosine of mined pairs (wt, wr as ids)."""
    a, b = vectors.select(F.col("word_id").alias("wt"), F.col("vec").alias("vt")), vectors.select(F.col("word_id").alias("wr"), F.col("vec").alias("vr"))
    return pairs.join(a, "wt").join(b, "wr").agg(F.avg(numbers.cosine(F.col("vt"), F.col("vr"))).alias("mean_cosine"), F.count(F.lit(1)).alias("pairs"))


#: Rows of a shard that is searched as one matrix, and products that a task holds at a time.
SHARD_ROWS, PRODUCTS = 1 << 17, 1 << 22


def neighbours(vectors: DataFrame, queries: DataFrame, k: int = 10, id_col: str = "word", shards: int = 32) -> DataFrame:
    """query, rank, neighbour, cosine: a stated set of queries against all vectors.

    Vectors are dealt to shards and each query visits each shard, so that a shard's best k are chosen where
    they are found and only these are shuffled. Neither side is broadcast. Vectors without a length (null, zero,
    not finite) and those of another length than most are met row by row.
    """
    size = numbers.dot(F.col("vec"), F.col("vec"))
    rows, _ = scratch.written(vectors.select(F.col(id_col).alias("id"), F.col("vec").cast("array<double>").alias("vec")), "rows")
    q, _ = scratch.written(queries.join(rows.withColumnRenamed("id", id_col), id_col).select(F.col(id_col).alias("id"), "vec"), "queries")
    dim = rows.filter(F.size("vec") > 0).groupBy(F.size("vec").alias("dim")).count().orderBy(F.desc("count"), "dim").limit(1).collect()
    plain = F.coalesce((F.size("vec") == (dim[0]["dim"] if dim else 0)) & (size > 0) & (size < float("inf")), F.lit(False))
    n, odd = rows.agg(F.count(F.when(F.col("id").isNotNull(), 1)), F.count(F.when(F.col("id").isNotNull() & ~plain, 1))).first()
    shards = max(shards, -(-n // SHARD_ROWS))
    here = _by_blocks(rows.filter(plain), q.filter(plain), k, shards)
    if odd:
        here = here.unionByName(_by_rows(rows.filter(~plain), q, k, shards)).unionByName(_by_rows(rows.filter(plain), q.filter(~plain), k, shards))
    best = Window.partitionBy("query").orderBy(F.desc("cosine"), F.asc("neighbour"))
    return here.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k).select("query", "neighbour", "cosine", "rank")


def _by_rows(rows: DataFrame, q: DataFrame, k: int, shards: int) -> DataFrame:
    """query, neighbour, cosine: the best k of each shard, a pair of rows at a time."""
    unit = rows.select(F.col("id").alias("neighbour"), "vec", F.pmod(F.xxhash64("id"), F.lit(shards)).alias("shard"))
    asked = q.select(F.col("id").alias("query"), F.col("vec").alias("qv"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(shards - 1).cast("long"))).alias("shard"))
    met = unit.join(asked, "shard").filter("neighbour <> query").select("shard", "query", "neighbour", numbers.cosine(F.col("vec"), F.col("qv")).alias("cosine"))
    best = Window.partitionBy("shard", "query").orderBy(F.desc("cosine"), F.asc("neighbour"))
    return met.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k).select("query", "neighbour", "cosine")


def _by_blocks(rows: DataFrame, q: DataFrame, k: int, shards: int) -> DataFrame:
    """query, neighbour, cosine: the best k of each shard, from products of matrices.

    A shard's equal vectors are one point with its k + 1 smallest ids. Points within rounding of a query's k-th best are
    scored once more, component by component in order, so that equal vectors tie and the sums are those of a row.
    """
    unit = rows.filter("id IS NOT NULL").select(F.pmod(F.xxhash64("id"), F.lit(shards)).cast("int").alias("shard"), F.lit(0).alias("kind"), "id", "vec")
    asked = q.select(F.explode(F.sequence(F.lit(0), F.lit(shards - 1))).alias("shard"), F.lit(1).alias("kind"), "id", "vec")

    def matrix(b: pa.RecordBatch) -> np.ndarray:
        return b.column("vec").flatten().to_numpy().reshape(len(b), -1)

    def length(m: np.ndarray) -> np.ndarray:
        s = np.zeros(len(m))
        for c in m.T:
            s += c * c
        return np.sqrt(s)

    def indexed(held: list[pa.RecordBatch]) -> tuple:
        ids = pa.concat_arrays([b.column("id") for b in held])
        m = np.ascontiguousarray(np.concatenate([matrix(b) for b in held]) + 0.0)
        _, first, back = np.unique(m.view(f"V{m.shape[1] * 8}").ravel(), return_index=True, return_inverse=True)
        order = np.argsort(back, kind="stable")  # rows come in order of id
        start = np.searchsorted(back[order], np.arange(len(first) + 1))
        points = m[first]
        norm = length(points)
        return ids, points, norm, points / norm[:, None], order, start

    def searched(index: tuple, b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        ids, points, norm, unit_points, order, start = index
        all_, step = matrix(b), max(1, PRODUCTS // len(points))
        own = b.column("id")
        for lo in range(0, len(b), step):
            v = all_[lo : lo + step]
            n = length(v)
            x = (v / n[:, None]) @ unit_points.T
            kth = np.partition(x, max(0, len(points) - k - 1), axis=1)[:, max(0, len(points) - k - 1)]  # one more than k, as a query may meet itself
            who, at = np.nonzero(x >= kth[:, None] - 1e-9)
            s = np.zeros(len(who))
            for c, y in zip(points.T, v.T, strict=True):
                s += c[at] * y[who]
            s /= norm[at] * n[who]
            times = np.minimum(start[at + 1] - start[at], k + 1)
            nth = np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)
            row = order[np.repeat(start[at], times) + nth]
            who, s = np.repeat(who, times), np.repeat(s, times)
            same = pa.compute.equal(ids.take(pa.array(row)), own.take(pa.array(lo + who))).to_numpy(zero_copy_only=False)
            who, s, row = who[~same], s[~same], row[~same]
            by = np.lexsort((row, -s, who))
            who, s, row = who[by], s[by], row[by]
            place = np.arange(len(who)) - np.searchsorted(who, who)
            top = place < k
            yield pa.RecordBatch.from_arrays([own.take(pa.array(lo + who[top])), ids.take(pa.array(row[top])), pa.array(s[top])], ["query", "neighbour", "cosine"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held, index = None, [], None
        for b in batches:
            shard, kind = b.column("shard").to_numpy(), b.column("kind").to_numpy()
            edges = np.flatnonzero((shard[1:] != shard[:-1]) | (kind[1:] != kind[:-1])) + 1
            for lo, hi in zip([0, *edges.tolist()], [*edges.tolist(), len(b)], strict=True):
                if lo == hi:
                    continue
                if shard[lo] != now:
                    now, held, index = shard[lo], [], None
                if kind[lo] == 0:
                    held.append(b.slice(lo, hi - lo))
                    continue
                if held:
                    held, index = [], indexed(held)
                if index is not None:
                    yield from searched(index, b.slice(lo, hi - lo))

    id_type = rows.schema["id"].dataType.simpleString()
    placed = unit.unionByName(asked).repartitionById(shards, F.col("shard")).sortWithinPartitions("shard", "kind", "id")
    return placed.mapInArrow(run, f"query {id_type}, neighbour {id_type}, cosine double")


def analogy(vectors: DataFrame, a: str, b: str, c: str, k: int = 5) -> DataFrame:
    """Words nearest to b - a + c."""
    got = {r["word"]: r["vec"] for r in vectors.filter(F.col("word").isin(a, b, c)).collect()}  # three rows
    aim = F.array(*[F.lit(float(y) - float(x) + float(z)) for x, y, z in zip(got[a], got[b], got[c], strict=True)])
    return vectors.filter(~F.col("word").isin(a, b, c)).select("word", numbers.cosine(F.col("vec"), aim).alias("cosine")).orderBy(F.desc("cosine"), "word").limit(k)


def pearson(scores: DataFrame, a: str, b: str) -> DataFrame:
    """r (null where one side is constant) and covered."""
    held = scores.filter(F.col(a).isNotNull() & F.col(b).isNotNull())
    return held.agg((F.covar_pop(a, b) / F.nullif(F.stddev_pop(a) * F.stddev_pop(b), F.lit(0.0))).alias("r"), F.count(F.lit(1)).alias("covered"))


def inversions(order: np.ndarray) -> int:
    """How many pairs of a sequence of distinct whole numbers stand in falling order: by their bits, from the highest."""
    x, total = np.unique(order, return_inverse=True)[1].astype(np.int64), 0
    for bit in range(max(int(len(x) - 1).bit_length(), 0) - 1, -1, -1):
        group, one = x >> (bit + 1), (x >> bit) & 1
        zeros = np.cumsum(1 - one)
        end = np.searchsorted(group, group, "right") - 1
        total += int((zeros[end] - zeros)[one == 1].sum())
        x = x[np.argsort(x >> bit, kind="stable")]
    return total


#: Rows that one task counts by itself.
KENDALL_BLOCK = 1 << 16


def kendall(scores: DataFrame, a: str, b: str, block: int = KENDALL_BLOCK) -> DataFrame:
    """tau_b and covered: agreeing less disagreeing pairs, ties taken out of the norm on their own side.

    Disagreeing pairs are the inversions of the places by ``b`` of rows placed by ``a``, ties placed as the other
    side is. Two rows of one block of places by ``a`` meet there; two of one block of places by ``b``, if not
    there; all others are counted from how many rows each two blocks share. No two rows are joined.
    """
    held = scores.filter(F.col(a).isNotNull() & F.col(b).isNotNull()).select(F.col(a).cast("double").alias("x"), F.col(b).cast("double").alias("y"))
    first = corpus.dense_ids(held, [F.asc("x"), F.asc("y")], "at")
    placed, path = scratch.written(corpus.dense_ids(first, [F.asc("y"), F.asc("at")], "to"), "placed")
    n = placed.count()
    block = max(block, -(-n // 2048))
    placed = placed.withColumns({"row": F.floor(F.col("at") / block), "col": F.floor(F.col("to") / block)})

    def within(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"d": [inversions(pdf.sort_values(["row", "at"])["to"].to_numpy())]})

    def across(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        # Within a block of rows the places rise, so that only rows of different blocks are counted.
        return pd.DataFrame({"d": [inversions(pdf.sort_values(["row", "to"])["to"].to_numpy())]})

    mine = placed.groupBy("row").applyInPandas(within, "d long").unionByName(placed.groupBy("col").applyInPandas(across, "d long")).agg(F.coalesce(F.sum("d"), F.lit(0))).first()[0]
    size = max(1, -(-n // block))
    cells = np.zeros((size, size))
    for c in placed.groupBy("row", "col").agg(F.count(F.lit(1)).alias("n")).collect():  # at most 2048 by 2048 blocks
        cells[c["row"], c["col"]] = c["n"]
    after = np.cumsum(cells[::-1], axis=0)[::-1] - cells  # rows of later blocks, by block of places
    before = np.cumsum(after, axis=1) - after  # and of earlier places
    away = int((cells * before).sum())
    two = lambda c: F.coalesce(F.sum(c * (c - 1) / 2), F.lit(0.0))
    m = F.col("m")
    ties = {k: placed.groupBy(*g).agg(F.count(F.lit(1)).cast("double").alias("m")).agg(two(m)).first()[0] for k, g in {"x": ["x"], "y": ["y"], "both": ["x", "y"]}.items()}
    scratch.dropped(scores.sparkSession, path)
    pairs = n * (n - 1) / 2
    norm = ((pairs - ties["x"]) * (pairs - ties["y"])) ** 0.5
    tau = (pairs - ties["x"] - ties["y"] + ties["both"] - 2 * (mine + away)) / norm if norm else None
    return scores.sparkSession.createDataFrame([(tau, n)], "tau double, covered long")


def bootstrap(scores: DataFrame, a: str, b: str, *key: str, draws: int = 200, level: float = 0.95, seed: int = 42) -> DataFrame:
    """low, high: an interval of the rank correlation, from resamples in which each pair counts a Poisson number of times.

    Ranks are those of the whole set. Each pair draws its own counts from its ``key``, so no row meets another.
    """
    held = scores.filter(F.col(a).isNotNull() & F.col(b).isNotNull())
    held = with_ranks(with_ranks(held.withColumns({"__x": F.col(a).cast("double"), "__y": F.col(b).cast("double")}), "__x", "__a"), "__y", "__b")
    counted = held.select(F.col("__a").alias("x"), F.col("__b").alias("y"), F.explode(F.sequence(F.lit(1), F.lit(draws))).alias("draw"), F.concat_ws("|", *[F.col(c).cast("string") for c in key]).alias("own"))
    u = numbers.uniform(seed, F.col("own"), F.col("draw"))
    # The Poisson law of mean 1, summed.
    upto = [0.36787944, 0.73575888, 0.91969860, 0.98101184, 0.99634015, 0.99940582]
    times = sum((u >= c).cast("int") for c in upto)
    w = counted.withColumn("w", times.cast("double")).filter("w > 0")
    m = lambda c: F.sum(F.col("w") * c) / F.sum("w")
    x, y = F.col("x"), F.col("y")
    cov = m(x * y) - m(x) * m(y)
    rho = cov / F.nullif(F.sqrt((m(x * x) - m(x) * m(x)) * (m(y * y) - m(y) * m(y))), F.lit(0.0))
    edge = (1 - level) / 2
    return w.groupBy("draw").agg(rho.alias("rho")).agg(F.percentile("rho", F.lit(edge)).alias("low"), F.percentile("rho", F.lit(1 - edge)).alias("high"))


def clusters(rows: DataFrame, vec: str, label: str, k: int, seed: int = 1) -> DataFrame:
    """k, silhouette, purity: k-means over vectors; purity is the share of rows whose label leads their cluster."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.evaluation import ClusteringEvaluator
    from pyspark.ml.functions import array_to_vector

    x = rows.select(array_to_vector(F.col(vec).cast("array<double>")).alias("features"), F.col(label).alias("label"))
    found, _ = scratch.written(KMeans(k=k, seed=seed).fit(x).transform(x), "clusters")
    silhouette = ClusteringEvaluator().evaluate(found)
    lead = found.groupBy("prediction", "label").agg(F.count(F.lit(1)).alias("n")).groupBy("prediction").agg(F.max("n").alias("lead"), F.sum("n").alias("n"))
    return lead.agg(F.lit(k).alias("k"), F.lit(float(silhouette)).alias("silhouette"), (F.sum("lead") / F.sum("n")).alias("purity"))
