"""Vectors in blocks: a stated query set against all rows, a block of rows and a pack of queries at a time."""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .. import scratch


def usable(vectors: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """id, vec (double), dim of rows that have an id and a vector of finite components; repeated rows once."""
    v = F.col(vec_col).cast("array<double>")
    bad = F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return vectors.filter(F.col(id_col).isNotNull() & v.isNotNull() & (F.size(v) > 0) & ~bad).select(F.col(id_col).cast("long").alias("id"), v.alias("vec"), F.size(v).alias("dim")).dropDuplicates(["id", "vec"])


def searched(
    rows: DataFrame,
    is_query: Column,
    index: Callable[[np.ndarray, np.ndarray], object],
    search: Callable[[object, np.ndarray, np.ndarray], list[tuple[int, np.ndarray, np.ndarray]]],
    k: int,
    score: str,
    block_rows: int,
    pack_rows: int,
) -> DataFrame:
    """query_id, rank, vec_id, score: the k highest scores of each query, ties to smaller ids.

    index(ids, vectors) is made once for each block and kept in the shared folder; search(index,
    ids, vectors) gives for each query the ids and scores of its best k rows of the block. Vectors
    of different length do not meet.
    """
    spark = rows.sparkSession
    rows, rows_path = scratch.written(rows, "vectors")
    counts = rows.agg(F.count(F.lit(1)), F.count(F.when(is_query, 1))).first()
    n_blocks, n_packs = max(1, -(-counts[0] // block_rows)), max(1, -(-counts[1] // pack_rows))
    # Few blocks are searched in several lanes each, so that all cores have work; results are the same.
    lanes = max(1, min(n_packs, -(-spark.sparkContext.defaultParallelism // n_blocks)))

    def matrix(pdf: pd.DataFrame) -> tuple[np.ndarray, np.ndarray]:
        pdf = pdf.sort_values("id", kind="stable")
        return pdf["id"].to_numpy(np.int64), np.array(pdf["vec"].tolist(), np.float64).reshape(len(pdf), -1)

    def built(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"dim": [key[0]], "block": [key[1]], "body": [pickle.dumps(index(*matrix(pdf)), 5)]})

    def packed(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"dim": [key[0]], "pack": [key[1]], "body": [pickle.dumps(matrix(pdf), 5)]})

    blocks, blocks_path = scratch.written(rows.withColumn("block", F.pmod(F.xxhash64("id"), F.lit(n_blocks)).cast("int")).groupBy("dim", "block").applyInPandas(built, "dim int, block int, body binary"), "blocks")
    packs, packs_path = scratch.written(rows.filter(is_query).withColumn("pack", F.pmod(F.xxhash64("id", F.lit(1)), F.lit(n_packs)).cast("int")).groupBy("dim", "pack").applyInPandas(packed, "dim int, pack int, body binary"), "packs")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held, key = None, None
        for pdf in batches:
            for dim, block, lane, pack, body in pdf[["dim", "block", "lane", "pack", "body"]].itertuples(index=False, name=None):
                if pack < 0:
                    held, key = pickle.loads(body), (dim, block, lane)
                    continue
                if key != (dim, block, lane):
                    continue  # no row of this length is in the block
                q, ids, scores = [], [], []
                for own, i, s in search(held, *pickle.loads(body)):
                    q.append(np.full(len(i), own, np.int64))
                    ids.append(i)
                    scores.append(s)
                if q:
                    yield pd.DataFrame({"query_id": np.concatenate(q), "vec_id": np.concatenate(ids), "score": np.concatenate(scores)})

    # A task is sent the index of its block once, and then all packs of queries that its lane serves.
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    indexes = blocks.withColumn("lane", every(lanes)).select("dim", "block", "lane", F.lit(-1).alias("pack"), "body")
    asked = packs.withColumn("lane", F.col("pack") % lanes).withColumn("block", every(n_blocks)).select("dim", "block", "lane", "pack", "body")
    work = indexes.unionByName(asked).repartitionById(n_blocks * lanes, (F.col("block") * lanes + F.col("lane")).cast("int")).sortWithinPartitions("block", "lane", "dim", "pack")
    best = work.mapInPandas(run, f"query_id long, vec_id long, score {score}")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    ranked = best.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
    out, _ = scratch.written(ranked, "nearest")
    scratch.dropped(spark, rows_path, blocks_path, packs_path)
    return out
