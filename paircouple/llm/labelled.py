"""What the two classifiers share: which rows may be learned from, and scoring in batches."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .columns import unused
from .slices import cuts, mapped

FOLDS = 5


def held_out(id_col: str = "doc_id"):
    """True for rows whose crc32 of the id as text leaves no remainder, and for rows without an id."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % FOLDS == 0, F.lit(True))


def sample(docs: DataFrame, labels: DataFrame, label: str, rows: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """At most ``rows`` labelled documents that may be learned from, the first by digest of the id: id, text, y, turn (0 or 1)."""
    digest = F.md5(F.col(id_col).cast("string"))
    known = labels.filter(F.col(label).isNotNull() & F.col(id_col).isNotNull() & ~held_out(id_col)).groupBy(id_col).agg(F.max(label).cast("int").alias("y"))
    chosen = known.orderBy(digest, id_col).limit(rows).withColumn("turn", F.pmod(F.xxhash64(id_col), F.lit(2)).cast("int"))
    own = docs.select(F.col(id_col), F.col(text_col).cast("string").alias("text"))
    return own.join(F.broadcast(chosen), id_col).select(F.col(id_col).alias("id"), "text", "y", "turn")


def features_of(rows: DataFrame, features: Callable[[str], list[float]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Features, labels and turns of a bounded sample, in order of id: only numbers reach the driver."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            yield pd.DataFrame({"id": pdf["id"], "y": pdf["y"], "turn": pdf["turn"], "x": [features(t or "") for t in pdf["text"].tolist()]})

    got = mapped(rows, run, f"id {rows.schema['id'].dataType.simpleString()}, y int, turn int, x array<double>").toPandas().sort_values("id", kind="stable")
    width = len(features(""))
    return np.array(got["x"].tolist(), np.float64).reshape(-1, width), got["y"].to_numpy(np.float64), got["turn"].to_numpy()


def marks(columns: list[str]) -> tuple[str, str]:
    """Names of the columns that ``scored`` adds to rows of such columns, when it keeps them."""
    score, predicted = unused(columns, "score", "predicted")
    return score, predicted


def scored(docs: DataFrame, features: Callable[[str], list[float]], predict: Callable[[np.ndarray], np.ndarray], at: float, id_col: str = "doc_id", text_col: str = "text", keep: bool = False) -> DataFrame:
    """doc_id, held_out, score, predicted of every whole text; with ``keep`` all columns of ``docs`` whatever their names, and the last two under the names of ``marks``."""
    score, predicted = marks(docs.columns) if keep else ("score", "predicted")
    (whole,) = unused([*docs.columns, score, predicted], "whole_text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo, n in cuts(b):
                part = b.slice(lo, n)
                x = np.array([features(t or "") for t in part.column(whole).to_pylist()], np.float64)
                got = predict(x)
                names = [c for c in part.schema.names if c != whole]
                yield pa.RecordBatch.from_arrays([*[part.column(c) for c in names], pa.array(got, pa.float64()), pa.array((got >= at).astype(np.int32))], [*names, score, predicted])

    own = docs if keep else docs.select(F.col(id_col).alias("doc_id"), held_out(id_col).alias("held_out"), F.col(text_col))
    own = own.withColumn(whole, F.col(text_col).cast("string"))
    own = own if keep else own.select("doc_id", "held_out", whole)
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in own.schema if f.name != whole)
    return own.mapInArrow(run, f"{kinds}, `{score}` double, `{predicted}` int")
