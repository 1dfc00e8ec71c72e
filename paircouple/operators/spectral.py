"""Leading right singular vectors of a sparse matrix whose rows are a DataFrame, by subspace iteration.

The basis (columns by as many vectors as are sought, and a few more) is broadcast, checked against
BASIS_BYTES. Each round one pass over the rows multiplies the basis by the matrix and its transpose;
tasks add up what they see and send blocks of columns, which are summed as a stream.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame

from .. import scratch

#: Bytes of the basis that the driver may hold and send.
BASIS_BYTES = 1 << 28
#: Columns of a block.
BLOCK = 4096
EXTRA = 8


def arrays(b: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Columns and values of each row of a batch with arrays ids and xs."""
    ids, xs = b.column("ids"), b.column("xs")
    cuts = ids.offsets.to_numpy() - ids.offsets[0].as_py()
    col, x = ids.flatten().to_numpy(), xs.flatten().to_numpy()
    for lo, hi in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
        yield col[lo:hi], x[lo:hi]


def _once(col: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A row's columns in order, each once."""
    if (col[1:] > col[:-1]).all():
        return col, x
    at, place = np.unique(col, return_inverse=True)
    return at, np.bincount(place, x, len(at))


def product(batches: Iterator[pa.RecordBatch], basis: np.ndarray) -> np.ndarray | None:
    """The basis times the matrix and its transpose, row by row: beside the sums only the products of one row are held."""
    total = None
    for b in batches:
        for col, x in arrays(b):
            if not len(col):
                continue
            total = np.zeros_like(basis) if total is None else total
            col, x = _once(col, x)
            total[col] += x[:, None] * (x @ basis.take(col, axis=0))
    return total


def _orthonormal(y: np.ndarray) -> np.ndarray:
    """A basis of the columns' span, in the place of ``y``: by two Cholesky factors of small matrices, or as a new one where they lose digits."""
    whole = y.copy() if len(y) < BLOCK else None
    for _ in range(2):
        try:
            turn = np.linalg.inv(np.linalg.cholesky(y.T @ y)).T
        except np.linalg.LinAlgError:
            return np.linalg.qr(y if whole is None else whole)[0]
        for lo in range(0, len(y), BLOCK):
            y[lo : lo + BLOCK] = y[lo : lo + BLOCK] @ turn
    return y if np.allclose(y.T @ y, np.eye(y.shape[1]), atol=1e-12) else np.linalg.qr(y if whole is None else whole)[0]


def _applied(rows: DataFrame, q: np.ndarray, entries: Callable) -> np.ndarray:
    """A symmetric matrix times the basis: each task gives back the rows that it has, or its stretches of them."""
    sent = rows.sparkSession.sparkContext.broadcast(q)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        basis = sent.value
        for b in batches:
            for row, first, col, x in entries(b):
                kept = int(np.searchsorted(row, len(basis)))  # what lies behind the last column has no value
                cuts = np.r_[first, len(col)][: kept + 1].tolist()
                beside, part = basis.take(np.minimum(col[: cuts[-1]], len(basis) - 1), axis=0), np.empty((kept, basis.shape[1]))
                for k, (lo, hi) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)):
                    np.dot(x[lo:hi], beside[lo:hi], out=part[k])
                yield pa.RecordBatch.from_arrays([pa.array([row[:kept].tobytes()], pa.binary()), pa.array([part.tobytes()], pa.binary())], ["row", "body"])

    made, path = scratch.written(rows.mapInArrow(run, "row binary, body binary"), "product")
    out = np.zeros_like(q)
    for row, body in made.toLocalIterator():  # the driver holds a part of them beside their sum
        out[np.frombuffer(row, np.int64)] += np.frombuffer(body, np.float64).reshape(-1, q.shape[1])
    scratch.dropped(rows.sparkSession, path)
    sent.destroy()
    return out


def right_vectors(rows: DataFrame, size: int, dim: int, rounds: int = 5, seed: int = 42, symmetric: Callable | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Vectors (size by dim) and singular values of rows with ids array<int> and xs array<double>, largest first.

    symmetric: of a matrix that is its own transpose, what reads a batch of ``rows`` as rows of the matrix in order, or
    stretches of them: their numbers, where they begin, and the columns and values of all. Then a round is two products,
    each of which gives a row once, and no sums of tasks are shuffled.
    """
    wide = min(dim + EXTRA, size)
    if size * wide * 8 > BASIS_BYTES:
        raise ValueError(f"{size} columns by {wide} exceed a basis of {BASIS_BYTES} bytes")
    dim = min(dim, size)
    sc = rows.sparkSession.sparkContext
    q = np.linalg.qr(np.random.default_rng(seed).normal(size=(size, wide)))[0]

    def multiplied(q: np.ndarray) -> np.ndarray:
        sent = sc.broadcast(q)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total = product(batches, sent.value)
            if total is not None:
                for lo in range(0, len(total), BLOCK):
                    if total[lo : lo + BLOCK].any():
                        yield pa.RecordBatch.from_arrays([pa.array([lo // BLOCK], pa.int32()), pa.array([total[lo : lo + BLOCK].tobytes()], pa.binary())], ["block", "body"])

        def added(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            held: dict[int, np.ndarray] = {}
            for pdf in batches:
                for k, body in zip(pdf["block"], pdf["body"], strict=True):
                    x = np.frombuffer(body, np.float64)
                    held[k] = held[k] + x if k in held else x
            if held:
                yield pd.DataFrame({"block": list(held), "body": [x.tobytes() for x in held.values()]})

        out = np.zeros_like(q)
        for r in rows.mapInArrow(run, "block int, body binary").repartition("block").mapInPandas(added, "block int, body binary").collect():
            lo = r["block"] * BLOCK
            out[lo : lo + BLOCK] = np.frombuffer(r["body"], np.float64).reshape(-1, q.shape[1])
        sent.destroy()
        return out

    if symmetric is None:
        for _ in range(rounds):
            q = np.linalg.qr(multiplied(q))[0]
        values, turn = np.linalg.eigh(q.T @ multiplied(q))
    else:
        for _ in range(2 * rounds):
            q = _orthonormal(_applied(rows, q, symmetric))
        y = _applied(rows, q, symmetric)
        values, turn = np.linalg.eigh(y.T @ y)
    best = np.argsort(-values)[:dim]
    v = q @ turn[:, best]
    v = v * np.where(v[np.abs(v).argmax(axis=0), np.arange(len(best))] < 0, -1, 1)  # the largest entry of a vector is positive
    return v, np.sqrt(np.maximum(values[best], 0))


def as_frame(rows: DataFrame, v: np.ndarray, scale: np.ndarray) -> DataFrame:
    """word_id, vec: the vectors' rows, each column times its scale."""
    body = pa.table({"word_id": pa.array(np.arange(len(v), dtype=np.int64)), "vec": pa.array(list((v * scale).astype(np.float64)), pa.list_(pa.float64()))})
    return rows.sparkSession.createDataFrame(body)
