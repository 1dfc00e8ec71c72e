"""Exact top-k by inner product, from a bit-sliced index.

Each component of a vector is floor(SCALE * x), less the least such value of its dimension in the
block, so it is a whole number >= 0. The index keeps it by bit: one bitmap over the rows of a block
for each dimension and bit (a slice). A query's score is a sum of slices times powers of two; for a
negative weight the complement is added. All slices of one weight are reduced three to two by
bitmap arithmetic (sum and carry), weight by weight, until one slice is left for each bit of the
score. The k highest rows are then selected from the most significant slice downward; rows that are
still equal after the last slice tie, and the smaller ids are taken. Scores are exact integers.

Odd rows: rows without an id, or with a vector that is null, empty or holds null or non-finite
components, take no part; repeated rows count once; rows of another length do not meet; fewer rows
than k give fewer. Components times SCALE have to be below 2^31 in size.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import blocks

SCALE, K = 256, 5
BLOCK_ROWS, PACK_ROWS = 8192, 128


def quantised(v: np.ndarray, scale: int = SCALE) -> np.ndarray:
    return np.floor(v * float(scale)).astype(np.int64)


def sliced(ids: np.ndarray, v: np.ndarray, scale: int = SCALE) -> dict:
    """Bitmaps of a block whose rows are in ascending order of id."""
    x = quantised(v, scale)
    low = x.min(axis=0)
    x -= low
    bits = [int(m).bit_length() for m in x.max(axis=0)]
    words = -(-len(ids) // 64)
    rows, dims, place = [], [], []
    for d, n in enumerate(bits):
        for b in range(n):
            packed = np.packbits((x[:, d] >> b & 1).astype(np.uint8), bitorder="little")
            rows.append(np.pad(packed, (0, words * 8 - len(packed))).view(np.uint64))
            dims.append(d)
            place.append(b)
    slices = np.array(rows, np.uint64).reshape(len(rows), words)
    return {"ids": ids, "low": low, "top": (1 << np.array(bits, np.int64)) - 1, "slices": slices, "dims": np.array(dims, np.int64), "place": np.array(place, np.int64)}


def added(index: dict, q: np.ndarray) -> tuple[list[np.ndarray], int]:
    """Slices of the score from the lowest bit up, and the number to add to what they say."""
    size, both = np.abs(q), index["both"]
    negative = q[index["dims"]] < 0
    pick = np.arange(len(index["dims"])) + negative * len(index["dims"])
    base = int((q * index["low"]).sum() - (size * index["top"])[q < 0].sum())
    width = int(size.max(initial=0)).bit_length()
    weights = size[index["dims"]]
    waiting: list[list[np.ndarray]] = []
    for c in range(width):
        has = (weights >> c & 1).astype(bool)
        for b in np.unique(index["place"][has]).tolist():
            while len(waiting) <= b + c:
                waiting.append([])
            waiting[b + c].append(both[pick[has & (index["place"] == b)]])
    out, w = [], 0
    while w < len(waiting):
        at = np.concatenate(waiting[w]) if waiting[w] else np.empty((0, both.shape[1]), np.uint64)
        carries = []
        while len(at) > 1:
            k = len(at) // 3
            if k:
                a, b, c = at[:k], at[k : 2 * k], at[2 * k : 3 * k]
                odd = a ^ b
                carries.append((a & b) | (odd & c))
                at = np.concatenate([odd ^ c, at[3 * k :]])
            else:
                carries.append(at[:1] & at[1:])
                at = at[:1] ^ at[1:]
        out.append(at[0] if len(at) else np.zeros(both.shape[1], np.uint64))
        if carries:
            if len(waiting) == w + 1:
                waiting.append([])
            waiting[w + 1] += carries
        w += 1
    return out, base


def bits_of(bitmap: np.ndarray, most: int) -> np.ndarray:
    """Positions of the first set bits."""
    words = np.flatnonzero(bitmap)[:most]
    flat = np.unpackbits(bitmap[words].view(np.uint8), bitorder="little").reshape(len(words), 64)
    w, b = np.nonzero(flat)
    return (words[w] * 64 + b)[:most]


def highest(slices: list[np.ndarray], rows: np.ndarray, k: int) -> np.ndarray:
    """Positions of the k rows of greatest value among ``rows``, ties to the first."""
    sure, maybe = np.zeros_like(rows), rows
    taken = 0
    for s in reversed(slices):
        up = maybe & s
        n = int(np.bitwise_count(up).sum())
        if taken + n > k:
            maybe = up
        else:
            sure, taken, maybe = sure | up, taken + n, maybe & ~s
            if taken == k:
                return bits_of(sure, k)
    return np.concatenate([bits_of(sure, k), bits_of(maybe, k - taken)])


def top_k(index: dict, ids: np.ndarray, queries: np.ndarray, k: int = K, scale: int = SCALE) -> list[tuple[int, np.ndarray, np.ndarray]]:
    index["both"] = np.concatenate([index["slices"], ~index["slices"]])
    n = len(index["ids"])
    words = index["slices"].shape[1] if len(index["slices"]) else -(-n // 64)
    if not len(index["slices"]):
        index["both"] = np.empty((0, words), np.uint64)
    whole = np.pad(np.packbits(np.ones(n, np.uint8), bitorder="little"), (0, words * 8 - -(-n // 8))).view(np.uint64)
    out = []
    for own, q in zip(ids.tolist(), quantised(queries, scale), strict=True):
        slices, base = added(index, q)
        rows = whole.copy()
        lo, hi = np.searchsorted(index["ids"], [own, own + 1])
        for at in range(lo, hi):
            rows[at >> 6] &= ~(np.uint64(1) << np.uint64(at & 63))
        at = highest(slices, rows, k)
        values = np.zeros(len(at), np.int64)
        for w, s in enumerate(slices):
            values += ((s[at >> 6] >> (at & 63).astype(np.uint64)) & np.uint64(1)).astype(np.int64) << w
        out.append((own, index["ids"][at], values + base))
    return out


def exact_top_k(vectors: DataFrame, is_query: Column, k: int = K, scale: int = SCALE, id_col: str = "vec_id", vec_col: str = "embedding", block_rows: int = BLOCK_ROWS, pack_rows: int = PACK_ROWS) -> DataFrame:
    """query_id, rank, vec_id, score (integer inner product); ``is_query`` is an expression over ``id``."""
    rows = blocks.usable(vectors, id_col, vec_col)
    return blocks.searched(rows, is_query, lambda i, v: sliced(i, v, scale), lambda x, i, q: top_k(x, i, q, k, scale), k, "long", block_rows, pack_rows)
