"""Approximate nearest neighbours by vantage-point trees, one for each shard.

The largest inner product is the nearest point once every vector has one more component that makes
all of them equally long. A shard has a tree for each band of like norms (the longest at most
``BAND`` times the shortest), so that this component is small whatever the longest vector of the
shard, and a query is brought to the length of the band, which leaves the order of its products. A
tree node has a vantage point; its rows are halved by their distance to it and each half keeps the
least and greatest of these. A search takes the bands from the longest on. It first walks to one leaf
for a radius (the distance of the k-th best so far), then visits the tree: by the triangle inequality
a half is out of reach if its distances lie further from the query's own than the radius. ``factor``
times the radius is used; 1 is exact search, less prunes more and may miss. A band whose norm times
the query's is below the k-th best product holds nothing. Many queries walk a tree together, each
node with those that still reach it.

Equal vectors of a shard are one point with its smallest ids. Scores are recomputed for the points
kept, each in the same way, so equal vectors tie and smaller ids win.

Odd rows: rows without an id, or with a vector that is null, empty, zero or holds null or non-finite
components, take no part; repeated rows count once; fewer rows than k give fewer.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import blocks

K, FACTOR = 20, 0.2
LEAF, SHARD_ROWS, PACK_ROWS, SPARE = 128, 16_384, 256, 8
BAND = 1.05


def banded(norms: np.ndarray) -> list[tuple[int, int]]:
    """Slices of descending norms, each as long as its longest is at most BAND times its shortest."""
    out, lo = [], 0
    while lo < len(norms):
        hi = lo + int(np.searchsorted(-norms[lo:], -norms[lo] / BAND, "right"))
        out.append((lo, max(hi, lo + 1)))
        lo = out[-1][1]
    return out


def grown(ids: np.ndarray, v: np.ndarray, k: int = K, leaf: int = LEAF, seed: int = 5) -> dict:
    """A shard's trees; ids ascend. Rows are reordered so that every node is a slice of them; roots: (node, norm) of each band."""
    points, first, back, times = np.unique(v, axis=0, return_index=True, return_inverse=True, return_counts=True)
    order = np.argsort(back, kind="stable")
    start = np.concatenate([[0], np.cumsum(times)])
    owners = [ids[order[start[p] : min(start[p + 1], start[p] + k + 1)]] for p in range(len(points))]
    norm = np.sqrt((points**2).sum(axis=1))
    place = np.argsort(-norm, kind="stable")
    bands = banded(norm[place])
    far = np.empty(len(points))
    for lo, hi in bands:
        far[place[lo:hi]] = norm[place[lo]]
    space = np.column_stack([points, np.sqrt(np.maximum(far**2 - norm**2, 0.0))])
    draw, nodes = np.random.default_rng(seed), []

    def grow(lo: int, hi: int) -> int:
        me = len(nodes)
        nodes.append(None)
        if hi - lo <= leaf:
            nodes[me] = (lo, hi, None, None)
            return me
        vantage = int(place[lo + int(draw.integers(hi - lo))])
        d = np.sqrt(((space[place[lo:hi]] - space[vantage]) ** 2).sum(axis=1))
        by = np.argsort(d, kind="stable")
        place[lo:hi], d, mid = place[lo:hi][by], d[by], (hi - lo) // 2
        bounds = (float(d[0]), float(d[mid - 1]), float(d[mid]), float(d[-1]))
        nodes[me] = (lo, hi, (vantage, *bounds), (grow(lo, lo + mid), grow(lo + mid, hi)))
        return me

    longest = [float(norm[place[lo]]) for lo, _ in bands]
    roots = [(grow(lo, hi), r) for (lo, hi), r in zip(bands, longest, strict=True)]
    rank = np.empty(len(points), np.int64)
    rank[place] = np.arange(len(points))
    nodes = [(lo, hi, cut and (int(rank[cut[0]]), *cut[1:]), kids) for lo, hi, cut, kids in nodes]
    return {"points": points[place], "space": space[place], "owners": [owners[p] for p in place], "nodes": nodes, "roots": roots}


class Walk:
    def __init__(self, tree: dict, queries: np.ndarray, k: int, factor: float) -> None:
        self.tree, self.q, self.factor = tree, queries, factor
        self.k = min(k + 1 + SPARE, len(tree["points"]))
        self.norm = np.sqrt((queries**2).sum(axis=1))
        self.far, self.scale = 0.0, np.ones(len(queries))
        self.best = np.full((len(queries), self.k), -np.inf)
        self.at = np.full((len(queries), self.k), -1, np.int64)
        self.radius = np.full(len(queries), np.inf)
        self.met = np.zeros(len(queries), np.int64)
        self.kth = min(k, self.k - 1)  # one more than k, as a query may meet itself
        self.home = np.full(len(queries), -1, np.int64)

    def distance(self, who: np.ndarray, point: int) -> np.ndarray:
        s = self.q[who] @ self.tree["points"][point]
        return self.apart(s, who)

    def apart(self, scores: np.ndarray, who: np.ndarray) -> np.ndarray:
        """Distance in the band, where query and point are ``far`` long, of an inner product."""
        return np.sqrt(np.maximum(2 * self.far**2 - 2 * scores * self.scale[who], 0.0))

    def enter(self, node: int, far: float) -> None:
        """Searches a band for all queries that it can still serve."""
        who = np.flatnonzero(~(self.best[:, self.kth] > self.norm * far * (1 + 1e-9)))
        self.far, self.scale = far, far / self.norm
        self.radius[who] = self.apart(self.best[who, self.kth], who)
        self.home[:] = -1
        self.first(node, who)
        self.visit(node, who)

    def meet(self, node: int, who: np.ndarray) -> None:
        lo, hi, _, _ = self.tree["nodes"][node]
        scores = self.q[who] @ self.tree["points"][lo:hi].T
        self.met[who] += hi - lo
        row, col = np.nonzero(scores > self.best[who, -1:])
        if not len(row):
            return
        # Only products that beat a query's last are sorted in, which are few once it has met its own leaf.
        mine, times = np.unique(row, return_counts=True)
        line = np.repeat(np.arange(len(mine)), times)
        nth = np.arange(len(row)) - np.repeat(np.cumsum(times) - times, times)
        who, wide = who[mine], (len(mine), int(times.max()))
        new, spot = np.full(wide, -np.inf), np.full(wide, -1, np.int64)
        new[line, nth], spot[line, nth] = scores[row, col], lo + col
        every = np.concatenate([self.best[who], new], axis=1)
        place = np.concatenate([self.at[who], spot], axis=1)
        by = np.argsort(-every, axis=1, kind="stable")[:, : self.k]
        self.best[who], self.at[who] = np.take_along_axis(every, by, 1), np.take_along_axis(place, by, 1)
        self.radius[who] = self.apart(self.best[who, self.kth], who)

    def first(self, node: int, who: np.ndarray) -> None:
        """Each query's nearest leaf."""
        _, _, cut, kids = self.tree["nodes"][node]
        if not len(who):
            return
        if cut is None:
            self.home[who] = node
            self.meet(node, who)
            return
        d = self.distance(who, cut[0])
        near = d <= (cut[2] + cut[3]) / 2
        self.first(kids[0], who[near])
        self.first(kids[1], who[~near])

    def visit(self, node: int, who: np.ndarray) -> None:
        _, _, cut, kids = self.tree["nodes"][node]
        if cut is None:
            who = who[self.home[who] != node]
            if len(who):
                self.meet(node, who)
            return
        d = self.distance(who, cut[0])
        near = d <= (cut[2] + cut[3]) / 2
        # All that reach a half visit it together, that of most queries first: four groups at each node would part a pack into single queries.
        start = int(near.sum() * 2 < len(who))
        for half in (start, 1 - start):
            gap = np.maximum(cut[1 + 2 * half] - d, d - cut[2 + 2 * half])
            go = who[gap <= self.factor * self.radius[who] + 1e-9 * self.far]
            if len(go):
                self.visit(kids[half], go)


def nearest(tree: dict, ids: np.ndarray, queries: np.ndarray, k: int = K, factor: float = FACTOR) -> list[tuple[int, np.ndarray, np.ndarray]]:
    walk = Walk(tree, queries, k, factor)
    for root, far in tree["roots"]:
        walk.enter(root, far)
    out = []
    for own, q, at in zip(ids.tolist(), queries, walk.at, strict=True):
        at = at[at >= 0]
        scores = (tree["points"][at] * q).sum(axis=1)
        owners = [tree["owners"][p] for p in at.tolist()]
        i, s = np.concatenate(owners), np.repeat(scores, [len(o) for o in owners])
        keep = i != own
        i, s = i[keep], s[keep]
        by = np.lexsort((i, -s))[:k]
        out.append((own, i[by], s[by]))
    return out


def nearest_neighbours(vectors: DataFrame, is_query: Column, k: int = K, factor: float = FACTOR, id_col: str = "vec_id", vec_col: str = "embedding", shard_rows: int = SHARD_ROWS, pack_rows: int = PACK_ROWS) -> DataFrame:
    """query_id, rank, vec_id, score (inner product); ``is_query`` is an expression over ``id``."""
    rows = blocks.usable(vectors, id_col, vec_col).filter(F.exists("vec", lambda x: x != 0))
    return blocks.searched(rows, is_query, lambda i, v: grown(i, v, k), lambda t, i, q: nearest(t, i, q, k, factor), k, "double", shard_rows, pack_rows)
