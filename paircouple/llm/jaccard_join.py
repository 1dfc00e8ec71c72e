"""Near duplicates: a self-join on the Jaccard similarity of word n-grams, by a MinHash LSH forest.

Each of several trees gives a text a label of independent MinHash values. The labels of a tree, sorted,
are a trie: two texts of similarity s share a prefix of d values of a tree with probability s^d, so a
long prefix finds only near copies and a short one more. The forest is kept as a table sorted by tree
and label, without the branches that hold a single text at the shortest prefix there may be.

The join starts from the longest prefix. Texts below one trie node of that depth are candidates and
are verified exactly. Then it looks at what was found: a link of similarity s is met at depth d in some
tree with probability P = 1 - (1 - s^d)^trees, so each one found stands for (1 - P) / P that were not,
and three links at the threshold itself are taken to be there that none was found of (the bound of 95 %
for what was never seen). While the recall so estimated is below the target, the prefix is shortened by
one value and only pairs that no longer prefix joined are looked at. At the shortest depth the target
holds even if all links were at the threshold. So texts whose copies are close stop early, and texts
with many links near the threshold go down as far as it takes.

Exact copies of a text are one representative with a count. A node whose members another tree has
together too is looked at once, one that a longer prefix does not part not again, and a pair only in the
first tree that joins it. Members of a heavy node are dealt into blocks and the node's work into pairs
of blocks, so no task holds a whole node; a pair of blocks returns, for each member, how many documents
it is linked with and the least key it is connected with - never the pairs. All links are verified and
counted; none is dropped or capped.

Result: a row for each row of the documents: doc_id, class_id (the least id it is connected with by
links), n_links (other documents whose similarity is at least the threshold, exact copies included),
key (a digest of the text).

Odd rows: texts are lower-cased and split at white space; a text of fewer than n words is one
shingle, the words it has; a null text or one without words has no links and its own id as class; a
null id is a class of null unless a member has an id; repeated rows are copies; other columns of
the documents are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import scratch
from .columns import unused
from .components import components
from .slices import mapped

WORDS, THRESHOLD = 5, 0.8
TREES, LONGEST, RECALL, SEED = 20, 6, 0.999999, 7
#: Expected lost links that are as good as none, and links assumed at the threshold that were not seen.
NEGLIGIBLE, UNSEEN = 1e-4, 3.0
#: Bins of the similarities of the links that were found.
BINS = 40
#: Shingles of one block of a node; each member counts MEMBER more, which bounds the members too.
BLOCK, MEMBER = 400_000, 200
REMEMBERED = 120_000
#: Bytes of one value of a label.
VALUE = 4


def met(similarity: float, depth: int, trees: int) -> float:
    """The chance that some tree joins a pair at a depth."""
    return 1 - (1 - similarity**depth) ** trees


def shortest_prefix(trees: int = TREES, longest: int = LONGEST, threshold: float = THRESHOLD, recall: float = RECALL) -> int:
    """The longest prefix at which links are met with the target recall even if all are at the threshold."""
    return next((d for d in range(longest, 1, -1) if met(threshold, d, trees) >= recall), 1)


def enough(found: np.ndarray, depth: int, trees: int = TREES, threshold: float = THRESHOLD, recall: float = RECALL) -> bool:
    """Whether the links found down to a depth, by bins of similarity from the threshold to 1, are all but the share that the target leaves."""
    p = np.array([met(threshold + (1 - threshold) * k / len(found), depth, trees) for k in range(len(found))])
    lost = float((found * (1 - p) / p).sum()) + UNSEEN * (1 - p[0]) / p[0]
    return lost <= NEGLIGIBLE or found.sum() / (found.sum() + lost) >= recall


def _stirred(x: np.ndarray) -> np.ndarray:
    """A mixing of 64 bits that loses nothing."""
    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0x9E3779B97F4A7C15)
    x = x ^ (x >> np.uint64(29))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(32))


class Shingler:
    def __init__(self, words: int, trees: int, depth: int, seed: int) -> None:
        self.n, self.trees, self.depth = words, trees, depth
        draw = np.random.default_rng(seed)
        self.mul = draw.integers(1, 1 << 63, trees * depth, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        self.add = draw.integers(0, 1 << 63, trees * depth, dtype=np.uint64)
        self.weights = draw.integers(1, 1 << 63, words, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        self.hashes: dict[str, int] = {}

    def shingles(self, text: str) -> np.ndarray:
        """Sorted distinct 64-bit hashes of the word n-grams."""
        words = text.lower().split()
        if not words:
            return np.empty(0, np.uint64)
        seen = self.hashes
        if len(seen) > REMEMBERED:
            seen.clear()
        got = list(map(seen.get, words))
        if None in got:
            for k, h in enumerate(got):
                if h is None:
                    got[k] = seen[words[k]] = xxhash.xxh64_intdigest(words[k])
        ids = np.array(got, np.uint64)
        n = min(self.n, len(ids))
        h = np.zeros(len(ids) - n + 1, np.uint64)
        for k in range(n):
            h = _stirred(h + ids[k : len(ids) - n + 1 + k] * self.weights[k])
        return np.unique(h)

    def labels(self, shingles: np.ndarray) -> bytes:
        """The label of each tree, the first value first."""
        least = np.full(len(self.mul), np.iinfo(np.uint64).max, np.uint64)
        for lo in range(0, len(shingles), 1024):
            least = np.minimum(least, (shingles[lo : lo + 1024, None] * self.mul + self.add).min(axis=0))
        return (least >> np.uint64(32)).astype(">u4").tobytes()


def _texts(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))


def signatures(docs: DataFrame, make: Shingler, id_col: str, text_col: str) -> DataFrame:
    """doc_id, key (128-bit digest of the text), n (shingles), labels."""

    def rows(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            key, n, labels = [], [], []
            for text in pdf["text"].tolist():
                text = text or ""
                s = make.shingles(text)
                key.append(hashlib.md5(text.encode()).hexdigest())
                n.append(len(s))
                labels.append(make.labels(s) if len(s) else None)
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "key": key, "n": np.array(n, np.int32), "labels": labels})

    return mapped(_texts(docs, id_col, text_col), rows, f"doc_id {docs.schema[id_col].dataType.simpleString()}, key string, n int, labels binary")


def nodes_at(labels: np.ndarray, depth: int) -> np.ndarray:
    """Numbers of the trie nodes (texts by trees) of labels (texts, trees, values) cut to a depth."""
    node = np.zeros(labels.shape[:2], np.uint64)
    for level in range(depth):
        node = _stirred(node + labels[:, :, level].astype(np.uint64) + np.uint64(1))
    return node


def links_within(sizes: np.ndarray, labels: np.ndarray, sets: list[np.ndarray], tree: int, depth: int, side: np.ndarray | None, threshold: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Verified links (i, j) and their similarities among members of one node, or between its two blocks, that
    ``tree`` is the first to join at this depth and no tree has joined at a greater one."""
    g = len(sizes)
    if side is None:
        own = np.triu(np.ones((g, g), bool), 1)
    else:
        own = (side[:, None] == 0) & (side[None, :] == 1)
    own &= np.minimum.outer(sizes, sizes) >= threshold * np.maximum.outer(sizes, sizes)
    here = nodes_at(labels, depth)
    before = [here[:, s] for s in range(tree)]
    if depth < labels.shape[2]:
        before += list(nodes_at(labels, depth + 1).T)
    for column in before:
        if not own.any():
            break
        own &= column[:, None] != column[None, :]
    i, j = np.nonzero(own)
    if not len(i):
        return i, j, np.empty(0)
    if len(i) * 40 < g * g or len(i) < 64:
        inter = np.fromiter((len(np.intersect1d(sets[a], sets[b], assume_unique=True)) for a, b in zip(i.tolist(), j.tolist(), strict=True)), np.int64, len(i))
    else:
        owner = np.repeat(np.arange(g), sizes)
        _, col, times = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
        shared = times[col] > 1
        owner, col = owner[shared], col[shared]
        order = np.argsort(col, kind="stable")
        owner, col = owner[order], np.unique(col[order], return_inverse=True)[1]
        both = np.zeros((g, g), np.float32)
        for lo in range(0, int(col[-1]) + 1 if len(col) else 0, 4096):
            a, b = np.searchsorted(col, [lo, lo + 4096])
            m = np.zeros((g, 4096), np.float32)
            m[owner[a:b], col[a:b] - lo] = 1
            both += m @ m.T
        inter = both[i, j].astype(np.int64)
    similar = inter / (sizes[i] + sizes[j] - inter)
    good = similar >= threshold
    return i[good], j[good], similar[good]


def _summed(i: np.ndarray, j: np.ndarray, keys: list[str], copies: np.ndarray) -> tuple[list[str], list[str], list[int]]:
    """For each linked member: its key, the least key it is connected with here, its linked documents."""
    count = np.zeros(len(keys), np.int64)
    np.add.at(count, i, copies[j])
    np.add.at(count, j, copies[i])
    order = np.argsort(np.array(keys), kind="stable")
    label = np.empty(len(keys), np.int64)
    label[order] = np.arange(len(keys))
    while True:
        low = np.minimum(label[i], label[j])
        new = label.copy()
        np.minimum.at(new, i, low)
        np.minimum.at(new, j, low)
        if (new == label).all():
            break
        label = new
    at = np.unique(np.concatenate([i, j]))
    return [keys[k] for k in at], [keys[order[label[k]]] for k in at], count[at].tolist()


def near_duplicates(docs: DataFrame, words: int = WORDS, threshold: float = THRESHOLD, trees: int = TREES, recall: float = RECALL, seed: int = SEED, id_col: str = "doc_id", text_col: str = "text", longest: int = LONGEST, depths: list[int] | None = None) -> DataFrame:
    """doc_id, class_id, n_links, key. ``depths``, if given, is told the lengths of prefix that were looked at."""
    spark = docs.sparkSession
    make = Shingler(words, trees, longest, seed)
    floor, wide = shortest_prefix(trees, longest, threshold, recall), VALUE * longest
    signed, signed_path = scratch.written(signatures(docs, make, id_col, text_col), "signatures")
    texts, texts_path = scratch.written(signed.groupBy("key").agg(F.min("doc_id").alias("least"), F.count(F.lit(1)).alias("copies"), F.max("n").alias("n"), F.first("labels").alias("labels")), "texts")
    label = F.expr(f"substring(labels, tree * {wide} + 1, {wide})")
    every = texts.filter("n > 0").select("key", "n", "labels", F.explode(F.sequence(F.lit(0), F.lit(trees - 1))).alias("tree")).select("key", "n", "tree", label.alias("label"))
    cut = lambda d: F.substring("label", 1, VALUE * d)
    # Branches with two texts or more at the shortest prefix, sorted: what any depth can join.
    shared = every.groupBy("tree", cut(floor).alias("root")).agg(F.count(F.lit(1)).alias("g")).filter("g > 1").select("tree", "root")
    kept = every.withColumn("root", cut(floor)).join(shared, ["tree", "root"]).select("tree", "label", "key", "n")
    forest, forest_path = scratch.written(kept.repartitionByRange("tree", "label", "key").sortWithinPartitions("tree", "label", "key"), "forest")
    # Texts of the forest get their shingles, once.
    wanted = forest.select("key").distinct().join(texts.select("key", "least", "copies", "labels"), "key")
    source = _texts(docs, id_col, text_col).withColumn("key", F.md5(F.coalesce("text", F.lit(""))))
    source = source.join(wanted, (source["key"] == wanted["key"]) & source["doc_id"].eqNullSafe(wanted["least"])).select(wanted["key"], "text", "copies", "labels")

    def shingled(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            yield pd.DataFrame({"key": pdf["key"], "copies": pdf["copies"], "labels": pdf["labels"], "shingles": [make.shingles(t or "").tobytes() for t in pdf["text"].tolist()]})

    shingles, shingles_path = scratch.written(mapped(source, shingled, "key string, copies long, labels binary, shingles binary"), "shingles")
    found, paths, seen = None, [], np.zeros(BINS)
    for depth in range(longest, floor - 1, -1):
        work, work_path = scratch.written(_work(forest, depth, longest, cut), "trie-work")
        links, path = scratch.written(_verified(work.join(shingles, "key"), depth, longest, trees, threshold), "links-found")
        scratch.dropped(spark, work_path)
        paths.append(path)
        for r in links.filter("key IS NULL").groupBy("root").agg(F.sum("links").alias("n")).collect():  # a row for each bin
            seen[int(r["root"])] += r["n"]
        links = links.filter("key IS NOT NULL")
        found = links if found is None else found.unionByName(links)
        if depths is not None:
            depths.append(depth)
        if enough(seen, depth, trees, threshold, recall):
            break
    roots = components(found.select(F.col("key").alias("u"), F.col("root").alias("v")))
    counts = found.groupBy("key").agg(F.sum("links").alias("links"))
    known = texts.select("key", "least", "copies").join(counts, "key", "left").join(roots.withColumnRenamed("v", "key"), "key", "left").withColumn("root", F.coalesce("root", "key"))
    classes = known.groupBy("root").agg(F.min("least").alias("class_id"))
    known = known.join(classes, "root").select("key", "class_id", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"))
    empty = F.col("n") == 0
    out = signed.select("doc_id", "key", "n").join(known, "key").select("doc_id", F.when(empty, F.col("doc_id")).otherwise(F.col("class_id")).alias("class_id"), F.when(empty, 0).otherwise(F.col("n_links")).cast("long").alias("n_links"), "key")
    out, _ = scratch.written(out, "near-duplicates")
    scratch.dropped(spark, signed_path, texts_path, forest_path, shingles_path, *paths)
    return out


def _work(forest: DataFrame, depth: int, longest: int, cut) -> DataFrame:
    """key, tree, node, low, high, own: the members of each node of a depth that may join new pairs, dealt into pairs of blocks."""
    node = forest.withColumn("node", cut(depth))
    parted = [] if depth == longest else [(F.min(cut(depth + 1)) != F.max(cut(depth + 1))).alias("parted")]
    sets = node.groupBy("tree", "node").agg(F.count(F.lit(1)).alias("g"), F.bit_xor(F.xxhash64("key")).alias("x"), F.bit_xor(F.xxhash64("key", F.lit(1))).alias("y"), F.sum(F.col("n") + MEMBER).alias("load"), *parted).filter("g > 1")
    if parted:
        sets = sets.filter("parted")
    sets = sets.groupBy("g", "x", "y").agg(F.min(F.struct("tree", "node", "load")).alias("s")).select("s.tree", "s.node", F.ceil(F.col("s.load") / BLOCK).cast("int").alias("blocks"))
    own = F.pmod(F.xxhash64("key"), F.col("blocks"))
    dealt = node.join(sets, ["tree", "node"]).withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    return dealt.select("key", "tree", "node", F.least("own", "other").cast("int").alias("low"), F.greatest("own", "other").cast("int").alias("high"), F.col("own").cast("int").alias("own"))


def _verified(work: DataFrame, depth: int, longest: int, trees: int, threshold: float) -> DataFrame:
    """key, root, links of linked members; and, with a null key, the links of each bin of similarity (its number as root)."""
    names = ("key", "root", "links")

    def verify(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[tuple] = []
        out: tuple[list, list, list] = ([], [], [])
        bins = np.zeros(BINS, np.int64)

        def done() -> None:
            rows = list({r[5]: r for r in held}.values())  # a row of the documents may be there twice
            if len(rows) > 1:
                sets = [np.frombuffer(r[8], np.uint64) for r in rows]
                sizes = np.fromiter(map(len, sets), np.int64, len(sets))
                labels = np.frombuffer(b"".join(r[7] for r in rows), ">u4").reshape(len(rows), trees, longest)
                side = None if rows[0][2] == rows[0][3] else np.array([r[4] != r[2] for r in rows], np.int8)
                i, j, similar = links_within(sizes, labels, sets, rows[0][0], depth, side, threshold)
                if len(i):
                    np.add.at(bins, np.clip(((similar - threshold) / (1 - threshold) * BINS).astype(int), 0, BINS - 1) if threshold < 1 else np.zeros(len(i), int), 1)
                    for into, got in zip(out, _summed(i, j, [r[5] for r in rows], np.array([r[6] for r in rows], np.int64)), strict=True):
                        into.extend(got)
            held.clear()

        for pdf in batches:
            for row in pdf.itertuples(index=False, name=None):
                if held and held[0][:4] != row[:4]:
                    done()
                held.append(row)
            if len(out[0]) > 20_000:
                yield pd.DataFrame(dict(zip(names, out, strict=True)))
                out = ([], [], [])
        done()
        for k in np.flatnonzero(bins).tolist():
            for into, x in zip(out, (None, str(k), int(bins[k])), strict=True):
                into.append(x)
        if out[0]:
            yield pd.DataFrame(dict(zip(names, out, strict=True)))

    jobs = work.withColumn("job", F.xxhash64("tree", "node", "low", "high")).select("tree", "node", "low", "high", "own", "key", "copies", "labels", "shingles", "job")
    placed = jobs.repartition("job").sortWithinPartitions("job", "tree", "node", "low", "high").drop("job")
    return mapped(placed, verify, "key string, root string, links long")


def one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """The documents that stay: of each class the one whose id names it; rows equal in id and text are one. Columns pass whatever their names."""
    own, key, first = unused(docs.columns, "own_key", "kept_key", "kept_id")
    kept = near_duplicates(docs, id_col=id_col, text_col=text_col, **how).filter(F.col("doc_id").eqNullSafe(F.col("class_id"))).select(F.col("doc_id").alias(first), F.col("key").alias(key)).distinct()
    keyed = docs.withColumn(own, F.md5(F.coalesce(F.col(text_col).cast("string"), F.lit(""))))
    return keyed.join(kept, (F.col(own) == F.col(key)) & F.col(id_col).eqNullSafe(F.col(first))).dropDuplicates([id_col, own]).select(*[F.col(f"`{c}`") for c in docs.columns])
