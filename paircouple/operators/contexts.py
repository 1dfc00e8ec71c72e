"""Generic contexts: windows, skip-grams, co-occurrence and n-grams, without a shuffle of the corpus."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .. import scratch
from . import corpus


def around(ids: Column, i: Column, window: int) -> Column:
    """Up to ``window`` ids on either side of place i (from 0)."""
    return F.concat(F.slice(ids, F.greatest(i - window + 1, F.lit(1)), F.least(i, F.lit(window))), F.slice(ids, i + 2, F.lit(window)))


def cbow_windows(encoded: DataFrame, window: int = 8) -> DataFrame:
    """doc_id, pos, target, ctx for each word with a neighbour."""
    made = F.transform("ids", lambda x, i: F.struct(i.alias("pos"), x.alias("target"), around(F.col("ids"), i, window).alias("ctx")))
    return encoded.select("doc_id", F.inline(made)).filter(F.size("ctx") > 0)


def skipgram_pairs(encoded: DataFrame, window: int = 8) -> DataFrame:
    """doc_id, pos, target, ctx: the current word with each neighbour."""
    return cbow_windows(encoded, window).withColumn("ctx", F.explode("ctx"))


#: Places of text that are counted together before anything is shuffled; shares of the words, each of which is added up by itself; counts that wait to be.
COUNTED, SHARES, WAITING = 1 << 18, 1 << 12, 1 << 20
#: Counts of a row of packed ones, at most.
LAID = 1 << 16


def packed(x: np.ndarray) -> bytes:
    """Whole numbers from 0, byte by byte as planes, as many as the largest needs: what is small takes little room, and less when compressed."""
    wide = max(1, (int(x.max()).bit_length() + 7) // 8) if len(x) else 1
    return bytes([wide]) + np.ascontiguousarray(x, "<i8").view(np.uint8).reshape(-1, 8)[:, :wide].T.tobytes()


def unpacked(body: bytes) -> np.ndarray:
    planes = np.frombuffer(body, np.uint8, offset=1).reshape(body[0], -1)
    out = np.zeros((planes.shape[1], 8), np.uint8)
    out[:, : body[0]] = planes.T
    return out.view("<i8")[:, 0]


def _bodies(x: np.ndarray, first: np.ndarray, wide: int | None = None) -> pa.Array:
    """The stretches of whole numbers from 0 that begin at ``first``, in as many bytes each as the largest needs."""
    wide = wide or next(k for k in (1, 2, 4, 8) if int(x.max()) >> (8 * k) == 0)
    return pa.Array.from_buffers(pa.binary(), len(first), [None, pa.py_buffer((np.r_[first, len(x)] * wide).astype(np.int32)), pa.py_buffer(x.astype(f"<u{wide}"))])


def _body(body: bytes, size: int) -> np.ndarray:
    return np.frombuffer(body, f"<u{len(body) // size}").astype(np.int64)


def _added(keys: list[np.ndarray], times: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Keys in order, each once, and the sums of their counts."""
    key = np.concatenate(keys)
    order = np.argsort(key, kind="stable")
    key = key[order]
    first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
    return key[first], np.add.reduceat(np.concatenate(times)[order], first)


def cooccurrence(encoded: DataFrame, window: int = 8, rows: bool = False) -> DataFrame:
    """a, b, n. Pairs are counted in both orders, stretch by stretch where the text is read, and added up share by share of
    their first words, as sorted numbers that travel packed.

    rows: packed instead (``read`` unpacks a row), so many counts in each, in the order of their first words and of those beside.
    """

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column("ids")
            flat, ends = lists.flatten(), np.cumsum(np.diff(lists.offsets.to_numpy()))
            for lo in range(0, len(flat), COUNTED):
                ids = flat.slice(lo, COUNTED + window).to_numpy() + 1  # an unknown word is -1
                doc = np.searchsorted(ends, np.arange(lo, lo + len(ids)), "right")
                code = ((ids % SHARES) << 51) | ((ids // SHARES) << 31)
                keys = []
                for apart in range(1, window + 1):
                    i = np.arange(min(COUNTED, len(ids) - apart))
                    i = i[doc[i] == doc[i + apart]]
                    keys += [code[i] | ids[i + apart], code[i + apart] | ids[i]]
                key = np.concatenate(keys)
                keys.clear()
                key.sort()
                first = np.flatnonzero(np.r_[np.ones(min(1, len(key)), bool), key[1:] != key[:-1]])
                key, n = key[first], np.diff(first, append=len(key))
                if not len(key):
                    continue
                share = key >> 51
                first = np.flatnonzero(np.r_[True, share[1:] != share[:-1]])
                bits, key = int(ids.max()).bit_length(), key & ((1 << 51) - 1)
                key = ((key >> 31) << bits) | (key & ((1 << 31) - 1))
                step = np.diff(key, prepend=0)
                step[first] = key[first]
                body = [_bodies(step & 0xFFFF, first, 2), _bodies(step >> 16, first), _bodies(n, first)]
                yield pa.RecordBatch.from_arrays([pa.array(share[first].astype(np.int32)), pa.array(np.full(len(first), bits, np.int32)), *body], ["share", "bits", "low", "high", "times"])
        scratch.returned()

    def laid_out(share: int, key: np.ndarray, n: np.ndarray) -> Iterator[pa.RecordBatch]:
        word, beside = (key >> 31) * SHARES + share - 1, (key & ((1 << 31) - 1)) - 1
        if not rows:
            for lo in range(0, len(key), 1 << 16):
                yield pa.RecordBatch.from_arrays([pa.array(x[lo : lo + (1 << 16)]) for x in (word, beside, n)], ["a", "b", "n"])
            return
        for lo in range(0, len(key), LAID):
            w, b, m = word[lo : lo + LAID], beside[lo : lo + LAID], n[lo : lo + LAID]
            first = np.flatnonzero(np.r_[True, w[1:] != w[:-1]])
            step = np.diff(b, prepend=0)
            step[first] = b[first]
            body = [packed(x) for x in (w[first], np.diff(first, append=len(w)), np.add.reduceat(m, first), step, m)]
            yield pa.RecordBatch.from_arrays([pa.array([x], pa.binary()) for x in body], ROW)

    def added(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, keys, times, waiting = None, [], [], 0
        for b in batches:
            for k, share in enumerate(b.column("share").to_pylist()):
                if now is not None and share != now:
                    yield from laid_out(now, *_added(keys, times))
                    keys, times, waiting = [], [], 0
                now = share
                bits, low = b.column("bits")[k].as_py(), np.frombuffer(b.column("low")[k].as_py(), np.uint16).astype(np.int64)
                key = np.cumsum(low + (_body(b.column("high")[k].as_py(), len(low)) << 16))
                keys.append(((key >> bits) << 31) | (key & ((1 << bits) - 1)))
                times.append(_body(b.column("times")[k].as_py(), len(low)))
                waiting += len(keys[-1])
                if waiting > WAITING:
                    key, n = _added(keys, times)
                    keys, times, waiting = [key], [n], 0
        if now is not None:
            yield from laid_out(now, *_added(keys, times))
        scratch.returned()

    met = encoded.select("ids").mapInArrow(counted, "share int, bits int, low binary, high binary, times binary").repartition("share").sortWithinPartitions("share")
    return met.mapInArrow(added, ", ".join(f"{c} binary" for c in ROW) if rows else "a long, b long, n long")


#: Packed counts: first words, how many are beside each here and how often it met them, and of these the words, as steps, and counts.
ROW = ["words", "sizes", "totals", "steps", "times"]


def read(words: bytes, sizes: bytes, totals: bytes, steps: bytes, times: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of a row of packed counts: its first words, where their stretches begin, and the words beside and counts of all."""
    n, at = unpacked(sizes), np.cumsum(unpacked(steps))
    first = np.cumsum(n) - n
    return unpacked(words), first, at - np.repeat(np.r_[0, at][first], n), unpacked(times)


#: What reads a batch of packed rows: rows of a matrix, where their stretches begin, and the columns and values of all.
Entries = Callable[[pa.RecordBatch], Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]]


def ppmi(cooc: DataFrame, rows: bool = False) -> DataFrame | tuple[DataFrame, str, Entries]:
    """a, b, ppmi: positive pointwise mutual information, in bits. The counts are written once, as sums of them are read beside them.

    rows: of packed counts (of known words) these as they were written, where, and a function that reads the values of a
    batch, 0 where they are not positive: values take more room than counts, so they are worked out where they are read.
    """
    if rows:
        return _ppmi_rows(cooc)
    cooc, _ = scratch.written(cooc, "cooccurrence")
    left, _ = scratch.written(cooc.groupBy("a").agg(F.sum("n").alias("na")), "sums")
    right, _ = scratch.written(cooc.groupBy("b").agg(F.sum("n").alias("nb")), "sums")
    if max(left.count(), right.count()) <= corpus.HOT:  # so few sums are sent to the pairs, which then stay where they are
        left, right = F.broadcast(left), F.broadcast(right)
    total = cooc.agg(F.sum("n").alias("t"))
    value = F.log2(F.col("n") * F.col("t") / (F.col("na").cast("double") * F.col("nb")))
    return cooc.join(left, "a").join(right, "b").join(F.broadcast(total)).select("a", "b", value.alias("ppmi")).filter("ppmi > 0")


def _ppmi_rows(cooc: DataFrame) -> tuple[DataFrame, str, Entries]:
    cooc, path = scratch.written(cooc, "cooccurrence")
    sums = np.zeros(0, np.int64)
    for words, totals in cooc.select("words", "totals").collect():
        at, n = unpacked(words), unpacked(totals)
        sums = np.r_[sums, np.zeros(max(0, at.max() + 1 - len(sums)), np.int64)]
        sums[at] += n
    sent = cooc.sparkSession.sparkContext.broadcast((sums.astype(np.float64), float(sums.sum())))

    def entries(b: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
        sums, total = sent.value
        for k in range(len(b)):
            words, first, at, n = read(*(b.column(c)[k].as_py() for c in ROW))
            x = n * total
            x /= np.repeat(sums[words], np.diff(first, append=len(at))) * sums.take(at)
            yield words, first, at, np.log2(np.maximum(x, 1, out=x), out=x)

    return cooc, path, entries


def ngrams(encoded: DataFrame, n: int = 2) -> DataFrame:
    """gram (array of n ids), count."""
    grams = F.filter(F.transform("ids", lambda x, i: F.slice("ids", i + 1, n)), lambda g: F.size(g) == n)
    return encoded.select(F.explode(grams).alias("gram")).groupBy("gram").agg(F.count(F.lit(1)).alias("count"))


def ngram_model(encoded: DataFrame, n: int = 2) -> DataFrame:
    """history, word, p: relative frequency of a word after n-1 words."""
    g = ngrams(encoded, n).select(F.slice("gram", 1, n - 1).alias("history"), F.element_at("gram", -1).alias("word"), "count")
    h = g.groupBy("history").agg(F.sum("count").alias("all"))
    return g.join(h, "history").select("history", "word", (F.col("count") / F.col("all")).alias("p"))
