"""From documents to sentences, tokens, a vocabulary and encoded text."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .. import scratch
from ..functions import numbers, text

#: Words of text that are looked up together; a longer text is by itself.
TOGETHER = 1 << 19
#: Bytes of a vocabulary that is sent to every task to encode text, and words of a larger one that are.
LOOKUP_BYTES, HOT = 64 << 20, 500_000


def sentences(docs: DataFrame, breaks: str = text.BREAKS) -> DataFrame:
    """doc_id, lang, sent_no, sent: trimmed, empty ones dropped, numbered as they were cut."""
    cut = docs.select("doc_id", *[c for c in ("lang",) if c in docs.columns], F.posexplode(F.split("text", breaks)).alias("sent_no", "sent"))
    return cut.withColumn("sent", F.trim("sent")).filter("sent <> ''")


def tokens(docs: DataFrame) -> DataFrame:
    """doc_id, pos, word."""
    return docs.select("doc_id", F.posexplode(text.words(F.col("text"))).alias("pos", "word"))


def dense_ids(df: DataFrame, order: list[Column], name: str) -> DataFrame:
    """Whole numbers from 0 in the order given: a range sort, then an offset for each partition, never one task for all rows."""
    low = F.pmod(F.monotonically_increasing_id(), F.lit(1 << 33))
    parts, _ = scratch.written(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumns({"__part": F.spark_partition_id(), "__row": low}), "ranged")
    sizes = parts.groupBy("__part").agg(F.count(F.lit(1)).alias("__n"))
    before = sizes.select("__part", F.coalesce(F.sum("__n").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__before"))
    return parts.join(F.broadcast(before), "__part").withColumn(name, F.col("__before") + F.col("__row")).drop("__part", "__row", "__before")


def running(df: DataFrame, order: list[Column], value: Column, name: str) -> DataFrame:
    """The sum of ``value`` over the rows up to this one in the order given (rows are distinct in it): a range sort and an offset for each partition."""
    parts, _ = scratch.written(df.withColumn("__value", value).repartitionByRange(*order).sortWithinPartitions(*order).withColumns({"__part": F.spark_partition_id(), "__row": F.monotonically_increasing_id()}), "ranged")
    sums = parts.groupBy("__part").agg(F.sum("__value").alias("__s"))
    before = sums.select("__part", F.coalesce(F.sum("__s").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__before"))
    here = F.sum("__value").over(Window.partitionBy("__part").orderBy("__row").rowsBetween(Window.unboundedPreceding, 0))
    return parts.withColumn("__here", here).join(F.broadcast(before), "__part").withColumn(name, F.col("__before") + F.col("__here")).drop("__part", "__row", "__before", "__here", "__value")


def word_counts(docs: DataFrame) -> DataFrame:
    return docs.select(F.explode(text.words(F.col("text"))).alias("word")).groupBy("word").agg(F.count(F.lit(1)).alias("n"))


def vocabulary(docs: DataFrame, min_count: int = 50) -> DataFrame:
    """word, n, word_id: words of ``min_count`` occurrences or more, the most frequent first, ties by word."""
    return dense_ids(word_counts(docs).filter(F.col("n") >= min_count), [F.desc("n"), F.asc("word")], "word_id").select("word", F.col("word_id").cast("long").alias("word_id"), "n")


def _cut(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """Parts of a batch with TOGETHER words or a single text."""
    upto, lo = b.column("words").offsets.to_numpy(), 0
    while lo < len(b):
        hi = max(lo + 1, int(np.searchsorted(upto, upto[lo] + TOGETHER, "right")) - 1)
        yield b.slice(lo, hi - lo)
        lo = hi


def encoded(docs: DataFrame, vocab: DataFrame, id_col: str = "doc_id", oov: str = "drop") -> DataFrame:
    """doc_id, ids: words as their ids in order; others are dropped before windows are cut, or -1 with oov='unk'.

    A vocabulary of at most LOOKUP_BYTES is broadcast and looked up in the row, without a shuffle of the text. Of
    a larger one the HOT most frequent words, which are most of any text, are; only the other words are shuffled.
    """
    size, heavy = vocab.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.octet_length("word") + 8), F.lit(0))).first()
    if heavy > LOOKUP_BYTES:
        return _encoded_by_join(docs, vocab, id_col, oov)
    held = vocab.select("word", F.col("word_id").cast("long").alias("word_id")).toArrow()
    known = docs.sparkSession.sparkContext.broadcast((held["word"].combine_chunks().cast(pa.string()), held["word_id"].to_numpy()))

    def looked_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found, numbers_ = known.value
        for b in (part for b in batches for part in _cut(b)):
            lists = b.column("words")
            places, flat = lists.offsets.to_numpy() - lists.offsets[0].as_py(), lists.flatten().cast(pa.string())
            at = pc.index_in(flat, value_set=found).to_numpy(zero_copy_only=False)
            has = ~np.isnan(at) if at.dtype.kind == "f" else np.ones(len(at), bool)
            ids = np.full(len(at), -1, np.int64)
            ids[has] = numbers_[at[has].astype(np.int64)]
            if oov == "unk":
                yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.ListArray.from_arrays(pa.array(places, pa.int32()), pa.array(ids))], ["doc_id", "ids"])
                continue
            upto = np.r_[0, np.cumsum(has)][places]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.ListArray.from_arrays(pa.array(upto, pa.int32()), pa.array(ids[has]))], ["doc_id", "ids"])
        scratch.returned()

    rows = docs.select(F.col(id_col).alias("doc_id"), text.words(F.col("text")).alias("words"))
    return rows.mapInArrow(looked_up, f"doc_id {docs.schema[id_col].dataType.simpleString()}, ids array<long>").filter(F.size("ids") > 0)


def _encoded_by_join(docs: DataFrame, vocab: DataFrame, id_col: str, oov: str) -> DataFrame:
    v = vocab.select("word", "word_id")
    hot = F.broadcast(v.filter(F.col("word_id") < HOT))
    long = docs.select(F.col(id_col).alias("doc_id"), F.posexplode(text.words(F.col("text"))).alias("pos", "word"))
    rare = long.join(hot, "word", "left_anti").join(v.filter(F.col("word_id") >= HOT), "word", "left" if oov == "unk" else "inner")
    both = long.join(hot, "word").unionByName(rare)
    return both.groupBy("doc_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", F.coalesce("word_id", F.lit(-1)).alias("id")))), lambda s: s["id"]).alias("ids"))


def joined(tokens_: DataFrame, vocab: DataFrame, how: str = "inner") -> DataFrame:
    """Tokens of known words, with the columns of the vocabulary unless how='left_semi': it is broadcast while it is of a checked size, else only its most frequent words are."""
    heavy = vocab.agg(F.coalesce(F.sum(F.octet_length("word") + 24), F.lit(0))).first()[0]
    if heavy <= LOOKUP_BYTES:
        return tokens_.join(F.broadcast(vocab), "word", how)
    hot = F.broadcast(vocab.filter(F.col("word_id") < HOT))
    return tokens_.join(hot, "word", how).unionByName(tokens_.join(hot, "word", "left_anti").join(vocab.filter(F.col("word_id") >= HOT), "word", how))


def subsampled(tokens_: DataFrame, vocab: DataFrame, t: float) -> DataFrame:
    """Tokens kept with probability sqrt(t / frequency), drawn from document and position."""
    total = vocab.agg(F.sum("n").alias("total"))
    f = joined(tokens_, vocab).join(F.broadcast(total))
    return f.filter(numbers.uniform(F.col("doc_id"), F.col("pos")) < F.sqrt(F.lit(t) * F.col("total") / F.col("n"))).select("doc_id", "pos", "word")


def holdout(docs: DataFrame, percent: int) -> Column:
    """True for about so many of a hundred documents."""
    return numbers.draw("split", F.col("doc_id")) % 100 < percent
