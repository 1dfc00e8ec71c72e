"""The miners on streams: windows of event time, late rows, a vocabulary that grows, copies that come again."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import scratch
from ..functions import text
from ..operators import corpus, lists, trainer


def list_counts(stream: DataFrame, window: str = "1 day", watermark: str = "1 hour") -> DataFrame:
    """start, lists: comma runs of arriving documents (doc_id, text, ts) by tumbling window."""
    late = stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)
    cut = late.select("doc_id", "ts", F.posexplode(F.split("text", text.BREAKS)).alias("sent_no", "sent"))
    # The run finder keeps what it knows by name, so the time travels in place of the language.
    runs = lists.comma_runs(cut.select("doc_id", F.col("ts").alias("lang"), "sent_no", "sent"))
    return runs.withColumnRenamed("lang", "ts").groupBy(F.window("ts", window)).agg(F.count(F.lit(1)).alias("lists")).select(F.col("window.start").alias("start"), "lists")


def token_counts(stream: DataFrame, window: str = "1 day", slide: str = "6 hours", watermark: str = "1 hour") -> DataFrame:
    """start, tokens by sliding window."""
    n = F.size(text.words(F.col("text"))).cast("long")
    return stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark).groupBy(F.window("ts", window, slide)).agg(F.sum(n).alias("tokens")).select(F.col("window.start").alias("start"), "tokens")


def arrivals(stream: DataFrame, window: str = "1 day", watermark: str = "1 hour") -> DataFrame:
    """start, n: rows by tumbling window; rows of windows that the watermark has passed are dropped."""
    return stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark).groupBy(F.window("ts", window)).agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "30 minutes", watermark: str = "1 hour") -> DataFrame:
    """user_id, start, n: the events of a session, a sentence of event types."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark).groupBy("user_id", F.session_window("ts", gap)).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("session_window.start").alias("start"), "n")


def growing_vocabulary(stream: DataFrame, min_count: int = 5) -> DataFrame:
    """word, n: each word once, when it first reaches the threshold."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        seen = state.get[0] if state.exists else 0
        now = seen + sum(len(b) for b in batches)
        state.update((now,))
        if seen < min_count <= now:
            yield pd.DataFrame({"word": [key[0]], "n": [now]})

    return stream.select(F.explode(text.words(F.col("text"))).alias("word")).groupBy("word").applyInPandasWithState(step, "word string, n long", "n long", "append", "NoTimeout")


def without_copies(stream: DataFrame, watermark: str = "1 day") -> DataFrame:
    """Documents whose text has not come before within the watermark."""
    return stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark).withColumn("digest", F.sha2("text", 256)).dropDuplicatesWithinWatermark(["digest"]).drop("digest")


def arriving(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents with the time of the event of the same id, as a table."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.col("event_id").alias("doc_id"), "ts")
    return spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").join(e, "doc_id")


def known_words(stream: DataFrame, vocab: DataFrame) -> DataFrame:
    """doc_id, word_id for each word of arriving documents that a vocabulary at rest holds."""
    return stream.select("doc_id", F.explode(text.words(F.col("text"))).alias("word")).join(vocab.select("word", "word_id"), "word").select("doc_id", "word_id")


def met_in_time(left: DataFrame, right: DataFrame, key: str, bound: str = "1 hour", watermark: str = "1 day") -> DataFrame:
    """Rows of two streams (key, ts) of one key that are at most ``bound`` apart: key, ts, other."""
    a = left.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark).alias("a")
    b = right.select(F.col(key).alias("same"), F.col("ts").cast("timestamp").alias("other")).withWatermark("other", watermark).alias("b")
    return a.join(b, F.expr(f"{key} = same AND other BETWEEN ts - INTERVAL {bound} AND ts + INTERVAL {bound}")).select(key, "ts", "other")


class StreamModel:
    """A model that goes on with each micro-batch of documents (doc_id, text) from where the last one left it.

    Counts of words add up over the batches, so a word gets a vector when it has come often enough in all;
    known words keep theirs. Counts, vectors and the last batch's number stay in ``folder``: a batch that is
    delivered again is not trained again.
    """

    def __init__(self, folder: str, cfg: trainer.Config) -> None:
        self.folder, self.cfg = folder, cfg

    def last(self, spark: SparkSession, before: int | None = None) -> int | None:
        at = -1 if before is None else before - 1
        if before is None:
            while scratch.exists(spark, f"{self.folder}/vectors-{at + 1}/_SUCCESS"):
                at += 1
        return at if at >= 0 and scratch.exists(spark, f"{self.folder}/vectors-{at}/_SUCCESS") else None

    def train(self, batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        if scratch.exists(spark, f"{self.folder}/vectors-{number}/_SUCCESS"):
            return
        docs, _ = scratch.written(batch.select("doc_id", "text"), "stream-batch")
        old = self.last(spark, number)
        counts = corpus.word_counts(docs)
        if old is not None:
            counts = counts.unionByName(spark.read.parquet(f"{self.folder}/counts-{old}")).groupBy("word").agg(F.sum("n").alias("n"))
        counts.write.mode("overwrite").parquet(f"{self.folder}/counts-{number}")
        counts = spark.read.parquet(f"{self.folder}/counts-{number}")
        vocab = corpus.dense_ids(counts.filter(F.col("n") >= self.cfg.min_count), [F.desc("n"), F.asc("word")], "word_id").select("word", F.col("word_id").cast("long").alias("word_id"), "n")
        start = None if old is None else spark.read.parquet(f"{self.folder}/vectors-{old}")
        trainer.fit_joint(docs, {}, self.cfg, vocab, start=start).both().write.mode("overwrite").parquet(f"{self.folder}/vectors-{number}")

    def vectors(self, spark: SparkSession) -> DataFrame:
        """word, vec after the last batch."""
        return spark.read.parquet(f"{self.folder}/vectors-{self.last(spark)}").select("word", "vec")


def trained(parts: list[DataFrame], cfg: trainer.Config) -> StreamModel:
    """Parts of a text that arrive one after the other, each a micro-batch that the model goes on with."""
    spark = parts[0].sparkSession
    src, check = scratch.new_path(spark, "stream-in"), scratch.new_path(spark, "stream-state")
    model = StreamModel(scratch.new_path(spark, "stream-model"), cfg)
    for part in parts:
        part.select("doc_id", "text").write.mode("append").parquet(src)
        stream = spark.readStream.schema("doc_id long, text string").parquet(src)
        stream.writeStream.foreachBatch(model.train).option("checkpointLocation", check).trigger(availableNow=True).start().awaitTermination()
    return model


#: How far behind all others a closing row comes.
AFTER = "INTERVAL 1000 DAYS"


def closing(df: DataFrame, ts: str = "ts") -> DataFrame:
    """A row of nulls far behind the last time of ``df``: it takes the watermark past all other rows, whose windows so close."""
    last = df.agg(F.max(ts).alias("last"))
    return last.select(*[(F.expr(f"last + {AFTER}") if c == ts else F.lit(None)).cast(df.schema[c].dataType).alias(c) for c in df.columns])


def replayed(parts: DataFrame | list[DataFrame], run, mode: str = "append", close: bool = False) -> DataFrame:
    """A table played through a stream to its end, or several that arrive one after the other; the result is read back from files.

    Rows that the watermark has passed when they arrive are dropped. With ``close`` a closing row comes last, so that
    every window before it is in the result.
    """
    parts = parts if isinstance(parts, list) else [parts]
    if close:
        whole = parts[0]
        for p in parts[1:]:
            whole = whole.unionByName(p)
        parts = [*parts, closing(whole)]
    spark = parts[0].sparkSession
    src, out, check = (scratch.new_path(spark, n) for n in ("stream-in", "stream-out", "stream-state"))
    schema = None
    for part in parts:
        part.write.mode("append").parquet(src)
        done = run(spark.readStream.schema(parts[0].schema).parquet(src))
        schema = done.schema
        done.writeStream.outputMode(mode).format("parquet").option("path", out).option("checkpointLocation", check).trigger(availableNow=True).start().awaitTermination()
    scratch.dropped(spark, src, check)
    return spark.read.schema(schema).parquet(out)
