"""Readers with declared schemas, and writers of models."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

ENTRY = "entry_id long, headword string, defs array<string>, syns array<string>"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_dump(spark: SparkSession, path: str) -> DataFrame:
    """A plain or bz2 text dump, a document a line; bz2 is split between tasks."""
    return spark.read.text(path).select(F.xxhash64("value").alias("doc_id"), F.col("value").alias("text"))


def json_documents(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("doc_id long, text string, lang string, source string").json(path)


def csv_gold(spark: SparkSession, path: str) -> DataFrame:
    """Judged pairs: w1, w2, gold."""
    return spark.read.schema("w1 string, w2 string, gold double").csv(path, header=True)


def entries_xml(spark: SparkSession, path: str, row_tag: str = "entry", head: str = "hw", gloss: str = "def", synonym: str = "syn") -> DataFrame:
    """Dictionary entries of a marked-up file, one element of ``row_tag`` a row."""
    raw = spark.read.format("xml").option("rowTag", row_tag).schema(f"`{head}` string, `{gloss}` array<string>, `{synonym}` string").load(path)
    return raw.select(F.xxhash64(head, F.array_join(gloss, "|")).alias("entry_id"), F.lower(F.trim(head)).alias("headword"), F.col(gloss).alias("defs"), F.transform(F.split(synonym, ","), lambda s: F.lower(F.trim(s))).alias("syns"))


def write_vectors_text(vectors: DataFrame, path: str, word: Column | str = "word") -> None:
    """A word and its numbers a line, parted by spaces."""
    vectors.select(F.concat_ws(" ", word, F.array_join(F.transform("vec", lambda x: x.cast("string")), " ")).alias("value")).write.text(path)


def read_vectors_text(spark: SparkSession, path: str) -> DataFrame:
    parts = F.split("value", " ")
    return spark.read.text(path).select(parts[0].alias("word"), F.transform(F.slice(parts, 2, F.size(parts) - 1), lambda x: x.cast("float")).alias("vec"))
