"""A training-data pipeline over documents: five stages, each on all rows the one before has kept."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from paircouple import scratch
from paircouple.llm import bpe_codec, jaccard_join, labelled, line_dedup, mixing, queries, toxicity

#: Of all tokens, what the mixing stage may take.
MIX_FRACTION = 0.9


def without_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier does not reject; it learns from the labelled documents of the input tables."""
    model = toxicity.fitted(queries.table(spark, sf_dir, "documents"), queries.table(spark, sf_dir, "labels"))
    _, predicted = labelled.marks(docs.columns)
    return toxicity.toxicity(docs, model, keep=True).filter(F.col(predicted) == 0).select(*[F.col(f"`{c}`") for c in docs.columns])


def without_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without later copies of line runs; a document of which nothing is left goes, one that had no text stays."""
    done = line_dedup.dedup_lines(docs)
    _, runs = line_dedup.marks(docs.columns)
    emptied = F.col(runs).isNotNull() & (F.col("text") == "")
    done = done.filter(~emptied)
    if "n_chars" in docs.columns:
        done = done.withColumn("n_chars", F.when(F.col(runs).isNull(), F.col("n_chars")).otherwise(F.length("text")).cast(docs.schema["n_chars"].dataType))
    return done.select(*[F.col(f"`{c}`") for c in docs.columns])


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates."""
    return jaccard_join.one_of_each(docs)


def mixed_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents drawn to equal weights of domains, languages and sources, each once at most as copies have just gone."""
    return mixing.mixed(docs, queries.documents_tree(), MIX_FRACTION).select(*[F.col(f"`{c}`") for c in docs.columns])


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each text, with digests of the ids and of the text decoded from them."""
    return bpe_codec.encode_documents(docs, queries.vocabulary(queries.BYTE_BPE))


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("toxicity", without_toxic),
    ("line_dedup", without_repeated_lines),
    ("ngram_jaccard_join", one_of_each_group),
    ("mixing", mixed_sources),
    ("bpe_encoding", encoded),
]
#: The classifier and the tokenizer have no SQL; tests/llm compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, path = queries.table(spark, sf_dir, "documents"), None
    for name, stage in STAGES:
        done, new_path = scratch.written(stage(spark, docs, sf_dir), f"stage-{name}")
        if path:
            scratch.dropped(spark, path)
        docs, path = done, new_path
    return docs
