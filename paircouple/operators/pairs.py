"""Pairs of strongly related words, from whatever was mined."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import text

#: Words of a block: the pairs of two blocks are what one row may hold.
BLOCK = 64


def from_definitions(defs: DataFrame, stop: list[str] | None = None) -> DataFrame:
    """wt, wr: the headword with each word of its gloss."""
    out = defs.select(F.lower("headword").alias("wt"), F.explode(text.words(F.col("gloss"))).alias("wr"))
    return out.filter(~F.col("wr").isin(stop)) if stop else out


def from_synonyms(syns: DataFrame) -> DataFrame:
    """wt, wr: the headword with each word of a synonym."""
    return syns.select(F.lower("headword").alias("wt"), F.explode(text.words(F.col("syn"))).alias("wr"))


def from_lists(lists: DataFrame, entry_words: str = "all", directed: str = "both") -> DataFrame:
    """wt, wr: words of any two entries of one list, however long.

    A list is dealt out in blocks of its words, each of which meets the list block by block: no row holds the
    pairs of more than two blocks, and the pairs of a long list are made by many tasks.
    entry_words: all words of an entry, its last one ('head') or the entry as one ('phrase').
    directed: both ways, or 'once' with the earlier entry first.
    """
    words = {"all": lambda e: F.split(e, " "), "head": lambda e: F.array(F.element_at(F.split(e, " "), -1)), "phrase": lambda e: F.array(F.replace(e, F.lit(" "), F.lit("_")))}[entry_words]
    each = F.flatten(F.transform("entries", lambda e, i: F.transform(words(e), lambda w: F.struct(i.alias("i"), w.alias("w")))))
    meet = (lambda a, b: a["i"] < b["i"]) if directed == "once" else (lambda a, b: a["i"] != b["i"])
    last = F.floor((F.size("each") - 1) / BLOCK).cast("int")
    block = lambda c: F.slice("each", F.col(c) * BLOCK + 1, F.lit(BLOCK))
    # A given number of partitions: by their bytes, which are few, adaptive execution would make them one.
    tasks = int(lists.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = lists.select(each.alias("each")).filter(F.size("each") > 0).select("each", F.explode(F.sequence(F.lit(0), last)).alias("a")).repartition(tasks)
    met = dealt.select("each", "a", F.explode(F.sequence(F.col("a") if directed == "once" else F.lit(0), last)).alias("b")).select(block("a").alias("left"), block("b").alias("right"))
    made = F.flatten(F.transform("left", lambda a: F.transform(F.filter("right", lambda b: meet(a, b)), lambda b: F.struct(a["w"].alias("wt"), b["w"].alias("wr")))))
    return met.select(F.inline(made))


def from_table(rows: DataFrame, a: str, b: str, rel: str | None = None) -> DataFrame:
    """wt, wr (and rel): pairs that a user has, from any two columns; rows that lack a word go, words are lower-cased."""
    word = lambda c: F.lower(F.trim(F.col(c).cast("string")))
    out = rows.select(word(a).alias("wt"), word(b).alias("wr"), *([F.col(rel).cast("string").alias("rel")] if rel else []))
    return out.filter("wt IS NOT NULL AND wr IS NOT NULL AND wt <> '' AND wr <> ''")


def cleaned(pairs: DataFrame, vocab: DataFrame | None = None, drop_self: bool = True, weigh: bool = True) -> DataFrame:
    """Without self-pairs and words outside the vocabulary; repeats become a weight, or stay rows."""
    out = pairs.filter("wt <> wr") if drop_self else pairs
    if vocab is not None:
        known = vocab.select("word")
        out = out.join(known.withColumnRenamed("word", "wt"), "wt", "left_semi").join(known.withColumnRenamed("word", "wr"), "wr", "left_semi")
    return out.groupBy("wt", "wr").agg(F.count(F.lit(1)).alias("weight")) if weigh else out


def encoded(pairs: DataFrame, vocab: DataFrame) -> DataFrame:
    """Words as ids; words outside the vocabulary drop the pair."""
    v = vocab.select("word", "word_id")
    a, b = v.toDF("wt", "wt_id"), v.toDF("wr", "wr_id")
    return pairs.join(a, "wt").join(b, "wr").drop("wt", "wr").withColumnsRenamed({"wt_id": "wt", "wr_id": "wr"})


def mixed(sources: dict[str, DataFrame]) -> DataFrame:
    """All sources as one table with a column for the source."""
    out = None
    for name, p in sources.items():
        one = p.withColumn("source", F.lit(name))
        out = one if out is None else out.unionByName(one, allowMissingColumns=True)
    return out
