"""Mining of definitions and synonyms: marked-up entries, pages, sentences of a defining shape, catalogue rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import text

SHAPE = r"(\p{L}+) (?:is|are|was|were) (?:a|an|the) (\p{L}[\p{L} ]*)"


def elements(html, tag: str):
    """All bodies of an element, without the marks inside them."""
    return F.filter(F.transform(F.regexp_extract_all(html, F.lit(rf"(?is)<{tag}\b[^>]*>(.*?)(?:</{tag}>|<br>|$)"), 1), lambda x: text.without_inner_tags(x)), lambda x: x != "")


def tagged_entries(df: DataFrame, col: str = "entry", head: str = "hw", gloss: str = "def", synonym: str = "syn", inner: str = "unwrap") -> DataFrame:
    """headword, defs, syns of one marked-up entry a row."""
    body = lambda t: F.regexp_extract_all(F.col(col), F.lit(rf"(?is)<{t}\b[^>]*>(.*?)</{t}>"), 1)
    syns = F.flatten(F.transform(body(synonym), lambda s: F.split(text.without_inner_tags(s), ",")))
    return df.select(
        F.lower(F.trim(F.get(body(head), F.lit(0)))).alias("headword"),
        F.filter(F.transform(body(gloss), lambda g: text.without_inner_tags(g, inner)), lambda x: x != "").alias("defs"),
        F.filter(F.transform(syns, lambda s: F.lower(F.trim(s))), lambda x: x != "").alias("syns"),
    )


def page_entries(pages: DataFrame) -> DataFrame:
    """headword (first word of the heading), defs (paragraphs), syns (list items) of a page."""
    heading = text.words(F.get(elements(F.col("html"), "h1"), F.lit(0)))
    return pages.select("page_id", F.get(heading, F.lit(0)).alias("headword"), elements(F.col("html"), "p").alias("defs"), elements(F.col("html"), "li").alias("syns")).filter("headword is not null")


def sites(pages: DataFrame, hosts: list[str]) -> DataFrame:
    """Pages of known reference sites and of what is below them; the name in the address reaches the scan, then the host is exact."""
    named, host = F.lit(False), F.parse_url("url", F.lit("HOST"))
    for h in hosts:
        named = named | (F.col("url").contains(h) & ((host == h) | host.endswith(f".{h}")))
    return pages.filter(named)


def definition_sentences(sentences: DataFrame) -> DataFrame:
    """headword and gloss of sentences like 'term is a genus'."""
    hit = sentences.filter(F.lower("sent").rlike(SHAPE))
    return hit.select("doc_id", "sent_no", F.regexp_extract(F.lower("sent"), SHAPE, 1).alias("headword"), F.trim(F.regexp_extract(F.lower("sent"), SHAPE, 2)).alias("gloss"))


def part_entries(part: DataFrame) -> DataFrame:
    """Entries of a product catalogue: the noun of a name, its other words as gloss, nouns of like goods as synonyms."""
    noun = F.element_at(F.split("p_name", " "), -1)
    rows = part.select("p_partkey", "p_brand", "p_type", "p_size", noun.alias("headword"), F.concat_ws(" ", F.lower("p_type"), F.lower("p_brand"), F.get(F.split("p_name", " "), F.lit(0))).alias("gloss"))
    alike = rows.groupBy("p_brand", "p_type", "p_size").agg(F.array_sort(F.collect_set("headword")).alias("group"))
    return rows.join(alike, ["p_brand", "p_type", "p_size"]).select(F.col("p_partkey").alias("entry_id"), "headword", F.array("gloss").alias("defs"), F.array_remove("group", F.col("headword")).alias("syns"))


def definitions(entries: DataFrame) -> DataFrame:
    """A row for each gloss: headword, def_no, gloss. A word of several senses has several."""
    return entries.select("headword", F.posexplode("defs").alias("def_no", "gloss"))


def synonyms(entries: DataFrame) -> DataFrame:
    """headword, syn; a word may be listed as its own synonym, as in printed dictionaries."""
    return entries.select("headword", F.explode("syns").alias("syn"))
