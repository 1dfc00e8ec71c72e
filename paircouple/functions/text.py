"""Text as column expressions: all of it runs in the JVM."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SPECIAL, BREAKS = r"[^\p{L}\p{N}]+", r"[.!?;:\n]+"
#: Endings that mark a word's class where no tagger is at hand.
ADJECTIVE, ADVERB, VERB = r"(able|ible|ive|ous|ful|less|ic|al|ish)$", r"ly$", r"(ing|ed)$"
ENTITIES = {"&lt;": "<", "&gt;": ">", "&quot;": '"', "&#39;": "'", "&nbsp;": " ", "&amp;": "&"}


def normalized(text: Column) -> Column:
    """Lower case, everything but letters and digits a single space."""
    return F.trim(F.regexp_replace(F.lower(text), SPECIAL, " "))


def words(text: Column) -> Column:
    """array<string> of normalized words; empty for a null text."""
    return F.coalesce(F.filter(F.split(F.regexp_replace(F.lower(text), SPECIAL, " "), " "), lambda w: w != ""), F.array().cast("array<string>"))


def tag(word: Column) -> Column:
    """noun, adjective, adverb or verb by the word's ending."""
    return F.when(word.rlike(ADVERB), "adverb").when(word.rlike(VERB), "verb").when(word.rlike(ADJECTIVE), "adjective").otherwise("noun")


def html_text(html: Column) -> Column:
    """Text of a page: scripts, styles, comments and tags go, entities are read, white space is one space."""
    out = F.regexp_replace(html, r"(?is)<(script|style)[^>]*>.*?</(script|style)>", " ")
    out = F.regexp_replace(F.regexp_replace(out, r"(?s)<!--.*?-->", " "), r"<[^>]*>", " ")
    for entity, char in ENTITIES.items():
        out = F.replace(out, F.lit(entity), F.lit(char))
    return F.trim(F.regexp_replace(out, r"\s+", " "))


def without_inner_tags(gloss: Column, inner: str = "unwrap") -> Column:
    """Marks nested in a gloss go; with inner='delete' so does what a closed pair of them holds."""
    if inner == "delete":
        gloss = F.regexp_replace(gloss, r"(?s)<(\w+)[^>]*>.*?</\1>", " ")
    return F.trim(F.regexp_replace(F.regexp_replace(gloss, r"<[^>]*>", " "), r"\s+", " "))
