"""Mining of enumerations: comma runs and phrase patterns, all inside the row of a sentence."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import numbers, text

LO, HI, MIN_ENTRIES, MAX_ENTRIES, SPREAD = 1, 4, 3, 50, 1
#: Conjunctions of the languages of the tables.
CONJUNCTIONS = {"en": "and|or", "de": "und|oder", "fr": "et|ou", "es": "y|o"}
_TAIL = r"(?: (?:is|are|was|were) .*)?$"
#: pattern -> (expression, group of the enumeration, group of the class noun or 0)
PATTERNS = {"inclusion": (r"(?i)\binclud(?:e|es|ing) (.+)$", 1, 0), "comparison": rf"(?i)(\p{{L}}+) like (.+?){_TAIL}", "exemplification": rf"(?i)(\p{{L}}+) such as (.+?){_TAIL}"}
PATTERNS = {k: v if isinstance(v, tuple) else (v, 2, 1) for k, v in PATTERNS.items()}


def n_words(entry: Column) -> Column:
    return F.size(F.split(entry, " "))


def segments(sent: Column) -> Column:
    """What the commas part, normalized."""
    return F.transform(F.split(sent, ","), text.normalized)


def runs_of(parts: Column, lo: int = LO, hi: int = HI, min_entries: int = MIN_ENTRIES) -> Column:
    """Stretches of segments of lo to hi words, of min_entries or more: array of arrays of entries."""
    empty, none = F.array().cast("array<string>"), F.array().cast("array<array<string>>")
    closed = lambda a: F.when(F.size(a["now"]) >= min_entries, F.concat(a["done"], F.array(a["now"]))).otherwise(a["done"])
    step = lambda a, s: F.when((s != "") & n_words(s).between(lo, hi), F.struct(a["done"].alias("done"), F.concat(a["now"], F.array(s)).alias("now"))).otherwise(F.struct(closed(a).alias("done"), empty.alias("now")))
    return F.aggregate(parts, F.struct(none.alias("done"), empty.alias("now")), step, closed)


def comma_runs(sentences: DataFrame, lo: int = LO, hi: int = HI, min_entries: int = MIN_ENTRIES, edges: str = "strict") -> DataFrame:
    """doc_id, sent_no, run (from 0), entries. The first and the last segment of a sentence often hold words of its
    clause: with edges='strict' one of more than ``hi`` words ends a run, with 'trim' it gives the ``hi`` that touch the comma."""
    parts = segments(F.col("sent")) if edges == "strict" else trimmed_edges(F.col("sent"), hi)
    keep = [c for c in ("doc_id", "lang", "sent_no") if c in sentences.columns]
    return sentences.filter(F.col("sent").contains(",")).select(*keep, F.posexplode(runs_of(parts, lo, hi, min_entries)).alias("run", "entries"))


def spread(entries: Column) -> Column:
    sizes = F.transform(entries, n_words)
    return F.array_max(sizes) - F.array_min(sizes)


def uniform_length(lists: DataFrame, most: int = SPREAD) -> DataFrame:
    """Lists whose entries have about the same number of words."""
    return lists.filter(spread(F.col("entries")) <= most)


def tag_filter(lists: DataFrame, allowed: tuple[str, ...] = ("noun", "adjective"), mode: str = "reject_list", min_entries: int = MIN_ENTRIES) -> DataFrame:
    """Lists of nouns and adjectives: one other word rejects the list, or with mode='drop_entry' its entry."""
    good = lambda e: F.forall(F.split(e, " "), lambda w: text.tag(w).isin(*allowed))
    if mode == "reject_list":
        return lists.filter(F.forall("entries", good))
    return lists.withColumn("entries", F.filter("entries", good)).filter(F.size("entries") >= min_entries)


def trimmed_edges(sent: Column, hi: int = HI) -> Column:
    """Segments whose first keeps only its last words and whose last only its first ones, hi at most: the rest is clause."""
    parts = F.transform(segments(sent), lambda s: F.split(s, " "))
    n = F.size(parts)
    cut = F.transform(parts, lambda w, i: F.when((i == 0) & (F.size(w) > hi), F.slice(w, F.size(w) - hi + 1, hi)).when((i == n - 1) & (F.size(w) > hi), F.slice(w, 1, hi)).otherwise(w))
    return F.transform(cut, lambda w: F.array_join(w, " "))


def enumeration(span: Column, lang: str = "en") -> Column:
    """Entries of a span: commas and conjunctions part them and go."""
    return F.filter(F.transform(F.split(span, rf"(?i),? (?:{CONJUNCTIONS[lang]}) |,"), text.normalized), lambda e: e != "")


def pattern_lists(sentences: DataFrame, pattern: str, lo: int = LO, hi: int = HI) -> DataFrame:
    """doc_id, sent_no, hyper (the class noun, not a member), entries of the sentences that show a pattern."""
    rule, span, noun = PATTERNS[pattern]
    hit = sentences.filter(F.col("sent").rlike(rule))
    out = hit.select("doc_id", "sent_no", (F.lower(F.regexp_extract("sent", rule, noun)) if noun else F.lit(None).cast("string")).alias("hyper"), enumeration(F.regexp_extract("sent", rule, span)).alias("entries"))
    return out.filter((F.size("entries") >= 2) & F.forall("entries", lambda e: n_words(e).between(lo, hi)))


def coordinations(sentences: DataFrame, lang: str = "en") -> DataFrame:
    """doc_id, sent_no, run, entries: words joined by conjunctions; 'a and b and c' is one list of three."""
    rule = rf"(?i)\p{{L}}+(?: (?:{CONJUNCTIONS[lang]}) \p{{L}}+)+"
    spans = F.regexp_extract_all("sent", F.lit(rule), 0)
    out = sentences.filter(F.col("sent").rlike(rule)).select("doc_id", "sent_no", F.posexplode(spans).alias("run", "span"))
    return out.select("doc_id", "sent_no", "run", F.split(F.lower("span"), rf" (?:{CONJUNCTIONS[lang]}) ").alias("entries"))


def capped(lists: DataFrame, most: int = MAX_ENTRIES, mode: str = "drop") -> DataFrame:
    """Lists of at most so many entries; longer ones go, or keep the entries drawn first with mode='sample'."""
    if mode == "drop":
        return lists.filter(F.size("entries") <= most)
    drawn = F.transform(F.slice(F.array_sort(F.transform("entries", lambda e, i: F.struct(numbers.uniform_of(F.concat(e, i.cast("string"))).alias("u"), i.alias("i"), e.alias("e")))), 1, most), lambda s: s["e"])
    return lists.withColumn("entries", F.when(F.size("entries") <= most, F.col("entries")).otherwise(drawn))


def catalogue_sentences(lineitem: DataFrame, part: DataFrame) -> DataFrame:
    """doc_id (the order), shape, sent: what an order of three goods or more lists, in one of four sentence shapes."""
    names = lineitem.join(part, lineitem["l_partkey"] == part["p_partkey"]).groupBy("l_orderkey").agg(F.array_sort(F.collect_set("p_name")).alias("names")).filter(F.size("names") >= 3)
    shape = numbers.draw("shape", F.col("l_orderkey")) % 4
    commas = F.array_join(F.slice("names", 1, F.size("names") - 1), ", ")
    last = F.element_at("names", -1)
    nouns = F.array_sort(F.array_distinct(F.transform("names", lambda n: F.element_at(F.split(n, " "), -1))))
    sent = F.when(shape == 0, F.concat(F.lit("The kits include "), commas, F.lit(", and "), last)).when(shape == 1, F.concat(F.lit("Goods like "), F.array_join("names", ", "), F.lit(" are sold"))).when(shape == 2, F.concat(F.lit("Goods such as "), commas, F.lit(" and "), last, F.lit(" are sold"))).otherwise(F.concat(F.lit("Packed: "), F.array_join(nouns, " and ")))
    return names.select(F.col("l_orderkey").alias("doc_id"), shape.alias("shape"), F.lit(0).alias("sent_no"), sent.alias("sent"))


def html_lists(pages: DataFrame, min_entries: int = 2) -> DataFrame:
    """page_id, run, entries of each <ul>."""
    lists = F.regexp_extract_all("html", F.lit(r"(?is)<ul\b[^>]*>(.*?)</ul>"), 1)
    out = pages.select("page_id", F.posexplode(lists).alias("run", "body"))
    items = F.filter(F.transform(F.regexp_extract_all("body", F.lit(r"(?is)<li\b[^>]*>(.*?)</li>"), 1), lambda x: text.normalized(text.without_inner_tags(x))), lambda x: x != "")
    return out.select("page_id", "run", items.alias("entries")).filter(F.size("entries") >= min_entries)


#: Which pattern names a list that two of them find: the first of these.
ORDER = ["inclusion", "exemplification", "comparison", "coordination", "comma"]


def _all_of(sent: Column, lang: Column, edges: str) -> Column:
    """Every list that a sentence shows: array of (rank of the pattern, run, entries)."""
    kind = "array<struct<rank:int,run:int,entries:array<string>>>"
    listed = lambda rank, found: F.transform(found, lambda e, i: F.struct(F.lit(rank).alias("rank"), i.alias("run"), e.alias("entries"))).cast(kind)
    parts = segments(sent) if edges == "strict" else trimmed_edges(sent)
    uniform = lambda e: F.array_max(F.transform(e, n_words)) - F.array_min(F.transform(e, n_words)) <= SPREAD
    none = F.array().cast(kind)
    out = [F.when(sent.contains(","), listed(ORDER.index("comma"), F.filter(runs_of(parts), uniform))).otherwise(none)]
    joined = none
    for code, words in CONJUNCTIONS.items():
        rule = rf"(?i)\p{{L}}+(?: (?:{words}) \p{{L}}+)+"
        part = rf" (?:{words}) "
        spans = F.transform(F.regexp_extract_all(sent, F.lit(rule), 0), lambda x: F.split(F.lower(x), part))  # noqa: B023 (called here)
        joined = F.when(lang == code, listed(ORDER.index("coordination"), spans)).otherwise(joined)
    out.append(joined)
    for p in ORDER[:3]:
        rule, span, _ = PATTERNS[p]
        entries = enumeration(F.regexp_extract(sent, rule, span))
        fits = (F.size(entries) >= 2) & F.forall(entries, lambda e: n_words(e).between(LO, HI))
        out.append(F.when((lang == "en") & sent.rlike(rule) & fits, listed(ORDER.index(p), F.array(entries))).otherwise(none))
    return F.concat(*out)


def extracted(docs_sentences: DataFrame, most: int | None = None, edges: str = "strict", dedupe: bool = True) -> DataFrame:
    """All patterns, as doc_id, lang, sent_no, pattern, run, entries, in one pass over the sentences (doc_id, lang, sent_no, sent).

    Filtered comma runs, coordinations in the sentence's language, and the phrase patterns of English. With ``dedupe``
    a list goes if another one of its sentence holds all its words (conjunctions aside) and more, or the same words
    under a pattern that comes before in ORDER. ``most`` drops comma runs of more entries; without it none goes.
    """
    rows = docs_sentences.select("doc_id", "lang", "sent_no", _all_of(F.col("sent"), F.col("lang"), edges).alias("all")).filter(F.size("all") > 0)
    if dedupe:
        stop = F.array(*[F.lit(w) for c in CONJUNCTIONS.values() for w in c.split("|")])
        bags = rows.withColumn("all", F.transform("all", lambda x, i: F.struct(x["rank"].alias("rank"), x["run"].alias("run"), x["entries"].alias("entries"), F.array_except(F.flatten(F.transform(x["entries"], lambda e: F.split(e, " "))), stop).alias("bag"))))
        inside = lambda x, y: F.size(F.array_except(x["bag"], y["bag"])) == 0
        beaten = lambda x: F.exists("all", lambda y: inside(x, y) & (~inside(y, x) | (y["rank"] < x["rank"]) | ((y["rank"] == x["rank"]) & (y["run"] < x["run"]))))
        rows = bags.withColumn("all", F.filter("all", lambda x: ~beaten(x)))
    names = F.array(*[F.lit(p) for p in ORDER])
    out = rows.select("doc_id", "lang", "sent_no", F.inline("all")).withColumn("pattern", names[F.col("rank")]).select("doc_id", "lang", "sent_no", "pattern", "run", "entries")
    return out if most is None else out.filter((F.col("pattern") != "comma") | (F.size("entries") <= most))
