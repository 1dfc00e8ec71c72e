"""Queries: corpus preparation, dictionary and list mining, pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import scratch
from ..functions import numbers, text
from ..operators import corpus, entries, lists, pairs
from ..sources.tables import table
from .registry import CATALOGUE, COUNTS, LISTS, PART_ENTRIES, RUNS, SENTENCES, TOKENS, query, sql_draw, sql_list_pairs, sql_norm, sql_tag, sql_vocab, sql_words

MIN_COUNT = 5


def docs(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "documents")


def sents(spark: SparkSession, d: str) -> DataFrame:
    return corpus.sentences(docs(spark, d).select("doc_id", "lang", "text"))


def vocab(spark: SparkSession, d: str, n: int = MIN_COUNT) -> DataFrame:
    return corpus.vocabulary(docs(spark, d), n)


def document_lists(spark: SparkSession, d: str) -> DataFrame:
    """Comma runs of entries of like length; lists of any length."""
    return lists.uniform_length(lists.comma_runs(sents(spark, d)))


def joined(df: DataFrame) -> DataFrame:
    return df.withColumn("entries", F.array_join("entries", "|"))


@query("C1_normalize", f"SELECT doc_id, {sql_norm('text')} AS text FROM documents")
def _(s, d):
    return docs(s, d).select("doc_id", text.normalized(F.col("text")).alias("text"))


@query("C2_sentences", f"WITH {SENTENCES} SELECT doc_id, lang, sent_no, sent FROM sen")
def _(s, d):
    return sents(s, d)


@query("C3_tokens", f"WITH {TOKENS} SELECT doc_id, pos, word FROM tok")
def _(s, d):
    return corpus.tokens(docs(s, d))


@query("C4_token_count", f"WITH {TOKENS} SELECT count(*) AS tokens, count(DISTINCT word) AS words FROM tok")
def _(s, d):
    return corpus.word_counts(docs(s, d)).agg(F.sum("n").alias("tokens"), F.count(F.lit(1)).alias("words"))


@query("C5_vocab", f"WITH {sql_vocab(MIN_COUNT)} SELECT * FROM voc")
def _(s, d):
    return vocab(s, d)


@query("C5_threshold_ladder", f"WITH {COUNTS} SELECT t AS threshold, count(*) AS words, sum(n)::BIGINT AS tokens FROM cnt JOIN (SELECT unnest([2, 5, 10, 20, 50])::BIGINT AS t) ON n >= t GROUP BY t")
def _(s, d):
    steps = F.filter(F.array(*[F.lit(x).cast("long") for x in (2, 5, 10, 20, 50)]), lambda t: t <= F.col("n"))
    return corpus.word_counts(docs(s, d)).select("n", F.explode(steps).alias("threshold")).groupBy("threshold").agg(F.count(F.lit(1)).alias("words"), F.sum("n").alias("tokens"))


@query("C6_coverage", f"WITH {COUNTS} SELECT sum(n) FILTER (WHERE n >= 5)::BIGINT AS kept, sum(n)::BIGINT AS tokens, round(sum(n) FILTER (WHERE n >= 5) / sum(n), 6) AS coverage FROM cnt")
def _(s, d):
    kept = F.sum(F.when(F.col("n") >= 5, F.col("n")))
    return corpus.word_counts(docs(s, d)).agg(kept.alias("kept"), F.sum("n").alias("tokens"), F.round(kept / F.sum("n"), 6).alias("coverage"))


@query("C7_encode", f"WITH {sql_vocab(MIN_COUNT)} SELECT doc_id, string_agg(word_id::VARCHAR, ' ' ORDER BY pos) AS ids, count(*) AS kept FROM tok JOIN voc USING (word) GROUP BY doc_id")
def _(s, d):
    return corpus.encoded(docs(s, d), vocab(s, d)).select("doc_id", F.array_join(F.col("ids").cast("array<string>"), " ").alias("ids"), F.size("ids").cast("long").alias("kept"))


@query("C8_subsample", f"WITH {sql_vocab(MIN_COUNT)} SELECT word, count(*) AS n FROM (SELECT t.*, v.n AS c FROM tok t JOIN voc v USING (word)) WHERE {sql_draw("doc_id || '|' || pos")} / 4294967296.0 < sqrt(0.001 * (SELECT sum(n) FROM voc) / c) GROUP BY word")
def _(s, d):
    v, _ = scratch.written(vocab(s, d), "known")
    return corpus.subsampled(corpus.tokens(docs(s, d)), v, 0.001).groupBy("word").agg(F.count(F.lit(1)).alias("n"))


_HTML = "regexp_replace(regexp_replace(regexp_replace(html, '<(script|style)[^>]*>.*?</(script|style)>', ' ', 'gis'), '<!--.*?-->', ' ', 'gs'), '<[^>]*>', ' ', 'g')"
for _e, _c in text.ENTITIES.items():
    _HTML = f"replace({_HTML}, '{_e}', '{_c.replace("'", "''")}')"


@query("C9_html_text", f"SELECT page_id, trim(regexp_replace({_HTML}, '\\s+', ' ', 'g')) AS text FROM pages")
def _(s, d):
    return table(s, d, "pages").select("page_id", text.html_text(F.col("html")).alias("text"))


@query("C10_dedup", "SELECT min(doc_id) AS doc_id, count(*) AS copies FROM documents GROUP BY sha256(text)")
def _(s, d):
    return docs(s, d).groupBy(F.sha2("text", 256).alias("h")).agg(F.min("doc_id").alias("doc_id"), F.count(F.lit(1)).alias("copies")).drop("h")


@query("C10_quality_filter", "SELECT d.doc_id, d.lang, d.n_chars FROM documents d SEMI JOIN (SELECT doc_id FROM labels WHERE quality = 1) l ON d.doc_id = l.doc_id WHERE d.lang = 'en'")
def _(s, d):
    return docs(s, d).filter("lang = 'en'").join(table(s, d, "labels").filter("quality = 1"), "doc_id", "left_semi").select("doc_id", "lang", "n_chars")


@query("C11_suffix_tags", f"WITH {COUNTS} SELECT {sql_tag('word')} AS tag, count(*) AS words, sum(n)::BIGINT AS tokens FROM cnt GROUP BY 1")
def _(s, d):
    return corpus.word_counts(docs(s, d)).groupBy(text.tag(F.col("word")).alias("tag")).agg(F.count(F.lit(1)).alias("words"), F.sum("n").alias("tokens"))


@query("C12_holdout", f"SELECT doc_id, {sql_draw("'split|' || doc_id")} % 100 < 20 AS held FROM documents")
def _(s, d):
    return docs(s, d).select("doc_id", corpus.holdout(docs(s, d), 20).alias("held"))


_INNER = lambda x: f"trim(regexp_replace(regexp_replace({x}, '<[^>]*>', ' ', 'g'), '\\s+', ' ', 'g'))"
_ELEMENTS = lambda t: f"list_filter(list_transform(regexp_extract_all(html, '(?is)<{t}\\b[^>]*>(.*?)(?:</{t}>|<br>|$)', 1), lambda x: {_INNER('x')}), lambda x: x <> '')"
_PAGES = f"pg AS (SELECT page_id, {sql_words(_ELEMENTS('h1') + '[1]')}[1] AS headword, {_ELEMENTS('p')} AS defs, {_ELEMENTS('li')} AS syns FROM pages)"


@query("M2_page_definitions", f"WITH {_PAGES} SELECT headword, (i - 1)::INT AS def_no, defs[i] AS gloss FROM (SELECT *, unnest(generate_series(1, len(defs))) AS i FROM pg WHERE headword IS NOT NULL)")
def _(s, d):
    return entries.definitions(entries.page_entries(table(s, d, "pages")))


@query("M3_page_synonyms", f"WITH {_PAGES} SELECT headword, unnest(syns) AS syn FROM pg WHERE headword IS NOT NULL")
def _(s, d):
    return entries.synonyms(entries.page_entries(table(s, d, "pages")))


@query("M5_site_filter", "SELECT page_id, url FROM pages WHERE regexp_matches(url, '^https?://([^/?#:]+\\.)?example\\.org([/?#:]|$)')")
def _(s, d):
    return entries.sites(table(s, d, "pages"), ["example.org"]).select("page_id", "url")


_SHAPE = entries.SHAPE


@query("M6_definition_sentences", f"WITH {SENTENCES} SELECT doc_id, sent_no, regexp_extract(lower(sent), '{_SHAPE}', 1) AS headword, trim(regexp_extract(lower(sent), '{_SHAPE}', 2)) AS gloss FROM sen WHERE regexp_matches(lower(sent), '{_SHAPE}')")
def _(s, d):
    return entries.definition_sentences(sents(s, d))


MARKED = "'<entry><hw>' || p_name || '</hw><def>' || p_type || ' <note>' || p_brand || '</note></def><def>' || p_brand || '</def><syn>' || replace(p_name, ' ', ', ') || '</syn></entry>'"


@query("M1_tagged_entries", "SELECT lower(p_name) AS headword, p_type || ' ' || p_brand || '|' || p_brand AS defs, lower(replace(p_name, ' ', '|')) AS syns FROM part")
def _(s, d):
    marked = table(s, d, "part").select(F.expr(MARKED).alias("entry"))
    return entries.tagged_entries(marked).select("headword", F.array_join("defs", "|").alias("defs"), F.array_join("syns", "|").alias("syns"))


@query("M4_inner_tags", "SELECT p_type || ' ' || p_brand AS unwrapped, p_type AS deleted, count(*) AS n FROM part GROUP BY ALL")
def _(s, d):
    g = F.concat("p_type", F.lit(" <note>"), "p_brand", F.lit("</note>"))
    return table(s, d, "part").groupBy(text.without_inner_tags(g).alias("unwrapped"), text.without_inner_tags(g, "delete").alias("deleted")).agg(F.count(F.lit(1)).alias("n"))


@query("M8_part_entries", f"WITH {PART_ENTRIES} SELECT pe.entry_id, pe.headword, gloss, coalesce(string_agg(syn, '|' ORDER BY syn), '') AS syns FROM pe LEFT JOIN syn ON pe.entry_id = syn.entry_id GROUP BY ALL")
def _(s, d):
    return entries.part_entries(table(s, d, "part")).select("entry_id", "headword", F.col("defs")[0].alias("gloss"), F.array_join("syns", "|").alias("syns"))


@query("M9_yields", f"WITH {_PAGES}, h AS (SELECT * FROM pg WHERE headword IS NOT NULL) SELECT count(*) AS entries, count(DISTINCT headword) AS headwords, sum(len(defs))::BIGINT AS glosses, sum(len(syns))::BIGINT AS synonyms FROM h")
def _(s, d):
    return entries.page_entries(table(s, d, "pages")).agg(F.count(F.lit(1)).alias("entries"), F.count_distinct("headword").alias("headwords"), F.sum(F.size("defs")).alias("glosses"), F.sum(F.size("syns")).alias("synonyms"))


_SHOW = "doc_id, sent_no, run, array_to_string(entries, '|') AS entries"


@query("LM1_comma_runs", f"WITH {RUNS} SELECT {_SHOW} FROM runs")
def _(s, d):
    return joined(lists.comma_runs(sents(s, d))).drop("lang")


@query("LM2_LM3_filtered_runs", f"WITH {RUNS} SELECT {_SHOW} FROM runs WHERE spread <= 1")
def _(s, d):
    return joined(lists.uniform_length(lists.comma_runs(sents(s, d)))).drop("lang")


_WORD_OK = f"list_bool_and(list_transform(string_split(e, ' '), lambda w: ({sql_tag('w')}) IN ('noun', 'adjective')))"


@query("LM4_tag_filter", f"WITH {LISTS} SELECT {_SHOW} FROM lst WHERE list_bool_and(list_transform(entries, lambda e: {_WORD_OK}))")
def _(s, d):
    return joined(lists.tag_filter(document_lists(s, d))).drop("lang")


@query("LM4_drop_entry", f"WITH {LISTS}, k AS (SELECT doc_id, sent_no, run, list_filter(entries, lambda e: {_WORD_OK}) AS entries FROM lst) SELECT {_SHOW} FROM k WHERE len(entries) >= 3")
def _(s, d):
    return joined(lists.tag_filter(document_lists(s, d), mode="drop_entry")).drop("lang")


def rendered(s, d) -> DataFrame:
    return lists.catalogue_sentences(table(s, d, "lineitem"), table(s, d, "part"))


@query("LM6_inclusion", f"WITH {CATALOGUE} SELECT l_orderkey AS doc_id, array_to_string(names, '|') AS entries FROM nam WHERE shape = 0")
def _(s, d):
    return joined(lists.pattern_lists(rendered(s, d), "inclusion")).select("doc_id", "entries")


_NOUNS = "list_sort(list_distinct(list_transform(names, lambda n: list_last(string_split(n, ' ')))))"


@query("LM7_coordination", f"WITH {CATALOGUE}, c AS (SELECT l_orderkey AS doc_id, {_NOUNS} AS l FROM nam WHERE shape = 3) SELECT doc_id, array_to_string(l, '|') AS entries FROM c WHERE len(l) >= 2")
def _(s, d):
    return joined(lists.coordinations(rendered(s, d).filter("shape = 3"))).select("doc_id", "entries")


@query("LM8_comparison", f"WITH {CATALOGUE} SELECT l_orderkey AS doc_id, 'goods' AS hyper, array_to_string(names, '|') AS entries FROM nam WHERE shape = 1")
def _(s, d):
    return joined(lists.pattern_lists(rendered(s, d), "comparison")).select("doc_id", "hyper", "entries")


@query("LM9_exemplification", f"WITH {CATALOGUE} SELECT l_orderkey AS doc_id, 'goods' AS hyper, array_to_string(names, '|') AS entries FROM nam WHERE shape = 2")
def _(s, d):
    return joined(lists.pattern_lists(rendered(s, d), "exemplification")).select("doc_id", "hyper", "entries")


@query("LM10_hypernyms", f"WITH {CATALOGUE} SELECT 'goods' AS hyper, m AS member, count(*) AS n FROM (SELECT unnest(names) AS m FROM nam WHERE shape IN (1, 2)) GROUP BY m")
def _(s, d):
    r = rendered(s, d)
    both = lists.pattern_lists(r, "comparison").unionByName(lists.pattern_lists(r, "exemplification"))
    return both.select("hyper", F.explode("entries").alias("member")).groupBy("hyper", "member").agg(F.count(F.lit(1)).alias("n"))


def _coordinated(lang: str, words: str) -> str:
    return f"""co AS (
  SELECT doc_id, sent_no, (i - 1)::INT AS run, string_split_regex(lower(m[i]), ' (?:{words}) ') AS entries FROM (
    SELECT doc_id, sent_no, m, unnest(generate_series(1, len(m))) AS i FROM (SELECT doc_id, sent_no, regexp_extract_all(sent, '(?i)\\p{{L}}+(?: (?:{words}) \\p{{L}}+)+') AS m FROM sen WHERE lang = '{lang}')))"""


@query("LM7_document_coordination", f"WITH {SENTENCES}, {_coordinated('en', 'and|or')} SELECT {_SHOW} FROM co")
def _(s, d):
    return joined(lists.coordinations(sents(s, d).filter("lang = 'en'"), "en")).select("doc_id", "sent_no", "run", "entries")


for _lang in ("de", "fr", "es"):
    query(f"LM13_coordination_{_lang}", f"WITH {SENTENCES}, {_coordinated(_lang, lists.CONJUNCTIONS[_lang])} SELECT {_SHOW} FROM co")(lambda s, d, x=_lang: joined(lists.coordinations(sents(s, d).filter(F.col("lang") == x), x)).select("doc_id", "sent_no", "run", "entries"))


def _sql_bag(entries: str) -> str:
    """The words of a list, conjunctions aside."""
    stop = ", ".join(f"'{w}'" for c in lists.CONJUNCTIONS.values() for w in c.split("|"))
    return f"list_filter(list_distinct(flatten(list_transform({entries}, lambda e: string_split(e, ' ')))), lambda w: w NOT IN ({stop}))"


def _sql_pattern(name: str, rank: int) -> str:
    rule, span, _ = lists.PATTERNS[name]
    rule = rule.replace("'", "''")
    parts = f"list_filter(list_transform(string_split_regex(regexp_extract(sent, '{rule}', {span}), '(?i),? (?:and|or) |,'), lambda e: {sql_norm('e')}), lambda e: e <> '')"
    return f"SELECT * FROM (SELECT doc_id, lang, sent_no, {rank} AS rank, 0 AS run, {parts} AS entries FROM sen WHERE lang = 'en' AND regexp_matches(sent, '{rule}')) WHERE len(entries) >= 2 AND list_bool_and(list_transform(entries, lambda e: len(string_split(e, ' ')) BETWEEN 1 AND 4))"


_UNION = f"""WITH {LISTS}, {', '.join(_coordinated(x, w).replace('co AS', f'co_{x} AS', 1) for x, w in lists.CONJUNCTIONS.items())}, every AS (
  SELECT doc_id, lang, sent_no, 4 AS rank, run, entries FROM lst
  {' '.join(f"UNION ALL SELECT doc_id, '{x}', sent_no, 3, run, entries FROM co_{x}" for x in lists.CONJUNCTIONS)}
  {' '.join(f"UNION ALL {_sql_pattern(p, k)}" for k, p in enumerate(lists.ORDER[:3]))}
), bag AS (SELECT *, {_sql_bag('entries')} AS b FROM every
), kept AS (SELECT * FROM bag x WHERE NOT EXISTS (SELECT 1 FROM bag y WHERE x.doc_id = y.doc_id AND x.sent_no = y.sent_no AND list_has_all(y.b, x.b) AND (NOT list_has_all(x.b, y.b) OR y.rank < x.rank OR (y.rank = x.rank AND y.run < x.run))))"""
_NAMES = "[" + ", ".join(f"'{p}'" for p in lists.ORDER) + "]"


@query("LM12_union", f"{_UNION} SELECT lang, ({_NAMES})[rank + 1] AS pattern, array_to_string(entries, '|') AS entries, count(*) AS n FROM kept GROUP BY ALL")
def _(s, d):
    return joined(lists.extracted(sents(s, d))).groupBy("lang", "pattern", "entries").agg(F.count(F.lit(1)).alias("n"))


@query("W3_list_yields", f"{_UNION} SELECT lang, ({_NAMES})[rank + 1] AS pattern, count(*) AS lists, sum(len(entries))::BIGINT AS members FROM kept GROUP BY ALL")
def _(s, d):
    """Lists by language and pattern, each place of a text once."""
    return lists.extracted(sents(s, d)).groupBy("lang", "pattern").agg(F.count(F.lit(1)).alias("lists"), F.sum(F.size("entries")).alias("members"))


#: The first and the last segment of a sentence keep the four words that touch the comma.
_TRIMMED = RUNS.replace(
    "), good AS (SELECT *, i - row_number()",
    """), cut AS (
  SELECT doc_id, lang, sent_no, i, array_to_string(CASE WHEN i = 1 AND len(w) > 4 THEN w[-4:] WHEN i = max(i) OVER (PARTITION BY doc_id, sent_no) AND len(w) > 4 THEN w[1:4] ELSE w END, ' ') AS e FROM (SELECT *, string_split(e, ' ') AS w FROM seg)
), good AS (SELECT *, i - row_number()""",
).replace("FROM seg WHERE e <> ''", "FROM cut WHERE e <> ''")


@query("LM5_trimmed_runs", f"WITH {_TRIMMED} SELECT {_SHOW} FROM runs")
def _(s, d):
    return joined(lists.comma_runs(sents(s, d), edges="trim")).drop("lang")


@query("LM14_capped", f"WITH {RUNS} SELECT count(*) AS lists, count(*) FILTER (WHERE len(entries) <= 50) AS kept, max(len(entries))::BIGINT AS longest, sum(len(entries) * (len(entries) - 1))::BIGINT AS pairs_uncapped FROM runs WHERE spread <= 1")
def _(s, d):
    n = F.size("entries").cast("long")
    return lists.uniform_length(lists.comma_runs(sents(s, d))).agg(F.count(F.lit(1)).alias("lists"), F.count(F.when(n <= 50, 1)).alias("kept"), F.max(n).alias("longest"), F.sum(n * (n - 1)).alias("pairs_uncapped"))


@query("LM15_yield_rollup", f"WITH {RUNS} SELECT lang, len(entries)::BIGINT AS size, count(*) AS lists FROM runs GROUP BY ROLLUP (lang, len(entries))")
def _(s, d):
    return lists.comma_runs(sents(s, d)).withColumn("size", F.size("entries").cast("long")).rollup("lang", "size").agg(F.count(F.lit(1)).alias("lists"))


@query("LM16_catalog", f"WITH {CATALOGUE} SELECT shape, count(*) AS orders, sum(len(names))::BIGINT AS entries FROM nam GROUP BY shape")
def _(s, d):
    names = table(s, d, "lineitem").join(table(s, d, "part"), F.col("l_partkey") == F.col("p_partkey")).groupBy("l_orderkey").agg(F.count_distinct("p_name").alias("k"))
    return rendered(s, d).join(names, F.col("doc_id") == F.col("l_orderkey")).groupBy("shape").agg(F.count(F.lit(1)).alias("orders"), F.sum("k").alias("entries"))


_ITEMS = f"list_filter(list_transform(regexp_extract_all(b, '(?is)<li\\b[^>]*>(.*?)</li>', 1), lambda x: {sql_norm(_INNER('x'))}), lambda x: x <> '')"


@query("LM17_html_lists", f"WITH u AS (SELECT page_id, regexp_extract_all(html, '(?is)<ul\\b[^>]*>(.*?)</ul>', 1) AS m FROM pages), l AS (SELECT page_id, (i - 1)::INT AS run, m[i] AS b FROM (SELECT page_id, m, unnest(generate_series(1, len(m))) AS i FROM u)) SELECT page_id, run, array_to_string({_ITEMS}, '|') AS entries FROM l WHERE len({_ITEMS}) >= 2")
def _(s, d):
    return joined(lists.html_lists(table(s, d, "pages")))


_PAIR_COUNT = "SELECT wt, wr, count(*) AS weight FROM prs GROUP BY wt, wr"


def counted(p: DataFrame) -> DataFrame:
    return p.groupBy("wt", "wr").agg(F.count(F.lit(1)).alias("weight"))


@query("P1_definition_pairs", f"WITH {PART_ENTRIES}, prs AS (SELECT headword AS wt, unnest({sql_words('gloss')}) AS wr FROM pe) {_PAIR_COUNT}")
def _(s, d):
    return counted(pairs.from_definitions(entries.definitions(entries.part_entries(table(s, d, "part")))))


@query("P1_page_definition_pairs", f"WITH {_PAGES}, prs AS (SELECT headword AS wt, unnest({sql_words('g')}) AS wr FROM (SELECT headword, unnest(defs) AS g FROM pg WHERE headword IS NOT NULL)) {_PAIR_COUNT}")
def _(s, d):
    return counted(pairs.from_definitions(entries.definitions(entries.page_entries(table(s, d, "pages")))))


@query("P2_synonym_pairs", f"WITH {PART_ENTRIES}, prs AS (SELECT headword AS wt, syn AS wr FROM syn) {_PAIR_COUNT}")
def _(s, d):
    return counted(pairs.from_synonyms(entries.synonyms(entries.part_entries(table(s, d, "part")))))


@query("P3_list_pairs", f"WITH {LISTS}, {sql_list_pairs("string_split(e, ' ')")} {_PAIR_COUNT}")
def _(s, d):
    return counted(pairs.from_lists(document_lists(s, d)))


for _mode, _sql in (("head", "[list_last(string_split(e, ' '))]"), ("phrase", "[replace(e, ' ', '_')]")):
    query(f"P4_entry_{_mode}", f"WITH {LISTS}, {sql_list_pairs(_sql)} SELECT wt, wr, count(*) AS weight FROM prs WHERE ia < ib GROUP BY wt, wr")(lambda s, d, m=_mode: counted(pairs.from_lists(document_lists(s, d), m, "once")))


@query("P5_clean", f"WITH {LISTS}, {sql_vocab(MIN_COUNT)}, {sql_list_pairs("string_split(e, ' ')")} SELECT wt, wr, count(*) AS weight FROM prs WHERE wt <> wr AND wt IN (SELECT word FROM voc) AND wr IN (SELECT word FROM voc) GROUP BY wt, wr")
def _(s, d):
    return pairs.cleaned(pairs.from_lists(document_lists(s, d)), vocab(s, d))


@query("P6_user_table", "SELECT lower(trim(p_brand)) AS wt, lower(trim(p_type)) AS wr, count(*) AS weight FROM part GROUP BY ALL")
def _(s, d):
    """Pairs from two columns of any table."""
    return counted(pairs.from_table(table(s, d, "part"), "p_brand", "p_type"))


_CO_PAIRS = f"{LISTS}, {sql_list_pairs("string_split(e, ' ')")}, {_coordinated('en', 'and|or')}, cpr AS (SELECT a.e AS wt, b.e AS wr FROM (SELECT doc_id, sent_no, run, i, entries[i] AS e FROM (SELECT *, unnest(generate_series(1, len(entries))) AS i FROM co)) a JOIN (SELECT doc_id, sent_no, run, i, entries[i] AS e FROM (SELECT *, unnest(generate_series(1, len(entries))) AS i FROM co)) b USING (doc_id, sent_no, run) WHERE a.i <> b.i)"


def two_sources(s, d) -> tuple[DataFrame, DataFrame]:
    return pairs.from_lists(document_lists(s, d)), pairs.from_lists(lists.coordinations(sents(s, d).filter("lang = 'en'")))


@query("P8_overlap", f"WITH {_CO_PAIRS} SELECT wt, wr FROM prs INTERSECT SELECT wt, wr FROM cpr")
def _(s, d):
    a, b = two_sources(s, d)
    return a.intersect(b)


@query("P8_cube", f"WITH {_CO_PAIRS} SELECT source, same, count(*) AS n FROM (SELECT 'comma' AS source, wt = wr AS same FROM prs UNION ALL SELECT 'coordination', wt = wr FROM cpr) GROUP BY CUBE (source, same)")
def _(s, d):
    a, b = two_sources(s, d)
    return pairs.mixed({"comma": a, "coordination": b}).withColumn("same", F.col("wt") == F.col("wr")).cube("source", "same").agg(F.count(F.lit(1)).alias("n"))


@query("W15_basket_pairs", "WITH b AS (SELECT DISTINCT l_orderkey, p_name FROM lineitem JOIN part ON l_partkey = p_partkey) SELECT a.p_name AS wt, b.p_name AS wr, count(*) AS weight FROM b a JOIN b ON a.l_orderkey = b.l_orderkey AND a.p_name <> b.p_name GROUP BY ALL")
def _(s, d):
    baskets = table(s, d, "lineitem").join(table(s, d, "part"), F.col("l_partkey") == F.col("p_partkey")).groupBy("l_orderkey").agg(F.collect_set("p_name").alias("entries"))
    return counted(pairs.from_lists(baskets, "phrase")).select(F.replace("wt", F.lit("_"), F.lit(" ")).alias("wt"), F.replace("wr", F.lit("_"), F.lit(" ")).alias("wr"), "weight")


@query("W16_event_bigrams", "SELECT event_type AS a, nxt AS b, count(*) AS n FROM (SELECT event_type, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nxt FROM events) WHERE nxt IS NOT NULL GROUP BY ALL")
def _(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(s, d, "events").withColumn("b", F.lead("event_type").over(w)).filter("b is not null").groupBy(F.col("event_type").alias("a"), "b").agg(F.count(F.lit(1)).alias("n"))
