"""Names of queries, and the SQL fragments that several of them share."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def put(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return put


def sql_words(text: str) -> str:
    return f"list_filter(string_split(regexp_replace(lower({text}), '[^\\p{{L}}\\p{{N}}]+', ' ', 'g'), ' '), lambda x: x <> '')"


def sql_norm(text: str) -> str:
    return f"trim(regexp_replace(lower({text}), '[^\\p{{L}}\\p{{N}}]+', ' ', 'g'))"


def sql_draw(key: str) -> str:
    return f"('0x' || substr(md5({key}), 1, 8))::BIGINT"


def sql_tag(word: str) -> str:
    return f"CASE WHEN regexp_matches({word}, 'ly$') THEN 'adverb' WHEN regexp_matches({word}, '(ing|ed)$') THEN 'verb' WHEN regexp_matches({word}, '(able|ible|ive|ous|ful|less|ic|al|ish)$') THEN 'adjective' ELSE 'noun' END"


TOKENS = f"tok AS (SELECT doc_id, (i - 1)::INT AS pos, w[i] AS word FROM (SELECT doc_id, w, unnest(generate_series(1, len(w))) AS i FROM (SELECT doc_id, {sql_words('text')} AS w FROM documents)))"
COUNTS = f"{TOKENS}, cnt AS (SELECT word, count(*) AS n FROM tok GROUP BY word)"


def sql_vocab(min_count: int) -> str:
    return f"{COUNTS}, voc AS (SELECT word, row_number() OVER (ORDER BY n DESC, word) - 1 AS word_id, n FROM cnt WHERE n >= {min_count})"


SENTENCES = "sen AS (SELECT doc_id, lang, (i - 1)::INT AS sent_no, trim(a[i]) AS sent FROM (SELECT doc_id, lang, a, unnest(generate_series(1, len(a))) AS i FROM (SELECT doc_id, lang, string_split_regex(text, '[.!?;:\\n]+') AS a FROM documents)) WHERE trim(a[i]) <> '')"
#: Comma runs by gaps and islands: doc_id, sent_no, run, entries.
RUNS = f"""{SENTENCES}, seg AS (
  SELECT doc_id, lang, sent_no, i, {sql_norm('s[i]')} AS e FROM (SELECT doc_id, lang, sent_no, s, unnest(generate_series(1, len(s))) AS i FROM (SELECT *, string_split(sent, ',') AS s FROM sen WHERE contains(sent, ',')))
), good AS (SELECT *, i - row_number() OVER (PARTITION BY doc_id, sent_no ORDER BY i) AS isle FROM seg WHERE e <> '' AND len(string_split(e, ' ')) BETWEEN 1 AND 4
), runs AS (
  SELECT doc_id, any_value(lang) AS lang, sent_no, (row_number() OVER (PARTITION BY doc_id, sent_no ORDER BY isle) - 1)::INT AS run, list(e ORDER BY i) AS entries, max(len(string_split(e, ' '))) - min(len(string_split(e, ' '))) AS spread
  FROM good GROUP BY doc_id, sent_no, isle HAVING count(*) >= 3)"""
LISTS = f"{RUNS}, lst AS (SELECT doc_id, lang, sent_no, run, entries FROM runs WHERE spread <= 1)"
CATALOGUE = f"""nam AS (
  SELECT l_orderkey, {sql_draw("'shape|' || l_orderkey")} % 4 AS shape, list(DISTINCT p_name ORDER BY p_name) AS names FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_orderkey HAVING count(DISTINCT p_name) >= 3)"""
PART_ENTRIES = """pe AS (
  SELECT p_partkey AS entry_id, list_last(string_split(p_name, ' ')) AS headword, lower(p_type) || ' ' || lower(p_brand) || ' ' || string_split(p_name, ' ')[1] AS gloss, p_brand, p_type, p_size FROM part
), syn AS (SELECT DISTINCT a.entry_id, a.headword, b.headword AS syn FROM pe a JOIN pe b USING (p_brand, p_type, p_size) WHERE a.headword <> b.headword)"""


def sql_list_pairs(words: str) -> str:
    """Pairs of words of different entries of one list; ``words`` makes a list of words of an entry."""
    return f"ent AS (SELECT doc_id, sent_no, run, i, unnest({words}) AS w FROM (SELECT doc_id, sent_no, run, i, entries[i] AS e FROM (SELECT *, unnest(generate_series(1, len(entries))) AS i FROM lst))), prs AS (SELECT a.w AS wt, b.w AS wr, a.i AS ia, b.i AS ib FROM ent a JOIN ent b ON a.doc_id = b.doc_id AND a.sent_no = b.sent_no AND a.run = b.run AND a.i <> b.i)"
