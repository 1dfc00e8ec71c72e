"""One query for each operator over its whole table, and the SQL of those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bitslice_topk, bpe_codec, gam_quality, jaccard_join, line_dedup, mixing, record_files, token_counts, toxicity, vptree

BYTE_BPE, PIECES = "byte_bpe_50k.json", "piece_bpe_32k.model"
LANGUAGE_WEIGHTS = {"en": 4, "de": 2, "fr": 2, "es": 1}


def vocabulary(name: str) -> str:
    from paircouple import _tokenizer_assets

    return _tokenizer_assets.path(name)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def documents_tree() -> dict[str, Column]:
    """Domains (the number of a source modulo 4), languages, sources."""
    number = F.coalesce(F.regexp_extract("source", r"\d+", 0).try_cast("int"), F.lit(0))
    return {"domain": F.concat(F.lit("domain"), number % 4), "lang": F.col("lang"), "source": F.col("source")}


def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = line_dedup.dedup_lines(table(spark, sf_dir, "documents").select("doc_id", "text"))
    gone = F.coalesce(F.aggregate("dedup_runs", F.lit(0), lambda a, r: a + r["end"] - r["start"]), F.lit(0))
    return done.select("doc_id", F.col("dedup_lines").cast("long").alias("n_lines"), gone.cast("long").alias("n_deleted"), "text")


def op2_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    weights = spark.createDataFrame(list(LANGUAGE_WEIGHTS.items()), "lang string, weight long")
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")
    done = mixing.mixed(docs, documents_tree(), 0.5, {"lang": weights}, epochs=2)
    return done.select("doc_id", F.col("mix_domain").alias("domain"), F.col("mix_lang").alias("lang"), F.col("mix_source").alias("source"), F.col("mix_tokens").alias("tokens"), F.col("mix_copies").cast("long").alias("copies"))


def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(table(spark, sf_dir, "documents"), vocabulary(PIECES))


def op4_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.near_duplicates(table(spark, sf_dir, "documents")).drop("key")


def op5_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bitslice_topk.exact_top_k(table(spark, sf_dir, "embeddings"), F.col("id") % 50 == 0)


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return gam_quality.quality(docs, gam_quality.fitted(docs, table(spark, sf_dir, "labels")))


def op7_bpe_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe_codec.encode_documents(table(spark, sf_dir, "documents"), vocabulary(BYTE_BPE), keep_ids=False)


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return toxicity.toxicity(docs, toxicity.fitted(docs, table(spark, sf_dir, "labels")))


def op9_vptree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vptree.nearest_neighbours(table(spark, sf_dir, "embeddings"), F.col("id") % 20 == 0)


def op10_record_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return record_files.written_and_read(spark, table(spark, sf_dir, "documents"), vocabulary(BYTE_BPE))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_line_dedup, op2_mixing, op3_token_counts, op4_jaccard_join, op5_exact_top_k, op6_quality, op7_bpe_codec, op8_toxicity, op9_vptree, op10_record_files)}

_OP1 = f"""
WITH l AS (
  SELECT doc_id, unnest(generate_series(1, len(a))) AS n, unnest(a) AS line FROM (SELECT doc_id, string_split(text, chr(10)) AS a FROM documents)
), c AS (
  SELECT *, sum(w) OVER (PARTITION BY doc_id ORDER BY n) AS upto
  FROM (SELECT *, CASE WHEN trim(line) = '' THEN 0 ELSE length(trim(line)) - length(replace(trim(line), ' ', '')) + 1 END AS w FROM l)
), s AS (
  SELECT a.doc_id, a.n AS lo, min(b.n) AS hi FROM c a JOIN c b ON a.doc_id = b.doc_id AND b.n >= a.n AND b.upto >= a.upto - a.w + {line_dedup.MIN_WORDS} GROUP BY ALL
  UNION
  SELECT b.doc_id, max(a.n) AS lo, b.n AS hi FROM c a JOIN c b ON a.doc_id = b.doc_id AND b.n >= a.n AND b.upto >= a.upto - a.w + {line_dedup.MIN_WORDS} GROUP BY b.doc_id, b.n
), k AS (
  SELECT s.doc_id, lo, hi, string_agg(line, chr(10) ORDER BY n) AS body FROM s JOIN l ON l.doc_id = s.doc_id AND n BETWEEN lo AND hi GROUP BY ALL
), r AS (
  SELECT doc_id, lo, hi, row_number() OVER (PARTITION BY body ORDER BY doc_id, lo) AS nth FROM k
), gone AS (
  SELECT DISTINCT l.doc_id, n FROM r JOIN l ON l.doc_id = r.doc_id AND n BETWEEN lo AND hi WHERE nth > 1
)
SELECT l.doc_id, count(*)::BIGINT AS n_lines, count(gone.n)::BIGINT AS n_deleted, coalesce(string_agg(line, chr(10) ORDER BY l.n) FILTER (WHERE gone.n IS NULL), '') AS text
FROM l LEFT JOIN gone ON l.doc_id = gone.doc_id AND l.n = gone.n GROUP BY l.doc_id
"""


def _shared_out(level: str, above: list[str], given: str, out: str, carried: str = "") -> str:
    """SQL of one level of the tree: siblings that can't take their share take all, the others share the rest."""
    up = ", ".join(above)
    part = f"PARTITION BY {up} " if above else ""
    own = ", ".join([*above, level])
    before = "ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING"
    return f"""
  {out}_a AS (
    SELECT *, sum(weight) OVER ({part}) - coalesce(sum(weight) OVER ({part}ORDER BY can::DOUBLE / weight::DOUBLE, {level} {before}), 0) AS w_left,
      up - coalesce(sum(can) OVER ({part}ORDER BY can::DOUBLE / weight::DOUBLE, {level} {before}), 0) AS b_left
    FROM {given}),
  {out}_b AS (SELECT *, can::DOUBLE * w_left::DOUBLE <= weight::DOUBLE * b_left::DOUBLE AS stuffed FROM {out}_a),
  {out}_c AS (SELECT *, max(CASE WHEN NOT stuffed THEN w_left END) OVER ({part}) AS w_rest, max(CASE WHEN NOT stuffed THEN b_left END) OVER ({part}) AS b_rest FROM {out}_b),
  {out} AS (SELECT {own}{carried}, CASE WHEN stuffed THEN can ELSE least(can, greatest(floor(b_rest::DOUBLE * weight::DOUBLE / w_rest::DOUBLE)::HUGEINT, 0)) END AS budget FROM {out}_c)"""


_WEIGHT = "CASE d.lang " + " ".join(f"WHEN '{k}' THEN {v}" for k, v in LANGUAGE_WEIGHTS.items()) + " ELSE 1 END"
_OP2 = f"""
WITH t AS (
  SELECT doc_id, text, lang, source, 'domain' || (coalesce(try_cast(regexp_extract(source, '\\d+') AS INT), 0) % 4) AS domain, len(regexp_extract_all(text, '\\S+'))::BIGINT AS tokens FROM documents
), leaves AS (SELECT domain, lang, source, sum(tokens)::HUGEINT AS tokens, (2 * sum(tokens))::HUGEINT AS can FROM t GROUP BY ALL
), langs AS (SELECT domain, lang, sum(can) AS can FROM leaves GROUP BY ALL
), domains AS (SELECT domain, sum(can) AS can FROM leaves GROUP BY ALL
), total AS (SELECT trunc(sum(tokens)::DOUBLE * 0.5)::HUGEINT AS up FROM leaves
), d1 AS (SELECT domain, can, 1 AS weight, up FROM domains, total),
{_shared_out("domain", [], "d1", "b1")},
  d2 AS (SELECT d.domain, d.lang, d.can, {_WEIGHT} AS weight, b.budget AS up FROM langs d JOIN b1 b USING (domain)),
{_shared_out("lang", ["domain"], "d2", "b2")},
  d3 AS (SELECT d.domain, d.lang, d.source, d.tokens, d.can, 1 AS weight, b.budget AS up FROM leaves d JOIN b2 b USING (domain, lang)),
{_shared_out("source", ["domain", "lang"], "d3", "b3", ", tokens AS leaf")},
  p AS (SELECT t.*, CASE WHEN leaf > 0 THEN (budget // leaf)::BIGINT ELSE 0 END AS whole, CASE WHEN leaf > 0 THEN (budget % leaf)::BIGINT ELSE 0 END AS rest FROM t JOIN b3 USING (domain, lang, source)),
  o AS (SELECT *, sum(tokens) OVER (PARTITION BY domain, lang, source ORDER BY md5('1:' || (whole + 1) || ':' || doc_id), doc_id, text ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS upto FROM p)
SELECT doc_id, domain, lang, source, tokens, (whole + CASE WHEN rest > 0 AND upto <= rest THEN 1 ELSE 0 END)::BIGINT AS copies FROM o WHERE whole + CASE WHEN rest > 0 AND upto <= rest THEN 1 ELSE 0 END > 0
"""

_OP4 = """
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(string_split_regex(lower(text), '\\s+'), lambda x: x <> '') AS a FROM documents
), s AS (
  SELECT DISTINCT doc_id, CASE WHEN len(a) < 5 THEN array_to_string(a, ' ') ELSE array_to_string(a[i:i + 4], ' ') END AS g
  FROM (SELECT doc_id, a, unnest(generate_series(1, greatest(len(a) - 4, 1))) AS i FROM w WHERE len(a) > 0)
), n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY 1
), common AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS i FROM s x JOIN s y ON x.g = y.g AND x.doc_id <> y.doc_id GROUP BY 1, 2
), link AS (
  SELECT a, b FROM common JOIN n p ON p.doc_id = a JOIN n q ON q.doc_id = b WHERE 5 * i >= 4 * (p.n + q.n - i)
), reach(a, b) AS (SELECT a, b FROM link UNION SELECT r.a, l.b FROM reach r JOIN link l ON r.b = l.a)
SELECT d.doc_id, least(d.doc_id, coalesce(r.low, d.doc_id)) AS class_id, coalesce(k.n, 0)::BIGINT AS n_links
FROM documents d LEFT JOIN (SELECT a, min(b) AS low FROM reach GROUP BY 1) r ON r.a = d.doc_id LEFT JOIN (SELECT a, count(*) AS n FROM link GROUP BY 1) k ON k.a = d.doc_id
"""

_OP5 = """
WITH v AS (
  SELECT DISTINCT vec_id, list_transform(embedding::DOUBLE[], lambda x: floor(256 * x)) AS q FROM embeddings
  WHERE embedding IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0
), s AS (
  SELECT a.vec_id AS query_id, b.vec_id, list_inner_product(a.q, b.q)::BIGINT AS score FROM v a JOIN v b ON a.vec_id % 50 = 0 AND a.vec_id <> b.vec_id
)
SELECT * FROM (SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INT AS rank, vec_id, score FROM s) WHERE rank <= 5
"""

ORACLES: dict[str, str] = {"op1_line_dedup": _OP1, "op2_mixing": _OP2, "op4_jaccard_join": _OP4, "op5_exact_top_k": _OP5}
