"""Queries: the relational operators around the methods, and the streams against their batches."""

from __future__ import annotations

import dataclasses

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import numbers
from ..sources.tables import table
from ..streaming import streams
from .mining import docs, vocab
from .registry import RUNS, SENTENCES, query, sql_vocab, sql_words

_V = f"WITH {sql_vocab(5)}"


def tokens(s, d):
    from ..operators import corpus

    return corpus.tokens(docs(s, d))


@query("Q_semi", f"{_V} SELECT doc_id, count(*) AS n FROM tok SEMI JOIN voc USING (word) GROUP BY doc_id")
def _(s, d):
    from .. import scratch
    from ..operators import corpus

    v, _ = scratch.written(vocab(s, d), "known")
    return corpus.joined(tokens(s, d), v, "left_semi").groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"))


@query("Q_anti", f"{_V} SELECT doc_id, count(*) AS n FROM tok ANTI JOIN voc USING (word) GROUP BY doc_id")
def _(s, d):
    return tokens(s, d).join(vocab(s, d), "word", "left_anti").groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"))


@query("Q_merge_join", f"{_V} SELECT lang, count(*) AS n, sum(word_id)::BIGINT AS ids FROM tok JOIN voc USING (word) JOIN documents USING (doc_id) GROUP BY lang")
def _(s, d):
    return tokens(s, d).join(vocab(s, d).hint("merge"), "word").join(docs(s, d).select("doc_id", "lang"), "doc_id").groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.sum("word_id").alias("ids"))


@query("Q_grouping_sets", "SELECT lang, source, count(*) AS docs, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
def _(s, d):
    x = docs(s, d)
    return x.groupingSets([[F.col("lang")], [F.col("source")], []], "lang", "source").agg(F.count(F.lit(1)).alias("docs"), F.sum("n_chars").alias("chars"))


@query("Q_rollup", "SELECT lang, source, count(*) AS docs FROM documents GROUP BY ROLLUP (lang, source)")
def _(s, d):
    return docs(s, d).rollup("lang", "source").agg(F.count(F.lit(1)).alias("docs"))


@query("Q_pivot_lang", "SELECT source, count(*) FILTER (WHERE lang = 'en') AS en, count(*) FILTER (WHERE lang = 'de') AS de, count(*) FILTER (WHERE lang = 'fr') AS fr, count(*) FILTER (WHERE lang = 'es') AS es FROM documents GROUP BY source")
def _(s, d):
    return docs(s, d).groupBy("source").pivot("lang", ["en", "de", "fr", "es"]).count().na.fill(0)


@query("Q_topk_per_lang", f"WITH w AS (SELECT lang, unnest({sql_words('text')}) AS word FROM documents), c AS (SELECT lang, word, count(*) AS n FROM w GROUP BY ALL) SELECT lang, row_number() OVER (PARTITION BY lang ORDER BY n DESC, word)::INT AS rank, word, n FROM c QUALIFY rank <= 10")
def _(s, d):
    from ..functions import text

    c = docs(s, d).select("lang", F.explode(text.words(F.col("text"))).alias("word")).groupBy("lang", "word").agg(F.count(F.lit(1)).alias("n"))
    return c.withColumn("rank", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "word"))).filter("rank <= 10")


@query("Q_lag_lead", "SELECT conv_id, turn, lag(role) OVER w AS before, lead(role) OVER w AS after FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn, role, text)")
def _(s, d):
    w = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    return table(s, d, "conversations").select("conv_id", "turn", F.lag("role").over(w).alias("before"), F.lead("role").over(w).alias("after"))


@query("Q_except", "SELECT unnest(string_split(p_name, ' ')) AS word FROM part EXCEPT SELECT list_last(string_split(p_name, ' ')) FROM part")
def _(s, d):
    p = table(s, d, "part")
    return p.select(F.explode(F.split("p_name", " ")).alias("word")).subtract(p.select(F.element_at(F.split("p_name", " "), -1)))


@query("Q_interval_overlap", f"WITH {SENTENCES}, a AS (SELECT doc_id, sent_no, strpos(sent, ',') AS lo, strpos(sent, ',') + 20 AS hi FROM sen WHERE contains(sent, ',')), b AS (SELECT doc_id, sent_no, strpos(sent, ' and ') AS lo, strpos(sent, ' and ') + 5 AS hi FROM sen WHERE contains(sent, ' and ')) SELECT a.doc_id, a.sent_no FROM a JOIN b ON a.doc_id = b.doc_id AND a.sent_no = b.sent_no AND a.lo < b.hi AND b.lo < a.hi")
def _(s, d):
    from .mining import sents

    x = sents(s, d)
    a = x.filter(F.col("sent").contains(",")).select("doc_id", "sent_no", F.instr("sent", ",").alias("lo")).withColumn("hi", F.col("lo") + 20)
    b = x.filter(F.col("sent").contains(" and ")).select("doc_id", "sent_no", F.instr("sent", " and ").alias("lo2")).withColumn("hi2", F.col("lo2") + 5)
    return a.join(b, ["doc_id", "sent_no"]).filter("lo < hi2 and lo2 < hi").select("doc_id", "sent_no")


@query("Q_dates", "SELECT date_trunc('month', o_orderdate)::TIMESTAMP AS month, count(*) AS orders, round(sum(o_totalprice), 2) AS total FROM orders GROUP BY 1")
def _(s, d):
    return table(s, d, "orders").groupBy(F.date_trunc("month", "o_orderdate").alias("month")).agg(F.count(F.lit(1)).alias("orders"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query("Q_sample_md5", "SELECT doc_id FROM documents WHERE ('0x' || substr(md5('sample|' || doc_id), 1, 8))::BIGINT % 100 < 10")
def _(s, d):
    return docs(s, d).filter(numbers.draw("sample", F.col("doc_id")) % 100 < 10).select("doc_id")


@query("Q_approx_distinct")
def _(s, d):
    return tokens(s, d).agg(F.approx_count_distinct("word").alias("words"))


@query("Q_percentile", "SELECT lang, quantile_disc(n_chars, 0.5) AS median, quantile_disc(n_chars, 0.9) AS p90 FROM documents GROUP BY lang")
def _(s, d):
    return docs(s, d).groupBy("lang").agg(F.percentile_approx("n_chars", [0.5, 0.9], 1_000_000).alias("p")).select("lang", F.col("p")[0].alias("median"), F.col("p")[1].alias("p90"))


@query("Q_strings", "SELECT p_partkey, upper(p_name) AS up, length(p_name) AS n, replace(p_name, ' ', '_') AS joined, reverse(p_name) AS back, strpos(p_name, ' ')::INT AS at, left(p_name, 3) AS head, lpad(p_brand, 12, '.') AS padded, translate(p_name, 'aeiou', '12345') AS swapped, levenshtein(split_part(p_name, ' ', 1), split_part(p_name, ' ', 2))::INT AS apart, concat_ws('-', p_brand, p_type) AS label, regexp_replace(p_brand, '[0-9]+', '#', 'g') AS masked FROM part")
def _(s, d):
    n = F.col("p_name")
    first, last = F.element_at(F.split(n, " "), 1), F.element_at(F.split(n, " "), 2)
    return table(s, d, "part").select(
        "p_partkey", F.upper(n).alias("up"), F.length(n).cast("long").alias("n"), F.replace(n, F.lit(" "), F.lit("_")).alias("joined"), F.reverse(n).alias("back"), F.instr(n, " ").alias("at"), F.substring(n, 1, 3).alias("head"), F.lpad("p_brand", 12, ".").alias("padded"),
        F.translate(n, "aeiou", "12345").alias("swapped"), F.levenshtein(first, last).alias("apart"), F.concat_ws("-", "p_brand", "p_type").alias("label"), F.regexp_replace("p_brand", "[0-9]+", "#").alias("masked"),
    )


@query("Q_math", "SELECT o_orderkey, round(ln(o_totalprice), 6) AS l, round(sqrt(o_totalprice), 6) AS r, round(pow(o_totalprice, 0.75), 4) AS p, round(1 / (1 + exp(-o_totalprice / 100000)), 6) AS f, floor(o_totalprice)::BIGINT AS whole, greatest(o_custkey, 100) AS g, o_orderkey % 7 AS m, round(log2(o_totalprice), 6) AS bits FROM orders")
def _(s, d):
    x = F.col("o_totalprice")
    return table(s, d, "orders").select("o_orderkey", F.round(F.log(x), 6).alias("l"), F.round(F.sqrt(x), 6).alias("r"), F.round(F.pow(x, F.lit(0.75)), 4).alias("p"), F.round(numbers.sigmoid(x / 100000), 6).alias("f"), F.floor(x).alias("whole"), F.greatest("o_custkey", F.lit(100).cast("long")).alias("g"), (F.col("o_orderkey") % 7).alias("m"), F.round(F.log2(x), 6).alias("bits"))


@query("Q_arrays", "SELECT vec_id, round(list_sum(embedding::DOUBLE[]), 6) AS total, round(list_max(embedding)::DOUBLE, 6) AS most, len(list_filter(embedding, lambda x: x > 0))::INT AS positive, round(embedding[1]::DOUBLE, 6) AS head, list_position(embedding, list_max(embedding))::BIGINT AS at, round(list_sum(embedding[1:8]::DOUBLE[]), 6) AS begun, len(list_distinct(list_transform(embedding, lambda x: x > 0)))::INT AS signs FROM embeddings")
def _(s, d):
    e = F.col("embedding")
    total = lambda a: F.aggregate(a, F.lit(0.0), lambda acc, x: acc + x.cast("double"))
    return table(s, d, "embeddings").select(
        "vec_id", F.round(total(e), 6).alias("total"), F.round(F.array_max(e).cast("double"), 6).alias("most"), F.size(F.filter(e, lambda x: x > 0)).alias("positive"), F.round(e[0].cast("double"), 6).alias("head"), F.array_position(e, F.array_max(e)).alias("at"),
        F.round(total(F.slice(e, 1, 8)), 6).alias("begun"), F.size(F.array_distinct(F.transform(e, lambda x: x > 0))).alias("signs"),
    )


_WORDS = f"w AS (SELECT doc_id, unnest({sql_words('text')}) AS word FROM documents)"


@query("Q_maps", "WITH c AS (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL) SELECT user_id, string_agg(event_type || '=' || n, ',' ORDER BY event_type) AS counts, max(n) AS most, count(*)::INT AS kinds FROM c GROUP BY user_id")
def _(s, d):
    n = table(s, d, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    m = n.groupBy("user_id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("event_type", "n")))).alias("m"))
    shown = F.transform(F.map_entries("m"), lambda e: F.concat(e["key"], F.lit("="), e["value"].cast("string")))
    return m.select("user_id", F.array_join(shown, ",").alias("counts"), F.array_max(F.map_values("m")).alias("most"), F.size(F.map_keys("m")).alias("kinds"))


@query("Q_json_props", "SELECT event_id, json_keys(props) AS names, len(json_keys(props))::INT AS n, json_valid(props) AS valid FROM events")
def _(s, d):
    keys = F.json_object_keys("props")
    return table(s, d, "events").select("event_id", keys.alias("names"), F.size(keys).alias("n"), F.get_json_object("props", "$").isNotNull().alias("valid"))


@query("Q_self_join", "SELECT a.p_partkey AS a, b.p_partkey AS b FROM part a JOIN part b ON a.p_name = b.p_name AND a.p_brand = b.p_brand AND a.p_partkey < b.p_partkey")
def _(s, d):
    p = table(s, d, "part").select("p_partkey", "p_name", "p_brand")
    a, b = p.withColumnRenamed("p_partkey", "a"), p.withColumnRenamed("p_partkey", "b")
    return a.join(b, ["p_name", "p_brand"]).filter("a < b").select("a", "b")


@query("Q_broadcast_join", "SELECT n_name, count(*) AS suppliers, round(sum(s_acctbal), 2) AS balance FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name")
def _(s, d):
    """A join with a table of a fixed number of rows, the nations."""
    return table(s, d, "supplier").join(F.broadcast(table(s, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("suppliers"), F.round(F.sum("s_acctbal"), 2).alias("balance"))


@query("Q_cross_knn", "WITH c AS (SELECT q.vec_id AS query, e.vec_id AS neighbour, list_cosine_similarity(q.embedding::DOUBLE[], e.embedding::DOUBLE[]) AS c FROM embeddings q, embeddings e WHERE q.vec_id % 50 = 0 AND q.vec_id <> e.vec_id) SELECT query, neighbour, round(c, 6) AS cosine FROM c QUALIFY row_number() OVER (PARTITION BY query ORDER BY c DESC, neighbour) <= 3")
def _(s, d):
    """A stated set of queries against all vectors, by blocks."""
    from ..operators import evaluate

    v = table(s, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("vec"))
    return evaluate.neighbours(v, v.filter("vec_id % 50 = 0").select("vec_id"), 3, "vec_id").select("query", "neighbour", F.round("cosine", 6).alias("cosine"))


@query("Q_range_join", "WITH b AS (SELECT i AS bucket, i * 50000.0 AS lo, (i + 1) * 50000.0 AS hi FROM (SELECT unnest(generate_series(0, 19)) AS i)) SELECT bucket, count(*) AS orders FROM orders JOIN b ON o_totalprice >= lo AND o_totalprice < hi GROUP BY bucket")
def _(s, d):
    """Ranges met bin by bin, as the draws of negatives are."""
    from ..operators import objective

    # Edges and prices as they are: divided by the span, an edge such as 150000 would move past the price that equals it.
    ranges = s.range(20).select(F.col("id").alias("word_id"), (F.col("id") * 50_000.0).alias("lo"), ((F.col("id") + 1) * 50_000.0).alias("hi"))
    asked = table(s, d, "orders").select(F.col("o_totalprice").cast("double").alias("u"))
    return objective.in_ranges(asked.filter("u >= 0 AND u < 1000000"), ranges, 20, 1_000_000.0).groupBy(F.col("word_id").alias("bucket")).agg(F.count(F.lit(1)).alias("orders"))


@query("Q_rank_windows", "SELECT o_orderkey, row_number() OVER w AS nth, rank() OVER w AS place, dense_rank() OVER w AS level, ntile(4) OVER w AS quarter, round(percent_rank() OVER w, 6) AS share FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def _(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    one = lambda c: c.over(w).cast("long")
    return table(s, d, "orders").select("o_orderkey", one(F.row_number()).alias("nth"), one(F.rank()).alias("place"), one(F.dense_rank()).alias("level"), one(F.ntile(4)).alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("share"))


@query("Q_frame_sum", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 8 PRECEDING AND CURRENT ROW), 6) AS recent, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS upto FROM events")
def _(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(s, d, "events").select("event_id", F.round(F.sum("value").over(w.rowsBetween(-8, 0)), 6).alias("recent"), F.count(F.lit(1)).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("upto"))


@query("Q_union", "SELECT c_nationkey AS nation, 'customer' AS kind FROM customer UNION ALL SELECT s_nationkey, 'supplier' FROM supplier")
def _(s, d):
    one = lambda t, c, k: table(s, d, t).select(F.col(c).alias("nation"), F.lit(k).alias("kind"))
    return one("customer", "c_nationkey", "customer").unionByName(one("supplier", "s_nationkey", "supplier"))


@query("Q_intersect", f"WITH {_WORDS} SELECT word FROM w INTERSECT SELECT unnest({sql_words('text')}) FROM benchmark")
def _(s, d):
    from ..functions import text

    words = lambda t: table(s, d, t).select(F.explode(text.words(F.col("text"))).alias("word"))
    return words("documents").intersect(words("benchmark"))


@query("Q_distinct", "SELECT DISTINCT lang, source FROM documents")
def _(s, d):
    return docs(s, d).select("lang", "source").distinct()


@query("Q_cube", "SELECT o_orderstatus, o_orderpriority, count(*) AS orders FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def _(s, d):
    return table(s, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("orders"))


@query("Q_asof_vocab", "WITH v AS (SELECT date_trunc('day', ts) AS made, count(*) AS n FROM events GROUP BY 1) SELECT e.event_id, v.n AS version FROM events e ASOF LEFT JOIN v ON e.ts - INTERVAL 1 DAY >= v.made")
def _(s, d):
    """Each event with the last daily version made a day before it or earlier."""
    from ..operators import asof

    e = table(s, d, "events").select("event_id", F.lit(1).alias("k"), F.expr("ts - INTERVAL 1 DAY").alias("at"))
    v = table(s, d, "events").groupBy(F.date_trunc("day", "ts").alias("made")).agg(F.count(F.lit(1)).alias("version")).withColumn("k", F.lit(1))
    return asof.as_of(e, v, "k", "at", "made", ["version"], 86_400).select("event_id", "version")


@query("IO_vectors_text", "SELECT vec_id::VARCHAR AS word, len(embedding)::INT AS dim, round(list_sum(embedding::DOUBLE[]), 4) AS total FROM embeddings")
def _(s, d):
    """Vectors written as lines of text and read again."""
    from .. import scratch
    from ..sources import tables

    path = scratch.new_path(s, "vectors-text")
    tables.write_vectors_text(table(s, d, "embeddings").select(F.col("vec_id").cast("string").alias("word"), F.col("embedding").alias("vec")), path)
    total = F.aggregate("vec", F.lit(0.0), lambda a, x: a + x.cast("double"))
    return tables.read_vectors_text(s, path).select("word", F.size("vec").alias("dim"), F.round(total, 4).alias("total"))


_SLIDE = f"WITH a AS (SELECT ts, len({sql_words('text')}) AS n FROM documents JOIN events ON doc_id = event_id), w AS (SELECT time_bucket(INTERVAL '6 hours', ts) - k * INTERVAL '6 hours' AS start, n FROM a, (SELECT unnest([0, 1, 2, 3]) AS k))"


@query("S1_tumbling_lists", f"WITH {RUNS} SELECT date_trunc('day', ts)::TIMESTAMP AS start, count(*) AS lists FROM runs JOIN events ON doc_id = event_id GROUP BY 1")
def _(s, d):
    return streams.replayed(streams.arriving(s, d), streams.list_counts, close=True)


@query("S2_sliding_tokens", f"{_SLIDE} SELECT start, sum(n)::BIGINT AS tokens FROM w GROUP BY start")
def _(s, d):
    return streams.replayed(streams.arriving(s, d), streams.token_counts, close=True)


@query("S3_sessions", "WITH o AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w <= INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), k AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) AS nth FROM o) SELECT user_id, min(ts) AS start, count(*) AS n FROM k GROUP BY user_id, nth")
def _(s, d):
    return streams.replayed(table(s, d, "events").select("user_id", "ts"), streams.sessions, close=True)


@query("S4_late", "WITH a AS (SELECT doc_id, ts FROM documents JOIN events ON doc_id = event_id), m AS (SELECT max(ts) - INTERVAL 1 HOUR AS passed FROM a WHERE doc_id % 10 <> 0), k AS (SELECT ts FROM a, m WHERE doc_id % 10 <> 0 OR date_trunc('day', ts) + INTERVAL 1 DAY > passed) SELECT date_trunc('day', ts)::TIMESTAMP AS start, count(*) AS n FROM k GROUP BY 1")
def _(s, d):
    """Every tenth document arrives after all others: those of days that the watermark has passed are dropped."""
    a = streams.arriving(s, d).select("doc_id", "ts")
    return streams.replayed([a.filter("doc_id % 10 <> 0"), a.filter("doc_id % 10 = 0")], streams.arrivals, close=True)


@query("S5_stateful_vocab", f"WITH {sql_vocab(5)} SELECT word FROM voc")
def _(s, d):
    return streams.replayed(docs(s, d).select("doc_id", "text"), streams.growing_vocabulary).select("word")


@query("S6_dedupe", "SELECT sha256(text) AS digest FROM documents JOIN events ON doc_id = event_id GROUP BY 1")
def _(s, d):
    return streams.replayed(streams.arriving(s, d), lambda x: streams.without_copies(x, "1000 days")).select(F.sha2("text", 256).alias("digest"))


@query("S7_stream_training")
def _(s, d):
    """The passages of the benchmark in three micro-batches, the model going on with each."""
    from . import learning

    items = table(s, d, "benchmark").select(F.col("item_id").alias("doc_id"), "text")
    parts = [items.filter(F.pmod(numbers.draw("part", F.col("doc_id")), F.lit(3)) == k) for k in range(3)]
    return learning.long_form(streams.trained(parts, dataclasses.replace(learning.SMALL, min_count=2, rounds_per_pass=1)).vectors(s))


@query("S8_static_join", f"WITH {sql_vocab(5)} SELECT doc_id, count(*) AS known FROM tok SEMI JOIN voc USING (word) GROUP BY doc_id")
def _(s, d):
    from .. import scratch

    v, _ = scratch.written(vocab(s, d, 5), "static-vocabulary")
    return streams.replayed(docs(s, d).select("doc_id", "text"), lambda x: streams.known_words(x, v)).groupBy("doc_id").agg(F.count(F.lit(1)).alias("known"))


@query("S8_interval_join", "SELECT o_orderkey AS k, o_orderdate AS ts, max(l_shipdate) AS other FROM orders JOIN lineitem ON o_orderkey = l_orderkey AND l_shipdate BETWEEN o_orderdate - INTERVAL 48 HOURS AND o_orderdate + INTERVAL 48 HOURS GROUP BY ALL")
def _(s, d):
    """Orders and lines as two streams: the last line shipped within two days of its order."""
    from .. import scratch

    path = scratch.new_path(s, "stream-lines")
    table(s, d, "lineitem").select(F.col("l_orderkey").alias("k"), F.col("l_shipdate").alias("ts")).write.parquet(path)
    lines = lambda: s.readStream.schema("k long, ts timestamp").parquet(path)
    orders = table(s, d, "orders").select(F.col("o_orderkey").alias("k"), F.col("o_orderdate").alias("ts"))
    return streams.replayed(orders, lambda x: streams.met_in_time(x, lines(), "k", "48 HOURS", "20000 days")).groupBy("k", "ts").agg(F.max("other").alias("other"))
