"""Queries: comparators, ablations and further measures; functions for SQL; the as-of join."""

from __future__ import annotations

import dataclasses

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import scratch
from ..functions import sql as sql_functions
from ..functions import text
from ..operators import asof, baselines, corpus, evaluate, objective, trainer
from ..sources.tables import table
from . import learning
from .mining import MARKED
from .mining import docs, vocab
from .registry import RUNS, query

# ---- measures -------------------------------------------------------------------------------------------------------


@query("E13_pearson", f"WITH {learning._COS} SELECT round(corr(gold, c), 6) AS r, count(*) AS covered FROM p")
def _(s, d):
    return evaluate.pearson(learning.judged_embeddings(s, d), "gold", "c").select(F.round("r", 6).alias("r"), "covered")


@query("E13_kendall", f"WITH {learning._COS}, q AS (SELECT gold AS a, round(c, 12) AS b FROM p), z AS (SELECT sum(sign(x.a - y.a) * sign(x.b - y.b)) AS s, sum((x.a <> y.a)::BIGINT) AS u, sum((x.b <> y.b)::BIGINT) AS v FROM q x, q y) SELECT round(s / sqrt(u::DOUBLE * v), 6) AS tau, (SELECT count(*) FROM q) AS covered FROM z")
def _(s, d):
    return evaluate.kendall(learning.judged_embeddings(s, d).withColumn("c", F.round("c", 12)), "gold", "c").select(F.round("tau", 6).alias("tau"), "covered")


@query("E13_bootstrap")
def _(s, d):
    return evaluate.bootstrap(learning.judged_embeddings(s, d), "gold", "c", "i", "j")


# ---- ablations ------------------------------------------------------------------------------------------------------

COUNTS = (1, 2, 5, 10, 20)


@query(
    "W12_negative_counts",
    f"WITH {learning.NEG.replace(f'generate_series(1, {learning.K})', f'generate_series(1, {max(COUNTS)})').replace('1 AS label FROM pr', '1 AS label, 0 AS j FROM pr').replace('0 AS label FROM pr', '0 AS label, j FROM pr')}"
    f", dt AS (SELECT ins.*, list_inner_product(a.vec, b.vec) AS x FROM ins JOIN e a ON a.word_id = wt JOIN e b ON b.word_id = wr), ks AS (SELECT unnest([{', '.join(map(str, COUNTS))}]) AS k) SELECT k::INT AS k, round(sum(-label * ln(1 / (1 + exp(-x))) - (1 - label) * ln(1 - 1 / (1 + exp(-x)))) / count(DISTINCT inst_id), 6) AS loss_per_pair FROM dt JOIN ks ON j <= k GROUP BY k",
)
def _(s, d):
    """The loss of a pair with k negatives, over all vectors."""
    out, size = None, learning.fixed_size(s, d)
    for k in COUNTS:
        lost = objective.pair_loss(objective.negatives(learning.fixed_pairs(s, d), size, k), learning.fixed_vectors(s, d))
        row = lost.agg(F.round(F.sum("loss") / F.count_distinct("inst_id"), 6).alias("loss_per_pair")).select(F.lit(k).alias("k"), "loss_per_pair")
        out = row if out is None else out.unionByName(row)
    return out


@query("W9_stop_rules")
def _(s, d):
    """until, gold_set, rho: rank correlation with each stop rule, all else equal."""
    x = learning.Experiment(s, d)
    golds = {b: scratch.written(learning.language_gold(s, d, b), "gold")[0] for b in ("rare", "middle", "frequent")}
    out = None
    for rule, iters in (("cbow_done", 1), ("fixed_iters", 5)):
        one = evaluate.alpha_sweep(lambda a, r=rule, i=iters: x.fit("list_in_out", a, until=r, pair_iters=i).vectors(), (0.02,), golds, rule)
        out = one if out is None else out.unionByName(one)
    return out.withColumnRenamed("source", "until")


# ---- comparators ----------------------------------------------------------------------------------------------------


def part_words(s, d) -> DataFrame:
    p = table(s, d, "part")
    return p.select(F.col("p_partkey").alias("doc_id"), F.concat_ws(" ", "p_name", "p_type", "p_brand").alias("text"))


def part_triples(s, d) -> DataFrame:
    """word, rel, ctx: a part's noun with its adjective, each word of its type and its brand."""
    p = table(s, d, "part").select(F.split(F.lower("p_name"), " ").alias("n"), text.words(F.col("p_type")).alias("t"), text.words(F.col("p_brand")).alias("b"))
    noun = F.element_at("n", -1)
    one = lambda rel, words: F.transform(words, lambda w: F.struct(noun.alias("word"), F.lit(rel).alias("rel"), w.alias("ctx")))
    return p.select(F.inline(F.concat(one("adjective", F.slice("n", 1, 1)), one("type", F.col("t")), one("brand", F.col("b")))))


PARTS = dataclasses.replace(learning.SMALL, min_count=1, dim=8)
query("B8_typed_contexts")(lambda s, d: learning.long_form(baselines.typed_context_vectors(part_triples(s, d), PARTS)))
query("B9_graph_joint")(lambda s, d: learning.long_form(baselines.graph_joint(part_words(s, d), part_triples(s, d), PARTS)))
query("B10_pairwise_ranking")(lambda s, d: learning.long_form(trainer.fit_joint(docs(s, d), {}, dataclasses.replace(learning.SMALL, arch="ranking")).vectors()))


@query("B10_ranking_loss", f"WITH {learning.NEG}, dt AS (SELECT ins.*, list_inner_product(a.vec, b.vec) AS x FROM ins JOIN e a ON a.word_id = wt JOIN e b ON b.word_id = wr), tr AS (SELECT inst_id, x AS t FROM dt WHERE label = 1) SELECT inst_id, round(sum(greatest(1 - t + x, 0)), 6) AS loss FROM dt JOIN tr USING (inst_id) WHERE label = 0 GROUP BY inst_id")
def _(s, d):
    return objective.ranking_loss(learning.instances(s, d), learning.fixed_vectors(s, d)).select("inst_id", F.round("loss", 6).alias("loss"))


@query("B4_class_tree")
def _(s, d):
    v, _ = scratch.written(vocab(s, d, 5), "tree-vocabulary")
    return baselines.class_tree(corpus.encoded(docs(s, d), v), v)


@query("J17_warm_start")
def _(s, d):
    """Vectors trained on the benchmark passages, from those of all documents."""
    first = trainer.fit_cbow(docs(s, d), learning.SMALL)
    more = table(s, d, "benchmark").select(F.col("item_id").alias("doc_id"), "text")
    return learning.long_form(trainer.fit_joint(more, {}, dataclasses.replace(learning.SMALL, min_count=2), start=first.both()).vectors())


# ---- functions for SQL and the as-of join -----------------------------------------------------------------------------


@query("U1_sql_functions", f"WITH {learning.EMB} SELECT wt, wr, round(list_inner_product(a.vec, b.vec), 6) AS dot, round(list_cosine_similarity(a.vec, b.vec), 6) AS cosine, round(1 / (1 + exp(-list_inner_product(a.vec, b.vec))), 6) AS f FROM pr JOIN e a ON a.word_id = wt JOIN e b ON b.word_id = wr")
def _(s, d):
    sql_functions.register(s, pc_vectors=learning.fixed_vectors(s, d), pc_pairs=learning.fixed_pairs(s, d))
    return s.sql("SELECT wt, wr, round(pc_dot(a.vec, b.vec), 6) AS dot, round(pc_cosine(a.vec, b.vec), 6) AS cosine, round(pc_sigmoid(pc_dot(a.vec, b.vec)), 6) AS f FROM pc_pairs JOIN pc_vectors a ON a.word_id = wt JOIN pc_vectors b ON b.word_id = wr")


@learning.of_text("U6_sql_windows", f"WITH {learning.WIN(2)} SELECT item_id AS doc_id, pos::INT AS pos, string_agg(ctx::VARCHAR, ' ' ORDER BY beside) AS ctx FROM win GROUP BY ALL")
def _(s, d, of):
    sql_functions.register(s, pc_text=of(s, d)[0])
    return s.sql("SELECT doc_id, pos, array_join(cast(w AS ARRAY<STRING>), ' ') AS ctx FROM (SELECT doc_id, pc_windows(ids, 2) AS all FROM pc_text) LATERAL VIEW posexplode(all) AS pos, w WHERE size(w) > 0")


@query("U4_sql_lists", f"WITH {RUNS} SELECT doc_id, (row_number() OVER (PARTITION BY doc_id ORDER BY sent_no, run) - 1)::INT AS run, array_to_string(entries, '; ') AS entries FROM runs")
def _(s, d):
    sql_functions.register(s, pc_documents=docs(s, d))
    return s.sql("SELECT doc_id, run, array_join(entries, '; ') AS entries FROM pc_documents, LATERAL pc_lists(text)")


@query("U5_udtf_entries", "SELECT p_partkey, lower(p_name) AS headword, 0 AS def_no, p_type || ' ' || p_brand AS gloss FROM part UNION ALL SELECT p_partkey, lower(p_name), 1, p_brand FROM part")
def _(s, d):
    sql_functions.register(s, pc_part=table(s, d, "part").select("p_partkey", F.expr(MARKED).alias("entry")))
    return s.sql("SELECT p_partkey, headword, def_no, gloss FROM pc_part, LATERAL pc_entries(entry)")


@query("U2_vector_sum", "SELECT label, (k - 1)::BIGINT AS dim, round(sum(embedding[k]::DOUBLE), 6) AS x, count(*) AS n FROM embeddings, (SELECT unnest(generate_series(1, 64)) AS k) GROUP BY ALL")
def _(s, d):
    v = sql_functions.vector_sums(table(s, d, "embeddings").select("label", "embedding"), "label", "embedding")
    return v.select("label", "n", F.posexplode("vec").alias("dim", "x")).select("label", F.col("dim").cast("long").alias("dim"), F.round("x", 6).alias("x"), "n")


@query("U3_spearman", "WITH r AS (SELECT rank() OVER (ORDER BY o_totalprice) + (count(*) OVER (PARTITION BY o_totalprice) - 1) / 2.0 AS a, rank() OVER (ORDER BY o_custkey) + (count(*) OVER (PARTITION BY o_custkey) - 1) / 2.0 AS b FROM orders) SELECT round(corr(a, b), 6) AS rho, count(*) AS covered FROM r")
def _(s, d):
    sql_functions.register(s, pc_orders=table(s, d, "orders"))
    return sql_functions.spearman_of(s, "pc_orders", "o_totalprice", "o_custkey").select(F.round("rho", 6).alias("rho"), "covered")


@query("Q_as_of", "WITH r AS (SELECT o_custkey AS user_id, o_orderdate, max(o_orderkey) AS o_orderkey FROM orders GROUP BY ALL) SELECT e.event_id, r.o_orderkey FROM events e ASOF LEFT JOIN r ON e.user_id = r.user_id AND e.ts >= r.o_orderdate")
def _(s, d):
    e = table(s, d, "events").select("event_id", "user_id", "ts")
    o = table(s, d, "orders").select(F.col("o_custkey").alias("user_id"), "o_orderdate", "o_orderkey")
    return asof.as_of(e, o, "user_id", "ts", "o_orderdate", ["o_orderkey"], 30 * 86_400).select("event_id", "o_orderkey")
