"""Queries: contexts, objectives, training steps, training, baselines, measures and workloads."""

from __future__ import annotations

import dataclasses
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import scratch
from ..functions import numbers, text
from ..operators import baselines, contexts, corpus, entries, evaluate, lists, neural, objective, pairs, trainer
from ..sources.tables import table
from .mining import docs, sents, vocab
from .registry import query, sql_draw, sql_vocab, sql_words

# ---- contexts: over `documents` (words of 5 occurrences or more) under names that end in _documents, without SQL, which is
# too slow there; and over the small table `benchmark` (words of 2 or more) as the fixture that SQL checks -------------------------------------

BENCH = f"""tok AS (SELECT item_id, i, w[i] AS word FROM (SELECT item_id, w, unnest(generate_series(1, len(w))) AS i FROM (SELECT item_id, {sql_words('text')} AS w FROM benchmark))
), cnt AS (SELECT word, count(*) AS n FROM tok GROUP BY word
), voc AS (SELECT word, row_number() OVER (ORDER BY n DESC, word) - 1 AS word_id, n FROM cnt WHERE n >= 2
), enc AS (SELECT item_id, row_number() OVER (PARTITION BY item_id ORDER BY i) - 1 AS pos, word_id FROM tok JOIN voc USING (word))"""
WIN = lambda c: f"{BENCH}, win AS (SELECT a.item_id, a.pos, a.word_id AS target, b.pos AS beside, b.word_id AS ctx FROM enc a JOIN enc b ON a.item_id = b.item_id AND b.pos <> a.pos AND b.pos BETWEEN a.pos - {c} AND a.pos + {c})"


def bench_vocab(s: SparkSession, d: str) -> DataFrame:
    return scratch.written(corpus.vocabulary(table(s, d, "benchmark"), 2), "bench-vocabulary")[0]


def text_vocab(s: SparkSession, d: str) -> DataFrame:
    return scratch.written(vocab(s, d), "text-vocabulary")[0]


def bench(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """Encoded items and their vocabulary."""
    v = bench_vocab(s, d)
    return corpus.encoded(table(s, d, "benchmark"), v, "item_id"), v


def whole_text(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """Encoded documents and their vocabulary."""
    v = text_vocab(s, d)
    return corpus.encoded(docs(s, d), v), v


def vocab_of(s: SparkSession, d: str, of) -> DataFrame:
    """The vocabulary alone, which is not sent to the tasks as it is to encode a text."""
    return (bench_vocab if of is bench else text_vocab)(s, d)


def of_text(name: str, sql: str | None = None):
    """Registers a query of a text: ``name`` over the fixture and, over all documents, ``name`` with _documents."""

    def put(f):
        query(name, sql)(lambda s, d: f(s, d, bench))
        query(f"{name}_documents")(lambda s, d: f(s, d, whole_text))
        return f

    return put


@of_text("G1_windows", f"WITH {WIN(8)} SELECT item_id AS doc_id, pos::INT AS pos, target, string_agg(ctx::VARCHAR, ' ' ORDER BY beside) AS ctx FROM win GROUP BY ALL")
def _(s, d, of):
    return contexts.cbow_windows(of(s, d)[0]).select("doc_id", "pos", "target", F.array_join(F.col("ctx").cast("array<string>"), " ").alias("ctx"))


@of_text("G2_skipgrams", f"WITH {WIN(8)} SELECT item_id AS doc_id, pos::INT AS pos, target, ctx FROM win")
def _(s, d, of):
    return contexts.skipgram_pairs(of(s, d)[0])


@of_text("G4_cooccurrence", f"WITH {WIN(4)} SELECT target AS a, ctx AS b, count(*) AS n FROM win GROUP BY ALL")
def _(s, d, of):
    return contexts.cooccurrence(of(s, d)[0], 4)


@of_text("G5_ppmi", f"WITH {WIN(4)}, c AS (SELECT target AS a, ctx AS b, count(*) AS n FROM win GROUP BY ALL), v AS (SELECT a, b, log2(n * (sum(n) OVER ())::DOUBLE / ((sum(n) OVER (PARTITION BY a))::DOUBLE * sum(n) OVER (PARTITION BY b))) AS p FROM c) SELECT a, b, round(p, 6) AS ppmi FROM v WHERE p > 0.0000001")
def _(s, d, of):
    return contexts.ppmi(contexts.cooccurrence(of(s, d)[0], 4)).filter("ppmi > 0.0000001").select("a", "b", F.round("ppmi", 6).alias("ppmi"))


@of_text("G6_ngram", f"WITH {BENCH}, g AS (SELECT word_id AS h, lead(word_id) OVER (PARTITION BY item_id ORDER BY pos) AS w FROM enc), c AS (SELECT h, w, count(*) AS n FROM g WHERE w IS NOT NULL GROUP BY ALL) SELECT h AS history, w AS word, round(n / sum(n) OVER (PARTITION BY h), 6) AS p FROM c")
def _(s, d, of):
    return contexts.ngram_model(of(s, d)[0]).select(F.col("history")[0].alias("history"), "word", F.round("p", 6).alias("p"))


# ---- objectives, on fixed vectors: the table `embeddings`; pairs (i, i+1), the last with the first -------------------------------------------

K = 10
EMB = f"e AS (SELECT vec_id AS word_id, embedding::DOUBLE[] AS vec FROM embeddings), sz AS (SELECT count(*) AS size FROM e), pr AS (SELECT word_id AS inst_id, word_id AS wt, (word_id + 1) % size AS wr FROM e, sz)"
NEG = f"{EMB}, ins AS (SELECT inst_id, wt, wr, 1 AS label FROM pr UNION ALL SELECT inst_id, wt, {sql_draw("'42|' || inst_id || '|' || j")} % size AS wr, 0 AS label FROM pr, sz, (SELECT unnest(generate_series(1, {K})) AS j))"
DOT = f"{NEG}, dt AS (SELECT ins.*, a.vec AS vt, b.vec AS vr, list_inner_product(a.vec, b.vec) AS x FROM ins JOIN e a ON a.word_id = wt JOIN e b ON b.word_id = wr)"


def fixed_vectors(s, d) -> DataFrame:
    return table(s, d, "embeddings").select(F.col("vec_id").alias("word_id"), F.col("embedding").cast("array<double>").alias("vec"))


def fixed_size(s, d) -> int:
    return table(s, d, "embeddings").count()


def fixed_pairs(s, d) -> DataFrame:
    return fixed_vectors(s, d).select(F.col("word_id").alias("inst_id"), F.col("word_id").alias("wt"), ((F.col("word_id") + 1) % fixed_size(s, d)).alias("wr"))


def instances(s, d) -> DataFrame:
    return objective.negatives(fixed_pairs(s, d), fixed_size(s, d), K)


_Z = f"{EMB}, z AS (SELECT a.word_id AS wt, ln(sum(exp(list_inner_product(a.vec, b.vec)))) AS z FROM e a, e b GROUP BY 1), sm AS (SELECT wt, wr, list_inner_product(a.vec, b.vec) - z AS log_p FROM pr JOIN z USING (wt) JOIN e a ON a.word_id = wt JOIN e b ON b.word_id = wr)"


@query("O1_log_likelihood", f"WITH {_Z} SELECT round(sum(log_p) / (SELECT size FROM sz), 6) AS log_likelihood FROM sm")
def _(s, d):
    return objective.log_likelihood(fixed_pairs(s, d).drop("inst_id"), fixed_vectors(s, d)).select(F.round("log_likelihood", 6).alias("log_likelihood"))


@query("O2_softmax", f"WITH {_Z} SELECT wt, wr, round(log_p, 6) AS log_p FROM sm")
def _(s, d):
    return objective.softmax(fixed_pairs(s, d).drop("inst_id"), fixed_vectors(s, d)).select("wt", "wr", F.round("log_p", 6).alias("log_p"))


@query("O3_negatives_uniform", f"WITH {NEG} SELECT inst_id, wt, wr, label FROM ins WHERE label = 0")
def _(s, d):
    return instances(s, d).filter("label = 0")


_RANGES = f"{BENCH}, pw AS (SELECT word_id, pow(n, 0.75) AS w FROM voc), rg AS (SELECT word_id, (sum(w) OVER (ORDER BY word_id) - w) / sum(w) OVER () AS lo, sum(w) OVER (ORDER BY word_id) / sum(w) OVER () AS hi FROM pw)"


@of_text("O3_negatives_powered", f"WITH {_RANGES}, q AS (SELECT i AS inst_id, i AS wt, j::INT AS j, {sql_draw("'42|' || i || '|' || j")} / 4294967296.0 AS u FROM (SELECT unnest(generate_series(0, 199)) AS i), (SELECT unnest(generate_series(1, 10)) AS j)) SELECT inst_id, j, wt, word_id AS wr FROM q JOIN rg ON u >= lo AND u < hi")
def _(s, d, of):
    """Of 200 fixed instances over the fixture; of each word over all documents."""
    v = vocab_of(s, d, of)
    asked = s.range(200) if of is bench else v.select(F.col("word_id").alias("id"))
    return objective.powered_negatives(asked.select(F.col("id").alias("inst_id"), F.col("id").alias("wt")), objective.noise_ranges(v))


@query("O4_labels", f"WITH {NEG} SELECT label, count(*) AS n FROM ins GROUP BY label")
def _(s, d):
    return instances(s, d).groupBy("label").agg(F.count(F.lit(1)).alias("n"))


@query("O6_loss", f"WITH {DOT} SELECT inst_id, wt, wr, label, round(-label * ln(1 / (1 + exp(-x))) - (1 - label) * ln(1 - 1 / (1 + exp(-x))), 6) AS loss FROM dt")
def _(s, d):
    return objective.pair_loss(instances(s, d), fixed_vectors(s, d)).select("inst_id", "wt", "wr", "label", F.round("loss", 6).alias("loss"))


_GRAD = f"{DOT}, er AS (SELECT *, 1 / (1 + exp(-x)) - label AS e FROM dt), en AS (SELECT wt AS word_id, e, vr AS v FROM er UNION ALL SELECT wr, e, vt FROM er), gr AS (SELECT word_id, k - 1 AS dim, sum(e * v[k]) AS g FROM en, (SELECT unnest(generate_series(1, 64)) AS k) GROUP BY ALL)"


@query("O7_gradients", f"WITH {_GRAD} SELECT word_id, dim::INT AS dim, round(g, 6) AS g FROM gr")
def _(s, d):
    return objective.pair_gradients(instances(s, d), fixed_vectors(s, d)).select("word_id", "dim", F.round("g", 6).alias("g"))


@query("O11_nce", f"WITH {DOT}, y AS (SELECT *, x - ln({K} / size::DOUBLE) AS y FROM dt, sz) SELECT inst_id, wt, wr, label, round(-label * ln(1 / (1 + exp(-y))) - (1 - label) * ln(1 - 1 / (1 + exp(-y))), 6) AS loss FROM y")
def _(s, d):
    return objective.nce_loss(instances(s, d), fixed_vectors(s, d), K, fixed_size(s, d)).select("inst_id", "wt", "wr", "label", F.round("loss", 6).alias("loss"))


@of_text("E10_dot_count", f"WITH {BENCH} SELECT (SELECT count(*) FROM enc) * 11 AS sampled, (SELECT count(*) FROM enc) * (SELECT count(*) FROM voc) AS softmax")
def _(s, d, of):
    e, v = of(s, d)
    n = e.agg(F.sum(F.size("ids")).cast("long").alias("t"))
    return n.join(F.broadcast(v.agg(F.count(F.lit(1)).alias("v")))).select((F.col("t") * (K + 1)).alias("sampled"), (F.col("t") * F.col("v")).alias("softmax"))


@query("J12_pair_step", f"WITH {_GRAD} SELECT e.word_id, k - 1 AS dim, round(vec[k] - 0.05 * coalesce(g, 0), 6) AS x FROM e CROSS JOIN (SELECT unnest(generate_series(1, 64)) AS k) LEFT JOIN gr ON gr.word_id = e.word_id AND gr.dim = k - 1")
def _(s, d):
    return objective.pair_step(instances(s, d), fixed_vectors(s, d), 0.05).select("word_id", F.posexplode("vec").alias("dim", "x")).select("word_id", F.col("dim").cast("long").alias("dim"), F.round("x", 6).alias("x"))


# ---- full-batch steps of the window objective on `benchmark`, d = 4, window 2, 3 negatives ---------------------------

DIM, NEGS = 4, 3


def _init(prefix: str) -> str:
    return f"({sql_draw(f"'{prefix}' || word_id || '|' || (k - 1)")} / 4294967296.0 - 0.5) / {DIM}"


def _sql_step(w: str, o: str, n: int) -> str:
    """CTEs hN, xN, ... and the vectors wN, oN after one step from w and o."""
    return f"""
 h{n} AS (SELECT item_id, pos, k, avg(x) AS h, count(*) AS c FROM win JOIN {w} ON word_id = ctx GROUP BY ALL),
 x{n} AS (SELECT lab.item_id, lab.pos, slot, wr, label, sum(h * x) AS s FROM lab JOIN h{n} h USING (item_id, pos) JOIN {o} o ON o.word_id = wr AND o.k = h.k GROUP BY ALL),
 e{n} AS (SELECT *, 1 / (1 + exp(-s)) - label AS e FROM x{n}),
 go{n} AS (SELECT wr AS word_id, k, sum(e * h) AS g FROM e{n} JOIN h{n} USING (item_id, pos) GROUP BY ALL),
 gh{n} AS (SELECT e.item_id, e.pos, o.k, sum(e * x) AS g FROM e{n} e JOIN {o} o ON o.word_id = wr GROUP BY ALL),
 gi{n} AS (SELECT ctx AS word_id, g.k, sum(g / c) AS g FROM win JOIN gh{n} g USING (item_id, pos) JOIN h{n} h ON h.item_id = win.item_id AND h.pos = win.pos AND h.k = g.k GROUP BY ALL),
 w{n} AS (SELECT a.word_id, a.k, x - 0.05 * coalesce(g, 0) AS x FROM {w} a LEFT JOIN gi{n} g ON g.word_id = a.word_id AND g.k = a.k),
 o{n} AS (SELECT a.word_id, a.k, x - 0.05 * coalesce(g, 0) AS x FROM {o} a LEFT JOIN go{n} g ON g.word_id = a.word_id AND g.k = a.k)"""


_LAB = f"""{WIN(2)}, dm AS (SELECT unnest(generate_series(1, {DIM})) AS k),
 w0 AS (SELECT word_id, k, {_init('a')} AS x FROM voc, dm), o0 AS (SELECT word_id, k, {_init('b')} AS x FROM voc, dm),
 tg AS (SELECT DISTINCT item_id, pos, target FROM win),
 lab AS (SELECT item_id, pos, 0 AS slot, target AS wr, 1 AS label FROM tg UNION ALL SELECT item_id, pos, j, {sql_draw("'n|' || item_id || '|' || pos || '|' || j")} % (SELECT count(*) FROM voc), 0 FROM tg, (SELECT unnest(generate_series(1, {NEGS})) AS j))"""


def _start(s, d, of):
    enc, v = of(s, d)
    size = v.count()
    inst = F.struct(F.col("doc_id"), F.col("pos"))
    other = F.transform(F.sequence(F.lit(1), F.lit(NEGS)), lambda j: F.struct(j.alias("slot"), (numbers.draw("n", F.col("doc_id"), F.col("pos"), j) % size).alias("wr"), F.lit(0).alias("label")))
    own = F.array(F.struct(F.lit(0).alias("slot"), F.col("target").alias("wr"), F.lit(1).alias("label")))
    win = contexts.cbow_windows(enc, 2).select(inst.alias("inst_id"), "ctx", F.concat(own, other).alias("asked"))
    vec = lambda p: v.select("word_id", numbers.initial(F.col("word_id"), DIM, p).alias("vec"))
    return win, vec("a"), vec("b")


def _stepped(s, d, n: int, of) -> DataFrame:
    win, w, o = _start(s, d, of)
    for _ in range(n):
        w, o = (scratch.written(x, "step")[0] for x in objective.cbow_step(win, w, o, 0.05))
    return w.select("word_id", F.posexplode("vec").alias("dim", "x")).select("word_id", F.col("dim").cast("long").alias("dim"), F.round("x", 6).alias("x"))


_OUT = lambda n: f"SELECT word_id, k - 1 AS dim, round(x, 6) AS x FROM w{n}"
of_text("J12_cbow_step1", f"WITH {_LAB},{_sql_step('w0', 'o0', 1)} {_OUT(1)}")(lambda s, d, of: _stepped(s, d, 1, of))
of_text("J12_cbow_step2", f"WITH {_LAB},{_sql_step('w0', 'o0', 1)},{_sql_step('w1', 'o1', 2)} {_OUT(2)}")(lambda s, d, of: _stepped(s, d, 2, of))


@of_text("G3_context_mean", f"WITH {_LAB} SELECT item_id AS doc_id, pos::INT AS pos, k - 1 AS dim, round(avg(x), 6) AS h FROM win JOIN w0 ON word_id = ctx GROUP BY ALL")
def _(s, d, of):
    win, w, _ = _start(s, d, of)
    return objective.context_mean(win, w).select("inst_id.doc_id", "inst_id.pos", F.col("dim").cast("long").alias("dim"), F.round("h", 6).alias("h"))


@of_text("O9_cbow_loss", f"WITH {_LAB},{_sql_step('w0', 'o0', 1)} SELECT round(avg(greatest(s, 0) - s * label + ln(1 + exp(-abs(s)))), 6) AS mean_loss, count(*) AS instances FROM x1")
def _(s, d, of):
    win, w, o = _start(s, d, of)
    return objective.window_loss(win, w, o).select(F.round("mean_loss", 6).alias("mean_loss"), "instances")


#: Pairs of the fixture: each word with the next one, the last with the first; their dots under w0.
_PAIRS0 = f"""{_LAB}, sz AS (SELECT count(*) AS size FROM voc),
 pin AS (SELECT word_id AS inst_id, word_id AS wt, (word_id + 1) % size AS wr, 1 AS label, 0 AS j FROM voc, sz UNION ALL SELECT word_id, word_id, {sql_draw("'42|' || word_id || '|' || j")} % size, 0, j FROM voc, sz, (SELECT unnest(generate_series(1, {K})) AS j)),
 pdt AS (SELECT inst_id, j, wt, wr, label, sum(a.x * b.x) AS s FROM pin JOIN w0 a ON a.word_id = wt JOIN w0 b ON b.word_id = wr AND b.k = a.k GROUP BY ALL)"""


def _fixture_pairs(s, d, of) -> DataFrame:
    v = vocab_of(s, d, of)
    size = v.count()
    return objective.negatives(v.select(F.col("word_id").alias("inst_id"), F.col("word_id").alias("wt"), ((F.col("word_id") + 1) % size).alias("wr")), size, K)


@of_text("O10_joint_objective", f"WITH {_PAIRS0},{_sql_step('w0', 'o0', 1)}, t AS (SELECT 'text' AS term, avg(greatest(s, 0) - s * label + ln(1 + exp(-abs(s)))) AS l, count(*) AS n FROM x1 UNION ALL SELECT 'pairs', avg(greatest(s, 0) - s * label + ln(1 + exp(-abs(s)))), count(*) FROM pdt) SELECT term, round(l, 6) AS mean_loss, n::BIGINT AS instances FROM t UNION ALL SELECT 'joint', round(sum(l), 6), sum(n)::BIGINT FROM t")
def _(s, d, of):
    """What the joint model brings down: the sum of the terms, each weighed by its rate alone, in the steps."""
    win, w, o = _start(s, d, of)
    return objective.joint_objective(win, {"pairs": _fixture_pairs(s, d, of)}, w, o).select("term", F.round("mean_loss", 6).alias("mean_loss"), "instances")


_BOTH = f"""{_PAIRS0},{_sql_step('w0', 'o0', 1)},
 per AS (SELECT *, 1 / (1 + exp(-s)) - label AS e FROM pdt),
 pen AS (SELECT wt AS word_id, k, e * x AS g FROM per JOIN w0 ON word_id = wr UNION ALL SELECT wr, k, e * x FROM per JOIN w0 ON word_id = wt),
 pgr AS (SELECT word_id, k, sum(g) AS g FROM pen GROUP BY ALL)"""


@of_text("J12_joint_step", f"WITH {_BOTH} SELECT w1.word_id, w1.k - 1 AS dim, round(w1.x - 0.02 * coalesce(g, 0), 6) AS x FROM w1 LEFT JOIN pgr ON pgr.word_id = w1.word_id AND pgr.k = w1.k")
def _(s, d, of):
    """A full-batch step of both objectives from the same vectors, the pairs at a rate of their own."""
    win, w, o = _start(s, d, of)
    new, _ = objective.joint_step(win, {"pairs": (_fixture_pairs(s, d, of), 0.02)}, w, o, 0.05)
    return new.select("word_id", F.posexplode("vec").alias("dim", "x")).select("word_id", F.col("dim").cast("long").alias("dim"), F.round("x", 6).alias("x"))


@query("O12_in_out_loss", f"WITH {NEG}, dt AS (SELECT ins.*, list_inner_product(a.vec, list_reverse(b.vec)) AS x FROM ins JOIN e a ON a.word_id = wt JOIN e b ON b.word_id = wr) SELECT inst_id, wt, wr, label, round(greatest(x, 0) - x * label + ln(1 + exp(-abs(x))), 6) AS loss FROM dt")
def _(s, d):
    """The pair loss between an input and an output vector; the outputs are the vectors read backwards."""
    v = fixed_vectors(s, d)
    return objective.pair_loss(instances(s, d), v, v.withColumn("vec", F.reverse("vec"))).select("inst_id", "wt", "wr", "label", F.round("loss", 6).alias("loss"))


# ---- measures -------------------------------------------------------------------------------------------------------

#: Each vector with eight others drawn by md5, each pair once.
_COS = f"""dr AS (
  SELECT DISTINCT least(vec_id, o) AS i, greatest(vec_id, o) AS j
  FROM (SELECT vec_id, {sql_draw("'judged|' || vec_id || '|' || k")} % (SELECT count(*) FROM embeddings) AS o FROM embeddings, (SELECT unnest(generate_series(1, 8)) AS k)) WHERE o <> vec_id
), p AS (SELECT i, j, a.label AS li, b.label AS lj, (a.label = b.label)::INT::DOUBLE AS gold, list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) AS c FROM dr JOIN embeddings a ON a.vec_id = i JOIN embeddings b ON b.vec_id = j)"""


def judged_embeddings(s, d) -> DataFrame:
    e = table(s, d, "embeddings").select("vec_id", "label", F.col("embedding").cast("array<double>").alias("v"))
    other = F.explode(F.transform(F.sequence(F.lit(1), F.lit(8)), lambda k: numbers.draw("judged", F.col("vec_id"), k) % fixed_size(s, d)))
    met = e.select("vec_id", other.alias("o")).filter("o <> vec_id").select(F.least("vec_id", "o").alias("i"), F.greatest("vec_id", "o").alias("j")).distinct()
    a, b = e.toDF("i", "li", "vi"), e.toDF("j", "lj", "vj")
    return met.join(a, "i").join(b, "j").select("i", "j", "li", "lj", (F.col("li") == F.col("lj")).cast("double").alias("gold"), numbers.cosine(F.col("vi"), F.col("vj")).alias("c"))


@query("E1_cosine", f"WITH {_COS} SELECT i, j, round(c, 6) AS cosine FROM p")
def _(s, d):
    return judged_embeddings(s, d).select("i", "j", F.round("c", 6).alias("cosine"))


_RANK = lambda x: f"(rank() OVER (ORDER BY {x}) + (count(*) OVER (PARTITION BY {x}) - 1) / 2.0)"


@query("E2_spearman", f"WITH {_COS}, r AS (SELECT {_RANK('gold')} AS a, {_RANK('round(c, 12)')} AS b FROM p) SELECT round(corr(a, b), 6) AS rho, count(*) AS covered FROM r")
def _(s, d):
    return evaluate.spearman(judged_embeddings(s, d).withColumn("c", F.round("c", 12)), "gold", "c").select(F.round("rho", 6).alias("rho"), "covered")


@query("E3_evaluate", f"WITH {_COS}, q AS (SELECT * FROM p WHERE li < 5 AND lj < 5), r AS (SELECT {_RANK('gold')} AS a, {_RANK('round(c, 12)')} AS b FROM q) SELECT round(corr(a, b), 6) AS rho, count(*) AS covered FROM r")
def _(s, d):
    """The words known are those of the labels below 5; pairs with another word are skipped."""
    v = table(s, d, "embeddings").filter("label < 5").select(F.col("vec_id").cast("string").alias("word"), F.col("embedding").alias("vec"))
    gold = judged_embeddings(s, d).select(F.col("i").cast("string").alias("w1"), F.col("j").cast("string").alias("w2"), "gold")
    return evaluate.spearman(evaluate.judged(v, gold).withColumn("cosine", F.round("cosine", 12)), "gold", "cosine").select(F.round("rho", 6).alias("rho"), "covered")


@query("E12_pair_agreement", f"WITH {EMB} SELECT round(avg(list_cosine_similarity(a.vec, b.vec)), 6) AS mean_cosine, count(*) AS pairs FROM pr JOIN e a ON a.word_id = wt JOIN e b ON b.word_id = wr")
def _(s, d):
    return evaluate.pair_agreement(fixed_pairs(s, d), fixed_vectors(s, d)).select(F.round("mean_cosine", 6).alias("mean_cosine"), "pairs")


_KNN = "m AS (SELECT q.vec_id AS query, e.vec_id AS neighbour, list_cosine_similarity(q.embedding::DOUBLE[], e.embedding::DOUBLE[]) AS c FROM embeddings q JOIN embeddings e ON q.vec_id % 20 = 0 AND q.vec_id <> e.vec_id)"


@query("W13_neighbours", f"WITH {_KNN} SELECT query, row_number() OVER (PARTITION BY query ORDER BY c DESC, neighbour)::INT AS rank, neighbour, round(c, 6) AS cosine FROM m QUALIFY rank <= 10")
def _(s, d):
    v = table(s, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("vec"))
    return evaluate.neighbours(v, v.filter("vec_id % 20 = 0").select("vec_id"), 10, "vec_id").withColumn("cosine", F.round("cosine", 6))


def _sql_retrofitted(n: int) -> str:
    """CTEs of rounds 1 to n over whole vectors as lists."""
    one = lambda k: f"m{k} AS MATERIALIZED (SELECT a, list(vec) AS vs FROM ed JOIN r{k - 1} ON word_id = b GROUP BY a), r{k} AS MATERIALIZED (SELECT e.word_id, CASE WHEN vs IS NULL THEN e.vec ELSE list_transform(generate_series(1, len(e.vec)), lambda k: (e.vec[k] + list_avg(list_transform(vs, lambda v: v[k]))) / 2) END AS vec FROM e LEFT JOIN m{k} ON a = e.word_id)"
    return f"{EMB}, ed AS MATERIALIZED (SELECT wt AS a, wr AS b FROM pr WHERE wt <> wr UNION SELECT wr, wt FROM pr WHERE wt <> wr), r0 AS MATERIALIZED (SELECT word_id, vec FROM e), " + ", ".join(one(k) for k in range(1, n + 1))


@query("B7_retrofit", f"WITH {_sql_retrofitted(2)} SELECT word_id, unnest(generate_series(0, len(vec) - 1))::BIGINT AS dim, unnest(list_transform(vec, lambda x: round(x, 6))) AS x FROM r2")
def _(s, d):
    edges = fixed_pairs(s, d).select(F.col("wt").alias("a"), F.col("wr").alias("b"))
    return baselines.retrofit(fixed_vectors(s, d), edges, 2).select("word_id", F.posexplode("vec").alias("dim", "x")).select("word_id", F.col("dim").cast("long").alias("dim"), F.round("x", 6).alias("x"))


@query("B1_onehot", f"WITH {sql_vocab(50)} SELECT word, word_id, (SELECT count(*) FROM voc) AS size, word_id AS at FROM voc")
def _(s, d):
    return baselines.one_hot(vocab(s, d, 50))


# ---- training and trained baselines: rows and properties, no SQL ------------------------------------------------------

SMALL = trainer.Config(dim=16, min_count=20, passes=1, slice_words=200_000, rounds_per_pass=2)


def long_form(v: DataFrame) -> DataFrame:
    return v.select("word", F.posexplode("vec").alias("dim", "x")).select("word", "dim", F.round(F.col("x").cast("double"), 6).alias("x"))


def list_source(s, d) -> dict[str, DataFrame]:
    """Lists of nouns and adjectives that any pattern finds, as pairs of their words."""
    return {"list": pairs.from_lists(lists.tag_filter(lists.extracted(sents(s, d)), min_entries=2))}


def gloss_sources(s, d) -> dict[str, DataFrame]:
    e = entries.page_entries(table(s, d, "pages"))
    return {"gloss": pairs.from_definitions(entries.definitions(e)), "synonym": pairs.from_synonyms(entries.synonyms(e))}


LISTS_CFG = dataclasses.replace(SMALL, rates={"list": 0.04}, ratios={"list": 0.2})
GLOSS_CFG = dataclasses.replace(SMALL, rates={"gloss": 0.02, "synonym": 0.02}, ratios={"gloss": 0.2, "synonym": 0.05})
query("J2_cbow")(lambda s, d: long_form(trainer.fit_cbow(docs(s, d), SMALL).vectors()))
query("J1_joint_lists")(lambda s, d: long_form(trainer.fit_joint(docs(s, d), list_source(s, d), LISTS_CFG).vectors()))
query("J1_joint_gloss_synonym")(lambda s, d: long_form(trainer.fit_joint(docs(s, d), gloss_sources(s, d), GLOSS_CFG).vectors()))
query("J8_fixed_iters")(lambda s, d: long_form(trainer.fit_joint(docs(s, d), list_source(s, d), dataclasses.replace(LISTS_CFG, until="fixed_iters")).vectors()))
#: Presets by thread counts of the reference, in small.
_FEW = {"dim": 16, "min_count": 20, "passes": 1, "slice_words": 200_000, "rounds_per_pass": 2}
query("J3_preset_gloss_synonym")(lambda s, d: long_form(trainer.fit_joint(docs(s, d), gloss_sources(s, d), trainer.preset("gloss_synonym", **_FEW)).vectors()))
query("J4_preset_lists")(lambda s, d: long_form(trainer.fit_joint(docs(s, d), list_source(s, d), trainer.preset("lists", **_FEW)).vectors()))
query("J6_no_decay")(lambda s, d: long_form(trainer.fit_cbow(docs(s, d), dataclasses.replace(SMALL, decay="none")).vectors()))
query("J9_three_passes")(lambda s, d: long_form(trainer.fit_cbow(docs(s, d), dataclasses.replace(SMALL, passes=3)).vectors()))
query("J13_blocked")(lambda s, d: long_form(trainer.fit_joint(docs(s, d), list_source(s, d), dataclasses.replace(LISTS_CFG, mode="blocked", pool=1 << 13)).vectors()))


@query("J16_resume")
def _(s, d):
    """A run that ends after its first round and then goes on: the vectors of an uncut run."""
    where, cfg = scratch.new_path(s, "run"), dataclasses.replace(SMALL, rounds_per_pass=2)
    trainer.fit_joint(docs(s, d), {}, cfg, run_dir=where)
    scratch.dropped(s, f"{where}/vectors-2")
    return long_form(trainer.fit_joint(docs(s, d), {}, cfg, run_dir=where).vectors())


query("B6_skipgram")(lambda s, d: long_form(trainer.fit_skipgram(docs(s, d), SMALL).vectors()))
query("B2_lsa")(lambda s, d: long_form(baselines.lsa_vectors(docs(s, d), 8, 5)))
query("B3_lda")(lambda s, d: long_form(baselines.lda_vectors(docs(s, d), 4, 5)))
query("B11_spark_skipgram")(lambda s, d: long_form(baselines.spark_skipgram(docs(s, d), 16, 20)))
query("B13_ppmi_svd")(lambda s, d: baselines.ppmi_vectors(whole_text(s, d)[0], 8))


#: Gold sets: words of one language only, by how often they occur; 'dev' is drawn anew from all of these.
BANDS = {"rare": (5, 9), "middle": (10, 29), "frequent": (30, 1 << 40), "dev": (5, 1 << 40)}
PARTNERS = 4


def language_gold(s: SparkSession, d: str, band: str) -> DataFrame:
    """w1, w2, gold: each word of the band with four others of it, drawn by md5; 1 if their languages agree, else 0."""
    lo, hi = BANDS[band]
    counted = docs(s, d).select("lang", F.explode(text.words(F.col("text"))).alias("word")).groupBy("word").agg(F.count(F.lit(1)).alias("n"), F.min("lang").alias("l"), F.max("lang").alias("m"))
    words, _ = scratch.written(corpus.dense_ids(counted.filter(F.col("n").between(lo, hi) & (F.col("l") == F.col("m"))), [F.asc("word")], "k").select("word", "l", "k"), f"gold-{band}")
    size = max(1, words.count())
    drawn = words.select(F.col("word").alias("w1"), F.col("l").alias("l1"), F.explode(F.transform(F.sequence(F.lit(1), F.lit(PARTNERS)), lambda j: numbers.draw(band, F.col("word"), j) % size)).alias("k"))
    met = drawn.join(words.select("k", F.col("word").alias("w2"), F.col("l").alias("l2")), "k").filter("w1 <> w2")
    return met.select("w1", "w2", (F.col("l1") == F.col("l2")).cast("double").alias("gold")).distinct()


#: The sweeps: three passes in one round each, and the rates of the published figures.
SWEPT = dataclasses.replace(SMALL, min_count=5, passes=3, rounds_per_pass=1, slice_words=400_000, batch=64)
RATES = (0.0, 0.001, 0.002, 0.005, 0.01, 0.02, 0.04, 0.05, 0.1)
#: source -> its ratios and whether the pairs' second vectors are inputs, as the formula has it, or outputs.
SOURCES = {"list": ({"list": 0.2}, "input"), "list_in_out": ({"list": 0.2}, "in_out"), "gloss_synonym": ({"gloss": 0.2, "synonym": 0.05}, "input")}


class Experiment:
    """The text, vocabulary and pairs that all runs of a sweep share, each written once."""

    def __init__(self, s, d) -> None:
        self.docs = docs(s, d)
        self.vocab, _ = scratch.written(vocab(s, d, SWEPT.min_count), "sweep-vocabulary")
        self.text, _ = scratch.written(corpus.encoded(self.docs, self.vocab), "sweep-text")
        self.tables, self.pairs = (s, d), {}

    def mined(self, source: str) -> dict[str, DataFrame]:
        """The pairs of a source, mined when they are first asked for."""
        names = SOURCES[source][0]
        if not names.keys() <= self.pairs.keys():
            made = gloss_sources(*self.tables) if "gloss" in names else list_source(*self.tables)
            self.pairs |= {k: scratch.written(p, "sweep-pairs")[0] for k, p in made.items()}
        return {k: self.pairs[k] for k in names}

    def fit(self, source: str, alpha: float, **changes) -> trainer.Model:
        ratios, tie = SOURCES[source]
        cfg = dataclasses.replace(SWEPT, rates=dict.fromkeys(ratios, alpha), ratios=ratios, tie=tie, **changes)
        return trainer.fit_joint(self.docs, self.mined(source) if alpha else {}, cfg, self.vocab, self.text)


_SWEPT: dict[tuple[str, str, str], DataFrame] = {}
_SHARED: dict[tuple[str, str], tuple[Experiment, dict[str, DataFrame], DataFrame]] = {}


def swept(s, d, source: str) -> DataFrame:
    """source, alpha, gold_set, rho, covered of one source: trained once for a session and its tables, as is the baseline that all sources share."""
    key = s.sparkContext.applicationId, d
    if (*key, source) not in _SWEPT:
        if key not in _SHARED:
            x = Experiment(s, d)
            golds = {b: scratch.written(language_gold(s, d, b), "gold")[0] for b in BANDS}
            _SHARED[key] = x, golds, scratch.written(x.fit("list", 0.0).vectors(), "sweep-vectors")[0]
        x, golds, base = _SHARED[key]
        fit = lambda a: scratch.written(x.fit(source, a).vectors(), "sweep-vectors")[0] if a else base
        _SWEPT[*key, source] = scratch.written(evaluate.alpha_sweep(fit, RATES, golds, source, 8).coalesce(1), "sweep")[0]
    return _SWEPT[*key, source]


def sweep(s, d) -> DataFrame:
    """The sweeps of all sources, read by every query that sums them up."""
    return reduce(DataFrame.unionByName, [swept(s, d, source) for source in SOURCES])


for _source in SOURCES:
    query("E4_sweep_lists" + _source[4:] if _source.startswith("list") else f"E4_sweep_{_source}")(lambda s, d, x=_source: swept(s, d, x))


@query("E5_best")
def _(s, d):
    return evaluate.best_alpha(sweep(s, d)).withColumn("gain", F.round("gain", 6))


@query("E6_turnover")
def _(s, d):
    return evaluate.turnover(sweep(s, d))


@query("E7_dev_selection")
def _(s, d):
    """The rate that does best on the development pairs, and what it gives on the others."""
    return evaluate.best_alpha(sweep(s, d), "dev").withColumn("gain", F.round("gain", 6))


@query("W8_summary")
def _(s, d):
    base = sweep(s, d).filter("alpha = 0").groupBy("gold_set").agg(F.max("rho").alias("cbow"))
    return evaluate.best_alpha(sweep(s, d)).groupBy("gold_set").pivot("source", list(SOURCES)).agg(F.max("rho")).join(base, "gold_set")


@query("E11_loss_by_round")
def _(s, d):
    return Experiment(s, d).fit("gloss_synonym", 0.02).history()


@query("E9_training_cost")
def _(s, d):
    return Experiment(s, d).fit("gloss_synonym", 0.02).cost()


#: Headwords of a plot and words in all, as in the published one.
HEADS, SHOWN = 3, 26


def synonym_groups(s, d, known: DataFrame) -> DataFrame:
    """head, word: the three headwords of most synonyms that have vectors, and as many of these as make 26 words."""
    syns = gloss_sources(s, d)["synonym"].distinct().filter("wt <> wr")
    ids = known.select("word")
    syns = syns.join(ids.toDF("wt"), "wt", "left_semi").join(ids.toDF("wr"), "wr", "left_semi")
    heads = syns.groupBy("wt").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "wt").limit(HEADS)
    mates = syns.join(F.broadcast(heads.select("wt")), "wt").groupBy("wr").agg(F.min("wt").alias("wt")).join(heads.select(F.col("wt").alias("wr")), "wr", "left_anti")
    few = mates.withColumn("nth", F.row_number().over(Window.partitionBy("wt").orderBy(F.md5("wr")))).orderBy("nth", "wt").limit(SHOWN - HEADS)
    return heads.select(F.col("wt").alias("head"), F.col("wt").alias("word")).unionByName(few.select(F.col("wt").alias("head"), F.col("wr").alias("word")))


@query("W10_tsne")
def _(s, d):
    """model, head, word, x, y: headwords and their synonyms, by the baseline and by the joint model."""
    x = Experiment(s, d)
    shown, _ = scratch.written(synonym_groups(s, d, x.vocab), "shown")
    out = None
    for name, alpha in (("cbow", 0.0), ("joint", 0.02)):
        vectors = x.fit("gloss_synonym", alpha).vectors().join(F.broadcast(shown.select("word")), "word", "left_semi")
        one = baselines.project(vectors.select("word", "vec"), "tsne").join(shown, "word").select(F.lit(name).alias("model"), "head", "word", "x", "y")
        out = one if out is None else out.unionByName(one)
    return out


@query("V1_affinities")
def _(s, d):
    """i, j, p: the shares that a vector gives the others at the perplexity of the plot, for each of 26 words."""
    x = Experiment(s, d)
    shown = synonym_groups(s, d, x.vocab)
    return baselines.affinity_table(x.fit("gloss_synonym", 0.0).vectors().join(F.broadcast(shown.select("word")), "word", "left_semi").select("word", "vec"))


@query("B5_neural_ngram")
def _(s, d):
    """model, perplexity, words: the neural model of the next word beside smoothed n-gram frequencies, on documents held out from both."""
    v, _ = scratch.written(vocab(s, d, 50), "neural-vocabulary")
    e, _ = scratch.written(corpus.encoded(docs(s, d), v).withColumn("held", corpus.holdout(docs(s, d), 20)), "neural-text")
    return neural.compared(e.filter("not held"), e.filter("held"), v, neural.Config())


@query("V1_pca")
def _(s, d):
    return baselines.project(table(s, d, "embeddings").select(F.col("vec_id").cast("string").alias("word"), F.col("embedding").alias("vec")), "pca")


@query("W14_clustering")
def _(s, d):
    """k, silhouette, purity: mean vectors of documents in clusters, and the share of documents in the language that leads their cluster."""
    m = trainer.fit_cbow(docs(s, d), SMALL)
    x, _ = scratch.written(m.transform(docs(s, d)).join(docs(s, d).select("doc_id", "lang"), "doc_id"), "clustered")
    return evaluate.clusters(x, "vec", "lang", 4)


@query("W14_features")
def _(s, d):
    """Mean vectors of documents as features for the quality label: the area under the curve of a logistic regression."""
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.evaluation import BinaryClassificationEvaluator
    from pyspark.ml.functions import array_to_vector

    m = trainer.fit_cbow(docs(s, d), SMALL)
    x = m.transform(docs(s, d)).join(table(s, d, "labels"), "doc_id").select(array_to_vector("vec").alias("features"), F.col("quality").cast("double").alias("label"), corpus.holdout(docs(s, d), 20).alias("held"))
    x, _ = scratch.written(x, "features")
    fit = LogisticRegression(maxIter=20).fit(x.filter("not held"))
    auc = BinaryClassificationEvaluator().evaluate(fit.transform(x.filter("held")))
    return s.createDataFrame([(float(auc),)], "auc double")
