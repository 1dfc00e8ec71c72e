"""Objectives against finite differences, training properties, rank correlation and projections."""

import dataclasses
import math
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from paircouple.operators import baselines, evaluate, kernel, objective, trainer


def test_loss_and_gradient_of_orthogonal_vectors(spark):
    v = spark.createDataFrame([(0, [1.0, 0.0]), (1, [0.0, 1.0])], "word_id long, vec array<double>")
    i = spark.createDataFrame([(0, 0, 1, 1)], "inst_id long, wt long, wr long, label int")
    assert objective.pair_loss(i, v).first()["loss"] == pytest.approx(math.log(2))
    g = {(r["word_id"], r["dim"]): r["g"] for r in objective.pair_gradients(i, v).collect()}
    assert g == {(0, 0): 0.0, (0, 1): -0.5, (1, 0): -0.5, (1, 1): 0.0}


def test_gradient_is_the_slope_of_the_loss(spark):
    rng = np.random.default_rng(1)
    x = rng.normal(size=(4, 3))
    rows = [(0, 0, 1, 1), (1, 2, 3, 0), (2, 0, 3, 0)]
    i = spark.createDataFrame(rows, "inst_id long, wt long, wr long, label int")
    loss = lambda m: sum(math.log1p(math.exp(-m[a] @ m[b])) if l else math.log1p(math.exp(m[a] @ m[b])) for _, a, b, l in rows)  # noqa: E731, E741
    v = spark.createDataFrame([(k, [float(e) for e in r]) for k, r in enumerate(x)], "word_id long, vec array<double>")
    for r in objective.pair_gradients(i, v).collect():
        up, down = x.copy(), x.copy()
        up[r["word_id"], r["dim"]] += 1e-5
        down[r["word_id"], r["dim"]] -= 1e-5
        assert r["g"] == pytest.approx((loss(up) - loss(down)) / 2e-5, abs=1e-6)


def test_loss_stays_finite(spark):
    v = spark.createDataFrame([(0, [1000.0]), (1, [1.0]), (2, [-1.0])], "word_id long, vec array<double>")
    i = spark.createDataFrame([(0, 0, 1, 0), (1, 0, 2, 1)], "inst_id long, wt long, wr long, label int")
    assert [r["loss"] for r in objective.pair_loss(i, v).orderBy("inst_id").collect()] == [1000.0, 1000.0]


def test_negatives_keep_wt_and_number_k(spark):
    p = spark.createDataFrame([(0, 3, 5)], "inst_id long, wt long, wr long")
    rows = objective.negatives(p, 50, 10).collect()
    assert len(rows) == 11 and sum(r["label"] for r in rows) == 1 and {r["wt"] for r in rows} == {3}


def test_softmax_sums_to_one(spark):
    v = spark.createDataFrame([(k, [k / 3.0, 1.0]) for k in range(5)], "word_id long, vec array<double>")
    p = v.select(F.lit(2).cast("long").alias("wt"), F.col("word_id").alias("wr"))
    assert sum(math.exp(r["log_p"]) for r in objective.softmax(p, v).collect()) == pytest.approx(1)


def test_spearman_with_ties_and_constants(spark):
    rows = [(1.0, 10.0), (2.0, 20.0), (2.0, 30.0), (4.0, 25.0)]
    df = spark.createDataFrame(rows, "a double, b double")
    rho = evaluate.spearman(df, "a", "b").first()["rho"]
    assert rho == pytest.approx(np.corrcoef([1, 2.5, 2.5, 4], [1, 2, 4, 3])[0, 1])
    assert evaluate.spearman(df.withColumn("b", -F.col("b")), "a", "b").first()["rho"] == pytest.approx(-rho)
    assert evaluate.spearman(df.withColumn("b", F.lit(1.0)), "a", "b").first()["rho"] is None


@pytest.fixture(scope="module")
def planted(spark):
    """96 words: a topic (8) that half of each sentence keeps to, and a type (4) that only pairs show, 5 % of them wrong."""
    rng = np.random.default_rng(3)
    text = [(k, " ".join(f"w{t * 12 + rng.integers(12)}" if rng.random() < 0.5 else f"w{rng.integers(96)}" for _ in range(12))) for k, t in enumerate(rng.integers(0, 8, 600).tolist())]
    docs = spark.createDataFrame(text, "doc_id long, text string").cache()
    mined = [(a := int(rng.integers(96)), int(rng.integers(96)) if rng.random() < 0.05 else int(rng.integers(24)) * 4 + a % 4) for _ in range(1500)]
    p = spark.createDataFrame([(f"w{a}", f"w{b}") for a, b in mined if a != b], "wt string, wr string").cache()
    gold = spark.createDataFrame([(f"w{a}", f"w{b}", 2.0 * (a // 12 == b // 12) + (a % 4 == b % 4)) for a in range(96) for b in range(a)], "w1 string, w2 string, gold double").cache()
    cfg = trainer.Config(dim=16, window=8, min_count=1, negatives=10, passes=3, shards=2, rounds_per_pass=2, batch=16, ratios={"list": 1.0})
    return docs, {"list": p}, gold, cfg


def test_rate_zero_is_the_baseline_and_runs_repeat(spark, planted):
    docs, sources, gold, cfg = planted
    rows = lambda m: sorted((r["word"], tuple(r["vec"])) for r in m.vectors().collect())
    base = rows(trainer.fit_cbow(docs, cfg))
    assert base == rows(trainer.fit_joint(docs, sources, dataclasses.replace(cfg, rates={"list": 0.0})))
    assert base == rows(trainer.fit_cbow(docs.repartition(3), cfg))


def test_pairs_raise_the_correlation_until_they_overwhelm(spark, planted):
    """Over the rates: a baseline that has learned from the text (a serial run in NumPy gave 0.366), a rise and a turn; and, with pairs most of which are wrong, a fall below it."""
    docs, sources, gold, cfg = planted
    cfg = dataclasses.replace(cfg, shards=None, rounds_per_pass=1)
    rho = lambda a, s=sources: evaluate.evaluate(trainer.fit_joint(docs, s, dataclasses.replace(cfg, rates={"list": a})).vectors(), gold).first()["rho"]
    curve = {a: rho(a) for a in (0.0, 0.02, 0.05, 0.2)}
    assert curve[0.0] > 0.3
    assert curve[0.05] > curve[0.0] + 0.15 and curve[0.05] > curve[0.02]
    assert curve[0.2] < curve[0.05] - 0.05
    rng = np.random.default_rng(9)
    wrong = spark.createDataFrame([(f"w{a}", f"w{b}") for a, b in rng.integers(0, 96, (1500, 2)).tolist()], "wt string, wr string")
    assert rho(0.1, {"list": wrong}) < curve[0.0] - 0.05


def test_blocked_training_equals_training_with_a_replica(spark, planted):
    docs, sources, _, cfg = planted
    cfg = dataclasses.replace(cfg, passes=1, pool=2048, rates={"list": 0.05})
    rows = lambda **how: sorted((r["word"], tuple(r["vec"])) for r in trainer.fit_joint(docs, sources, dataclasses.replace(cfg, **how)).vectors().collect())
    assert rows(mode="blocked") == rows(mode="local")


def test_slices_grow_in_number_with_the_text(spark, planted):
    """Ten times the text, ten times the tasks: none has more than a few times the words of a slice."""
    docs, _, _, cfg = planted
    cfg = dataclasses.replace(cfg, passes=1, rounds_per_pass=1, shards=None, slice_words=2400)
    ten = docs.select(F.explode(F.sequence(F.lit(0), F.lit(9))).alias("k"), "doc_id", "text").select((F.col("doc_id") * 10 + F.col("k")).alias("doc_id"), "text")
    for frame, words in ((docs, 7200), (ten, 72000)):
        v = trainer.corpus.vocabulary(frame, 1)
        shards = -(-words // 2400)
        work, _ = trainer._sliced(trainer.corpus.encoded(frame, v), None, False, shards, shards)
        sizes = [r["n"] for r in work.filter("kind = 4").groupBy("shard").agg(F.sum(F.size("ids")).alias("n")).collect()]
        assert len(sizes) == shards and max(sizes) < 3 * 2400
    assert trainer.fit_cbow(ten, cfg).log[0]["targets"] == 72000


def test_a_pair_that_is_everywhere_is_dealt_out(spark):
    vocab = spark.createDataFrame([("a", 0, 9), ("b", 1, 9), ("c", 2, 9)], "word string, word_id long, n long")
    p = spark.createDataFrame([("a", "b")] * 100 + [("b", "c")] * 3 + [("c", "c")] * 5, "wt string, wr string")
    mined = trainer._mined({"list": p}, vocab)
    assert {(r["wt"], r["wr"]): r["times"] for r in mined.collect()} == {(0, 1): 100, (1, 2): 3}
    text = spark.createDataFrame([(1, [0, 1])], "doc_id long, ids array<long>")
    work, _ = trainer._sliced(text, mined, False, 8, 4)
    got = work.filter("kind = 3").groupBy("part", "shard", "ids").agg(F.sum("times").alias("n")).collect()
    assert sorted(r["n"] for r in got if r["ids"] == [0, 1]) == [12, 12, 12, 12, 13, 13, 13, 13] and sum(r["n"] for r in got if r["ids"] == [1, 2]) == 3


def test_log_has_losses_that_fall_and_work_done(spark, planted):
    docs, sources, _, cfg = planted
    m = trainer.fit_joint(docs, sources, dataclasses.replace(cfg, shards=None, rates={"list": 0.05}))
    h = {(r["round"], r["source"]): r for r in m.history().collect()}
    assert h[5, "text"]["mean_loss"] < h[0, "text"]["mean_loss"]
    # The first steps meet vectors near zero, where each of the draws that count costs ln 2.
    assert h[0, "text"]["mean_loss"] < 11 * math.log(2) and all(r["mean_loss"] > 0 for r in h.values())
    assert sum(r["targets"] for r in m.cost().collect()) == 3 * 7200 == sum(r["pair_steps"] for r in m.cost().collect())


def test_pair_negatives_and_vector_choice(spark, planted):
    docs, sources, _, cfg = planted
    cfg = dataclasses.replace(cfg, passes=1, rates={"list": 0.05})
    rows = lambda **how: sorted((r["word"], tuple(r["vec"])) for r in trainer.fit_joint(docs, sources, dataclasses.replace(cfg, **how)).vectors().collect())
    kinds = [rows(), rows(tie="in_out"), rows(pair_noise="uniform"), rows(share="mean")]
    assert all(a != b for i, a in enumerate(kinds) for b in kinds[:i])


def test_vocabularies_too_large_to_send_are_joined(spark, monkeypatch):
    docs = spark.createDataFrame([(1, "b a b c"), (2, None), (3, "zz zz"), (4, "a d")], "doc_id long, text string")
    v = trainer.corpus.vocabulary(docs, 1).filter("word <> 'zz'").cache()
    rows = lambda oov: sorted((r["doc_id"], r["ids"]) for r in trainer.corpus.encoded(docs, v, oov=oov).collect())
    small = [rows("drop"), rows("unk")]
    monkeypatch.setattr(trainer.corpus, "LOOKUP_BYTES", 1)
    for hot in (2, 100):
        monkeypatch.setattr(trainer.corpus, "HOT", hot)
        assert [rows("drop"), rows("unk")] == small


@pytest.mark.parametrize("iters", [1, 2, 3, 5])
def test_fixed_iterations_visit_each_pair_so_often(spark, iters):
    """Pairs of words of their own, drawn without negatives at a small rate: a visit moves a word by half the rate times the other."""
    docs = spark.createDataFrame([(k, " ".join(f"{s}{i}" for i in range(40) for s in "ab")) for k in range(5)], "doc_id long, text string")
    some = spark.createDataFrame([(f"a{i}", f"b{i}") for i in range(40)], "wt string, wr string")
    cfg = trainer.Config(dim=16, window=2, min_count=1, negatives=0, passes=3, base_rate=1e-12, decay="none", until="fixed_iters", pair_iters=iters, batch=16, shards=2, rounds_per_pass=2, ratios={"list": 0.01})
    rows = lambda m: {r["word"]: np.array(r["vec"], np.float64) for r in m.vectors().collect()}
    start, end = rows(trainer.fit_cbow(docs, cfg)), rows(trainer.fit_joint(docs, {"list": some}, dataclasses.replace(cfg, rates={"list": 1e-3})))
    made = [(end[f"a{i}"] - start[f"a{i}"]) @ start[f"b{i}"] / (0.5e-3 * start[f"b{i}"] @ start[f"b{i}"]) for i in range(40)]
    assert np.allclose(made, iters, atol=0.1)


def test_stop_rules_differ_as_queries(spark, tmp_path):
    from paircouple.plans import catalogue

    text = [(k, "en", ". ".join(", ".join(f"w{(k * 7 + i * j) % 24}" for i in range(6)) for j in range(1, 6))) for k in range(60)]
    spark.createDataFrame(text, "doc_id long, lang string, text string").write.parquet(str(tmp_path / "documents.parquet"))
    joint, fixed = (sorted(map(tuple, catalogue.QUERIES[q](spark, str(tmp_path)).collect())) for q in ("J1_joint_lists", "J8_fixed_iters"))
    assert len(joint) == len(fixed) > 0
    assert joint != fixed


def test_context_queries_cover_all_documents(spark, tmp_path):
    from paircouple.plans import catalogue

    rng = np.random.default_rng(5)
    texts = [[f"w{rng.integers(12)}" for _ in range(30)] for _ in range(20)]
    spark.createDataFrame([(k, "en", " ".join(t)) for k, t in enumerate(texts)], "doc_id long, lang string, text string").write.parquet(str(tmp_path / "documents.parquet"))
    rows = lambda q: catalogue.QUERIES[q](spark, str(tmp_path)).collect()
    ids = {r["word"]: r["word_id"] for r in rows("C5_vocab")}
    assert len(ids) == 12
    met = Counter((ids[t[i]], ids[t[j]]) for t in texts for i in range(30) for j in range(max(0, i - 4), min(30, i + 5)) if i != j)
    assert {(r["a"], r["b"]): r["n"] for r in rows("G4_cooccurrence_documents")} == met
    assert len(rows("G1_windows_documents")) == 600
    after = Counter(ids[t[i]] for t in texts for i in range(29))
    grams = Counter((ids[t[i]], ids[t[i + 1]]) for t in texts for i in range(29))
    assert {(r["history"], r["word"]): r["p"] for r in rows("G6_ngram_documents")} == {k: pytest.approx(n / after[k[0]], abs=1e-6) for k, n in grams.items()}
    assert {r["word_id"] for r in rows("B13_ppmi_svd")} == set(ids.values())
    assert {r["inst_id"] for r in rows("O3_negatives_powered_documents")} == set(ids.values())


@pytest.mark.parametrize("name", ["B2_lsa", "B3_lda"])
def test_term_baselines_give_every_word_a_vector(spark, tmp_path, name):
    from paircouple.plans import catalogue

    text = [(k, "en", " ".join(f"w{i}" for i in range(k % 5, 1300, 2)) + f" rare{k}") for k in range(30)]
    spark.createDataFrame(text, "doc_id long, lang string, text string").write.parquet(str(tmp_path / "documents.parquet"))
    words = {r["word"] for r in catalogue.QUERIES[name](spark, str(tmp_path)).select("word").distinct().collect()}
    assert words == {f"w{i}" for i in range(1300)}


def test_projection_meets_the_perplexity():
    x = np.random.default_rng(0).normal(size=(40, 5))
    d = ((x[:, None] - x[None]) ** 2).sum(axis=2)
    p = baselines.affinities(d, 15)
    entropy = -(p * np.log2(np.where(p > 0, p, 1))).sum(axis=1)
    assert np.allclose(entropy, math.log2(15), atol=1e-4)
    _, losses = baselines.tsne_points(x, 15, 200)
    assert losses[-1] < losses[0]


def test_shards_without_text_and_odd_rows(spark):
    docs = spark.createDataFrame([(1, "a b c a b c"), (2, None), (3, ""), (4, "a")], "doc_id long, text string")
    cfg = trainer.Config(dim=4, min_count=1, passes=1, shards=6, rounds_per_pass=2)
    assert trainer.fit_cbow(docs, cfg).vectors().count() == 3


def test_a_run_that_was_cut_off_goes_on(spark, planted, tmp_path):
    docs, sources, gold, cfg = planted
    cfg = dataclasses.replace(cfg, passes=1, rates={"list": 0.05})
    rows = lambda m: sorted((r["word"], tuple(r["vec"])) for r in m.vectors().collect())
    whole = rows(trainer.fit_joint(docs, sources, cfg, run_dir=f"file://{tmp_path}/a"))
    import shutil

    shutil.rmtree(tmp_path / "a" / "vectors-2")
    again = trainer.fit_joint(docs, sources, cfg, run_dir=f"file://{tmp_path}/a")
    assert rows(again) == whole and [x["round"] for x in again.log] == [1]
    assert whole == rows(trainer.fit_joint(docs, sources, cfg))


def test_warm_start_keeps_known_words(spark, planted):
    docs, _, _, cfg = planted
    cfg = dataclasses.replace(cfg, passes=1, rounds_per_pass=1)
    first = trainer.fit_cbow(docs, cfg)
    more = spark.createDataFrame([(1, "w1 fresh")], "doc_id long, text string")
    still = dataclasses.replace(cfg, base_rate=1e-9)
    old = {r["word"]: r["vec"] for r in first.vectors().collect()}
    new = {r["word"]: r["vec"] for r in trainer.fit_joint(more, {}, still, start=first.both()).vectors().collect()}
    assert set(new) == {"w1", "fresh"} and np.allclose(new["w1"], old["w1"], atol=1e-5)


def test_translation_and_ranking_steps_go_down():
    rng = np.random.default_rng(5)
    w = rng.normal(size=(8, 3))
    h, r, t, n = np.array([0]), np.array([1]), np.array([2]), np.array([[3, 4]])
    lost = lambda m: sum(max(0.0, 5 + ((m[0] + m[1] - m[2]) ** 2).sum() - ((m[0] + m[1] - m[k]) ** 2).sum()) for k in (3, 4)) / 2
    slope = np.zeros_like(w)
    for i in np.ndindex(w.shape):
        up, down = w.copy(), w.copy()
        up[i] += 1e-6
        down[i] -= 1e-6
        slope[i] = (lost(up) - lost(down)) / 2e-6
    moved = w.copy()
    kernel.translation_step(moved, h, r, t, n, 1e-3, 5.0)
    assert np.allclose(moved - w, -1e-3 * slope, atol=1e-7)
    o = rng.normal(size=(8, 3))
    ctx, has, target, noise = np.array([[0, 1]]), np.ones((1, 2), bool), np.array([2]), np.array([[3, 4]])
    rank = lambda a, b: sum(max(0.0, 9 + (b[k] - b[2]) @ (a[0] + a[1]) / 2) for k in (3, 4)) / 2
    a, b = w.copy(), o.copy()
    kernel.window_step(a, b, ctx, has, target, noise, 1e-2, 9.0)
    assert rank(a, b) < rank(w, o)


def test_typed_contexts_and_graph_relations(spark):
    t = spark.createDataFrame([(f"n{k % 6}", "has" if k % 2 else "is", f"c{k % 3}") for k in range(60)] + [(None, "is", "c1")], "word string, rel string, ctx string")
    cfg = trainer.Config(dim=4, min_count=1, passes=2, shards=2, rounds_per_pass=1)
    assert {r["word"] for r in baselines.typed_context_vectors(t, cfg).collect()} == {f"n{k}" for k in range(6)}
    docs = spark.createDataFrame([(k, f"n{k % 6} c{k % 3} n{k % 2}") for k in range(20)], "doc_id long, text string")
    got = {r["word"] for r in baselines.graph_joint(docs, t, cfg).collect()}
    assert got == {f"n{k}" for k in range(6)} | {f"c{k}" for k in range(3)} | {"rel:has", "rel:is"}


def test_class_merges_are_the_least_losses():
    n = np.array([[0, 9, 8, 1], [5, 0, 1, 7], [4, 1, 0, 8], [2, 6, 7, 0.0]])

    def information(groups):
        q = np.array([[sum(n[a, b] for a in x for b in y) for y in groups] for x in groups]) / n.sum()
        e = q.sum(1)[:, None] * q.sum(0)[None]
        return (q[q > 0] * np.log2(q[q > 0] / e[q > 0])).sum()

    groups = [[k] for k in range(4)]
    for a, b in baselines.merged_classes(n):
        i, j = (next(k for k, g in enumerate(groups) if x in g) for x in (a, b))
        made = lambda i, j: [g for k, g in enumerate(groups) if k not in (i, j)] + [groups[i] + groups[j]]
        best = max(information(made(x, y)) for x in range(len(groups)) for y in range(x + 1, len(groups)))
        assert information(made(i, j)) == pytest.approx(best)
        groups = made(i, j)


def test_as_of_spans_ties_and_nulls(spark):
    from paircouple.operators import asof

    left = spark.createDataFrame([(1, "a", 100), (2, "a", 100_000), (3, "b", 5), (4, None, 5), (5, "a", 50), (6, "c", None)], "id int, k string, s long").withColumn("t", F.timestamp_seconds("s"))
    right = spark.createDataFrame([("a", 60, 1), ("a", 100, 2), ("a", 100, 3), ("b", 9, 4), (None, 1, 5)], "k string, s long, v int").withColumn("u", F.timestamp_seconds("s")).drop("s")
    got = {r["id"]: r["v"] for r in asof.as_of(left, right, "k", "t", "u", ["v"], 1000).collect()}
    assert got == {1: 3, 2: 3, 3: None, 4: None, 5: None, 6: None}


def test_kendall_and_bootstrap(spark):
    rng = np.random.default_rng(4)
    x = rng.integers(0, 9, 60).astype(float)
    y = x + rng.normal(0, 4, 60)
    df = spark.createDataFrame([(k, float(a), float(b)) for k, (a, b) in enumerate(zip(x, y))], "id int, a double, b double")
    s = np.sign(x[:, None] - x) * np.sign(y[:, None] - y)
    tau = s.sum() / np.sqrt((x[:, None] != x).sum() * (y[:, None] != y).sum())
    assert evaluate.kendall(df, "a", "b").first()["tau"] == pytest.approx(tau)
    r, i = evaluate.spearman(df, "a", "b").first()["rho"], evaluate.bootstrap(df, "a", "b", "id").first()
    assert i["low"] < r < i["high"] and i["high"] - i["low"] < 0.6


def test_kendall_over_blocks_and_ranks_by_part(spark):
    rng = np.random.default_rng(8)
    x, y = rng.integers(0, 30, 500).astype(float), rng.normal(size=500).round(1)
    df = spark.createDataFrame([(float(a), float(b), k % 3) for k, (a, b) in enumerate(zip(x, y))] + [(None, 1.0, 0)], "a double, b double, p int")
    s = np.sign(x[:, None] - x) * np.sign(y[:, None] - y)
    tau = s.sum() / np.sqrt((x[:, None] != x).sum() * (y[:, None] != y).sum())
    for block in (7, 64, 1000):
        got = evaluate.kendall(df, "a", "b", block).first()
        assert got["tau"] == pytest.approx(tau) and got["covered"] == 500
    assert evaluate.kendall(df.filter("a > 100"), "a", "b").first()["tau"] is None
    assert evaluate.inversions(np.array([5, 1, 4, 9])) == 2
    rank = lambda v: np.array([(v < e).sum() + ((v == e).sum() + 1) / 2 for e in v])
    got = {r["p"]: r["rho"] for r in evaluate.spearman(df, "a", "b", "p").collect()}
    for p in range(3):
        assert got[p] == pytest.approx(np.corrcoef(rank(x[p::3]), rank(y[p::3]))[0, 1])


def test_rates_are_chosen_on_a_development_set(spark):
    rows = [("list", a, g, r) for g, rs in {"dev": (0.1, 0.3, 0.2), "test": (0.4, 0.5, 0.6)}.items() for a, r in zip((0.0, 0.01, 0.1), rs)]
    got = evaluate.best_alpha(spark.createDataFrame(rows, "source string, alpha double, gold_set string, rho double"), "dev").collect()
    assert [(r["alpha"], r["rho"], round(r["gain"], 6), r["selected_on"]) for r in got] == [(0.01, 0.5, 0.1, "dev")]


#: A sweep of the published shape, whose best and baseline values are those of the published summary.
PUBLISHED = [("gloss_synonym", a, "wordsim", r) for a, r in ((0.0, 0.642), (0.001, 0.65), (0.02, 0.706), (0.05, 0.66), (0.1, 0.60))] + [("list", a, "wordsim", r) for a, r in ((0.0, 0.642), (0.001, 0.645), (0.04, 0.693), (0.1, 0.63))]


def test_summary_of_a_sweep(spark):
    sweep = spark.createDataFrame(PUBLISHED, "source string, alpha double, gold_set string, rho double")
    assert {(r["source"], r["alpha"], round(r["gain"], 3)) for r in evaluate.best_alpha(sweep).collect()} == {("gloss_synonym", 0.02, 0.064), ("list", 0.04, 0.051)}
    assert {r["source"]: r["first_below"] for r in evaluate.turnover(sweep).collect()} == {"gloss_synonym": 0.1, "list": 0.1}


def test_singular_vectors_equal_a_dense_decomposition(spark):
    from paircouple.operators import spectral

    rng = np.random.default_rng(6)
    a = rng.normal(size=(60, 20)) * (rng.random((60, 20)) < 0.3) @ np.diag(np.linspace(3, 0.2, 20))
    rows = spark.createDataFrame([([int(k) for k in np.flatnonzero(r)], [float(x) for x in r[r != 0]]) for r in a], "ids array<int>, xs array<double>").repartition(3)
    v, s = spectral.right_vectors(rows, 20, 4, rounds=30)
    _, want, basis = np.linalg.svd(a)
    assert np.allclose(s, want[:4], rtol=1e-6)
    assert np.allclose(np.abs((v * basis[:4].T).sum(axis=0)), 1, atol=1e-5)


def test_neural_model_follows_its_gradient_and_beats_frequencies(spark):
    from paircouple.operators import neural

    cfg = neural.Config(n=3, dim=3, hidden=4)
    p = neural.started(6, cfg)
    before, word = np.array([[0, 1], [2, 3], [4, 4]]), np.array([2, 4, 5])
    g, _ = neural.gradients(p, before, word)
    loss = lambda: -neural.forward(p, before)[2][np.arange(3), word].mean()
    for k, x in enumerate(p):
        for i in list(np.ndindex(x.shape))[:10]:
            old = x[i]
            x[i] = old + 1e-6
            up = loss()
            x[i] = old - 1e-6
            down = loss()
            x[i] = old
            assert g[k][i] == pytest.approx((up - down) / 2e-6, abs=1e-6)
    rng = np.random.default_rng(1)
    # The next word follows from the two before it, of which few pairs come twice.
    texts = []
    for k in range(120):
        ids = [int(x) for x in rng.integers(0, 40, 2)]
        while len(ids) < 30:
            ids.append((ids[-1] // 4 + 10 * (ids[-2] % 4) + int(rng.integers(2))) % 40)
        texts.append((k, ids))
    e = spark.createDataFrame(texts, "doc_id long, ids array<long>")
    vocab = spark.createDataFrame([(f"w{k}", k) for k in range(40)], "word string, word_id long")
    got = {r["model"]: r["perplexity"] for r in neural.compared(e.filter("doc_id < 100"), e.filter("doc_id >= 100"), vocab, neural.Config(rounds=25, rate=0.3, batch=16)).collect()}
    assert got["neural"] < got["3-gram frequencies"] and got["neural"] < 40


def test_readers_and_writers(spark, tmp_path):
    import bz2

    from paircouple.sources import tables

    v = spark.createDataFrame([("a", [1.5, -2.0]), ("b", [0.25, 3.0])], "word string, vec array<float>")
    tables.write_vectors_text(v, str(tmp_path / "vectors"))
    assert sorted(map(tuple, tables.read_vectors_text(spark, str(tmp_path / "vectors")).collect())) == sorted(map(tuple, v.collect()))
    (tmp_path / "dump.txt.bz2").write_bytes(bz2.compress(b"one two\nthree\n"))
    assert sorted(r["text"] for r in tables.text_dump(spark, str(tmp_path / "dump.txt.bz2")).collect()) == ["one two", "three"]
    (tmp_path / "docs.json").write_text('{"doc_id": 1, "text": "x", "lang": "en"}\n{"doc_id": 2}\n')
    assert sorted(map(tuple, tables.json_documents(spark, str(tmp_path / "docs.json")).collect())) == [(1, "x", "en", None), (2, None, None, None)]
    (tmp_path / "gold.csv").write_text("w1,w2,gold\na,b,7.5\nc,d,\n")
    assert sorted(map(tuple, tables.csv_gold(spark, str(tmp_path / "gold.csv")).collect()), key=str) == [("a", "b", 7.5), ("c", "d", None)]
    (tmp_path / "entries.xml").write_text("<r><entry><hw>Mend</hw><def>to repair</def><def>to sew up</def><syn>Repair, fix</syn></entry></r>")
    e = tables.entries_xml(spark, str(tmp_path / "entries.xml")).first()
    assert (e["headword"], e["defs"], e["syns"]) == ("mend", ["to repair", "to sew up"], ["repair", "fix"])


def test_streams_drop_late_rows_and_keep_the_last_window(spark):
    from paircouple.streaming import streams

    rows = spark.createDataFrame([(k, 3600 * h) for k, h in enumerate((1, 2, 30, 80))], "doc_id long, s long").select("doc_id", F.timestamp_seconds("s").alias("ts"))
    late = spark.createDataFrame([(9, 3600 * 5), (10, 3600 * 79)], "doc_id long, s long").select("doc_id", F.timestamp_seconds("s").alias("ts"))
    n = lambda parts: sorted(r["n"] for r in streams.replayed(parts, streams.arrivals, close=True).collect())
    assert n([rows]) == [1, 1, 2] and n([rows, late]) == [1, 2, 2]


def test_stream_training_goes_on_and_repeats_no_batch(spark):
    from paircouple.streaming import streams

    docs = spark.createDataFrame([(k, f"a b c{k % 2} d{k}") for k in range(12)], "doc_id long, text string")
    m = streams.trained([docs.filter("doc_id < 6"), docs.filter("doc_id >= 6")], trainer.Config(dim=4, min_count=4, passes=1, rounds_per_pass=1))
    first = {r["word"]: r["vec"] for r in spark.read.parquet(f"{m.folder}/vectors-0").collect()}
    last = {r["word"]: r["vec"] for r in m.vectors(spark).collect()}
    assert set(first) == {"a", "b"} and set(last) == {"a", "b", "c0", "c1"} and first["a"] != last["a"]
    m.train(docs, 1)
    assert {r["word"]: r["vec"] for r in m.vectors(spark).collect()} == last


def test_prices_on_the_edges_of_ranges_fall_into_the_upper_one(spark, tmp_path):
    from paircouple.plans import catalogue

    prices = [float(x) for k in range(22) for e in [k * 50_000.0] for x in (np.nextafter(e, -1), e, np.nextafter(e, 2e6))] + [None, float("nan"), -1.0, 1.5e6]
    spark.createDataFrame([(k, x) for k, x in enumerate(prices)], "o_orderkey long, o_totalprice double").write.parquet(str(tmp_path / "orders.parquet"))
    got = {r["bucket"]: r["orders"] for r in catalogue.QUERIES["Q_range_join"](spark, str(tmp_path)).collect()}
    assert got == Counter(k for x in prices if x is not None for k in range(20) if k * 50_000.0 <= x < (k + 1) * 50_000.0)


def test_windows_are_scored_where_they_are_cut(spark, monkeypatch):
    """Neither windows nor their dimensions are shuffled, and the joins of larger vectors give the same; words without a vector do not count."""
    from paircouple.operators import contexts

    rng = np.random.default_rng(3)
    text = spark.createDataFrame([(k, [int(x) for x in rng.integers(0, 9, n)]) for k, n in enumerate([30, 1, 2, 17, 40])], "doc_id long, ids array<long>")
    asked = F.array(*[F.struct(F.lit(j).alias("slot"), ((F.col("target") + j * (F.col("pos") + 1)) % 9).alias("wr"), F.lit(int(j == 0)).alias("label")) for j in range(3)])
    win = contexts.cbow_windows(text, 2).select(F.struct("doc_id", "pos").alias("inst_id"), "ctx", asked.alias("asked"))
    w, o = (spark.createDataFrame([(k, [float(x) for x in rng.normal(size=4)]) for k in known], "word_id long, vec array<double>") for known in (range(8), range(1, 9)))

    def found() -> list[dict]:
        h = objective.context_mean(win, w)
        steps = objective.cbow_step(win, w, o, 0.1)
        return [{(*r["inst_id"], r["dim"]): r["h"] for r in h.collect()}, objective.window_loss(win, w, o).first().asDict(), *[{(r["word_id"], k): x for r in s.collect() for k, x in enumerate(r["vec"])} for s in steps]]

    assert "Exchange" not in objective.context_mean(win, w)._jdf.queryExecution().executedPlan().toString()
    here = found()
    monkeypatch.setattr(objective, "HELD_BYTES", 0)
    for a, b in zip(here, found(), strict=True):
        assert a == pytest.approx(b, abs=1e-12) and len(a) > 1


def test_neighbours_by_blocks_equal_those_by_rows(spark):
    """Copies tie and go to smaller ids; vectors that are null, zero, not finite or of another length keep their places; pairs of rows are met only for these."""
    rng = np.random.default_rng(11)
    vecs = [[float(x) for x in rng.integers(-2, 3, 3)] for _ in range(300)] + [None, [], [0.0] * 3, [1.0, None, 2.0], [1.0, float("nan"), 0.0], [1.0, 2.0], [1e200, 1e200, 0.0]]
    v = spark.createDataFrame([(f"w{i}", x) for i, x in enumerate(vecs)], "word string, vec array<double>")
    for of in (v, v.filter("word < 'w15' AND exists(vec, x -> x <> 0)")):
        q = of.filter(F.crc32("word") % 3 == 0).select("word")
        rows, asked = of.select(F.col("word").alias("id"), "vec"), of.join(q, "word").select(F.col("word").alias("id"), "vec")
        by_rows = {}
        for r in evaluate._by_rows(rows, asked, 400, 1).collect():
            by_rows.setdefault(r["query"], []).append((r["neighbour"], r["cosine"]))
        got = evaluate.neighbours(of, q, 5, shards=3)
        found = {}
        for r in got.orderBy("query", "rank").collect():
            found.setdefault(r["query"], []).append((r["neighbour"], r["cosine"]))
        key = lambda x: (x[1] is None, -math.inf if x[1] is not None and math.isnan(x[1]) else -(x[1] or 0.0), x[0])
        assert found.keys() == by_rows.keys()
        for k, x in found.items():
            want = sorted(by_rows[k], key=key)[:5]
            assert [y[0] for y in x] == [y[0] for y in want]
            assert [y[1] for y in x] == [y[1] if y[1] is None else pytest.approx(y[1], nan_ok=True) for y in want]
    assert "Join" not in got._jdf.queryExecution().executedPlan().toString()


def test_draws_of_many_words_meet_few_ranges_and_send_none(spark, tmp_path, monkeypatch):
    """The ranges are cut into as many bins as there are words, joined without a broadcast; the text is not encoded for them."""
    from paircouple.operators import corpus
    from paircouple.plans import catalogue

    v = spark.range(3000).select(F.col("id").alias("word_id"), (F.lit(30000) / (F.col("id") + 1)).cast("long").alias("n"))
    ranges = objective.noise_ranges(v)
    got = objective.powered_negatives(spark.range(500).select(F.col("id").alias("inst_id"), F.col("id").alias("wt")), ranges)
    assert "BroadcastHashJoin [bin" not in got._jdf.queryExecution().executedPlan().toString() and got.count() == 5000
    held = ranges.toPandas().sort_values("word_id")
    u = {(r["id"], r["j"]): r["u"] for r in spark.range(500).select("id", F.explode(F.sequence(F.lit(1), F.lit(10))).alias("j")).withColumn("u", objective.numbers.uniform(42, F.col("id"), F.col("j"))).collect()}
    assert all(r["wr"] == np.searchsorted(held["hi"].to_numpy(), u[r["inst_id"], r["j"]], "right") for r in got.collect())
    spark.createDataFrame([(k, "en", "a b c a b") for k in range(9)], "doc_id long, lang string, text string").write.parquet(str(tmp_path / "documents.parquet"))
    monkeypatch.setattr(corpus, "encoded", None)
    assert catalogue.QUERIES["O3_negatives_powered_documents"](spark, str(tmp_path)).count() == 30


def test_ppmi_counts_pairs_once_and_stretch_by_stretch(spark, monkeypatch):
    from paircouple.operators import contexts

    rng = np.random.default_rng(4)
    texts = [[int(x) for x in rng.integers(-1, 6, n)] for n in (40, 1, 0, 3, 25)]
    text = spark.createDataFrame([(k, t) for k, t in enumerate(texts)], "doc_id long, ids array<long>")
    monkeypatch.setattr(contexts, "COUNTED", 7)
    met = Counter((t[i], t[j]) for t in texts for i in range(len(t)) for j in range(max(0, i - 4), min(len(t), i + 5)) if i != j)
    counts = contexts.cooccurrence(text, 4)
    assert "flatmap" not in counts._jdf.toString() and {(r["a"], r["b"]): r["n"] for r in counts.collect()} == met
    total, by = sum(met.values()), Counter()
    for (a, _), n in met.items():
        by[a] += n
    p = contexts.ppmi(counts)
    assert "MapInArrow" not in p._jdf.queryExecution().executedPlan().toString()  # the text is not read again for each sum
    want = {k: math.log2(n * total / by[k[0]] / by[k[1]]) for k, n in met.items()}
    assert {(r["a"], r["b"]): r["ppmi"] for r in p.collect()} == {k: pytest.approx(x) for k, x in want.items() if x > 0}


def test_a_sweep_ranks_all_rates_in_the_same_jobs(spark, monkeypatch):
    """One ranking for a source; each part equals a ranking by itself, and a set without known pairs has a row."""
    rng = np.random.default_rng(6)
    models = {a: spark.createDataFrame([(f"w{k}", [float(x) for x in rng.normal(size=3)]) for k in range(20)], "word string, vec array<double>") for a in (0.0, 0.1)}
    gold = spark.createDataFrame([(f"w{k}", f"w{(7 * k + 3) % 23}", float(k % 3)) for k in range(20)], "w1 string, w2 string, gold double")
    golds, calls, own = {"all": gold, "none": gold.filter("w1 = 'x'")}, [], evaluate.spearman
    want = {(a, g): (r["rho"], r["covered"]) for a, v in models.items() for g, x in golds.items() for r in evaluate.evaluate(v, x).collect()}
    monkeypatch.setattr(evaluate, "spearman", lambda *x: calls.append(x) or own(*x))
    got = evaluate.alpha_sweep(models.get, list(models), golds, "s").collect()
    assert len(calls) == 1 and len(got) == 4
    for r in got:
        rho, covered = want[r["alpha"], r["gold_set"]]
        assert r["covered"] == covered and (r["rho"] is None if rho is None else r["rho"] == pytest.approx(rho, abs=1e-12))


def _shard(arch, ids, **how):
    from paircouple.operators import kernel

    cfg = trainer.Config(dim=16, passes=1, arch=arch, **how)
    rng = np.random.default_rng(0)
    w, o = ((rng.random((400, 16)) - 0.5) / 16).astype(np.float32), np.zeros((400, 16), np.float32)
    s = kernel.Shard(w, o, cfg, rng.integers(0, 400, cfg.pool), rng.integers(0, 400, cfg.pool), 0, 1, 0, sum(map(len, ids)), {}, {})
    for d in ids:
        s.take(d)
    s.finish()
    return s


def test_skipgram_windows_give_each_pair_its_label_and_its_draws():
    """Against each pair by itself, from one state; a pair that has no neighbour, or whose draw is the word, counts for nothing."""
    rng = np.random.default_rng(5)
    w, o = rng.normal(size=(40, 4)).astype(np.float32), rng.normal(size=(40, 4)).astype(np.float32)
    ctx, target, noise = rng.permutation(40)[:12].reshape(3, 4), np.array([20, 21, 22]), np.array([[30, 31], [32, 21], [33, 34]])
    has = np.array([[True] * 4, [True, False, True, True], [False] * 4])
    noise[1, 1] = 21
    a, b, lost = w.astype(np.float64), o.astype(np.float64), 0.0
    for i in range(3):
        for j in range(4):
            for k, word in enumerate([target[i], *noise[i]]):
                if has[i, j] and not (k and word == target[i]):
                    x = float(w[ctx[i, j]].astype(np.float64) @ o[word])
                    e = (k == 0) - 1 / (1 + math.exp(-x))
                    lost += math.log1p(math.exp(-x if k == 0 else x))
                    a[ctx[i, j]] += 0.1 * e * o[word]
                    b[word] += 0.1 * e * w[ctx[i, j]]
    loss = kernel.skipgram_step(w, o, ctx, has, target, noise, 0.1)
    assert loss == pytest.approx(lost, rel=1e-5) and np.allclose(w, a, atol=1e-5) and np.allclose(o, b, atol=1e-5)


def test_skipgram_takes_all_pairs_in_little_time():
    """It took 13 times as long as cbow over the same text, as each pair had its rows read, sorted and changed by itself."""
    import time

    rng = np.random.default_rng(1)
    docs = [rng.integers(0, 400, n) for n in (1, 2, 9, 30, 3000, 12_000)]
    _shard("skipgram", docs[:4])
    took = []
    for arch in ("cbow", "skipgram"):
        began = time.process_time()
        s = _shard(arch, docs)
        took.append(time.process_time() - began)
    assert s.steps[""] == sum(min(n, k + 9) - max(0, k - 8) - 1 for n in map(len, docs) for k in range(n))
    assert took[1] < 6 * took[0]


def test_changes_are_summed_row_by_row_and_faster_than_by_sorting():
    import time

    rng = np.random.default_rng(2)
    for dim, kind in ((16, np.float32), (5, np.float32), (16, np.float64)):
        m, rows, change = rng.normal(size=(300, dim)).astype(kind), rng.integers(0, 300, 900), rng.normal(size=(900, dim)).astype(kind)
        rows[:40] = 7
        times = np.bincount(rows, minlength=300)
        want = m.astype(np.float64)
        np.add.at(want, rows, change.astype(np.float64) * np.minimum(1, kernel.STEPS / times[rows])[:, None])
        kernel.scatter(m, rows, change)
        assert np.allclose(m, want, atol=1e-4)

    def by_sorting(m, rows, change):
        order = np.argsort(rows, kind="stable")
        at, first, times = np.unique(rows[order], return_index=True, return_counts=True)
        m[at] += np.add.reduceat(change[order], first, axis=0) * np.minimum(1.0, kernel.STEPS / times)[:, None].astype(change.dtype)

    m, rows, change = np.zeros((4000, 16), np.float32), rng.integers(0, 4000, 2048), rng.normal(size=(2048, 16)).astype(np.float32)
    took = []
    for f in (by_sorting, kernel.scatter):
        f(m, rows, change)
        began = time.process_time()
        for _ in range(100):
            f(m, rows, change)
        took.append(time.process_time() - began)
    assert took[1] < took[0] / 1.5


def test_many_shards_send_their_changes_together(spark, planted, monkeypatch):
    """Beyond 32 shards a task trains several and sends each row once; the vectors are those of a task for each shard."""
    docs, _, _, cfg = planted
    cfg, sent, merged = dataclasses.replace(cfg, passes=1, rounds_per_pass=1, shards=128), [], trainer._merged

    def counted(changed, state, dim):
        sent.append(changed.filter("word_id >= 0").agg(F.count(F.lit(1)).alias("n"), F.sum("touched").alias("t"), F.sum("touched_out").alias("o")).first())
        return merged(changed, state, dim)

    monkeypatch.setattr(trainer, "_merged", counted)
    got = []
    for each in (8, 1):
        monkeypatch.setattr(trainer, "TOGETHER", each)
        m = trainer.fit_cbow(docs, cfg)
        got.append(np.array([r["vec"] for r in m.vectors().orderBy("word_id").collect()]))
        assert m.log[0]["targets"] == 7200
    assert np.allclose(got[0], got[1], atol=1e-6)
    assert sent[0]["n"] <= 32 * 96 < sent[1]["n"] and sent[0]["t"] == sent[1]["t"] and sent[0]["o"] == sent[1]["o"]


def test_neural_steps_in_place_follow_the_gradient_in_less_time():
    import time

    from paircouple.operators import neural

    rng = np.random.default_rng(3)
    cfg = neural.Config()
    p = neural.started(3000, cfg)
    before, word = rng.integers(0, 3000, (20, 64, 2)), rng.integers(0, 3000, (20, 64))
    word[:, :5] = 9
    t, q, took, lost = neural.Trainer(p, 64), [x.copy() for x in p], [0.0, 0.0], [0.0, 0.0]
    for b, w in zip(before, word, strict=True):
        began = time.process_time()
        g, loss = neural.gradients(q, b, w)
        for x, dx in zip(q, g, strict=True):
            x -= 0.1 * dx
        middle = time.process_time()
        lost[0], lost[1] = lost[0] + loss, lost[1] + t.step(b, w, 0.1)
        took[0], took[1] = took[0] + middle - began, took[1] + time.process_time() - middle
    assert lost[1] == pytest.approx(lost[0], rel=1e-5)
    assert all(np.allclose(x, y, atol=1e-5) for x, y in zip(t.parameters(), q, strict=True))
    assert t.step(before[0, :3], word[0, :3], 0.0) > 0 and took[1] < took[0]


def test_rows_of_counts_and_their_products_take_little_memory(spark, monkeypatch):
    """Packed rows have the counts and values of the pairs, however often a share is added up; a product holds one row at a time."""
    import tracemalloc

    import pyarrow as pa

    from paircouple.operators import contexts, spectral

    rng = np.random.default_rng(5)
    text = spark.createDataFrame([(k, [int(x) for x in rng.integers(0, 1500, n) % 1100]) for k, n in enumerate((400, 1, 0, 700, 90))], "doc_id long, ids array<long>")
    want = {(r["a"], r["b"]): r["n"] for r in contexts.cooccurrence(text, 4).collect()}
    monkeypatch.setattr(contexts, "COUNTED", 50)
    monkeypatch.setattr(contexts, "WAITING", 9)
    monkeypatch.setattr(contexts, "LAID", 30)
    rows = contexts.cooccurrence(text, 4, rows=True)
    got, met = {}, Counter()
    for r in rows.collect():
        words, first, at, n = contexts.read(*r)
        each = np.repeat(words, np.diff(first, append=len(at)))
        got |= {(int(a), int(b)): int(k) for a, b, k in zip(each, at, n, strict=True)}
        met.update(dict(zip(words.tolist(), contexts.unpacked(r["totals"]).tolist(), strict=True)))
        assert len(at) <= 30
    assert got == want and all(met[a] == sum(n for (w, _), n in want.items() if w == a) for a in met)
    values = {(r["a"], r["b"]): r["ppmi"] for r in contexts.ppmi(contexts.cooccurrence(text, 4)).collect()}
    written, _, entries = contexts.ppmi(rows, rows=True)
    mine = {(int(a), int(b)): float(x) for batch in written.toArrow().to_batches() for words, first, at, xs in entries(batch) for a, b, x in zip(np.repeat(words, np.diff(first, append=len(at))), at, xs, strict=True) if x > 0}
    assert mine == {k: pytest.approx(x) for k, x in values.items()}
    dense = np.zeros((1100, 1100))
    for k, x in values.items():
        dense[k] = x
    v, s = spectral.right_vectors(written, 1100, 3, rounds=60, symmetric=entries)
    assert np.allclose(s, np.linalg.svd(dense)[1][:3], rtol=1e-4) and np.allclose(v.T @ v, np.eye(3), atol=1e-9)
    assert all((contexts.unpacked(contexts.packed(x)) == x).all() for x in (np.array([0, 255, 256, 1 << 51]), np.array([], np.int64)))
    ids = np.arange(300 * 5000, dtype=np.int32) % 5000
    batch = pa.RecordBatch.from_arrays([pa.ListArray.from_arrays(np.arange(0, len(ids) + 1, 5000, dtype=np.int32), ids), pa.ListArray.from_arrays(np.arange(0, len(ids) + 1, 5000, dtype=np.int32), np.ones(len(ids)))], ["ids", "xs"])
    tracemalloc.start()
    total = spectral.product(iter([batch]), np.ones((5000, 16)))
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert (total == 300 * 5000).all() and most < 20 << 20  # the products of all entries of the batch are 192 MB
    twice = pa.RecordBatch.from_arrays([pa.array([[1, 0, 1]], pa.list_(pa.int32())), pa.array([[1.0, 2.0, 3.0]])], ["ids", "xs"])
    assert spectral.product(iter([twice]), np.eye(2)).tolist() == [[4, 8], [8, 16]]


def test_text_is_looked_up_a_part_of_a_batch_at_a_time(monkeypatch):
    import pyarrow as pa

    from paircouple.operators import corpus

    monkeypatch.setattr(corpus, "TOGETHER", 4)
    b = pa.RecordBatch.from_arrays([pa.array(range(6)), pa.array([["a"] * n for n in (2, 2, 1, 9, 0, 3)])], ["doc_id", "words"])
    assert [p.column("doc_id").to_pylist() for p in corpus._cut(b)] == [[0, 1], [2], [3], [4, 5]] and not list(corpus._cut(b.slice(0, 0)))


def test_a_sweep_of_one_source_trains_no_other(spark, monkeypatch):
    from paircouple.plans import catalogue, learning

    fits = []
    monkeypatch.setattr(learning, "_SWEPT", {})
    monkeypatch.setattr(learning, "_SHARED", {})
    monkeypatch.setattr(learning, "RATES", (0.0, 0.02))
    monkeypatch.setattr(learning, "BANDS", {"dev": (1, 9)})
    monkeypatch.setattr(learning, "language_gold", lambda s, d, b: s.createDataFrame([("a", "b", 1.0), ("a", "c", 0.0), ("b", "c", 0.5)], "w1 string, w2 string, gold double"))

    class Fake:
        def __init__(self, s, d):
            self.s = s

        def fit(self, source, alpha):
            fits.append((source, alpha))
            v = self.s.createDataFrame([("a", [1.0, alpha]), ("b", [0.5, 1.0]), ("c", [0.1, 2.0])], "word string, vec array<double>")
            return type("M", (), {"vectors": lambda self: v})()

    monkeypatch.setattr(learning, "Experiment", Fake)
    one = catalogue.QUERIES["E4_sweep_gloss_synonym"]
    assert {(r["source"], r["alpha"]) for r in one(spark, "here").collect()} == {("gloss_synonym", 0.0), ("gloss_synonym", 0.02)}
    assert fits == [("list", 0.0), ("gloss_synonym", 0.02)]
    every = learning.sweep(spark, "here")
    assert {(r["source"], r["alpha"]) for r in every.collect()} == {(x, a) for x in learning.SOURCES for a in (0.0, 0.02)}
    assert len(fits) == 4
