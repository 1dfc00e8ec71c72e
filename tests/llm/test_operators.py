"""The ten operators on small tables: brute force, odd rows, ties, empty tables and clashing columns."""

import hashlib
import random
import zlib
from collections import Counter

import numpy as np
from paircouple import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from paircouple.llm import bitslice_topk, bpe_codec, gam_quality, jaccard_join, line_dedup, mixing, record_files, token_counts, toxicity, vptree

BPE, PIECES = (_tokenizer_assets.path(n) for n in ("byte_bpe_50k.json", "piece_bpe_32k.model"))
ODD = [None, "", " ", "a", "a  b\n\n c\t", "<|endoftext|>x<|endoftext|>", "日本 é😀", "it's 12 o'clock!\nwe'll go ", "same words here\nand here", "same words here\nand here", "x" * 30000, "w " * 20000, "a b", "\n", "l'été, naïf. ÀÉ!!"]
KIND = "doc_id long, text string, lang string, source string, n_chars long"


def table(spark, texts, ids=None):
    return spark.createDataFrame([(k, t, None if k == 1 else "en", f"src{k % 3}", len(t or "")) for k, t in zip(ids or range(len(texts)), texts)], KIND)


@pytest.fixture(scope="module")
def odd(spark):
    return table(spark, ODD).unionByName(table(spark, ["a b c"]).withColumn("doc_id", F.lit(None).cast("long"))).withColumns({"key": F.lit(1), "score": F.lit("s"), "rank": F.lit(2), "n": F.lit(0), "doc": F.lit("d")}).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], KIND)


def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(BPE)


def test_bpe_equals_the_library(spark, odd, empty):
    tok = library()
    rows = {r["doc_id"]: r for r in bpe_codec.encode_documents(odd, BPE).collect()}
    for k, t in [*enumerate(ODD), (None, "a b c")]:
        ids = tok.encode(t or "", add_special_tokens=False).ids
        want = hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(tok.decode(ids, skip_special_tokens=False).encode()).hexdigest()
        assert (rows[k]["n_tokens"], rows[k]["ids_sha256"], rows[k]["decoded_sha256"], rows[k]["same"]) == (len(ids), *want, True)
    assert bpe_codec.encode_documents(empty, BPE).count() == 0


def test_bpe_speculation_is_exact_on_random_words():
    c, tok, rng = bpe_codec.codec(BPE), library(), random.Random(2)
    texts = ["".join(rng.choice("aehinorst ,.é") for _ in range(rng.randrange(60))) for _ in range(400)]
    for t, raw in zip(texts, c.encode_batch(texts), strict=True):
        assert np.frombuffer(raw, "<u4").tolist() == tok.encode(t, add_special_tokens=False).ids
    assert 0 < c.failed < c.proposed


def test_records_read_back(spark, odd, empty):
    tok = library()
    rows = {r["doc_id"]: r for r in record_files.written_and_read(spark, odd, BPE).collect()}
    start = 0
    for k, t in [(None, "a b c"), *enumerate(ODD)]:
        ids = [*tok.encode(t or "", add_special_tokens=False).ids, 0]
        assert (rows[k]["start"], rows[k]["n_tokens"], rows[k]["ids_crc32"]) == (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)
    assert record_files.written_and_read(spark, empty, BPE).count() == 0


def test_records_find_damage_and_shuffled_places(tmp_path):
    import io

    payloads = [record_files.payload_of(k, bytes(range(k)), 2) for k in (2, 4, 6)]
    body = b"".join(map(record_files.framed, payloads))
    assert list(record_files.unframed(io.BytesIO(body), 5)) == payloads
    assert record_files.read_at(io.BytesIO(body), 16 + len(payloads[0]), len(payloads[1])) == payloads[1]
    broken = bytearray(body)
    broken[15] ^= 1
    with pytest.raises(ValueError):
        list(record_files.unframed(io.BytesIO(bytes(broken))))
    with pytest.raises(ValueError):
        list(record_files.unframed(io.BytesIO(body[:-1])))


def test_counts_equal_a_unigram_tokenizer(spark, odd, empty):
    import sentencepiece
    from tokenizers import Tokenizer, models

    m = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    u = Tokenizer(models.Unigram([(m.id_to_piece(i), float(m.get_score(i))) for i in range(m.get_piece_size()) if not m.is_control(i)], 0, True))
    got = {r["doc_id"]: r["n_tokens"] for r in token_counts.count_tokens(odd, PIECES).collect()}
    for k, t in enumerate(ODD):
        assert got[k] == (len(u.encode("▁" + t.replace(" ", "▁"), add_special_tokens=False).ids) if t else 0), t
    assert token_counts.count_tokens(empty, PIECES).count() == 0


def test_line_dedup_keeps_first_copies(spark, odd, empty):
    long = " ".join(f"w{i}" for i in range(60))
    halves = "\n".join([" ".join(f"a{i}" for i in range(30)), " ".join(f"b{i}" for i in range(30))])
    docs = table(spark, [f"x\n{long}\ny", f"{long}\nz", halves, f"q\n{halves}\nr", "short\nline", "short\nline", long])
    got = {r["doc_id"]: r["text"] for r in line_dedup.dedup_lines(docs).collect()}
    assert got == {0: f"x\n{long}\ny", 1: "z", 2: halves, 3: "q\nr", 4: "short\nline", 5: "short\nline", 6: ""}
    out = line_dedup.dedup_lines(odd)
    assert out.count() == len(ODD) + 1 and set(odd.columns) <= set(out.columns)
    assert line_dedup.dedup_lines(empty).count() == 0


def test_line_dedup_of_lines_that_repeat_in_one_document(spark):
    line = " ".join(f"w{i}" for i in range(20))
    got = line_dedup.dedup_lines(table(spark, ["\n".join([line] * 9)])).first()
    assert got["text"] == "\n".join([line])


def test_line_table_digests_a_text_before_it_makes_lines(spark):
    plan = line_dedup.line_table(table(spark, ["a\nb"]))._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("md5(") == 2 and plan.index("Generate") < plan.index("md5(cast(text")


@pytest.mark.parametrize("space", [" ", "\t", "\u00a0", " \t  ", "\u3000"])
def test_line_dedup_counts_words_between_any_white_space(spark, space):
    passage = space.join(f"v{i}" for i in range(60))
    docs = table(spark, [f"first\n{passage}", f"second\n{passage}"])
    assert {r["doc_id"]: r["text"] for r in line_dedup.dedup_lines(docs).collect()} == {0: f"first\n{passage}", 1: "second"}
    short = space.join(f"v{i}" for i in range(49))
    assert line_dedup.dedup_lines(table(spark, [f"first\n{short}", f"second\n{short}"])).filter("size(dedup_runs) > 0").count() == 0


def test_mixing_shares_out_by_weight(spark, odd, empty):
    docs = table(spark, ["w " * 10] * 300)
    levels = {"source": F.col("source")}
    w = spark.createDataFrame([("src0", 2), ("src1", 1), ("src2", 1)], "source string, weight long")
    got = {r["mix_source"]: r["t"] for r in mixing.mixed(docs, levels, 1000, {"source": w}).groupBy("mix_source").agg(F.sum("mix_tokens").alias("t")).collect()}
    assert got == {"src0": 500, "src1": 250, "src2": 250}
    # src0 has 1000 tokens; what it lacks goes to its siblings.
    got = {r["mix_source"]: r["t"] for r in mixing.mixed(docs, levels, 2400, {"source": w}).groupBy("mix_source").agg(F.sum("mix_tokens").alias("t")).collect()}
    assert got == {"src0": 1000, "src1": 700, "src2": 700}
    twice = mixing.mixed(docs, levels, 6000, epochs=2)
    assert twice.agg(F.sum(F.col("mix_tokens") * F.col("mix_copies"))).first()[0] == 6000
    assert mixing.mixed(odd, {"lang": F.col("lang"), "source": F.col("source")}, 0.5).count() > 0
    assert mixing.mixed(empty, levels, 0.5).count() == 0


def brute_links(texts):
    sets = [{" ".join(w[i : i + 5]) for i in range(max(len(w) - 4, 1))} if (w := (t or "").lower().split()) else set() for t in texts]
    n = len(texts)
    link = [[a != b and bool(sets[a]) and bool(sets[b]) and len(sets[a] & sets[b]) / len(sets[a] | sets[b]) >= 0.8 for b in range(n)] for a in range(n)]
    cls = list(range(n))
    for _ in range(n):
        cls = [min([cls[a], *(cls[b] for b in range(n) if link[a][b])]) for a in range(n)]
    return {a: (cls[a], sum(link[a])) for a in range(n)}


@pytest.mark.parametrize("block", [400_000, 3_000])
def test_jaccard_join_equals_brute_force(spark, block, monkeypatch):
    monkeypatch.setattr(jaccard_join, "BLOCK", block)
    rng = random.Random(5)
    base = [[f"w{rng.randrange(400)}" for _ in range(rng.randrange(30, 120))] for _ in range(12)]
    texts = [" ".join(b) for b in base]
    for b in base[:6]:
        for _ in range(8):
            c = list(b)
            for _ in range(rng.randrange(4)):
                c[rng.randrange(len(c))] = f"z{rng.randrange(99)}"
            texts.append(" ".join(c))
    texts += [None, "", "a b", "a b", "A  b", "one"]
    got = {r["doc_id"]: (r["class_id"], r["n_links"]) for r in jaccard_join.near_duplicates(table(spark, texts)).collect()}
    assert got == brute_links(texts)


def test_jaccard_join_odd_rows(spark, odd, empty):
    assert jaccard_join.near_duplicates(odd).count() == len(ODD) + 1
    assert jaccard_join.near_duplicates(empty).count() == 0
    kept = jaccard_join.one_of_each(odd.unionByName(odd))
    assert kept.columns == odd.columns and kept.filter("doc_id in (8, 9)").count() == 1


def vectors(spark, n=400, dim=8, seed=1):
    v = np.random.default_rng(seed).normal(size=(n, dim)).astype(np.float32)
    v[5:40] = v[5]
    rows = [(k, [float(x) for x in r]) for k, r in enumerate(v)]
    odd = [(n, None), (n + 1, []), (n + 2, [0.0] * dim), (n + 3, [float("nan")] * dim), (n + 4, [None] * dim), (None, [1.0] * dim), rows[7]]
    return v.astype(np.float64), spark.createDataFrame(rows + odd, "vec_id long, embedding array<float>")


def test_exact_top_k(spark):
    v, df = vectors(spark)
    x = np.floor(256 * np.vstack([v, np.zeros((3, 8))])).astype(np.int64)
    ids = np.array([*range(400), 402])
    x = x[ids]
    got = {}
    for r in bitslice_topk.exact_top_k(df, F.col("id") % 50 == 0, block_rows=100, pack_rows=3).collect():
        got.setdefault(r["query_id"], {})[r["rank"]] = (r["vec_id"], r["score"])
    for q in range(0, 401, 50):
        if q < 400:
            s = x @ x[q]
            order = [k for k in np.lexsort((ids, -s)) if ids[k] != q][:5]
            assert [got[q][k] for k in range(1, 6)] == [(ids[k], s[k]) for k in order]


def test_vantage_point_trees_with_factor_one_are_exact(spark):
    v, df = vectors(spark)
    got = {}
    for r in vptree.nearest_neighbours(df, F.col("id") % 20 == 0, factor=1.0, shard_rows=150, pack_rows=7).collect():
        got.setdefault(r["query_id"], {})[r["rank"]] = (r["vec_id"], r["score"])
    assert set(got) == set(range(0, 400, 20))
    for q in got:
        s = np.array([float((row * v[q]).sum()) for row in v])
        order = [k for k in np.lexsort((np.arange(400), -s)) if k != q][:20]
        assert [got[q][k][0] for k in range(1, 21)] == order
        assert np.allclose([got[q][k][1] for k in range(1, 21)], s[order])


@pytest.mark.parametrize("sigma, outlier", [(0.0, 1.0), (0.0, 3.0), (0.0, 10.0), (0.5, 1.0), (0.5, 30.0)])
def test_vantage_point_trees_find_most_neighbours_whatever_the_norms(sigma, outlier):
    draw, n = np.random.default_rng(0), 4000
    v = draw.normal(size=(n, 64))
    v *= (np.exp(sigma * draw.normal(size=n)) / np.linalg.norm(v, axis=1))[:, None]
    v[17] *= outlier
    asked = np.arange(0, n, 80)
    scores = v[asked] @ v.T
    scores[np.arange(len(asked)), asked] = -np.inf
    found = vptree.nearest(vptree.grown(np.arange(n), v), asked, v[asked])
    hits = [len(set(i.tolist()) & set(np.argsort(-s)[:20].tolist())) for (_, i, _), s in zip(found, scores, strict=True)]
    assert np.mean(hits) / 20 >= 0.9


def test_vectors_of_an_empty_table(spark):
    none = spark.createDataFrame([], "vec_id long, embedding array<float>")
    assert bitslice_topk.exact_top_k(none, F.col("id") % 50 == 0).count() == 0
    assert vptree.nearest_neighbours(none, F.col("id") % 20 == 0).count() == 0


@pytest.mark.parametrize("fit, score, label, floor", [(gam_quality.fitted, gam_quality.quality, "quality", 0.93), (toxicity.fitted, toxicity.toxicity, "toxic", 0.88)])
def test_classifiers(spark, odd, empty, fit, score, label, floor):
    d = "/root/testdata/sf0.01"
    docs, labels = (spark.read.parquet(f"{d}/{t}.parquet") for t in ("documents", "labels"))
    model = fit(docs, labels)
    held = score(docs, model).filter("held_out").join(labels, "doc_id").select("predicted", label, "score").collect()
    assert np.mean([r["predicted"] == r[label] for r in held]) >= floor
    assert all(0 <= r["score"] <= 1 for r in held)
    assert score(odd, model).count() == len(ODD) + 1
    assert score(odd, model, keep=True).columns[: len(odd.columns)] == odd.columns
    assert score(empty, model).count() == 0
    nothing = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert score(odd, fit(odd, nothing)).count() == len(ODD) + 1


def test_additive_model_learns_an_interaction():
    rng = np.random.default_rng(0)
    x = rng.random((3000, 3))
    y = ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.5)).astype(float)
    m = gam_quality.AdditiveModel().fit(x[:2000], y[:2000])
    assert ((m.predict(x[2000:]) > 0.5) == y[2000:]).mean() > 0.9


def test_isotonic_steps_rise():
    x = np.array([1.0, 2, 3, 4, 5, 6])
    f = toxicity.Isotonic().fit(x, np.array([0.0, 1, 0, 1, 0, 1]))
    assert (np.diff(f(x)) >= 0).all() and f(x).mean() == pytest.approx(0.5)


def slow_additive(m, x):
    """The score of one row, looked up a table at a time."""
    b = [sum(v >= e for e in edges) for v, edges in zip(x, m.edges)]
    total = m.start + sum(t[k] for t, k in zip(m.tables, b))
    for i, j, t in m.pairs:
        total += t[min(b[i] * 8 // len(m.tables[i]), 7)][min(b[j] * 8 // len(m.tables[j]), 7)]
    return 1 / (1 + np.exp(-total))


def slow_trees(m, x):
    """The score of one row, down each tree a node at a time, and through the calibration."""
    b, total = [sum(v >= e for e in edges) for v, edges in zip(x, m.trees.edges)], m.trees.start
    for *levels, leaves in m.trees.trees:
        node = 0
        for feature, cut in levels:
            node = 2 * node + (b[feature[node]] > cut[node])
        total += leaves[node]
    if m.calibration.x is None:
        return 1 / (1 + np.exp(-total))
    at = np.interp(total, m.calibration.x, m.calibration.y)
    return min(max(at, 0.0), 1.0)


@pytest.mark.parametrize("name", ["quality", "toxic"])
def test_every_row_has_the_score_of_a_plain_evaluation(spark, name):
    d = "/root/testdata/sf0.01"
    docs, labels = (spark.read.parquet(f"{d}/{t}.parquet") for t in ("documents", "labels"))
    mod, slow, feats = (gam_quality, slow_additive, lambda m: gam_quality.features) if name == "quality" else (toxicity, slow_trees, lambda m: m.features)
    m = mod.fitted(docs, labels)
    at = mod.THRESHOLD
    rows = {r["doc_id"]: r for r in getattr(mod, "quality" if name == "quality" else "toxicity")(docs, m).collect()}
    texts = docs.select("doc_id", "text").collect()
    assert len(rows) == len(texts)
    for r in texts:
        want = slow(m, feats(m)(r["text"] or ""))
        got = rows[r["doc_id"]]
        assert got["score"] == pytest.approx(want, abs=1e-9) and got["predicted"] == int(got["score"] >= at)
        assert got["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0)


def test_forest_goes_as_deep_as_the_links_need(spark):
    """Copies that are close stop the shortening early; links near the threshold carry it on. Both find every link."""
    rng = random.Random(11)

    def copies(changed):
        texts = []
        for _ in range(14):
            base = [f"w{rng.randrange(5000)}" for _ in range(100)]
            for _ in range(40):
                c = list(base)
                for at in range(0, changed):
                    c[at] = f"z{rng.randrange(10**6)}"
                texts.append(" ".join(c))
        return texts

    found = {}
    # Changed words at the beginning: two copies that differ in k of 100 words there share 96 - k of their 96 + k shingles.
    for kind, texts in (("near", copies(1)), ("far", copies(10))):
        depths = []
        got = {r["doc_id"]: (r["class_id"], r["n_links"]) for r in jaccard_join.near_duplicates(table(spark, texts), depths=depths).collect()}
        assert got == brute_links(texts)
        found[kind] = depths
    assert found["near"][0] == found["far"][0] == jaccard_join.LONGEST
    assert len(found["far"]) > len(found["near"]) and found["far"][-1] >= jaccard_join.shortest_prefix()
    none = np.zeros(jaccard_join.BINS)
    assert [jaccard_join.enough(none, d) for d in (6, 5, 4, 3)] == [False, False, True, True]
    assert not jaccard_join.enough(np.eye(1, jaccard_join.BINS)[0] * 1e6, 4)


NAMES = {
    "mixing": ["whole", "rest", "cut", "before", "found", "used", "bucket", "draw", "digest", "tokens", "id", "level_0", "mix_where", "mix_draw", "mix_tokens", "mix_copies", "mix_source", "last_draw", "t", "weight", "can", "budget", "up", "MIX_TOKENS"],
    "jaccard": ["__key", "__id", "__own", "own_key", "kept_key", "kept_id", "key", "class_id", "n_links", "labels", "copies", "least", "Kept_Id"],
    "lines": ["__dedup_key", "dedup_key", "dedup_doc", "dedup_runs", "dedup_lines", "doc", "n", "h", "w", "rank", "isle", "DEDUP_RUNS"],
    "scored": ["__score", "__predicted", "__text", "score", "predicted", "whole_text", "held_out", "y", "turn"],
}


def test_columns_of_any_name_pass(spark):
    docs = table(spark, ["one two three"] * 3 + ["w " * 60 + "\nx", "w " * 60 + "\ny", "q " * 30])
    model = toxicity.fitted(docs, spark.createDataFrame([], "doc_id long, toxic int"))
    runs = {
        "mixing": lambda d: mixing.mixed(d, {"source": F.col("source")}, 1000),
        "jaccard": jaccard_join.one_of_each,
        "lines": line_dedup.dedup_lines,
        "scored": lambda d: toxicity.toxicity(d, model, keep=True),
    }
    for kind, run in runs.items():
        extra = list({n.lower(): n for n in NAMES[kind]}.values())
        more = docs.withColumns({n: F.concat(F.lit(f"{n}:"), F.col("doc_id").cast("string")) for n in extra})
        out = run(more)
        assert out.columns[: len(more.columns)] == more.columns, kind
        rows = out.select("doc_id", *[F.col(f"`{n}`") for n in extra]).collect()
        assert rows and all(r[n] == f"{n}:{r['doc_id']}" for r in rows for n in extra), kind
        plain = run(docs)
        assert sorted(map(tuple, out.select(*docs.columns).collect()), key=str) == sorted(map(tuple, plain.select(*docs.columns).collect()), key=str), kind
    assert line_dedup.marks(["dedup_runs", "x"]) == ("dedup_lines", "_dedup_runs")
    assert mixing.added(["mix_tokens"], ["a"]) == ["_mix_tokens", "mix_copies", "mix_a"]


def test_mixing_places_the_cut_like_a_sorted_list(spark):
    rng = random.Random(3)
    texts = ["w " * rng.randrange(0, 9) for _ in range(900)] + ["same text here"] * 5
    ids = [*range(900), None, None, 7, 7, 8]
    docs = spark.createDataFrame([(i, t, "en", "a" if k % 3 else "b", 0) for k, (i, t) in enumerate(zip(ids, texts))], KIND)
    for total in (0, 1, 500, 1700, 2500, 10_000):
        got = sorted(map(tuple, mixing.mixed(docs, {"source": F.col("source")}, total).select("source", F.coalesce("doc_id", F.lit(-1)), "text").collect()))
        by = {s: sorted(((hashlib.md5(f"1:1:{'' if i is None else i}".encode()).hexdigest(), hashlib.md5(t.encode()).hexdigest(), len(t.split()), -1 if i is None else i, t) for k, (i, t) in enumerate(zip(ids, texts)) if ("a" if k % 3 else "b") == s)) for s in "ab"}
        held = {s: sum(r[2] for r in rows) for s, rows in by.items()}
        share = {s: min(held[s], max(total // 2, total - held["b" if s == "a" else "a"])) for s in "ab"}
        want = []
        for s, rows in by.items():
            if share[s] == held[s] and held[s]:
                want += [(s, r[3], r[4]) for r in rows]
                continue
            used, k = 0, 0
            while k < len(rows) and share[s]:
                same = [r for r in rows[k:] if r[:2] == rows[k][:2]]
                used += sum(r[2] for r in same)
                if used > share[s]:
                    break
                want += [(s, r[3], r[4]) for r in same]
                k += len(same)
        assert got == sorted(want), total


def test_approximate_search_as_shipped_meets_its_recall(spark):
    v = np.random.default_rng(2).normal(size=(3000, 64)).astype(np.float32)
    v /= np.linalg.norm(v, axis=1)[:, None]
    df = spark.createDataFrame([(k, [float(x) for x in r]) for k, r in enumerate(v)], "vec_id long, embedding array<float>")
    got: dict[int, set] = {}
    for r in vptree.nearest_neighbours(df, F.col("id") % 20 == 0).collect():
        got.setdefault(r["query_id"], set()).add(r["vec_id"])
    s = v[::20].astype(np.float64) @ v.T.astype(np.float64)
    s[np.arange(150), np.arange(0, 3000, 20)] = -np.inf
    hits = [len(got[20 * k] & set(np.argsort(-row)[:20].tolist())) for k, row in enumerate(s)]
    assert len(got) == 150 and np.mean(hits) / 20 >= 0.9


def test_lines_that_are_everywhere_are_spread(spark, monkeypatch):
    monkeypatch.setattr(line_dedup, "HOT", 4)
    passage = "\n".join(" ".join(f"p{i}{k}" for i in range(12)) for k in range(6))
    texts = [f"{passage}\nown {k}" for k in range(40)] + [f"common\nline {k}\ncommon" for k in range(40)]
    rows = table(spark, texts)
    got = {r["doc_id"]: r["text"] for r in line_dedup.dedup_lines(rows).collect()}
    assert got == brute_lines(list(enumerate(texts)))


def brute_lines(rows, least=50):
    """Texts by id without the lines of every stretch, shortest at its start or at its end, that starts elsewhere earlier."""
    docs = {i: t.split("\n") for i, t in sorted(rows)}
    marks = []
    for i, lines in docs.items():
        w = [len(x.split()) for x in lines]
        for a in range(len(lines)):
            b = next((b for b in range(a, len(lines)) if sum(w[a : b + 1]) >= least), None)
            if b is not None:
                marks.append((i, a, b))
        for b in range(len(lines)):
            a = next((a for a in range(b, -1, -1) if sum(w[a : b + 1]) >= least), None)
            if a is not None:
                marks.append((i, a, b))
    first = {}
    for i, a, b in sorted(set(marks)):
        first.setdefault(tuple(docs[i][a : b + 1]), (i, a))
    gone = {(i, n) for i, a, b in set(marks) if first[tuple(docs[i][a : b + 1])] != (i, a) for n in range(a, b + 1)}
    return {i: "\n".join(x for n, x in enumerate(lines) if (i, n) not in gone) for i, lines in docs.items()}


def brute_budgets(can, weight, total):
    """Shares of siblings: those that can't take their share take all, the others share the rest by weight, rounded down."""
    left, out, w = total, {}, sum(weight.values())
    for k in sorted(can, key=lambda k: (can[k] / weight[k], k)):
        if can[k] * w <= weight[k] * left:
            out[k], left, w = can[k], left - can[k], w - weight[k]
        else:
            return out | {j: min(can[j], left * weight[j] // w) for j in can if j not in out}
    return out


def test_pipeline_stages_equal_brute_force(spark):
    """Each stage on what the one before has kept, against plain Python."""
    import re

    import corpus_pipeline

    d = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    columns, stages = docs.columns, dict(corpus_pipeline.STAGES)
    assert list(stages) == ["toxicity", "line_dedup", "ngram_jaccard_join", "mixing", "bpe_encoding"]
    texts = lambda df: {r["doc_id"]: r["text"] for r in df.select("doc_id", "text").collect()}

    def ran(name, df):
        out = stages[name](spark, df, d)
        if name != "bpe_encoding":
            assert out.columns == columns
        return out.cache()

    model = toxicity.fitted(docs, spark.read.parquet(f"{d}/labels.parquet"))
    kept = ran("toxicity", docs)
    assert texts(kept) == {i: t for i, t in texts(docs).items() if slow_trees(model, model.features(t or "")) < toxicity.THRESHOLD}
    lines = ran("line_dedup", kept)
    before = {i: t for i, t in texts(kept).items() if t}
    want = {i: t for i, t in brute_lines(list(before.items())).items() if t or not before[i]} | {i: t for i, t in texts(kept).items() if not t}
    assert texts(lines) == want
    groups = ran("ngram_jaccard_join", lines)
    ids = sorted(want)
    links = brute_links([want[i] for i in ids])
    assert set(texts(groups)) == {ids[k] for k, (c, _) in links.items() if c == k}
    mix = ran("mixing", groups)
    rows = [r.asDict() for r in groups.collect()]
    for r in rows:
        number = re.search(r"\d+", r["source"] or "")
        r["leaf"] = (f"domain{int(number[0]) % 4 if number else 0}", r["lang"] or "", r["source"] or "")
        r["n"] = len((r["text"] or "").split())
    total = int(sum(r["n"] for r in rows) * corpus_pipeline.MIX_FRACTION)
    can = {}
    for r in rows:
        for k in range(4):
            can[r["leaf"][:k]] = can.get(r["leaf"][:k], 0) + r["n"]
    budget = {(): total}
    for k in range(1, 4):
        for up in [x for x in list(budget) if len(x) == k - 1]:
            below = {x: c for x, c in can.items() if len(x) == k and x[:-1] == up}
            budget |= brute_budgets(below, dict.fromkeys(below, 1), budget[up])
    chosen = set()
    for leaf in {r["leaf"] for r in rows}:
        own = [r for r in rows if r["leaf"] == leaf]
        used = 0
        if budget[leaf] == can[leaf]:
            chosen |= {r["doc_id"] for r in own if can[leaf]}
            continue
        for r in sorted(own, key=lambda r: hashlib.md5(f"1:1:{r['doc_id']}".encode()).hexdigest()):
            used += r["n"]
            if used > budget[leaf] or not budget[leaf]:
                break
            chosen.add(r["doc_id"])
    assert set(texts(mix)) == chosen
    tok = library()
    for r in ran("bpe_encoding", mix).collect():
        ids_ = tok.encode(texts(mix)[r["doc_id"]] or "", add_special_tokens=False).ids
        assert np.frombuffer(r["ids"], "<u4").tolist() == ids_


def test_tokenizer_files_of_another_kind_are_refused(tmp_path):
    import json

    spec = json.load(open(BPE, encoding="utf-8"))
    spec["pre_tokenizer"] = {"type": "Whitespace"}
    (tmp_path / "other.json").write_text(json.dumps(spec), encoding="utf-8")
    with pytest.raises(ValueError):
        bpe_codec.Codec(str(tmp_path / "other.json"))


def test_record_files_of_rows_that_share_an_id(spark):
    docs = table(spark, ["same"] * 30 + ["b", "a"] * 10).withColumn("doc_id", F.when(F.col("doc_id") < 30, F.lit(None)).otherwise(F.lit(5)).cast("long"))
    rows = record_files.written_and_read(spark, docs, BPE).orderBy("start").collect()
    assert [r["doc_id"] for r in rows] == [None] * 30 + [5] * 20
    upto = 0
    for r in rows:
        assert r["start"] == upto
        upto += r["n_tokens"]


def test_a_pack_of_queries_walks_a_tree_together(monkeypatch):
    """A leaf is met once by those whose nearest it is and once by all others that reach it, however many queries a pack has."""
    rng = np.random.default_rng(8)
    v = rng.normal(size=(2000, 8))
    v /= np.linalg.norm(v, axis=1)[:, None]
    tree = vptree.grown(np.arange(2000), v, 5, leaf=16)
    met, own = [], vptree.Walk.meet
    monkeypatch.setattr(vptree.Walk, "meet", lambda self, node, who: met.append(node) or own(self, node, who))
    found = vptree.nearest(tree, np.arange(0, 2000, 20), v[::20], 5, 1.0)
    assert max(Counter(met).values()) <= 2
    for k, ids, scores in found:
        s = v @ v[k]
        s[k] = -9
        assert ids.tolist() == np.argsort(-s, kind="stable")[:5].tolist() and np.allclose(scores, s[ids])
