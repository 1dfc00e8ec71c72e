"""Miners on sentences of our own."""

from collections import Counter

import pytest
from pyspark.sql import functions as F

from paircouple.operators import corpus, entries, lists, pairs
from paircouple.plans import catalogue


def sents(spark, *texts):
    return corpus.sentences(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"))


def found(df):
    return [tuple(r["entries"]) for r in df.collect()]


@pytest.mark.parametrize(
    "text, want",
    [
        ("red, green, blue, yellow", [("red", "green", "blue", "yellow")]),
        ("a, b", []),
        ("red, one two three four five, green, blue, pink", [("green", "blue", "pink")]),
        (None, []),
        ("", []),
        ("%%%, ###, ***", []),
        ("été, À la carte, naïf", [("été", "à la carte", "naïf")]),
    ],
)
def test_comma_runs(spark, text, want):
    assert found(lists.comma_runs(sents(spark, text))) == want


def test_patterns_drop_their_markers(spark):
    assert found(lists.pattern_lists(sents(spark, "The kits include hammers, saws, and drills."), "inclusion")) == [("hammers", "saws", "drills")]
    like = lists.pattern_lists(sents(spark, "Tools like pliers, files, clamps are sold."), "comparison").first()
    assert (like["hyper"], like["entries"]) == ("tools", ["pliers", "files", "clamps"])
    such = lists.pattern_lists(sents(spark, "Metals such as iron, zinc and tin are heavy."), "exemplification").first()
    assert (such["hyper"], such["entries"]) == ("metals", ["iron", "zinc", "tin"])
    assert found(lists.coordinations(sents(spark, "salt and pepper and oil"))) == [("salt", "pepper", "oil")]


def test_edges_keep_the_words_beside_the_comma(spark):
    row = sents(spark, "Now we packed up some apples, dried pears").select(lists.trimmed_edges(F.col("sent")).alias("e")).first()
    assert row["e"] == ["packed up some apples", "dried pears"]


def test_long_lists_are_capped(spark):
    one = spark.createDataFrame([([str(i) for i in range(473)],)], "entries array<string>")
    assert lists.capped(one).count() == 0
    assert len(lists.capped(one, 50, "sample").first()["entries"]) == 50


def test_list_pairs_are_all_directed_pairs(spark):
    one = spark.createDataFrame([(["a", "b", "c", "d"],)], "entries array<string>")
    assert pairs.from_lists(one).count() == 12
    assert pairs.from_lists(one, directed="once").count() == 6


@pytest.mark.parametrize("directed", ["both", "once"])
def test_pairs_of_long_lists_are_whole(spark, directed):
    some = [[f"{k}x{i} {i % 7}" for i in range(n)] for k, n in enumerate((1, 2, 32, 33, 64, 65, 473))] + [[]]
    want = Counter((a, b) for e in some for i, x in enumerate(e) for j, y in enumerate(e) if (i < j if directed == "once" else i != j) for a in x.split() for b in y.split())
    got = pairs.from_lists(spark.createDataFrame([(e,) for e in some], "entries array<string>"), directed=directed)
    assert {(r["wt"], r["wr"]): r["count"] for r in got.groupBy("wt", "wr").count().collect()} == want


def test_list_queries_keep_long_lists(spark, tmp_path):
    entries_ = [f"w{i}" for i in range(60)]
    spark.createDataFrame([(1, "en", ", ".join(entries_))], "doc_id long, lang string, text string").write.parquet(str(tmp_path / "documents.parquet"))
    weights = {(r["wt"], r["wr"]): r["weight"] for r in catalogue.QUERIES["P3_list_pairs"](spark, str(tmp_path)).collect()}
    assert weights == {(a, b): 1 for a in entries_ for b in entries_ if a != b}
    assert [(r["pattern"], r["n"]) for r in catalogue.QUERIES["LM12_union"](spark, str(tmp_path)).collect()] == [("comma", 1)]


def test_tagged_entries(spark):
    one = spark.createDataFrame([("<entry><hw>Mend</hw><def>to put right <note>old use</note></def><def>to sew up</def><syn>repair, mend, fix</syn></entry>",)], "entry string")
    kept, cut = (entries.tagged_entries(one, inner=i).first() for i in ("unwrap", "delete"))
    assert kept["defs"] == ["to put right old use", "to sew up"]
    assert cut["defs"] == ["to put right", "to sew up"]
    assert kept["syns"] == ["repair", "mend", "fix"]
    clean = pairs.cleaned(pairs.from_synonyms(entries.synonyms(entries.tagged_entries(one))))
    assert {r["wr"] for r in clean.collect()} == {"repair", "fix"}
