"""Deleting repeated runs of lines, by a suffix array that is built with distributed prefix doubling.

Every document is a sequence of line ids. Prefix doubling ranks all suffixes by their first 1, 2, 4,
... lines: the rank over 2m lines is the order of the pair of ranks over m lines, at the line itself
and m lines on. Suffixes of equal rank over m lines are one interval of longest common prefix >= m
in the suffix array; an interval of one suffix repeats nothing and leaves the tables, so each level
holds only what still repeats. Any stretch of e lines is named exactly by e and the ranks of the two
blocks of 2^k <= e lines at its start and its end.

A run of lines is a repeat if it holds ``min_words`` words or more and the same run starts earlier,
in order of (document id, digest of the text, line). All lines of all repeats go. A line belongs to
one if and only if it lies in a stretch that has an earlier copy and is the shortest one of
``min_words`` words from its first line on, or the shortest up to its last line. So these stretches
are all that has to be looked up, and their unions are the maximal repeated runs.

Only DataFrame operations are used. Odd rows: a null text stays null, an empty one stays empty; a
null id sorts first; rows with equal id and text are one document and share its result, each row
stays; columns other than the text pass through whatever their names.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .. import scratch
from .columns import unused

MIN_WORDS = 50
#: A key of more than one in so many rows is hot: there are fewer such keys than this, so they are broadcast.
HOT = 1000


def _key(id_col: str, text_col: str) -> Column:
    return F.struct(F.col(id_col).alias("id"), F.unhex(F.md5(F.col(text_col).cast("string"))).alias("digest"))


def line_table(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc, n (from 0), h (128-bit digest of the line), w (its words); a row for each line."""
    text = F.col(text_col).cast("string")
    # Spark computes columns beside a generator once for each row it gives: the digest of a whole text belongs before it.
    keyed = docs.filter(text.isNotNull()).select(_key(id_col, text_col).alias("doc"), F.split(text, "\n").alias("lines"))
    lines = keyed.select("doc", F.posexplode_outer("lines").alias("n", "line"))
    return lines.select("doc", "n", F.unhex(F.md5("line")).alias("h"), word_count(F.col("line")).alias("w"))


def word_count(line: Column) -> Column:
    """Words of a line: its runs of characters that are not white space of any script."""
    return F.regexp_count(line, F.lit(r"(?U)\S+"))


def _ranked(keys: DataFrame, by: list[str]) -> DataFrame:
    """Numbers that follow the order of ``by``, without gathering the keys in one task."""
    return keys.repartitionByRange(*by).sortWithinPartitions(*by).withColumn("rank", F.monotonically_increasing_id())


def _looked_up(rows: DataFrame, keys: DataFrame, on: list[str], name: str, hot: int, spread: list[str]) -> DataFrame:
    """``rows`` with the column ``name`` of ``keys`` (distinct in ``on``, with their rows counted in c), where they have one.

    Keys of more than ``hot`` rows, of which there are fewer than HOT, are broadcast; their rows are dealt out by
    ``spread`` in the join with all other keys, so that no task holds a key that is everywhere.
    """
    if not keys.filter(F.col("c") > hot).limit(1).count():
        return rows.join(keys.select(*on, name).hint("shuffle_hash"), on)
    big = keys.filter(F.col("c") > hot).select(*on, F.col(name).alias("big"))
    small = keys.filter(F.col("c") <= hot).select(*[F.col(k).alias(f"k{i}") for i, k in enumerate(on)], F.lit(False).alias("k_hot"), F.col(name).alias("small"))
    marked = rows.join(F.broadcast(big), on, "left").withColumn("hot", F.col("big").isNotNull())
    met = F.col("hot") == F.col("k_hot")
    for i, k in enumerate(on):
        own = F.col(k)
        if i == len(on) - 1:
            dealt = F.xxhash64(*spread).cast("string").cast("binary") if rows.schema[k].dataType.typeName() == "binary" else F.xxhash64(*spread).cast(rows.schema[k].dataType)
            own = F.when(F.col("hot"), dealt).otherwise(own)
        met &= own == F.col(f"k{i}")
    return marked.join(small.hint("shuffle_hash"), met, "left").withColumn(name, F.coalesce("big", "small")).filter(F.col(name).isNotNull()).drop("big", "small", "hot", "k_hot", *[f"k{i}" for i in range(len(on))])


def repeated_islands(lines: DataFrame, min_words: int) -> tuple[DataFrame, list[str]]:
    """Lines that occur twice or more, in stretches of such lines with ``min_words`` words or more: doc, n, rank, w, isle; and what they are read from."""
    keys, path = scratch.written(_ranked(lines.groupBy("h").agg(F.count(F.lit(1)).alias("c")).filter("c > 1"), ["h"]), "line-keys")
    hot = (keys.agg(F.sum("c")).first()[0] or 0) // HOT
    in_doc = Window.partitionBy("doc").orderBy("n")
    isle = Window.partitionBy("doc", "isle")
    found = _looked_up(lines, keys, ["h"], "rank", hot, ["doc", "n"])
    kept = found.select("doc", "n", "rank", "w").repartition("doc").dropDuplicates(["doc", "n"]).withColumn("isle", F.col("n") - F.row_number().over(in_doc))
    return kept.withColumn("words", F.sum("w").over(isle)).filter(F.col("words") >= min_words).select("doc", "n", "rank", "w", "isle"), [path]


def stretches(isles: DataFrame, min_words: int) -> DataFrame:
    """doc, start, size: from each line on, and up to each line, the shortest stretch of ``min_words`` words."""
    isle = Window.partitionBy("doc", "isle")
    summed = isles.withColumn("upto", F.sum("w").over(isle.orderBy("n").rowsBetween(Window.unboundedPreceding, 0)))
    # Ends stand at the words up to them, starts at the words before them; the wanted mate is the next one min_words on.
    marks = F.array(
        F.struct(F.col("upto").alias("v"), F.lit(0).alias("ask"), F.col("n").alias("end"), F.lit(None).cast("int").alias("start")),
        F.struct((F.col("upto") - F.col("w") + min_words).alias("v"), F.lit(1).alias("ask"), F.lit(None).cast("int").alias("end"), F.col("n").alias("start")),
    )
    m = summed.select("doc", "isle", F.inline(marks))
    forward = m.withColumn("to", F.min("end").over(isle.orderBy(F.desc("v"), "ask").rowsBetween(Window.unboundedPreceding, 0))).filter("ask = 1").select("doc", "start", (F.col("to") - F.col("start") + 1).alias("size"))
    backward = m.withColumn("from", F.max("start").over(isle.orderBy("v", F.desc("ask")).rowsBetween(Window.unboundedPreceding, 0))).filter("ask = 0").select("doc", F.col("from").alias("start"), (F.col("end") - F.col("from") + 1).alias("size"))
    return forward.unionByName(backward).filter("size is not null").distinct()


def repeated_stretches(docs: DataFrame, min_words: int = MIN_WORDS, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, list[str]]:
    """Stretches that have an earlier copy: doc, start, size; and the tables they are read from."""
    spark = docs.sparkSession
    held, key_paths = repeated_islands(line_table(docs, id_col, text_col), min_words)
    isles, isle_path = scratch.written(held, "line-isles")
    scratch.dropped(spark, *key_paths)
    wanted, wanted_path = scratch.written(stretches(isles, min_words).withColumn("k", F.floor(F.log2("size")).cast("int")), "line-stretches")
    longest, many = wanted.agg(F.max("k"), F.count(F.lit(1))).first()
    level, level_path = isles.select("doc", "n", "rank"), isle_path
    found, paths = None, [wanted_path]
    for k in range(0 if longest is None else longest + 1):
        step = 1 << k
        both = (
            wanted.filter(F.col("k") == k)
            .join(level.select("doc", F.col("n").alias("start"), F.col("rank").alias("a")), ["doc", "start"])
            .withColumn("n", F.col("start") + F.col("size") - step)
            .join(level.select("doc", "n", F.col("rank").alias("b")), ["doc", "n"])
        )
        first = both.groupBy("size", "a", "b").agg(F.min(F.struct("doc", "start")).alias("first"), F.count(F.lit(1)).alias("c")).filter("c > 1")
        first, first_path = scratch.written(first, "line-first")
        later = _looked_up(both, first, ["size", "a", "b"], "first", many // HOT, ["doc", "start"]).filter(F.struct("doc", "start") > F.col("first")).select("doc", "start", "size")
        later, path = scratch.written(later, "line-later")
        scratch.dropped(spark, first_path)
        paths.append(path)
        found = later if found is None else found.unionByName(later)
        if k < longest:
            ahead = Window.partitionBy("doc").orderBy("n").rangeBetween(step, step)
            pairs = level.withColumn("next", F.first("rank").over(ahead)).filter("next is not null").withColumnRenamed("rank", "here")
            keys = _ranked(pairs.groupBy("here", "next").agg(F.count(F.lit(1)).alias("c")).filter("c > 1").select("here", "next"), ["here", "next"])
            level, new_path = scratch.written(pairs.join(keys, ["here", "next"]).select("doc", "n", "rank"), "line-ranks")
            scratch.dropped(spark, level_path)
            level_path = new_path
    scratch.dropped(spark, level_path)
    if found is None:
        found = wanted.select("doc", "start", "size")
    return found, paths


def repeated_runs(found: DataFrame) -> DataFrame:
    """Maximal runs to delete, disjoint and sorted: doc, runs array<struct<start, end>> (end not included)."""
    in_doc = Window.partitionBy("doc").orderBy("start", "end")
    spans = found.select("doc", "start", (F.col("start") + F.col("size")).alias("end"))
    seen = spans.withColumn("before", F.max("end").over(in_doc.rowsBetween(Window.unboundedPreceding, -1)))
    numbered = seen.withColumn("run", F.sum(F.when(F.col("start") <= F.col("before"), 0).otherwise(1)).over(in_doc.rowsBetween(Window.unboundedPreceding, 0)))
    runs = numbered.groupBy("doc", "run").agg(F.min("start").alias("start"), F.max("end").alias("end"))
    return runs.groupBy("doc").agg(F.array_sort(F.collect_list(F.struct("start", "end"))).alias("runs"))


def marks(columns: Sequence[str]) -> tuple[str, str]:
    """Names of the columns that ``dedup_lines`` adds to rows of such columns."""
    lines, runs = unused(columns, "dedup_lines", "dedup_runs")
    return lines, runs


def dedup_lines(docs: DataFrame, min_words: int = MIN_WORDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """All rows and columns of ``docs`` with the repeated runs cut out of the text, and two more columns, under the names of
    ``marks``: dedup_lines (lines before) and dedup_runs (the runs that went, as line numbers from 0)."""
    found, paths = repeated_stretches(docs, min_words, id_col, text_col)
    n_lines, gone = marks(docs.columns)
    own, doc = unused([*docs.columns, n_lines, gone], "dedup_key", "dedup_doc")
    runs, _ = scratch.written(repeated_runs(found).withColumnsRenamed({"doc": doc, "runs": gone}), "line-runs")
    scratch.dropped(docs.sparkSession, *paths)
    lines = F.split(F.col(text_col).cast("string"), "\n")
    kept = F.array_join(F.filter(lines, lambda _, n: ~F.exists(gone, lambda r: (r["start"] <= n) & (n < r["end"]))), "\n")
    keyed = docs.withColumn(own, _key(id_col, text_col))
    joined = keyed.join(runs.hint("shuffle_hash"), F.col(own) == F.col(doc), "left").drop(own, doc)
    return joined.withColumn(n_lines, F.when(F.col(text_col).isNull(), 0).otherwise(F.size(lines))).withColumn(text_col, F.when(F.col(gone).isNull(), F.col(text_col)).otherwise(kept)).select(*[F.col(f"`{c}`") for c in docs.columns], n_lines, gone)
