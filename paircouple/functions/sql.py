"""Functions for SQL: expressions that the optimizer opens, and a table function that mines a text."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf

#: name -> (parameters, type, expression)
EXPRESSIONS = {
    "pc_dot": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (s, x) -> s + x)"),
    "pc_cosine": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (s, x) -> s + x) / nullif(sqrt(aggregate(a, 0D, (s, x) -> s + x * x)) * sqrt(aggregate(b, 0D, (s, x) -> s + x * x)), 0D)"),
    "pc_sigmoid": ("x DOUBLE", "DOUBLE", "CASE WHEN x >= 0 THEN 1 / (1 + exp(-x)) ELSE exp(x) / (1 + exp(x)) END"),
    "pc_normalize": ("a ARRAY<DOUBLE>", "ARRAY<DOUBLE>", "transform(a, y -> y / nullif(sqrt(aggregate(a, 0D, (s, x) -> s + x * x)), 0D))"),
    "pc_windows": ("ids ARRAY<BIGINT>, c INT", "ARRAY<ARRAY<BIGINT>>", "transform(ids, (x, i) -> concat(slice(ids, greatest(i - c, 0) + 1, least(i, c)), slice(ids, i + 2, c)))"),
}


@udtf(returnType="run int, entries array<string>")
class ListsOfText:
    """Comma runs of a text, a row each. For SQL by hand; the miners do the same inside the engine."""

    def eval(self, text: str) -> Iterator[tuple[int, list[str]]]:
        import regex

        run = 0
        for sent in regex.split(r"[.!?;:\n]+", text or ""):
            held: list[str] = []
            if "," not in sent:
                continue
            for part in [*sent.split(","), ""]:
                entry = regex.sub(r"[^\p{L}\p{N}]+", " ", part.lower()).strip()
                if entry and len(entry.split(" ")) <= 4:
                    held.append(entry)
                    continue
                if len(held) >= 3:
                    yield run, held
                    run += 1
                held = []


@udtf(returnType="headword string, def_no int, gloss string")
class EntriesOfText:
    """Headword and glosses of a marked-up dictionary entry, a row for each gloss; marks inside a gloss go, their text stays."""

    def eval(self, entry: str) -> Iterator[tuple[str, int, str]]:
        import regex

        inside = lambda tag: regex.findall(rf"(?is)<{tag}\b[^>]*>(.*?)</{tag}>", entry or "")
        plain = lambda x: regex.sub(r"\s+", " ", regex.sub(r"<[^>]*>", " ", x)).strip()
        for head in inside("hw")[:1]:
            for n, gloss in enumerate(inside("def")):
                yield plain(head).lower(), n, plain(gloss)


def vector_sum(col: Column) -> Column:
    """The sum by component of vectors in a group, as an Arrow aggregate; null vectors take no part."""

    def add(v: pd.Series) -> list:
        held = [x for x in v if x is not None]
        return np.sum(np.array(held, np.float64), axis=0).tolist() if held else None

    return pandas_udf(add, "array<double>")(col)


def vector_sums(rows: DataFrame, key: str, vec: str) -> DataFrame:
    """key, vec (sum), n: summed within the tasks first, so that only a vector for each key and task is shuffled."""
    kind = rows.schema[key].dataType.simpleString()

    def partial(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: dict[object, list] = {}
        for pdf in batches:
            for k, part in pdf.groupby(key, dropna=False)[vec]:
                got = held.setdefault(k, [0.0, 0])
                got[0], got[1] = got[0] + np.sum(np.array(part.tolist(), np.float64), axis=0), got[1] + len(part)
        if held:
            yield pd.DataFrame({key: list(held), "vec": [x[0] for x in held.values()], "n": [x[1] for x in held.values()]})

    some = rows.filter(F.col(vec).isNotNull()).select(key, F.col(vec).cast("array<double>").alias(vec)).mapInPandas(partial, f"{key} {kind}, vec array<double>, n long")
    return some.groupBy(key).agg(vector_sum(F.col("vec")).alias("vec"), vector_sum(F.array(F.col("n").cast("double"))).alias("n")).withColumn("n", F.col("n")[0].cast("long"))


def spearman_of(spark: SparkSession, view: str, a: str, b: str) -> DataFrame:
    """rho and covered of two columns of a view."""
    from ..operators import evaluate

    return evaluate.spearman(spark.table(view), a, b)


def register(spark: SparkSession, **views) -> None:
    """Put the functions, and the tables given by name, into the session."""
    for name, (takes, gives, body) in EXPRESSIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({takes}) RETURNS {gives} RETURN {body}")
    spark.udtf.register("pc_lists", ListsOfText)
    spark.udtf.register("pc_entries", EntriesOfText)
    for name, df in views.items():
        df.createOrReplaceTempView(name)
