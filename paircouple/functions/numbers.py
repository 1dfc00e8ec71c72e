"""Vectors, losses and reproducible draws as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def draw(*parts: Column | str | int) -> Column:
    """A whole number in [0, 2^32) drawn from the md5 of the parts joined by a bar; other engines draw the same."""
    cols = [p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts]
    return F.conv(F.substring(F.md5(F.concat_ws("|", *cols)), 1, 8), 16, 10).cast("long")


def uniform(*parts: Column | str | int) -> Column:
    return draw(*parts) / F.lit(float(1 << 32))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def norm(a: Column) -> Column:
    return F.sqrt(dot(a, a))


def cosine(a: Column, b: Column) -> Column:
    """Null where one of the vectors is zero."""
    return F.when((norm(a) > 0) & (norm(b) > 0), dot(a, b) / (norm(a) * norm(b)))


def sigmoid(x: Column) -> Column:
    """Safe for any size of x."""
    e = F.exp(-F.abs(x))
    return F.when(x >= 0, 1 / (1 + e)).otherwise(e / (1 + e))


def logistic_loss(x: Column, label: Column) -> Column:
    """-l log f - (1 - l) log(1 - f) for f = sigmoid(x), without leaving the range of doubles."""
    return F.greatest(x, F.lit(0.0)) - x * label + F.log1p(F.exp(-F.abs(x)))


def initial(word_id: Column, dim: int, start: str = "a") -> Column:
    """A vector of uniform values in +-0.5/dim, drawn from the word id."""
    return F.transform(F.sequence(F.lit(0), F.lit(dim - 1)), lambda d: (uniform_of(F.concat(F.lit(start), word_id.cast("string"), F.lit("|"), d.cast("string"))) - 0.5) / dim)


def uniform_of(key: Column) -> Column:
    return F.conv(F.substring(F.md5(key), 1, 8), 16, 10).cast("long") / F.lit(float(1 << 32))
