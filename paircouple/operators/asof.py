"""The row of another table that was the latest at a row's time."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def as_of(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, values: list[str], width: int = 86_400) -> DataFrame:
    """``left`` with the ``values`` of the row of ``right`` of the same key and the greatest time not after its own.

    Of right rows with one key and time the greatest values count. Time is cut into spans of ``width`` seconds; windows run
    inside one key and span, and only the last row of each span travels on, so that a hot key is spread over its spans.
    Rows without a key or a time, and rows before the first of their key, get nulls.
    """
    span = lambda t: F.floor(F.col(t).cast("timestamp").cast("double") / width)
    last = F.struct(F.col(right_time).cast("timestamp").alias("at"), *[F.col(c).alias(c) for c in values])
    held = right.filter(F.col(key).isNotNull() & F.col(right_time).isNotNull()).select(F.col(key).alias("__key"), span(right_time).alias("__span"), last.alias("__held"))
    ends = held.groupBy("__key", "__span").agg(F.max("__held").alias("__end"))
    own = left.withColumns({"__key": F.col(key), "__span": span(left_time), "__at": F.col(left_time).cast("timestamp"), "__row": F.lit(1)})
    both = own.unionByName(held.withColumns({"__at": F.col("__held.at"), "__row": F.lit(0)}), allowMissingColumns=True)
    # A right row stands before the left rows of its time.
    inside = Window.partitionBy("__key", "__span").orderBy("__at", "__row").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    met = both.withColumn("__here", F.max("__held").over(inside)).filter("__row = 1")
    spans = met.select("__key", "__span").distinct().withColumn("__asked", F.lit(True)).join(ends, ["__key", "__span"], "full")
    upto = Window.partitionBy("__key").orderBy("__span").rowsBetween(Window.unboundedPreceding, -1)
    before = spans.withColumn("__before", F.max("__end").over(upto)).filter("__asked").select("__key", "__span", "__before")
    out = met.join(before, ["__key", "__span"], "left").withColumn("__got", F.coalesce("__here", "__before"))
    return out.select(*[F.col(f"`{c}`") for c in left.columns], *[F.col(f"__got.`{c}`").alias(c) for c in values])
