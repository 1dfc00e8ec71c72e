"""Connected components of a link table, with labels that only ever sink."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import scratch


def components(links: DataFrame) -> DataFrame:
    """v, root: for each end of a link (u, v) the least vertex it is connected with.

    Each round takes the least label among neighbours, then the label of that label, and is written
    to the shared folder; rounds end when none changes. Labels stay a table throughout.
    """
    spark = links.sparkSession
    edges, edge_path = scratch.written(links.select("u", "v").union(links.select("v", "u")).toDF("u", "v").filter("u <> v").distinct(), "links")
    labels, path = scratch.written(edges.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("v"), F.least("u", "m").alias("root")), "roots")
    while True:
        near = edges.join(labels.select(F.col("v").alias("u"), "root"), "u").groupBy("v").agg(F.min("root").alias("near"))
        least = labels.join(near, "v").select("v", F.col("root").alias("old"), F.least("root", "near").alias("mid"))
        jumped = least.join(labels.select(F.col("v").alias("mid"), F.col("root").alias("far")), "mid").select("v", "old", F.least("mid", "far").alias("root"))
        new, new_path = scratch.written(jumped, "roots")
        moved = new.filter("old <> root").limit(1).count()
        scratch.dropped(spark, path)
        labels, path = new.select("v", "root"), new_path
        if not moved:
            scratch.dropped(spark, edge_path)
            return labels
