"""Connected components of a link table: minimum labels over neighbours, with pointer jumping, until nothing changes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, written


def components(links: DataFrame) -> DataFrame:
    """``links`` (a, b) to (node, label), label the smallest node of the component; nodes without links are absent.

    Each round is two joins and an aggregate with a map-side minimum, so a node of any degree is one row after
    combining; the state of a round is a written table.
    """
    both = links.select("a", "b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
    edges = written(both.where("a <> b").distinct(), "edges")
    labels = written(edges.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("m")).select("node", F.least("node", "m").alias("label")), "labels")
    while True:
        near = edges.join(labels.withColumnRenamed("node", "b"), "b").groupBy(F.col("a").alias("node")).agg(F.min("label").alias("near"))
        low = labels.join(near, "node").select("node", F.col("label").alias("was"), F.least("label", "near").alias("label"))
        low = written(low, "labels")
        jump = low.select(F.col("node").alias("label"), F.col("label").alias("next"))
        new = written(low.join(jump, "label", "left").select("node", "was", F.least("label", F.coalesce("next", "label")).alias("label")), "labels")
        moved = new.where("was <> label").limit(1).count()
        discard(labels, low)
        labels = new.select("node", "label")
        if not moved:
            discard(edges)
            return labels
