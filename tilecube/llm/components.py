"""Connected components of a graph given as edges, without collecting any part of it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilecube.llm.common import written


def components(edges: DataFrame) -> DataFrame:
    """(node, label) for the ends of edges (a, b): label is the smallest node that can be reached.

    Each round takes the smallest label among neighbours and then the label's label, so that long chains shorten
    by half; each round's labels are written to the shared folder. Nulls aren't nodes.
    """
    both = edges.where("a is not null and b is not null").select("a", "b")
    both = written(both.union(both.select("b", "a")).distinct(), "edges")
    labels = written(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("label")).select("node", F.least("node", "label").alias("label")), "labels")
    while True:
        near = both.join(labels.withColumnRenamed("node", "b"), "b").groupBy(F.col("a").alias("node")).agg(F.min("label").alias("near"))
        lower = labels.join(near, "node").select("node", F.least("label", "near").alias("label"), F.col("label").alias("old"))
        lower = written(lower, "labels")
        far = lower.select(F.col("node").alias("label"), F.col("label").alias("far"))
        jumped = written(lower.join(far, "label", "left").select("node", F.coalesce("far", "label").alias("label"), "old"), "labels")
        if jumped.where("label <> old").isEmpty():
            return jumped.select("node", "label")
        labels = jumped.select("node", "label")
