"""Connected components of an edge table by minimum labels with pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written


def components(edges: DataFrame, a: str, b: str) -> DataFrame:
    """(node, label): for each node of an edge, the smallest node of its component; loops are allowed, nulls are not.

    Each round takes the smallest label among a node's neighbours, then the label of that label, so rounds grow with the logarithm of the longest shortest path.
    Rounds are written tables; sums and minima are combined before shuffles, and AQE splits the joins of nodes with many neighbours.
    """
    both = edges.select(F.col(a).alias("node"), F.col(b).alias("to")).unionByName(edges.select(F.col(b).alias("node"), F.col(a).alias("to")))
    both = written(both.filter("node <> to").distinct(), "edges")
    loops = edges.select(F.col(a).alias("node"), F.col(a).alias("label")).filter(F.col(a) == F.col(b))
    labels = written(both.groupBy("node").agg(F.least(F.min("to"), F.col("node")).alias("label")).unionByName(loops).groupBy("node").agg(F.min("label").alias("label")), "labels")
    while True:
        theirs = both.join(labels.select(F.col("node").alias("to"), F.col("label").alias("theirs")), "to").groupBy("node").agg(F.min("theirs").alias("theirs"))
        lower = labels.join(theirs, "node", "left").select("node", "label", F.least("label", F.coalesce("theirs", "label")).alias("next"))
        jump = labels.select(F.col("node").alias("next"), F.col("label").alias("jumped"))
        new = written(lower.join(jump, "next", "left").select("node", F.least("next", F.coalesce("jumped", "next")).alias("label"), (F.least("next", F.coalesce("jumped", "next")) != F.col("label")).alias("moved")), "labels")
        labels = new.select("node", "label")
        if new.filter("moved").isEmpty():
            return labels
