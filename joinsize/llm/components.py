"""Connected components of an edge table by repeated contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import forget, settle


def components(edges: DataFrame) -> DataFrame:
    """node, label for the ends of edges (a, b): a label is one node of the component.

    Every node goes to its least neighbour if that is smaller; edges between the nodes that are left are contracted
    until none is. Node numbers are hashes, so each round takes a constant share of the nodes and the rounds are few.
    Each round's tables are written out, so lineage stays short; nothing is gathered on the driver."""
    edges = settle(edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a < b").distinct())
    labels = settle(edges.select(F.explode(F.array("a", "b")).alias("node")).distinct().withColumn("label", F.col("node")))
    while not edges.isEmpty():
        old = [edges.settled_at, labels.settled_at]
        to = settle(edges.groupBy(F.col("b").alias("from")).agg(F.min("a").alias("to")))
        labels = settle(labels.join(to, F.col("label") == F.col("from"), "left").select("node", F.coalesce("to", "label").alias("label")))
        left = edges.join(to.withColumnsRenamed({"from": "fa", "to": "ta"}), F.col("a") == F.col("fa"), "left").join(to.withColumnsRenamed({"from": "fb", "to": "tb"}), F.col("b") == F.col("fb"), "left")
        ends = left.select(F.coalesce("ta", "a").alias("a"), F.coalesce("tb", "b").alias("b"))
        edges = settle(ends.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a < b").distinct())
        # Labels and edges of this round are written, so those of the last one are read no more.
        forget(edges.sparkSession, *old, to.settled_at)
    return labels
