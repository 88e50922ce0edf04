"""Connected components by least labels and pointer jumping, in DataFrames; nothing is collected."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import durable, forget


def connected(edges: DataFrame) -> DataFrame:
    """Stored rows (node, label) for the nodes of ``edges`` (a, b): the label is the least node of the component.

    Each round a node takes the least label around it, and that label's own label; rounds grow with the logarithm of
    the longest path.  Labels are added up before they are sent, so a node with many edges gets few rows.
    """
    both = durable(edges.select("a", "b").where("a <> b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")).where("a <> b")).distinct())
    labels = durable(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("label")))
    while True:
        around = both.join(labels.select(F.col("node").alias("b"), "label"), "b").groupBy(F.col("a").alias("node")).agg(F.min("label").alias("near"))
        near = labels.join(around, "node").select("node", F.col("label").alias("old"), F.least("label", "near").alias("label"))
        jump = near.join(labels.select(F.col("node").alias("label"), F.col("label").alias("far")), "label", "left")
        new = durable(jump.select("node", "old", F.least("label", F.coalesce("far", "label")).alias("label")))
        done = new.where("label <> old").isEmpty()
        forget(labels)
        labels = new.select("node", "label")
        if done:
            forget(both)
            return labels
