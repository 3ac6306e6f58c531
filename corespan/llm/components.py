"""Connected components of an edge table by repeated least labels, hooking and pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import dropped, stored


def least_labels(edges: DataFrame) -> DataFrame:
    """(v, label) for every end of an edge (a, b): the least end of its component.

    Each round the least label among a node's neighbours goes to the node and to the node its
    label names, so that a whole region moves with its root; then every node takes the label
    of its label.  Labels only fall, and rounds go on until none does.  All work is joins and
    partial aggregates, so a hub is no single task."""
    both = edges.select(F.col("a").alias("v"), F.col("b").alias("u")).unionAll(edges.select(F.col("b").alias("v"), F.col("a").alias("u"))).dropDuplicates()
    both = stored(both, "links")
    labels = stored(both.groupBy("v").agg(F.least(F.col("v"), F.min("u")).alias("label")), "labels")
    written = labels
    while True:
        near = both.join(labels.select(F.col("v").alias("u"), F.col("label").alias("theirs")), "u").groupBy("v").agg(F.min("theirs").alias("theirs"))
        near = labels.join(near, "v").where("theirs < label")
        heard = near.select("v", "theirs").unionAll(near.select(F.col("label").alias("v"), "theirs")).groupBy("v").agg(F.min("theirs").alias("theirs"))
        step = stored(labels.join(heard, "v", "left").select("v", F.col("label").alias("was"), F.least("label", F.coalesce("theirs", "label")).alias("label")), "labels")
        jump = step.select(F.col("v").alias("label"), F.col("label").alias("beyond"))
        new = stored(step.join(jump, "label", "left").select("v", "was", F.least("label", F.coalesce("beyond", "label")).alias("label")), "labels")
        dropped(written, step)
        labels, written = new.select("v", "label"), new
        if new.where("was <> label").isEmpty():
            dropped(both)
            return labels
