"""Connected components by least labels and pointer jumping, in one task where the graph fits it."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import EdgeGraph
from ..lineage import forget, settled, settled_with
from .local import LocalGraph

#: Half-edges up to which one task labels the whole graph: rounds of jobs are many where
#: components are long, however small they are.
TASK_HALF_EDGES = 10_000_000


def labels_in_task(g: EdgeGraph) -> DataFrame:
    """(v, comp) of the vertices with edges, by one task."""

    def run(table):
        lg = LocalGraph(table.column("src").to_numpy(), table.column("dst").to_numpy())
        return pa.Table.from_arrays([pa.array(lg.ids), pa.array(lg.ids[lg.component_labels()] if lg.n else np.zeros(0, np.int64))], names=["v", "comp"])

    return settled(g.half_edges.select(F.lit(0).alias("one"), "src", "dst").groupBy("one").applyInArrow(lambda t: run(t.drop(["one"])), "v bigint, comp bigint"), "labels")


def connected_components(g: EdgeGraph) -> DataFrame:
    """(v, comp): the smallest vertex of each vertex's component; an isolated vertex's own.
    Rounds go on until no label changes."""
    alone = g.vertices.where("deg = 0").select("v", F.col("v").alias("comp"))
    if 2 * g.m <= TASK_HALF_EDGES:
        return labels_in_task(g).unionAll(alone)
    labels = settled(g.half_edges.groupBy(F.col("src").alias("v")).agg(F.least(F.col("src"), F.min("dst")).alias("comp")), "labels")
    past = labels
    while True:
        near = g.half_edges.join(labels.select(F.col("v").alias("dst"), F.col("comp").alias("theirs")), "dst").groupBy(F.col("src").alias("v")).agg(F.min("theirs").alias("theirs"))
        # the least label near a vertex also serves the vertex's present root
        step = labels.join(near, "v").select("v", "comp", F.least("comp", "theirs").alias("new"))
        roots = step.groupBy(F.col("comp").alias("v")).agg(F.min("new").alias("hooked"))
        step = settled(step.join(roots, "v", "left").select("v", "comp", F.least("new", F.coalesce("hooked", "new")).alias("new")), "labels")
        jump = step.select(F.col("v").alias("new"), F.col("new").alias("beyond"))
        done, seen = settled_with(step.join(jump, "new", "left").select("v", "comp", F.least("new", F.coalesce("beyond", "new")).alias("new")), "labels", changed=F.count(F.when(F.col("comp") != F.col("new"), 1)))
        forget(past, step)
        labels, past = done.select("v", F.col("new").alias("comp")), done
        if not seen["changed"]:
            return labels.unionAll(alone)


def component_sizes(g: EdgeGraph, comps: DataFrame) -> DataFrame:
    """comp, size, edges of each component."""
    return comps.join(g.vertices, "v").groupBy("comp").agg(F.count(F.lit(1)).alias("size"), (F.sum("deg") / 2).cast("bigint").alias("edges"))
