"""Graphs for SQL users: views, a table function, and recursive queries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from ..graph import EdgeGraph, small
from ..lineage import forget, settled_with
from ..operators.local import LocalGraph, core_first

#: Edges that the table function takes at most: it sees its whole input in one task.
UDTF_EDGES = 5_000_000


def register_views(g: EdgeGraph, prefix: str | None = None) -> None:
    name = prefix or g.name
    g.half_edges.createOrReplaceTempView(f"{name}_half_edges")
    g.vertices.createOrReplaceTempView(f"{name}_vertices")


def walk(g: EdgeGraph, start: str, levels: int) -> DataFrame:
    """a, b, d of all pairs from the start vertices (a query of v), by a recursive query.

    Spark bounds the rounds of a recursion, and a query can't look at what it has found before;
    so the rounds are bounded here, and grow until a round finds nothing new."""
    register_views(g)
    return walk_view(g.spark, f"{g.name}_half_edges", start, levels)


def walk_view(spark: SparkSession, half_edges: str, start: str, levels: int) -> DataFrame:
    while True:
        rows = spark.sql(f"""
WITH RECURSIVE walk(a, b, d) AS (
  SELECT v, v, 0 FROM ({start})
  UNION ALL
  SELECT DISTINCT w.a, h.dst, w.d + 1 FROM walk w JOIN {half_edges} h ON h.src = w.b WHERE w.d < {levels})
SELECT a, b, min(d) AS d FROM walk GROUP BY a, b""")
        rows, seen = settled_with(rows, "walk", most=F.max("d"))
        if (seen.get("most") or 0) < levels:
            return rows
        forget(rows)
        levels *= 2


def sql_bfs(g: EdgeGraph, root: int, levels: int = 8) -> DataFrame:
    """v, dist by a recursive query; for small diameters."""
    return walk(g, f"SELECT {root}L AS v", levels).select(F.col("b").alias("v"), F.col("d").alias("dist"))


def all_pairs_sql(g: EdgeGraph, levels: int = 4) -> DataFrame:
    """a, b, d of all pairs that reach each other, by a recursive query.

    The leaves of a vertex are as far from everything else as each other, and two steps apart:
    the recursion goes over one of them, and all pairs are made of what it finds."""
    register_views(g)
    name = f"{g.name}_classes"
    members = g.spark.sql(f"""
WITH leaves AS (SELECT h.src AS v, h.dst AS hub FROM {g.name}_half_edges h JOIN {g.name}_vertices x ON x.v = h.src WHERE x.deg = 1),
firsts AS (SELECT hub, min(v) AS c FROM leaves GROUP BY hub)
SELECT v, c FROM leaves JOIN firsts USING (hub) UNION ALL SELECT v, v FROM {g.name}_vertices WHERE deg <> 1""")
    members, seen = settled_with(members, "members", rows=F.count(F.lit(1)))
    members.createOrReplaceTempView(name)
    ones = f"(SELECT v FROM {name} WHERE v = c)"
    g.spark.sql(f"SELECT src, dst FROM {g.name}_half_edges WHERE src IN {ones} AND dst IN {ones}").createOrReplaceTempView(f"{name}_half_edges")
    pairs = walk_view(g.spark, f"{name}_half_edges", f"SELECT v FROM {name} WHERE v = c", levels)
    # dealt out by the first vertex, not by its class, which may be most of the graph
    left = pairs.join(members.select(F.col("c").alias("a"), F.col("v").alias("va")), "a").repartition("va")
    both = left.join(small(members.select(F.col("c").alias("b"), F.col("v").alias("vb")), seen["rows"]), "b")
    d = F.when(F.col("va") == F.col("vb"), 0).when(F.col("a") == F.col("b"), 2).otherwise(F.col("d"))
    return both.select(F.col("va").alias("a"), F.col("vb").alias("b"), d.cast("int").alias("d"))


@udtf(returnType="vertices bigint, edges bigint, diameter bigint, endpoint_a bigint, endpoint_b bigint, traversals bigint")
class GraphDiameter:
    """TABLE(SELECT a, b ...): largest eccentricity of any component of these edges."""

    def __init__(self):
        self.a, self.b = [], []

    def eval(self, row):
        if row[0] is not None and row[1] is not None and row[0] != row[1]:
            self.a.append(row[0])
            self.b.append(row[1])
            if len(self.a) > UDTF_EDGES:
                raise ValueError("too many edges for one task; use exact_diameter")

    def terminate(self):
        import numpy as np

        pairs = np.unique(np.array([self.a + self.b, self.b + self.a], dtype=np.int64), axis=1)
        g = LocalGraph(pairs[0], pairs[1])
        value, ends, counts = core_first(g)
        yield g.n, len(g.to) // 2, value, *ends, counts.traversals


def register_functions(spark: SparkSession) -> None:
    spark.udtf.register("graph_diameter", GraphDiameter)
