"""The graph: two tables, both derived from any table of undirected edges."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Tags of the kinds of entities whose keys become vertex ids: tag * 2**56 + key.
TAGS = {"region": 1, "nation": 2, "customer": 3, "supplier": 4, "part": 5, "order": 6, "line": 7, "event": 8, "user": 9, "doc": 10, "page": 11, "turn": 12, "vector": 13, "json_key": 14, "string": 15, "plain": 0}
TAG_BITS = 56


def vid(kind: str, key):
    """Vertex id of an entity's key (a column or its name)."""
    return (F.lit(TAGS[kind] << TAG_BITS) + (F.col(key) if isinstance(key, str) else key).cast("bigint")).cast("bigint")


@dataclass(frozen=True)
class EdgeGraph:
    """half_edges (src, dst): each edge both ways, no loops, no repeats, dealt out by src.
    vertices (v, deg): all of them, isolated ones with degree 0.
    hubs (src, pieces): vertices whose neighbours are dealt out in several pieces; half_edges
    then has a column ``piece``, too, and is dealt out by both.  None where there are none."""

    name: str
    half_edges: DataFrame
    vertices: DataFrame
    n: int
    m: int
    hubs: DataFrame | None = None

    @property
    def spark(self):
        return self.half_edges.sparkSession

    def release(self) -> None:
        self.half_edges.unpersist()
        self.vertices.unpersist()


#: Rows up to which a table of ids is broadcast: 16 bytes each, 16 MB.
BROADCAST_ROWS = 1_000_000
#: Neighbours of a vertex that one task holds at most.
HUB_DEGREE = 1_000_000


def both_ways(edges: DataFrame) -> DataFrame:
    clean = edges.select(F.col("a").cast("bigint").alias("a"), F.col("b").cast("bigint").alias("b")).where("a is not null and b is not null and a <> b")
    return clean.select(F.explode(F.array(F.struct(F.col("a").alias("src"), F.col("b").alias("dst")), F.struct(F.col("b").alias("src"), F.col("a").alias("dst")))).alias("e")).select("e.*")


def to_half_edges(edges: DataFrame, parts: int | None = None, hubs: DataFrame | None = None) -> DataFrame:
    """Undirected edges (a, b) as clean half-edges.  One shuffle: dealt out by src (a hub's by
    pieces, too), repeats go within each part."""
    both, keys = both_ways(edges), ["src"]
    if hubs is not None:
        both = both.join(F.broadcast(hubs), "src", "left").select("src", "dst", F.pmod(F.xxhash64("dst"), F.coalesce("pieces", F.lit(1))).cast("int").alias("piece"))
        keys = ["src", "piece"]
    parts = parts or int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))  # a number that stays
    return both.repartition(parts, *keys).dropDuplicates([*keys, "dst"])


def build_graph(edges: DataFrame, name: str = "graph", isolated: DataFrame | None = None, parts: int | None = None, hub_degree: int = HUB_DEGREE) -> EdgeGraph:
    """isolated: v, vertices that may have no edge.  hub_degree: neighbours that are dealt out
    together at most; a vertex with more has them in pieces."""
    half = to_half_edges(edges, parts).persist(StorageLevel.MEMORY_AND_DISK)
    degrees = half.groupBy(F.col("src").alias("v")).agg(F.count(F.lit(1)).cast("int").alias("deg"))
    large = degrees.where(F.col("deg") > hub_degree).select(F.col("v").alias("src"), F.ceil(F.col("deg") / hub_degree).cast("int").alias("pieces"))
    hubs = None
    if not large.isEmpty():
        hubs = large.persist(StorageLevel.MEMORY_AND_DISK)
        whole, half = half, to_half_edges(edges, parts, hubs).persist(StorageLevel.MEMORY_AND_DISK)
        half.count()
        whole.unpersist()
        degrees = half.groupBy(F.col("src").alias("v")).agg(F.count(F.lit(1)).cast("int").alias("deg"))
    vertices = degrees
    if isolated is not None:
        more = isolated.select(F.col("v").cast("bigint").alias("v")).where("v is not null").distinct()
        vertices = more.join(degrees, "v", "full").select("v", F.coalesce("deg", F.lit(0)).cast("int").alias("deg"))
    vertices = vertices.persist(StorageLevel.MEMORY_AND_DISK)
    n, twice = vertices.agg(F.count(F.lit(1)), F.coalesce(F.sum("deg"), F.lit(0))).first()
    return EdgeGraph(name, half, vertices, int(n), int(twice) // 2, hubs)


def small(df: DataFrame, rows: int) -> DataFrame:
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def around(g: EdgeGraph, front: DataFrame, rows: int, most: int = BROADCAST_ROWS) -> DataFrame:
    """Half-edges (src, dst) from the rows of front (src and any further columns), of a counted
    number.  Few rows (most, at most) are broadcast to the half-edges where they lie.  Many are
    dealt out as these are, hubs once for each piece, and the half-edges stay where they are, too."""
    if rows <= most:
        return g.half_edges.join(F.broadcast(front), "src")
    if g.hubs is None:
        return g.half_edges.join(front, "src")
    pieces = F.explode(F.sequence(F.lit(0), F.coalesce("pieces", F.lit(1)) - 1)).alias("piece")
    return g.half_edges.join(front.join(F.broadcast(g.hubs), "src", "left").select(*front.columns, pieces), ["src", "piece"])


def induced_subgraph(g: EdgeGraph, keep: DataFrame, name: str | None = None) -> EdgeGraph:
    """The graph on the vertices (v) of ``keep``."""
    ids = keep.select("v").distinct()
    half = g.half_edges.select("src", "dst").join(ids.withColumnRenamed("v", "src"), "src", "left_semi").join(ids.withColumnRenamed("v", "dst"), "dst", "left_semi").select("src", "dst")
    return build_graph(half.where("src < dst").select(F.col("src").alias("a"), F.col("dst").alias("b")), name or f"{g.name}_part", ids.join(g.vertices.select("v"), "v", "left_semi"))


def is_symmetric(half_edges: DataFrame) -> DataFrame:
    """One row: half-edges, and how many lack their reverse."""
    back = half_edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    lone = half_edges.select("src", "dst").exceptAll(back)
    return half_edges.agg(F.count(F.lit(1)).alias("half_edges")).crossJoin(lone.agg(F.count(F.lit(1)).alias("unmatched")))
