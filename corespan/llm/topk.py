"""Exact top-k inner products by norm-bucketed retrieval.

Vectors are dealt into buckets of similar length, longest first.  A query's k-th best score
among the longest vectors is a threshold that its answer must reach; over a bucket whose
longest vector has length M, that is a local cosine threshold t = threshold / (|q| M).  A
bucket with t > 1 for a query is skipped.  Else, per bucket, either length pruning (only
vectors of length threshold / |q| or more) or, where t is high, coordinate pruning (the
query's largest coordinate bounds the same coordinate of any vector that close) picks the
candidates, whose products are then computed exactly.  Thresholds rise as buckets pass.

Queries go in blocks of a fixed size, each against all vectors.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from .scratch import small_batches, stored
from .vectors import matrix, squares, usable

#: Queries of a block (broadcast), longest vectors that give the first thresholds, vectors
#: of a bucket, and local cosine threshold from which coordinates prune.
QUERY_BLOCK, SEEDS, BUCKET, COORDINATE_FROM = 16_384, 4096, 2048, 0.8
LOW = np.iinfo(np.int64).min


def products(q: np.ndarray, p: np.ndarray) -> np.ndarray:
    """Exact integer inner products (rows of q by rows of p)."""
    top = float(np.abs(q).max(initial=0)) * float(np.abs(p).max(initial=0)) * max(1, q.shape[1])
    if top < 2**53:
        return np.rint(q.astype(np.float64) @ p.astype(np.float64).T).astype(np.int64)
    return q @ p.T


def coordinate_mask(q: np.ndarray, p: np.ndarray, q_len: float, p_len: np.ndarray, t: float) -> np.ndarray:
    """Which vectors can have cosine t or more with q, by q's largest coordinate."""
    f = int(np.abs(q).argmax())
    a = q[f] / q_len
    reach = np.sqrt(max(0.0, (1 - t * t) * (1 - a * a)))
    low, high = a * t - reach, a * t + reach
    unit = p[:, f] / np.maximum(p_len, 1e-300)
    # beyond these the vector lies inside the cone's shadow on the axis
    if a >= t:
        high = 1.0
    if a <= -t:
        low = -1.0
    return (unit >= low - 1e-9) & (unit <= high + 1e-9)


class Scan:
    """A block of queries, and their best k so far."""

    def __init__(self, ids: np.ndarray, vecs: np.ndarray, thresholds: np.ndarray, k: int):
        self.ids, self.vecs, self.k = ids, vecs, k
        self.lengths = np.sqrt((vecs.astype(np.float64) ** 2).sum(1))
        self.threshold = thresholds.copy()  # scores below it cannot be in the answer

    def bucket(self, ids: np.ndarray, vecs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(query row, id, score) of the vectors of one bucket that may be in an answer: at
        most k of them a query, the best of the bucket (ties: smaller ids)."""
        lengths = np.sqrt((vecs.astype(np.float64) ** 2).sum(1))
        order = np.argsort(-lengths, kind="stable")
        ids, vecs, lengths = ids[order], vecs[order], lengths[order]
        reach = self.lengths * (lengths[0] if len(lengths) else 0)
        active = np.flatnonzero(self.threshold <= reach + 1e-6 * np.abs(reach) + 1e-6)
        if not len(active) or not len(ids):
            return (np.zeros(0, np.int64),) * 3
        with np.errstate(divide="ignore", invalid="ignore"):
            local = np.where(reach[active] > 0, self.threshold[active] / reach[active], -1.0)
        out = []
        steep = local >= COORDINATE_FROM
        for i, t in zip(active[steep], local[steep], strict=True):
            some = np.flatnonzero(coordinate_mask(self.vecs[i], vecs, self.lengths[i], lengths, min(1.0, float(t) * (1 - 1e-9))))
            if len(some):
                out.append(self.best(np.array([i]), ids[some], products(self.vecs[i : i + 1], vecs[some])))
        flat = active[~steep]
        if len(flat):
            # the least length that any of these queries can use; lengths are sorted
            with np.errstate(divide="ignore", invalid="ignore"):
                need = np.where(self.lengths[flat] > 0, self.threshold[flat] / self.lengths[flat], 0.0).min()
            some = int(np.searchsorted(-lengths, -(need - 1e-6 * abs(need) - 1e-6), side="right"))
            if some:
                out.append(self.best(flat, ids[:some], products(self.vecs[flat], vecs[:some])))
        return tuple(np.concatenate(x) for x in zip(*out, strict=True)) if out else (np.zeros(0, np.int64),) * 3

    def best(self, rows: np.ndarray, ids: np.ndarray, scores: np.ndarray):
        own = ids[None] == self.ids[rows][:, None]
        scores = np.where(own, LOW, scores)
        if scores.shape[1] > self.k:  # keep all that tie with the k-th, then rank
            kth = np.partition(scores, scores.shape[1] - self.k, axis=1)[:, -self.k]
            keep = (scores >= np.maximum(kth, self.threshold[rows])[:, None]) & ~own
            self.threshold[rows] = np.maximum(self.threshold[rows], kth)
        else:
            keep = (scores >= self.threshold[rows][:, None]) & ~own
        r, c = np.nonzero(keep)
        r, got, value = rows[r], ids[c], scores[keep]
        order = np.lexsort((got, -value, r))
        r, got, value = r[order], got[order], value[order]
        first = np.searchsorted(r, r)
        inside = np.arange(len(r)) - first < self.k
        return r[inside], got[inside], value[inside]


def integer_vectors(rows: DataFrame, id_col: str = "vec_id", vector: str = "embedding", scale: float = 256.0) -> DataFrame:
    """id and vec: each component x as floor(scale * x)."""
    return usable(rows, id_col, vector).select("id", F.transform("vec", lambda x: F.floor(x * scale)).alias("vec"))


def top_products(vectors: DataFrame, queries: DataFrame, k: int = 5, query_block: int = QUERY_BLOCK) -> DataFrame:
    """query_id, rank, vec_id, score: for each query (id, vec) the k vectors (id, vec) of the
    highest inner product, other than those with the query's id; ties go to smaller ids.

    Integer components; vectors of fewer components count as filled up with zeros.  Equal
    rows count once; fewer candidates than k give fewer rows; empty tables give none."""
    spark = small_batches(vectors).sparkSession
    empty = spark.createDataFrame([], "query_id bigint, rank int, vec_id bigint, score bigint")
    width = max(vectors.agg(F.max(F.size("vec"))).first()[0] or 0, queries.agg(F.max(F.size("vec"))).first()[0] or 0)
    if not width:
        return empty
    parts = max(1, vectors.sparkSession.sparkContext.defaultParallelism)
    parts = max(parts, -(-vectors.count() // (16 * BUCKET)))
    length = squares("vec").alias("length")
    # buckets: ranges of length, longest first
    bucketed = stored(vectors.dropDuplicates(["id", "vec"]).select("id", "vec", length).repartitionByRange(parts, F.desc("length"), "id").sortWithinPartitions(F.desc("length"), "id"), "norm-buckets")
    seeds = bucketed.orderBy(F.desc("length"), "id").limit(SEEDS).collect()
    seed_ids = np.array([r.id for r in seeds], dtype=np.int64)
    seed_vecs = np.zeros((len(seeds), width), np.int64)
    for i, r in enumerate(seeds):
        seed_vecs[i, : len(r.vec)] = r.vec

    def first_thresholds(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 512):
                part = batch.slice(lo, 512)
                scan = Scan(part.column(0).to_numpy(), matrix(part.column(1), width, np.int64), np.full(part.num_rows, LOW), k)
                if len(seed_ids) > k:
                    scan.bucket(seed_ids, seed_vecs)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(scan.threshold)], names=["id", "vec", "threshold"])

    asked = stored(queries.dropDuplicates(["id", "vec"]).mapInArrow(first_thresholds, "id bigint, vec array<bigint>, threshold bigint"), "queries")
    total = asked.count()
    if not total:
        return empty
    blocks = -(-total // query_block)
    found = []
    for b in range(blocks):
        block = asked.where(F.pmod(F.xxhash64("id"), F.lit(blocks)) == b).toArrow()
        ids, low = block.column("id").to_numpy(), block.column("threshold").to_numpy()
        vecs = matrix(block.column("vec").combine_chunks(), width, np.int64)
        held = spark.sparkContext.broadcast((ids, vecs, low))

        def scan(batches: Iterator[pa.RecordBatch], held=held) -> Iterator[pa.RecordBatch]:
            ids, vecs, low = held.value
            state = Scan(ids, vecs, low, k)
            for batch in batches:
                for lo in range(0, batch.num_rows, BUCKET):
                    part = batch.slice(lo, BUCKET)
                    p_ids, p = part.column(0).to_numpy(), matrix(part.column(1), width, np.int64)
                    row, got, score = state.bucket(p_ids, p)
                    yield pa.RecordBatch.from_arrays([pa.array(ids[row]), pa.array(got), pa.array(score)], names=["query_id", "vec_id", "score"])

        found.append(bucketed.select("id", "vec").mapInArrow(scan, "query_id bigint, vec_id bigint, score bigint"))
    rows = found[0]
    for more in found[1:]:
        rows = rows.unionAll(more)
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return rows.dropDuplicates().withColumn("rank", rank.cast("int")).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


#: DuckDB: all products, ranked.
ORACLE = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS vec FROM embeddings
  WHERE vec_id IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, p.vec_id, list_inner_product(q.vec, p.vec)::BIGINT AS score FROM v q JOIN v p ON q.vec_id <> p.vec_id WHERE q.vec_id % 50 = 0),
r AS (SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INT AS rank, vec_id, score FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""
