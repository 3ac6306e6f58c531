"""Approximate nearest neighbours: neighbour graphs by NN-descent, searched greedily.

Vectors are dealt out by a hash into blocks that a task holds; every vector lies in one block
and travels once, as the floating-point numbers that it is.  Equal vectors meet there and form
one class, a node of the block's graph, with as many of its smallest ids as an answer can
need, so that a very common vector is one node; each batch that is read sends it once.
Within its block a node takes part in NN-descent (``descent.py``), and every query is searched
for in the graph of every block.  The best of all blocks are its answer: links never leave a
task, so no round writes or moves anything.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import FloatType

from . import descent
from .scratch import small_batches, stored
from .vectors import matrix, usable

#: Neighbours of a node, members introduced in a round, rounds, projection trees and nodes of
#: a starting group; best nodes that a search keeps, nodes looked at a round, rounds, nodes it
#: starts among.  For blocks of ``USUAL`` nodes; see ``grown``.
DEGREE, MEMBERS, ROUNDS, TABLES, LEAF = 32, 40, 6, 8, 400
BEAM, LOOK, SEARCH_ROUNDS, SAMPLE = 56, 24, 12, 512
#: Rows of a block: a 32nd of the table, within these.
USUAL, LARGEST = 8192, 131_072
#: Queries searched for at once, and marks of nodes seen that they may take.
ASKED, SEEN = 128, 2_000_000
#: A round that changes fewer than this share of all neighbours is the last.
SETTLED = 0.05


def grown(base: int, count: int) -> int:
    """A size that holds for up to ``USUAL`` nodes, and grows by a fifth with each doubling
    beyond: searches among more nodes take more steps, and each can go astray."""
    return base + round(base * 0.2 * max(0.0, float(np.log2(max(1, count) / USUAL))))


def blocks_for(count: int) -> int:
    return max(1, -(-count // min(LARGEST, max(USUAL, count // 32))))


def firsts(group: np.ndarray, value: np.ndarray, keep: int | None) -> tuple[np.ndarray, np.ndarray]:
    """The ``keep`` smallest different values of each group, and where each group's start."""
    order = np.lexsort((value, group))
    group, value = group[order], value[order]
    once = np.r_[True, (group[1:] != group[:-1]) | (value[1:] != value[:-1])] if len(group) else np.zeros(0, bool)
    group, value = group[once], value[once]
    count = np.bincount(group)
    fine = np.arange(len(group)) - np.repeat(np.cumsum(count) - count, count) < (keep or len(group))
    return value[fine], np.concatenate([[0], np.cumsum(np.bincount(group[fine]))])


def distinct(v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Which rows of v are the first of their kind, and the kind of each row."""
    raw = np.ascontiguousarray(v).view(np.dtype((np.void, v.shape[1] * v.itemsize))).ravel()
    return np.unique(raw, return_index=True, return_inverse=True)[1:]


def coded(rows: DataFrame, width: int, keep: int | None, single: bool) -> DataFrame:
    """code (the bytes of a vector; single: as 32-bit floats) and ids (its ``keep`` smallest of
    a batch of rows).  rows: id, vec; shorter vectors are filled up with zeros."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            v = (matrix(batch.column(1), width) + 0.0).astype(np.float32 if single else np.float64)  # no -0.0
            at, kind = distinct(v)
            ids, start = firsts(kind.ravel(), batch.column(0).to_numpy(), keep)
            lists = pa.ListArray.from_arrays(pa.array(start.astype(np.int32)), pa.array(ids))
            yield pa.RecordBatch.from_arrays([pa.array([c.tobytes() for c in v[at]], pa.binary()), lists], names=["code", "ids"])

    return rows.select("id", "vec").mapInArrow(run, "code binary, ids array<bigint>")


class Block:
    """The nodes of a block with their graph, as searches need it."""

    def __init__(self, rows: pa.Table, width: int, single: bool, keep: int, sizes: dict):
        v = decoded(rows.column("code"), width, single)
        at, kind = distinct(v)
        lists = rows.column("ids").combine_chunks()
        each = lists.value_lengths().to_numpy()
        self.ids, self.start = firsts(np.repeat(kind.ravel(), each), lists.flatten().to_numpy(), keep)
        self.vectors = v[at]
        # searches square differences: of components that are neither huge nor tiny
        self.scale = 2.0 ** -float(np.frexp(np.abs(self.vectors).max())[1])
        self.v = (self.vectors * self.scale).astype(v.dtype)
        lists = descent.graph(self.v, sizes["degree"], sizes["members"], sizes["rounds"], sizes["trees"], sizes["leaf"], sizes["settled"])
        self.links = np.concatenate([lists.ids, descent.reverse(lists.ids, lists.d, lists.k)], 1)
        self.asked = max(1, min(ASKED, SEEN // len(self.v)))
        self.marks = descent.Marks(self.asked * len(self.v))

    def answers(self, q: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """row of q, id, distance: the k nearest ids found for each, ties to smaller ids."""
        n = len(self.v)
        beam = max(grown(BEAM, n), 2 * k)
        near, d = descent.search(self.v, self.links, (q * self.scale).astype(q.dtype), beam, grown(LOOK, n), grown(SEARCH_ROUNDS, n), grown(SAMPLE, n), self.marks)
        best = np.argsort(d, axis=1, kind="stable")[:, : 2 * k]
        row, col = np.nonzero(np.take_along_axis(near, best, 1) >= 0)
        node = near[row, best[row, col]]
        a, b, total = q[row].astype(np.float64), self.vectors[node].astype(np.float64), np.zeros(len(row))
        for j in range(q.shape[1]):  # in order, as a plain sum
            total += (a[:, j] - b[:, j]) * (a[:, j] - b[:, j])
        each = self.start[node + 1] - self.start[node]
        place = np.arange(each.sum()) - np.repeat(np.cumsum(each) - each, each) + np.repeat(self.start[node], each)
        row, ids, score = np.repeat(row, each), self.ids[place], np.repeat(np.sqrt(total), each)
        order = np.lexsort((ids, score, row))
        row, ids, score = row[order], ids[order], score[order]
        count = np.bincount(row, minlength=len(q))
        fine = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count) < k
        return row[fine], ids[fine], score[fine]


def decoded(code: pa.ChunkedArray, width: int, single: bool) -> np.ndarray:
    return np.frombuffer(b"".join(code.to_pylist()), np.float32 if single else np.float64).reshape(-1, width)


def searched(batches: Iterator[pa.RecordBatch], width: int, single: bool, k: int, sizes: dict) -> Iterator[pa.RecordBatch]:
    """From the rows of whole blocks (block, query, code, ids), a block's nodes (query: null)
    before its queries, to query, vec_id and score of the k nearest of each block."""
    held: list[pa.RecordBatch] = []
    waiting: list[pa.RecordBatch] = []
    at = block = None

    def found() -> Iterator[pa.RecordBatch]:
        nonlocal block, held
        if held and block is None:
            block, held = Block(pa.Table.from_batches(held), width, single, k, sizes), []
        rows = pa.Table.from_batches(waiting)
        waiting.clear()
        if block is not None:
            names, q = rows.column("query").to_numpy(), decoded(rows.column("code"), width, single)
            for a in range(0, len(q), step := block.asked):
                row, ids, score = block.answers(q[a : a + step], k)
                yield pa.RecordBatch.from_arrays([pa.array(names[a + row]), pa.array(ids), pa.array(score)], names=["query", "vec_id", "score"])

    for batch in batches:
        key = batch.column(0).to_numpy()
        cuts = np.r_[0, np.flatnonzero(key[1:] != key[:-1]) + 1, len(key)] if len(key) else np.zeros(1, int)
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            if at != key[a]:
                if waiting:
                    yield from found()
                at, block, held = key[a], None, []
            part = batch.slice(a, b - a)
            nodes = part.column("query").null_count  # they come first
            if nodes:
                held.append(part.slice(0, nodes))
            if nodes < part.num_rows:
                waiting.append(part.slice(nodes))
                if sum(x.num_rows for x in waiting) >= 2048:
                    yield from found()
    if waiting:
        yield from found()


def approximate_neighbours(rows: DataFrame, every: int = 100, k: int = 10, id_col: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """query_id, rank, vec_id, score: for rows whose id is a multiple of ``every``, the k
    nearest others found, by Euclidean distance in double precision; ties go to smaller ids.

    Rows without an id, and vectors that are null, empty, zero or hold null, NaN or infinity,
    take no part; vectors of fewer components count as filled up with zeros; equal rows
    count once; fewer candidates than k give fewer rows; empty tables give none."""
    usable_rows = usable(small_batches(rows), id_col, vector, zero=False)
    width, count = usable_rows.agg(F.max(F.size("vec")), F.count(F.lit(1))).first()
    if not width:
        return rows.sparkSession.createDataFrame([], "query_id bigint, rank int, vec_id bigint, score double")
    single, blocks = isinstance(rows.schema[vector].dataType.elementType, FloatType), blocks_for(count)
    queries = coded(usable_rows.where(F.pmod("id", F.lit(every)) == 0), width, None, single)
    queries = stored(queries.select(F.xxhash64("code").alias("query"), "code", "ids"), "queries")
    asked = queries.dropDuplicates(["query"]).select(F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("block"), "query", "code", F.lit(None).cast("array<bigint>").alias("ids"))
    nodes = coded(usable_rows, width, k + 1, single)
    nodes = nodes.select(F.pmod(F.xxhash64("code"), F.lit(blocks)).cast("int").alias("block"), F.lit(None).cast("bigint").alias("query"), "code", "ids")
    sizes = {"degree": DEGREE, "members": MEMBERS, "rounds": ROUNDS, "trees": TABLES, "leaf": LEAF, "settled": SETTLED}
    # nulls, the nodes, sort first
    dealt = nodes.unionAll(asked).repartitionById(blocks, "block").sortWithinPartitions("block", "query")
    found = stored(dealt.mapInArrow(lambda b: searched(b, width, single, k + 1, sizes), "query bigint, vec_id bigint, score double"), "found")
    few = found.withColumn("place", F.row_number().over(Window.partitionBy("query").orderBy("score", "vec_id"))).where(F.col("place") <= k + 1).drop("place")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy("score", "vec_id"))
    answer = queries.select("query", F.explode("ids").alias("query_id")).dropDuplicates().join(few, "query").where("query_id <> vec_id")
    return answer.withColumn("rank", rank.cast("int")).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
