"""Graphs from the given tables, each with the SQL of its edges for DuckDB.

Vertex ids carry the kind of entity in their top bits; see ``graph.TAGS``.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..graph import TAGS, EdgeGraph, build_graph, vid
from .edges import dictionary
from .tables import load_table


def sid(kind: str, key: str) -> str:
    """SQL of a vertex id."""
    return f"({TAGS[kind] << 56}::BIGINT + ({key})::BIGINT)"


@dataclass(frozen=True)
class Builder:
    edges: Callable[[SparkSession, str], DataFrame]
    sql: str  # a query with columns a, b
    stands_for: str
    isolated: Callable[[SparkSession, str], DataFrame] | None = None
    isolated_sql: str | None = None  # a query with column v


def _pairs(df: DataFrame, a, b) -> DataFrame:
    return df.select(a.alias("a"), b.alias("b"))


def geo_tree(s, d):
    nation = _pairs(load_table(s, d, "nation"), vid("nation", "n_nationkey"), vid("region", "n_regionkey"))
    customer = _pairs(load_table(s, d, "customer"), vid("customer", "c_custkey"), vid("nation", "c_nationkey"))
    return nation.unionAll(customer).unionAll(_pairs(load_table(s, d, "supplier"), vid("supplier", "s_suppkey"), vid("nation", "s_nationkey")))


GEO_SQL = f"""SELECT {sid("nation", "n_nationkey")} AS a, {sid("region", "n_regionkey")} AS b FROM nation
UNION ALL SELECT {sid("customer", "c_custkey")}, {sid("nation", "c_nationkey")} FROM customer
UNION ALL SELECT {sid("supplier", "s_suppkey")}, {sid("nation", "s_nationkey")} FROM supplier"""


def line_graph(kind_a: str, a: str, kind_b: str, b: str):
    return lambda s, d: _pairs(load_table(s, d, "lineitem", a, b), vid(kind_a, a), vid(kind_b, b))


def cust_part(s, d):
    lines, orders = load_table(s, d, "lineitem", "l_orderkey", "l_partkey"), load_table(s, d, "orders", "o_orderkey", "o_custkey")
    return _pairs(lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")), vid("customer", "o_custkey"), vid("part", "l_partkey"))


def copurchase(s, d):
    """Pairs of parts of an order: a self-join on the order; orders are small by nature."""
    p = load_table(s, d, "lineitem", "l_orderkey", "l_partkey").distinct()
    q = p.select("l_orderkey", F.col("l_partkey").alias("other"))
    return _pairs(p.join(q, "l_orderkey").where("l_partkey < other"), vid("part", "l_partkey"), vid("part", "other")).distinct()


def cust_order(s, d):
    return _pairs(load_table(s, d, "orders", "o_custkey", "o_orderkey"), vid("customer", "o_custkey"), vid("order", "o_orderkey"))


def ship_mesh(s, d):
    rows = load_table(s, d, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_shipdate").withColumn("node", vid("line", F.col("l_orderkey") * 10 + F.col("l_linenumber")))
    part = F.lead("node").over(Window.partitionBy("l_partkey").orderBy("l_shipdate", "node"))
    order = F.lead("node").over(Window.partitionBy("l_orderkey").orderBy("node"))
    return _pairs(rows, F.col("node"), part).unionAll(_pairs(rows, F.col("node"), order))


SHIP_SQL = f"""WITH r AS (SELECT {sid("line", "l_orderkey * 10 + l_linenumber")} AS node, l_partkey, l_orderkey, l_shipdate FROM lineitem)
SELECT node AS a, lead(node) OVER (PARTITION BY l_partkey ORDER BY l_shipdate, node) AS b FROM r
UNION ALL SELECT node, lead(node) OVER (PARTITION BY l_orderkey ORDER BY node) FROM r"""


def event_paths(s, d):
    e = load_table(s, d, "events", "event_id", "user_id", "ts")
    nxt = F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return _pairs(e, vid("event", "event_id"), vid("event", nxt))


def event_road(s, d):
    """Each user's next event, and the next event of all: the latter by ranges of time, so that
    no task sorts everything; the last of a range meets the first of the next."""
    e = load_table(s, d, "events", "event_id", "ts").withColumn("day", F.date_trunc("day", "ts"))
    here = Window.partitionBy("day").orderBy("ts", "event_id")
    within = _pairs(e, vid("event", "event_id"), vid("event", F.lead("event_id").over(here)))
    ends = e.groupBy("day").agg(F.min(F.struct("ts", "event_id")).event_id.alias("first"), F.max(F.struct("ts", "event_id")).event_id.alias("last"))
    across = _pairs(ends, vid("event", "last"), vid("event", F.lead("first").over(Window.orderBy("day"))))
    return event_paths(s, d).unionAll(within).unionAll(across)


EVENT_PATHS_SQL = f"""SELECT {sid("event", "event_id")} AS a, {sid("event", "lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id)")} AS b FROM events"""
EVENT_ROAD_SQL = f"""{EVENT_PATHS_SQL} UNION ALL SELECT {sid("event", "event_id")}, {sid("event", "lead(event_id) OVER (ORDER BY ts, event_id)")} FROM events"""


def user_key(s, d):
    e = load_table(s, d, "events", "user_id", "props").withColumn("k", F.get_json_object("props", "$.k").cast("bigint"))
    return _pairs(e, vid("user", "user_id"), vid("json_key", "k"))


def conv_comb(s, d):
    c = load_table(s, d, "conversations", "conv_id", "turn")
    node = F.col("conv_id") * 100 + F.col("turn")
    back = F.lag("turn").over(Window.partitionBy("conv_id").orderBy("turn"))
    chain = _pairs(c.withColumn("p", back).where("p is not null"), vid("turn", node), vid("turn", F.col("conv_id") * 100 + F.col("p")))
    return chain.unionAll(_pairs(c, vid("turn", node), vid("turn", F.lit(1 << 40) + node)))


CONV_SQL = f"""SELECT {sid("turn", "conv_id * 100 + turn")} AS a, {sid("turn", "conv_id * 100 + lag(turn) OVER (PARTITION BY conv_id ORDER BY turn)")} AS b FROM conversations
UNION ALL SELECT {sid("turn", "conv_id * 100 + turn")}, {sid("turn", f"{1 << 40} + conv_id * 100 + turn")} FROM conversations"""


def _part_rows(s, d):
    part = load_table(s, d, "part", "p_partkey")
    low, n = part.agg(F.min("p_partkey"), F.count(F.lit(1))).first()
    return part.select((F.col("p_partkey") - low).alias("i")), n, math.isqrt(n), low


def part_grid(s, d):
    i, n, w, low = _part_rows(s, d)
    at = lambda x: vid("part", F.col("i") + x + low)
    return _pairs(i.where(f"i % {w} < {w - 1} and i + 1 < {n}"), at(0), at(1)).unionAll(_pairs(i.where(f"i + {w} < {n}"), at(0), at(w)))


def part_trimesh(s, d):
    i, n, w, low = _part_rows(s, d)
    at = lambda x: vid("part", F.col("i") + x + low)
    return part_grid(s, d).unionAll(_pairs(i.where(f"i % {w} < {w - 1} and i + {w + 1} < {n}"), at(0), at(w + 1)))


def part_cycle(s, d):
    i, n, _, low = _part_rows(s, d)
    return _pairs(i, vid("part", F.col("i") + low), vid("part", (F.col("i") + 1) % n + low))


PART_SQL = "WITH p AS (SELECT p_partkey - (SELECT min(p_partkey) FROM part) AS i, (SELECT count(*) FROM part) AS n, floor(sqrt((SELECT count(*) FROM part)))::BIGINT AS w, (SELECT min(p_partkey) FROM part) AS low FROM part)"
GRID_SQL = f"""SELECT {sid("part", "i + low")} AS a, {sid("part", "i + 1 + low")} AS b FROM p WHERE i % w < w - 1 AND i + 1 < n
UNION ALL SELECT {sid("part", "i + low")}, {sid("part", "i + w + low")} FROM p WHERE i + w < n"""
DIAGONAL_SQL = f"""SELECT {sid("part", "i + low")}, {sid("part", "i + w + 1 + low")} FROM p WHERE i % w < w - 1 AND i + w + 1 < n"""
CYCLE_SQL = f"""SELECT {sid("part", "i + low")} AS a, {sid("part", "(i + 1) % n + low")} AS b FROM p"""


def page_links(s, d):
    pages = load_table(s, d, "pages", "page_id", "html")
    links = pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("value")).distinct()
    return _pairs(links.join(dictionary(links), "value"), vid("page", "page_id"), vid("string", "id"))


PAGE_SQL = f"""WITH l AS (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS value FROM pages),
k AS (SELECT value, row_number() OVER (ORDER BY value) - 1 AS id FROM (SELECT DISTINCT value FROM l))
SELECT {sid("page", "page_id")} AS a, {sid("string", "id")} AS b FROM l JOIN k USING (value)"""


def doc_hub(s, d):
    docs = load_table(s, d, "documents", "doc_id", "source", "lang")
    ids = dictionary(docs.select(F.concat(F.lit("s:"), "source").alias("value")).unionAll(docs.select(F.concat(F.lit("l:"), "lang").alias("value"))))
    a = docs.withColumn("value", F.concat(F.lit("s:"), "source")).join(F.broadcast(ids), "value")
    pairs = docs.select("source", "lang").distinct()
    b = pairs.join(ids.select(F.col("value").alias("sv"), F.col("id").alias("si")), F.col("sv") == F.concat(F.lit("s:"), "source")).join(ids.select(F.col("value").alias("lv"), F.col("id").alias("li")), F.col("lv") == F.concat(F.lit("l:"), "lang"))
    return _pairs(a, vid("doc", "doc_id"), vid("string", "id")).unionAll(_pairs(b, vid("string", "si"), vid("string", "li")))


DOC_SQL = f"""WITH k AS (SELECT value, row_number() OVER (ORDER BY value) - 1 AS id FROM (SELECT 's:' || source AS value FROM documents UNION SELECT 'l:' || lang FROM documents) WHERE value IS NOT NULL)
SELECT {sid("doc", "doc_id")} AS a, {sid("string", "id")} AS b FROM documents JOIN k ON value = 's:' || source
UNION ALL SELECT DISTINCT {sid("string", "x.id")}, {sid("string", "y.id")} FROM documents JOIN k x ON x.value = 's:' || source JOIN k y ON y.value = 'l:' || lang"""


#: Vectors of a block of the nearest-neighbour graph: two blocks and their products fit a task.
KNN_BLOCK = 4096


def knn_graph(s, d, k: int = 5):
    """The k nearest by cosine (ties by id), symmetrised.  All pairs, as products of blocks;
    those near enough to a query's k best of a block are scored again one by one."""
    e = load_table(s, d, "embeddings", "vec_id", "embedding").where("embedding is not null")
    unit = e.select("vec_id", F.expr("transform(embedding, x -> cast(x as double))").alias("v"))
    norm = F.sqrt(F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x))
    unit = unit.select("vec_id", "v", norm.alias("len"))
    count = unit.count()
    blocks = max(1, -(-count // KNN_BLOCK))
    dealt = unit.withColumn("block", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int"))
    others = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    rows = dealt.select(F.col("block").alias("p"), others.alias("q"), F.lit(False).alias("asks"), "vec_id", "v", "len").unionAll(dealt.select(others.alias("p"), F.col("block").alias("q"), F.lit(True), "vec_id", "v", "len"))

    def near(table: pa.Table) -> pa.Table:
        asks, ids, length = (table.column(c).to_numpy() for c in ("asks", "vec_id", "len"))
        lists = table.column("v").combine_chunks()
        sizes = lists.value_lengths().to_numpy()
        if len(set(sizes)) > 1:
            raise ValueError("vectors of different lengths have no cosine")
        v = lists.flatten().to_numpy(zero_copy_only=False).reshape(len(ids), -1)
        qs, ps, out = np.flatnonzero(asks), np.flatnonzero(~asks), []
        with np.errstate(divide="ignore", invalid="ignore"):
            for lo in range(0, len(qs) if len(ps) else 0, 512):
                some = qs[lo : lo + 512]
                cos = v[some] @ v[ps].T / (length[some][:, None] * length[ps])
                cos[ids[some][:, None] == ids[ps]] = -np.inf
                cos[np.isnan(cos)] = np.inf  # a NaN comes first in the order, and is kept
                least = np.partition(cos, -min(k, len(ps)), axis=1)[:, -min(k, len(ps))]
                r, c = np.nonzero((cos >= least[:, None] - 1e-8) & (cos > -np.inf))
                r, c = some[r], ps[c]
                dot = np.zeros(len(r))
                for i in range(v.shape[1]):  # one component after the other, as a plain sum goes
                    dot += v[r, i] * v[c, i]
                out.append((ids[r], ids[c], dot / (length[r] * length[c])))
        columns = [np.concatenate(x) for x in zip(*out, strict=True)] if out else [np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)]
        return pa.Table.from_arrays([pa.array(x) for x in columns], names=["q", "vec_id", "cos"])

    scored = rows.groupBy("p", "q").applyInArrow(near, "q bigint, vec_id bigint, cos double").withColumn("cos", F.round("cos", 9))
    rank = F.row_number().over(Window.partitionBy("q").orderBy(F.desc("cos"), "vec_id"))
    return _pairs(scored.withColumn("r", rank).where(F.col("r") <= k), vid("vector", "q"), vid("vector", "vec_id"))


KNN_SQL = f"""WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings WHERE embedding IS NOT NULL),
u AS (SELECT vec_id, v, sqrt(list_sum(list_transform(v, lambda x: x * x))) AS len FROM v),
s AS (SELECT q.vec_id AS q, p.vec_id AS p, round(list_inner_product(q.v, p.v) / (q.len * p.len), 9) AS cos FROM u q JOIN u p ON q.vec_id <> p.vec_id),
r AS (SELECT q, p, row_number() OVER (PARTITION BY q ORDER BY cos DESC, p) AS r FROM s)
SELECT {sid("vector", "q")} AS a, {sid("vector", "p")} AS b FROM r WHERE r <= 5"""


def near_dup(s, d):
    """A star per line: every document that holds a long line, to the first that does."""
    docs = load_table(s, d, "documents", "doc_id", "text")
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("raw")).select("doc_id", F.lower(F.trim("raw")).alias("line")).where(F.length("line") > 40)
    lines = lines.select("doc_id", F.md5(F.encode("line", "utf-8")).alias("key")).distinct()
    first = lines.groupBy("key").agg(F.min("doc_id").alias("hub"))
    return _pairs(lines.join(first, "key"), vid("doc", "doc_id"), vid("doc", "hub"))


NEAR_SQL = f"""WITH l AS (SELECT DISTINCT doc_id, md5(lower(trim(raw, ' '))) AS key FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS raw FROM documents) WHERE length(lower(trim(raw, ' '))) > 40),
f AS (SELECT key, min(doc_id) AS hub FROM l GROUP BY key)
SELECT {sid("doc", "doc_id")} AS a, {sid("doc", "hub")} AS b FROM l JOIN f USING (key)"""


def rmat_bits(sf_rows: int) -> int:
    return max(6, math.ceil(math.log2(max(2, sf_rows) / 7.4)))


def rmat_keys(s, d):
    lines = load_table(s, d, "lineitem", "l_orderkey", "l_linenumber").select((F.col("l_orderkey") * 8 + F.col("l_linenumber") + 1).alias("x")).distinct()
    a = b = F.lit(0).cast("bigint")
    for i in range(rmat_bits(load_table(s, d, "lineitem", "l_orderkey").count())):
        h = F.floor(((F.col("x") * (2654435 + 97 * i) + 40503 * (i + 1) ** 2) % 1000003) * 100 / 1000003)
        a = a + F.when(h < 76, 0).otherwise(1 << i)
        b = b + F.when((h < 57) | (h >= 76) & (h < 95), 0).otherwise(1 << i)
    return _pairs(lines, a, b)


def _rmat_sql() -> str:
    bit = lambda test: " + ".join(f"CASE WHEN {i} >= bits OR {test(f'(((x * {2654435 + 97 * i} + {40503 * (i + 1) ** 2}) % 1000003) * 100 // 1000003)')} THEN 0 ELSE {1 << i} END" for i in range(24))
    return f"""WITH k AS (SELECT greatest(6, ceil(log2(count(*) / 7.4)))::INT AS bits FROM lineitem), l AS (SELECT DISTINCT l_orderkey * 8 + l_linenumber + 1 AS x, bits FROM lineitem, k)
SELECT ({bit(lambda h: f"{h} < 76")})::BIGINT AS a, ({bit(lambda h: f"({h} < 57 OR ({h} >= 76 AND {h} < 95))")})::BIGINT AS b FROM l"""


def rmat_ids(s, d):
    return s.range(1 << rmat_bits(load_table(s, d, "lineitem", "l_orderkey").count())).select(F.col("id").alias("v"))


def label_graph(s, d):
    l = load_table(s, d, "labels")  # noqa: E741
    return _pairs(l, vid("doc", "doc_id"), vid("string", F.col("quality") * 2 + F.col("toxic")))


def doc_ids(s, d):
    return load_table(s, d, "documents", "doc_id").select(vid("doc", "doc_id").alias("v"))


DOC_IDS_SQL = f"""SELECT {sid("doc", "doc_id")} AS v FROM documents"""

BUILDERS: dict[str, Builder] = {
    "geo_tree": Builder(geo_tree, GEO_SQL, "Internet topology: hubs and leaves, a forest"),
    "order_part": Builder(line_graph("order", "l_orderkey", "part", "l_partkey"), f"SELECT {sid('order', 'l_orderkey')} AS a, {sid('part', 'l_partkey')} AS b FROM lineitem", "citations"),
    "order_supp": Builder(line_graph("order", "l_orderkey", "supplier", "l_suppkey"), f"SELECT {sid('order', 'l_orderkey')} AS a, {sid('supplier', 'l_suppkey')} AS b FROM lineitem", "huge hubs"),
    "cust_part": Builder(cust_part, f"SELECT {sid('customer', 'o_custkey')} AS a, {sid('part', 'l_partkey')} AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey", "journal community"),
    "part_supp": Builder(line_graph("part", "l_partkey", "supplier", "l_suppkey"), f"SELECT {sid('part', 'l_partkey')} AS a, {sid('supplier', 'l_suppkey')} AS b FROM lineitem", "dense, small diameter"),
    "copurchase": Builder(copurchase, f"SELECT DISTINCT {sid('part', 'x.l_partkey')} AS a, {sid('part', 'y.l_partkey')} AS b FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_partkey < y.l_partkey", "product co-purchases"),
    "cust_order": Builder(cust_order, f"SELECT {sid('customer', 'o_custkey')} AS a, {sid('order', 'o_orderkey')} AS b FROM orders", "stars"),
    "ship_mesh": Builder(ship_mesh, SHIP_SQL, "low-degree mesh"),
    "event_road": Builder(event_road, EVENT_ROAD_SQL, "road map"),
    "event_paths": Builder(event_paths, EVENT_PATHS_SQL, "paths"),
    "user_key": Builder(user_key, f"SELECT {sid('user', 'user_id')} AS a, {sid('json_key', 'props->>$.k'.replace('$.k', chr(39) + '$.k' + chr(39)))} AS b FROM events", "small world"),
    "conv_comb": Builder(conv_comb, CONV_SQL, "caterpillars"),
    "part_grid": Builder(part_grid, f"{PART_SQL} {GRID_SQL}", "grid"),
    "part_trimesh": Builder(part_trimesh, f"{PART_SQL} {GRID_SQL} UNION ALL {DIAGONAL_SQL}", "triangulation"),
    "part_cycle": Builder(part_cycle, f"{PART_SQL} {CYCLE_SQL}", "worst case: all eccentricities equal"),
    "page_links": Builder(page_links, PAGE_SQL, "web links"),
    "doc_hub": Builder(doc_hub, DOC_SQL, "hubs with cycles"),
    "knn_graph": Builder(knn_graph, KNN_SQL, "geometric"),
    "near_dup": Builder(near_dup, NEAR_SQL, "many components, isolated vertices", doc_ids, DOC_IDS_SQL),
    "rmat_keys": Builder(rmat_keys, _rmat_sql(), "RMAT with isolated ids", rmat_ids, "SELECT range AS v FROM range((SELECT 2 ** greatest(6, ceil(log2(count(*) / 7.4))) FROM lineitem)::BIGINT)"),
    "label_graph": Builder(label_graph, f"SELECT {sid('doc', 'doc_id')} AS a, {sid('string', 'quality * 2 + toxic')} AS b FROM labels", "degree-0 vertices", doc_ids, DOC_IDS_SQL),
}


def load(spark: SparkSession, sf_dir: str, name: str, parts: int | None = None) -> EdgeGraph:
    b = BUILDERS[name]
    return build_graph(b.edges(spark, sf_dir), name, b.isolated(spark, sf_dir) if b.isolated else None, parts)
