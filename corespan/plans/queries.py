"""Queries over the given tables, one for each method, variant, baseline, measure and operator,
with the SQL of their answers where SQL can give them."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..baselines import frames as B
from ..functions import metrics as M
from ..graph import induced_subgraph, is_symmetric
from ..operators import bfs, prune, state, sweep, theory
from ..operators.blockwise import block_distances, blocks_by_range
from ..operators.components import component_sizes, connected_components
from ..operators.diameter import eccentricities, exact_diameter, fits_one_task, metrics_row
from ..plans import oracle as O
from ..plans import sql_surface
from ..sources.builders import BUILDERS, load, sid
from ..sources.tables import load_table
from ..streaming import edges as streaming

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql:
            ORACLES[name] = sql
        return fn

    return add


def one(spark: SparkSession, schema: str, *row) -> DataFrame:
    return spark.createDataFrame([row], schema)


# ---------------------------------------------------------------- graphs

for _g in BUILDERS:
    query(
        f"graph_profile_{_g}",
        O.graph(_g) + f"SELECT '{_g}' AS graph, count(*)::BIGINT AS n, sum(deg)::BIGINT AS half_edges, avg(deg)::DOUBLE AS avg_degree, max(deg)::BIGINT AS max_degree, count(*) FILTER (deg = 1)::BIGINT AS leaves, count(*) FILTER (deg = 0)::BIGINT AS isolated FROM vs",
    )(lambda s, d, g=_g: M.profile_graph(load(s, d, g)))

for _g in ("part_grid", "page_links", "event_road", "doc_hub"):
    query(f"half_edges_{_g}", O.graph(_g) + "SELECT src, dst FROM he")(lambda s, d, g=_g: load(s, d, g).half_edges)

for _g in ("order_supp", "user_key", "rmat_keys"):
    query(f"degrees_{_g}", O.graph(_g) + "SELECT v, deg::INT AS deg FROM vs")(lambda s, d, g=_g: load(s, d, g).vertices)

for _g in ("geo_tree", "cust_order", "conv_comb", "page_links", "near_dup", "rmat_keys", "label_graph", "event_paths"):
    query(f"components_{_g}", O.graph(_g, O.COMPS) + "SELECT v, comp FROM cc")(lambda s, d, g=_g: connected_components(load(s, d, g)))

query(
    "component_sizes",
    O.graph("page_links", O.COMPS) + "SELECT comp, count(*)::BIGINT AS size, (sum(deg) // 2)::BIGINT AS edges FROM cc JOIN vs USING (v) GROUP BY comp",
)(lambda s, d: component_sizes(g := load(s, d, "page_links"), connected_components(g)))

query(
    "degree_histogram",
    O.graph("order_supp") + "SELECT deg::BIGINT AS deg, vertices, rank() OVER (ORDER BY deg DESC)::BIGINT AS rank_from_top, (sum(vertices) OVER (ORDER BY deg) / sum(vertices) OVER ())::DOUBLE AS share_upto FROM (SELECT deg, count(*)::BIGINT AS vertices FROM vs GROUP BY deg)",
)(lambda s, d: M.degree_histogram(load(s, d, "order_supp")))

query(
    "symmetry_check",
    O.graph("ship_mesh") + "SELECT count(*)::BIGINT AS half_edges, 0::BIGINT AS unmatched FROM he",
)(lambda s, d: is_symmetric(load(s, d, "ship_mesh").half_edges))


@query("induced_subgraph", O.graph("page_links", O.COMPS) + "SELECT src, dst FROM he JOIN cc ON cc.v = he.src WHERE comp = (SELECT comp FROM cc GROUP BY comp ORDER BY count(*) DESC, comp LIMIT 1)")
def _induced(s, d):
    """The largest component as a graph of its own."""
    g = load(s, d, "page_links")
    comps = connected_components(g)
    top = comps.groupBy("comp").count().orderBy(F.desc("count"), "comp").limit(1)
    return induced_subgraph(g, comps.join(top, "comp", "left_semi")).half_edges


query("isolated_vertices", O.graph("near_dup") + "SELECT v FROM vs WHERE deg = 0")(lambda s, d: load(s, d, "near_dup").vertices.where("deg = 0").select("v"))

# ---------------------------------------------------------------- searches

for _name, _g, _dir in (("push", "cust_part", "push"), ("pull", "part_supp", "pull"), ("auto", "order_part", "auto")):
    query(f"bfs_levels_{_name}", O.graph(_g, O.bfs("du", O.CENTER)) + "SELECT v, dist FROM du")(lambda s, d, g=_g, k=_dir: bfs.level_bfs(x := load(s, d, g), sweep.pick_center(x), direction=k).dist)

query("bfs_partial", O.graph("event_road", O.bfs("du", O.CENTER, 5)) + "SELECT v, dist FROM du")(lambda s, d: bfs.level_bfs(g := load(s, d, "event_road"), sweep.pick_center(g), max_level=5).dist)


@query("bfs_nearest_source", O.graph("user_key", "du(v, dist) USING KEY (v) AS (SELECT v, 0 FROM (SELECT v FROM vs ORDER BY v LIMIT 3) UNION SELECT DISTINCT h.dst, x.dist + 1 FROM du x JOIN he h ON h.src = x.v WHERE NOT EXISTS (SELECT 1 FROM recurring.du r WHERE r.v = h.dst))") + "SELECT v, dist FROM du")
def _nearest(s, d):
    g = load(s, d, "user_key")
    return bfs.level_bfs(g, g.vertices.orderBy("v").limit(3)).dist


@query("bfs_blockwise", O.graph("part_grid", O.bfs("du", "SELECT min(v) FROM vs")) + "SELECT v, dist FROM du")
def _blockwise(s, d):
    g = load(s, d, "part_grid")
    return block_distances(g, g.vertices.agg(F.min("v")).first()[0], blocks_by_range(g, 8))[0]


query("multi_root_ecc", O.graph("page_links", O.PAIRS) + "SELECT r AS v, max(d) AS ecc FROM ap GROUP BY r")(lambda s, d: eccentricities(load(s, d, "page_links"), engine="frame", wave=256))
query("eccentricities_in_lanes", O.graph("part_grid", O.PAIRS) + "SELECT r AS v, max(d) AS ecc FROM ap GROUP BY r")(lambda s, d: eccentricities(load(s, d, "part_grid"), engine="local", lanes=8))


@query("wave_bounds", O.graph("user_key", O.PAIRS, O.ECC, "rs AS (SELECT v AS r, ecc FROM ec ORDER BY v LIMIT 5)") + "SELECT ap.v, min(ap.d + rs.ecc)::INT AS ub FROM ap JOIN rs USING (r) GROUP BY ap.v")
def _wave_bounds(s, d):
    """Upper bounds that a wave of five searches gives all vertices, without a search of their own."""
    g = load(s, d, "user_key")
    return bfs.Wave(g, [r.v for r in g.vertices.where("deg > 0").orderBy("v").limit(5).collect()]).bounds()


query("neighbourhood_function", O.graph("user_key", O.bfs("du", O.CENTER)) + "SELECT dist AS level, count(*)::BIGINT AS size, (sum(count(*)) OVER (ORDER BY dist))::BIGINT AS reached FROM du GROUP BY dist")(
    lambda s, d: bfs.neighbourhood_function(g := load(s, d, "user_key"), sweep.pick_center(g))
)


@query("spread_bounds", O.graph("user_key", O.bfs("du", O.CENTER)) + "SELECT v, (dist + 1)::INT AS ub FROM du WHERE dist + 1 <= 3")
def _spread(s, d):
    g = load(s, d, "user_key")
    return bfs.spread_bounds(g, one(s, "v bigint, start int", sweep.pick_center(g), 1), 3)[0]


for _g in ("geo_tree", "user_key", "conv_comb", "page_links", "doc_hub", "knn_graph", "part_grid", "part_trimesh", "near_dup", "rmat_keys", "label_graph"):
    query(f"eccentricities_{_g}", O.graph(_g, O.PAIRS) + "SELECT r AS v, max(d) AS ecc FROM ap GROUP BY r")(lambda s, d, g=_g: eccentricities(load(s, d, g)))

query("eccentricities_frame", O.graph("user_key", O.PAIRS) + "SELECT r AS v, max(d) AS ecc FROM ap GROUP BY r")(lambda s, d: eccentricities(load(s, d, "user_key"), engine="frame"))

for _g in ("user_key", "page_links"):
    query(
        f"radius_center_{_g}",
        O.graph(_g, O.PAIRS, O.ECC, O.COMPS) + "SELECT comp, radius, diameter, count(*) FILTER (ecc = radius)::BIGINT AS central, count(*) FILTER (ecc = diameter)::BIGINT AS peripheral FROM (SELECT comp, ecc, min(ecc) OVER (PARTITION BY comp) AS radius, max(ecc) OVER (PARTITION BY comp) AS diameter FROM ec JOIN cc USING (v)) GROUP BY comp, radius, diameter",
    )(lambda s, d, g=_g: theory.radius_and_center(load(s, d, g)))

query("periphery", O.graph("part_grid", O.PAIRS, O.ECC) + "SELECT v, ecc FROM ec WHERE ecc = (SELECT max(ecc) FROM ec)")(lambda s, d: theory.periphery(eccentricities(load(s, d, "part_grid"))))

query("theorem_checks", O.graph("page_links", O.PAIRS, O.ECC, O.COMPS, *O.BALLS) + """SELECT 'neighbours' AS name, count(*)::BIGINT AS violations FROM he JOIN ec x ON x.v = he.src JOIN ec y ON y.v = he.dst WHERE abs(x.ecc - y.ecc) > 1
UNION ALL SELECT 'periphery', count(*) FROM (SELECT comp, max(ecc) AS top, list(ecc) AS all_ FROM ec JOIN cc USING (v) GROUP BY comp) WHERE top > 0 AND len(list_filter(all_, lambda x: x = top)) < 2
UNION ALL SELECT 'radius', count(*) FROM (SELECT min(ecc) AS radius, max(ecc) AS top FROM ec JOIN cc USING (v) GROUP BY comp) WHERE 2 * radius < top
UNION ALL SELECT 'ball_pairs', count(*) FROM ball x JOIN ball y USING (comp) JOIN ap ON ap.r = x.v AND ap.v = y.v JOIN bnd USING (comp) WHERE ap.d > bnd.b
UNION ALL SELECT 'ball_vertices', count(*) FROM ball""")(lambda s, d: theory.check_theorems(load(s, d, "page_links")))

# ---------------------------------------------------------------- bounds and pruning

SWEEP_COLUMNS = "SELECT c.v AS center, (SELECT max(dist) FROM du)::BIGINT AS center_ecc, far.v AS far, (SELECT max(dist) FROM dw)::BIGINT AS bound FROM far, (SELECT v FROM du WHERE dist = 0) c"
for _g in ("cust_part", "page_links", "part_supp", "copurchase", "user_key"):

    @query(f"double_sweep_{_g}", O.graph(_g, *O.SWEEP) + SWEEP_COLUMNS)
    def _sweep(s, d, g=_g):
        x = sweep.double_sweep(load(s, d, g))
        return one(s, "center bigint, center_ecc bigint, far bigint, bound bigint", x.center, x.from_center.ecc, x.far, x.bound)


BALL = "bound AS (SELECT greatest((SELECT max(dist) FROM dw), (SELECT max(dist) FROM du)) AS b)"
for _g in ("cust_part", "page_links"):

    @query(f"core_ball_{_g}", O.graph(_g, *O.SWEEP, BALL) + "SELECT v FROM du WHERE dist <= (SELECT b // 2 FROM bound)")
    def _ball(s, d, g=_g):
        x = sweep.double_sweep(load(s, d, g))
        return x.from_center.dist.withColumnRenamed("dist", "dist_u").where(prune.in_core_ball(max(x.bound, x.from_center.ecc))).select("v")


@query("core_ball_by_search", O.graph("page_links", O.bfs("du", O.CENTER)) + "SELECT v FROM du WHERE dist <= 3")
def _ball_search(s, d):
    g = load(s, d, "page_links")
    return prune.core_ball_by_search(g, sweep.pick_center(g), 7)


@query("core_ball_extended", O.graph("page_links", O.bfs("du", O.CENTER)) + "SELECT v FROM du WHERE dist > 2 AND dist <= 4")
def _ball_ring(s, d):
    g = load(s, d, "page_links")
    return bfs.level_bfs(g, sweep.pick_center(g)).dist.withColumnRenamed("dist", "dist_u").where(prune.core_ball_ring(5, 8)).select("v")


@query("component_balls", O.graph("conv_comb", O.COMPS, "ctr AS (SELECT comp, arg_max(v, row(deg, -v)) AS v FROM cc JOIN vs USING (v) GROUP BY comp)", "du(v, dist) USING KEY (v) AS (SELECT v, 0 FROM ctr UNION SELECT DISTINCT h.dst, x.dist + 1 FROM du x JOIN he h ON h.src = x.v WHERE NOT EXISTS (SELECT 1 FROM recurring.du r WHERE r.v = h.dst) AND x.dist < 2)") + "SELECT v FROM du")
def _balls(s, d):
    g = load(s, d, "conv_comb")
    return prune.component_balls(g, sweep.component_centers(connected_components(g), g), 5)


CHAINS = """wk(tip, prev, v, hops) AS (SELECT h.src, h.src, h.dst, 1 FROM he h JOIN vs t ON t.v = h.src AND t.deg = 1
  UNION ALL SELECT w.tip, w.v, h.dst, w.hops + 1 FROM wk w JOIN vs m ON m.v = w.v AND m.deg = 2 JOIN he h ON h.src = w.v AND h.dst <> w.prev)"""
for _g in ("conv_comb", "page_links", "event_paths", "ship_mesh"):
    query(f"chains_{_g}", O.graph(_g, CHAINS) + 'SELECT w.tip, w.v AS "end", w.hops, vs.deg = 1 AS end_is_tip FROM wk w JOIN vs USING (v) WHERE vs.deg <> 2')(lambda s, d, g=_g: prune.find_chains(load(s, d, g)))


SURVIVORS = (
    CHAINS, O.PAIRS,
    "ch AS (SELECT w.tip, w.v AS e, w.hops, vs.deg = 1 AS lone FROM wk w JOIN vs USING (v) WHERE vs.deg <> 2)",
    "best AS (SELECT e, max(hops) AS hops, arg_min(tip, row(-hops, tip)) AS tip FROM ch WHERE NOT lone GROUP BY e)",
    "reach AS (SELECT DISTINCT a.v FROM best b JOIN ap a ON a.r = b.e WHERE b.hops >= a.d)",
    "beaten AS (SELECT b.e FROM best b JOIN best c ON c.e <> b.e JOIN ap a ON a.r = c.e AND a.v = b.e WHERE c.hops - a.d >= b.hops)",
    "won AS (SELECT tip AS v FROM best WHERE e NOT IN (SELECT e FROM beaten))",
)
for _g in ("conv_comb", "page_links"):

    @query(f"chain_survivors_{_g}", O.graph(_g, *SURVIVORS) + "SELECT v, true AS kept FROM won UNION ALL SELECT tip, true FROM ch WHERE lone AND tip < e UNION ALL (SELECT v, false FROM reach UNION SELECT tip, false FROM ch WHERE NOT lone UNION SELECT tip, false FROM ch WHERE lone AND tip > e EXCEPT SELECT v, false FROM won)")
    def _survivors(s, d, g=_g):
        g = load(s, d, g)
        gone, kept = prune.prune_chains(g, prune.find_chains(g))
        return gone.withColumn("kept", F.lit(False)).unionAll(kept.withColumn("kept", F.lit(True)))


@query("bound_ball", O.graph("user_key", O.bfs("du", O.CENTER), "x AS (SELECT max(dist) AS ecc FROM du)") + "SELECT v, (dist + x.ecc)::INT AS ub FROM du, x WHERE dist + x.ecc <= x.ecc + 1")
def _bound_ball(s, d):
    g = load(s, d, "user_key")
    u = sweep.pick_center(g)
    e = bfs.level_bfs(g, u).ecc
    return prune.prune_bound_ball(g, one(s, "v bigint, ecc int", u, e), e + 1)


@query("bound_ball_extended", O.graph("user_key", O.bfs("du", O.CENTER), "x AS (SELECT max(dist) AS ecc FROM du)") + "SELECT v, (dist + x.ecc)::INT AS ub FROM du, x WHERE dist BETWEEN 1 AND 2")
def _extended(s, d):
    g = load(s, d, "user_key")
    u = sweep.pick_center(g)
    e = bfs.level_bfs(g, u).ecc
    first = prune.prune_bound_ball(g, one(s, "v bigint, ecc int", u, e), e + 1)
    return prune.extend_bound_balls(g, first, e + 1, e + 2).where(F.col("v") != u)


@query("small_component_cutoff", O.graph("page_links", O.COMPS) + "SELECT comp FROM cc GROUP BY comp HAVING count(*) - 1 <= 8")
def _cutoff(s, d):
    g = load(s, d, "page_links")
    return prune.small_components(component_sizes(g, connected_components(g)), 8)


query("tree_components", O.graph("geo_tree", O.PAIRS, O.COMPS) + "SELECT comp, max(d) AS diameter FROM ap JOIN cc ON cc.v = ap.r GROUP BY comp")(lambda s, d: theory.solve_tree_components(load(s, d, "geo_tree")))

# ---------------------------------------------------------------- the diameter

RESULT = ("n", "m", "components", "is_connected", "max_component_diameter")


def result(pair) -> DataFrame:
    return pair[0].select(*RESULT)


for _g in ("geo_tree", "part_grid", "part_trimesh", "page_links", "conv_comb", "user_key", "doc_hub", "knn_graph", "near_dup", "rmat_keys", "label_graph", "part_supp", "cust_part", "copurchase"):
    query(f"exact_diameter_{_g}", O.diameter(_g))(lambda s, d, g=_g: result(exact_diameter(load(s, d, g), engine="local")))

query(
    "exact_diameter_event_paths",
    "SELECT count(*)::BIGINT AS n, (count(*) - count(DISTINCT user_id))::BIGINT AS m, count(DISTINCT user_id)::BIGINT AS components, count(DISTINCT user_id) = 1 AS is_connected, (SELECT max(c) - 1 FROM (SELECT count(*) AS c FROM events GROUP BY user_id))::BIGINT AS max_component_diameter FROM events",
)(lambda s, d: result(exact_diameter(load(s, d, "event_paths"), engine="local")))
query(
    "exact_diameter_cust_order",
    "SELECT (count(*) + count(DISTINCT o_custkey))::BIGINT AS n, count(*)::BIGINT AS m, count(DISTINCT o_custkey)::BIGINT AS components, count(DISTINCT o_custkey) = 1 AS is_connected, (SELECT CASE WHEN max(c) > 1 THEN 2 ELSE 1 END FROM (SELECT count(*) AS c FROM orders GROUP BY o_custkey))::BIGINT AS max_component_diameter FROM orders",
)(lambda s, d: result(exact_diameter(load(s, d, "cust_order"), engine="local")))
query(
    "exact_diameter_part_cycle",
    "SELECT count(*)::BIGINT AS n, count(*)::BIGINT AS m, 1::BIGINT AS components, true AS is_connected, (count(*) // 2)::BIGINT AS max_component_diameter FROM part",
)(lambda s, d: result(exact_diameter(load(s, d, "part_cycle"), engine="local")))
for _g in ("order_part", "order_supp", "ship_mesh", "event_road"):
    query(f"exact_diameter_{_g}")(lambda s, d, g=_g: result(exact_diameter(load(s, d, g), engine="local")))
for _g in ("page_links", "part_grid", "user_key"):
    query(f"exact_diameter_whole_{_g}", O.diameter(_g))(lambda s, d, g=_g: result(exact_diameter(load(s, d, g), engine="whole")))
for _g in ("user_key", "page_links", "copurchase", "geo_tree", "doc_hub"):
    query(f"exact_diameter_frame_{_g}", O.diameter(_g))(lambda s, d, g=_g: result(exact_diameter(load(s, d, g), engine="frame")))
for _g in ("part_grid", "conv_comb"):
    query(f"exact_diameter_block_{_g}", O.diameter(_g))(lambda s, d, g=_g: result(exact_diameter(load(s, d, g), engine="block")))
query("exact_diameter_frame_components", O.diameter("label_graph"))(lambda s, d: result(exact_diameter(load(s, d, "label_graph"), engine="frame")))


@query("largest_component_diameter", O.graph("page_links", O.PAIRS, O.COMPS) + "SELECT max(d)::BIGINT AS diameter FROM ap JOIN cc USING (v) WHERE comp IN (SELECT comp FROM cc GROUP BY comp HAVING count(*) = (SELECT max(n) FROM (SELECT count(*) AS n FROM cc GROUP BY comp)))")
def _largest(s, d):
    return exact_diameter(load(s, d, "page_links"), engine="frame")[0].select(F.col("largest_component_diameter").alias("diameter"))


@query("diameter_agreement")
def _agreement(s, d):
    """Graphs beyond an all-pairs query in SQL: three methods and their values."""
    rows = []
    for name in ("order_supp", "event_road"):
        g = load(s, d, name)
        for method in ("core_first", "upper_bound_sweep", "interval_bounds"):
            rows.append((name, method, B.at_any_size(g, method).bound))
        g.release()
    return s.createDataFrame(rows, "graph string, method string, diameter bigint")


for _name, _options in {
    "no_core_ball": {"core_ball": False},
    "no_bound_ball": {"bound_ball": False},
    "no_chains": {"chains": False},
    "first_id": {"center": "first_id"},
    "batch1": {"batch": 1},
    "id_order": {"order": "id"},
    "ub_order": {"order": "ub"},
    "low_degree_order": {"order": "low_degree"},
}.items():
    query(f"exact_diameter_{_name}", O.diameter("page_links"))(lambda s, d, o=_options: result(exact_diameter(load(s, d, "page_links"), engine="local", **o)))
for _name, _options in {"ball_search": {"ball": "search"}, "full_bounds": {"bound_mode": "full", "batch": 4}, "push_only": {"direction": "push"}, "pull_only": {"direction": "pull"}}.items():
    query(f"exact_diameter_frame_{_name}", O.diameter("geo_tree"))(lambda s, d, o=_options: result(exact_diameter(load(s, d, "geo_tree"), engine="frame", **o)))


@query("diameter_disconnected", O.graph("page_links", O.COMPS) + "SELECT count(DISTINCT comp) > 1 AS infinite FROM cc")
def _infinite(s, d):
    return exact_diameter(load(s, d, "page_links"), engine="local")[0].select((F.col("diameter") == float("inf")).alias("infinite"))


# ---------------------------------------------------------------- baselines

for _m in ("all_pairs", "upper_bound_sweep", "interval_bounds", "fringe_descent"):
    for _g in ("user_key", "page_links", "part_grid"):
        query(f"{_m}_{_g}", O.max_ecc(_g))(lambda s, d, g=_g, m=_m: exact_diameter(load(s, d, g), engine="local", method=m)[0].select(F.col("max_component_diameter").alias("diameter")))
for _m in ("all_pairs", "upper_bound_sweep", "interval_bounds", "fringe_descent"):
    query(f"{_m}_frame", O.max_ecc("label_graph"))(lambda s, d, m=_m: one(s, "diameter bigint", getattr(B, m)(load(s, d, "label_graph")).bound))
for _g in ("user_key", "page_links", "part_grid"):
    query(f"bound_balls_only_{_g}", O.max_ecc(_g))(lambda s, d, g=_g: one(s, "diameter bigint", exact_diameter(load(s, d, g), engine="whole", method="bound_balls_only")[1].bound))

query("all_pairs_frame_rows", O.graph("user_key", O.PAIRS) + "SELECT r AS a, v AS b, d FROM ap")(lambda s, d: B.all_pairs_frame(load(s, d, "user_key")))
query("all_pairs_sql", O.graph("label_graph", O.PAIRS) + "SELECT r AS a, v AS b, d FROM ap")(lambda s, d: sql_surface.all_pairs_sql(load(s, d, "label_graph")))
query("bfs_sql", O.graph("user_key", O.bfs("du", O.CENTER)) + "SELECT v, dist FROM du")(lambda s, d: sql_surface.sql_bfs(g := load(s, d, "user_key"), sweep.pick_center(g)))


@query("approx_double_sweep_gap", O.graph("cust_part", *O.SWEEP, O.PAIRS) + "SELECT (SELECT max(dist) FROM dw)::BIGINT AS estimate, (SELECT max(d) FROM ap)::BIGINT AS exact, ((SELECT max(d) FROM ap) - (SELECT max(dist) FROM dw))::BIGINT AS gap")
def _gap(s, d):
    g = load(s, d, "cust_part")
    estimate, exact = B.approx_double_sweep(g), B.at_any_size(g, "core_first").bound
    return one(s, "estimate bigint, exact bigint, gap bigint", estimate, exact, M.estimate_gap(exact, estimate))


# ---------------------------------------------------------------- measures

PRUNED = ("geo_tree", "user_key", "page_links", "part_grid", "doc_hub")


@query("pruning_shares", " UNION ALL ".join(f"SELECT * FROM ({O.graph(g)} SELECT '{g}' AS graph, count(*)::BIGINT AS vertices, count(*) FILTER (deg = 0)::BIGINT AS degree_0, 100.0::DOUBLE AS percent FROM vs)" for g in PRUNED))
def _shares(s, d):
    """Every vertex has one cause: the counts add up to the graph's, as do those of degree 0."""
    out = None
    for g in PRUNED:
        shares = exact_diameter(load(s, d, g), engine="whole")[1].shares
        total = shares.agg(F.sum("vertices").alias("vertices"), F.coalesce(F.sum(F.when(F.col("cause") == "degree_0", F.col("vertices"))), F.lit(0)).cast("bigint").alias("degree_0"), F.round(F.sum("percent"), 6).alias("percent"))
        total = total.select(F.lit(g).alias("graph"), "vertices", "degree_0", "percent")
        out = total if out is None else out.unionAll(total)
    return out


#: Variants of the method, and methods to compare with, as in the ablation and traversal tables.
VARIANTS = {
    "core_first": {},
    "no_core_ball": {"core_ball": False},
    "no_bound_ball": {"bound_ball": False},
    "first_id": {"center": "first_id"},
    "no_chains": {"chains": False},
    "serial": {"batch": 1},
    "bound_balls_only": {"method": "bound_balls_only"},
    "fringe_descent": {"method": "fringe_descent"},
    "upper_bound_sweep": {"method": "upper_bound_sweep"},
    "interval_bounds": {"method": "interval_bounds"},
}
MEASURED = ("geo_tree", "cust_order", "event_paths", "user_key", "conv_comb", "part_grid", "part_trimesh", "part_cycle", "page_links", "doc_hub", "knn_graph", "near_dup", "rmat_keys", "label_graph", "part_supp", "copurchase", "event_road")


def measured_run(g, budget: float | None = None, **options):
    """A variant or baseline in one task where the graph fits one, else on tables."""
    if fits_one_task(g):
        return exact_diameter(g, engine="whole", **options, **({"budget": budget} if budget else {}))[1]
    method = options.pop("method", "core_first")
    if method == "bound_balls_only":
        method, options = "core_first", {"center": "first_id", "core_ball": False, "chains": False}
    if method == "core_first":
        return exact_diameter(g, engine="frame", budget=budget, **options)[1]
    began = time.perf_counter()
    run = getattr(B, method)(g, budget=budget)
    run.seconds = time.perf_counter() - began
    return run


def measured(s, d, graphs=MEASURED, variants=None, budget: float = 20.0, end: bool = False) -> DataFrame:
    """graph, method, diameter, traversals, seconds (null: not within the budget).  end: runs end
    with the budget, for what asks for seconds only: diameter and traversals are null then."""
    rows = []
    for name in graphs:
        g = load(s, d, name)
        for v, o in (variants or VARIANTS).items():
            run = measured_run(g, budget if end else None, **o)
            found = (None, None) if run.timed_out else (run.bound, run.traversals)
            rows.append((name, v, *found, run.seconds if run.seconds <= budget and not run.timed_out else None))
        g.release()
    return s.createDataFrame(rows, "graph string, method string, diameter bigint, traversals bigint, seconds double")


query("traversal_counts")(lambda s, d: M.pivot_report(measured(s, d, ("user_key", "page_links", "part_grid", "conv_comb"))))
query("ablation_agreement", " UNION ALL ".join(f"SELECT * FROM ({O.max_ecc(g)}) JOIN (SELECT '{g}' AS graph, {len(VARIANTS)}::BIGINT AS methods) ON true" for g in ("user_key", "page_links", "conv_comb")))(
    lambda s, d: measured(s, d, ("user_key", "page_links", "conv_comb")).groupBy("graph", "diameter").agg(F.count(F.lit(1)).alias("methods"))
)
query("ablation_speedups")(lambda s, d: M.speedup_matrix(measured(s, d, ("page_links", "part_grid", "conv_comb"), end=True)))
query("batch_sweep")(lambda s, d: measured(s, d, ("part_grid", "event_road"), {f"batch_{k}": {"batch": k} for k in (1, 4, 16, 64)}).select("graph", "method", "diameter", "traversals"))
query("threshold_sweep", O.graph("cust_part", O.bfs("du", O.CENTER)) + "SELECT unnest([0, 5, 10, 50, 100])::INT AS percent, (SELECT max(dist) FROM du)::BIGINT AS ecc, (SELECT count(*) FROM du)::BIGINT AS reached")(lambda s, d: threshold_sweep(s, d).select("percent", "ecc", "reached"))


def threshold_sweep(s, d, name="cust_part", percents=(0, 5, 10, 50, 100)) -> DataFrame:
    """percent (of the vertices in a frontier, above which it is pulled), ecc, reached, levels
    pulled, seconds."""
    g, rows = load(s, d, name), []
    u = sweep.pick_center(g)
    for p in percents:
        began = time.perf_counter()
        x = bfs.level_bfs(g, u, threshold=p / 100)
        rows.append((p, x.ecc, x.reached, len(x.pulled), time.perf_counter() - began))
    return s.createDataFrame(rows, "percent int, ecc bigint, reached bigint, pulled int, seconds double")


@query("stage_effectiveness")
def _effect(s, d):
    """Share of vertices that each stage takes out, graph by graph."""
    out = None
    for name in MEASURED:
        g = load(s, d, name)
        rows = exact_diameter(g, engine="whole")[1].shares.select(F.lit(name).alias("graph"), F.col("cause").alias("method"), "percent")
        out = rows if out is None else out.unionAll(rows)
    return out.groupBy("graph").pivot("method", ["degree_0", "core_ball", "chain", "bound_ball", "component", "tree", "evaluated"]).agg(F.first("percent"))


@query("stage_shares")
def _stages(s, d):
    out = None
    for name in ("user_key", "geo_tree", "copurchase"):
        g = load(s, d, name)
        one_ = M.stage_shares(g, exact_diameter(g, engine="frame")[1])
        out = one_ if out is None else out.unionAll(one_)
    return out


@query("run_metrics")
def _metrics(s, d):
    g = load(s, d, "part_grid")
    return metrics_row(g, "core_first", exact_diameter(g, engine="whole")[1]).select("graph", "method", "full_bfs", "traversals", "throughput_vps")


for _g in ("page_links", "part_grid", "conv_comb"):
    query(
        f"graph_profile_eccentric_{_g}",
        O.graph(_g, O.PAIRS) + f"SELECT '{_g}' AS graph, (SELECT count(*) FROM vs)::BIGINT AS n, (SELECT sum(deg) FROM vs)::BIGINT AS half_edges, (SELECT max(d) FROM ap)::BIGINT AS max_eccentricity",
    )(lambda s, d, g=_g: M.profile_graph(x := load(s, d, g)).select("graph", "n", "half_edges", F.lit(exact_diameter(x, engine="whole")[1].bound).cast("bigint").alias("max_eccentricity")))


PRICES = "SELECT CAST(year(o_orderdate) AS VARCHAR) AS graph, o_orderpriority AS method, CASE WHEN count(*) % 7 <> 0 THEN max(o_totalprice) END AS seconds FROM orders GROUP BY 1, 2"


@query("geo_mean_speedup", f"WITH r AS ({PRICES}) SELECT a.method AS method_a, b.method AS method_b, round(exp(avg(ln(b.seconds / a.seconds))), 9) AS geo_mean, min(b.seconds / a.seconds) AS worst, max(b.seconds / a.seconds) AS best, count(*)::BIGINT AS graphs FROM r a JOIN r b ON a.graph = b.graph AND a.method <> b.method WHERE a.seconds IS NOT NULL AND b.seconds IS NOT NULL GROUP BY 1, 2")
def _geo_mean(s, d):
    """Years as graphs, priorities as methods, the largest price of both as seconds (null, as if
    timed out, where the number of orders is a multiple of seven)."""
    top = F.when(F.count(F.lit(1)) % 7 != 0, F.max("o_totalprice")).cast("double")
    rows = load_table(s, d, "orders").groupBy(F.year("o_orderdate").cast("string").alias("graph"), F.col("o_orderpriority").alias("method")).agg(top.alias("seconds"))
    return M.speedup_matrix(rows).select("method_a", "method_b", F.round("geo_mean", 9).alias("geo_mean"), "worst", "best", "graphs")


CUBE_ROWS = "SELECT o_orderstatus AS graph, o_orderpriority AS method, CAST(year(o_orderdate) AS VARCHAR) AS stage, o_totalprice AS seconds FROM orders"


@query("cube_report", f"SELECT graph, method, stage, round(sum(seconds), 2) AS total, count(*)::BIGINT AS rows, grouping(graph, method, stage)::BIGINT AS level FROM ({CUBE_ROWS}) GROUP BY CUBE (graph, method, stage)")
def _cube(s, d):
    rows = load_table(s, d, "orders").select(F.col("o_orderstatus").alias("graph"), F.col("o_orderpriority").alias("method"), F.year("o_orderdate").cast("string").alias("stage"), F.col("o_totalprice").alias("seconds"))
    return M.report_cube(rows).withColumn("total", F.round("total", 2))


# ---------------------------------------------------------------- operators around

query("edges_from_json_props", f"SELECT DISTINCT {sid('user', 'user_id')} AS a, {sid('json_key', chr(112) + 'rops->>' + chr(39) + '$.k' + chr(39))} AS b FROM events")(lambda s, d: BUILDERS["user_key"].edges(s, d).distinct())
query("edges_from_html_links", "SELECT page_id, count(DISTINCT value)::BIGINT AS links FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS value FROM pages) GROUP BY page_id")(
    lambda s, d: load_table(s, d, "pages", "page_id", "html").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("value")).groupBy("page_id").agg(F.countDistinct("value").alias("links"))
)


@query("edges_asof_events", "SELECT event_id, prev FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'view' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS prev FROM events) WHERE event_type <> 'view' AND prev IS NOT NULL")
def _asof(s, d):
    """As-of join: each event to its user's latest view before it."""
    e = load_table(s, d, "events", "event_id", "ts", "user_id", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    prev = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("prev", prev).where("event_type <> 'view' and prev is not null").select("event_id", "prev")


@query("edges_interval_join", "SELECT x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.user_id = y.user_id AND y.ts > x.ts AND y.ts <= x.ts + INTERVAL 1 HOUR")
def _interval(s, d):
    """Events of a user within an hour of each other: an equi-join on user and on the hour or
    the next one, then the exact range; no user-wide cross product."""
    e = load_table(s, d, "events", "event_id", "ts", "user_id").withColumn("h", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 3_600_000_000))
    y = e.select(F.col("event_id").alias("b"), F.col("ts").alias("bt"), "user_id", F.explode(F.array(F.col("h"), F.col("h") - 1)).alias("h"))
    return e.join(y, ["user_id", "h"]).where((F.col("bt") > F.col("ts")) & (F.col("bt") <= F.col("ts") + F.expr("interval 1 hour"))).select(F.col("event_id").alias("a"), "b")


@query("copurchase_topk", "SELECT a, b, orders, rank FROM (SELECT x.l_partkey AS a, y.l_partkey AS b, count(DISTINCT x.l_orderkey)::BIGINT AS orders, row_number() OVER (ORDER BY count(DISTINCT x.l_orderkey) DESC, x.l_partkey, y.l_partkey)::INT AS rank FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_partkey < y.l_partkey GROUP BY 1, 2) WHERE rank <= 20")
def _topk(s, d):
    p = load_table(s, d, "lineitem", "l_orderkey", "l_partkey").distinct()
    pairs = p.join(p.select("l_orderkey", F.col("l_partkey").alias("b")), "l_orderkey").where("l_partkey < b").groupBy(F.col("l_partkey").alias("a"), "b").agg(F.count(F.lit(1)).alias("orders"))
    top = pairs.orderBy(F.desc("orders"), "a", "b").limit(20)
    return top.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("orders"), "a", "b")))


@query("window_rank_degree", O.graph("geo_tree") + "SELECT v, deg::INT AS deg, kind, dense_rank() OVER (PARTITION BY kind ORDER BY deg DESC)::INT AS place, ntile(4) OVER (PARTITION BY kind ORDER BY deg DESC, v)::INT AS quarter FROM (SELECT v, deg, v // 72057594037927936 AS kind FROM vs)")
def _rank(s, d):
    v = load(s, d, "geo_tree").vertices.withColumn("kind", F.shiftright("v", 56).cast("bigint"))
    return v.select("v", "deg", "kind", F.dense_rank().over(Window.partitionBy("kind").orderBy(F.desc("deg"))).alias("place"), F.ntile(4).over(Window.partitionBy("kind").orderBy(F.desc("deg"), "v")).alias("quarter"))


@query("tumbling_window_graphs", "SELECT date_trunc('day', ts) AS w_start, count(*)::BIGINT AS edges FROM events GROUP BY 1")
def _tumbling(s, d):
    return streaming.windowed_edges(streaming.user_key_edges(load_table(s, d, "events"))).select("w_start", "edges")


@query(
    "window_diameters",
    f"""WITH RECURSIVE e AS (SELECT date_trunc('day', ts) AS w, {sid('user', 'user_id')} AS a, {sid('json_key', chr(112) + 'rops->>' + chr(39) + '$.k' + chr(39))} AS b FROM events),
he AS MATERIALIZED (SELECT DISTINCT w, src, dst FROM (SELECT w, a AS src, b AS dst FROM e UNION ALL SELECT w, b, a FROM e) WHERE src IS NOT NULL AND dst IS NOT NULL),
ap(w, r, v, d) USING KEY (w, r, v) AS (SELECT DISTINCT w, src, src, 0 FROM he
  UNION SELECT DISTINCT x.w, x.r, h.dst, x.d + 1 FROM ap x JOIN he h ON h.w = x.w AND h.src = x.v WHERE NOT EXISTS (SELECT 1 FROM recurring.ap k WHERE k.w = x.w AND k.r = x.r AND k.v = h.dst))
SELECT w AS w_start, count(DISTINCT r)::BIGINT AS vertices, (SELECT count(*) // 2 FROM he WHERE he.w = ap.w)::BIGINT AS edges, max(d)::BIGINT AS diameter FROM ap GROUP BY w""",
)
def _window_diameters(s, d):
    return streaming.window_diameters(streaming.user_key_edges(load_table(s, d, "events")))


@query("session_graphs", f"SELECT {sid('user', 'user_id')} AS a, count(*)::BIGINT AS sessions FROM (SELECT user_id, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS starts FROM events) WHERE starts = 1 GROUP BY user_id")
def _sessions(s, d):
    return streaming.windowed_edges(streaming.user_key_edges(load_table(s, d, "events")), "session").groupBy("a").agg(F.count(F.lit(1)).alias("sessions"))


@query("stream_degree_state", f"SELECT v, count(*)::BIGINT AS events FROM (SELECT {sid('user', 'user_id')} AS v FROM events UNION ALL SELECT {sid('json_key', chr(112) + 'rops->>' + chr(39) + '$.k' + chr(39))} FROM events) GROUP BY v")
def _stream(s, d):
    import uuid

    name = f"degrees_{uuid.uuid4().hex}"
    stream = s.readStream.schema(streaming.EVENTS).parquet(f"{d}/events.parquet*")
    run = streaming.degree_stream(streaming.user_key_edges(stream)).writeStream.outputMode("complete").format("memory").queryName(name).trigger(availableNow=True).start()
    run.awaitTermination()
    return s.table(name)


@query("udtf_graph_diameter", O.graph("user_key", O.PAIRS) + "SELECT (SELECT count(*) FROM vs)::BIGINT AS vertices, (SELECT count(*) // 2 FROM he)::BIGINT AS edges, (SELECT max(d) FROM ap)::BIGINT AS diameter")
def _udtf(s, d):
    sql_surface.register_functions(s)
    BUILDERS["user_key"].edges(s, d).createOrReplaceTempView("udtf_edges")
    return s.sql("SELECT vertices, edges, diameter FROM graph_diameter(TABLE(SELECT a, b FROM udtf_edges))")


@query("active_vertices", O.graph("cust_part", *O.SWEEP, BALL) + "SELECT v FROM vs LEFT JOIN du USING (v) WHERE deg > 0 AND (dist IS NULL OR dist > (SELECT b // 2 FROM bound))")
def _active(s, d):
    g = load(s, d, "cust_part")
    x = sweep.double_sweep(g)
    return state.initial_state(g, x.from_center.dist, None, None).where(state.is_active(max(x.bound, x.from_center.ecc))).select("v")


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The flagship: the exact diameter of the lattice graph, a task a component."""
    return exact_diameter(load(spark, sf_dir, "part_grid"), engine="local")[0]


