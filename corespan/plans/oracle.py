"""SQL of the queries' answers, for DuckDB: recursive queries over the same edges."""

from __future__ import annotations

from ..sources.builders import BUILDERS


def graph(name: str, *more: str) -> str:
    """WITH ... he (src, dst), vs (v, deg) of a graph, and further named queries."""
    b = BUILDERS[name]
    lone = f"UNION SELECT v FROM ({b.isolated_sql})" if b.isolated_sql else ""
    parts = [
        f"e AS (SELECT a, b FROM ({b.sql}))",
        "he AS MATERIALIZED (SELECT DISTINCT src, dst FROM (SELECT a AS src, b AS dst FROM e UNION ALL SELECT b, a FROM e) WHERE src IS NOT NULL AND dst IS NOT NULL AND src <> dst)",
        f"ids AS (SELECT src AS v FROM he {lone})",
        "vs AS MATERIALIZED (SELECT i.v, count(h.dst) AS deg FROM (SELECT DISTINCT v FROM ids) i LEFT JOIN he h ON h.src = i.v GROUP BY i.v)",
        *more,
    ]
    return "WITH RECURSIVE " + ",\n".join(parts) + "\n"


def bfs(name: str, root: str, most: int | None = None) -> str:
    """A named query ``name`` (v, dist) of distances from the row of ``root``."""
    cap = f"AND x.dist < {most}" if most is not None else ""
    return f"""{name}(v, dist) USING KEY (v) AS (SELECT ({root})::BIGINT, 0
  UNION SELECT DISTINCT h.dst, x.dist + 1 FROM {name} x JOIN he h ON h.src = x.v WHERE NOT EXISTS (SELECT 1 FROM recurring.{name} r WHERE r.v = h.dst) {cap})"""


CENTER = "(SELECT v FROM vs WHERE deg > 0 ORDER BY deg DESC, v LIMIT 1)"
PAIRS = """ap(r, v, d) USING KEY (r, v) AS (SELECT v, v, 0 FROM vs
  UNION SELECT DISTINCT x.r, h.dst, x.d + 1 FROM ap x JOIN he h ON h.src = x.v WHERE NOT EXISTS (SELECT 1 FROM recurring.ap k WHERE k.r = x.r AND k.v = h.dst))"""
ECC = "ec AS MATERIALIZED (SELECT r AS v, max(d) AS ecc FROM ap GROUP BY r)"
COMPS = """cc(v, comp) USING KEY (v) AS (SELECT v, v FROM vs
  UNION SELECT h.dst, min(x.comp) FROM cc x JOIN he h ON h.src = x.v JOIN recurring.cc k ON k.v = h.dst WHERE x.comp < k.comp GROUP BY h.dst)"""
#: The double sweep: du from the centre, far, dw from there.
SWEEP = (bfs("du", CENTER), "far AS (SELECT min(v) AS v FROM du WHERE dist = (SELECT max(dist) FROM du))", bfs("dw", "SELECT v FROM far"))


#: The core ball of each component (needs PAIRS, ECC and COMPS): its centre, a vertex farthest
#: from that, the larger of their eccentricities, and what lies within half of it.
BALLS = (
    "ctr AS (SELECT comp, arg_max(v, row(deg, -v)) AS c FROM cc JOIN vs USING (v) GROUP BY comp)",
    "far AS (SELECT comp, arg_min(ap.v, row(-ap.d, ap.v)) AS f FROM ctr JOIN ap ON ap.r = c GROUP BY comp)",
    "bnd AS (SELECT comp, c, greatest(x.ecc, y.ecc) AS b FROM ctr JOIN far USING (comp) JOIN ec x ON x.v = c JOIN ec y ON y.v = f)",
    "ball AS (SELECT comp, ap.v FROM bnd JOIN ap ON ap.r = c WHERE ap.d <= b // 2)",
)


def max_ecc(name: str) -> str:
    return graph(name, PAIRS) + "SELECT max(d)::BIGINT AS diameter FROM ap"


def diameter(name: str) -> str:
    return graph(name, PAIRS, COMPS) + (
        "SELECT (SELECT count(*) FROM vs)::BIGINT AS n, (SELECT count(*) // 2 FROM he)::BIGINT AS m, "
        "(SELECT count(DISTINCT comp) FROM cc)::BIGINT AS components, (SELECT count(DISTINCT comp) = 1 FROM cc) AS is_connected, (SELECT max(d) FROM ap)::BIGINT AS max_component_diameter"
    )
