"""DuckDB SQL from the definitions alone: brute-force joins and recursive relaxation, never the grid."""

from __future__ import annotations

MAP = r"""
mp AS (SELECT count(*) AS n, CAST(ceil(sqrt(count(*))) AS BIGINT) AS w, count(*) // CAST(ceil(sqrt(count(*))) AS BIGINT) AS h FROM part),
pt AS (SELECT p_partkey AS k, n, w, 10000 * (p_partkey % w) + 100 * CAST(p_size AS BIGINT) AS x,
         10000 * (p_partkey // w) + 200 * CAST(regexp_extract(p_brand, '(\d+)', 1) AS BIGINT) AS y,
         CASE p_type WHEN 'ECONOMY' THEN 120 WHEN 'LARGE' THEN 100 WHEN 'MEDIUM' THEN 80 WHEN 'PROMO' THEN 60 WHEN 'SMALL' THEN 50 ELSE 30 END AS speed,
         p_type IN ('ECONOMY', 'PROMO') AS diagonal, CASE WHEN p_size % 5 <> 0 THEN 0 WHEN p_partkey % 2 = 0 THEN 1 ELSE -1 END AS oneway FROM part, mp),
rd AS (SELECT 4 * p.k + kind AS road_id, p.k AS a, q.k AS b, kind, p.oneway, p.speed, p.x, p.y, q.x AS xb, q.y AS yb, CASE WHEN p.k % 8 = 0 THEN 4 ELSE 3 END AS nseg
       FROM pt p, (VALUES (0), (1), (2)) t(kind), pt q
       WHERE q.k = p.k + CASE kind WHEN 0 THEN 1 WHEN 1 THEN p.w ELSE p.w + 1 END AND (kind = 1 OR p.k % p.w < p.w - 1) AND (kind < 2 OR p.diagonal)),
pts AS (SELECT road_id, j, (x * (nseg - j) + xb * j) // nseg + CASE WHEN j IN (0, nseg) THEN 0 ELSE 100 * ((31 * a + 17 * j + 7 * kind) % 11 - 5) END AS x,
          (y * (nseg - j) + yb * j) // nseg + CASE WHEN j IN (0, nseg) THEN 0 ELSE 100 * ((13 * a + 29 * j + 5 * kind) % 11 - 5) END AS y
        FROM rd, (SELECT unnest(range(5)) AS j) WHERE j <= nseg),
sg AS (SELECT p.road_id, p.j, p.x AS x1, p.y AS y1, q.x AS x2, q.y AS y2 FROM pts p JOIN pts q ON q.road_id = p.road_id AND q.j = p.j + 1),
ln AS (SELECT road_id, CAST(sum(ceil(10 * sqrt(CAST((x2 - x1) * (x2 - x1) + (y2 - y1) * (y2 - y1) AS DOUBLE)))) AS BIGINT) AS len FROM sg GROUP BY road_id),
ar AS (SELECT CASE d WHEN 1 THEN a ELSE b END AS src, CASE d WHEN 1 THEN b ELSE a END AS dst, road_id, len, (36 * len + 10 * speed - 1) // (10 * speed) AS time
       FROM rd JOIN ln USING (road_id), (VALUES (1), (-1)) t(d) WHERE oneway IN (0, d)),
vs AS (SELECT max(speed) AS vmax, CAST(floor(avg(speed)) AS BIGINT) AS vavg FROM rd)"""

RING = """SELECT poly_id, i AS side_id, (100 * cx + f * CASE q WHEN 0 THEN r - o WHEN 1 THEN -o WHEN 2 THEN o - r ELSE o END) // 100 AS x,
  (100 * cy + f * CASE q WHEN 0 THEN o WHEN 1 THEN r - o WHEN 2 THEN -o ELSE o - r END) // 100 AS y
  FROM (SELECT *, (4 * r * i // n) // r AS q, (4 * r * i // n) % r AS o FROM {0})"""

OBSTACLES = {
    "O1": """o1p AS (SELECT CAST(0 AS BIGINT) AS poly_id, CAST(r_regionkey AS BIGINT) AS side_id, 10000 * w // 2 + CASE r_regionkey WHEN 0 THEN 15000 WHEN 2 THEN -15000 ELSE 0 END AS x,
      10000 * h // 2 + CASE r_regionkey WHEN 1 THEN 15000 WHEN 3 THEN -15000 ELSE 0 END AS y FROM region, mp WHERE r_regionkey < 4)""",
    "O2": """o2r AS (SELECT CAST(c_nationkey AS BIGINT) AS poly_id, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_custkey) - 1 AS i, count(*) OVER (PARTITION BY c_nationkey) AS n,
      CAST(9000 AS BIGINT) AS r, 70 + abs(CAST(round(c_acctbal * 100) AS BIGINT)) % 31 AS f, 10000 * ((7919 * c_nationkey) % (w - 2) + 1) + 5000 AS cx,
      10000 * ((104729 * CAST(c_nationkey AS BIGINT)) % (h - 2) + 1) + 5000 AS cy FROM customer JOIN nation ON c_nationkey = n_nationkey, mp), o2p AS (""" + RING.format("o2r") + ")",
    "O3": """o3r AS (SELECT l_suppkey AS poly_id, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_orderkey, l_linenumber, l_partkey, l_extendedprice) - 1 AS i,
      count(*) OVER (PARTITION BY l_suppkey) AS n, 8000 + b % 5000 AS r, 70 + (3 * CAST(l_quantity AS BIGINT)) // 5 AS f, 10000 * ((7919 * l_suppkey) % (w - 2) + 1) + 5000 AS cx,
      10000 * (b % (h - 2) + 1) + 5000 AS cy FROM lineitem JOIN (SELECT s_suppkey, abs(CAST(round(s_acctbal * 100) AS BIGINT)) AS b FROM supplier) ON s_suppkey = l_suppkey, mp),
      o3p AS (""" + RING.format("o3r") + ")",
}
OBSTACLES["O4"] = OBSTACLES["O3"] + ", o4p AS (SELECT poly_id, side_id, x + 10000 * (w + 2) AS x, y FROM o3p, mp)"
OBSTACLES["O4e"] = OBSTACLES["O3"] + ", o4ep AS (SELECT poly_id, side_id, x + 10000 * (w // 2) AS x, y FROM o3p, mp)"


def sides(name: str) -> str:
    """CTEs up to <name>s: poly_id, side_id, x1, y1, x2, y2."""
    low = name.lower()
    return f"""{OBSTACLES[name]}, {low}s AS (SELECT poly_id, side_id, x AS x1, y AS y1, coalesce(lead(x) OVER w, first_value(x) OVER w) AS x2, coalesce(lead(y) OVER w, first_value(y) OVER w) AS y2
      FROM {low}p WINDOW w AS (PARTITION BY poly_id ORDER BY side_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING))"""


def turn(a: str, b: str, c: str) -> str:
    (ax, ay), (bx, by), (cx, cy) = (x.split(",") for x in (a, b, c))
    return f"sign(({bx} - {ax}) * ({cy} - {ay}) - ({by} - {ay}) * ({cx} - {ax}))"


def meet(p: str, q: str, proper: bool = False) -> str:
    """Whether segments p and q (table aliases) have a common point."""
    a, b, c, d = f"{p}.x1,{p}.y1", f"{p}.x2,{p}.y2", f"{q}.x1,{q}.y1", f"{q}.x2,{q}.y2"
    least = "<" if proper else "<="
    box = " AND ".join(f"greatest({p}.{v}1, {p}.{v}2) >= least({q}.{v}1, {q}.{v}2) AND greatest({q}.{v}1, {q}.{v}2) >= least({p}.{v}1, {p}.{v}2)" for v in "xy")
    return f"{box} AND {turn(a, b, c)} * {turn(a, b, d)} {least} 0 AND {turn(c, d, a)} * {turn(c, d, b)} {least} 0"


def blocked(name: str, proper: bool = False) -> str:
    """CTE <name>b: road_id of blocked roads, by theta join."""
    return f"{sides(name)}, {name.lower()}b AS MATERIALIZED (SELECT DISTINCT s.road_id FROM sg s JOIN {name.lower()}s o ON {meet('s', 'o', proper)})"


TRIPS = """tr AS (SELECT * FROM (SELECT 64 * l_orderkey + rn AS trip_id, s, t FROM (SELECT l_orderkey, l_partkey AS s, row_number() OVER o AS rn, lead(l_partkey) OVER o AS t FROM lineitem
  WINDOW o AS (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice)) WHERE t IS NOT NULL AND s <> t) ORDER BY trip_id LIMIT 3000)"""


def relax(name: str, starts: str, arcs: str) -> str:
    """CTE name(c, s, node, g): least costs from starts (c, s) over arcs (c, src, dst, w), c a configuration."""
    return f"""{name}(c, s, node, g) USING KEY (c, s, node) AS (SELECT c, s, s, CAST(0 AS BIGINT) FROM {starts} UNION
      SELECT d.c, d.s, e.dst, CAST(min(d.g + e.w) AS BIGINT) FROM {name} d JOIN {arcs} e ON e.c = d.c AND e.src = d.node LEFT JOIN recurring.{name} r ON r.c = d.c AND r.s = d.s AND r.node = e.dst
      WHERE r.g IS NULL OR d.g + e.w < r.g GROUP BY d.c, d.s, e.dst)"""


def sql(*parts: str, select: str) -> str:
    return "WITH RECURSIVE " + ",\n".join((MAP.strip(), *parts)) + "\n" + select


#: Trip sets by distance without obstacles: ts(set, trip_id, s, t, cost, rank).
SETS = ",\n".join([
    TRIPS, "s0 AS (SELECT DISTINCT 0 AS c, s FROM tr)", "a0 AS MATERIALIZED (SELECT 0 AS c, src, dst, len AS w FROM ar)", relax("d0", "s0", "a0"),
    "tc AS (SELECT trip_id, tr.s, t, g AS cost FROM tr JOIN d0 ON d0.s = tr.s AND d0.node = t)",
    "tm AS (SELECT CAST(2 * median(cost) AS BIGINT) AS m FROM tc)",
    """ts AS (SELECT * FROM (SELECT k AS set, trip_id, s, t, cost, row_number() OVER (PARTITION BY k ORDER BY CASE k WHEN 'close' THEN cost WHEN 'far' THEN -cost ELSE abs(2 * cost - m) END, trip_id) AS rank
       FROM tc, tm, (VALUES ('close'), ('median'), ('far')) v(k)) WHERE rank <= 20)""",
])


def costs(name: str | None, criterion: str, arcs: str | None = None) -> tuple[str, ...]:
    """CTEs up to dd: relaxation from the sources of the trips on the map without the roads that set `name` blocks."""
    w = "len" if criterion == "distance" else "time"
    parts = [TRIPS, "s0 AS (SELECT DISTINCT 0 AS c, s FROM tr)"]
    if name:
        parts.append(blocked(name))
    keep = f"WHERE road_id NOT IN (SELECT road_id FROM {name.lower()}b)" if name else ""
    parts += [arcs or f"aw AS MATERIALIZED (SELECT 0 AS c, src, dst, {w} AS w FROM ar {keep})", relax("dd", "s0", "aw")]
    return tuple(parts)


COST_ROWS = "SELECT trip_id, tr.s, tr.t, CASE WHEN g IS NULL THEN 'unreachable' ELSE 'found' END AS status, g AS cost FROM tr LEFT JOIN dd ON dd.s = tr.s AND dd.node = tr.t"

GRID = """SELECT g, x0, y0, x9, y9, (x9 - x0) // g + 1 AS cw, (y9 - y0) // g + 1 AS ch, n_sides FROM (SELECT count(*) AS n_sides, min(least(x1, x2)) AS x0, min(least(y1, y2)) AS y0, max(greatest(x1, x2)) AS x9,
  max(greatest(y1, y2)) AS y9, greatest(1, CAST(floor(sqrt(count(*) / 3.0)) AS BIGINT)) AS g FROM {0})"""


def cells(name: str, source: str, key: str) -> str:
    """CTE of bounding-box cells: key columns, gx, gy. Needs gs, the grid's spec."""
    lo, hi = (lambda v: f"greatest(least({v}1, {v}2), {v}0)"), (lambda v: f"least(greatest({v}1, {v}2), {v}9)")
    return f"""{name} AS (SELECT {key}, x1, y1, x2, y2, gx, gy FROM (SELECT *, unnest(range(ya, yb + 1)) AS gy FROM (SELECT *, unnest(range(xa, xb + 1)) AS gx FROM (
      SELECT s.*, ({lo('x')} - x0) // cw AS xa, ({hi('x')} - x0) // cw AS xb, ({lo('y')} - y0) // ch AS ya, ({hi('y')} - y0) // ch AS yb FROM {source} s, gs WHERE {lo('x')} <= {hi('x')} AND {lo('y')} <= {hi('y')}))))"""


EXACT = """ex AS (SELECT poly_id, side_id, gx, unnest(range((lo - y0) // ch, (hi - y0) // ch + 1)) AS gy FROM (
  SELECT *, CASE WHEN x1 = x2 THEN least(y1, y2) ELSE least(CAST(floor(va) AS BIGINT), CAST(floor(vb) AS BIGINT)) END AS lo, CASE WHEN x1 = x2 THEN greatest(y1, y2) ELSE greatest(CAST(ceil(va) AS BIGINT), CAST(ceil(vb) AS BIGINT)) END AS hi
  FROM (SELECT *, y1 + CASE WHEN x1 = x2 THEN 0 ELSE ((y2 - y1) * (xa - x1)) / (x2 - x1) END AS va, y1 + CASE WHEN x1 = x2 THEN 0 ELSE ((y2 - y1) * (xb - x1)) / (x2 - x1) END AS vb
  FROM (SELECT *, greatest(least(x1, x2), x0 + gx * cw) AS xa, least(greatest(x1, x2), x0 + (gx + 1) * cw) AS xb FROM (
  SELECT *, unnest(range((least(x1, x2) - x0) // cw, (greatest(x1, x2) - x0) // cw + 1)) AS gx FROM o3s, gs)))))"""
