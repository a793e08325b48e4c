"""The same results in plain SQL, written apart from the plans: brute force where the engine is clever."""

from __future__ import annotations


def with_(*ctes: str, recursive: bool = False) -> str:
    return ("WITH RECURSIVE " if recursive else "WITH ") + ",\n".join(c.strip().rstrip(",") for c in ctes) + "\n"


WIDTH = "n AS (SELECT CAST(floor(sqrt(count(*))) AS BIGINT) AS w FROM customer)"
CITY = """
v AS MATERIALIZED (SELECT vertex_id, CAST(200 * (vertex_id % w) + ((ct % 61) + 61) % 61 - 30 AS DOUBLE) AS x,
  CAST(200 * (vertex_id // w) + (((37 * vertex_id + 17 * ct) % 61) + 61) % 61 - 30 AS DOUBLE) AS y,
  CAST(vertex_id % w AS INTEGER) AS col, CAST(vertex_id // w AS INTEGER) AS "row"
  FROM (SELECT c_custkey AS vertex_id, CAST(round(c_acctbal * 100) AS BIGINT) AS ct, w FROM customer, n WHERE c_custkey < w * w))
"""
TOY_V = """
v AS MATERIALIZED (SELECT CAST(n_nationkey AS BIGINT) AS vertex_id, CAST(200 * (n_nationkey % 5) + (7 * n_nationkey) % 13 - 6 AS DOUBLE) AS x,
  CAST(200 * (n_nationkey // 5) + (11 * n_nationkey) % 13 - 6 AS DOUBLE) AS y, CAST(n_nationkey % 5 AS INTEGER) AS col, CAST(n_nationkey // 5 AS INTEGER) AS "row" FROM nation)
"""
EDGES = """
e AS MATERIALIZED (SELECT 4 * a.vertex_id + d AS edge_id, a.vertex_id AS src, b.vertex_id AS dst, 4 * b.vertex_id + (d + 2) % 4 AS twin_id,
  least(4 * a.vertex_id + d, 4 * b.vertex_id + (d + 2) % 4) AS und, sqrt((b.x - a.x) * (b.x - a.x) + (b.y - a.y) * (b.y - a.y)) AS length_m,
  a.x AS ax, a.y AS ay, b.x AS bx, b.y AS by_, CASE WHEN (d % 2 = 0 AND a."row" % 5 = 0) OR (d % 2 = 1 AND a.col % 5 = 0) THEN 'arterial' ELSE 'local' END AS road_class
  FROM v a CROSS JOIN (VALUES (0, 1, 0), (1, 0, 1), (2, -1, 0), (3, 0, -1)) m(d, dc, dr) JOIN v b ON b.col = a.col + dc AND b."row" = a."row" + dr)
"""


def growth(k: float, boundary: str = "maximal", limit: float = 6.283185307179586) -> str:
    """Recursive growth; pieces are the paths that nothing extends (maximal) or that reach k (cover)."""
    fits = f"g.length_m + e.length_m <= {k!r} + 1e-9" if boundary == "maximal" else f"g.length_m < {k!r}"
    turn = "CASE WHEN len(g.edge_ids) = 0 THEN 0.0 ELSE abs(atan2(g.hx * (e.by_ - e.ay) - g.hy * (e.bx - e.ax), g.hx * (e.bx - e.ax) + g.hy * (e.by_ - e.ay))) END"
    return f"""
g(start_vertex, last, edge_ids, unds, vertex_ids, length_m, turn_rad, hx, hy) AS (
  SELECT vertex_id, vertex_id, CAST([] AS BIGINT[]), CAST([] AS BIGINT[]), [vertex_id], CAST(0 AS DOUBLE), CAST(0 AS DOUBLE), CAST(0 AS DOUBLE), CAST(0 AS DOUBLE) FROM v
  UNION ALL
  SELECT g.start_vertex, e.dst, list_append(g.edge_ids, e.edge_id), list_append(g.unds, e.und), list_append(g.vertex_ids, e.dst), g.length_m + e.length_m, g.turn_rad + {turn}, e.bx - e.ax, e.by_ - e.ay
  FROM g JOIN e ON e.src = g.last WHERE NOT list_contains(g.unds, e.und) AND {fits} AND g.turn_rad <= {limit!r}),
seg AS MATERIALIZED (SELECT array_to_string(g.edge_ids, '-') AS seg_id, row_number() OVER () AS seg_no, g.start_vertex, g.last AS end_vertex, g.edge_ids, g.vertex_ids, g.length_m, g.turn_rad,
  CASE WHEN g.turn_rad > {limit!r} THEN 'turn' WHEN {"g.length_m >= " + repr(k) if boundary == "cover" else "true"} THEN 'length' ELSE 'dead_end' END AS stop_reason
  FROM g ANTI JOIN (SELECT DISTINCT start_vertex, edge_ids[1:len(edge_ids) - 1] AS p FROM g WHERE len(edge_ids) > 0) c ON c.start_vertex = g.start_vertex AND c.p = g.edge_ids
  WHERE len(g.edge_ids) > 0)"""


ITEMS = """
li AS (SELECT l_orderkey, l_partkey, l_suppkey, l_quantity, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice) - 1 AS seq,
  count(*) OVER (PARTITION BY l_orderkey) AS nf FROM lineitem)
"""


def routes(source: str, name: str = "rt") -> str:
    """Route parameters of rows of source (trip_id, s, minor and others)."""
    return f"""
{name}0 AS (SELECT *, s % w AS x0, s // w AS y0 FROM ({source}) CROSS JOIN n),
{name}1 AS (SELECT *, CASE WHEN x0 % 5 <= 2 OR x0 - x0 % 5 + 5 > w - 1 THEN x0 - x0 % 5 ELSE x0 - x0 % 5 + 5 END AS a FROM {name}0),
{name} AS (SELECT *, abs(a - x0) AS h, CAST(sign(a - x0) AS BIGINT) AS sg, CASE WHEN y0 < w // 2 THEN 1 ELSE -1 END AS dr, CASE WHEN minor THEN 3 ELSE 0 END AS bf FROM {name}1)"""


def at(step: str) -> str:
    """Vertex of a route row at a step."""
    col = f"x0 + sg * least(greatest({step} - bf, 0), h)"
    row = f"least(greatest(y0 + dr * (least({step}, bf) + greatest({step} - bf - h, 0)), 0), w - 1)"
    return f"(({row}) * w + {col})"


TRIPS = routes("SELECT o_orderkey AS trip_id, o_custkey % ((SELECT w FROM n) * (SELECT w FROM n)) AS s, o_orderkey % 10 = 9 AS minor, o_orderdate FROM orders")


def fixes(least: int = 1, most: int = 1 << 30) -> str:
    return f"""
{WIDTH}, {CITY}, {ITEMS}, {TRIPS},
f0 AS (SELECT rt.trip_id, li.seq, li.l_quantity / 51 AS part, (((13 * l_partkey + l_suppkey) % 41) + 41) % 41 - 20 AS dx, (((29 * l_suppkey + l_partkey) % 41) + 41) % 41 - 20 AS dy,
  {at("2 * li.seq")} AS va, {at("(2 * li.seq + 1)")} AS vb, epoch(CAST(o_orderdate AS TIMESTAMP)) + seq * 120 AS sec FROM rt JOIN li ON li.l_orderkey = rt.trip_id WHERE nf BETWEEN {least} AND {most}),
fx AS MATERIALIZED (SELECT trip_id, CAST(seq AS INTEGER) AS seq, sec, a.x + part * (b.x - a.x) + dx AS x, a.y + part * (b.y - a.y) + dy AS y FROM f0 JOIN v a ON a.vertex_id = va JOIN v b ON b.vertex_id = vb)"""


TRUTH = f"""
{WIDTH}, {TRIPS},
sz AS (SELECT l_orderkey, count(*) AS nf FROM lineitem GROUP BY 1),
t0 AS (SELECT rt.*, unnest(generate_series(0, 2 * nf - 1)) AS step FROM rt JOIN sz ON sz.l_orderkey = rt.trip_id),
t1 AS (SELECT trip_id, step, w, {at("step")} AS vertex_id FROM t0),
t2 AS (SELECT *, lag(vertex_id) OVER (PARTITION BY trip_id ORDER BY step) AS before FROM t1),
truth AS (SELECT trip_id, CAST(step AS INTEGER) AS step, vertex_id, 4 * before + CASE vertex_id - before WHEN 1 THEN 0 WHEN w THEN 1 WHEN -1 THEN 2 ELSE 3 END AS edge_id FROM t2 WHERE before IS NULL OR before <> vertex_id)"""

TOY_FIXES = """
mv AS (SELECT * FROM (VALUES (0, 1), (1, 5), (2, -1), (3, -5)) m(side, go)),
o AS (SELECT o_orderkey AS t, o_custkey AS c, a.go AS i, b.go AS u FROM orders JOIN mv a ON a.side = o_orderkey % 4 JOIN mv b ON b.side = (o_orderkey + 1 + o_custkey % 3) % 4),
ov AS (SELECT t, c, unnest([0, 1, 2, 3, 4]) AS seq, unnest([12 + 2 * i, 12 + i, 12, 12 + u, 12 + 2 * u]) AS vid FROM o),
fx AS MATERIALIZED (SELECT t AS trip_id, CAST(seq AS INTEGER) AS seq, x + (31 * t + 7 * c + 17 * seq) % 121 - 60 AS x, y + (13 * t + 29 * c + 41 * seq) % 121 - 60 AS y FROM ov JOIN v ON v.vertex_id = vid)
"""


def distance(px: str, py: str, ax: str, ay: str, bx: str, by: str) -> str:
    size = f"(({bx} - {ax}) * ({bx} - {ax}) + ({by} - {ay}) * ({by} - {ay}))"
    t = f"(CASE WHEN {size} > 0 THEN greatest(0.0, least(1.0, (({px} - {ax}) * ({bx} - {ax}) + ({py} - {ay}) * ({by} - {ay})) / {size})) ELSE 0.0 END)"
    ex, ey = f"({px} - ({ax} + {t} * ({bx} - {ax})))", f"({py} - ({ay} + {t} * ({by} - {ay})))"
    return f"sqrt({ex} * {ex} + {ey} * {ey})"


NEAR = f"""
pc AS (SELECT trip_id, x AS ax, y AS ay, lead(x) OVER s AS bx, lead(y) OVER s AS by_, count(*) OVER (PARTITION BY trip_id) AS nf FROM fx WINDOW s AS (PARTITION BY trip_id ORDER BY seq)),
pp AS (SELECT trip_id, ax, ay, coalesce(bx, ax) AS bx, coalesce(by_, ay) AS by_ FROM pc WHERE bx IS NOT NULL OR nf = 1),
nv AS MATERIALIZED (SELECT trip_id, vertex_id, min({distance("v.x", "v.y", "ax", "ay", "bx", "by_")}) AS d FROM pp JOIN v ON v.x BETWEEN least(ax, bx) - 201 AND greatest(ax, bx) + 201 AND v.y BETWEEN least(ay, by_) - 201 AND greatest(ay, by_) + 201
  GROUP BY 1, 2 HAVING round(min({distance("v.x", "v.y", "ax", "ay", "bx", "by_")}), 6) < 200)
"""
CAND = f"""
sp AS (SELECT seg_no, len(vertex_ids) AS nv, unnest(vertex_ids) AS vertex_id FROM seg),
ts AS MATERIALIZED (SELECT trip_id, seg_no, max(d) AS d_back FROM nv JOIN sp USING (vertex_id) GROUP BY trip_id, seg_no, sp.nv HAVING count(*) = sp.nv),
se AS (SELECT seg_no, e.ax, e.ay, e.bx, e.by_ FROM (SELECT seg_no, unnest(edge_ids) AS edge_id FROM seg) JOIN e USING (edge_id)),
dp AS (SELECT ts.trip_id, fx.seq, ts.seg_no, d_back, min({distance("fx.x", "fx.y", "se.ax", "se.ay", "se.bx", "se.by_")}) AS d_point FROM ts JOIN fx USING (trip_id) JOIN se USING (seg_no) GROUP BY 1, 2, 3, 4),
cand AS MATERIALIZED (SELECT trip_id, seq, seg_id, d_point, d_back, greatest(d_point, d_back) AS d_curve FROM dp JOIN seg USING (seg_no) WHERE round(greatest(d_point, d_back), 6) < 200)
"""
#: Consistent pairs by the definition: some end of a is the start of b.
PAIRS = """
sl AS (SELECT seg_id, edge_ids, (SELECT sum(e.length_m) FROM e WHERE list_contains(seg.edge_ids, e.edge_id)) AS total FROM seg),
sj AS (SELECT seg_id, edge_ids, total, unnest(generate_series(1, len(edge_ids))) AS j FROM sl),
sk AS (SELECT seg_id, edge_ids, total, edge_ids[j:] AS tail, edge_ids[j] AS first FROM sj),
pr0 AS (SELECT a.seg_id AS seg_a, b.seg_id AS seg_b, a.edge_ids AS ea, b.edge_ids AS eb, a.total AS ta, b.total AS tb FROM sk a JOIN sl b ON b.edge_ids[1] = a.first AND b.edge_ids[1:len(a.tail)] = a.tail),
pr1 AS (SELECT *, list_intersect(ea, eb) AS both_ FROM pr0),
prs AS (SELECT seg_a, seg_b, sum(e.length_m) AS shared_m FROM (SELECT seg_a, seg_b, unnest(both_) AS edge_id FROM pr1) JOIN e USING (edge_id) GROUP BY 1, 2),
prt AS MATERIALIZED (SELECT seg_a, seg_b, shared_m, ta + tb - shared_m AS union_m, 1 - shared_m / (ta + tb - shared_m) AS score FROM pr1 JOIN prs USING (seg_a, seg_b))
"""


def solve(name: str, nodes: str, steps: int, lam: int = 10_000_000) -> str:
    """The cheapest choice by trying every pair of neighbouring candidates, fix by fix. nodes: trip_id, seq, seg_id, cost."""
    out = [f"{name}_0 AS MATERIALIZED (SELECT trip_id, seg_id, cost, [seg_id] AS chosen FROM {nodes} WHERE seq = 0)"]
    for k in range(1, steps):
        out.append(f"""{name}_{k} AS MATERIALIZED (SELECT trip_id, seg_id, cost, chosen FROM (
  SELECT b.trip_id, c.seg_id, b.cost + c.cost + coalesce(p.c, {lam}) AS cost, list_append(b.chosen, c.seg_id) AS chosen,
    row_number() OVER (PARTITION BY b.trip_id, c.seg_id ORDER BY b.cost + coalesce(p.c, {lam}), b.seg_id) AS r
  FROM {name}_{k - 1} b JOIN {nodes} c ON c.trip_id = b.trip_id AND c.seq = {k} LEFT JOIN pcost p ON p.seg_a = b.seg_id AND p.seg_b = c.seg_id) WHERE r = 1)""")
    out.append(f"""{name}_z AS (SELECT trip_id, cost, chosen, row_number() OVER (PARTITION BY trip_id ORDER BY cost, seg_id) AS r FROM {name}_{steps - 1}),
{name} AS MATERIALIZED (SELECT trip_id, cost, CAST(unnest(generate_series(0, {steps - 1})) AS INTEGER) AS seq, unnest(chosen) AS seg_id FROM {name}_z WHERE r = 1)""")
    return ",\n".join(out)


PCOST = "pcost AS (SELECT seg_a, seg_b, CAST(round(10 * round(score, 6) * 1000000) AS BIGINT) AS c FROM prt)"
TOY = ",\n".join(x.strip() for x in (TOY_V, EDGES, growth(450.0), TOY_FIXES, NEAR, CAND, PAIRS, PCOST))


def rounds(count: int, mu: float = 0.5, delta: float = 1e-4) -> str:
    """Unrolled rounds of the fit on the toy: assignments a1, a2, ... and uses n1, n2, ..."""
    out = ["k1 AS MATERIALIZED (SELECT trip_id, seq, seg_id, CAST(round(d_curve * 1000000) AS BIGINT) AS cost FROM cand)"]
    for r in range(1, count + 1):
        out.append(solve(f"a{r}", f"k{r}", 5))
        out.append(f"n{r} AS MATERIALIZED (SELECT seg_id, count(*) AS n FROM a{r} GROUP BY 1)")
        out.append(f"""k{r + 1} AS MATERIALIZED (SELECT trip_id, seq, k1.seg_id, k1.cost + CAST(round({mu!r} * (1 / (coalesce(n, 0) + {delta!r})) * 1000000) AS BIGINT) AS cost FROM k1 LEFT JOIN n{r} USING (seg_id))""")
    return ",\n".join(out)


EVENTS = f"""
{WIDTH}, {CITY},
ev AS (SELECT event_id, ts, user_id, value, CAST(json_extract(props, '$.k') AS BIGINT) AS k, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS r FROM events),
ew AS (SELECT *, CAST(user_id AS BIGINT) * 1000 + (r - 1) // 6 AS trip_id, (r - 1) % 6 AS seq FROM ev),
ex AS (SELECT *, first_value(event_id) OVER (PARTITION BY trip_id ORDER BY seq) % 10 = 9 AS minor FROM ew),
{routes("SELECT *, (user_id * 7 + trip_id) % ((SELECT w FROM n) * (SELECT w FROM n)) AS s FROM ex")},
f0 AS (SELECT trip_id, seq, ((CAST(round(value * 100) AS BIGINT) % 50 + 50) % 50 + 1) / 51 AS part, ((k % 41) + 41) % 41 - 20 AS dx, (((3 * k + event_id) % 41) + 41) % 41 - 20 AS dy, {at("2 * seq")} AS va, {at("(2 * seq + 1)")} AS vb FROM rt),
fx AS MATERIALIZED (SELECT trip_id, CAST(seq AS INTEGER) AS seq, a.x + part * (b.x - a.x) + dx AS x, a.y + part * (b.y - a.y) + dy AS y FROM f0 JOIN v a ON a.vertex_id = va JOIN v b ON b.vertex_id = vb)"""
