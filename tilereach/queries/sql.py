"""DuckDB SQL of the networks, of the answer by keyed recursion, and of tile addresses.

Written from the definitions, apart from the DataFrame code, so that both check each other.
"""

from __future__ import annotations

OPENING = "CASE segment WHEN 'AUTOMOBILE' THEN {a} WHEN 'BUILDING' THEN {b} WHEN 'FURNITURE' THEN {c} WHEN 'HOUSEHOLD' THEN {d} ELSE {e} END"
FROM_MS = OPENING.format(a=21600000, b=28800000, c=25200000, d=0, e=32400000)
TO_MS = OPENING.format(a=32100000, b=72000000, c=31800000, d=86400000, e=61200000)
CODE = "CASE system WHEN 'walk' THEN 0 WHEN 'access' THEN 1 WHEN '1-URGENT' THEN 2 WHEN '2-HIGH' THEN 3 WHEN '3-MEDIUM' THEN 4 WHEN '4-NOT SPECIFIED' THEN 5 WHEN '5-LOW' THEN 6 WHEN 'gate' THEN 7 ELSE 8 END"


def _compact(c: str) -> str:
    return f"(CASE WHEN {c} >= 1000000000 THEN ({c} - 1000000000) * 2 + 1 ELSE {c} * 2 END)"


RUNS = """
visit AS (
  SELECT l_suppkey AS a, lead(l_suppkey) OVER r AS b, o_orderpriority AS system, isodow(o_orderdate) AS service_day, 60 + 5 * CAST(l_quantity AS BIGINT) AS leg,
    18000 + CAST(round(o_totalprice * 100) AS BIGINT) % 68400 + CAST(sum(60 + 5 * CAST(l_quantity AS BIGINT)) OVER (r ROWS UNBOUNDED PRECEDING) AS BIGINT) AS arr_s
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey WINDOW r AS (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice)),
hop AS (SELECT a, b, system, service_day, arr_s - leg AS dep_s, arr_s FROM visit WHERE b IS NOT NULL AND a <> b)"""

GRID = f"""
size AS (SELECT CAST(ceil(sqrt(count(*))) AS BIGINT) AS w FROM customer),
junction AS (SELECT c_custkey AS vid, c_custkey % w AS gx, c_custkey // w AS gy, CAST(round(c_acctbal * 100) AS BIGINT) AS cents, c_mktsegment AS segment FROM customer, size),
stop AS (SELECT s_suppkey AS s, s_nationkey AS nation, 15 * s_suppkey + 7 AS host, (15 * s_suppkey + 7) % w AS gx, (15 * s_suppkey + 7) // w AS gy FROM supplier, size),
vertex AS (
  SELECT vid, 'junction' AS kind, 13370000 + 1000 * gx AS lon_u, 52510000 + 700 * gy AS lat_u FROM junction
  UNION ALL SELECT 1000000000 + s, 'stop', 13370200 + 1000 * gx, 52510150 + 700 * gy FROM stop),
{RUNS},
schedule AS (
  SELECT 1000000000 + hop.a AS u, 1000000000 + hop.b AS v, system, service_day, dep_s, arr_s
  FROM hop JOIN stop p ON p.s = hop.a JOIN stop q ON q.s = hop.b WHERE abs(p.gx - q.gx) + abs(p.gy - q.gy) <= 16),
pair AS (
  SELECT p.vid AS u, q.vid AS v, abs(p.cents + q.cents) AS h, p.segment FROM junction p JOIN junction q ON q.vid = p.vid + 1 AND q.gy = p.gy
  UNION ALL SELECT p.vid, q.vid, abs(p.cents + q.cents), p.segment FROM junction p, size, junction q WHERE q.vid = p.vid + w),
both_ways AS (SELECT u, v, h, segment FROM pair UNION ALL SELECT v, u, h, segment FROM pair),
link AS (
  SELECT u, v, 'walk' AS system, 'csct' AS mode, 60000 + h % 40000 AS len_mm, NULL::BIGINT AS ride_ms, NULL::BIGINT AS from_ms, NULL::BIGINT AS to_ms FROM both_ways WHERE h % 5 <> 0
  UNION ALL SELECT 1000000000 + s, host, 'access', 'csct', 20000, NULL, NULL, NULL FROM stop
  UNION ALL SELECT host, 1000000000 + s, 'access', 'csct', 20000, NULL, NULL, NULL FROM stop
  UNION ALL SELECT DISTINCT u, v, system, 'dsdt', NULL::BIGINT, NULL::BIGINT, NULL::BIGINT, NULL::BIGINT FROM schedule{{more}}),
centre AS (SELECT w // 2 * w + w // 2 AS vid FROM size)"""

MORE_GATED = f"""
  UNION ALL SELECT u, v, 'gate', 'csdt', 60000 + h % 40000, NULL, {FROM_MS}, {TO_MS} FROM both_ways WHERE h % 5 = 0
  UNION ALL SELECT 1000000000 + p.s, 1000000000 + q.s, 'shuttle', 'dsct', NULL, 45000 + 4000 * (abs(p.gx - q.gx) + abs(p.gy - q.gy)), NULL, NULL
    FROM stop p JOIN stop q ON p.nation = q.nation AND p.s <> q.s WHERE abs(p.gx - q.gx) + abs(p.gy - q.gy) <= 16"""

RADIAL = f"""
ranked AS (SELECT c_custkey AS vid, c_nationkey AS nation, CAST(round(c_acctbal * 100) AS BIGINT) AS cents, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_custkey) - 1 AS rnk FROM customer),
size AS (SELECT max(rnk) // 8 + 2 AS m FROM ranked),
spoke AS (SELECT unnest(range(8)) AS spoke, unnest([1000, 707, 0, -707, -1000, -707, 0, 707]) AS dx, unnest([0, 707, 1000, 707, 0, -707, -1000, -707]) AS dy),
junction AS (
  SELECT vid, nation, cents, rnk, rnk // 8 + 1 AS ring, spoke, CAST(n_regionkey AS BIGINT) AS gx, CAST(n_nationkey // 5 AS BIGINT) AS gy,
    13370000 + n_regionkey * 1200 * m + ((rnk // 8 + 1) * dx * 6) // 10 AS lon_u, 52510000 + (n_nationkey // 5) * 800 * m + ((rnk // 8 + 1) * dy * 4) // 10 AS lat_u
  FROM ranked JOIN nation ON n_nationkey = nation JOIN spoke ON spoke = rnk % 8, size),
many AS (SELECT nation, count(*) AS n FROM ranked GROUP BY nation),
stop AS (
  SELECT s, vid AS host, gx, gy, lon_u, lat_u FROM (SELECT s_suppkey AS s, s_nationkey AS nation, row_number() OVER (PARTITION BY s_nationkey ORDER BY s_suppkey) - 1 AS r FROM supplier)
  JOIN many USING (nation) JOIN junction j ON j.nation = many.nation AND j.rnk = (r * 8) % n),
vertex AS (SELECT vid, 'junction' AS kind, lon_u, lat_u FROM junction UNION ALL SELECT 1000000000 + s, 'stop', lon_u + 200, lat_u + 150 FROM stop),
{RUNS},
schedule AS (
  SELECT 1000000000 + hop.a AS u, 1000000000 + hop.b AS v, system, service_day, dep_s, arr_s
  FROM hop JOIN stop p ON p.s = hop.a JOIN stop q ON q.s = hop.b WHERE abs(p.gx - q.gx) + abs(p.gy - q.gy) <= 1),
pair AS (
  SELECT p.vid AS u, q.vid AS v, 60000 + abs(p.cents + q.cents) % 40000 AS len_mm FROM junction p JOIN junction q ON p.nation = q.nation AND q.rnk = p.rnk + 8
  UNION ALL SELECT p.vid, q.vid, 60000 + abs(p.cents + q.cents) % 40000 FROM junction p JOIN junction q ON p.nation = q.nation AND q.ring = p.ring AND q.spoke = (p.spoke + 1) % 8 WHERE p.ring % 2 = 1
  UNION ALL SELECT p.vid, q.vid, 400000 FROM junction p JOIN junction q ON p.rnk = 0 AND q.rnk = 0 AND (q.gx = p.gx + 1 AND q.gy = p.gy OR q.gx = p.gx AND q.gy = p.gy + 1)),
link AS (
  SELECT u, v, 'walk' AS system, 'csct' AS mode, len_mm, NULL::BIGINT AS ride_ms, NULL::BIGINT AS from_ms, NULL::BIGINT AS to_ms FROM pair
  UNION ALL SELECT v, u, 'walk', 'csct', len_mm, NULL, NULL, NULL FROM pair
  UNION ALL SELECT 1000000000 + s, host, 'access', 'csct', 20000, NULL, NULL, NULL FROM stop
  UNION ALL SELECT host, 1000000000 + s, 'access', 'csct', 20000, NULL, NULL, NULL FROM stop
  UNION ALL SELECT DISTINCT u, v, system, 'dsdt', NULL::BIGINT, NULL::BIGINT, NULL::BIGINT, NULL::BIGINT FROM schedule),
centre AS (SELECT min(vid) AS vid FROM junction WHERE nation = 12 AND rnk = 0)"""

EDGE = f"""
edge AS (SELECT ({_compact("u")} * 536870912 + {_compact("v")}) * 16 + {CODE} AS eid, * FROM link)"""

NETWORKS = {"grid": GRID.format(more="") + "," + EDGE, "gated": GRID.format(more=MORE_GATED) + "," + EDGE, "radial": RADIAL + "," + EDGE}


def network(name: str = "grid") -> str:
    return NETWORKS[name].strip()


#: Timetable hops of working days and untimed edges as one relation.
ARC = """
arc AS (
  SELECT u, v, mode, system, len_mm, ride_ms, from_ms, to_ms, NULL::BIGINT AS dep, NULL::BIGINT AS arr FROM edge WHERE mode <> 'dsdt'
  UNION ALL SELECT u, v, 'dsdt', system, NULL, NULL, NULL, NULL, dep_s * 1000, arr_s * 1000 FROM schedule WHERE service_day <= 5)"""

#: The same with the trips of the day before, at times below zero; every working day has one timetable. Grid has no gates.
ARC_OF_TWO_DAYS = ARC.rstrip()[:-1] + """
  UNION ALL SELECT u, v, 'dsdt', system, NULL, NULL, NULL, NULL, dep_s * 1000 - 86400000, arr_s * 1000 - 86400000 FROM schedule WHERE service_day <= 5)"""


def step(d: str, arrive: str, speed: str, e: str = "e") -> str:
    """Cost of the tail over arc e when its head costs d; null where the arc does not serve."""
    walk = f"(({e}.len_mm * 1000 + {speed} - 1) // {speed})"
    return f"""CASE {e}.mode WHEN 'csct' THEN {d} + {walk} WHEN 'dsct' THEN {d} + {e}.ride_ms
      WHEN 'dsdt' THEN CASE WHEN {e}.arr <= {arrive} - {d} THEN {arrive} - {e}.dep END
      ELSE CASE WHEN least({arrive} - {d}, {e}.to_ms) - {walk} >= {e}.from_ms THEN {arrive} - least({arrive} - {d}, {e}.to_ms) + {walk} END END"""


def asked(minutes: float = 15, arrive: int = 32400000, speed: int = 1333) -> str:
    return f"asked AS (SELECT 0::BIGINT AS qid, vid, {arrive}::BIGINT AS arrive, {int(minutes * 60000)}::BIGINT AS budget, {speed}::BIGINT AS speed FROM centre)"


def reach(name: str = "grid", queries: str | None = None, where: str = "true", minutes: float = 15, arc: str = ARC) -> str:
    """WITH RECURSIVE ... iso(qid, vid, d): the answer, by recursion keyed on query and vertex."""
    queries = queries or asked(minutes)
    return f"""WITH RECURSIVE {network(name)}, {arc}, {queries},
way AS (SELECT * FROM arc WHERE {where}),
iso(qid, vid, d) USING KEY (qid, vid) AS (
  SELECT qid, vid, 0::BIGINT FROM asked WHERE budget >= 0
  UNION
  SELECT c.qid, c.u, min(nd) FROM (
    SELECT i.qid, e.u, {step("i.d", "a.arrive", "a.speed")} AS nd, a.budget FROM iso i JOIN asked a ON a.qid = i.qid JOIN way e ON e.v = i.vid) c
  LEFT JOIN recurring.iso r ON r.qid = c.qid AND r.vid = c.u
  WHERE nd IS NOT NULL AND nd <= budget AND (r.d IS NULL OR nd < r.d) GROUP BY c.qid, c.u)"""


def tile_x(lon_u: str, z: str) -> str:
    return f"CAST(floor(({lon_u} / 1000000.0 + 180) / 360 * pow(2, {z})) AS BIGINT)"


def tile_y(lat_u: str, z: str) -> str:
    return f"CAST(floor((1 - asinh(tan(radians({lat_u} / 1000000.0))) / pi()) / 2 * pow(2, {z})) AS BIGINT)"


def morton(x: str, y: str) -> str:
    """Sum of the binary digits of x at even places and of y at odd ones."""
    return f"CAST(list_sum(list_transform(range(20), lambda i: (({x} >> i) & 1) * (1::BIGINT << (2 * i)) + (({y} >> i) & 1) * (2::BIGINT << (2 * i)))) AS BIGINT)"


def tile_of(z: str, table: str = "vertex") -> str:
    """vid and its tile key at zoom z."""
    return f"SELECT vid, {morton('tx', 'ty')} AS tile FROM (SELECT vid, {tile_x('lon_u', z)} AS tx, {tile_y('lat_u', z)} AS ty FROM {table})"
