"""DuckDB SQL that computes the same results by other means: recursive label
propagation for clusters, lists of cluster ids for companions."""

from __future__ import annotations

SPINE = "SELECT DISTINCT obj FROM lastrow"


def event_days() -> str:
    return """
evt AS (SELECT datediff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS snap, user_id AS obj, ts, event_id, CAST(round(value * 100) AS BIGINT) AS cents,
  event_type AS kind, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events WHERE user_id IS NOT NULL AND ts IS NOT NULL),
lastrow AS (SELECT snap, obj, cents, kind, k FROM (SELECT *, row_number() OVER (PARTITION BY obj, snap ORDER BY ts DESC, event_id DESC) AS r FROM evt) WHERE r = 1)"""


def _carry(value: list[str]) -> str:
    cols = ", ".join(f"last_value({c} IGNORE NULLS) OVER w AS {c}" for c in value)
    return f"""
carry AS (SELECT obj, snap, seen IS NOT NULL AS seen, {cols} FROM (
  SELECT s.obj, t.snap, l.seen, {", ".join("l." + c for c in value)} FROM ({SPINE}) s CROSS JOIN (SELECT unnest(range(min(snap), max(snap) + 1)) AS snap FROM lastrow) t
  LEFT JOIN (SELECT *, true AS seen FROM lastrow) l ON l.obj = s.obj AND l.snap = t.snap)
  WINDOW w AS (PARTITION BY obj ORDER BY snap ROWS UNBOUNDED PRECEDING))"""


def team_walk(team_size: int = 10, fill: str = "carry") -> str:
    carry = _carry(["cents", "kind"]) if fill == "carry" else "\ncarry AS (SELECT *, true AS seen FROM lastrow)"
    return event_days() + "," + carry + f""",
tw AS (SELECT *, obj // {team_size} AS team, CASE WHEN (obj // {team_size}) % 2 = 1 AND snap % 7 = 3 THEN obj // {team_size} - 1 ELSE obj // {team_size} END AS tm FROM carry WHERE cents IS NOT NULL),
pos AS (SELECT CAST(snap AS INTEGER) AS snap, obj,
  CAST(1000 + (tm % 2) * 5000 + snap * 50 + cents % 41 - 20 + CASE WHEN seen AND kind = 'error' AND cents % 5 = 0 THEN 400 ELSE 0 END AS BIGINT) AS x,
  CAST(1000 + tm * 300 + (cents // 41) % 41 - 20 AS BIGINT) AS y FROM tw)"""


def raw_plane() -> str:
    return event_days() + ",\npos AS (SELECT CAST(snap AS INTEGER) AS snap, obj, cents AS x, 500 * k AS y FROM lastrow WHERE cents IS NOT NULL AND k IS NOT NULL)"


def drift(key: str, weekly: bool) -> str:
    snap = "datediff('day', DATE '1995-01-02', CAST(l_shipdate AS DATE)) // 7" if weekly else "(year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1"
    return f"""
li AS (SELECT {snap} AS snap, {key} AS obj, l_shipdate, l_orderkey, l_linenumber, l_orderkey * 7 + l_linenumber * 13 + {key} AS h, l_returnflag AS flag FROM lineitem),
lastrow AS (SELECT snap, obj, h, flag FROM (SELECT *, row_number() OVER (PARTITION BY obj, snap ORDER BY l_shipdate DESC, l_orderkey DESC, l_linenumber DESC) AS r FROM li) WHERE r = 1),""" + _carry(["h", "flag"]) + f""",
td AS (SELECT *, obj // 10 AS team, CASE WHEN (obj // 10) % 4 IN (2, 3) AND snap % 13 = 5 THEN obj // 10 - 2 ELSE obj // 10 END AS tm FROM carry WHERE h IS NOT NULL),
pos AS (SELECT CAST(snap AS INTEGER) AS snap, obj,
  CAST(1000 + (tm % 2) * 100000 + snap * 50 + h % 41 - 20 + CASE WHEN seen AND flag = 'R' AND h % 11 = 0 THEN 400 ELSE 0 END AS BIGINT) AS x,
  CAST(1000 + tm * 300 + (h // 41) % 41 - 20 AS BIGINT) AS y FROM td)"""


def supplier_drift() -> str:
    return drift("l_suppkey", True)


def part_drift() -> str:
    return drift("l_partkey", False)


def pairs(eps: int) -> str:
    return f"""
cell AS (SELECT *, x // {eps} AS cx, y // {eps} AS cy FROM pos),
near AS (SELECT a.snap, a.obj AS a, b.obj AS b, (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) AS d2
  FROM cell a JOIN (SELECT snap, obj, x, y, cx + i AS cx, cy + j AS cy FROM cell, (SELECT unnest([-1, 0, 1]) AS i), (SELECT unnest([-1, 0, 1]) AS j)) b
  ON a.snap = b.snap AND a.cx = b.cx AND a.cy = b.cy WHERE (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) <= {eps * eps})"""


def propagate(edges: str, nodes: str) -> str:
    """lab(snap, obj, label): the smallest node reachable, over CTE ``edges`` (snap, a, b)."""
    return f"""
reach AS (SELECT snap, obj, obj AS label FROM {nodes} UNION SELECT e.snap, e.b, r.label FROM reach r JOIN {edges} e ON e.snap = r.snap AND e.a = r.obj WHERE r.label < e.b),
lab AS (SELECT snap, obj, min(label) AS label FROM reach GROUP BY snap, obj)"""


def clusters(eps: int, min_pts: int) -> str:
    return pairs(eps) + f""",
core AS (SELECT snap, a AS obj FROM near GROUP BY snap, a HAVING count(*) >= {min_pts}),
link AS (SELECT n.snap, n.a, n.b FROM near n SEMI JOIN core c ON c.snap = n.snap AND c.obj = n.a SEMI JOIN core d ON d.snap = n.snap AND d.obj = n.b WHERE n.a <> n.b),""" + propagate("link", "core") + """,
clu AS (SELECT snap, obj, label AS cid FROM lab UNION ALL
  SELECT n.snap, n.b, min(l.label) FROM near n JOIN lab l ON l.snap = n.snap AND l.obj = n.a ANTI JOIN core c ON c.snap = n.snap AND c.obj = n.b GROUP BY n.snap, n.b)"""


def sized(min_size: int) -> str:
    return f"\nbig AS (SELECT snap, obj, cid FROM (SELECT *, count(*) OVER (PARTITION BY snap, cid) AS n FROM clu) WHERE n >= {min_size})"


STARTS = """
starts AS (SELECT snap, cid FROM (SELECT b.snap, b.cid, count(*) AS n, count(p.cid) AS known, count(DISTINCT p.cid) AS kinds FROM big b LEFT JOIN clu p ON p.snap = b.snap - 1 AND p.obj = b.obj GROUP BY b.snap, b.cid) WHERE known < n OR kinds > 1)"""

MEMBERS = "array_to_string(list_sort(list(DISTINCT obj)), ',')"


def windows(min_size: int, min_dur: int, closed: bool = False) -> str:
    only = "SEMI JOIN starts s ON s.snap = r.snap AND s.cid = r.cid" if closed else ""
    return sized(min_size) + "," + (STARTS + "," if closed else "") + f"""
run AS (SELECT snap, obj, cid, list(cid) OVER w AS path, lead(snap, {min_dur - 1}) OVER (PARTITION BY obj ORDER BY snap) AS last FROM big WINDOW w AS (PARTITION BY obj ORDER BY snap ROWS BETWEEN CURRENT ROW AND {min_dur - 1} FOLLOWING)),
comp AS (SELECT r.snap AS start_snap, CAST(r.snap + {min_dur - 1} AS INTEGER) AS end_snap, {min_dur} AS duration, CAST(count(*) AS INTEGER) AS size, {MEMBERS} AS members
  FROM run r {only} WHERE last = r.snap + {min_dur - 1} GROUP BY r.snap, path HAVING count(*) >= {min_size})"""


def history(min_size: int, closed: bool = False) -> str:
    """hist(start_snap, snap, path, obj), by extending paths a snapshot at a time."""
    first = "SELECT b.snap AS start_snap, b.snap, b.obj, [b.cid] AS path FROM big b" + (" SEMI JOIN starts s ON s.snap = b.snap AND s.cid = b.cid" if closed else "")
    return sized(min_size) + "," + (STARTS + "," if closed else "") + f"""
ext AS ({first} UNION ALL SELECT e.start_snap, b.snap, b.obj, list_append(e.path, b.cid) FROM ext e JOIN big b ON b.obj = e.obj AND b.snap = e.snap + 1),
hist AS (SELECT start_snap, snap, path, obj FROM (SELECT *, count(*) OVER (PARTITION BY start_snap, snap, path) AS n FROM ext) WHERE n >= {min_size})"""


FULL = """
hsize AS (SELECT start_snap, snap, path, count(*) AS n FROM hist GROUP BY ALL),
covered AS (SELECT DISTINCT snap, start_snap, path FROM (SELECT a.snap, a.start_snap, a.path, b.start_snap AS s2, b.path AS p2, count(*) AS common FROM hist a JOIN hist b ON a.snap = b.snap AND a.obj = b.obj AND b.start_snap < a.start_snap GROUP BY ALL) JOIN hsize USING (snap, start_snap, path) WHERE common = n),
kept AS (SELECT h.* FROM hist h ANTI JOIN covered c ON c.snap = h.snap AND c.start_snap = h.start_snap AND c.path = h.path)"""


def reported(min_dur: int, hist: str = "hist") -> str:
    return f"\ncomp AS (SELECT start_snap, snap AS end_snap, CAST(snap - start_snap + 1 AS INTEGER) AS duration, CAST(count(*) AS INTEGER) AS size, {MEMBERS} AS members FROM {hist} WHERE snap - start_snap + 1 >= {min_dur} GROUP BY start_snap, snap, path)"


MAXIMAL = """
most AS (SELECT c.* FROM comp c ANTI JOIN comp l ON l.start_snap = c.start_snap AND l.end_snap = c.end_snap + 1 AND l.members = c.members ANTI JOIN comp o ON o.start_snap = c.start_snap - 1 AND o.end_snap = c.end_snap AND o.members = c.members)"""

COMP_COLUMNS = "start_snap, end_snap, duration, size, members"


def query(*ctes: str, select: str) -> str:
    return "WITH RECURSIVE " + ",".join(ctes) + "\n" + select
