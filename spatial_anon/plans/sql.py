"""DuckDB SQL of the methods, put together from common table expressions."""

from __future__ import annotations

import re

CLUSTERED = """
  chain AS (SELECT id, k, (id % 1000003 * 1103515245 + 12345) % 2147483648 AS a FROM raw),
  chain2 AS (SELECT *, (a * 1103515245 + 12345) % 2147483648 AS b FROM chain),
  chain3 AS (SELECT *, (b * 1103515245 + 12345) % 2147483648 AS c FROM chain2),
  chain4 AS (SELECT *, (c * 1103515245 + 12345) % 2147483648 AS d FROM chain3),
  points AS (SELECT id, k,
    greatest(0, least(65535, 4000 + (k * 7919) % 25 * 2300 + ((a // 65536) % 4096 + (b // 65536) % 4096) * (1 + k % 4) // 4 - 1024 * (1 + k % 4)))::INTEGER AS x,
    greatest(0, least(65535, 4000 + (k * 104729 + 11) % 25 * 2300 + ((c // 65536) % 4096 + (d // 65536) % 4096) * (1 + k % 4) // 4 - 1024 * (1 + k % 4)))::INTEGER AS y
    FROM chain4)"""

_UNIFORM = "points AS (SELECT id, 0::BIGINT AS k, greatest(0, least(65535, px))::INTEGER AS x, greatest(0, least(65535, py))::INTEGER AS y FROM raw)"

VIEWS = {
    "geo_orders": "raw AS (SELECT o_orderkey::BIGINT AS id, c_nationkey::BIGINT AS k FROM orders JOIN customer ON o_custkey = c_custkey)," + CLUSTERED,
    "geo_supplier": "raw AS (SELECT s_suppkey::BIGINT AS id, s_nationkey::BIGINT AS k FROM supplier)," + CLUSTERED,
    "geo_lineitem": """raw AS (SELECT row_number() OVER (ORDER BY l_orderkey, l_partkey, l_suppkey, l_linenumber, l_extendedprice) - 1 AS id, c_nationkey::BIGINT AS k
        FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey),"""
    + CLUSTERED,
    "price_date_orders": """raw AS (SELECT o_orderkey::BIGINT AS id, floor(o_totalprice * 100 + 0.5)::BIGINT * 65535 // 50000000 AS px,
        datediff('day', DATE '1995-01-01', o_orderdate::DATE)::BIGINT * 65535 AS py0 FROM orders),
      raw2 AS (SELECT id, px, floor(py0 / 2500)::BIGINT AS py FROM raw),"""
    + _UNIFORM.replace("FROM raw", "FROM raw2"),
    "value_clock_events": """raw AS (SELECT event_id::BIGINT AS id, floor(value * 100 + 0.5)::BIGINT * 65535 // 60000 AS px,
        (3600 * hour(ts) + 60 * minute(ts) + floor(second(ts)))::BIGINT * 65535 // 86399 AS py FROM events),"""
    + _UNIFORM,
    "embedding_plane": """raw AS (SELECT vec_id::BIGINT AS id, label::BIGINT AS k, floor((embedding[1]::DOUBLE + 0.5) * 65536)::BIGINT AS px,
        floor((embedding[2]::DOUBLE + 0.5) * 65536)::BIGINT AS py FROM embeddings),
      points AS (SELECT id, k, greatest(0, least(65535, px))::INTEGER AS x, greatest(0, least(65535, py))::INTEGER AS y FROM raw)""",
}


def hilbert(source: str, name: str, id_col: str, order: int = 16) -> str:
    """CTE `name`: all columns of source with h, by the curve's rule level by level."""
    low = "((1 << lvl) - 1)"
    return f"""
  {name}_walk AS (
    SELECT {id_col} AS wid, x AS wx, y AS wy, {order - 1} AS lvl, 0::BIGINT AS h FROM {source}
    UNION ALL
    SELECT wid,
      CASE WHEN (wy >> lvl) & 1 = 1 THEN wx & {low} WHEN (wx >> lvl) & 1 = 1 THEN {low} - (wy & {low}) ELSE wy & {low} END,
      CASE WHEN (wy >> lvl) & 1 = 1 THEN wy & {low} WHEN (wx >> lvl) & 1 = 1 THEN {low} - (wx & {low}) ELSE wx & {low} END,
      lvl - 1, h * 4 + xor(3 * ((wx >> lvl) & 1), (wy >> lvl) & 1)
    FROM {name}_walk WHERE lvl >= 0),
  {name} AS (SELECT s.*, w.h FROM {source} s JOIN {name}_walk w ON w.wid = s.{id_col} AND w.lvl = -1)"""


SAMPLE_KEY = "(id % 1000003 * 22695477 + 1) % 4294967296"


#: Sample keys below this are sites where a whole view is split: one point in 256.
SITE_KEYS = 4294967296 // 256


def _ranked() -> str:
    return f"""{hilbert('u0', 'u1', 'user_id')},{hilbert('s0', 's1', 'site_id')},
  users AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY h, user_id) AS rank FROM u1),
  sites AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY h, site_id) AS rank FROM s1)"""


def split(view: str = "geo_orders") -> str:
    """CTEs users and sites (with h and rank): all points of a view, one in 256 of them a site."""
    return f"""{VIEWS[view]},
  u0 AS (SELECT id AS user_id, x, y FROM points WHERE {SAMPLE_KEY} >= {SITE_KEYS}),
  s0 AS (SELECT id AS site_id, x, y FROM points WHERE {SAMPLE_KEY} < {SITE_KEYS}),{_ranked()}"""


def sets(n: int, m: int, view: str = "geo_orders", disjoint: bool = True) -> str:
    """CTEs users and sites (with h and rank) of a sample."""
    offset = n if disjoint else 0
    return f"""{VIEWS[view]},
  drawn AS (SELECT id, x, y, row_number() OVER (ORDER BY {SAMPLE_KEY}, id) AS draw FROM points),
  u0 AS (SELECT id AS user_id, x, y FROM drawn WHERE draw <= {n}),
  s0 AS (SELECT id AS site_id, x, y FROM drawn WHERE draw > {offset} AND draw <= {offset + m}),{_ranked()}"""


def partition(k: int, cost: str = "area", users: str = "users") -> str:
    """CTEs groups (group_id, lo, hi, size, box) and grouped (users with group_id).

    The recurrence folds over the list of users; `last` holds the costs of the last 2K-1 prefixes.
    """
    price = "(max(u.x) - min(u.x))::BIGINT * (max(u.y) - min(u.y))" if cost == "area" else "max(u.h) - min(u.h)"
    width = 2 * k - 1
    least = f"list_min(list_transform(range(1, len(x.ps) + 1), lambda i: a.last[{width} + 2 - ({k} + i)] + x.ps[i]))"
    return f"""
  gsize AS (SELECT unnest(range({k}, {2 * k})) AS g),
  gprice AS (SELECT e.rank AS e, g, {price} AS p FROM {users} e JOIN gsize ON e.rank >= g JOIN {users} u ON u.rank BETWEEN e.rank - g + 1 AND e.rank GROUP BY e.rank, g),
  glist AS (SELECT u.rank AS e, coalesce(list(p ORDER BY g) FILTER (p IS NOT NULL), []) AS ps FROM {users} u LEFT JOIN gprice ON gprice.e = u.rank GROUP BY u.rank),
  whole AS (SELECT list_reduce(els, lambda a, x: {{'ps': NULL::BIGINT[], 'last': list_append(a.last[2:], {least}), 'opt': list_append(a.opt, {least})}},
      {{'ps': NULL::BIGINT[], 'last': list_append(list_transform(range({width - 1}), lambda i: NULL::BIGINT), 0::BIGINT), 'opt': [0::BIGINT]}}).opt AS opt
    FROM (SELECT list({{'ps': ps::BIGINT[], 'last': NULL::BIGINT[], 'opt': NULL::BIGINT[]}} ORDER BY e) AS els FROM glist)),
  opts AS (SELECT unnest(range(0, len(opt))) AS e, unnest(opt) AS c FROM whole),
  choice AS (SELECT o.e, min(g) AS g FROM opts o JOIN gprice p ON p.e = o.e JOIN opts b ON b.e = o.e - g AND b.c + p.p = o.c GROUP BY o.e),
  cutback AS (SELECT unnest(list_reduce(els, lambda a, x: CASE WHEN x.e = a.e THEN {{'e': x.e - x.g, 'g': 0::BIGINT, 'ends': list_append(a.ends, x.e)}} ELSE a END,
      {{'e': (SELECT count(*) FROM {users}), 'g': 0::BIGINT, 'ends': []::BIGINT[]}}).ends) AS e
    FROM (SELECT list({{'e': e::BIGINT, 'g': g::BIGINT, 'ends': NULL::BIGINT[]}} ORDER BY e DESC) AS els FROM choice)),
  intervals AS (SELECT e AS hi, coalesce(lag(e) OVER (ORDER BY e), 0) + 1 AS lo, row_number() OVER (ORDER BY e) AS group_id FROM cutback WHERE e > 0),
  grouped AS (SELECT u.*, i.group_id FROM {users} u JOIN intervals i ON u.rank BETWEEN i.lo AND i.hi),
  groups AS (SELECT group_id, min(rank) AS lo, max(rank) AS hi, count(*) AS size, min(x) AS x0, min(y) AS y0, max(x) AS x1, max(y) AS y1 FROM grouped GROUP BY group_id)"""


STRETCH = "least(x0, s.x) AS x0, least(y0, s.y) AS y0, greatest(x1, s.x) AS x1, greatest(y1, s.y) AS y1"
AREA = "(greatest(x1, s.x) - least(x0, s.x))::BIGINT * (greatest(y1, s.y) - least(y0, s.y))"



def mono(tie: str = "sr") -> str:
    """CTE mapping of the staged assignment; tie: what decides between sites that ask at the same price."""
    return f"""
  pairs AS MATERIALIZED (SELECT s.site_id, s.rank AS sr, g.group_id, {AREA} AS area FROM sites s, groups g),
  rounds AS (
    SELECT 0 AS stage, site_id, sr, group_id, area, false AS win, false AS site_won, false AS taken FROM pairs
    UNION ALL
    SELECT stage + 1, site_id, sr, group_id, area, win, max(win) OVER (PARTITION BY site_id), max(win) OVER (PARTITION BY group_id)
    FROM (SELECT *, best = 1 AND row_number() OVER (PARTITION BY group_id, best = 1 ORDER BY area, {tie}) = 1 AS win
      FROM (SELECT stage, site_id, sr, group_id, area, row_number() OVER (PARTITION BY site_id ORDER BY area, group_id) AS best
        FROM rounds WHERE NOT site_won AND NOT taken))),
  won AS (SELECT stage, site_id, group_id, area FROM rounds WHERE win),
  mapping AS (SELECT w.site_id, w.group_id, g.lo, g.hi, {STRETCH}, w.area, w.stage FROM won w JOIN groups g USING (group_id) JOIN sites s ON s.site_id = w.site_id)"""


MONO = mono()


def bichrom(k: int, cost: str = "area") -> str:
    """CTE mapping of the ordered clustering; columns(j, w, raw, best) holds the cost matrix."""
    price = AREA if cost == "area" else "greatest(hi_h, s.h) - least(lo_h, s.h)"
    m = "(SELECT count(*) FROM sites)"
    slack = f"((SELECT count(*) FROM users) - {k} * {m})"
    return f"""
  wins AS MATERIALIZED (SELECT * FROM (SELECT rank AS start, min(x) OVER f AS x0, min(y) OVER f AS y0, max(x) OVER f AS x1, max(y) OVER f AS y1, min(h) OVER f AS lo_h, max(h) OVER f AS hi_h, count(*) OVER f AS c
    FROM users WINDOW f AS (ORDER BY rank ROWS BETWEEN CURRENT ROW AND {k - 1} FOLLOWING)) WHERE c = {k}),
  priced AS MATERIALIZED (SELECT s.rank AS j, start - (s.rank - 1) * {k} - 1 AS w, {price} AS price FROM sites s JOIN wins ON start BETWEEN (s.rank - 1) * {k} + 1 AND (s.rank - 1) * {k} + 1 + {slack}),
  columns AS (
    SELECT 0::BIGINT AS j, unnest(range(0, {slack} + 1)) AS w, 0::BIGINT AS raw, 0::BIGINT AS best
    UNION ALL
    SELECT j, w, raw, min(raw) OVER (ORDER BY w ROWS UNBOUNDED PRECEDING)
    FROM (SELECT c.j + 1 AS j, c.w, c.best + p.price AS raw FROM columns c JOIN priced p ON p.j = c.j + 1 AND p.w = c.w)),
  starts AS MATERIALIZED (SELECT j, list(first ORDER BY w) AS firsts FROM (SELECT j, w, min(w) OVER (PARTITION BY j, best) AS first FROM columns WHERE j > 0) GROUP BY j),
  walk AS (
    SELECT j, firsts[{slack} + 1] AS w FROM starts WHERE j = {m}
    UNION ALL
    SELECT b.j - 1, s.firsts[b.w + 1] FROM walk b JOIN starts s ON s.j = b.j - 1 WHERE b.j > 1),
  solution AS (SELECT s.site_id, j AS group_id, (j - 1) * {k} + 1 + w AS lo, j * {k} + w AS hi FROM walk JOIN sites s ON s.rank = j),
  mapping AS (SELECT d.site_id, d.group_id, d.lo, d.hi, {STRETCH}, {AREA} AS area, 1 AS stage
    FROM solution d JOIN wins ON wins.start = d.lo JOIN sites s ON s.site_id = d.site_id)"""


def nearest(k: int, order: str = "random", seed: int = 1) -> str:
    """CTEs members (site_id, rank) and boxes of the nearest-user baseline, one site a step.

    Others take at most K users for each other site, so K users for each site are enough to choose from.
    """
    turn = {"given": "site_id", "curve": "rank", "random": f"((site_id + {seed}) % 1000003 * 48271) % 2147483647"}[order]
    return f"""
  turns AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY {turn}, site_id) AS turn FROM sites),
  near AS MATERIALIZED (SELECT turn, list(ur ORDER BY rn) AS urs FROM (SELECT t.turn, u.rank AS ur, row_number() OVER (PARTITION BY t.turn ORDER BY (u.x - t.x)::BIGINT * (u.x - t.x) + (u.y - t.y)::BIGINT * (u.y - t.y), u.rank) AS rn
    FROM turns t, users u) WHERE rn <= {k} * (SELECT count(*) FROM sites) GROUP BY turn),
  picks AS (
    SELECT 0::BIGINT AS turn, []::BIGINT[] AS taken, []::BIGINT[] AS got
    UNION ALL
    SELECT turn, list_concat(taken, got), got FROM (
      SELECT n.turn, p.taken, list_filter(n.urs, lambda r: NOT list_contains(p.taken, r))[1 : {k}] AS got FROM picks p JOIN near n ON n.turn = p.turn + 1)),
  members AS (SELECT site_id, unnest(got) AS rank FROM picks JOIN turns USING (turn)),{BOXES}"""


BOXES = f"""
  mboxes AS (SELECT site_id, count(*) AS size, min(x) AS x0, min(y) AS y0, max(x) AS x1, max(y) AS y1 FROM members JOIN users USING (rank) GROUP BY site_id),
  boxes AS (SELECT b.site_id, b.size, {STRETCH}, {AREA} AS area FROM mboxes b JOIN sites s ON s.site_id = b.site_id)"""


def cover(k: int) -> str:
    """CTEs members and boxes of the set-cover style heuristic, one site a step; as above K users for each site are enough."""
    return f"""
  pair AS MATERIALIZED (SELECT * FROM (SELECT s.rank AS sr, u.rank AS ur, abs(s.x - u.x)::BIGINT * abs(s.y - u.y) AS p, row_number() OVER (PARTITION BY s.rank ORDER BY abs(s.x - u.x)::BIGINT * abs(s.y - u.y), u.rank) AS near FROM sites s, users u)
    WHERE near <= {k} * (SELECT count(*) FROM sites)),
  offers AS MATERIALIZED (SELECT sr, list(ur ORDER BY near) AS urs, list(p ORDER BY near) AS ps FROM pair GROUP BY sr),
  fixed AS (
    SELECT 0 AS step, 0::BIGINT AS sr, []::BIGINT[] AS got, []::BIGINT[] AS taken, []::BIGINT[] AS served
    UNION ALL
    SELECT step, sr, got, list_concat(taken, got), list_append(served, sr) FROM (
      SELECT step, sr, taken, served, list_transform(spots, lambda i: urs[i]) AS got, row_number() OVER (ORDER BY list_sum(list_transform(spots, lambda i: ps[i])), sr) AS pick FROM (
        SELECT f.step + 1 AS step, f.taken, f.served, o.sr, o.urs, o.ps, list_filter(range(1, len(o.urs) + 1), lambda i: NOT list_contains(f.taken, o.urs[i]))[1 : {k}] AS spots
        FROM fixed f JOIN offers o ON NOT list_contains(f.served, o.sr))) WHERE pick = 1),
  members AS (SELECT s.site_id, unnest(f.got) AS rank FROM fixed f JOIN sites s ON s.rank = f.sr WHERE f.step > 0),{BOXES}"""


MAPPING_MEMBERS = "members AS (SELECT mp.site_id, u.rank FROM mapping mp JOIN users u ON u.rank BETWEEN mp.lo AND mp.hi)"

PUBLISH_KEY = "(user_id % 1000003 * 69069 + 1) % 4294967296"


def published(fmt: str, boxes: str = "mapping") -> str:
    """CTE published, from members and boxes."""
    if fmt == "exact":
        region = "SELECT rank, NULL::INTEGER AS x0, NULL::INTEGER AS y0, NULL::INTEGER AS x1, NULL::INTEGER AS y1 FROM users WHERE false"
    elif fmt == "group_box":
        region = f"SELECT members.rank, b.x0, b.y0, b.x1, b.y1 FROM members JOIN {boxes} b USING (site_id)"
    else:
        region = "SELECT members.rank, least(u.x, s.x) AS x0, least(u.y, s.y) AS y0, greatest(u.x, s.x) AS x1, greatest(u.y, s.y) AS y1 FROM members JOIN users u ON u.rank = members.rank JOIN sites s USING (site_id)"
    return f"""
  regions AS ({region}),
  published AS (SELECT row_number() OVER (ORDER BY {PUBLISH_KEY}, user_id) AS pub_id, r.x0 IS NOT NULL AS cloaked,
    CASE WHEN r.x0 IS NULL THEN u.x END AS x, CASE WHEN r.x0 IS NULL THEN u.y END AS y, r.x0, r.y0, r.x1, r.y1
    FROM users u LEFT JOIN regions r ON r.rank = u.rank)"""


ATTACK = """
  items AS (SELECT pub_id, coalesce(x0, x) AS x0, coalesce(y0, y) AS y0, coalesce(x1, x) AS x1, coalesce(y1, y) AS y1 FROM published),
  reach AS (SELECT site_id, greatest(x0 - s.x, s.x - x1, 0)::BIGINT * greatest(x0 - s.x, s.x - x1, 0) + greatest(y0 - s.y, s.y - y1, 0)::BIGINT * greatest(y0 - s.y, s.y - y1, 0) AS d2 FROM items, sites s),
  attack AS (SELECT site_id, count(*) AS candidates, 1.0::DOUBLE / count(*) AS probability FROM (SELECT site_id, rank() OVER (PARTITION BY site_id ORDER BY d2) AS r FROM reach) WHERE r = 1 GROUP BY site_id)"""


def query(*ctes: str, select: str) -> str:
    return "WITH RECURSIVE " + ",".join(c.strip() for c in ctes) + "\n" + select


def prefixed(prefix: str, *ctes: str) -> str:
    """The CTEs with `prefix` before all of their names, so that two sets of them can stand in one query."""
    text = ",".join(c.strip() for c in ctes)
    for name in sorted(set(re.findall(r"(\w+) AS (?:MATERIALIZED )?\(", text)), key=len, reverse=True):
        text = re.sub(rf"\b{name}\b", prefix + name, text)
    return text
