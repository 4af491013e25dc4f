"""The networks again in plain SQL, as leading common table expressions; draws are the same in any engine."""

from __future__ import annotations

from meshagg.functions import synopsis
from meshagg.functions.draws import draw_sql as u

GRID_KEYS = "SELECT (c_custkey + 1)::BIGINT AS node FROM customer WHERE c_custkey < 600"
LAB_KEYS = "SELECT range::BIGINT AS node FROM range(1, 55)"


def network(kind: str = "grid600") -> str:
    """``WITH RECURSIVE`` side, nodes, links, rings, ring_links, tree, up, heights of a network."""
    keys, side, radius = (GRID_KEYS, "20 * sqrt(least(600, count(*)) / 600.0)", 3.0) if kind == "grid600" else (LAB_KEYS, "10.0", 2.5)
    return f"""WITH RECURSIVE keys AS ({keys}), side AS (SELECT {side}::DOUBLE AS side FROM keys),
nodes AS (SELECT node, {u("'x'", "node")} * side AS x, {u("'y'", "node")} * side AS y FROM keys, side UNION ALL SELECT 0::BIGINT, side / 2, side / 2 FROM side),
links AS MATERIALIZED (SELECT a.node AS src, b.node AS dst, sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y)) AS dist FROM nodes a, nodes b WHERE a.node <> b.node AND (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) <= {radius * radius}),
hops AS (SELECT 0::BIGINT AS node, 0 AS level UNION SELECT l.dst, h.level + 1 FROM hops h JOIN links l ON l.src = h.node WHERE h.level < 24),
rings AS MATERIALIZED (SELECT node, min(level) AS level FROM hops GROUP BY node),
ring_links AS MATERIALIZED (SELECT src, dst, a.level FROM links JOIN rings a ON a.node = src JOIN rings b ON b.node = dst WHERE b.level = a.level - 1),
tree AS MATERIALIZED (SELECT src AS node, dst AS parent, level FROM ring_links QUALIFY row_number() OVER (PARTITION BY src ORDER BY {u("'p'", "src", "dst")}, dst) = 1),
up AS (SELECT node, node AS anc, 0 AS dist FROM rings UNION ALL SELECT up.node, t.parent, up.dist + 1 FROM up JOIN tree t ON t.node = up.anc),
heights AS (SELECT anc AS node, max(dist) + 1 AS height, count(*) AS size FROM up GROUP BY anc),
profile AS (SELECT height, count(*) AS n, sum(count(*)) OVER (ORDER BY height) / sum(count(*)) OVER () AS share FROM heights GROUP BY height)
"""


def zone(level: int = 2) -> str:
    """``modes`` with multipath up to a level, and ``able``, the switchable nodes."""
    return f""", modes AS (SELECT node, CASE WHEN level <= {level} THEN 'M' ELSE 'T' END AS mode FROM rings WHERE node <> 0),
able AS (SELECT node, 'M' AS mode FROM modes WHERE mode = 'M' AND node NOT IN (SELECT dst FROM ring_links JOIN modes ON node = src WHERE mode = 'M')
 UNION ALL SELECT m.node, 'T' FROM modes m JOIN tree t ON t.node = m.node LEFT JOIN modes p ON p.node = t.parent WHERE m.mode = 'T' AND (t.parent = 0 OR p.mode = 'M'))"""


def edges(scheme: str) -> str:
    if scheme == "tree":
        return ", edges AS (SELECT node AS src, parent AS dst, level FROM tree)"
    if scheme == "multipath":
        return ", edges AS (SELECT src, dst, level FROM ring_links)"
    return """, edges AS (SELECT t.node AS src, parent AS dst, level FROM tree t JOIN modes m ON m.node = t.node WHERE mode = 'T'
 UNION ALL SELECT src, dst, level FROM ring_links JOIN modes m ON m.node = src LEFT JOIN modes r ON r.node = dst WHERE m.mode = 'M' AND (dst = 0 OR r.mode = 'M'))"""


def heard(loss: str, epochs: int | str, attempts: int = 1) -> str:
    """``delivered`` and ``alive``: which node's message reaches the root in which epoch; epochs from 0, or those of a table."""
    every = f"(SELECT range::BIGINT AS epoch FROM range({epochs}))" if isinstance(epochs, int) else epochs
    ok = " OR ".join(f"{u(repr('d'), 'src', 'dst', 'epoch', str(a))} >= {loss}" for a in range(attempts))
    return f""", delivered AS MATERIALIZED (SELECT src, dst, level, epoch FROM edges, {every} e WHERE {ok}),
alive AS (SELECT epoch, 0::BIGINT AS node FROM {every} z UNION SELECT d.epoch, d.src FROM alive a JOIN delivered d ON d.epoch = a.epoch AND d.dst = a.node)"""


def roles(scheme: str) -> str:
    """``roles(epoch, node, role, border)``: how what a node contributes is added: E exactly, M as its own synopsis, B exactly up to ``border`` and as one synopsis from there."""
    if scheme != "hybrid":
        return f", roles AS (SELECT epoch, node, '{'E' if scheme == 'tree' else 'M'}' AS role, NULL::BIGINT AS border FROM alive WHERE node <> 0)"
    return """, bd AS (SELECT u.node, u.anc AS border FROM up u JOIN modes m ON m.node = u.anc AND m.mode = 'T' JOIN tree t ON t.node = u.anc JOIN modes p ON p.node = t.parent AND p.mode = 'M'),
roles AS (SELECT a.epoch, a.node, CASE WHEN m.mode = 'M' THEN 'M' WHEN b.border IS NOT NULL THEN 'B' ELSE 'E' END AS role, b.border FROM alive a JOIN modes m ON m.node = a.node LEFT JOIN bd b ON b.node = a.node)"""


def answer(name: str, values: str, value: str, own: list[str]) -> str:
    """``name(epoch, contributing, exact, estimate, held)`` of ``value`` of ``values(epoch, node, ...)``; ``own`` are the synopsis columns of a node of the zone."""
    cols, fused = ", ".join(synopsis.COLUMNS), ", ".join(f"bit_or({c}) AS {c}" for c in synopsis.COLUMNS)
    return f""", {name}_v AS (SELECT r.epoch, r.node, r.role, r.border, ({value})::BIGINT AS v FROM roles r JOIN {values} q ON q.epoch = r.epoch AND q.node = r.node),
{name}_b AS (SELECT epoch, count(*) AS contributing, coalesce(sum(v) FILTER (role = 'E'), 0)::BIGINT AS exact, sum(v)::BIGINT AS held FROM {name}_v GROUP BY epoch),
{name}_p AS (SELECT epoch, border, sum(v)::BIGINT AS w FROM {name}_v WHERE role = 'B' GROUP BY epoch, border),
{name}_s AS (SELECT epoch, {", ".join(synopsis.fm_sum_sql("w", "'cv'", "epoch", "border"))} FROM {name}_p UNION ALL SELECT epoch, {", ".join(own)} FROM {name}_v WHERE role = 'M'),
{name}_f AS (SELECT epoch, {fused} FROM {name}_s GROUP BY epoch),
{name}_e AS (SELECT epoch, CASE WHEN {" AND ".join(f"{c} = 0" for c in synopsis.COLUMNS)} THEN 0 ELSE {synopsis.fm_estimate_sql()} END AS estimate FROM {name}_f),
"{name}" AS (SELECT epoch, contributing, exact, coalesce(estimate, 0) AS estimate, held FROM {name}_b LEFT JOIN {name}_e USING (epoch))"""


READINGS = "(SELECT floor(epoch(ts))::BIGINT // 21600 - 78888 AS epoch, event_id % 54 + 1 AS node, count(*) AS cnt, sum(round(value)::BIGINT)::BIGINT AS total, min(round(value)::BIGINT) AS lo, max(round(value)::BIGINT) AS hi FROM events GROUP BY 1, 2)"
#: The epochs of the event stream.
STREAM = "(SELECT DISTINCT floor(epoch(ts))::BIGINT // 21600 - 78888 AS epoch FROM events)"


#: The tree of order lines, orders, customers, nations and regions: ``profile``, and ``shape(h, d)``, its height and its domination factor, by ``factor`` of the profile.
TRADE = """WITH nat AS (SELECT n_nationkey AS node, n_regionkey AS above FROM nation WHERE n_regionkey IN (SELECT r_regionkey FROM region)),
cus AS (SELECT c_custkey AS node, c_nationkey AS above FROM customer WHERE c_nationkey IN (SELECT node FROM nat)),
ord AS (SELECT o_orderkey AS node, o_custkey AS above FROM orders WHERE o_custkey IN (SELECT node FROM cus)),
lin AS (SELECT l_orderkey AS above FROM lineitem WHERE l_orderkey IN (SELECT node FROM ord)),
oh AS (SELECT node, above, CASE WHEN node IN (SELECT above FROM lin) THEN 2 ELSE 1 END AS height FROM ord),
ch AS (SELECT c.node, c.above, 1 + coalesce(max(b.height), 0) AS height FROM cus c LEFT JOIN oh b ON b.above = c.node GROUP BY c.node, c.above),
nh AS (SELECT c.node, c.above, 1 + coalesce(max(b.height), 0) AS height FROM nat c LEFT JOIN ch b ON b.above = c.node GROUP BY c.node, c.above),
rh AS (SELECT r_regionkey AS node, 1 + coalesce(max(b.height), 0) AS height FROM region LEFT JOIN nh b ON b.above = r_regionkey GROUP BY r_regionkey),
every AS (SELECT 1 AS height FROM lin UNION ALL SELECT height FROM oh UNION ALL SELECT height FROM ch UNION ALL SELECT height FROM nh UNION ALL SELECT height FROM rh UNION ALL SELECT 1 + coalesce(max(height), 0) FROM rh),
profile AS (SELECT height, count(*) AS n, sum(count(*)) OVER (ORDER BY height) / sum(count(*)) OVER () AS share FROM every GROUP BY height),
shape AS (SELECT (SELECT max(height) FROM profile) AS h, (SELECT factor FROM ({factor}))::DOUBLE AS d)
"""
