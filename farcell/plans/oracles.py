"""SQL text of the definitions, without hulls or cells where the definition has none; run by DuckDB for comparison."""

from __future__ import annotations

from farcell.functions.exact import circle_samples

D2 = "(({a}.x - {b}.x) * ({a}.x - {b}.x) + ({a}.y - {b}.y) * ({a}.y - {b}.y))"


def d2(a: str, b: str) -> str:
    return D2.format(a=a, b=b)


def values(sites) -> str:
    return "(VALUES " + ", ".join(f"({i}::BIGINT, {x}::BIGINT, {y}::BIGINT)" for i, x, y in sites) + ")"


def mono(src: str, sites) -> str:
    return f"""WITH p AS ({src}), q(qid, x, y) AS {values(sites)},
m AS (SELECT p.pid, p.x, p.y, max({d2('p', 'r')}) AS most FROM p, p r GROUP BY p.pid, p.x, p.y)
SELECT q.qid, m.pid FROM q, m WHERE {d2('m', 'q')} >= m.most"""


def bi(src: str, group: str, members: str = "true") -> str:
    """All (qid, pid) for the members that satisfy a condition on g."""
    return f"""WITH p AS ({src}), g AS ({group}),
m AS (SELECT p.pid, p.x, p.y, max({d2('p', 'g')}) AS most FROM p, g GROUP BY p.pid, p.x, p.y)
SELECT g.pid AS qid, m.pid FROM g, m WHERE {d2('m', 'g')} >= m.most AND ({members})"""


def owners(src: str, group: str) -> str:
    """(pid, owner, d2), lowest id among ties."""
    return f"""WITH p AS ({src}), g AS ({group}), f AS (
SELECT p.pid, g.pid AS owner, {d2('p', 'g')} AS d2, row_number() OVER (PARTITION BY p.pid ORDER BY {d2('p', 'g')} DESC, g.pid) AS k FROM p, g)
SELECT pid, owner, d2 FROM f WHERE k = 1"""


def hull(src: str, key: str = "0") -> str:
    """Corners (key, pid, x, y): a point is one if the directions to all others leave a gap over half a turn."""
    return f"""(WITH s AS (SELECT {key} AS key, pid, x, y FROM ({src}) t), d AS (SELECT key, x, y, min(pid) AS pid FROM s GROUP BY key, x, y),
e AS (SELECT *, min(x) OVER (PARTITION BY key, y) AS lo, max(x) OVER (PARTITION BY key, y) AS hi FROM d),
c AS (SELECT key, pid, x, y FROM e WHERE x = lo OR x = hi),
t AS (SELECT a.key, a.pid, a.x, a.y, atan2(b.y - a.y, b.x - a.x) AS t FROM c a JOIN c b ON a.key = b.key AND (a.x <> b.x OR a.y <> b.y)),
w AS (SELECT key, pid, x, y, coalesce(lead(t) OVER o, first_value(t) OVER o + 2 * pi()) - t AS gap FROM t WINDOW o AS (PARTITION BY key, pid ORDER BY t))
SELECT key, pid, x, y FROM w GROUP BY key, pid, x, y HAVING max(gap) > pi() + 1e-12
UNION ALL SELECT key, min(pid), min(x), min(y) FROM d GROUP BY key HAVING count(*) = 1)"""


def ring(corners: str) -> str:
    """Edges (pid, x, y, nx, ny) of a corner table, counter-clockwise."""
    return f"""(WITH c AS (SELECT pid, x, y FROM ({corners}) t), m AS (SELECT avg(x) AS mx, avg(y) AS my FROM c), o AS (SELECT c.*, atan2(y - my, x - mx) AS t FROM c, m)
SELECT pid, x, y, coalesce(lead(x) OVER w, first_value(x) OVER w) AS nx, coalesce(lead(y) OVER w, first_value(y) OVER w) AS ny FROM o WINDOW w AS (ORDER BY t))"""


def edge_error(outer: str, inner: str) -> str:
    """Greatest distance from a corner of one hull to another's border, none for corners inside."""
    return f"""WITH a AS (SELECT * FROM {outer} t), e AS (SELECT * FROM {ring(inner)} t),
s AS (SELECT a.pid, a.x, a.y, e.x AS ex, e.y AS ey, e.nx - e.x AS dx, e.ny - e.y AS dy, (e.nx - e.x) * (a.y - e.y) - (e.ny - e.y) * (a.x - e.x) AS turn FROM a, e),
t AS (SELECT *, least(1.0, greatest(0.0, ((x - ex) * dx + (y - ey) * dy) / (dx * dx + dy * dy))) AS t FROM s),
m AS (SELECT pid, CASE WHEN min(turn) < 0 THEN min(sqrt((x - ex - t * dx) ** 2 + (y - ey - t * dy) ** 2)) ELSE 0 END AS d FROM t GROUP BY pid) SELECT round(max(d), 3) AS hausdorff FROM m"""


def kernel(src: str, k: int) -> str:
    """Corners of the nearest points to k circle samples."""
    samples = ", ".join(f"({i}, {x}, {y})" for i, (x, y) in enumerate(circle_samples(k)))
    near = f"""SELECT DISTINCT n.pid, n.x, n.y FROM (SELECT s.i, arg_min({{{{'pid': p.pid, 'x': p.x, 'y': p.y}}}}, ({d2('p', 's')}, p.x, p.y, p.pid)) AS n FROM ({src}) p, (VALUES {samples}) s(i, x, y) GROUP BY s.i)"""
    return hull(near.replace("{{", "{").replace("}}", "}"))


def packed(src: str, page_rows: int = 170) -> str:
    return f"""(WITH p AS ({src}), k AS (SELECT greatest(1, ceil(sqrt(count(*) / {page_rows}.0)))::BIGINT AS slabs, count(*) AS n FROM p),
s AS (SELECT p.*, (row_number() OVER (ORDER BY x, y, pid) - 1) // greatest(1, ceil(k.n / k.slabs))::BIGINT AS slab FROM p, k)
SELECT slab * 100000 + (row_number() OVER (PARTITION BY slab ORDER BY y, x, pid) - 1) // {page_rows} AS page_id, slab, pid, x, y FROM s)"""


def boxes(src: str) -> str:
    return f"(SELECT page_id, slab AS parent_id, min(x) AS xmin, min(y) AS ymin, max(x) AS xmax, max(y) AS ymax, count(*) AS n_points FROM {packed(src)} t GROUP BY page_id, slab)"


def planes(site, corners: str) -> str:
    """(a, b, c) of a site against a corner table."""
    qx, qy = site
    return f"(SELECT 2 * ({qx} - x) AS a, 2 * ({qy} - y) AS b, {qx}::BIGINT * {qx} + {qy}::BIGINT * {qy} - x * x - y * y AS c FROM ({corners}) t WHERE x <> {qx} OR y <> {qy})"

