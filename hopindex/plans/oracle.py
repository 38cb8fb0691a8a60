"""The same results in SQL that DuckDB runs: closures by recursion, labels from their definition."""

from __future__ import annotations

from hopindex.plans.inputs import PARTNERS
from hopindex.sources.workload_graphs import SQL, vertices_sql


def graph(name: str, part: str | None = None) -> str:
    """Common table expressions arc, vert and rk (id, prod, rank); part is a condition on arcs."""
    arcs = f"SELECT src, dst FROM ({SQL[name]})" + (f" WHERE {part}" if part else "")
    full = f"SELECT src, dst FROM ({SQL[name]})"
    return f"""
arc AS ({arcs}), whole AS ({full}),
vert AS ({vertices_sql(name).replace("FROM arc", "FROM whole")}),
deg AS (SELECT id, coalesce(i, 0) AS in_degree, coalesce(o, 0) AS out_degree FROM vert
  LEFT JOIN (SELECT dst AS id, count(*) AS i FROM arc GROUP BY 1) USING (id) LEFT JOIN (SELECT src AS id, count(*) AS o FROM arc GROUP BY 1) USING (id)),
rk AS (SELECT id, (in_degree + 1) * (out_degree + 1) AS prod, row_number() OVER (ORDER BY (in_degree + 1) * (out_degree + 1) DESC, id DESC) AS rank FROM deg)"""


CLOSURE = "clo AS (SELECT id AS a, id AS b FROM vert UNION SELECT clo.a, arc.dst FROM clo JOIN arc ON clo.b = arc.src)"
BEST = "best AS (SELECT x.a, y.b, min(rk.rank) AS best FROM clo x JOIN clo y ON x.b = y.a JOIN rk ON rk.id = x.b GROUP BY 1, 2)"
ENTRIES = """entries AS (SELECT 'I' AS dir, b AS owner, a AS hub FROM best JOIN rk ON rk.id = a WHERE best = rank
  UNION ALL SELECT 'O', a, b FROM best JOIN rk ON rk.id = b WHERE best = rank)"""
LABELS = "labels AS (SELECT id, count(*) FILTER (dir = 'I') AS n_in, count(*) FILTER (dir = 'O') AS n_out FROM vert LEFT JOIN entries ON owner = id GROUP BY 1)"
RANKED = """ra AS (SELECT 'I' AS dir, x.rank AS u, y.rank AS w FROM arc JOIN rk x ON x.id = src JOIN rk y ON y.id = dst
  UNION ALL SELECT 'O', y.rank, x.rank FROM arc JOIN rk x ON x.id = src JOIN rk y ON y.id = dst)"""
LOW = "low AS (SELECT d AS dir, rank AS source, rank AS v FROM rk, (SELECT unnest(['I', 'O']) AS d) UNION SELECT low.dir, low.source, ra.w FROM low JOIN ra ON low.dir = ra.dir AND low.v = ra.u WHERE ra.w > low.source)"


PAIRS = f"""place AS (SELECT id, row_number() OVER (ORDER BY id) - 1 AS p, count(*) OVER () AS n FROM vert),
pair AS (SELECT a.p * {PARTNERS + 1} + k AS qid, a.id AS s, b.id AS t FROM (SELECT *, unnest(range(0, {PARTNERS + 1})) AS k FROM place) a
  JOIN place b ON b.p = CASE WHEN k = {PARTNERS} THEN a.p ELSE (a.p * 7919 + k * 104729 + 1) % a.n END
  UNION ALL SELECT -1 - p, id, -1 FROM place WHERE p % 10 = 0)"""
#: Batches of b = k = 2: each rank's batch begins at the largest 2^(j+1) - 1 that is no larger. Sources are what no label of
#: earlier batches covers; a search goes on unless such a label of its source and one of the vertex share a hub.
BATCHED = """hubs AS (SELECT dir, o.rank AS owner, h.rank AS hub FROM entries JOIN rk o ON o.id = owner JOIN rk h ON h.id = hub),
batch AS (SELECT rank, (1 << CAST(floor(log2(rank + 1)) AS INTEGER)) - 1 AS low FROM rk),
source AS (SELECT rank, low FROM batch WHERE NOT EXISTS (SELECT 1 FROM hubs x JOIN hubs y ON x.hub = y.hub AND x.owner = y.owner WHERE x.dir = 'I' AND y.dir = 'O' AND x.owner = rank AND x.hub < low)),
known AS (SELECT DISTINCT s.dir, s.owner AS source, t.owner AS v FROM hubs s JOIN hubs t ON s.hub = t.hub AND s.dir <> t.dir JOIN batch ON batch.rank = s.owner WHERE s.hub < low),
tried AS (SELECT d AS dir, rank AS source, rank AS v FROM source, (SELECT unnest(['I', 'O']) AS d)
  UNION SELECT t.dir, t.source, ra.w FROM tried t JOIN ra ON t.dir = ra.dir AND t.v = ra.u WHERE ra.w > t.source
  AND NOT EXISTS (SELECT 1 FROM known WHERE known.dir <> t.dir AND known.source = t.source AND known.v = ra.w))"""


def over(name: str, select: str, *more: str, part: str | None = None) -> str:
    return "WITH RECURSIVE " + ", ".join([graph(name, part).strip(), *more]) + "\n" + select


def closure(name: str) -> str:
    return over(name, "SELECT a, b FROM clo", CLOSURE)


def entries(name: str, part: str | None = None) -> str:
    return over(name, "SELECT dir, owner, hub FROM entries", CLOSURE, BEST, ENTRIES, part=part)


def answers(name: str, extra: str = "") -> str:
    return over(name, f"SELECT qid, s, t, EXISTS (SELECT 1 FROM clo WHERE a = s AND b = t) AS reachable{extra} FROM pair", CLOSURE, PAIRS)


def entries_of_one_component(name: str) -> str:
    """Entries where the most important vertex reaches all others and is reached by all: it labels every vertex, and is alone."""
    first = "first AS (SELECT id AS top FROM rk WHERE rank = 1)"
    down = "down AS (SELECT top AS id, top FROM first UNION SELECT arc.dst, down.top FROM down JOIN arc ON arc.src = down.id)"
    up = "up AS (SELECT top AS id, top FROM first UNION SELECT arc.src, up.top FROM up JOIN arc ON arc.dst = up.id)"
    return over(name, "SELECT 'I' AS dir, id AS owner, top AS hub FROM down UNION ALL SELECT 'O', id, top FROM up", first, down, up)
