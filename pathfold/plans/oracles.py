"""SQL for DuckDB that gives the same rows as the registered queries, written apart from the engine's plans."""

from __future__ import annotations

from pathfold.functions.algebra import WIDEST_UNIT

SHIP = """ship AS (
  SELECT s_nationkey AS src, c_nationkey AS dst, o_orderdate::DATE AS dep, l_shipdate::DATE AS arr, round(l_extendedprice * 100)::BIGINT AS cents,
         l_quantity AS quantity, l_discount + 0.0 AS discount
  FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey)"""
LANE = f"{SHIP}, e AS (SELECT src, dst, min(cents) AS label FROM ship WHERE quantity >= 49 AND discount <= 0.01 GROUP BY ALL)"
LANE30 = f"""{SHIP}, f AS (SELECT * FROM ship WHERE year(dep) = 1997 AND arr - dep BETWEEN 1 AND 30),
  g AS (SELECT src, dst, min(cents) AS cost, max(quantity)::BIGINT AS cap, max((128 - round(discount * 100)) / 128) AS rel FROM f GROUP BY ALL)"""


def lane30(label: str) -> str:
    return f"{LANE30}, e AS (SELECT src, dst, {label} AS label FROM g)"


def flights(days: int) -> str:
    return f"{SHIP}, e AS (SELECT DISTINCT src, dst, dep, arr FROM ship WHERE year(dep) = 1997 AND arr - dep BETWEEN 1 AND {days})"


BOM = """e AS (
  SELECT src, dst, sum(label)::BIGINT AS label FROM (
    SELECT p_partkey // 4 AS src, p_partkey AS dst, 1 + p_size % 5 AS label FROM part WHERE p_partkey >= 4
    UNION ALL SELECT p_partkey // 6, p_partkey, 1 + p_size % 3 FROM part WHERE p_partkey >= 6) GROUP BY src, dst)"""
PERT = """o AS (
  SELECT o_custkey, o_orderkey AS src, round(o_totalprice * 100)::BIGINT AS label, lead(o_orderkey, 1) OVER w AS n1, lead(o_orderkey, 2) OVER w AS n2
  FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)),
e AS (SELECT src, n1 AS dst, label FROM o WHERE n1 IS NOT NULL UNION ALL SELECT src, n2, label FROM o WHERE n2 IS NOT NULL)"""
HANDOFF = """h AS (SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst FROM events),
e AS (SELECT src, dst, true AS label, count(*) AS n FROM h WHERE dst IS NOT NULL GROUP BY src, dst HAVING count(*) >= 3)"""
STEPS = """h AS (SELECT event_type AS src, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM events),
e AS (SELECT src, dst, count(*) / total AS label, count(*) AS n FROM h JOIN (SELECT src, count(*) AS total FROM h GROUP BY src) USING (src) WHERE dst IS NOT NULL GROUP BY src, dst, total)"""
TURN = """c AS (SELECT conv_id, turn, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS next, len(text) AS label FROM conversations),
e AS (SELECT conv_id, turn AS src, next AS dst, label FROM c WHERE next IS NOT NULL)"""
KNN = """u AS (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings),
n AS (SELECT vec_id, v, sqrt(list_inner_product(v, v)) AS m FROM u),
e AS (SELECT a.vec_id AS src, b.vec_id AS dst, floor(list_inner_product(a.v, b.v) / (a.m * b.m) * 1000)::BIGINT AS label
      FROM n a JOIN n b ON a.vec_id <> b.vec_id WHERE list_inner_product(a.v, b.v) / (a.m * b.m) >= 0.35)"""
GEO = """e AS (SELECT 'r:' || n_regionkey AS src, 'n:' || n_nationkey AS dst, 1::BIGINT AS label FROM nation
  UNION ALL SELECT 'n:' || c_nationkey, 'c:' || c_custkey, 1 FROM customer)"""
UNITS = "SELECT v AS src, v AS dst, {unit} AS label, 0 AS hops FROM (SELECT src AS v FROM e UNION SELECT dst FROM e)"


def layered(edges: str, fold: str, chain: str, hops: int, unit: str | None, final: str = "SELECT src, dst, {fold} AS label FROM w GROUP BY src, dst") -> str:
    """All walks by length, folded per pair and length inside the recursion and over lengths outside."""
    ids = f"UNION ALL {UNITS.format(unit=unit)}" if unit is not None else ""
    return f"""WITH RECURSIVE {edges}, r AS (
      SELECT src, dst, label, 1 AS hops FROM e
      UNION ALL
      SELECT src, dst, {fold} AS label, hops FROM (
        SELECT r.src, e.dst, {chain} AS label, r.hops + 1 AS hops FROM r JOIN e ON r.dst = e.src WHERE r.hops < {hops}) GROUP BY src, dst, hops),
    w AS (SELECT src, dst, label, hops FROM r {ids})
    {final.format(fold=fold)}"""


ADD, MULTIPLY, NARROW, SUM = "r.label + e.label", "r.label * e.label", "least(r.label, e.label)", "sum(label)::BIGINT"
SHORTEST = layered(LANE, "min(label)", ADD, 25, "0")
WIDEST = layered(lane30("cap"), "max(label)", NARROW, 25, str(WIDEST_UNIT))
ROUNDED = "SELECT src, dst, round({fold}, 9) AS label FROM w GROUP BY src, dst"
RELIABLE = layered(lane30("rel"), "max(label)", MULTIPLY, 25, "1.0::DOUBLE", ROUNDED)
LIKELY = layered(STEPS, "max(label)", MULTIPLY, 6, "1.0::DOUBLE", ROUNDED)
BOM_COUNTS = layered(BOM, SUM, MULTIPLY, 20, "1::BIGINT")
CRITICAL = layered(PERT, "max(label)", ADD, 60, "0")
VISITS = layered(STEPS, "sum(label)", MULTIPLY, 1500, "1.0::DOUBLE", "SELECT src, dst, round({fold}, 4) AS label FROM w GROUP BY src, dst")
SIMILARITY = layered(KNN, "max(label)", NARROW, 60, None)
PAIRS = "r AS (SELECT src AS a, dst AS b FROM e UNION SELECT r.a, e.dst FROM r JOIN e ON r.b = e.src)"
REACH_PLUS = f"WITH RECURSIVE {HANDOFF}, {PAIRS} SELECT a AS src, b AS dst FROM r"
REACH = f"WITH RECURSIVE {HANDOFF}, {PAIRS} SELECT a AS src, b AS dst FROM r UNION SELECT v, v FROM (SELECT src AS v FROM e UNION SELECT dst FROM e)"
TURNS = f"""WITH RECURSIVE {TURN}, r AS (
  SELECT conv_id, src, dst, label FROM e UNION ALL SELECT r.conv_id, r.src, e.dst, r.label + e.label FROM r JOIN e ON r.conv_id = e.conv_id AND r.dst = e.src)
SELECT conv_id, src, dst, label FROM r UNION ALL SELECT DISTINCT conv_id, v, v, 0 FROM (SELECT conv_id, src AS v FROM e UNION SELECT conv_id, dst FROM e)"""


def connecting(days: int, wait: str) -> str:
    return f"""WITH RECURSIVE {flights(days)}, r AS (SELECT * FROM e UNION SELECT r.src, e.dst, r.dep, e.arr FROM r JOIN e ON r.dst = e.src AND {wait})
    SELECT src, dst, dep::VARCHAR AS dep, arr::VARCHAR AS arr FROM r"""


SIMPLE3 = f"""WITH RECURSIVE {lane30('cost')}, r AS (
  SELECT src, dst, [src, dst] AS path, 1 AS hops FROM e
  UNION ALL SELECT r.src, e.dst, list_append(r.path, e.dst), r.hops + 1 FROM r JOIN e ON r.dst = e.src
  WHERE r.hops < 3 AND r.src <> r.dst AND (NOT list_contains(r.path, e.dst) OR e.dst = r.src))
SELECT DISTINCT src, dst, array_to_string(path, '>') AS path FROM r"""
MULTI = f"""WITH RECURSIVE {LANE30}, r AS (
  SELECT src, dst, cost, cap, rel, 1 AS hops FROM g
  UNION ALL
  SELECT src, dst, min(cost), max(cap), max(rel), hops FROM (
    SELECT r.src, g.dst, r.cost + g.cost AS cost, least(r.cap, g.cap) AS cap, r.rel * g.rel AS rel, r.hops + 1 AS hops FROM r JOIN g ON r.dst = g.src WHERE r.hops < 25) GROUP BY src, dst, hops),
w AS (SELECT src, dst, cost, cap, rel FROM r UNION ALL SELECT v, v, 0, {WIDEST_UNIT}, 1.0 FROM (SELECT src AS v FROM g UNION SELECT dst FROM g))
SELECT src, dst, min(cost) AS cost, max(cap) AS cap, round(max(rel), 9) AS rel FROM w GROUP BY src, dst"""


#: Products of shortest paths with unit labels, n the edges of a chain or the vertices of a clique. Elimination on a chain chains the
#: vertices up to each pivot with those from it on, in full rows; best-first settles every pair once; growing by lengths folds each walk
#: of a length once, anew in each round where nothing is kept, and squaring joins what is known with the step and the step with itself.
COSTS = """
WITH c AS (SELECT unnest([4, 8, 16, 32])::BIGINT AS n), q AS (SELECT unnest([4, 8, 16])::BIGINT AS n), h AS (SELECT unnest(range(0, 64))::BIGINT AS h),
s AS (SELECT unnest(range(0, 6))::BIGINT AS i),
k AS (SELECT n, i, (SELECT sum(greatest(0, n + 1 - h - (1::BIGINT << i::INTEGER))) FROM h WHERE h < (1::BIGINT << i::INTEGER)) AS joined, greatest(0, n + 1 - (2::BIGINT << i::INTEGER)) AS squared FROM c, s)
SELECT 'chain' || n AS graph, m AS method, (n + 1) * (n + 1) * n // 2 AS products, 1::BIGINT AS rounds FROM c, (SELECT unnest(['pivot', 'two_pass']) AS m)
UNION ALL SELECT 'clique' || n, m, n * n * n - n, 1 FROM q, (SELECT unnest(['pivot', 'two_pass']) AS m)
UNION ALL SELECT 'chain' || n, 'settle', (n + 1) * (n + 2) // 2, 1 FROM c
UNION ALL SELECT 'clique' || n, 'settle', n * n, 1 FROM q
UNION ALL SELECT 'chain' || n, 'frontier', n * (n + 1) // 2, n + 1 FROM c WHERE n <= 16
UNION ALL SELECT 'chain' || n, 'naive', (SELECT sum(greatest(0, c.n - h.h) * (c.n + 1 - h.h))::BIGINT FROM h WHERE h.h <= c.n), n + 1 FROM c WHERE n <= 8
UNION ALL SELECT 'chain' || n, 'doubling', sum(joined + squared)::BIGINT, log2(n)::BIGINT + 1 FROM k GROUP BY n"""
PLANS = """SELECT * FROM (VALUES
  ('lane', 'shortest', 'settle', 'maximizing: best first where a task holds a component, else squaring'),
  ('bom', 'parts_count', 'doubling', 'no cycle adds: grow by squaring'),
  ('orders', 'critical', 'two_pass_tuples', 'components: each eliminated in a task'),
  ('steps', 'visits', 'pivot', 'cycles add: eliminate'),
  ('flight', 'stopover_connections', 'semi_naive', 'sets: grow by new elements only')) t(graph, algebra, method, reason)"""


def of(sql: str, select: str) -> str:
    """A selection over another oracle."""
    return f"SELECT {select.replace('FROM it', f'FROM ({sql}) it')}"


def year_lane(year: int) -> str:
    return f"SELECT src, dst, min(cents) AS cost FROM ship WHERE year(dep) = {year} AND arr - dep BETWEEN 1 AND 30 GROUP BY src, dst"
