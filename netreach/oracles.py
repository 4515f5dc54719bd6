"""SQL for DuckDB that the queries over networks are compared with. Independent of the engine: recursive searches over whole
networks, no index."""

from __future__ import annotations

BIG = 1 << 20  #: holders are below it, so dist * BIG + holder orders by distance, then holder

STREET = """
s AS (SELECT count(*) AS n, CAST(floor(sqrt(count(*))) AS BIGINT) AS wide FROM customer),
c AS (SELECT c_custkey AS k, c_acctbal AS bal, c_custkey % wide AS x, c_custkey // wide AS y, wide, n FROM customer, s),
edges AS (
  SELECT p.k AS a, q.k AS b, CAST(100 + floor(abs(p.bal - q.bal)) AS BIGINT) AS w FROM c p JOIN c q ON q.k = p.k + 1 WHERE p.x <> p.wide - 1
  UNION ALL
  SELECT p.k, q.k, CAST(100 + floor(abs(p.bal - q.bal)) AS BIGINT) FROM c p JOIN c q ON q.k = p.k + p.wide WHERE (7 * p.x + 3 * p.y) % 5 < 2),
nodes AS (SELECT k AS node, CAST(x AS DOUBLE) AS x, CAST(y AS DOUBLE) AS y FROM c)"""
SUPPLY = """
nodes AS (SELECT 2 * p_partkey AS node FROM part UNION ALL SELECT 2 * s_suppkey + 1 FROM supplier),
edges AS (SELECT least(2 * l_partkey, 2 * l_suppkey + 1) AS a, greatest(2 * l_partkey, 2 * l_suppkey + 1) AS b, min(CAST(l_quantity AS BIGINT)) AS w FROM lineitem GROUP BY 1, 2)"""
PROXIMITY = """
quantised AS (SELECT vec_id, i, CAST(floor(CAST(embedding[i] AS DOUBLE) * 1000) AS BIGINT) AS q FROM embeddings, range(1, 65) t(i)),
gaps AS (SELECT l.vec_id AS a, r.vec_id AS b, sum((l.q - r.q) * (l.q - r.q)) AS sq FROM quantised l JOIN quantised r ON l.i = r.i AND l.vec_id <> r.vec_id GROUP BY 1, 2),
near AS (SELECT a, b, sq, row_number() OVER (PARTITION BY a ORDER BY sq, b) AS k FROM gaps),
edges AS (SELECT least(a, b) AS a, greatest(a, b) AS b, min(CAST(1 + floor(sqrt(sq)) AS BIGINT)) AS w FROM near WHERE k <= 3 GROUP BY 1, 2)"""
ARCS = "arcs AS (SELECT a AS u, b AS v, w FROM edges UNION ALL SELECT b, a, w FROM edges)"
TAGS = """
tags AS (
  SELECT c_mktsegment AS keyword, c_custkey AS node FROM customer
  UNION ALL SELECT n_name, c_custkey FROM customer JOIN nation ON c_nationkey = n_nationkey
  UNION ALL SELECT r_name, c_custkey FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"""
DENSE_TAGS = "tags AS (SELECT DISTINCT o_orderpriority AS keyword, o_custkey AS node FROM orders UNION SELECT 'status_' || o_orderstatus, o_custkey FROM orders)"
DOC_TAGS = r"tags AS (SELECT DISTINCT keyword, doc_id AS node FROM (SELECT doc_id, unnest(regexp_split_to_array(lower(text), '[^a-z]+')) AS keyword FROM documents) WHERE keyword <> '' AND doc_id IN (SELECT c_custkey FROM customer))"
SUPPLY_TAGS = """
tags AS (
  SELECT p_type AS keyword, 2 * p_partkey AS node FROM part UNION SELECT p_brand, 2 * p_partkey FROM part
  UNION SELECT unnest(string_split(p_name, ' ')), 2 * p_partkey FROM part
  UNION SELECT n_name, 2 * s_suppkey + 1 FROM supplier JOIN nation ON s_nationkey = n_nationkey)"""
PROXIMITY_TAGS = "tags AS (SELECT 'label_' || label AS keyword, vec_id AS node FROM embeddings)"


def vocab(keywords: int = 40, holders: int = 100) -> str:
    return f"""
tags AS (SELECT 'v' || j AS keyword, node FROM (
  SELECT j, node, row_number() OVER (PARTITION BY j ORDER BY md5(j || ':' || node), node) AS k FROM nodes, range(0, {keywords}) t(j)) WHERE k <= {holders})"""


def pmap(px: int, py: int) -> str:
    return f"pmap AS (SELECT k AS node, CAST(floor(x * {px} / wide) * {py} + least({py} - 1, floor(y * {py} / ceil(n / wide))) AS INTEGER) AS part FROM c)"


CROSS = "crossing AS (SELECT a, b, w, p.part AS pa, q.part AS pb FROM edges JOIN pmap p ON p.node = a JOIN pmap q ON q.node = b WHERE p.part <> q.part)"
PORTALS = "portals AS (SELECT pa AS part, a AS node FROM crossing UNION SELECT pb, b FROM crossing)"


def reach(words: list[str], r: int | str, name: str = "reach") -> str:
    """name(keyword, node, c): c // BIG is the least distance, c % BIG the least holder at it."""
    some = ", ".join(f"'{w}'" for w in sorted(set(words)))
    return f"""
{name}(keyword, node, c) USING KEY (keyword, node) AS (
  SELECT DISTINCT keyword, node, CAST(node AS BIGINT) AS c FROM tags WHERE keyword IN ({some})
  UNION
  SELECT r.keyword, a.v, min(r.c + a.w * {BIG}) FROM {name} r JOIN arcs a ON a.u = r.node LEFT JOIN recurring.{name} o ON o.keyword = r.keyword AND o.node = a.v
  WHERE (r.c + a.w * {BIG}) // {BIG} <= {r} AND (o.c IS NULL OR r.c + a.w * {BIG} < o.c) GROUP BY 1, 2)"""


def distances(sources: str, limit: int) -> str:
    """pd(portal, node, d) from SELECT node ... of sources."""
    return f"""
pd(portal, node, d) USING KEY (portal, node) AS (
  SELECT DISTINCT node AS portal, node, CAST(0 AS BIGINT) AS d FROM ({sources})
  UNION
  SELECT r.portal, a.v, min(r.d + a.w) FROM pd r JOIN arcs a ON a.u = r.node LEFT JOIN recurring.pd o ON o.portal = r.portal AND o.node = a.v
  WHERE r.d + a.w <= {limit} AND (o.d IS NULL OR r.d + a.w < o.d) GROUP BY 1, 2)"""


def avoiding(limit: int) -> str:
    """clean(portal, node, d): least distances along paths that meet no node of the portal's part but the portal itself, before
    the last node."""
    return f"""
clean(portal, node, d) USING KEY (portal, node) AS (
  SELECT DISTINCT node AS portal, node, CAST(0 AS BIGINT) AS d FROM portals
  UNION
  SELECT r.portal, a.v, min(r.d + a.w) FROM clean r JOIN arcs a ON a.u = r.node JOIN pmap h ON h.node = r.node JOIN pmap o ON o.node = r.portal LEFT JOIN recurring.clean old ON old.portal = r.portal AND old.node = a.v
  WHERE (r.node = r.portal OR h.part <> o.part) AND r.d + a.w <= {limit} AND (old.d IS NULL OR r.d + a.w < old.d) GROUP BY 1, 2)"""


ENTRIES = """
own AS (SELECT p.part, pd.portal, pd.node, pd.d, m.part AS home FROM pd JOIN portals p ON p.node = pd.portal JOIN pmap m ON m.node = pd.node),
outside AS (SELECT part, portal, node, d FROM own WHERE home <> part),
within AS (SELECT part, portal, node, d FROM own WHERE home = part AND node <> portal),
entries AS (
  SELECT part, node, portal, d AS dist FROM outside e WHERE NOT EXISTS (
    SELECT 1 FROM outside f JOIN within g ON g.part = f.part AND g.portal = f.portal WHERE f.part = e.part AND f.node = e.node AND f.portal <> e.portal AND g.node = e.portal AND f.d + g.d = e.d)
  UNION ALL SELECT part, node, node, 0 FROM portals),
shortcuts AS (
  SELECT e.part, e.portal AS u, e.node AS v, e.d AS dist FROM within e JOIN portals p ON p.part = e.part AND p.node = e.node WHERE e.portal < e.node AND NOT EXISTS (
    SELECT 1 FROM within f JOIN within g ON g.part = f.part AND g.node = f.node WHERE f.part = e.part AND f.portal = e.portal AND g.portal = e.node AND f.d + g.d = e.d))"""


def sql(*ctes: str, then: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(c.strip() for c in ctes) + "\n" + then


def gkrq(words: list[str], r: int, net: str = STREET, tags: str = TAGS) -> str:
    k = len(set(words))
    return sql(net, ARCS, tags, reach(words, r), then=f"SELECT node, keyword, c // {BIG} AS dist, c % {BIG} AS holder FROM reach WHERE node IN (SELECT node FROM reach GROUP BY node HAVING count(*) = {k})")


def costs(words: list[str], r: int) -> list[str]:
    k = len(set(words))
    found = f"found AS (SELECT node, keyword, c // {BIG} AS dist, c % {BIG} AS holder FROM reach WHERE node IN (SELECT node FROM reach GROUP BY node HAVING count(*) = {k}))"
    return [STREET, ARCS, TAGS, reach(words, r), found, "costs AS (SELECT node, max(dist) AS max_cost, sum(dist) AS sum_cost, count(*) * sum(dist * dist) - sum(dist) * sum(dist) AS spread_key FROM found GROUP BY node)"]
