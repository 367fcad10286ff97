"""DuckDB SQL for the queries, written apart from the Spark forms: pairs of each fixture, a keyed recursion for the tree, and sums over it."""

from __future__ import annotations

MD5 = "('0x' || substr(md5('42:' || e || ':' || k), 1, 8))::BIGINT"


def _rmat(scale: int) -> str:
    t1, t2, t3 = 2448131359, 3264175145, 4080218931
    mix = lambda c: f"(({c}) * 1664525 + 1013904223) % {1 << scale}"
    return f"""
SELECT e AS edge_id, {mix(f"sum(CASE WHEN u >= {t2} THEN 1 ELSE 0 END * (1 << ({scale} - k)::INT))::BIGINT")}::BIGINT AS a,
       {mix(f"sum(CASE WHEN (u >= {t1} AND u < {t2}) OR u >= {t3} THEN 1 ELSE 0 END * (1 << ({scale} - k)::INT))::BIGINT")}::BIGINT AS b
FROM (SELECT e, k, {MD5} AS u FROM range({16 << scale}) r(e), range(1, {scale + 1}) s(k)) GROUP BY e"""


PAIRS = {
    "order_part": "SELECT l_orderkey * 8 + 1 AS a, l_partkey * 8 + 2 AS b FROM lineitem",
    "cust_part": "SELECT o_custkey * 8 AS a, l_partkey * 8 + 2 AS b FROM orders JOIN lineitem ON o_orderkey = l_orderkey",
    "cust_supp": "SELECT o_custkey * 8 AS a, l_suppkey * 8 + 3 AS b FROM orders JOIN lineitem ON o_orderkey = l_orderkey",
    "part_supp": "SELECT l_partkey * 8 + 2 AS a, l_suppkey * 8 + 3 AS b FROM lineitem",
    "part_part": "SELECT DISTINCT x.l_partkey * 8 + 2 AS a, y.l_partkey * 8 + 2 AS b FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_partkey < y.l_partkey",
    "entity": """SELECT n_regionkey::BIGINT * 8 + 7 AS a, n_nationkey::BIGINT * 8 + 4 AS b FROM nation UNION ALL SELECT c_nationkey::BIGINT * 8 + 4, c_custkey * 8 FROM customer
 UNION ALL SELECT o_custkey * 8, o_orderkey * 8 + 1 FROM orders UNION ALL SELECT l_orderkey * 8 + 1, l_partkey * 8 + 2 FROM lineitem
 UNION ALL SELECT l_partkey * 8 + 2, l_suppkey * 8 + 3 FROM lineitem UNION ALL SELECT s_suppkey * 8 + 3, s_nationkey::BIGINT * 8 + 4 FROM supplier""",
    "user_k": "SELECT user_id * 8 + 5 AS a, json_extract_string(props, '$.k')::BIGINT * 8 + 6 AS b FROM events",
    "order_chain": "SELECT a, b FROM (SELECT o_orderkey * 8 + 1 AS a, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) * 8 + 1 AS b FROM orders) WHERE b IS NOT NULL",
    "page_link": "SELECT page_id * 2 AS a, (dense_rank() OVER (ORDER BY target) - 1) * 2 + 1 AS b FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS target FROM pages)",
    "turns": "SELECT a, b FROM (SELECT conv_id * 64 + turn AS a, conv_id * 64 + lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS b FROM conversations) WHERE b IS NOT NULL",
    "user_succ": "SELECT a, b FROM (SELECT user_id * 8 + 5 AS a, lead(user_id) OVER (ORDER BY ts, event_id) * 8 + 5 AS b FROM events) WHERE b IS NOT NULL",
    "knn8": "SELECT a, b FROM (SELECT x.vec_id AS a, y.vec_id AS b, row_number() OVER (PARTITION BY x.vec_id ORDER BY round(list_cosine_similarity(x.embedding::DOUBLE[], y.embedding::DOUBLE[]), 6) DESC, y.vec_id) AS k FROM embeddings x JOIN embeddings y ON x.vec_id <> y.vec_id) WHERE k <= 8",
    "doc_near": r"""SELECT DISTINCT x AS a, y AS b FROM (SELECT unnest(d) AS x, d FROM (
  SELECT list(DISTINCT doc_id) AS d FROM (SELECT doc_id, unnest(list_transform(range(1, len(w) - 6), lambda i: array_to_string(w[i:i + 7], ' '))) AS run FROM (
    SELECT doc_id, regexp_extract_all(lower(text), '[^\x20\x09-\x0D]+') AS w FROM documents) WHERE len(w) >= 8) GROUP BY run) WHERE len(d) BETWEEN 2 AND 20), unnest(d) AS u(y) WHERE x < y""",
    "rmat": _rmat(10),
    "rmat_s8": _rmat(8),
    "rmat_s9": _rmat(9),
    "rmat_s10": _rmat(10),
}


def tree_of(name: str, root: str, start: str = "edges", cap: str = "") -> str:
    """A breadth-first tree by a keyed recursion: new vertices only, smallest parent first."""
    return f"""{name}(vertex, level, parent) USING KEY (vertex) AS (
  SELECT r, 0, r FROM (SELECT {root} AS r)
  UNION
  SELECT e.dst, t.level + 1, min(e.src) FROM {name} t JOIN {start} e ON e.src = t.vertex
  WHERE NOT EXISTS (SELECT 1 FROM recurring.{name} x WHERE x.vertex = e.dst) {cap} GROUP BY e.dst, t.level)"""


def ctes(fixture: str, m: int = 8, lb: int = 16, cap: str = "") -> str:
    """Everything a measure may want; DuckDB only runs what is used."""
    return f"""WITH RECURSIVE raw AS ({PAIRS[fixture]}),
edges AS MATERIALIZED (SELECT DISTINCT src, dst FROM (SELECT a AS src, b AS dst FROM raw WHERE a <> b UNION ALL SELECT b, a FROM raw WHERE a <> b)),
{tree_of("tree", "(SELECT min(src) FROM edges)", cap=cap)},
deg AS (SELECT src, count(*) AS degree FROM edges GROUP BY src),
node AS (SELECT d.src AS vertex, t.level, d.degree FROM deg d LEFT JOIN tree t ON t.vertex = d.src),
adj AS (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY dst) AS pos FROM edges),
facts AS (
  SELECT n.vertex, n.level, n.degree, p.pos FROM node n LEFT JOIN (
    SELECT a.src, min(a.pos) AS pos FROM adj a JOIN node u ON u.vertex = a.src JOIN node v ON v.vertex = a.dst WHERE v.level = u.level - 1 GROUP BY a.src) p ON p.src = n.vertex),
tot AS (SELECT count(*) AS n, sum(degree) AS e FROM deg),
per AS (SELECT level, count(*) AS fv, sum(degree) AS fe, sum(coalesce(pos, 0)) AS ps FROM facts WHERE level IS NOT NULL GROUP BY level),
prof AS (
  SELECT *, coalesce(lead(ps) OVER w, 0) + ue - coalesce(lead(fe) OVER w, 0) AS probes, CASE WHEN fe > uv THEN 'up' ELSE 'down' END AS direction
  FROM (SELECT per.*, n - sum(fv) OVER (ORDER BY level) AS uv, e - sum(fe) OVER (ORDER BY level) AS ue FROM per, tot) WINDOW w AS (ORDER BY level)),
bits AS (SELECT greatest(1, ceil(log2(greatest(2, ceil((max(src) + 1) / {m})))))::INT AS b FROM edges),
fwd AS (SELECT t.level, e.src >> b AS f, e.dst >> b AS t, e.src, e.dst FROM edges e JOIN tree t ON t.vertex = e.src, bits),
ask AS (
  SELECT p.level, a.src >> b AS f, a.dst >> b AS t, a.src, a.dst, coalesce(x.level = p.level + 1, false) AND a.pos = x.pos AS answered
  FROM adj a JOIN facts x ON x.vertex = a.src JOIN prof p ON p.direction = 'up' AND (x.level IS NULL OR x.level > p.level), bits
  WHERE a.pos <= CASE WHEN x.level = p.level + 1 THEN x.pos ELSE x.degree END),
heavy AS (SELECT src AS vertex, degree, (row_number() OVER (ORDER BY degree DESC, src) - 1)::INT AS heavy_index FROM deg ORDER BY degree DESC, src LIMIT {lb}),
tag AS (SELECT e.src, e.dst, x.heavy_index AS hs, y.heavy_index AS hd FROM edges e LEFT JOIN heavy x ON x.vertex = e.src LEFT JOIN heavy y ON y.vertex = e.dst)
"""


def wire(source: str = "fwd", d: str = "dst", s: str = "src", packet: int = 512, raw: bool = False, order: str = "d, s") -> str:
    """CTEs sized, filled and pk: entry sizes, packets and their bytes, over the channel (level, f, t)."""
    room = packet - 16
    size = "6" if raw else "CASE WHEN before IS NULL OR d - before BETWEEN 0 AND 127 THEN 4 ELSE 8 END"
    return f""",
local AS (SELECT level, f, t, {d} & ((1 << b) - 1) AS d, {s} & ((1 << b) - 1) AS s FROM {source}, bits WHERE f <> t),
sized AS (SELECT *, {size} AS size FROM (SELECT *, lag(d) OVER (PARTITION BY level, f, t ORDER BY {order}) AS before FROM local)),
filled AS (SELECT *, coalesce(sum(size) OVER (PARTITION BY level, f, t ORDER BY {order} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) // {room} AS no FROM sized),
pk AS (
  SELECT level, f, t, no, count(*) AS entries, sum(CASE WHEN i = 1 AND {"false" if raw else "true"} THEN 4 ELSE size END) + 8 AS bytes
  FROM (SELECT *, row_number() OVER (PARTITION BY level, f, t, no ORDER BY {order}) AS i FROM filled) GROUP BY level, f, t, no)
"""


TREE = "SELECT vertex, level, parent FROM tree"
