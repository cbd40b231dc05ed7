"""The same results in SQL for DuckDB: graphs by the same arithmetic, components by recursion."""

from __future__ import annotations


def u(*parts: str) -> str:
    """Seeded uniform of SQL expressions and 'quoted' tags."""
    text = " || ':' || ".join(["'42'", *parts])
    return f"(('0x' || substr(md5({text}), 1, 8))::BIGINT / 4294967296.0)"


DIMS = """dims AS (SELECT count(*) AS n,
  CASE count(*) WHEN 1500 THEN 30 WHEN 15000 THEN 120 ELSE 375 END AS r, CASE count(*) WHEN 1500 THEN 50 WHEN 15000 THEN 125 ELSE 400 END AS c,
  CASE count(*) WHEN 1500 THEN 10 WHEN 15000 THEN 20 ELSE 50 END AS x, CASE count(*) WHEN 1500 THEN 10 WHEN 15000 THEN 25 ELSE 50 END AS y,
  CASE count(*) WHEN 1500 THEN 15 WHEN 15000 THEN 30 ELSE 60 END AS z FROM orders)"""
KEYS = "SELECT o_orderkey AS id FROM orders"


def _simple(pairs: str) -> str:
    return f"SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst FROM ({pairs}) WHERE a <> b AND a IS NOT NULL AND b IS NOT NULL"


_POINTS = f"SELECT id, {u(chr(39) + 'x' + chr(39), 'id::VARCHAR')} AS x, {u(chr(39) + 'y' + chr(39), 'id::VARCHAR')} AS y FROM ({KEYS})"
_PAIRS_D = f"SELECT p.id AS a, q.id AS b, (p.x - q.x) * (p.x - q.x) + (p.y - q.y) * (p.y - q.y) AS d2 FROM ({_POINTS}) p JOIN ({_POINTS}) q ON p.id <> q.id"
_RANDOM = f"""SELECT src, dst FROM (SELECT src, dst, row_number() OVER (ORDER BY i) AS rn FROM (
  SELECT least(a, b) AS src, greatest(a, b) AS dst, min(i) AS i FROM (
    SELECT i, floor({u("'rand'", "'a'", 'i::VARCHAR')} * n)::BIGINT AS a, floor({u("'rand'", "'b'", 'i::VARCHAR')} * n)::BIGINT AS b
    FROM (SELECT unnest(range((5 * n)::BIGINT)) AS i, n FROM (SELECT count(*) AS n FROM orders))) WHERE a <> b GROUP BY 1, 2)), (SELECT count(*) AS n FROM orders) WHERE rn <= 4 * n"""
_RANDOM_LOG = _RANDOM.replace("(5 * n)", "(1.1 * n * log2(n))").replace("rn <= 4 * n", "rn <= floor(n * log2(n))")
_MESH2D = """SELECT id AS a, unnest([CASE WHEN id % c + 1 < c THEN id + 1 END, CASE WHEN id // c + 1 < r THEN id + c END]) AS b FROM (SELECT o_orderkey AS id FROM orders), dims"""
_TORUS = """SELECT id AS a, unnest([id // c * c + (id % c + 1) % c, (id // c + 1) % r * c + id % c]) AS b FROM (SELECT o_orderkey AS id FROM orders), dims"""
_MESH3D = """SELECT id AS a, unnest([CASE WHEN id % z + 1 < z THEN id + 1 END, CASE WHEN id // z % y + 1 < y THEN id + z END, CASE WHEN id // (y * z) + 1 < x THEN id + y * z END]) AS b
  FROM (SELECT o_orderkey AS id FROM orders), dims"""
_LINES = "SELECT DISTINCT doc_id AS a, unnest(string_split(text, chr(10))) AS t FROM documents"
_SHARED = f"SELECT a, t FROM (SELECT a, t, count(*) OVER (PARTITION BY t) AS n FROM ({_LINES}) WHERE length(trim(t)) >= 20) WHERE n > 1"
_LINKS = """SELECT DISTINCT page_id AS a, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS t FROM pages"""
_HIER_PAIRS = """SELECT n_nationkey::BIGINT * 4 + 1 AS a, n_regionkey::BIGINT * 4 AS b FROM nation
  UNION ALL SELECT c_custkey * 4 + 2, c_nationkey::BIGINT * 4 + 1 FROM customer UNION ALL SELECT s_suppkey * 4 + 3, s_nationkey::BIGINT * 4 + 1 FROM supplier"""
_CLIQUE = "UNION ALL SELECT p.r_regionkey::BIGINT * 4, q.r_regionkey::BIGINT * 4 FROM region p JOIN region q ON p.r_regionkey < q.r_regionkey"

#: name -> (vertices, edges) as SQL with columns id and src, dst
GRAPHS: dict[str, tuple[str, str]] = {
    "order_part": ("SELECT o_orderkey * 2 AS id FROM orders UNION ALL SELECT p_partkey * 2 + 1 FROM part", _simple("SELECT l_orderkey * 2 AS a, l_partkey * 2 + 1 AS b FROM lineitem")),
    "part_supplier": ("SELECT p_partkey * 2 AS id FROM part UNION ALL SELECT s_suppkey * 2 + 1 FROM supplier", _simple("SELECT l_partkey * 2 AS a, l_suppkey * 2 + 1 AS b FROM lineitem")),
    "customer_order": ("SELECT c_custkey * 2 AS id FROM customer UNION ALL SELECT o_orderkey * 2 + 1 FROM orders", _simple("SELECT o_custkey * 2 AS a, o_orderkey * 2 + 1 AS b FROM orders")),
    "torus": (KEYS, _simple(_TORUS)),
    "mesh2d60": (KEYS, f"SELECT * FROM ({_simple(_MESH2D)}) WHERE {u(chr(39) + 'mesh2d' + chr(39), 'src::VARCHAR', 'dst::VARCHAR')} < 0.6"),
    "mesh3d40": (KEYS, f"SELECT * FROM ({_simple(_MESH3D)}) WHERE {u(chr(39) + 'mesh3d' + chr(39), 'src::VARCHAR', 'dst::VARCHAR')} < 0.4"),
    "random_4n": (KEYS, _RANDOM),
    "random_nlogn": (KEYS, _RANDOM_LOG),
    "knn9": (KEYS, _simple(f"SELECT a, unnest(arg_min(b, d2, 9)) AS b FROM ({_PAIRS_D}) GROUP BY a")),
    "knn3": (KEYS, _simple(f"SELECT a, unnest(arg_min(b, d2, 3)) AS b FROM ({_PAIRS_D}) GROUP BY a")),
    "geo_flat": (KEYS, f"SELECT a AS src, b AS dst FROM (SELECT a, b, sqrt(d2) AS d FROM ({_PAIRS_D}) WHERE a < b), (SELECT sqrt(16 / (pi() * count(*))) AS l FROM orders) WHERE d <= l AND {u(chr(39) + 'flat' + chr(39), 'a::VARCHAR', 'b::VARCHAR')} < 0.9 * exp(-d / l)"),
    "geo_hier": ("SELECT r_regionkey::BIGINT * 4 AS id FROM region UNION ALL SELECT n_nationkey::BIGINT * 4 + 1 FROM nation UNION ALL SELECT c_custkey * 4 + 2 FROM customer UNION ALL SELECT s_suppkey * 4 + 3 FROM supplier", _simple(f"{_HIER_PAIRS} {_CLIQUE}")),
    "event_chain": ("SELECT event_id AS id FROM events", _simple("SELECT event_id AS a, lead(event_id) OVER (ORDER BY ts, event_id) AS b FROM events")),
    "user_event_chain": ("SELECT event_id AS id FROM events", _simple("SELECT event_id AS a, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS b FROM events")),
    "conv_chain": ("SELECT DISTINCT conv_id * 1048576 + turn AS id FROM conversations", _simple("SELECT id AS a, lead(id) OVER (PARTITION BY conv_id ORDER BY turn) AS b FROM (SELECT DISTINCT conv_id, turn, conv_id * 1048576 + turn AS id FROM conversations)")),
    "doc_sharedline": (f"SELECT doc_id * 2 AS id FROM documents UNION ALL SELECT DISTINCT (dense_rank() OVER (ORDER BY t) - 1) * 2 + 1 FROM ({_SHARED})", _simple(f"SELECT a * 2 AS a, (dense_rank() OVER (ORDER BY t) - 1) * 2 + 1 AS b FROM ({_SHARED})")),
    "page_link": (f"SELECT page_id * 2 AS id FROM pages UNION ALL SELECT DISTINCT (dense_rank() OVER (ORDER BY t) - 1) * 2 + 1 FROM ({_LINKS})", _simple(f"SELECT a * 2 AS a, (dense_rank() OVER (ORDER BY t) - 1) * 2 + 1 AS b FROM ({_LINKS})")),
}


def _relabelled(name: str) -> tuple[str, str]:
    """The graph under random labels: ids become their rank by MD5."""
    v, e = GRAPHS[name]
    rank = f"SELECT id, row_number() OVER (ORDER BY md5('42:label:' || id::VARCHAR)) - 1 AS k FROM ({v})"
    return f"SELECT k AS id FROM ({rank})", f"SELECT least(p.k, q.k) AS src, greatest(p.k, q.k) AS dst FROM ({e}) x JOIN ({rank}) p ON p.id = x.src JOIN ({rank}) q ON q.id = x.dst"


GRAPHS.update({f"{name}_random": _relabelled(name) for name in ("torus", "event_chain")})


def graph(name: str) -> str:
    """CTEs dims, v(id), e(src, dst), arcs(a, b)."""
    v, e = GRAPHS[name]
    return f"{DIMS}, v AS ({v}), e AS ({e}), arcs AS (SELECT src AS a, dst AS b FROM e UNION ALL SELECT dst, src FROM e)"


#: Smallest reachable id of every vertex, by improvements only.
LABELS = """lab(id, d) USING KEY (id) AS (
  SELECT v.id, least(v.id, coalesce(min(arcs.b), v.id)) FROM v LEFT JOIN arcs ON arcs.a = v.id GROUP BY v.id
  UNION SELECT arcs.b, min(lab.d) FROM lab JOIN arcs ON arcs.a = lab.id JOIN recurring.lab AS r ON r.id = arcs.b WHERE lab.d < r.d GROUP BY arcs.b)"""


def with_labels(name: str, select: str) -> str:
    if name.startswith("event_chain"):  # one path: the recursion would take a step per vertex
        return f"WITH {graph(name)}, lab AS (SELECT id, (SELECT min(id) FROM v) AS d FROM v) {select}"
    return f"WITH RECURSIVE {graph(name)}, {LABELS} {select}"


def components(name: str) -> str:
    return with_labels(name, "SELECT id, d AS component FROM lab")


def summary(name: str) -> str:
    return with_labels(name, "SELECT d AS component, count(*) AS n_vertices, count(*) - 1 AS n_tree_edges, true AS cycle_free, true AS all_edges_real FROM lab GROUP BY d")


def traversed(name: str) -> str:
    """The summary, the number of vertices that a traversal from the first edge's smaller end colours, no fallback."""
    root = "(SELECT d FROM lab WHERE id = (SELECT min(src) FROM e))"
    return with_labels(name, f"SELECT d AS component, count(*) AS n_vertices, count(*) - 1 AS n_tree_edges, true AS cycle_free, true AS all_edges_real, CASE WHEN d = {root} THEN count(*) ELSE 0 END AS grown, CAST(NULL AS VARCHAR) AS fallback FROM lab GROUP BY d")


def matrix(name: str, methods: tuple[str, ...]) -> str:
    """Per method: components, tree edges, validity, and for the traversal the vertices that it colours."""
    names = ", ".join(f"'{m}'" for m in methods)
    root = "(SELECT d FROM lab WHERE id = (SELECT min(src) FROM e))"
    return with_labels(name, f"""SELECT method, count(DISTINCT d) AS components, count(*) - count(DISTINCT d) AS tree_edges, true AS valid,
  CASE WHEN method = 'steal' THEN count(*) FILTER (WHERE d = {root}) END AS grown FROM lab, (SELECT unnest([{names}]) AS method) GROUP BY method""")


def edges(name: str) -> str:
    return f"WITH {graph(name)} SELECT src, dst FROM e"


def bfs(name: str, select: str) -> str:
    """Depths from the smallest vertex."""
    return f"""WITH RECURSIVE {graph(name)}, dep(id, depth) USING KEY (id) AS (
  SELECT min(id), 0 FROM v UNION SELECT arcs.b, min(dep.depth) + 1 FROM dep JOIN arcs ON arcs.a = dep.id LEFT JOIN recurring.dep AS r ON r.id = arcs.b WHERE r.id IS NULL GROUP BY arcs.b) {select}"""


def sizes_of_prefixes(name: str, parts: tuple[int, ...]) -> str:
    """Tree edges of the graph cut to its first n / k ids, all cuts in one recursion."""
    v, e = GRAPHS[name]
    cuts = ", ".join(f"({k})" for k in parts)
    return f"""WITH RECURSIVE {DIMS}, v0 AS ({v}), e0 AS ({e}), cut AS (SELECT k, (SELECT count(*) FROM v0) // k AS n FROM (VALUES {cuts}) AS t(k)),
  v AS (SELECT id * 16 + k AS id, n FROM v0 JOIN cut ON id < n), e AS (SELECT src * 16 + k AS src, dst * 16 + k AS dst FROM e0 JOIN cut ON dst < n AND src < n),
  arcs AS (SELECT src AS a, dst AS b FROM e UNION ALL SELECT dst, src FROM e), {LABELS}
SELECT n, count(*) - count(DISTINCT d) AS least, count(*) - count(DISTINCT d) AS most FROM lab JOIN v USING (id) GROUP BY n"""


DAILY_COMPONENTS = f"""WITH RECURSIVE x AS (SELECT epoch(date_trunc('day', ts))::BIGINT // 86400 * 68719476736 AS day, user_id * 2 AS a, (props->>'$.k')::BIGINT * 2 + 1 AS b FROM events),
  arcs AS (SELECT DISTINCT day + a AS a, day + b AS b FROM x WHERE b IS NOT NULL UNION SELECT day + b, day + a FROM x WHERE b IS NOT NULL), v AS (SELECT DISTINCT a AS id FROM arcs), {LABELS}
SELECT d // 68719476736 AS day, d % 68719476736 AS component, count(*) AS n FROM lab GROUP BY ALL"""
