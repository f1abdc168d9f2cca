"""DuckDB statements: the graphs, components by recursion, spanning forests by unrolled contraction."""

from __future__ import annotations

from kgraph.functions.placement import PRIME, ROOT, sql_affine_home

_NAME = "(CAST('0x' || substr(md5({}), 1, 14) AS BIGINT) + 10000000000)"


def _pairs(a: str, b: str, w: str, rest: str) -> str:
    return f"SELECT least(a, b) AS src, greatest(a, b) AS dst, CAST(min(w) AS BIGINT) AS w FROM (SELECT CAST({a} AS BIGINT) AS a, CAST({b} AS BIGINT) AS b, {w} AS w {rest}) WHERE a <> b GROUP BY ALL"


_CHAIN = _pairs("event_id", "nxt", "epoch_us(nts) - epoch_us(ts)", "FROM (SELECT event_id, ts, lead(event_id) OVER o AS nxt, lead(ts) OVER o AS nts FROM events WINDOW o AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE nxt IS NOT NULL")
_LINES = "(SELECT DISTINCT doc_id, line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) >= 30)"
PAGE_LINKS = f"SELECT DISTINCT page_id AS src, {_NAME.format('t')} AS dst FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS t FROM pages)"
_KNN = """SELECT a.id AS a, b.id AS b, 2000000 - list_sum(list_transform(list_zip(a.x, b.x), lambda p: p[1] * p[2])) AS w
  FROM (SELECT vec_id AS id, list_transform(embedding, lambda e: CAST(round(CAST(e AS DOUBLE) * 1000) AS BIGINT)) AS x FROM embeddings) a,
       (SELECT vec_id AS id, list_transform(embedding, lambda e: CAST(round(CAST(e AS DOUBLE) * 1000) AS BIGINT)) AS x FROM embeddings) b WHERE a.id <> b.id"""


def _runs(table: str, key: str) -> str:
    words = f"(SELECT {key}, list_filter(regexp_split_to_array(lower(text), '\\s+'), lambda w: w <> '') AS w FROM {table})"
    return f"(SELECT DISTINCT {key}, array_to_string(w[i : i + 7], ' ') AS run FROM (SELECT {key}, w, unnest(range(1, len(w) - 6)) AS i FROM {words} WHERE len(w) >= 8))"


EDGES: dict[str, str] = {
    "part_supp": _pairs("l_partkey + (SELECT count(*) FROM supplier)", "l_suppkey", "round(l_extendedprice * 100)", "FROM (SELECT l_partkey, l_suppkey, min(l_extendedprice) AS l_extendedprice FROM lineitem GROUP BY ALL)"),
    "order_part": _pairs("l_orderkey + 10000000", "l_partkey", "1", "FROM lineitem"),
    "order_part_week": _pairs("l_orderkey + 10000000", "l_partkey", "1", "FROM lineitem WHERE l_shipdate >= TIMESTAMP '1998-03-01' AND l_shipdate < TIMESTAMP '1998-03-08'"),
    "cust_order": _pairs("o_orderkey + 10000000", "o_custkey", "1", "FROM orders"),
    "event_chain": _CHAIN,
    "event_session": f"SELECT * FROM ({_CHAIN}) WHERE w <= 7200000000",
    "user_prop": _pairs("user_id + 10000000", "k", "round(value * 100)", "FROM (SELECT user_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, value FROM events) WHERE k IS NOT NULL"),
    "conv_chain": _pairs("n", "nxt", "1", "FROM (SELECT conv_id * 1000 + turn AS n, lead(conv_id * 1000 + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS nxt FROM conversations) WHERE nxt IS NOT NULL"),
    "page_anchor": _pairs("src", "dst", "1", f"FROM ({PAGE_LINKS})"),
    "doc_line": _pairs("doc_id", _NAME.format("line"), "1", f"FROM {_LINES}"),
    "doc_copy": _pairs("least", "doc_id", "1", "FROM (SELECT doc_id, min(doc_id) OVER (PARTITION BY text) AS least FROM documents)"),
    "doc_bench": _pairs("doc_id", "item_id + 1000000000", "1", f"FROM {_runs('documents', 'doc_id')} JOIN {_runs('benchmark', 'item_id')} USING (run)"),
    "page_host": _pairs("page_id", _NAME.format("host"), "1", "FROM (SELECT page_id, regexp_extract(url, '^[A-Za-z]+://([^/?#]+)', 1) AS host FROM pages) WHERE host <> ''"),
    "embed_cos35": _pairs("a", "b", "w", f"FROM ({_KNN}) WHERE a < b AND w <= 1650000"),
    "embed_knn8": _pairs("a", "b", "w", f"FROM (SELECT *, row_number() OVER (PARTITION BY a ORDER BY w, b) AS r FROM ({_KNN})) WHERE r <= 8"),
    "hierarchy": "SELECT least(a, b) AS src, greatest(a, b) AS dst, CAST(1 AS BIGINT) AS w FROM (SELECT n_nationkey + 1000000000 AS a, CAST(n_regionkey AS BIGINT) AS b FROM nation UNION ALL SELECT c_custkey + 2000000000, c_nationkey + 1000000000 FROM customer UNION ALL SELECT s_suppkey + 3000000000, s_nationkey + 1000000000 FROM supplier) GROUP BY ALL",
    "part_attr": _pairs("p_partkey", _NAME.format("concat_ws('|', p_brand, p_type)"), "1", "FROM part"),
}


def vertices(graph: str) -> str:
    return f"SELECT DISTINCT unnest([src, dst]) AS v FROM ({EDGES[graph]})"


def labels(graph: str, edges: str | None = None) -> str:
    """CTEs e, n, cc: cc(v, label) with the least vertex of each component. Starts a statement."""
    return f"""WITH RECURSIVE e AS MATERIALIZED ({edges or EDGES[graph]}), n AS MATERIALIZED (SELECT DISTINCT unnest([src, dst]) AS v FROM e),
both_ AS MATERIALIZED (SELECT src, dst FROM e UNION ALL SELECT dst, src FROM e),
cc(v, label) USING KEY (v) AS (
  SELECT v, v FROM n
  UNION
  SELECT b.dst, min(c.label) FROM cc c JOIN both_ b ON c.v = b.src JOIN recurring.cc r ON r.v = b.dst WHERE c.label < r.label GROUP BY b.dst
) """


def components(graph: str, edges: str | None = None) -> str:
    return labels(graph, edges) + "SELECT v, label FROM cc"


def forest_ctes(edges: str, phases: int = 9, jumps: int = 5) -> str:
    """CTEs e, then m1.. (edges chosen in each phase), lab<phases>; `forest` unites them. Fails if edges between labels remain."""
    parts = [f"e AS MATERIALIZED ({edges})", "lab0 AS MATERIALIZED (SELECT v, v AS l FROM (SELECT DISTINCT unnest([src, dst]) AS v FROM e))"]
    for p in range(1, phases + 1):
        q = p - 1
        parts += [
            f"x{p} AS MATERIALIZED (SELECT a.l AS a, b.l AS b, w, src, dst FROM e JOIN lab{q} a ON e.src = a.v JOIN lab{q} b ON e.dst = b.v WHERE a.l <> b.l)",
            f"m{p} AS MATERIALIZED (SELECT DISTINCT ON (l) l, o, w, src, dst FROM (SELECT a AS l, b AS o, w, src, dst FROM x{p} UNION ALL SELECT b, a, w, src, dst FROM x{p}) ORDER BY l, w, src, dst)",
            f"p{p}_0 AS MATERIALIZED (SELECT m.l, CASE WHEN r.o = m.l AND m.l < m.o THEN m.l ELSE m.o END AS t FROM m{p} m LEFT JOIN m{p} r ON m.o = r.l)",
        ]
        parts += [f"p{p}_{j} AS MATERIALIZED (SELECT s.l, coalesce(t.t, s.t) AS t FROM p{p}_{j - 1} s LEFT JOIN p{p}_{j - 1} t ON s.t = t.l)" for j in range(1, jumps + 1)]
        parts.append(f"lab{p} AS MATERIALIZED (SELECT v, coalesce(t, lab{q}.l) AS l FROM lab{q} LEFT JOIN p{p}_{jumps} s ON lab{q}.l = s.l)")
    union = " UNION ".join(f"SELECT src, dst, w FROM m{p}" for p in range(1, phases + 1))
    left = f"(SELECT count(*) FROM e JOIN lab{phases} a ON e.src = a.v JOIN lab{phases} b ON e.dst = b.v WHERE a.l <> b.l)"
    parts.append(f"forest AS MATERIALIZED (SELECT * FROM ({union}) WHERE CASE WHEN {left} > 0 THEN error('too few phases') ELSE true END)")
    return "WITH " + ", ".join(parts)


def forest(graph: str, phases: int = 9, jumps: int = 5) -> str:
    return forest_ctes(EDGES[graph], phases, jumps) + " SELECT src, dst, w FROM forest"


def home(v: str, k: int, seed: int = 42) -> str:
    return f"CAST({sql_affine_home(v, k, seed)} AS INTEGER)"


def affine(x: str, seed: int) -> str:
    return f"((({x}) % {PRIME}) * {ROOT} + {seed}) % {PRIME}"


def pagerank(iters: int, damping: float = 0.85) -> str:
    """Unrolled power iteration over the page links."""
    parts = [f"arcs AS MATERIALIZED ({PAGE_LINKS})", "n AS MATERIALIZED (SELECT DISTINCT unnest([src, dst]) AS v FROM arcs)", "deg AS (SELECT src, count(*) AS deg FROM arcs GROUP BY src)", "r0 AS (SELECT v, 1.0::DOUBLE / (SELECT count(*) FROM n) AS mass FROM n)"]
    for i in range(1, iters + 1):
        lost = f"(SELECT coalesce(sum(mass), 0) FROM r{i - 1} WHERE v NOT IN (SELECT src FROM deg))"
        parts.append(
            f"r{i} AS MATERIALIZED (SELECT n.v, {1 - damping} / (SELECT count(*) FROM n) + {damping} * (coalesce(got, 0) + {lost} / (SELECT count(*) FROM n)) AS mass FROM n LEFT JOIN "
            f"(SELECT dst, sum(mass / deg) AS got FROM arcs JOIN deg USING (src) JOIN r{i - 1} r ON r.v = arcs.src GROUP BY dst) g ON g.dst = n.v)"
        )
    return "WITH " + ", ".join(parts) + f" SELECT v, round(mass, 8) AS mass FROM r{iters}"
