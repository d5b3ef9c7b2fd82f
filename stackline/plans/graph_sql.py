"""DuckDB SQL of the named graphs, and of depth-first runs on them, for use as oracles."""

from __future__ import annotations

_PART = (
    "SELECT DISTINCT u AS src, v AS dst FROM (SELECT l_partkey AS u, lead(l_partkey) OVER "
    "(PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS v FROM lineitem {where}) WHERE v IS NOT NULL AND u <> v"
)
_COSINE = """
SELECT src, dst FROM (
  SELECT a.vec_id AS src, b.vec_id AS dst, row_number() OVER (PARTITION BY a.vec_id ORDER BY
         round(list_dot_product(a.e, b.e) / (sqrt(list_dot_product(a.e, a.e)) * sqrt(list_dot_product(b.e, b.e))), 6) DESC, b.vec_id) AS k
  FROM (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS e FROM embeddings) a,
       (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS e FROM embeddings) b WHERE a.vec_id <> b.vec_id)
WHERE k <= {k}"""

#: ``src, dst`` by natural keys.
RAW = {
    "part_next": _PART.format(where=""),
    **{f"part_next_q{q}": _PART.format(where=f"WHERE l_quantity <= {q}") for q in (10, 12, 15, 20)},
    "part_next_mid": _PART.format(where="WHERE l_returnflag = 'R' AND l_shipdate >= TIMESTAMP '1999-01-01'"),
    "part_next_sparse": _PART.format(where="WHERE l_returnflag = 'R' AND l_shipdate >= TIMESTAMP '2001-01-01'"),
    "user_handoff": "SELECT DISTINCT u AS src, v AS dst FROM (SELECT user_id AS u, lead(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS v FROM events) WHERE v IS NOT NULL AND u <> v",
    "key_transition": "SELECT DISTINCT u AS src, v AS dst FROM (SELECT k AS u, lead(k) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS v FROM (SELECT *, (props->>'$.k')::BIGINT AS k FROM events)) WHERE v IS NOT NULL AND u <> v",
    "page_links": "SELECT DISTINCT 'p' || page_id AS src, CASE WHEN regexp_matches(l, '^[a-z]+://') THEN l ELSE h || l END AS dst FROM (SELECT page_id, array_to_string(string_split(url, '/')[1:3], '/') AS h, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS l FROM pages)",
    "nav_next": "SELECT DISTINCT u AS src, v AS dst FROM (SELECT l AS u, lead(l) OVER (PARTITION BY page_id ORDER BY i) AS v FROM (SELECT page_id, unnest(ls) AS l, generate_subscripts(ls, 1) AS i FROM (SELECT page_id, regexp_extract_all(html, 'href=\"([^\"]*)\"', 1) AS ls FROM pages))) WHERE v IS NOT NULL AND u <> v",
    "doc_cites": "SELECT DISTINCT d AS src, e AS dst FROM (SELECT doc_id AS d, lag(doc_id) OVER (PARTITION BY l ORDER BY doc_id) AS e FROM (SELECT DISTINCT doc_id, unnest(string_split(text, chr(10))) AS l FROM documents) WHERE trim(l, ' ') <> '') WHERE e IS NOT NULL",
    "doc_passage": "SELECT DISTINCT 'd' || d.doc_id AS src, 'b' || b.item_id AS dst FROM documents d JOIN benchmark b ON contains(d.text, b.text)",
    "knn2": _COSINE.format(k=2),
    "knn8": _COSINE.format(k=8),
    "cust_supp": "SELECT DISTINCT 'c' || o_custkey AS src, 's' || l_suppkey AS dst FROM orders JOIN lineitem ON o_orderkey = l_orderkey",
    "conv_chain": "SELECT DISTINCT a AS src, b AS dst FROM (SELECT tn AS a, lead(tn) OVER (PARTITION BY conv_id ORDER BY turn) AS b FROM (SELECT conv_id, turn, lpad(conv_id::VARCHAR, 9, '0') || '/' || lpad(turn::VARCHAR, 6, '0') AS tn FROM conversations)) WHERE b IS NOT NULL",
    "commerce_tree": "SELECT DISTINCT 'r' || lpad(n_regionkey::VARCHAR, 9, '0') AS src, 'n' || lpad(n_nationkey::VARCHAR, 9, '0') AS dst FROM nation UNION ALL SELECT DISTINCT 'n' || lpad(c_nationkey::VARCHAR, 9, '0'), 'c' || lpad(c_custkey::VARCHAR, 9, '0') FROM customer UNION ALL SELECT DISTINCT 'c' || lpad(o_custkey::VARCHAR, 9, '0'), 'o' || lpad(o_orderkey::VARCHAR, 9, '0') FROM orders",
    "commerce_triples": "SELECT DISTINCT * FROM (SELECT 'c' || o_custkey AS src, 'o' || o_orderkey AS dst FROM orders UNION ALL SELECT 'o' || l_orderkey, 'p' || l_partkey FROM lineitem UNION ALL SELECT 'p' || l_partkey, 's' || l_suppkey FROM lineitem UNION ALL SELECT 's' || s_suppkey, 'n' || s_nationkey FROM supplier UNION ALL SELECT 'n' || n_nationkey, 'r' || n_regionkey FROM nation)",
}
STRING_KEYED = {"page_links", "nav_next", "doc_passage", "cust_supp", "conv_chain", "commerce_tree", "commerce_triples"}


def graph_ctes(name: str) -> str:
    """CTEs ``e(src, dst)`` and ``v(vid)`` in engine ids, without the WITH."""
    if name in STRING_KEYED:
        return (
            f"raw AS ({RAW[name]}), nm AS (SELECT label, (row_number() OVER (ORDER BY label) - 1)::BIGINT AS vid FROM "
            "(SELECT src AS label FROM raw UNION SELECT dst FROM raw)), "
            "e AS (SELECT a.vid AS src, b.vid AS dst FROM raw JOIN nm a ON raw.src = a.label JOIN nm b ON raw.dst = b.label), v AS (SELECT vid FROM nm)"
        )
    return f"e AS ({RAW[name]}), v AS (SELECT src AS vid FROM e UNION SELECT dst FROM e)"


def steps(prefix: str, lists: str, roots: str) -> str:
    """CTEs that step a depth-first stack one row at a time; the last row's lists are the whole run.

    ``lists`` gives ``(src, nb)`` with ordered neighbour lists, ``roots`` one ordered list. A virtual vertex -1
    above all roots starts the run. Results: ``{prefix}_run(i, vid)`` the visit order from 0, and
    ``{prefix}_seq(pos, vid, pop, parent_pos, depth)``.
    """
    p = prefix
    return f"""
{p}_adj AS MATERIALIZED (SELECT src, nb FROM ({lists}) UNION ALL SELECT -1, ({roots})),
{p}_step(t, stk, seen, par, dep, pops) AS (
  SELECT 0, [-1::BIGINT], [-1::BIGINT], [-1::BIGINT], [-1], MAP {{}}::MAP(BIGINT, BIGINT)
  UNION ALL
  SELECT t + 1, CASE WHEN nx IS NULL THEN stk[1:len(stk) - 1] ELSE list_append(stk, nx) END,
         CASE WHEN nx IS NULL THEN seen ELSE list_append(seen, nx) END,
         CASE WHEN nx IS NULL THEN par ELSE list_append(par, stk[len(stk)]) END,
         CASE WHEN nx IS NULL THEN dep ELSE list_append(dep, len(stk)::INT - 1) END,
         CASE WHEN nx IS NULL THEN map_concat(pops, MAP {{stk[len(stk)]: (len(seen) - 1)::BIGINT}}) ELSE pops END
  FROM (SELECT s.*, list_filter(a.nb, lambda x: NOT list_contains(s.seen, x))[1] AS nx
        FROM {p}_step s LEFT JOIN {p}_adj a ON a.src = s.stk[len(s.stk)] WHERE len(s.stk) > 0)),
{p}_last AS (SELECT seen, par, dep, pops FROM {p}_step ORDER BY t DESC LIMIT 1),
{p}_seq AS (
  SELECT i::BIGINT - 2 AS pos, seen[i] AS vid, pops[seen[i]] AS pop,
         CASE WHEN par[i] >= 0 THEN list_position(seen, par[i])::BIGINT - 2 END AS parent_pos, dep[i] AS depth
  FROM (SELECT *, unnest(range(2, len(seen) + 1)) AS i FROM {p}_last)),
{p}_run AS (SELECT pos AS i, vid FROM {p}_seq)"""


TWO_PHASE = "SELECT list(vid ORDER BY vid IN (SELECT dst FROM e), vid) FROM v"
BY_LABEL = "SELECT list(vid ORDER BY vid) FROM v"
BY_DST = "SELECT src, list(dst ORDER BY dst) AS nb FROM e GROUP BY src"


def sequence_ctes(name: str, roots: str = TWO_PHASE, lists: str = BY_DST) -> str:
    return graph_ctes(name) + "," + steps("d", lists, roots)


#: Neighbour lists with tree children before, after, or among the other edges, given the sequence CTE ``d_seq``.
_KIND = """
SELECT e.src, list(e.dst ORDER BY {rank}) AS nb FROM e
JOIN d_seq a ON a.vid = e.src JOIN d_seq b ON b.vid = e.dst GROUP BY e.src"""
TREE = "coalesce(b.parent_pos = a.pos, false)"
TREE_FIRST = _KIND.format(rank=f"CASE WHEN {TREE} THEN 0 ELSE 1 END, CASE WHEN {TREE} THEN b.pos ELSE e.dst END")
LIST_FIRST = _KIND.format(rank=f"CASE WHEN {TREE} THEN 1 ELSE 0 END, CASE WHEN {TREE} THEN b.pos ELSE e.dst END")


def closure(name: str) -> str:
    """CTEs with ``r(a, b)``: b is reachable from a, itself included."""
    return graph_ctes(name) + ", r(a, b) AS (SELECT vid, vid FROM v UNION SELECT r.a, e.dst FROM r JOIN e ON e.src = r.b)"


def scc_ctes(name: str) -> str:
    return closure(name) + ", scc AS (SELECT x.a AS vid, min(x.b) AS scc FROM r x JOIN r y ON x.a = y.b AND x.b = y.a GROUP BY x.a)"


def bridge_ctes(name: str) -> str:
    """CTEs with ``br(u, v)``: undirected edges whose ends are apart without them."""
    return graph_ctes(name) + """
, ue AS (SELECT DISTINCT least(src, dst) AS u, greatest(src, dst) AS v FROM e),
both_ways AS (SELECT u AS a, v AS b FROM ue UNION ALL SELECT v, u FROM ue),
walk(u, v, w) AS (
  SELECT u, v, u FROM ue
  UNION SELECT w.u, w.v, x.b FROM walk w JOIN both_ways x ON x.a = w.w WHERE NOT (x.a = w.u AND x.b = w.v) AND NOT (x.a = w.v AND x.b = w.u)),
br AS (SELECT u, v FROM ue WHERE (u, v) NOT IN (SELECT (u, v) FROM walk WHERE w = v))"""


def wcc_ctes(name: str) -> str:
    return graph_ctes(name) + """
, both_ways AS (SELECT src AS a, dst AS b FROM e UNION SELECT dst, src FROM e),
w(a, b) AS (SELECT vid, vid FROM v UNION SELECT w.a, x.b FROM w JOIN both_ways x ON x.a = w.b),
wcc AS (SELECT a AS vid, min(b) AS comp FROM w GROUP BY a)"""


def tree_count_ctes(name: str) -> str:
    """CTE ``counts(n, m, zero_in, trees)`` of the two-phase forest, without stepping it.

    Vertices without in-edges are roots. Of the rest that none of them reaches, the least one is a root, and of
    those that it does not reach, each that no lower one of them reaches.
    """
    return graph_ctes(name) + """
, zero AS (SELECT vid FROM v WHERE vid NOT IN (SELECT dst FROM e)),
z(b) AS (SELECT vid FROM zero UNION SELECT e.dst FROM z JOIN e ON e.src = z.b),
left1 AS (SELECT vid FROM v WHERE vid NOT IN (SELECT b FROM z)),
y(b) AS (SELECT min(vid) FROM left1 HAVING count(*) > 0 UNION SELECT e.dst FROM y JOIN e ON e.src = y.b),
left2 AS (SELECT vid FROM left1 WHERE vid NOT IN (SELECT b FROM y)),
x(a, b) AS (SELECT vid, vid FROM left2 UNION SELECT x.a, e.dst FROM x JOIN e ON e.src = x.b WHERE e.dst IN (SELECT vid FROM left2)),
counts AS (
  SELECT (SELECT count(*) FROM v)::BIGINT AS n, (SELECT count(*) FROM e)::BIGINT AS m, (SELECT count(*) FROM zero)::BIGINT AS zero_in,
         ((SELECT count(*) FROM zero) + (SELECT least(count(*), 1) FROM left1)
          + (SELECT count(*) FROM left2 WHERE vid NOT IN (SELECT b FROM x WHERE a < b)))::BIGINT AS trees)"""


def label_ctes() -> str:
    """CTE ``wcc(vid, comp)`` by spreading the least label for as many rounds as the largest distance needs, at most 60."""
    return """both_ways AS (SELECT src AS a, dst AS b FROM e UNION SELECT dst, src FROM e),
w(k, vid, comp) AS (
  SELECT 0, vid, vid FROM v
  UNION ALL
  SELECT k, vid, min(comp) FROM (
    SELECT w.k + 1 AS k, x.b AS vid, w.comp FROM w JOIN both_ways x ON x.a = w.vid WHERE w.k < 60
    UNION ALL SELECT w.k + 1, w.vid, w.comp FROM w WHERE w.k < 60) GROUP BY k, vid),
wcc AS (SELECT vid, comp FROM w WHERE k = 60)"""
