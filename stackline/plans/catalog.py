"""Queries of the graph engine, each with the SQL that states its result where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from stackline.operators import bridges, cost, dynamic, orders, relational, scc, traverse
from stackline.operators import sequence as sq
from stackline.operators.components import wcc
from stackline.operators.scans import covering
from stackline.plans import graph_sql as gs
from stackline.plans import surface, workloads
from stackline.runtime import materialize, on_release, table
from stackline.sources import graphs
from stackline.sources.graphs import graph, symmetrize
from stackline.streaming import updates

Query = Callable[[SparkSession, str], DataFrame]
_Q: dict[str, Query] = {}
_SQL: dict[str, str] = {}

# Graphs of whole tables. On those of a few hundred vertices SQL can step a whole depth-first run; PART is that of all line items.
KEY, HAND, CITES, NAV, PART, KNN = "key_transition", "user_handoff", "doc_cites", "nav_next", "part_next", "knn2"


def query(name: str, sql: str | None = None):
    def put(f: Query) -> Query:
        _Q[name] = f
        if sql is not None:
            _SQL[name] = sql
        return f

    return put


def queries() -> dict[str, Query]:
    return dict(_Q) | surface.queries()


def oracle_sql() -> dict[str, str]:
    return dict(_SQL) | surface.oracle_sql()


def _with(ctes: str, select: str) -> str:
    return f"WITH RECURSIVE {ctes}\n{select}"


# ------------------------------------------------------------------------------- graphs

for _name in graphs.GRAPHS:
    query(f"g_{_name}", f"SELECT src, dst FROM ({gs.RAW[_name]})")(lambda s, d, n=_name: graphs.raw_edges(s, d, n))


@query("degree_histogram", _with(gs.graph_ctes(PART), """, o AS (SELECT src AS vid, count(*) AS k FROM e GROUP BY src)
SELECT coalesce(k, 0)::BIGINT AS out_deg, count(*)::BIGINT AS n FROM v LEFT JOIN o USING (vid) GROUP BY 1"""))
def _(s, d):
    return graphs.degrees(graph(s, d, PART)).groupBy("out_deg").agg(F.count(F.lit(1)).alias("n"))


@query("zero_in_degree", _with(gs.graph_ctes(PART), "SELECT vid FROM v WHERE vid NOT IN (SELECT dst FROM e)"))
def _(s, d):
    return graphs.degrees(graph(s, d, PART)).filter("in_deg = 0").select("vid")


@query("symmetrized", _with(gs.graph_ctes(KNN), "SELECT src, dst FROM e UNION SELECT dst, src FROM e"))
def _(s, d):
    return symmetrize(graph(s, d, KNN)).edges.select("src", "dst")


@query("graph_stats", " UNION ALL ".join(
    f"SELECT * FROM (WITH RECURSIVE {gs.tree_count_ctes(n)} SELECT '{n}' AS graph, n, m, round(m::DOUBLE / n, 6) AS d_avg, zero_in, trees, n - trees AS covered FROM counts)" for n in workloads.LADDER))
def _(s, d):
    return workloads.dataset_stats(s, d, workloads.LADDER)


# ------------------------------------------------------------------------------- sequences

_SEQ = "SELECT pos, vid, pop, parent_pos, depth FROM d_seq"


def _seq(s, d, name, **how):
    return sq.sequence(s, d, name, **how).seq.select("pos", "vid", "pop", "parent_pos", "depth")


for _name in (KEY, HAND, CITES, NAV):
    query(f"seq_{_name}", _with(gs.sequence_ctes(_name), _SEQ))(lambda s, d, n=_name: _seq(s, d, n))
query("seq_label_roots", _with(gs.sequence_ctes(CITES, gs.BY_LABEL), _SEQ))(lambda s, d: _seq(s, d, CITES, roots="label"))
query("seq_single_root", _with(gs.sequence_ctes(NAV, "SELECT [5::BIGINT]"), _SEQ))(lambda s, d: _seq(s, d, NAV, roots=[5]))
query("seq_source_scc_roots", _with(gs.scc_ctes(NAV) + ", heads AS (SELECT scc FROM scc EXCEPT SELECT b.scc FROM e JOIN scc a ON a.vid = e.src JOIN scc b ON b.vid = e.dst WHERE a.scc <> b.scc),"
      + gs.steps("d", gs.BY_DST, "SELECT list(vid ORDER BY vid NOT IN (SELECT scc FROM heads), vid) FROM v"), _SEQ))(lambda s, d: _seq(s, d, NAV, roots="source_scc"))
query("seq_component_tier", _with(gs.sequence_ctes(CITES), _SEQ))(lambda s, d: _seq(s, d, CITES, tier="component"))


def _weighted(s, d):
    """Handoffs weighted by how often they occur, rare ones first."""
    nxt = F.lead("user_id").over(Window.partitionBy("event_type").orderBy("ts", "event_id"))
    pairs = table(s, d, "events").select(F.col("user_id").alias("src"), nxt.alias("dst")).filter("dst IS NOT NULL AND src <> dst")
    return graphs.normalize(pairs.groupBy("src", "dst").agg(F.count(F.lit(1)).cast("double").alias("w")), weight="w")


_WEIGHTED = (
    "w AS (SELECT u AS src, v AS dst, count(*)::DOUBLE AS w FROM (SELECT user_id AS u, lead(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS v FROM events) "
    "WHERE v IS NOT NULL AND u <> v GROUP BY ALL), e AS (SELECT src, dst, w FROM w), v AS (SELECT src AS vid FROM e UNION SELECT dst FROM e),"
)


@query("seq_weight_order", _with(_WEIGHTED + gs.steps("d", "SELECT src, list(dst ORDER BY w, dst) AS nb FROM e GROUP BY src", gs.TWO_PHASE), _SEQ))
def _(s, d):
    return sq.build_sequence(_weighted(s, d), child_rule="weight").seq.select("pos", "vid", "pop", "parent_pos", "depth")


@query("seq_connected_rule")
def _(s, d):
    return _seq(s, d, NAV, child_rule="connected", window=5)


_COMMERCE = """paths AS (
  SELECT ['r' || lpad(r::VARCHAR, 9, '0')] AS path FROM (SELECT DISTINCT n_regionkey AS r FROM nation)
  UNION ALL SELECT ['r' || lpad(n_regionkey::VARCHAR, 9, '0'), 'n' || lpad(n_nationkey::VARCHAR, 9, '0')] FROM nation
  UNION ALL SELECT ['r' || lpad(n_regionkey::VARCHAR, 9, '0'), 'n' || lpad(n_nationkey::VARCHAR, 9, '0'), 'c' || lpad(c_custkey::VARCHAR, 9, '0')] FROM customer JOIN nation ON c_nationkey = n_nationkey
  UNION ALL SELECT ['r' || lpad(n_regionkey::VARCHAR, 9, '0'), 'n' || lpad(n_nationkey::VARCHAR, 9, '0'), 'c' || lpad(c_custkey::VARCHAR, 9, '0'), 'o' || lpad(o_orderkey::VARCHAR, 9, '0')]
    FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey),
p AS (SELECT path, path[len(path)] AS node, (row_number() OVER (ORDER BY path) - 1)::BIGINT AS pos FROM paths),
sz AS (SELECT path[1:k] AS path, count(*) AS n FROM (SELECT path, unnest(range(1, len(path) + 1)) AS k FROM paths) GROUP BY 1)"""


def _commerce_paths(s, d):
    t = lambda n: table(s, d, n)
    key = lambda p, c: F.concat(F.lit(p), F.lpad(F.col(c).cast("string"), 9, "0"))
    nation, cust = t("nation"), t("customer").join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    r, n, c = key("r", "n_regionkey"), key("n", "n_nationkey"), key("c", "c_custkey")
    rows = (
        nation.select(F.array(r).alias("path")).distinct().unionByName(nation.select(F.array(r, n).alias("path"))).unionByName(cust.select(F.array(r, n, c).alias("path")))
        .unionByName(t("orders").join(cust, F.col("o_custkey") == F.col("c_custkey")).select(F.array(r, n, c, key("o", "o_orderkey")).alias("path")))
    )
    return rows.select("path", F.element_at("path", -1).alias("node"))


def _conv_paths(s, d):
    at = F.concat_ws("/", F.lpad(F.col("conv_id").cast("string"), 9, "0"), F.lpad(F.col("turn").cast("string"), 6, "0"))
    rows = table(s, d, "conversations").select("conv_id", "turn", at.alias("node"))
    path = F.collect_list("node").over(Window.partitionBy("conv_id").orderBy("turn"))  # a conversation's turns: a path, as long as it is deep
    return rows.select(path.alias("path"), "node")


@query("seq_tree_commerce", _with(_COMMERCE, "SELECT node, p.pos, (p.pos + sz.n)::BIGINT AS pop, u.pos AS parent_pos, len(p.path)::INT - 1 AS depth FROM p JOIN sz ON sz.path = p.path LEFT JOIN p u ON len(p.path) > 1 AND u.path = p.path[1:len(p.path) - 1]".replace("SELECT node", "SELECT p.node AS node")))
def _(s, d):
    return sq.tree_sequence(_commerce_paths(s, d))


@query("seq_tree_conversations", """WITH t AS (SELECT conv_id, turn, lpad(conv_id::VARCHAR, 9, '0') || '/' || lpad(turn::VARCHAR, 6, '0') AS node FROM conversations),
r AS (SELECT *, (row_number() OVER (ORDER BY node) - 1)::BIGINT AS pos, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS k, count(*) OVER (PARTITION BY conv_id) AS n FROM t)
SELECT node, pos, (pos + n - k + 1)::BIGINT AS pop, CASE WHEN k > 1 THEN pos - 1 END AS parent_pos, (k - 1)::INT AS depth FROM r""")
def _(s, d):
    return sq.tree_sequence(_conv_paths(s, d))


_CLASS = f""", cls AS (SELECT e.src, e.dst, CASE WHEN {gs.TREE} THEN 'tree' WHEN a.pos < b.pos AND b.pos < a.pop THEN 'forward' WHEN b.pos < a.pos AND a.pos < b.pop THEN 'back'
  WHEN a.pop <= b.pos THEN 'forward_cross' ELSE 'cross' END AS cls FROM e JOIN d_seq a ON a.vid = e.src JOIN d_seq b ON b.vid = e.dst)"""


@query("edge_classes", _with(gs.sequence_ctes(KEY) + _CLASS, "SELECT src, dst, cls FROM cls"))
def _(s, d):
    return sq.classify_edges(graph(s, d, KEY), sq.sequence(s, d, KEY)).select("src", "dst", "cls")


@query("split_edges", _with(gs.sequence_ctes(HAND), f"SELECT e.src, e.dst, {gs.TREE} AS is_tree FROM e JOIN d_seq a ON a.vid = e.src JOIN d_seq b ON b.vid = e.dst"))
def _(s, d):
    return sq.split_edges(graph(s, d, HAND), sq.sequence(s, d, HAND)).select("src", "dst", "is_tree")


@query("back_edge_share", _with(gs.sequence_ctes(HAND) + _CLASS, "SELECT count(*) FILTER (WHERE cls = 'back')::BIGINT AS back, count(*)::BIGINT AS edges, round(count(*) FILTER (WHERE cls = 'back')::DOUBLE / count(*)::DOUBLE, 9) AS share FROM cls"))
def _(s, d):
    return cost.back_edge_share(sq.classify_edges(graph(s, d, HAND), sq.sequence(s, d, HAND)))


@query("coverage", _with(gs.sequence_ctes(CITES), "SELECT count(*)::BIGINT AS n, count(*) FILTER (WHERE parent_pos IS NULL)::BIGINT AS trees, count(parent_pos)::BIGINT AS covered FROM d_seq"))
def _(s, d):
    return sq.coverage(sq.sequence(s, d, CITES))


@query("tree_bounds", _with(gs.scc_ctes(NAV) + ", " + gs.steps("d", gs.BY_DST, gs.TWO_PHASE),
       """SELECT (SELECT count(*) FROM v WHERE vid NOT IN (SELECT dst FROM e))::BIGINT AS zero_in,
(SELECT count(*) FROM (SELECT scc FROM scc EXCEPT SELECT b.scc FROM e JOIN scc a ON a.vid = e.src JOIN scc b ON b.vid = e.dst WHERE a.scc <> b.scc))::BIGINT AS source_scc,
(SELECT count(*) FROM d_seq WHERE parent_pos IS NULL)::BIGINT AS trees"""))  # fmt: skip
def _(s, d):
    return sq.tree_count_bounds(graph(s, d, NAV), sq.sequence(s, d, NAV))


@query("tree_bounds_witnesses", " UNION ALL ".join(
    f"SELECT * FROM (WITH RECURSIVE {gs.tree_count_ctes(n)}, {gs.scc_ctes(n).removeprefix(gs.graph_ctes(n) + ', ')}, "
    "entered AS (SELECT DISTINCT b.scc FROM e JOIN scc a ON a.vid = e.src JOIN scc b ON b.vid = e.dst WHERE a.scc <> b.scc) "
    f"SELECT '{n}' AS graph, zero_in, (SELECT count(DISTINCT scc) FROM scc WHERE scc NOT IN (SELECT scc FROM entered))::BIGINT AS source_scc, trees FROM counts)" for n in ("part_next_mid", "knn2")))
def _(s, d):
    return workloads.bounds(s, d)


@query("double_clock", _with(gs.sequence_ctes(CITES), "SELECT vid, 2 * pos - depth AS left_tick, 2 * pop - 1 - depth AS right_tick FROM d_seq"))
def _(s, d):
    return sq.double_clock(sq.sequence(s, d, CITES))


@query("parent_from_intervals", _with(gs.sequence_ctes(HAND), "SELECT pos, parent_pos FROM d_seq"))
def _(s, d):
    return sq.derive_parent(sq.sequence(s, d, HAND))


@query("subtree_sizes", _with(gs.sequence_ctes(NAV), "SELECT vid, pop - pos AS size, depth FROM d_seq"))
def _(s, d):
    return sq.subtree_sizes(sq.sequence(s, d, NAV))


@query("subtree_of", _with(gs.sequence_ctes(KEY), "SELECT b.vid, b.pos FROM d_seq a JOIN d_seq b ON b.pos >= a.pos AND b.pos < a.pop WHERE a.vid = 7"))
def _(s, d):
    return sq.subtree(sq.sequence(s, d, KEY), 7).select("vid", "pos")


@query("descendant_pairs", _with(gs.sequence_ctes(NAV), "SELECT e.src AS a, e.dst AS b, b.pos >= a.pos AND b.pos < a.pop AS below FROM e JOIN d_seq a ON a.vid = e.src JOIN d_seq b ON b.vid = e.dst"))
def _(s, d):
    return sq.is_descendant(sq.sequence(s, d, NAV), graph(s, d, NAV).edges.select(F.col("src").alias("a"), F.col("dst").alias("b")))


@query("next_after", _with(gs.sequence_ctes(HAND), "SELECT a.vid, a.pop, b.vid AS next_vid FROM d_seq a LEFT JOIN d_seq b ON b.pos = a.pop"))
def _(s, d):
    return sq.next_after(sq.sequence(s, d, HAND))


@query("relabelled", _with(gs.sequence_ctes(CITES), "SELECT a.pos AS src, b.pos AS dst FROM e JOIN d_seq a ON a.vid = e.src JOIN d_seq b ON b.vid = e.dst"))
def _(s, d):
    q = sq.sequence(s, d, CITES).seq.select("vid", F.col("pos").alias("rank"))
    return graphs.relabel(graph(s, d, CITES), q).edges.select("src", "dst")


_LAWS = "('position_range'), ('position_unique'), ('pop_after_pos'), ('nested_in_parent'), ('parent_is_edge'), ('no_forward_cross'), ('roots_at_depth_zero')"


def _zero_laws(laws: str = _LAWS) -> str:
    return f"SELECT law, 0::BIGINT AS violations FROM (VALUES {laws}) t(law)"


query("seq_violations_part_next", _zero_laws())(lambda s, d: sq.validate(graph(s, d, "part_next"), sq.sequence(s, d, "part_next")))
query("seq_violations_knn2", _zero_laws())(lambda s, d: sq.validate(graph(s, d, KNN), sq.sequence(s, d, KNN)))


@query("semi_external_violations", _zero_laws())
def _(s, d):
    return sq.validate(graph(s, d, CITES), sq.sequence(s, d, CITES, tier="semi_external"))


@query("block_tier_violations", _zero_laws(_LAWS.replace("('no_forward_cross'), ", "")))
def _(s, d):
    return sq.validate(graph(s, d, PART), sq.sequence(s, d, PART, tier="block", blocks=4)).filter("law <> 'no_forward_cross'")


@query("vertex_checksum", _with(gs.graph_ctes("part_next"), "SELECT count(*)::BIGINT AS n, sum(vid)::BIGINT AS vids, (count(*) * (count(*) - 1) / 2)::BIGINT AS positions FROM v"))
def _(s, d):
    return sq.sequence(s, d, "part_next").seq.agg(F.count(F.lit(1)).alias("n"), F.sum("vid").alias("vids"), F.sum("pos").alias("positions"))


# ------------------------------------------------------------------------------- traversal


def _one_run(name: str, lists: str, source: int) -> str:
    return _with(gs.sequence_ctes(name) + "," + gs.steps("t", lists, f"SELECT [{source}::BIGINT]"), "SELECT i AS step, vid FROM t_run")


for _visit, _lists in (("sf", gs.TREE_FIRST), ("af", gs.LIST_FIRST), ("ordered", gs.BY_DST)):
    for _name, _source in ((KEY, 42), (HAND, 77)):
        query(f"{_visit}_order" if _name == KEY else f"{_visit}_order_handoff", _one_run(_name, _lists, _source))(
            lambda s, d, v=_visit, n=_name, x=_source: traverse.traverse(sq.sequence(s, d, n), [x], v).select("step", "vid")
        )


@query("classic_order", _with(gs.graph_ctes(KEY) + "," + gs.steps("t", gs.BY_DST, "SELECT [42::BIGINT]"), "SELECT i AS step, vid FROM t_run"))
def _(s, d):
    g = graph(s, d, KEY)
    return traverse.traverse_classic(g, orders.order_original(g), [42]).select("step", "vid")


@query("tree_walk", _with(_COMMERCE, """, src AS (SELECT path AS top, node AS run, pos AS lo FROM p WHERE node LIKE 'n%')
SELECT s.run, p.pos - s.lo AS step, p.node FROM src s JOIN p ON len(p.path) >= len(s.top) AND p.path[1:len(s.top)] = s.top"""))
def _(s, d):
    seq = materialize(sq.tree_sequence(_commerce_paths(s, d)), "tree")
    return traverse.traverse_tree(seq, seq.filter("node LIKE 'n%'").select("node"))


@query("replay_all", _with(gs.sequence_ctes(CITES), "SELECT pos AS step, vid FROM d_seq"))
def _(s, d):
    return traverse.traverse_all(sq.sequence(s, d, CITES))


_SAMPLE = """WITH t AS (SELECT vid, rep, md5(vid::VARCHAR || '/1/' || rep::VARCHAR) AS ticket FROM v, (SELECT unnest(range(0, {r}))::BIGINT AS rep)),
k AS (SELECT *, row_number() OVER (PARTITION BY rep ORDER BY ticket, vid) AS i FROM t)"""


@query("sample_sources", "WITH " + gs.graph_ctes(PART) + ", " + _SAMPLE.format(r=10)[5:] + " SELECT (rep * 100 + i - 1)::BIGINT AS run, rep, vid FROM k WHERE i <= 100")
def _(s, d):
    return traverse.sample_sources(graph(s, d, PART), 100, 10)


_REACHED = "SELECT DISTINCT b AS vid FROM r WHERE a IN ({a})"


def _reach_sql(name: str, sources: str) -> str:
    return _with(gs.graph_ctes(name) + f", r(b) AS (SELECT vid FROM v WHERE vid IN ({sources}) UNION SELECT e.dst FROM r JOIN e ON e.src = r.b)", "SELECT b AS vid FROM r")


@query("reach_sf", _reach_sql(PART, "100, 200, 300"))
def _(s, d):
    return traverse.traverse(sq.sequence(s, d, PART), [100, 200, 300], "sf").select("vid").distinct()


@query("reach_frontier", _reach_sql(PART, "100, 200, 300"))
def _(s, d):
    q = sq.sequence(s, d, PART)
    return relational.reach(q, q.seq.filter("vid IN (100, 200, 300)").select("vid"))


@query("reach_block_tier", _reach_sql(PART, "100, 200, 300"))
def _(s, d):
    q = sq.sequence(s, d, PART, tier="block", blocks=4)
    return relational.reach(q, q.seq.filter("vid IN (100, 200, 300)").select("vid"))


@query("reach_bfs", _with(gs.graph_ctes(KEY) + ", r(vid, hops) AS (SELECT vid, 0::BIGINT FROM v WHERE vid = 42 UNION SELECT e.dst, hops + 1 FROM r JOIN e ON e.src = r.vid WHERE hops < 100)", "SELECT vid, min(hops)::BIGINT AS hops FROM r GROUP BY vid"))
def _(s, d):
    g = graph(s, d, KEY)
    return relational.reach_bfs(g, g.vertices.filter("vid = 42"))


@query("reach_pairs", _with(gs.closure(NAV), ", p AS (SELECT DISTINCT src AS a, (src * 7 + 3) % 300 AS b FROM e) SELECT p.a, p.b, (p.a, p.b) IN (SELECT (a, b) FROM r) AS reaches FROM p WHERE p.b IN (SELECT vid FROM v)"))
def _(s, d):
    pairs = graph(s, d, NAV).edges.select(F.col("src").alias("a"), ((F.col("src") * 7 + 3) % 300).alias("b")).distinct()
    return relational.reachable(sq.sequence(s, d, NAV), pairs)


# ------------------------------------------------------------------------------- applications

query("scc_replay", _with(gs.scc_ctes(NAV), "SELECT vid, scc FROM scc"))(lambda s, d: scc.scc_replay(sq.sequence(s, d, NAV)))
query("scc_replay_knn2", _with(gs.scc_ctes(KNN), "SELECT vid, scc FROM scc"))(lambda s, d: scc.scc_replay(sq.sequence(s, d, KNN)))
query("scc_guarded", _with(gs.scc_ctes(KNN), "SELECT vid, scc FROM scc"))(lambda s, d: scc.scc_guarded(sq.sequence(s, d, KNN)))
query("scc_classic", _with(gs.scc_ctes(KNN), "SELECT vid, scc FROM scc"))(lambda s, d: scc.scc_classic(graph(s, d, KNN), orders.order_original(graph(s, d, KNN))))
query("scc_fwbw", _with(gs.scc_ctes(NAV), "SELECT vid, scc FROM scc"))(lambda s, d: scc.scc_fwbw(graph(s, d, NAV)))
query("scc_sizes", _with(gs.scc_ctes(KNN), "SELECT n::BIGINT AS size, count(*)::BIGINT AS components FROM (SELECT scc, count(*) AS n FROM scc GROUP BY scc) GROUP BY n"))(
    lambda s, d: scc.scc_sizes(scc.scc_replay(sq.sequence(s, d, KNN)))
)
query("condensation", _with(gs.scc_ctes(KNN), "SELECT DISTINCT a.scc AS src, b.scc AS dst FROM e JOIN scc a ON a.vid = e.src JOIN scc b ON b.vid = e.dst WHERE a.scc <> b.scc"))(
    lambda s, d: scc.condense(graph(s, d, KNN), scc.scc_replay(sq.sequence(s, d, KNN)))
)
_UND: dict = {}
on_release(_UND.clear)


def _undirected(s, d, name=NAV):
    key = (s.sparkContext.applicationId, d, name)
    if key not in _UND:
        g = graphs.stored(symmetrize(graph(s, d, name)), "sym")
        _UND[key] = (g, sq.build_sequence(g))
    return _UND[key]


_BR = _with(gs.bridge_ctes(NAV), "SELECT u, v FROM br")
query("bridges_replay", _BR)(lambda s, d: bridges.bridges_replay(_undirected(s, d)[1]))
query("bridges_prefix", _BR)(lambda s, d: bridges.bridges_prefix(_undirected(s, d)[1]))
query("bridges_xor", _BR)(lambda s, d: bridges.bridges_xor(_undirected(s, d)[1]))
query("bridges_classic", _BR)(lambda s, d: bridges.bridges_classic(_undirected(s, d)[0], orders.order_original(_undirected(s, d)[0])))
query("bridges_certificate", _BR)(lambda s, d: bridges.bridges_certificate(graph(s, d, NAV), buckets=5))
query("no_bridges_cust_supp", "SELECT 0::BIGINT AS bridges")(lambda s, d: bridges.bridges_prefix(_undirected(s, d, "cust_supp")[1]).agg(F.count(F.lit(1)).alias("bridges")))

_CUT = gs.graph_ctes(NAV) + """
, bw AS (SELECT src AS a, dst AS b FROM e UNION SELECT dst, src FROM e),
w(x, a, b) AS (SELECT x.vid, y.vid, y.vid FROM v x JOIN v y ON x.vid <> y.vid WHERE y.vid IN (SELECT b FROM bw WHERE a = x.vid)
  UNION SELECT w.x, w.a, bw.b FROM w JOIN bw ON bw.a = w.b WHERE bw.b <> w.x)"""
query("articulation_points", _with(_CUT, "SELECT DISTINCT m.a AS vid FROM bw m JOIN bw n ON m.a = n.a AND m.b < n.b WHERE (m.a, m.b, n.b) NOT IN (SELECT (x, a, b) FROM w)"))(
    lambda s, d: bridges.articulation_points(_undirected(s, d)[1])
)
query("biconnected", _with(f"""{gs.graph_ctes(NAV).replace("e AS (", "e0 AS (")}, e AS (SELECT src, dst FROM e0 UNION SELECT dst, src FROM e0),{gs.steps("d", gs.BY_DST, gs.TWO_PHASE)},
p AS (SELECT x.pos AS i, y.pos AS j, x.parent_pos AS up FROM e JOIN d_seq x ON x.vid = e.src JOIN d_seq y ON y.vid = e.dst),
low AS (SELECT x.pos, x.parent_pos, least(x.pos, min(p.j)) AS low FROM d_seq x JOIN p ON p.i >= x.pos AND p.i < x.pop AND NOT (p.i = x.pos AND p.j = x.parent_pos) GROUP BY x.pos, x.parent_pos
  UNION ALL SELECT x.pos, x.parent_pos, x.pos FROM d_seq x WHERE NOT EXISTS (SELECT 1 FROM p WHERE p.i >= x.pos AND p.i < x.pop AND NOT (p.i = x.pos AND p.j = x.parent_pos))),
head AS (SELECT s.pos, s.pop FROM low JOIN d_seq s ON s.pos = low.pos WHERE low.parent_pos IS NOT NULL AND low.low >= low.parent_pos),
blk AS (SELECT s.pos, s.vid, max(h.pos) AS block FROM d_seq s JOIN head h ON s.pos >= h.pos AND s.pos < h.pop GROUP BY ALL)""",
    "SELECT DISTINCT least(a.vid, b.vid) AS u, greatest(a.vid, b.vid) AS v, a.block FROM p JOIN blk a ON a.pos = p.i JOIN d_seq b ON b.pos = p.j WHERE p.j < p.i"))(lambda s, d: bridges.biconnected(_undirected(s, d)[1]))
query("wcc", _with(gs.wcc_ctes(CITES), "SELECT vid, comp FROM wcc"))(lambda s, d: wcc(graph(s, d, CITES).vertices, graph(s, d, CITES).edges))
query("back_edges", _with(gs.sequence_ctes(KEY) + _CLASS, "SELECT src, dst FROM cls WHERE cls = 'back'"))(lambda s, d: bridges.back_edges(graph(s, d, KEY), sq.sequence(s, d, KEY)))
query("has_cycle", _with(gs.closure(NAV), "SELECT count(*) > 0 AS has_cycle FROM e JOIN r ON r.a = e.dst AND r.b = e.src"))(lambda s, d: bridges.has_cycle(graph(s, d, NAV), sq.sequence(s, d, NAV)))


@query("topo_valid", _with(gs.graph_ctes("doc_cites"), "SELECT count(*)::BIGINT AS n, (SELECT count(*) FROM e)::BIGINT AS forward, (count(*) * (count(*) - 1) / 2)::BIGINT AS ranks FROM v"))
def _(s, d):
    g = graph(s, d, "doc_cites")
    t = materialize(bridges.topo_order(sq.sequence(s, d, "doc_cites")), "topo")
    fwd = g.edges.join(t.withColumnsRenamed({"vid": "src", "rank": "a"}), "src").join(t.withColumnsRenamed({"vid": "dst", "rank": "b"}), "dst").filter("a < b").agg(F.count(F.lit(1)).alias("forward"))
    return t.agg(F.count(F.lit(1)).alias("n"), F.sum("rank").alias("ranks")).crossJoin(fwd)


@query("match_path", _with(gs.graph_ctes(CITES), "SELECT a.src AS v0, a.dst AS v1, b.dst AS v2 FROM e a JOIN e b ON b.src = a.dst WHERE a.src % 2 = 0 AND b.dst % 2 = 1"))
def _(s, d):
    g = graph(s, d, CITES)
    return bridges.match_path(g, [g.vertices.filter("vid % 2 = 0"), g.vertices, g.vertices.filter("vid % 2 = 1")])


# ------------------------------------------------------------------------------- dynamic

_TREE_POS = _COMMERCE + ", q AS (SELECT p.node, p.pos, (p.pos + sz.n)::BIGINT AS pop, p.path FROM p JOIN sz ON sz.path = p.path)"


@query("forward_cross", _with(gs.sequence_ctes(NAV), "SELECT a.vid AS src, b.vid AS dst, a.pop <= b.pos AS forward_cross FROM d_seq a JOIN d_seq b ON b.vid = (a.vid * 13 + 5) % 300 AND a.vid <> b.vid"))
def _(s, d):
    q = sq.sequence(s, d, NAV)
    pairs = q.seq.select(F.col("vid").alias("src"), ((F.col("vid") * 13 + 5) % 300).alias("dst")).filter("src <> dst")
    return dynamic.forward_cross(q, pairs)


_LCA = _with(gs.sequence_ctes(NAV), """, pr AS (SELECT x.vid AS a, y.vid AS b, x.pos AS pa, y.pos AS pb FROM d_seq x JOIN d_seq y ON y.vid = (x.vid * 3 + 1) % 300),
t AS (SELECT pr.a, pr.b, max(z.pos) AS pos FROM pr LEFT JOIN d_seq z ON z.pos <= least(pa, pb) AND z.pop > greatest(pa, pb) GROUP BY pr.a, pr.b)
SELECT t.a, t.b, z.vid AS lca FROM t LEFT JOIN d_seq z USING (pos)""")


def _lca_pairs(q):
    return q.seq.select(F.col("vid").alias("a"), ((F.col("vid") * 3 + 1) % 300).alias("b"))


query("lca_pairs", _LCA)(lambda s, d: dynamic.lca(sq.sequence(s, d, NAV), _lca_pairs(sq.sequence(s, d, NAV))))
query("lca_pairs_join", _LCA)(lambda s, d: dynamic.lca(sq.sequence(s, d, NAV), _lca_pairs(sq.sequence(s, d, NAV)), limit=0))

# The same deterministic patches in both engines: a third of the edges go, new ones come.
_GONE, _NEW = "(src + 2 * dst) % 3 = 0", "SELECT vid AS src, (vid * 5 + 7) % 300 AS dst FROM v WHERE vid % 4 = 0"


def _patched(s, d, deletes=True, inserts=True):
    g, q = graph(s, d, NAV), sq.sequence(s, d, NAV)
    if deletes:
        q = dynamic.delete_edges(q, g.edges.filter(_GONE).select("src", "dst"))
    if inserts:
        new = g.vertices.filter("vid % 4 = 0").select(F.col("vid").alias("src"), ((F.col("vid") * 5 + 7) % 300).alias("dst"))
        q = dynamic.insert_edges(q, new)
    return q


def _reach_patched(e2: str) -> str:
    return _with(gs.graph_ctes(NAV) + f", e2 AS ({e2}), r(b) AS (SELECT vid FROM v WHERE vid % 50 = 1 UNION SELECT e2.dst FROM r JOIN e2 ON e2.src = r.b)", "SELECT b AS vid FROM r WHERE b IN (SELECT vid FROM v)")


def _reach50(q):
    return relational.reach(q, q.seq.filter("vid % 50 = 1").select("vid"))


query("insert_reach", _reach_patched(f"SELECT src, dst FROM e UNION ALL {_NEW}"))(lambda s, d: _reach50(_patched(s, d, deletes=False)))
query("delete_reach", _reach_patched(f"SELECT src, dst FROM e WHERE NOT ({_GONE})"))(lambda s, d: _reach50(_patched(s, d, inserts=False)))
query("update_reach", _reach_patched(f"SELECT src, dst FROM e WHERE NOT ({_GONE}) UNION ALL {_NEW}"))(lambda s, d: _reach50(_patched(s, d)))
query("update_reach_sf", _reach_patched(f"SELECT src, dst FROM e WHERE NOT ({_GONE}) UNION ALL {_NEW}"))(
    lambda s, d: (lambda q: traverse.traverse(q, q.seq.filter("vid % 50 = 1").select("vid"), "sf").select("vid").distinct())(_patched(s, d))
)


@query("vertex_append", _with(gs.graph_ctes(NAV), "SELECT 1000 + i AS vid, (SELECT count(*) FROM v) + i AS pos, (SELECT count(*) FROM v) + i + 1 AS pop FROM (SELECT unnest(range(0, 10)) AS i)"))
def _(s, d):
    new = s.range(1000, 1010).select(F.col("id").alias("vid"))
    return dynamic.insert_vertices(sq.sequence(s, d, NAV), new).seq.filter("vid >= 1000").select("vid", "pos", "pop")


@query("vertex_delete_reach", _with(gs.graph_ctes(NAV) + ", r(b) AS (SELECT vid FROM v WHERE vid % 50 = 1 AND vid % 7 <> 0 UNION SELECT e.dst FROM r JOIN e ON e.src = r.b WHERE e.dst % 7 <> 0)", "SELECT b AS vid FROM r"))
def _(s, d):
    q = sq.sequence(s, d, NAV)
    return _reach50(dynamic.delete_vertices(q, q.seq.filter("vid % 7 = 0").select("vid")))


@query("scc_guarded_patched", _with(gs.graph_ctes(NAV) + f", e2 AS (SELECT src, dst FROM e WHERE NOT ({_GONE}) UNION {_NEW}), r(a, b) AS (SELECT vid, vid FROM v UNION SELECT r.a, e2.dst FROM r JOIN e2 ON e2.src = r.b WHERE e2.dst IN (SELECT vid FROM v))", "SELECT x.a AS vid, min(x.b) AS scc FROM r x JOIN r y ON x.a = y.b AND x.b = y.a GROUP BY x.a"))
def _(s, d):
    return scc.scc_guarded(_patched(s, d))


_DECAY = _with(gs.sequence_ctes(NAV), f"""SELECT (SELECT count(*) FROM v)::BIGINT AS vertices,
(SELECT count(*) FROM e JOIN d_seq a ON a.vid = e.src JOIN d_seq b ON b.vid = e.dst WHERE {_GONE} AND {gs.TREE})::BIGINT AS cuts,
(SELECT count(*) FROM ({_NEW}) n WHERE n.dst IN (SELECT vid FROM v))::BIGINT AS inserted, 0::BIGINT AS appended""")


@query("decay", _DECAY)
def _(s, d):
    return dynamic.decay(_patched(s, d)).select("vertices", "cuts", "inserted", "appended")


def _repaired(s, d):
    q = sq.sequence(s, d, NAV)
    roots = [r["vid"] for r in q.seq.filter("parent_pos IS NULL").orderBy("pos").select("vid").limit(4).collect()]
    return q, dynamic.repair(q, (roots[0], roots[3])), (roots[0], roots[3])


@query("repair_valid", _zero_laws())
def _(s, d):
    _, q, edge = _repaired(s, d)
    g = graph(s, d, NAV)
    more = g.edges.unionByName(s.createDataFrame([(edge[0], edge[1], 999, 1.0, 1)], g.edges.schema))
    return sq.validate(graphs.Graph(g.vertices, more), q)


@query("shift_cost")
def _(s, d):
    before, after, _ = _repaired(s, d)
    return dynamic.shift_cost(before, after)


@query("repair_delete_valid", _zero_laws())
def _(s, d):
    g, q = graph(s, d, NAV), sq.sequence(s, d, NAV)
    up = q.seq.select(F.col("pos").alias("parent_pos"), F.col("vid").alias("p"))
    row = q.seq.filter("parent_pos IS NOT NULL").join(up, "parent_pos").orderBy(F.desc(F.col("pop") - F.col("pos")), "pos").first()
    kept = graphs.Graph(g.vertices, g.edges.filter(~((F.col("src") == row["p"]) & (F.col("dst") == row["vid"]))))
    return sq.validate(kept, dynamic.repair_delete(q, (row["p"], row["vid"])))


@query("rebuilt_edges", _with(gs.graph_ctes(NAV), f"SELECT src, dst FROM e WHERE NOT ({_GONE}) UNION SELECT src, dst FROM ({_NEW}) WHERE dst IN (SELECT vid FROM v)"))
def _(s, d):
    q = dynamic.rebuild(_patched(s, d))
    return dynamic.current_edges(q).select("src", "dst")


query("maintenance_comparison")(lambda s, d: workloads.maintenance_experiment(s, d))

# ------------------------------------------------------------------------------- orders

_DEG = ", dg AS (SELECT vid, coalesce(k, 0)::BIGINT AS od FROM v LEFT JOIN (SELECT src, count(*) AS k FROM e GROUP BY src) ON src = vid), mean AS (SELECT sum(od)::DOUBLE / count(*) AS m FROM dg)"


def _order_sql(by: str) -> str:
    return _with(gs.graph_ctes(PART) + _DEG, f"SELECT vid, (row_number() OVER (ORDER BY {by}) - 1)::BIGINT AS rank FROM dg, mean")


for _o, _by in (("original", "vid"), ("degree", "od DESC, vid"), ("hub_cluster", "od <= m, vid"), ("hub_sort", "CASE WHEN od > m THEN -od ELSE 1 END, vid"), ("random", "md5(vid::VARCHAR || '/1'), vid")):
    query(f"order_{_o}", _order_sql(_by))(lambda s, d, o=_o: orders.ORDERS[o](graph(s, d, PART)))
query("order_sequence", _with(gs.sequence_ctes(HAND), "SELECT vid, pos AS rank FROM d_seq"))(lambda s, d: orders.order_sequence(graph(s, d, HAND)))
query("order_window")(lambda s, d: orders.order_window(graph(s, d, PART)))
query("order_community")(lambda s, d: orders.order_community(graph(s, d, KNN)))
for _o in ("window", "community"):
    query(f"order_{_o}_is_permutation", _with(gs.graph_ctes(KNN), "SELECT count(*)::BIGINT AS n, sum(vid)::BIGINT AS vids, (count(*) * (count(*) - 1) / 2)::BIGINT AS ranks FROM v"))(
        lambda s, d, o=_o: orders.ORDERS[o](graph(s, d, KNN)).agg(F.count_distinct("rank").alias("n"), F.sum("vid").alias("vids"), F.sum("rank").alias("ranks"))
    )

# ------------------------------------------------------------------------------- measures

_RANK = ", rk AS (SELECT vid, row_number() OVER (ORDER BY vid) - 1 AS rank FROM v), er AS (SELECT a.rank AS rs, b.rank AS rd FROM e JOIN rk a ON a.vid = e.src JOIN rk b ON b.vid = e.dst)"


@query("edge_window_score", _with(gs.graph_ctes(PART) + _RANK, "SELECT count(*) FILTER (WHERE abs(rs - rd) <= 5)::BIGINT AS near, count(*)::BIGINT AS edges FROM er"))
def _(s, d):
    g = graph(s, d, PART)
    return cost.edge_window_score(g, orders.order_original(g), 5)


@query("pair_window_score", _with(gs.graph_ctes(PART) + _RANK, "SELECT ((SELECT count(*) FROM er WHERE abs(rs - rd) BETWEEN 1 AND 5) + (SELECT count(*) FROM er x JOIN er y ON x.rs = y.rs AND y.rd - x.rd BETWEEN 1 AND 5))::BIGINT AS score"))
def _(s, d):
    g = graph(s, d, PART)
    return cost.pair_window_score(g, orders.order_original(g), 5)


_VISITS = gs.sequence_ctes(KEY) + "," + gs.steps("t", gs.TREE_FIRST, "SELECT [42::BIGINT]") + ", vis AS (SELECT r.i AS step, q.pos FROM t_run r JOIN d_seq q USING (vid))"


def _sf_trace(s, d, name=KEY, source=42):
    return traverse.trace(sq.sequence(s, d, name), [source], "sf")


@query("locality_profile", _with(_VISITS, """, m AS (SELECT step, pos, pos // 4 AS ln, lag(pos) OVER (ORDER BY step) AS p, lag(pos // 4) OVER (ORDER BY step) AS l FROM vis)
SELECT 42::BIGINT AS run, coalesce(sum(abs(pos - p)), 0)::BIGINT AS total_gap, count(*) FILTER (WHERE ln <> l)::BIGINT AS switches, count(DISTINCT ln)::BIGINT AS lines FROM m"""))
def _(s, d):
    return cost.locality_profile(_sf_trace(s, d), 4)


@query("sequential_share", _with(_VISITS, ", m AS (SELECT pos, lag(pos) OVER (ORDER BY step) AS p FROM vis) SELECT 42::BIGINT AS run, count(*)::BIGINT AS visits, count(*) FILTER (WHERE pos = p + 1)::BIGINT AS forward FROM m"))
def _(s, d):
    return cost.sequential_share(_sf_trace(s, d))


# Each visited vertex tests all its edges once: at the tree site its children, at the list site the rest. A test is
# true where the run's parent of the target is that vertex.
@query("condition_rates", _with(_VISITS, f""", te AS (SELECT CASE WHEN {gs.TREE} THEN 't' ELSE 'l' END AS site, coalesce(y.parent_pos = x.pos, false) AS taken
FROM e JOIN d_seq a ON a.vid = e.src JOIN d_seq b ON b.vid = e.dst JOIN t_seq x ON x.vid = e.src JOIN t_seq y ON y.vid = e.dst)
SELECT site, count(*)::BIGINT AS tests, round(avg(taken::INT::DOUBLE) * 100, 6) AS true_pct FROM te GROUP BY site"""))
def _(s, d):
    return cost.condition_rates(_sf_trace(s, d))


def _trace_of_columns(s, d):
    """A made-up trace with one row per line item: positions are parts, outcomes the return flag."""
    return table(s, d, "lineitem").select(
        (F.col("l_suppkey") % 5).alias("run"), F.row_number().over(Window.partitionBy(F.col("l_suppkey") % 5).orderBy("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")).cast("long").alias("step"),
        F.col("l_partkey").alias("pos"), F.when(F.col("l_linestatus") == "F", "t").otherwise("l").alias("site"), (F.col("l_returnflag") == "R").alias("taken"),
    )


_TRACE = """tr AS (SELECT l_suppkey % 5 AS run, row_number() OVER (PARTITION BY l_suppkey % 5 ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey) AS step, l_partkey AS pos,
CASE WHEN l_linestatus = 'F' THEN 't' ELSE 'l' END AS site, l_returnflag = 'R' AS taken FROM lineitem)"""


@query("direct_mapped_misses", _with(_TRACE, ", m AS (SELECT run, pos * 16 // 64 AS ln, lag(pos * 16 // 64) OVER (PARTITION BY run, (pos * 16 // 64) % 32 ORDER BY step) AS p FROM tr) SELECT run, count(*)::BIGINT AS touches, count(*) FILTER (WHERE p IS DISTINCT FROM ln)::BIGINT AS misses FROM m GROUP BY run"))
def _(s, d):
    return cost.direct_mapped_misses(cost.vertex_lines(_trace_of_columns(s, d)), 32)


@query("one_bit_misses", _with(_TRACE, ", m AS (SELECT run, taken, lag(taken, 1, false) OVER (PARTITION BY run, site ORDER BY step) AS p FROM tr) SELECT run, count(*)::BIGINT AS tests, count(*) FILTER (WHERE p <> taken)::BIGINT AS misses FROM m GROUP BY run"))
def _(s, d):
    return cost.one_bit_misses(_trace_of_columns(s, d))


# A counter and its misses as one number, 4 * misses + state, folded over the outcomes of a site in order.
@query("two_bit_misses", _with(_TRACE, """, f AS (SELECT run, site, count(*) AS n, list_reduce(list_prepend(1::BIGINT, list(taken::INT::BIGINT ORDER BY step)), lambda a, x:
(a // 4 + CASE WHEN (a % 4 >= 2) <> (x = 1) THEN 1 ELSE 0 END) * 4 + CASE WHEN x = 1 THEN least(a % 4 + 1, 3) ELSE greatest(a % 4 - 1, 0) END) AS z FROM tr GROUP BY run, site)
SELECT run, sum(n)::BIGINT AS tests, sum(z // 4)::BIGINT AS misses FROM f GROUP BY run"""))
def _(s, d):
    return cost.two_bit_misses(_trace_of_columns(s, d))


_RESULTS = "res AS (SELECT r_name AS graph, o_orderpriority AS config, round(avg(o_totalprice), 4) AS seconds, count(*)::DOUBLE AS order_seconds FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL)"


def _results(s, d):
    """A results table of the experiments' shape, made from orders: region as graph, priority as configuration."""
    t = lambda n: table(s, d, n)
    j = t("orders").join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.groupBy(F.col("r_name").alias("graph"), F.col("o_orderpriority").alias("config")).agg(F.round(F.avg("o_totalprice"), 4).alias("seconds"), F.count(F.lit(1)).cast("double").alias("order_seconds"))


@query("speedup_table", _with(_RESULTS, "SELECT a.config, round(avg(b.seconds / a.seconds), 6) AS speedup, round(avg(1 - a.seconds / b.seconds), 6) AS saving FROM res a JOIN res b ON a.graph = b.graph AND b.config = '1-URGENT' GROUP BY a.config"))
def _(s, d):
    return cost.compare(_results(s, d), "1-URGENT")


@query("win_counts", _with(_RESULTS, "SELECT config, count(*) FILTER (WHERE r = 1)::BIGINT AS wins FROM (SELECT *, rank() OVER (PARTITION BY graph ORDER BY seconds) AS r FROM res) GROUP BY config"))
def _(s, d):
    return cost.wins(_results(s, d))


@query("break_even", _with(_RESULTS, "SELECT a.graph, a.config, CASE WHEN b.seconds > a.seconds THEN ceil(a.order_seconds / (b.seconds - a.seconds))::BIGINT END AS runs FROM res a JOIN res b ON a.graph = b.graph AND b.config = '1-URGENT' WHERE a.config <> '1-URGENT'"))
def _(s, d):
    return cost.break_even(_results(s, d), "1-URGENT")


# ------------------------------------------------------------------------------- experiments

query("exp_ordering_times")(lambda s, d: workloads.ordering_times(s, d))
query("exp_ordering_community")(lambda s, d: workloads.community_times(s, d))
query("exp_traversal")(lambda s, d: workloads.traversal_times(s, d))
query("exp_misses")(lambda s, d: workloads.miss_table(s, d))
query("exp_condition_rates")(lambda s, d: workloads.condition_table(s, d))
query("exp_scc")(lambda s, d: workloads.scc_experiment(s, d))
query("exp_bridges")(lambda s, d: workloads.bridge_experiment(s, d))
query("exp_directed_undirected", " UNION ALL ".join(
    f"SELECT * FROM (WITH RECURSIVE {gs.tree_count_ctes(n)}, {gs.label_ctes()} SELECT '{n}' AS graph, n - trees AS covered_dir, n - (SELECT count(DISTINCT comp) FROM wcc)::BIGINT AS covered_undir FROM counts)"
    for n in workloads.GRAPHS))(lambda s, d: workloads.directed_undirected(s, d))
query("exp_dynamic")(lambda s, d: workloads.dynamic_experiment(s, d))
query("exp_order_updates")(lambda s, d: workloads.update_experiment(s, d))
query("exp_ablation")(lambda s, d: workloads.ablation(s, d))
query("exp_density")(lambda s, d: workloads.density(s, d))
query("exp_tree_best_case", "SELECT graph, 1.0::DOUBLE AS forward_share FROM (VALUES ('commerce_tree'), ('conv_chain')) t(graph)")(lambda s, d: workloads.tree_best_case(s, d))

# ------------------------------------------------------------------------------- streams and interval joins

query("stream_live_degrees", """WITH t AS (SELECT event_type, event_id, ts, user_id AS dst, lag(user_id) OVER w AS src, lag(user_id, 2) OVER w AS b, lag(user_id, 3) OVER w AS a FROM events WINDOW w AS (PARTITION BY event_type ORDER BY ts, event_id)),
u AS (SELECT 'i' AS op, src, dst, ts, event_id * 2 AS seqno FROM t WHERE src IS NOT NULL AND src <> dst
UNION ALL SELECT 'd', a, b, ts, event_id * 2 + 1 FROM t WHERE event_type = 'error' AND a IS NOT NULL AND a <> b),
z AS (SELECT src, dst, arg_max(op, (ts, seqno)) AS op FROM u GROUP BY src, dst)
SELECT src, count(*) FILTER (WHERE op = 'i')::BIGINT AS out_deg FROM z GROUP BY src""")(updates.live_degrees)

query("stream_handoff_counts", "SELECT strftime(ts, '%Y-%m-%d') AS day, event_type, count(*)::BIGINT AS n FROM events GROUP BY ALL")(updates.handoff_counts)
query("stream_session_sizes", """WITH a AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS b FROM events),
g AS (SELECT user_id, sum(b) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM a), z AS (SELECT user_id, k, count(*) AS n FROM g GROUP BY ALL)
SELECT user_id, count(*)::BIGINT AS sessions, max(n)::BIGINT AS largest FROM z GROUP BY user_id""")(updates.session_sizes)
query("stream_distinct_handoffs", "SELECT event_type, count(DISTINCT user_id)::BIGINT AS users FROM events GROUP BY event_type")(updates.distinct_handoffs)
query("stream_late_rows", """WITH f AS (SELECT CASE WHEN event_id % 100 = 0 THEN 4 ELSE least(5, greatest(1, month(ts) % 5 + 1)) END::INT AS file, CASE WHEN event_id % 100 = 0 THEN ts - INTERVAL 10 DAY ELSE ts END AS ts FROM events),
m AS (SELECT file, max(top) OVER (ORDER BY file ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS mark FROM (SELECT file, max(ts) AS top FROM f GROUP BY file))
SELECT file, count(*)::BIGINT AS n, count(*) FILTER (WHERE ts < mark - INTERVAL 1 DAY)::BIGINT AS late FROM f JOIN m USING (file) GROUP BY file""")(updates.late_rows)


@query("interval_join", _with(gs.sequence_ctes(HAND), "SELECT a.vid AS top, b.vid AS below FROM d_seq a JOIN d_seq b ON b.pos >= a.pos AND b.pos < a.pop WHERE a.depth >= 100"))
def _(s, d):
    q = sq.sequence(s, d, HAND).seq
    tops = q.filter("depth >= 100").select("pos", "pop", F.col("vid").alias("top"))
    return covering(q.select(F.col("pos").alias("at"), F.col("vid").alias("below")), tops, "at").select("top", "below")
