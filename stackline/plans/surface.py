"""The relational surface around a graph: one query per kind of operator, each stated in SQL as well.

Graphs here are the extractors of ``sources.graphs`` over the given tables; every plan is built from
DataFrame functions, so filters and columns reach the scans.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from stackline.plans import graph_sql as gs
from stackline.runtime import fresh_path, table
from stackline.sources import graphs
from stackline.sources.graphs import raw_edges

Query = Callable[[SparkSession, str], DataFrame]
_Q: dict[str, Query] = {}
_SQL: dict[str, str] = {}


def rel(name: str, sql: str | None = None):
    def put(f: Query) -> Query:
        _Q[f"rel_{name}"] = f
        if sql is not None:
            _SQL[f"rel_{name}"] = sql
        return f

    return put


def queries() -> dict[str, Query]:
    return dict(_Q)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)


_E = f"WITH e AS ({gs.RAW['part_next']}) "
_REVERSED = f"SELECT dst AS src, src AS dst FROM ({gs.RAW['part_next']})"
_W = f"WITH e AS ({gs.RAW['user_handoff']}) "


def _edges(s, d):
    return raw_edges(s, d, "part_next")


def _reversed(s, d):
    """The same edges the other way round: another graph on the same vertices."""
    return _edges(s, d).select(F.col("dst").alias("src"), F.col("src").alias("dst"))


def _hand(s, d):
    return raw_edges(s, d, "user_handoff")


def _shared(e):
    return e.join(e.select("src", F.col("dst").alias("y")), "src").filter("dst < y").groupBy(F.col("dst").alias("x"), "y").agg(F.count(F.lit(1)).alias("shared")).filter("shared >= 5")


# ------------------------------------------------------------------------------- sources and sinks


@rel("parquet_bucketed_round_trip", _E + "SELECT src, dst FROM e")
def _(s, d):
    """Written partitioned by a bucket of the source and sorted within, then read back."""
    path = fresh_path(s, "sink")
    e = _edges(s, d).withColumn("bucket", F.pmod("src", F.lit(4)))
    e.repartition("bucket").sortWithinPartitions("bucket", "src", "dst").write.partitionBy("bucket").parquet(path)
    return s.read.parquet(path).select("src", "dst")


@rel("edge_list_round_trip", _E + "SELECT src, dst, 1.0::DOUBLE AS w FROM e")
def _(s, d):
    path = fresh_path(s, "list")
    graphs.write_edge_list(_edges(s, d).withColumn("w", F.lit(1.0)), path)
    return graphs.read_edge_list(s, path)


@rel("adjacency_round_trip", _E + "SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY dst)::INT AS adj_ord FROM e")
def _(s, d):
    path = fresh_path(s, "adjacency")
    graphs.write_adjacency(graphs.normalize(_edges(s, d)), path)
    return graphs.read_adjacency(s, path)


@rel("csv_json_orc_round_trip", _E + "SELECT src, dst FROM e")
def _(s, d):
    e = _edges(s, d)
    for kind in ("csv", "json", "orc"):
        path = fresh_path(s, kind)
        e.write.format(kind).save(path)
        e = s.read.schema("src long, dst long").format(kind).load(path)
    return e


# ------------------------------------------------------------------------------- projection and filter


@rel("filters", "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_returnflag IN ('R', 'A') AND l_quantity BETWEEN 10 AND 12 AND l_linestatus IS NOT NULL AND l_shipdate >= TIMESTAMP '1998-01-01'")
def _(s, d):
    return table(s, d, "lineitem").filter(
        F.col("l_returnflag").isin("R", "A") & F.col("l_quantity").between(10, 12) & F.col("l_linestatus").isNotNull() & (F.col("l_shipdate") >= F.expr("TIMESTAMP_NTZ '1998-01-01 00:00:00'"))
    ).select("l_orderkey", "l_partkey", "l_quantity")


@rel("like_filters", "SELECT p_partkey, p_name FROM part WHERE p_type LIKE '%A%' AND regexp_matches(p_brand, '[13]$') AND p_name IS DISTINCT FROM 'x'")
def _(s, d):
    return table(s, d, "part").filter(F.col("p_type").like("%A%") & F.col("p_brand").rlike("[13]$") & ~F.col("p_name").eqNullSafe("x")).select("p_partkey", "p_name")


@rel("induced_subgraph", _E + "SELECT src, dst FROM e WHERE src IN (SELECT p_partkey FROM part WHERE p_size <= 25) AND dst IN (SELECT p_partkey FROM part WHERE p_size <= 25)")
def _(s, d):
    keep = table(s, d, "part").filter("p_size <= 25").select(F.col("p_partkey").alias("vid"))
    return graphs.induced(graphs.normalize(_edges(s, d)), keep).edges.select("src", "dst")


@rel("typed_edges", "SELECT kind, count(*)::BIGINT AS n FROM (SELECT src[1:1] || dst[1:1] AS kind FROM (" + gs.RAW["commerce_triples"] + ")) GROUP BY kind")
def _(s, d):
    e = raw_edges(s, d, "commerce_triples")
    return e.groupBy(F.concat(F.substring("src", 1, 1), F.substring("dst", 1, 1)).alias("kind")).agg(F.count(F.lit(1)).alias("n"))


# ------------------------------------------------------------------------------- joins


@rel("inner_join", _E + "SELECT a.src, a.dst, b.dst AS far FROM e a JOIN e b ON a.dst = b.src")
def _(s, d):
    e = _edges(s, d)
    return e.join(e.select(F.col("src").alias("dst"), F.col("dst").alias("far")), "dst").select("src", "dst", "far")


@rel("broadcast_join", "SELECT r_name, count(*)::BIGINT AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def _(s, d):
    """Nations and regions are fixed lists of 25 and 5 rows, whatever the scale."""
    n, r = table(s, d, "nation"), table(s, d, "region")
    return table(s, d, "customer").join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name").agg(F.count(F.lit(1)).alias("n"))


@rel("left_outer_join", _E + "SELECT p_partkey AS vid, count(dst)::BIGINT AS out_deg FROM part LEFT JOIN e ON src = p_partkey GROUP BY p_partkey")
def _(s, d):
    return table(s, d, "part").select(F.col("p_partkey").alias("vid")).join(_edges(s, d), F.col("vid") == F.col("src"), "left").groupBy("vid").agg(F.count("dst").alias("out_deg"))


@rel("full_outer_join", f"WITH a AS ({_REVERSED}), b AS ({gs.RAW['part_next']}) SELECT coalesce(a.src, b.src) AS src, coalesce(a.dst, b.dst) AS dst, a.src IS NOT NULL AS in_a, b.src IS NOT NULL AS in_b FROM a FULL JOIN b ON a.src = b.src AND a.dst = b.dst")
def _(s, d):
    a, b = _reversed(s, d).withColumn("x", F.lit(1)), _edges(s, d).withColumn("y", F.lit(1))
    return a.join(b, ["src", "dst"], "full").select("src", "dst", F.col("x").isNotNull().alias("in_a"), F.col("y").isNotNull().alias("in_b"))


@rel("semi_join", _E + "SELECT src, dst FROM e WHERE dst IN (SELECT src FROM e)")
def _(s, d):
    e = _edges(s, d)
    return e.join(e.select(F.col("src").alias("dst")).distinct(), "dst", "left_semi").select("src", "dst")


@rel("anti_join", _E + "SELECT DISTINCT dst AS vid FROM e WHERE dst NOT IN (SELECT src FROM e)")
def _(s, d):
    e = _edges(s, d)
    return e.select(F.col("dst").alias("vid")).distinct().join(e.select(F.col("src").alias("vid")), "vid", "left_anti")


@rel("tiny_product", "SELECT a.r_name AS a, b.r_name AS b FROM region a, region b WHERE a.r_regionkey < b.r_regionkey")
def _(s, d):
    """A product of two lists of five rows; nothing larger is ever crossed."""
    r = table(s, d, "region")
    a, b = r.select(F.col("r_name").alias("a"), F.col("r_regionkey").alias("x")), r.select(F.col("r_name").alias("b"), F.col("r_regionkey").alias("y"))
    return a.join(F.broadcast(b), F.col("x") < F.col("y")).select("a", "b")


@rel("asof_join", """SELECT o.event_id, last.event_id AS before FROM (SELECT * FROM events WHERE event_type = 'error') o
ASOF LEFT JOIN (SELECT * FROM events WHERE event_type <> 'error') last ON o.user_id = last.user_id AND last.ts <= o.ts""")
def _(s, d):
    """The last earlier non-error event of the user, by one window over the union of both sides."""
    e = table(s, d, "events").select("user_id", "ts", "event_id", (F.col("event_type") == "error").alias("err"))
    w = Window.partitionBy("user_id").orderBy("ts", F.col("err").cast("int"), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return e.withColumn("before", F.last(F.when(~F.col("err"), F.col("event_id")), True).over(w)).filter("err").select("event_id", "before")


@rel("shared_neighbours", _W + "SELECT a.dst AS x, b.dst AS y, count(*)::BIGINT AS shared FROM e a JOIN e b ON a.src = b.src AND a.dst < b.dst GROUP BY ALL HAVING count(*) >= 5")
def _(s, d):
    return _shared(_hand(s, d))


@rel("lateral_join", _E + "SELECT p.p_partkey AS vid, t.dst FROM part p, LATERAL (SELECT dst FROM e WHERE e.src = p.p_partkey ORDER BY dst LIMIT 2) t")
def _(s, d):
    """Per part its two least neighbours: a ranked window in place of a correlated subquery."""
    r = F.row_number().over(Window.partitionBy("src").orderBy("dst"))
    return table(s, d, "part").join(_edges(s, d).withColumn("r", r).filter("r <= 2"), F.col("src") == F.col("p_partkey")).select(F.col("p_partkey").alias("vid"), "dst")


# ------------------------------------------------------------------------------- aggregation


@rel("degrees", _E + "SELECT vid, sum(o)::BIGINT AS out_deg, sum(i)::BIGINT AS in_deg FROM (SELECT src AS vid, 1 AS o, 0 AS i FROM e UNION ALL SELECT dst, 0, 1 FROM e) GROUP BY vid")
def _(s, d):
    return graphs.degrees(graphs.normalize(_edges(s, d)))


@rel("distinct_counts", _W + "SELECT src, count(DISTINCT dst % 10)::BIGINT AS tens, min(dst) AS low, max(dst) AS high FROM e GROUP BY src")
def _(s, d):
    return _hand(s, d).groupBy("src").agg(F.count_distinct(F.col("dst") % 10).alias("tens"), F.min("dst").alias("low"), F.max("dst").alias("high"))


@rel("max_by_min_by", "SELECT event_type, max_by(user_id, (value, event_id)) AS top, min_by(user_id, (value, event_id)) AS low FROM events GROUP BY event_type")
def _(s, d):
    key = F.struct("value", "event_id")
    return table(s, d, "events").groupBy("event_type").agg(F.max_by("user_id", key).alias("top"), F.min_by("user_id", key).alias("low"))


@rel("bit_xor", _W + "SELECT src, bit_xor(dst)::BIGINT AS folded FROM e GROUP BY src")
def _(s, d):
    return _hand(s, d).groupBy("src").agg(F.bit_xor("dst").alias("folded"))


@rel("grouping_sets", "SELECT l_returnflag AS flag, l_linestatus AS status, count(*)::BIGINT AS n, sum(l_quantity) AS qty FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")
def _(s, d):
    table(s, d, "lineitem").select(F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status"), "l_quantity").createOrReplaceTempView("rel_line")
    return s.sql("SELECT flag, status, count(*) AS n, sum(l_quantity) AS qty FROM rel_line GROUP BY GROUPING SETS ((flag, status), (flag), ())")


@rel("cube", "SELECT l_returnflag AS flag, l_linestatus AS status, count(*)::BIGINT AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def _(s, d):
    return table(s, d, "lineitem").cube(F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status")).agg(F.count(F.lit(1)).alias("n"))


@rel("rollup", "SELECT o_orderstatus AS status, o_orderpriority AS priority, count(*)::BIGINT AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
def _(s, d):
    return table(s, d, "orders").rollup(F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority")).agg(F.count(F.lit(1)).alias("n"))


@rel("pivot", "SELECT event_type, count(*) FILTER (WHERE user_id % 3 = 0)::BIGINT AS a, count(*) FILTER (WHERE user_id % 3 = 1)::BIGINT AS b, count(*) FILTER (WHERE user_id % 3 = 2)::BIGINT AS c FROM events GROUP BY event_type")
def _(s, d):
    e = table(s, d, "events").select("event_type", (F.col("user_id") % 3).alias("m"))
    return e.groupBy("event_type").pivot("m", [0, 1, 2]).agg(F.count(F.lit(1))).select("event_type", *(F.coalesce(F.col(str(i)), F.lit(0)).alias(x) for i, x in enumerate("abc")))


@rel("having", _W + "SELECT src, count(*)::BIGINT AS n FROM e GROUP BY src HAVING count(*) > 50")
def _(s, d):
    return _hand(s, d).groupBy("src").agg(F.count(F.lit(1)).alias("n")).filter("n > 50")


@rel("collect_lists", _E + "SELECT src, list(dst ORDER BY dst) AS nb FROM e GROUP BY src")
def _(s, d):
    return _edges(s, d).groupBy("src").agg(F.sort_array(F.collect_list("dst")).alias("nb"))


# ------------------------------------------------------------------------------- windows and order


@rel("ranks", """SELECT o_orderkey, (row_number() OVER w)::INT AS rn, (rank() OVER p)::INT AS rk, (dense_rank() OVER p)::INT AS dr, (ntile(4) OVER w)::INT AS nt
FROM orders WINDOW w AS (PARTITION BY o_orderstatus ORDER BY o_totalprice, o_orderkey), p AS (PARTITION BY o_orderstatus ORDER BY o_orderpriority)""")
def _(s, d):
    w = Window.partitionBy("o_orderstatus").orderBy("o_totalprice", "o_orderkey")
    p = Window.partitionBy("o_orderstatus").orderBy("o_orderpriority")
    return table(s, d, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(p).alias("rk"), F.dense_rank().over(p).alias("dr"), F.ntile(4).over(w).alias("nt"))


@rel("lag_lead", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id, 2) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def _(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(s, d, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id", 2).over(w).alias("after"))


@rel("running_sums", "SELECT o_orderkey, (sum(o_custkey) OVER w)::BIGINT AS total, max(o_custkey) OVER w AS top FROM orders WINDOW w AS (PARTITION BY o_orderpriority ORDER BY o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)")
def _(s, d):
    w = Window.partitionBy("o_orderpriority").orderBy("o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return table(s, d, "orders").select("o_orderkey", F.sum("o_custkey").over(w).alias("total"), F.max("o_custkey").over(w).alias("top"))


@rel("range_window", "SELECT src, dst, (count(*) OVER (PARTITION BY src ORDER BY dst RANGE BETWEEN 3 PRECEDING AND 3 FOLLOWING) - 1)::BIGINT AS near FROM (" + gs.RAW["user_handoff"] + ")")
def _(s, d):
    w = Window.partitionBy("src").orderBy("dst").rangeBetween(-3, 3)
    return _hand(s, d).select("src", "dst", (F.count(F.lit(1)).over(w) - 1).alias("near"))


@rel("session_gaps", """WITH a AS (SELECT user_id, ts, event_id, CASE WHEN epoch(ts) - epoch(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) <= 86400 THEN 0 ELSE 1 END AS b FROM events)
SELECT event_id, (sum(b) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING))::BIGINT AS session FROM a""")
def _(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = table(s, d, "events").withColumn("t", F.col("ts").cast("timestamp"))
    gap = F.unix_micros("t") - F.unix_micros(F.lag("t").over(w))
    return e.withColumn("b", F.when(gap <= 86_400_000_000, 0).otherwise(1)).select("event_id", F.sum("b").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("session"))


@rel("top_degree", _E + "SELECT src, count(*)::BIGINT AS n FROM e GROUP BY src ORDER BY n DESC, src LIMIT 10")
def _(s, d):
    return _edges(s, d).groupBy("src").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "src").limit(10)


@rel("top_per_group", "SELECT c_nationkey, c_custkey FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS k FROM customer) WHERE k <= 3")
def _(s, d):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return table(s, d, "customer").withColumn("k", F.row_number().over(w)).filter("k <= 3").select("c_nationkey", "c_custkey")


# ------------------------------------------------------------------------------- sets


@rel("graph_union", f"SELECT src, dst FROM ({_REVERSED}) UNION SELECT src, dst FROM ({gs.RAW['part_next']})")
def _(s, d):
    return _reversed(s, d).unionByName(_edges(s, d)).distinct()


@rel("graph_intersect", f"SELECT src, dst FROM ({_REVERSED}) INTERSECT SELECT src, dst FROM ({gs.RAW['part_next']})")
def _(s, d):
    return _reversed(s, d).intersect(_edges(s, d))


@rel("graph_except", f"SELECT src, dst FROM ({_REVERSED}) EXCEPT ALL SELECT src, dst FROM ({gs.RAW['part_next']})")
def _(s, d):
    return _reversed(s, d).exceptAll(_edges(s, d))


@rel("deduplicated", "SELECT user_id, event_type FROM events GROUP BY ALL")
def _(s, d):
    return table(s, d, "events").select("user_id", "event_type").dropDuplicates()


# ------------------------------------------------------------------------------- scalars


@rel("strings", "SELECT p_partkey, lower(p_name) || '/' || p_brand AS k, regexp_extract(p_brand, '([0-9]+)', 1) AS digits, lpad(p_size::VARCHAR, 4, '0') AS padded, md5(p_name) AS digest, string_split(p_type, ' ')[1] AS head FROM part")
def _(s, d):
    return table(s, d, "part").select(
        "p_partkey", F.concat_ws("/", F.lower("p_name"), "p_brand").alias("k"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("digits"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("padded"),
        F.md5(F.col("p_name").cast("binary")).alias("digest"), F.split("p_type", " ")[0].alias("head"),
    )


@rel("dates", "SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, date_diff('day', DATE '1995-01-01', o_orderdate::DATE)::INT AS days FROM orders")
def _(s, d):
    day = F.to_date("o_orderdate")
    return table(s, d, "orders").select("o_orderkey", F.date_format(F.date_trunc("month", F.col("o_orderdate").cast("timestamp")), "yyyy-MM-dd").alias("month"), F.datediff(day, F.lit("1995-01-01").cast("date")).alias("days"))


@rel("lines_of_ids", "SELECT p_partkey, p_partkey >> 2 AS line, p_partkey % 7 AS m, floor(sqrt(p_partkey::DOUBLE))::BIGINT AS root, abs(p_partkey - 100) AS gap FROM part")
def _(s, d):
    k = F.col("p_partkey")
    return table(s, d, "part").select("p_partkey", F.shiftright("p_partkey", 2).alias("line"), F.pmod(k, F.lit(7)).alias("m"), F.floor(F.sqrt(k.cast("double"))).alias("root"), F.abs(k - 100).alias("gap"))


@rel("arrays", "SELECT vec_id, round(list_sum(list_transform(embedding[1:8], lambda x: x::DOUBLE * 2)), 6) AS s, len(list_filter(embedding, lambda x: x > 0))::INT AS pos, list_position(list_transform(embedding, lambda x: x > 0), true)::BIGINT AS first FROM embeddings")
def _(s, d):
    e = table(s, d, "embeddings")
    total = F.aggregate(F.slice("embedding", 1, 8), F.lit(0.0), lambda a, x: a + x.cast("double") * 2)
    return e.select("vec_id", F.round(total, 6).alias("s"), F.size(F.filter("embedding", lambda x: x > 0)).alias("pos"), F.array_position(F.transform("embedding", lambda x: x > 0), True).alias("first"))


@rel("maps_and_json", "SELECT event_id, (props->>'$.k')::BIGINT AS k, '{\"u\":' || user_id || '}' AS j FROM events")
def _(s, d):
    m = F.from_json("props", "map<string,string>")
    return table(s, d, "events").select("event_id", F.element_at(m, "k").cast("long").alias("k"), F.to_json(F.struct(F.col("user_id").alias("u"))).alias("j"))


@rel("conditionals", "SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'owes' WHEN c_acctbal > 5000 THEN 'rich' ELSE 'even' END AS kind, coalesce(nullif(c_mktsegment, 'BUILDING'), '-') AS seg, greatest(c_nationkey, 10) AS g FROM customer")
def _(s, d):
    b = F.col("c_acctbal")
    return table(s, d, "customer").select(
        "c_custkey", F.when(b < 0, "owes").when(b > 5000, "rich").otherwise("even").alias("kind"), F.coalesce(F.nullif(F.col("c_mktsegment"), F.lit("BUILDING")), F.lit("-")).alias("seg"), F.greatest(F.col("c_nationkey"), F.lit(10)).alias("g")
    )


@rel("hosts", "SELECT lower(regexp_extract(url, '^[a-z]+://([^/?]*)', 1)) AS host, count(*)::BIGINT AS pages FROM pages GROUP BY 1")
def _(s, d):
    return table(s, d, "pages").groupBy(F.lower(F.parse_url("url", F.lit("HOST"))).alias("host")).agg(F.count(F.lit(1)).alias("pages"))


@rel("sliding_windows", "SELECT (epoch(d)::BIGINT // 86400) AS day, count(*)::BIGINT AS n FROM (SELECT date_trunc('day', ts) - to_days(i::INT) AS d FROM events, (SELECT unnest(range(0, 2)) AS i)) GROUP BY 1")
def _(s, d):
    e = table(s, d, "events").select(F.col("ts").cast("timestamp").alias("ts"))
    return e.groupBy(F.window("ts", "2 days", "1 day")).agg(F.count(F.lit(1)).alias("n")).select(F.floor(F.unix_seconds("window.start") / 86400).alias("day"), "n")


@rel("recursive_levels", """WITH RECURSIVE t(node, depth) AS (SELECT 'r' || r_regionkey, 0 FROM region UNION ALL SELECT c.child, t.depth + 1 FROM t JOIN
(SELECT 'r' || n_regionkey AS up, 'n' || n_nationkey AS child FROM nation UNION ALL SELECT 'n' || c_nationkey, 'c' || c_custkey FROM customer) c ON c.up = t.node) SELECT depth, count(*)::BIGINT AS n FROM t GROUP BY depth""")
def _(s, d):
    """Spark's own recursive query, fit for shallow trees of known depth."""
    n = table(s, d, "nation").select(F.concat(F.lit("r"), "n_regionkey").alias("up"), F.concat(F.lit("n"), "n_nationkey").alias("child"))
    c = table(s, d, "customer").select(F.concat(F.lit("n"), "c_nationkey").alias("up"), F.concat(F.lit("c"), "c_custkey").alias("child"))
    n.unionByName(c).createOrReplaceTempView("rel_levels")
    table(s, d, "region").createOrReplaceTempView("rel_region")
    return s.sql(
        "WITH RECURSIVE t(node, depth) AS (SELECT concat('r', r_regionkey), 0 FROM rel_region UNION ALL SELECT l.child, t.depth + 1 FROM t JOIN rel_levels l ON l.up = t.node) SELECT depth, count(*) AS n FROM t GROUP BY depth"
    )
