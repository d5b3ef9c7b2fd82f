"""Graphs from tables: extractors, normal form, degrees, relabelling, and files of edges.

A graph is two frames: ``vertices(vid)`` and ``edges(src, dst, adj_ord, w, mult)``, one row per
distinct edge with the number of its copies. ``adj_ord`` is the edge's place in its source's list.
String-keyed graphs carry ``label`` beside ``vid``; there vid is the dense rank of the label.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from stackline.runtime import materialize, on_release, table


@dataclass(frozen=True)
class Graph:
    vertices: DataFrame
    edges: DataFrame

    @property
    def spark(self) -> SparkSession:
        return self.vertices.sparkSession


def normalize(pairs: DataFrame, vertices: DataFrame | None = None, weight: str | None = None,
              simple: bool = True, loops: bool = False, child_order: str = "dst") -> Graph:
    """Graph from ``src, dst`` rows: null ends dropped, copies counted, lists numbered.

    ``simple`` keeps one copy of each edge (mult 1), ``loops`` keeps self loops, ``child_order`` is
    ``dst`` or ``weight`` (least weight first, then dst).
    """
    rows = pairs.filter(F.col("src").isNotNull() & F.col("dst").isNotNull())
    if not loops:
        rows = rows.filter("src <> dst")
    w = F.min(weight) if weight else F.lit(1.0)
    edges = rows.groupBy("src", "dst").agg(
        w.cast("double").alias("w"), (F.lit(1) if simple else F.count(F.lit(1))).cast("int").alias("mult")
    )
    by = Window.partitionBy("src").orderBy(*(["w", "dst"] if child_order == "weight" else ["dst"]))
    edges = edges.withColumn("adj_ord", F.row_number().over(by)).select("src", "dst", "adj_ord", "w", "mult")
    ends = _ends(edges)
    if vertices is not None:
        ends = ends.unionByName(vertices.select("vid"))
    return Graph(ends.distinct(), edges)


def _ends(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("vid")).unionByName(edges.select(F.col("dst").alias("vid")))


def stored(g: Graph, label: str = "graph") -> Graph:
    """The same graph behind written tables, for repeated use."""
    return Graph(materialize(g.vertices, label + "-v"), materialize(g.edges, label + "-e"))


def degrees(g: Graph) -> DataFrame:
    """``(vid, out_deg, in_deg)``, zero for vertices without edges."""
    out = g.edges.groupBy(F.col("src").alias("vid")).agg(F.sum("mult").cast("long").alias("out_deg"))
    in_ = g.edges.groupBy(F.col("dst").alias("vid")).agg(F.sum("mult").cast("long").alias("in_deg"))
    zero = F.lit(0).cast("long")
    return (
        g.vertices.join(out, "vid", "left").join(in_, "vid", "left")
        .select("vid", F.coalesce("out_deg", zero).alias("out_deg"), F.coalesce("in_deg", zero).alias("in_deg"))
    )


def symmetrize(g: Graph) -> Graph:
    """Every edge in both directions, once each."""
    pairs = g.edges.select("src", "dst").unionByName(g.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    return normalize(pairs, g.vertices)


def relabel(g: Graph, perm: DataFrame) -> Graph:
    """The graph with each vertex named by its rank, lists in ascending new name."""
    p = perm.select("vid", "rank")
    pairs = (
        g.edges.join(p.withColumnsRenamed({"vid": "src", "rank": "s"}), "src")
        .join(p.withColumnsRenamed({"vid": "dst", "rank": "d"}), "dst").select(F.col("s").alias("src"), F.col("d").alias("dst"))
    )
    return normalize(pairs, p.select(F.col("rank").alias("vid")))


def induced(g: Graph, keep: DataFrame) -> Graph:
    """Subgraph on the vertices in ``keep(vid)``."""
    k = keep.select("vid").distinct()
    edges = g.edges.join(k.withColumnRenamed("vid", "src"), "src", "left_semi").join(k.withColumnRenamed("vid", "dst"), "dst", "left_semi")
    return Graph(g.vertices.join(k, "vid", "left_semi"), edges.select("src", "dst", "adj_ord", "w", "mult"))


def numbered(pairs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """String-keyed ``src, dst`` rows -> (integer rows, ``(vid, label)``); vid is the rank of the label.

    The rank is made in two levels, within hashed ranges of the label's first characters and over
    the ranges, so that the labels are never sorted in one task.
    """
    labels = pairs.select(F.col("src").alias("label")).unionByName(pairs.select(F.col("dst").alias("label"))).distinct()
    names = materialize(dense_rank(labels, "label", "vid"), "labels")
    a = names.withColumnsRenamed({"label": "src", "vid": "s"})
    b = names.withColumnsRenamed({"label": "dst", "vid": "d"})
    rows = pairs.join(a, "src").join(b, "dst").select(F.col("s").alias("src"), F.col("d").alias("dst"))
    return rows, names.select("vid", "label")


def dense_rank(df: DataFrame, column: str, out: str) -> DataFrame:
    """``df`` with the rank 0, 1, ... of each row by a unique column: range partitions, then offsets."""
    spark = df.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    placed = materialize(df.repartitionByRange(parts, column).withColumn("__part", F.spark_partition_id()), "ranked")
    sums = placed.groupBy("__part").agg(F.count(F.lit(1)).alias("__n"))
    before = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    base = sums.select("__part", F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__base"))
    local = F.row_number().over(Window.partitionBy("__part").orderBy(column)) - 1
    return (
        placed.withColumn("__at", local).join(F.broadcast(base), "__part")
        .withColumn(out, (F.col("__base") + F.col("__at")).cast("long")).drop("__part", "__at", "__base")
    )


# ------------------------------------------------------------------------------- extractors


def next_in_ranges(df: DataFrame, key: str, by: list[str], order: list[str], span: Column, back: bool = False) -> DataFrame:
    """``df`` with ``__next``: the ``key`` of the following row of its group (of the one before with ``back``).

    ``span`` cuts a group into ranges along its order, a monotone function of the first order column. Each
    range is windowed by itself and the ends of ranges meet over one row per range, so a group that holds
    a third of all rows is spread over as many tasks as it has ranges.
    """
    step, edge = (F.lag, F.max_by) if back else (F.lead, F.min_by)
    placed = df.withColumn("__r", span)
    inner = step(key).over(Window.partitionBy(*by, "__r").orderBy(*order))
    ends = placed.groupBy(*by, "__r").agg(edge(F.col(key), F.struct(*order)).alias("__end"))
    across = ends.select(*by, "__r", step("__end").over(Window.partitionBy(*by).orderBy("__r")).alias("__across"))
    return placed.withColumn("__inner", inner).join(across, [*by, "__r"]).withColumn("__next", F.coalesce("__inner", "__across")).drop("__inner", "__across", "__r")


def edges_from_window(df: DataFrame, key: str, by: list[str], order: list[str], span: Column | None = None) -> DataFrame:
    """``key`` -> the next ``key`` of the same group. Give ``span`` where a group may be large; see ``next_in_ranges``."""
    rows = df.filter(F.col(key).isNotNull())
    if span is None:
        rows = rows.withColumn("__next", F.lead(key).over(Window.partitionBy(*by).orderBy(*order)))
    else:
        rows = next_in_ranges(rows, key, by, order, span)
    return rows.select(F.col(key).cast("long").alias("src"), F.col("__next").cast("long").alias("dst")).filter("dst IS NOT NULL AND src <> dst").distinct()


def edges_from_fk(df: DataFrame, parent: Column, child: Column) -> DataFrame:
    return df.select(parent.alias("src"), child.alias("dst")).filter("src IS NOT NULL AND dst IS NOT NULL").distinct()


def edges_from_html(pages: DataFrame, prefix: bool = True) -> DataFrame:
    """Page -> host-resolved href."""
    host = F.concat_ws("/", F.slice(F.split("url", "/"), 1, 3))
    link = F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1)))
    return pages.select(F.concat(F.lit("p"), F.col("page_id").cast("string")).alias("src"), host.alias("h"), link.alias("l")).select(
        "src", F.when(F.col("l").rlike("^[a-z]+://"), F.col("l")).otherwise(F.concat("h", "l")).alias("dst")
    ).distinct()


def edges_from_json(events: DataFrame) -> DataFrame:
    k = F.get_json_object("props", "$.k").cast("long")
    return edges_from_window(events.withColumn("k", k), "k", ["user_id"], ["ts", "event_id"])


def edges_from_shared_line(docs: DataFrame, ids_per_range: int = 1 << 16) -> DataFrame:
    """Document -> latest earlier document with the same non-blank line. A line that very many share is cut into id ranges."""
    line = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).filter(F.trim("line") != "").distinct()
    last = next_in_ranges(line, "doc_id", ["line"], ["doc_id"], F.floor(F.col("doc_id") / ids_per_range), back=True)
    return last.select(F.col("doc_id").alias("src"), F.col("__next").alias("dst")).filter("dst IS NOT NULL").distinct()


#: Vectors of each side of one task's matrix of similarities, 128 MB at most.
KNN_BLOCK = 4096


def knn_edges(embeddings: DataFrame, k: int, blocks: int | None = None) -> DataFrame:
    """Vector -> its k nearest by cosine, exact, ties by id.

    Vectors of both sides are dealt to ``blocks`` blocks, by default as many as keep a block small; each pair of blocks is one task's matrix
    product, and only k candidates of a block survive it; all-pairs rows are never made.
    """
    import numpy as np
    import pandas as pd

    blocks = blocks or max(4, -(-embeddings.count() // KNN_BLOCK))
    unit = embeddings.select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    block = F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int")
    left = unit.select("*", block.alias("a")).withColumn("b", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    right = unit.select("*", block.alias("b")).withColumn("a", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))

    def nearest(x: pd.DataFrame, y: pd.DataFrame) -> pd.DataFrame:
        if not len(x) or not len(y):
            return pd.DataFrame({"src": pd.Series(dtype="int64"), "dst": pd.Series(dtype="int64"), "sim": pd.Series(dtype="float64")})
        p, q = np.stack(x["v"]), np.stack(y["v"])
        sim = np.round((p @ q.T) / (np.linalg.norm(p, axis=1)[:, None] * np.linalg.norm(q, axis=1)[None, :]), 6)
        ids = y["vec_id"].to_numpy()
        rows = []
        for i, u in enumerate(x["vec_id"].to_numpy()):
            s = np.where(ids == u, -9.0, sim[i])
            best = np.lexsort((ids, -s))[:k]
            rows += [(u, ids[j], s[j]) for j in best if s[j] > -9.0]
        return pd.DataFrame(rows, columns=["src", "dst", "sim"])

    got = left.groupBy("a", "b").cogroup(right.groupBy("a", "b")).applyInPandas(nearest, "src long, dst long, sim double")
    top = Window.partitionBy("src").orderBy(F.desc("sim"), "dst")
    return got.withColumn("k", F.row_number().over(top)).filter(F.col("k") <= k).select("src", "dst", "sim")


# ------------------------------------------------------------------------------- the given tables


def part_next(spark: SparkSession, sf_dir: str, where: str = "true") -> DataFrame:
    return edges_from_window(table(spark, sf_dir, "lineitem").filter(where), "l_partkey", ["l_orderkey"], ["l_linenumber", "l_partkey", "l_suppkey"])


def commerce_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """region -> nation -> customer -> order as string keys."""
    t = lambda n: table(spark, sf_dir, n)
    name = lambda p, c: F.concat(F.lit(p), F.lpad(F.col(c).cast("string"), 9, "0"))
    return (
        edges_from_fk(t("nation"), name("r", "n_regionkey"), name("n", "n_nationkey"))
        .unionByName(edges_from_fk(t("customer"), name("n", "c_nationkey"), name("c", "c_custkey")))
        .unionByName(edges_from_fk(t("orders"), name("c", "o_custkey"), name("o", "o_orderkey")))
    )


def commerce_triples(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = lambda n: table(spark, sf_dir, n)
    name = lambda p, c: F.concat(F.lit(p), F.col(c).cast("string"))
    line = t("lineitem")
    return (
        edges_from_fk(t("orders"), name("c", "o_custkey"), name("o", "o_orderkey"))
        .unionByName(edges_from_fk(line, name("o", "l_orderkey"), name("p", "l_partkey")))
        .unionByName(edges_from_fk(line, name("p", "l_partkey"), name("s", "l_suppkey")))
        .unionByName(edges_from_fk(t("supplier"), name("s", "s_suppkey"), name("n", "s_nationkey")))
        .unionByName(edges_from_fk(t("nation"), name("n", "n_nationkey"), name("r", "n_regionkey")))
        .distinct()
    )


def raw_edges(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """``(src, dst)`` of a named graph of the given tables, distinct, no self loops; strings where the keys are."""
    t = lambda n: table(spark, sf_dir, n)
    if name == "part_next":
        return part_next(spark, sf_dir)
    if name.startswith("part_next_q"):
        return part_next(spark, sf_dir, f"l_quantity <= {int(name[11:])}")
    if name == "part_next_mid":
        return part_next(spark, sf_dir, "l_returnflag = 'R' AND l_shipdate >= TIMESTAMP_NTZ '1999-01-01 00:00:00'")
    if name == "part_next_sparse":
        return part_next(spark, sf_dir, "l_returnflag = 'R' AND l_shipdate >= TIMESTAMP_NTZ '2001-01-01 00:00:00'")
    if name == "user_handoff":
        return edges_from_window(t("events"), "user_id", ["event_type"], ["ts", "event_id"], F.to_date("ts"))
    if name == "key_transition":
        return edges_from_json(t("events"))
    if name == "page_links":
        return edges_from_html(t("pages"))
    if name == "nav_next":
        links = t("pages").select("page_id", F.posexplode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("i", "l"))
        nxt = F.lead("l").over(Window.partitionBy("page_id").orderBy("i"))
        return links.select(F.col("l").alias("src"), nxt.alias("dst")).filter("dst IS NOT NULL AND src <> dst").distinct()
    if name == "doc_cites":
        return edges_from_shared_line(t("documents"))
    if name == "doc_passage":
        # The benchmark is a fixed list of test items; it is broadcast only while it stays that small.
        items = t("benchmark").select("item_id", F.col("text").alias("passage"))
        return t("documents").join(items, F.expr("instr(text, passage) > 0")).select(
            F.concat(F.lit("d"), F.col("doc_id").cast("string")).alias("src"), F.concat(F.lit("b"), F.col("item_id").cast("string")).alias("dst")
        ).distinct()
    if name in ("knn2", "knn8"):
        return knn_edges(t("embeddings"), int(name[3:])).select("src", "dst")
    if name == "cust_supp":
        both = t("orders").join(t("lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
        return both.select(F.concat(F.lit("c"), F.col("o_custkey").cast("string")).alias("src"), F.concat(F.lit("s"), F.col("l_suppkey").cast("string")).alias("dst")).distinct()
    if name == "conv_chain":
        at = F.concat_ws("/", F.lpad(F.col("conv_id").cast("string"), 9, "0"), F.lpad(F.col("turn").cast("string"), 6, "0"))
        turns = t("conversations").select("conv_id", "turn", at.alias("at"))
        return turns.select(F.col("at").alias("src"), F.lead("at").over(Window.partitionBy("conv_id").orderBy("turn")).alias("dst")).filter("dst IS NOT NULL").distinct()
    if name == "commerce_tree":
        return commerce_levels(spark, sf_dir)
    if name == "commerce_triples":
        return commerce_triples(spark, sf_dir)
    raise ValueError(f"no graph named {name}")


GRAPHS = (
    "part_next", "part_next_q20", "part_next_q15", "part_next_q12", "part_next_q10", "part_next_mid", "part_next_sparse", "user_handoff",
    "key_transition", "page_links", "nav_next", "doc_cites", "doc_passage", "knn2", "knn8", "cust_supp", "conv_chain", "commerce_tree",
    "commerce_triples",
)

_KEPT: dict[tuple[str, str, str], Graph] = {}
on_release(_KEPT.clear)


def graph(spark: SparkSession, sf_dir: str, name: str) -> Graph:
    """A named graph behind written tables, made once per session and folder."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _KEPT:
        rows = raw_edges(spark, sf_dir, name)
        if dict(rows.dtypes)["src"] == "string":
            rows, _ = numbered(materialize(rows, "raw"))
        # Vertices are the ends of the written edges, so the tables are gone through once.
        edges = materialize(normalize(rows).edges, name + "-e")
        _KEPT[key] = Graph(materialize(_ends(edges).distinct(), name + "-v"), edges)
    return _KEPT[key]


# ------------------------------------------------------------------------------- files


def read_edge_list(spark: SparkSession, path: str) -> DataFrame:
    """Text lines ``src dst [w]``; ``#`` starts a comment line."""
    part = F.split(F.trim("value"), r"\s+")
    lines = spark.read.text(path).filter("trim(value) <> '' AND NOT trim(value) LIKE '#%'")
    return lines.select(part[0].cast("long").alias("src"), part[1].cast("long").alias("dst"), F.coalesce(F.get(part, F.lit(2)).cast("double"), F.lit(1.0)).alias("w"))


def write_edge_list(edges: DataFrame, path: str) -> None:
    edges.select(F.concat_ws(" ", F.col("src").cast("string"), F.col("dst").cast("string"), F.col("w").cast("string")).alias("value")).write.mode("overwrite").text(path)


def write_adjacency(g: Graph, path: str, buckets: int = 16) -> None:
    """Compressed rows: one row per source with its ordered list, bucketed and sorted by source."""
    lists = g.edges.groupBy("src").agg(F.sort_array(F.collect_list(F.struct("adj_ord", "dst"))).alias("l")).select(
        "src", F.transform("l", lambda e: e["dst"]).alias("indices"), F.pmod(F.col("src"), F.lit(buckets)).alias("bucket")
    )
    lists.repartition("bucket").sortWithinPartitions("bucket", "src").write.mode("overwrite").partitionBy("bucket").parquet(path)


def read_adjacency(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path).select("src", F.posexplode("indices").alias("adj_ord", "dst")).select("src", "dst", (F.col("adj_ord") + 1).alias("adj_ord"))
