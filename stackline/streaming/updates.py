"""Graph updates as streams: micro-batches of edge and vertex operations against a sequence.

``updates(op, src, dst, vid, ts, seqno)``: op is insert_edge, delete_edge, insert_vertex or
delete_vertex; within a batch the last operation per edge or vertex counts, by ts, then seqno.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from stackline.operators.dynamic import RebuildPolicy, apply_updates, decay, forward_cross, rebuild
from stackline.operators.sequence import Sequence
from stackline.runtime import fresh_path, table

UPDATES = "op string, src long, dst long, vid long, ts timestamp, seqno long"


def handoff_updates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Updates from events: each event links the previous user of its type to its own; an error also
    deletes the edge that was inserted two events earlier in that type."""
    by = Window.partitionBy("event_type").orderBy("ts", "event_id")
    e = table(spark, sf_dir, "events").select(
        "event_type", "event_id", F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("dst"), F.lag("user_id").over(by).alias("src"),
        F.lag("user_id", 2).over(by).alias("b"), F.lag("user_id", 3).over(by).alias("a"),
    )
    none = F.lit(None).cast("long").alias("vid")
    ins = e.filter("src IS NOT NULL AND src <> dst").select(F.lit("insert_edge").alias("op"), "src", "dst", none, "ts", (F.col("event_id") * 2).alias("seqno"))
    gone = e.filter("event_type = 'error' AND a IS NOT NULL AND a <> b").select(F.lit("delete_edge").alias("op"), F.col("a").alias("src"), F.col("b").alias("dst"), none, "ts", (F.col("event_id") * 2 + 1).alias("seqno"))
    return ins.unionByName(gone)


def order_updates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Updates from orders by date: a vertex per order (negative ids) and an edge from its customer."""
    o = table(spark, sf_dir, "orders").select((-F.col("o_orderkey")).alias("o"), F.col("o_custkey").alias("c"), F.col("o_orderdate").cast("timestamp").alias("ts"))
    v = o.select(F.lit("insert_vertex").alias("op"), F.lit(None).cast("long").alias("src"), F.lit(None).cast("long").alias("dst"), F.col("o").alias("vid"), "ts", (-F.col("o") * 2).alias("seqno"))
    e = o.select(F.lit("insert_edge").alias("op"), F.col("c").alias("src"), F.col("o").alias("dst"), F.lit(None).cast("long").alias("vid"), "ts", (-F.col("o") * 2 + 1).alias("seqno"))
    return v.unionByName(e)


def write_files(updates: DataFrame, path: str, files: int = 5) -> None:
    """Deal updates to ``files`` Parquet files in time order, as a replay for the file source.

    The borders are approximate quantiles of the time, so no task sees all rows in order.
    """
    at = F.unix_micros("ts")
    q = updates.select(at.alias("t")).approxQuantile("t", [k / files for k in range(1, files)], 0.001) or [0.0] * (files - 1)
    for low, high in zip([float("-inf"), *q], [*q, float("inf")], strict=True):
        updates.filter((at > low) & (at <= high)).coalesce(1).write.mode("append").parquet(path)


def read_updates(spark: SparkSession, path: str, per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(UPDATES).option("maxFilesPerTrigger", per_trigger).parquet(path)


def deduplicated(updates: DataFrame, delay: str = "1 day") -> DataFrame:
    """Each seqno once, as long as repeats come within the watermark."""
    return updates.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["seqno"])


class Maintainer:
    """Applies micro-batches to a sequence; a batch that comes again after a restart is passed over.

    The sequence lives in written tables; ``state`` always points at the last complete version.
    """

    def __init__(self, start: Sequence, policy: RebuildPolicy = RebuildPolicy(), late_before: Callable[[], object] | None = None) -> None:
        self.state, self.policy, self.late_before = start, policy, late_before
        self.last = -1
        self.log: list[dict] = []

    def __call__(self, batch: DataFrame, number: int) -> None:
        if number <= self.last:
            return
        fc = forward_cross(self.state, batch.filter("op = 'insert_edge'")).filter("forward_cross").count()
        state = apply_updates(self.state, batch.select("op", "src", "dst", "vid", "ts", "seqno"))
        now = decay(state).first().asDict()
        due = bool(self.policy.every and (number + 1) % self.policy.every == 0) or now["share"] > self.policy.max_decay
        self.state = rebuild(state) if due else state
        self.last = number
        self.log.append(now | {"batch": number, "forward_cross": fc, "rebuilt": due})

    def start(self, updates: DataFrame, checkpoint: str):
        return updates.writeStream.foreachBatch(self).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def split_late(updates: DataFrame, delay_days: int = 1) -> DataFrame:
    """Batch twin of the watermark: ``late`` marks rows more than the delay behind the latest earlier file.

    ``updates`` has ``file``, the number of the file a row arrives in.
    """
    top = updates.groupBy("file").agg(F.max("ts").alias("top"))
    before = Window.partitionBy(F.lit(0)).orderBy("file").rowsBetween(Window.unboundedPreceding, -1)  # one row per file
    mark = top.select("file", F.max("top").over(before).alias("mark"))
    return updates.join(F.broadcast(mark), "file").withColumn("late", F.coalesce(F.col("ts") < F.col("mark") - F.expr(f"INTERVAL {delay_days} DAYS"), F.lit(False)))


def _memory(spark: SparkSession, stream: DataFrame, mode: str) -> DataFrame:
    """Run a stream over what is there and return what its sink holds at the end."""
    name = "t" + fresh_path(spark, "m").rsplit("-", 1)[1]
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", fresh_path(spark, "stream")).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def _event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as a file stream: the table's folder or file is read by the streaming source."""
    flat = table(spark, sf_dir, "events")
    path = fresh_path(spark, "events")
    flat.select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type").repartitionByRange(5, "ts").write.parquet(path)
    return spark.readStream.schema("event_id long, ts timestamp, user_id long, event_type string").parquet(path)


def handoff_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events per type and day by tumbling windows over a stream."""
    s = _event_stream(spark, sf_dir).withWatermark("ts", "1 day")
    got = _memory(spark, s.groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n")), "complete")
    return got.select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


def session_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions per user by a gap of six hours over a stream."""
    s = _event_stream(spark, sf_dir).withWatermark("ts", "1 day")
    got = _memory(spark, s.groupBy(F.session_window("ts", "6 hours"), "user_id").agg(F.count(F.lit(1)).alias("n")), "complete")
    return got.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.max("n").alias("largest"))


def distinct_handoffs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct users per type by stateful deduplication over a stream."""
    s = _event_stream(spark, sf_dir)
    got = _memory(spark, s.select("event_type", "user_id").dropDuplicates(["event_type", "user_id"]), "append")
    return got.groupBy("event_type").agg(F.count(F.lit(1)).alias("users"))


def late_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Late rows per file when every hundredth event arrives in the fourth of five files, ten days back."""
    e = table(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("t0"))
    late = F.col("event_id") % 100 == 0
    dated = e.select(
        "event_id", F.when(late, F.lit(4)).otherwise(F.least(F.lit(5), F.greatest(F.lit(1), (F.month("t0") % 5) + 1))).alias("file"),
        F.when(late, F.col("t0") - F.expr("INTERVAL 10 DAYS")).otherwise(F.col("t0")).alias("ts"),
    )
    return split_late(dated).groupBy("file").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("late").cast("long")).alias("late"))


def degree_state(updates: DataFrame) -> DataFrame:
    """Stateful adjacency per source over a stream of edge updates: ``(src, out_deg, batches)`` after each change.

    State is the sorted list of a vertex's current targets; the operations of a batch apply in order of ts, then seqno.
    """
    import pandas as pd

    def step(key, frames, state):
        targets, seen = state.get if state.exists else ([], 0)
        now = set(targets)
        rows = pd.concat(list(frames)).sort_values(["ts", "seqno"])
        for op, dst in zip(rows["op"], rows["dst"], strict=True):
            (now.add if op == "insert_edge" else now.discard)(int(dst))
        state.update((sorted(now), seen + 1))
        yield pd.DataFrame({"src": [key[0]], "out_deg": [len(now)], "batches": [seen + 1]})

    edges = updates.filter("op IN ('insert_edge', 'delete_edge')").select("src", "op", "dst", "ts", "seqno")
    return edges.groupBy("src").applyInPandasWithState(step, "src long, out_deg long, batches long", "targets array<bigint>, seen long", "update", "NoTimeout")


def live_degrees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Out-degree of each user after all handoff updates, held as stream state over three files."""
    path = fresh_path(spark, "updates")
    write_files(handoff_updates(spark, sf_dir), path, 3)
    got = _memory(spark, degree_state(read_updates(spark, path)), "update")
    last = got.groupBy("src").agg(F.max_by("out_deg", "batches").alias("out_deg"))
    return last.select("src", "out_deg")


def live_forward_cross(s: Sequence, updates: DataFrame) -> DataFrame:
    """Stream-static join: each arriving insert with its forward-cross mark."""
    return forward_cross(s, updates.filter("op = 'insert_edge'").select("src", "dst"))


def insert_delete_pairs(inserts: DataFrame, deletes: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream-stream interval join: deletes that follow the insert of the same edge within a bound."""
    a = inserts.withWatermark("ts", "1 day").select(F.col("src").alias("s"), F.col("dst").alias("d"), F.col("ts").alias("born"))
    b = deletes.withWatermark("ts", "1 day").select("src", "dst", F.col("ts").alias("died"))
    return a.join(b, F.expr(f"s = src AND d = dst AND died >= born AND died <= born + INTERVAL {within}")).select("src", "dst", "born", "died")
