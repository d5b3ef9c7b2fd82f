"""Measures over traces, orders and result tables, as DataFrame expressions."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from stackline.sources.graphs import Graph


def timed(make: Callable[[], DataFrame], repeats: int = 1) -> float:
    """Mean seconds to compute a frame in full; nothing is collected."""
    spent = []
    for _ in range(repeats):
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        spent.append(time.perf_counter() - began)
    return sum(spent) / len(spent)


def condition_rates(trace: DataFrame) -> DataFrame:
    """``(site, tests, true_pct)`` of the visited tests of a trace."""
    return trace.filter("site <> 'v'").groupBy("site").agg(
        F.count(F.lit(1)).alias("tests"), F.round(F.avg(F.col("taken").cast("double")) * 100, 6).alias("true_pct")
    )


def sequential_share(trace: DataFrame) -> DataFrame:
    """``(run, steps, forward)``: visits that go to the position after the previous visit's."""
    step = Window.partitionBy("run").orderBy("step")
    moves = trace.filter("site = 'v'").withColumn("from", F.lag("pos").over(step))
    return moves.groupBy("run").agg(F.count(F.lit(1)).alias("visits"), F.sum(F.when(F.col("pos") == F.col("from") + 1, 1).otherwise(0)).cast("long").alias("forward"))


def locality_profile(trace: DataFrame, line: int = 4) -> DataFrame:
    """Per run: mean label gap, line switches and distinct lines of the visited positions; ``line`` records a line."""
    step = Window.partitionBy("run").orderBy("step")
    ln = F.floor(F.col("pos") / line)
    moves = trace.filter("site = 'v'").select("run", "step", "pos", ln.alias("ln")).withColumns({"p": F.lag("pos").over(step), "l": F.lag("ln").over(step)})
    return moves.groupBy("run").agg(
        F.coalesce(F.sum(F.abs(F.col("pos") - F.col("p"))), F.lit(0)).cast("long").alias("total_gap"),
        F.sum(F.when(F.col("ln") != F.col("l"), 1).otherwise(0)).cast("long").alias("switches"), F.count_distinct("ln").alias("lines"),
    )


def vertex_lines(trace: DataFrame, line_bytes: int = 64, vertex_bytes: int = 16) -> DataFrame:
    """``(run, step, ln)``: the vertex-array line that each test or visit touches."""
    return trace.select("run", "step", F.floor(F.col("pos") * vertex_bytes / line_bytes).alias("ln"))


def direct_mapped_misses(lines: DataFrame, sets: int) -> DataFrame:
    """``(run, touches, misses)`` of a direct-mapped cache: the set's previous line is another one."""
    place = F.pmod("ln", F.lit(sets))
    prev = F.lag("ln").over(Window.partitionBy("run", "place").orderBy("step"))
    return lines.withColumn("place", place).withColumn("prev", prev).groupBy("run").agg(
        F.count(F.lit(1)).alias("touches"), F.sum(F.when(F.col("prev").eqNullSafe(F.col("ln")), 0).otherwise(1)).cast("long").alias("misses")
    )


def one_bit_misses(trace: DataFrame) -> DataFrame:
    """``(run, tests, misses)``: the predictor of a site repeats its last outcome and starts at not taken."""
    prev = F.lag("taken", 1, False).over(Window.partitionBy("run", "site").orderBy("step"))
    return trace.filter("site <> 'v'").withColumn("prev", prev).groupBy("run").agg(
        F.count(F.lit(1)).alias("tests"), F.sum(F.when(F.col("prev") == F.col("taken"), 0).otherwise(1)).cast("long").alias("misses")
    )


def two_bit_misses(trace: DataFrame) -> DataFrame:
    """``(run, tests, misses)`` of saturating counters per site, folded over each run's outcomes.

    A run's outcomes at a site are one array: a run is one task's work from the start.
    """
    seen = trace.filter("site <> 'v'").groupBy("run", "site").agg(F.transform(F.array_sort(F.collect_list(F.struct("step", "taken"))), lambda s: s["taken"]).alias("t"))
    start = F.struct(F.lit(1).alias("state"), F.lit(0).cast("long").alias("bad"))

    def step(acc, t):
        wrong = (acc["state"] >= 2) != t
        moved = F.when(t, F.least(acc["state"] + 1, F.lit(3))).otherwise(F.greatest(acc["state"] - 1, F.lit(0)))
        return F.struct(moved.alias("state"), (acc["bad"] + wrong.cast("long")).alias("bad"))

    folded = seen.select("run", F.size("t").cast("long").alias("n"), F.aggregate("t", start, step)["bad"].alias("bad"))
    return folded.groupBy("run").agg(F.sum("n").alias("tests"), F.sum("bad").alias("misses"))


def _ranked(g: Graph, perm: DataFrame) -> DataFrame:
    p = perm.select("vid", "rank")
    return g.edges.join(p.withColumnsRenamed({"vid": "src", "rank": "rs"}), "src").join(p.withColumnsRenamed({"vid": "dst", "rank": "rd"}), "dst")


def edge_window_score(g: Graph, perm: DataFrame, window: int = 5) -> DataFrame:
    """``(near, edges)``: edges whose ends are at most ``window`` apart."""
    return _ranked(g, perm).agg(F.sum(F.when(F.abs(F.col("rs") - F.col("rd")) <= window, 1).otherwise(0)).cast("long").alias("near"), F.count(F.lit(1)).alias("edges"))


def pair_window_score(g: Graph, perm: DataFrame, window: int = 5) -> DataFrame:
    """``(score)``: direct edges plus shared in-neighbours over all pairs at most ``window`` apart.

    Each edge's target is met with the ``window`` ranks after it, so a hub's children are never all paired.
    """
    e = _ranked(g, perm).select("rs", "rd")
    direct = e.filter(F.abs(F.col("rs") - F.col("rd")).between(1, window)).agg(F.count(F.lit(1)).alias("n"))
    near = e.withColumn("to", F.explode(F.sequence(F.col("rd") + 1, F.col("rd") + window)))
    shared = near.join(e.select("rs", F.col("rd").alias("to")), ["rs", "to"]).agg(F.count(F.lit(1)).alias("s"))
    return direct.crossJoin(shared).select((F.col("n") + F.col("s")).alias("score"))


def compare(results: DataFrame, base: str, key: str = "graph", config: str = "config", value: str = "seconds") -> DataFrame:
    """``(config, speedup, saving)`` against ``base``, averaged over graphs."""
    b = results.filter(F.col(config) == base).select(key, F.col(value).alias("base"))
    ratio = results.join(b, key).withColumn("speedup", F.col("base") / F.col(value)).withColumn("saving", 1 - F.col(value) / F.col("base"))
    return ratio.groupBy(config).agg(F.round(F.avg("speedup"), 6).alias("speedup"), F.round(F.avg("saving"), 6).alias("saving"))


def wins(results: DataFrame, key: str = "graph", config: str = "config", value: str = "seconds") -> DataFrame:
    """``(config, wins)``: graphs on which a configuration is best, ties shared."""
    best = results.withColumn("r", F.rank().over(Window.partitionBy(key).orderBy(value)))
    return best.groupBy(config).agg(F.sum(F.when(F.col("r") == 1, 1).otherwise(0)).cast("long").alias("wins"))


def back_edge_share(classes: DataFrame) -> DataFrame:
    return classes.agg(
        F.sum(F.when(F.col("cls").isin("back", "self"), 1).otherwise(0)).cast("long").alias("back"), F.count(F.lit(1)).alias("edges")
    ).withColumn("share", F.round(F.col("back") / F.col("edges"), 9))


def break_even(results: DataFrame, base: str, key: str = "graph") -> DataFrame:
    """``(graph, config, runs)`` until an order's cost is repaid; null where a run is not faster. Needs ``order_seconds``."""
    b = results.filter(F.col("config") == base).select(key, F.col("seconds").alias("base"))
    gain = F.col("base") - F.col("seconds")
    return results.filter(F.col("config") != base).join(b, key).select(key, "config", F.when(gain > 0, F.ceil(F.col("order_seconds") / gain)).alias("runs"))
