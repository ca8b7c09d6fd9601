"""Measures of accuracy, scope, stability, cost and size."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

# The bug study by subject system (bugs, % with kernel calls, % slowdown, % hang).
BUG_STUDY = (("S1", 40, 83, 10, 90), ("S2", 32, 100, 38, 62), ("S3", 47, 85, 28, 72), ("S4", 22, 95, 18, 82), ("S5", 17, 100, 41, 59), ("S6", 10, 90, 30, 70), ("S7", 60, 90, 38, 62))
# Runtime overhead in percent by subject system.
OVERHEAD = (("S1/S2", 2.97), ("S3", 3.33), ("S4", 1.4), ("S5", 0.8), ("S6", 0.3), ("S7", 2.2))
# Per bug, functions, identified percent, best rank of the true function, online minutes.
RESULTS = (
    ("S1", 85495, 0.52, 4, 15.99), ("S2", 81306, 1.5, 3, 29.94), ("S3", 21765, 0.6, 4, 3.34), ("S4-1", 32789, 1.5, 2, 5.14), ("S4-2", 32571, 0.8, 11, 12.34), ("S4-3", 26471, 0.4, 3, 2.32),
    ("S5-1", 17721, 0.7, 14, 2.93), ("S5-2", 18761, 2.0, 9, 4.3), ("S6-1", 954, 0.1, 1, 9.91), ("S6-2", 3577, 0.08, 3, 5.87), ("S7-1", 25360, 0.6, 14, 12.8), ("S7-2", 34850, 0.03, 4, 5.22),
)


def bug_study(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(BUG_STUDY, "system string, bugs int, with_calls int, slowdown int, hang int")


def paper_results(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(RESULTS, "bug string, functions int, identified_pct double, best_rank int, online_min double")


def bug_stats(study: DataFrame) -> DataFrame:
    """Bugs in all, and the bug-weighted shares in percent."""
    w = lambda c: (F.sum(F.col("bugs") * F.col(c)) / F.sum("bugs"))
    return study.agg(F.sum("bugs").alias("bugs"), w("with_calls").alias("with_calls_pct"), w("slowdown").alias("slowdown_pct"), w("hang").alias("hang_pct"))


def pct_identified(ranked: DataFrame, total_functions: DataFrame) -> DataFrame:
    """Identified functions in percent of all; ``total_functions`` has one row (total)."""
    return ranked.agg(F.countDistinct("function").alias("identified")).crossJoin(total_functions).withColumn("pct", 100 * F.col("identified") / F.col("total"))


def topk_hit(results: DataFrame, k: int = 5) -> DataFrame:
    """Share of bugs with a true function in the first k, and the worst best rank."""
    return results.agg(F.count("*").alias("bugs"), F.sum((F.col("best_rank") <= k).cast("int")).alias("hits"), F.max("best_rank").alias("worst"), F.avg((F.col("best_rank") <= k).cast("double")).alias("hit_rate"))


def true_rank(ranked: DataFrame, truth: DataFrame) -> DataFrame:
    """(bug, function, rank) of the true functions (bug, function); null where not listed.

    ``ranked`` has the lists of all bugs: (bug, function, rank).
    """
    return truth.join(ranked.select("bug", "function", "rank"), ["bug", "function"], "left")


def profiled_scope(stacklog: DataFrame, total: int) -> DataFrame:
    """Functions that profiling alone leaves in question, in percent of ``total``."""
    return stacklog.agg(F.countDistinct("function").alias("profiled")).withColumn("pct", 100 * F.col("profiled") / F.lit(total))


def scope_reduction(ranked: DataFrame, signatures: DataFrame, total: int) -> DataFrame:
    """Functions left to look at: the identified ones in percent of the profiled ones and of ``total``."""
    left, right = ranked.agg(F.countDistinct("function").alias("identified")), signatures.agg(F.countDistinct("owner").alias("profiled"))
    both = left.crossJoin(right).withColumn("total", F.lit(total))
    return both.withColumn("of_profiled_pct", 100 * F.col("identified") / F.col("profiled")).withColumn("of_total_pct", 100 * F.col("identified") / F.col("total"))


def run_stats(clustered: DataFrame, abnormal: DataFrame) -> DataFrame:
    """Units, clusters, and abnormal units by reason: one row."""
    n = lambda c: F.sum(F.col(c).cast("int"))
    left = clustered.agg(F.count("*").alias("units"), F.countDistinct("cluster_id").alias("clusters"))
    right = abnormal.agg(*[F.coalesce(n(c), F.lit(0)).alias(c.replace("by_", "n_")) for c in ("by_small", "by_freq", "by_time")], F.count("*").alias("n_abnormal"))
    return left.crossJoin(right)


def aeu_prf(abnormal: DataFrame, truth: DataFrame) -> DataFrame:
    """Precision and recall of flagged units against true ones (unit_id)."""
    both = abnormal.select("unit_id", F.lit(1).alias("f")).distinct().join(truth.select("unit_id", F.lit(1).alias("t")).distinct(), "unit_id", "full")
    hit = F.sum((F.col("f").isNotNull() & F.col("t").isNotNull()).cast("int"))
    return both.agg(F.coalesce(hit, F.lit(0)).alias("hits"), (hit / F.count("f")).alias("precision"), (hit / F.count("t")).alias("recall"))


def fit_line(points: DataFrame, x: str, y: str) -> DataFrame:
    """Least-squares line: slope, intercept and r2."""
    return points.agg(F.regr_slope(y, x).alias("slope"), F.regr_intercept(y, x).alias("intercept"), F.regr_r2(y, x).alias("r2"))


def predict(line: DataFrame, at: float) -> DataFrame:
    return line.withColumn("predicted", F.col("slope") * at + F.col("intercept"))


def trace_profile(calls: DataFrame) -> DataFrame:
    """Threads, calls, types, error calls and log bytes of a trace by host, and in all."""
    line = F.length(F.concat_ws(" ", "host", "pid", "tid", "cpu", "name", "start_us", "end_us"))
    return calls.rollup("host").agg(
        F.countDistinct("tid").alias("threads"), F.count("*").alias("calls"), F.countDistinct("name").alias("types"), F.sum((F.col("name") == "error").cast("int")).alias("errors"), F.sum(line).alias("log_bytes")
    )


def moving_rate(calls: DataFrame, width_us: int) -> DataFrame:
    """Calls of a host in the ``width_us`` up to and including each call."""
    back = Window.partitionBy("host").orderBy("start_us").rangeBetween(-width_us, 0)
    return calls.withColumn("rate", F.count("*").over(back))


def timed(action: Callable[[], object]) -> tuple[float, object]:
    start = time.perf_counter()
    out = action()
    return time.perf_counter() - start, out


def overhead(base: Callable[[], object], traced: Callable[[], object], runs: int = 5) -> float:
    """Mean slowdown in percent of ``traced`` against ``base``, by turns."""
    a = b = 0.0
    for _ in range(runs):
        a += timed(base)[0]
        b += timed(traced)[0]
    return 100 * (b - a) / a
