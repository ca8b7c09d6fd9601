"""Execution units: threads split at large gaps that no context switch explains."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tracemine.schema import THREAD


def with_gaps(calls: DataFrame, gap: str = "exit_enter", switch: str = "cpu", slice_us: int | None = None) -> DataFrame:
    """``calls`` with ``gap_us`` to the previous call of the thread and ``is_switch``.

    ``gap``: from the previous call's exit ("exit_enter") or entry ("enter_enter").
    ``switch``: what marks a context switch: "none", "cpu" (the thread ran elsewhere before),
    "tid" (another thread ran on this CPU just before) or "both".
    ``slice_us``: windows over time slices of a thread, with the last call of each slice
    carried into the next one, for threads too long for one task.
    """
    before = F.col("end_us") if gap == "exit_enter" else F.col("start_us")
    state = F.struct(before.alias("at"), F.col("cpu").alias("cpu"))
    if slice_us is None:
        previous = F.lag(state).over(Window.partitionBy(*THREAD).orderBy("start_us", "seq"))
        out = calls.withColumn("__prev", previous)
    else:
        part = calls.withColumn("__slice", F.floor(F.col("start_us") / slice_us))
        within = Window.partitionBy(*THREAD, "__slice").orderBy("start_us", "seq")
        ends = part.groupBy(*THREAD, "__slice").agg(F.max_by(state, F.struct("start_us", "seq")).alias("__end"))
        carried = ends.select(*THREAD, "__slice", F.lag("__end").over(Window.partitionBy(*THREAD).orderBy("__slice")).alias("__carry"))
        out = part.withColumn("__prev", F.lag(state).over(within)).join(carried, [*THREAD, "__slice"])
        out = out.withColumn("__prev", F.coalesce("__prev", "__carry")).drop("__carry", "__slice")
    moved: Column = F.lit(False)
    if switch in ("cpu", "both"):
        moved = moved | F.coalesce(F.col("cpu") != F.col("__prev.cpu"), F.lit(False))
    if switch in ("tid", "both"):
        other = F.lag("tid").over(Window.partitionBy("host", "cpu").orderBy("start_us", "seq"))
        out = out.withColumn("__other", other)
        moved = moved | F.coalesce(F.col("__other") != F.col("tid"), F.lit(False))
    out = out.withColumn("gap_us", F.col("start_us") - F.col("__prev.at")).withColumn("is_switch", moved & F.col("gap_us").isNotNull())
    return out.drop("__prev", "__other")


SCOPES = {"global": [], "process": ["host", "pid"], "thread": list(THREAD)}


def gap_stats(gaps: DataFrame, scope: str = "global", switch_gaps: str = "exclude", ddof: int = 0) -> DataFrame:
    """Number, mean and standard deviation of the gaps, in all or by process or thread."""
    sd = F.stddev_pop if ddof == 0 else F.stddev_samp
    rows = gaps.where("gap_us IS NOT NULL" + (" AND NOT is_switch" if switch_gaps == "exclude" else ""))
    return rows.groupBy(*SCOPES[scope]).agg(F.count("*").alias("n_gaps"), F.avg("gap_us").alias("mean_us"), sd("gap_us").alias("sd_us"))


def segment(
    calls: DataFrame,
    k: float = 2.0,
    scope: str = "global",
    gap: str = "exit_enter",
    switch: str = "cpu",
    switch_gaps: str = "exclude",
    mode: str = "gap",
    fixed_gap_us: int | None = None,
    ddof: int = 0,
    slice_us: int | None = None,
) -> DataFrame:
    """``calls`` with ``unit_no`` (from 0 in each thread) and ``unit_id``.

    A thread is split where the gap is larger than mean + k standard deviations and no
    context switch explains it. ``mode`` "thread_only" does not split; ``fixed_gap_us``
    replaces the statistic.
    """
    if mode == "thread_only":
        return _named(calls.withColumn("unit_no", F.lit(0).cast("long")))
    gaps = with_gaps(calls, gap, switch, slice_us)
    if fixed_gap_us is not None:
        gaps = gaps.withColumn("__limit", F.lit(float(fixed_gap_us)))
    else:
        limits = gap_stats(gaps, scope, switch_gaps, ddof).select(*SCOPES[scope], (F.col("mean_us") + k * F.col("sd_us")).alias("__limit"))
        gaps = gaps.join(F.broadcast(limits), how="cross") if scope == "global" else gaps.join(limits, SCOPES[scope], "left")
    split = F.coalesce((F.col("gap_us") > F.col("__limit")) & ~F.col("is_switch"), F.lit(False)).cast("long")
    gaps = gaps.withColumn("__split", split)
    if slice_us is None:
        number = F.sum("__split").over(Window.partitionBy(*THREAD).orderBy("start_us", "seq").rowsBetween(Window.unboundedPreceding, 0))
        out = gaps.withColumn("unit_no", number)
    else:
        part = gaps.withColumn("__slice", F.floor(F.col("start_us") / slice_us))
        sums = part.groupBy(*THREAD, "__slice").agg(F.sum("__split").alias("__s"))
        upto = Window.partitionBy(*THREAD).orderBy("__slice").rowsBetween(Window.unboundedPreceding, -1)
        base = sums.select(*THREAD, "__slice", F.coalesce(F.sum("__s").over(upto), F.lit(0)).alias("__base"))
        within = Window.partitionBy(*THREAD, "__slice").orderBy("start_us", "seq").rowsBetween(Window.unboundedPreceding, 0)
        out = part.withColumn("__n", F.sum("__split").over(within)).join(base, [*THREAD, "__slice"])
        out = out.withColumn("unit_no", F.col("__n") + F.col("__base")).drop("__n", "__base", "__slice")
    return _named(out.drop("__limit", "__split"))


def _named(calls: DataFrame) -> DataFrame:
    return calls.withColumn("unit_id", F.concat_ws("/", "host", "pid", "tid", "unit_no"))


def unit_spans(segmented: DataFrame) -> DataFrame:
    """One row per unit: its thread, number of calls and first and last start."""
    return segmented.groupBy("unit_id", *THREAD, "unit_no").agg(F.count("*").alias("n"), F.min("start_us").alias("first_us"), F.max("start_us").alias("last_us"))


def unit_sequences(segmented: DataFrame) -> DataFrame:
    """(owner, seq_id, names, starts, n): each unit's calls in order, with their start times."""
    calls = F.array_sort(F.collect_list(F.struct("start_us", "seq", "name")))
    rows = segmented.groupBy(F.col("unit_id").alias("owner")).agg(calls.alias("c"))
    return rows.select("owner", F.lit("0").alias("seq_id"), F.transform("c", lambda x: x["name"]).alias("names"), F.transform("c", lambda x: x["start_us"]).alias("starts"), F.size("c").cast("long").alias("n"))
