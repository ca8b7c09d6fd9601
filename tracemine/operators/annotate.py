"""Attribution of calls to the function that was active on their thread."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tracemine.schema import THREAD
from tracemine.sources.adapters import HOUR_US


def select_functions(stacklog: DataFrame, include: DataFrame | None = None, prefix: str | None = None, exclude: DataFrame | None = None) -> DataFrame:
    """Log entries of chosen functions only.

    ``include`` and ``exclude`` hold a column ``function``; Spark broadcasts them if they
    are small. Without an entry, a left-out callee's calls are charged to its caller.
    """
    if prefix is not None:
        stacklog = stacklog.where(F.col("function").startswith(prefix))
    if include is not None:
        stacklog = stacklog.join(include.select("function"), "function", "left_semi")
    if exclude is not None:
        stacklog = stacklog.join(exclude.select("function"), "function", "left_anti")
    return stacklog


def active_function(stacklog: DataFrame, keys: tuple[str, ...] = THREAD) -> DataFrame:
    """The function on top of the thread's stack after every log entry; '' for an empty stack.

    The depth is a running sum; on return to a depth, the top is the last function that
    was entered at it.
    """
    time = Window.partitionBy(*keys).orderBy("ts_us", "line")
    step = F.when(F.col("action") == "enter", 1).otherwise(-1)
    deep = stacklog.withColumn("depth", F.sum(step).over(time))
    level = Window.partitionBy(*keys, "depth").orderBy("ts_us", "line")
    entered = F.last(F.when(F.col("action") == "enter", F.col("function")), ignorenulls=True).over(level)
    top = F.when(F.col("depth") <= 0, F.lit("")).otherwise(F.coalesce(entered, F.lit("")))
    return deep.select(*keys, "ts_us", "line", "depth", top.alias("top"))


def annotate(calls: DataFrame, stacklog: DataFrame, clock: str = "exit", orphan: str = "null", keys: tuple[str, ...] = THREAD) -> DataFrame:
    """``calls`` with ``function``: the stack top at the call's exit (or entry).

    A call at the very time of a log entry belongs to the state after it. Calls on an empty
    stack have a null function, or go with ``orphan`` "drop".
    """
    at = "end_us" if clock == "exit" else "start_us"
    columns = calls.columns
    tops = active_function(stacklog, keys).select(*keys, F.col("ts_us").alias("__at"), F.lit(0).alias("__kind"), F.col("line").alias("__tie"), "top", F.lit(None).cast(calls.select(F.struct(*columns)).schema[0].dataType).alias("__call"))
    rows = calls.select(*keys, F.col(at).alias("__at"), F.lit(1).alias("__kind"), F.lit(0).cast("long").alias("__tie"), F.lit(None).cast("string").alias("top"), F.struct(*columns).alias("__call"))
    order = Window.partitionBy(*keys).orderBy("__at", "__kind", "__tie")
    filled = tops.unionByName(rows).withColumn("function", F.last("top", ignorenulls=True).over(order))
    out = filled.where("__kind = 1").select("__call.*", F.when(F.col("function") != "", F.col("function")).alias("function"))
    return out.where(F.col("function").isNotNull()) if orphan == "drop" else out


def intervals(stacklog: DataFrame, keys: tuple[str, ...] = THREAD) -> DataFrame:
    """(function, from_us, to_us, depth) of every invocation, by matching at each depth."""
    time = Window.partitionBy(*keys).orderBy("ts_us", "line")
    enter = F.col("action") == "enter"
    depth = F.sum(F.when(enter, 1).otherwise(-1)).over(time) + F.when(enter, 0).otherwise(1)
    at = stacklog.withColumn("depth", depth)
    level = Window.partitionBy(*keys, "depth").orderBy("ts_us", "line")
    paired = at.withColumn("to_us", F.lead("ts_us").over(level))
    return paired.where(enter).select(*keys, "function", F.col("ts_us").alias("from_us"), "to_us", "depth", "line")


def annotate_range_join(calls: DataFrame, stacklog: DataFrame, keys: tuple[str, ...] = THREAD, bucket_us: int = HOUR_US) -> DataFrame:
    """The same by a range join on time buckets, which double in width from level to level.

    An interval goes to the level whose buckets are as wide as itself, so to two at most; a
    call looks in its bucket of every level that has intervals. Both sides are made by
    explode, which Spark's size estimates do not count, so neither may be broadcast.
    """
    width = lambda level: F.lit(bucket_us).cast("long") * F.pow(F.lit(2.0), level).cast("long")
    # An interval without an end, or without length, holds no call.
    spans = intervals(stacklog, keys).where("from_us < to_us")
    level = F.greatest(F.lit(0), F.ceil(F.log2((F.col("to_us") - F.col("from_us")) / bucket_us))).cast("int")
    leveled = spans.withColumn("__l", level).withColumn("__w", width(F.col("__l")))
    bucket = lambda at: F.floor(at / F.col("__w"))
    dealt = leveled.withColumn("__b", F.explode(F.sequence(bucket(F.col("from_us")), bucket(F.col("to_us") - 1)))).drop("__w")
    columns = calls.columns
    # Equal calls go as one row, and come out as often as they went in.
    kinds = calls.groupBy(*columns).agg(F.count("*").alias("__m"))
    levels = F.broadcast(leveled.agg(F.collect_set("__l").alias("__levels")))
    asked = kinds.crossJoin(levels).withColumn("__l", F.explode_outer("__levels")).drop("__levels")
    asked = asked.withColumn("__w", width(F.col("__l"))).withColumn("__b", bucket(F.col("end_us"))).drop("__w")
    found = asked.join(dealt.hint("merge"), [*keys, "__l", "__b"], "left")
    inside = (F.col("from_us") <= F.col("end_us")) & (F.col("end_us") < F.col("to_us"))
    innermost: Column = F.max_by(F.when(inside, F.col("function")), F.when(inside, F.struct("from_us", "depth", "line")))
    out = found.groupBy(*columns, "__m").agg(innermost.alias("function"))
    return out.select(*columns, "function", F.explode(F.sequence(F.lit(1).cast("long"), F.col("__m"))).alias("__i")).drop("__i")
