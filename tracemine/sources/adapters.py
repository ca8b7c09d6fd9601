"""The given tables as kernel-call traces, function logs and annotated profiles."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tracemine.schema import THREAD

DAY_US = 86_400_000_000
HOUR_US = 3_600_000_000


def micros(ts: str | Column) -> Column:
    return F.unix_micros(F.col(ts).cast("timestamp") if isinstance(ts, str) else ts.cast("timestamp"))


def calls_from_events(events: DataFrame) -> DataFrame:
    """An event is a call of its type by the user's thread that lasts ``value`` seconds."""
    dur = F.round(F.col("value") * 1_000_000).cast("long")
    k = F.get_json_object("props", "$.k").cast("int")
    start = micros("ts")
    return events.select(
        F.concat(F.lit("h"), (F.col("user_id") % 3).cast("string")).alias("host"),
        (F.col("user_id") % 10).alias("pid"),
        F.col("user_id").alias("tid"),
        (k % 4).alias("cpu"),
        F.col("event_type").alias("name"),
        start.alias("start_us"),
        (start + dur).alias("end_us"),
        dur.alias("dur_us"),
        F.col("event_id").alias("seq"),
    )


def rawlog_from_calls(calls: DataFrame) -> DataFrame:
    """Two log lines a call: its entry with the name, its exit without."""
    base = calls.select("host", "pid", "tid", "cpu", F.explode(F.array(F.lit("enter"), F.lit("exit"))).alias("kind"), "name", "start_us", "end_us", "seq")
    enter = F.col("kind") == "enter"
    return base.select(
        "host", "pid", "tid", "cpu", "kind", F.when(enter, F.col("name")).alias("name"), F.when(enter, F.col("start_us")).otherwise(F.col("end_us")).alias("ts_us"), (F.col("seq") * 2 + F.when(enter, 0).otherwise(1)).alias("line")
    )


def stacklog_from_calls(calls: DataFrame) -> DataFrame:
    """A properly nested function log for every thread and day with a call.

    ``day_<weekday>`` spans the day, ``block_<0..3>`` a quarter of it, and ``hour_even`` or
    ``hour_odd`` every hour that 3 does not divide. ``line`` orders equal times: exits from
    the inside out come before entries from the outside in.
    """
    days = calls.select(*THREAD, F.floor(F.col("start_us") / DAY_US).alias("day")).distinct()
    at = lambda name, level, start, end: F.struct(name.alias("function"), F.lit(level).alias("level"), start.cast("long").alias("from_us"), end.cast("long").alias("to_us"))
    day0 = F.col("day") * DAY_US
    # The epoch fell on a Thursday; 0 is Monday.
    whole = at(F.concat(F.lit("day_"), F.pmod(F.col("day") + 3, F.lit(7)).cast("string")), 0, day0, day0 + DAY_US)
    quarter = F.transform(F.sequence(F.lit(0), F.lit(3)), lambda i: at(F.concat(F.lit("block_"), i.cast("string")), 1, day0 + i * (6 * HOUR_US), day0 + (i + 1) * (6 * HOUR_US)))
    hours = F.filter(F.sequence(F.lit(0), F.lit(23)), lambda h: h % 3 != 0)
    hour = F.transform(hours, lambda h: at(F.when(h % 2 == 0, "hour_even").otherwise("hour_odd"), 2, day0 + h * HOUR_US, day0 + (h + 1) * HOUR_US))
    spans = days.select(*THREAD, F.explode(F.concat(F.array(whole), quarter, hour)).alias("s")).select(*THREAD, "s.*")
    both = spans.select(*THREAD, "function", "level", F.explode(F.array(F.struct(F.lit("enter").alias("action"), F.col("from_us").alias("ts_us")), F.struct(F.lit("exit").alias("action"), F.col("to_us").alias("ts_us")))).alias("e"))
    rank = F.when(F.col("e.action") == "exit", 2 - F.col("level")).otherwise(3 + F.col("level"))
    return both.select(*THREAD, "e.action", "function", "e.ts_us", rank.cast("long").alias("line"))


def annotated_from_orders(orders: DataFrame, lineitem: DataFrame) -> DataFrame:
    """An order is one invocation of the function named by its priority and status."""
    o = orders.select("o_orderkey", "o_custkey", F.concat_ws("/", "o_orderpriority", "o_orderstatus").alias("function"))
    item = lineitem.select("l_orderkey", F.concat("l_returnflag", "l_linestatus").alias("name"), micros("l_shipdate").alias("start_us"), F.col("l_quantity").alias("dur"), _line_order().alias("tie"))
    return o.join(item, F.col("o_orderkey") == F.col("l_orderkey")).select("function", F.col("o_orderkey").alias("invocation_id"), F.col("o_custkey").alias("tid"), "start_us", "name", (F.col("dur") * 1_000_000).cast("long").alias("dur_us"), "tie")


def annotated_from_parts(lineitem: DataFrame, part: DataFrame) -> DataFrame:
    """A part is a function; its lines in order of shipping are one invocation."""
    item = lineitem.select("l_partkey", F.concat("l_returnflag", "l_linestatus").alias("name"), micros("l_shipdate").alias("start_us"), F.col("l_quantity").alias("dur"), _line_order().alias("tie"))
    return item.join(part.select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey")).select(
        F.concat_ws("/", "p_brand", F.col("p_partkey").cast("string")).alias("function"), F.col("p_partkey").alias("invocation_id"), F.lit(0).cast("long").alias("tid"), "start_us", "name", (F.col("dur") * 1_000_000).cast("long").alias("dur_us"), "tie"
    )


def _line_order() -> Column:
    """Everything that tells lines of one ship date apart, as the key is not unique."""
    return F.struct("l_linenumber", "l_orderkey", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice")


def annotated_from_calendar(calls: DataFrame) -> DataFrame:
    """Calls with the weekday and quarter of the day of their start as function."""
    day = F.floor(F.col("start_us") / DAY_US)
    block = F.floor(F.pmod(F.col("start_us"), F.lit(DAY_US)) / (6 * HOUR_US))
    function = F.concat_ws("_", F.lit("w"), F.pmod(day + 3, F.lit(7)).cast("string"), block.cast("string"))
    return calls.select(function.alias("function"), F.concat_ws("/", "tid", day.cast("string")).alias("invocation_id"), "tid", "start_us", "name", "dur_us", F.col("seq").alias("tie"))


def calls_from_conversations(conversations: DataFrame) -> DataFrame:
    """A conversation is a thread, a turn a call named by its role; text length is duration."""
    at = F.col("turn") * 1_000_000
    n = F.length(F.coalesce("text", F.lit(""))).cast("long")
    return conversations.select(
        F.lit("h0").alias("host"), F.lit(0).cast("long").alias("pid"), F.col("conv_id").alias("tid"), F.lit(0).alias("cpu"), F.col("role").alias("name"), at.alias("start_us"), (at + n).alias("end_us"), n.alias("dur_us"), F.col("turn").alias("seq")
    )


def calls_from_pages(pages: DataFrame) -> DataFrame:
    """A page is a thread, its opening tags are calls in the order they stand."""
    tags = pages.select("page_id", F.posexplode(F.regexp_extract_all("html", F.lit("<([a-z][a-z0-9]*)"), F.lit(1))).alias("seq", "name"))
    at = F.col("seq").cast("long")
    return tags.select(F.lit("h0").alias("host"), F.lit(0).cast("long").alias("pid"), F.col("page_id").alias("tid"), F.lit(0).alias("cpu"), "name", at.alias("start_us"), at.alias("end_us"), F.lit(0).cast("long").alias("dur_us"), at.alias("seq"))
