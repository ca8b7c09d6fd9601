"""Readers and writers of traces, signatures and reports."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tracemine.schema import CALLS, RAW_LOG

#: A kernel tracer's text line: [time] name: {process, parent, pid, tid, cpu}.
LINE = r"^\[(\d+)\.(\d{6})\] (\w+): \{(\S+), (\d+), (\d+), (\d+), (\d+)\}$"
EXIT = "sys_exit"


def read_trace(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | None = None) -> DataFrame:
    """Calls or raw records from parquet, ORC, CSV or JSON, with a fixed schema."""
    reader = spark.read.schema(schema or CALLS)
    if fmt == "csv":
        reader = reader.option("header", True)
    return reader.format(fmt).load(path)


def parse_lines(lines: DataFrame, host: str = "h0") -> DataFrame:
    """Raw records from text lines (value); what does not parse has a null kind and is in ``corrupt``."""
    part = lambda i: F.regexp_extract("value", LINE, i)
    ok = F.col("value").rlike(LINE)
    number = lambda i, t: F.when(ok, part(i).try_cast(t))
    return lines.select(
        F.lit(host).alias("host"),
        number(6, "long").alias("pid"),
        number(7, "long").alias("tid"),
        number(8, "int").alias("cpu"),
        F.when(ok, F.when(part(3) == EXIT, "exit").otherwise("enter")).alias("kind"),
        F.when(ok & (part(3) != EXIT), part(3)).alias("name"),
        (number(1, "long") * 1_000_000 + number(2, "long")).alias("ts_us"),
        F.monotonically_increasing_id().alias("line"),
        F.when(~ok, F.col("value")).alias("corrupt"),
    )


def format_lines(raw: DataFrame) -> DataFrame:
    """Raw records as text lines (value)."""
    seconds = F.floor(F.col("ts_us") / 1_000_000).cast("string")
    micro = F.lpad(F.pmod(F.col("ts_us"), F.lit(1_000_000)).cast("string"), 6, "0")
    name = F.coalesce(F.when(F.col("kind") == "enter", F.col("name")), F.lit(EXIT))
    return raw.select(F.concat(F.lit("["), seconds, F.lit("."), micro, F.lit("] "), name, F.lit(": {app, 1, "), F.concat_ws(", ", "pid", "tid", "cpu"), F.lit("}")).alias("value"))


def read_lines(spark: SparkSession, path: str, host: str = "h0") -> DataFrame:
    return parse_lines(spark.read.text(path), host)


def write_archive(calls: DataFrame, path: str, mode: str = "append") -> None:
    """The long trace store, by day and host, sorted by time so that row groups can be skipped."""
    day = F.floor(F.col("start_us") / 86_400_000_000)
    calls.withColumn("day", day).repartition("day", "host").sortWithinPartitions("start_us").write.mode(mode).partitionBy("day", "host").parquet(path)


def read_archive(spark: SparkSession, path: str, start_us: int, end_us: int) -> DataFrame:
    """Calls of [start_us, end_us): whole days and hosts outside are never listed or read."""
    day = 86_400_000_000
    rows = spark.read.parquet(path).where((F.col("day") >= start_us // day) & (F.col("day") <= end_us // day))
    return rows.where((F.col("start_us") >= start_us) & (F.col("start_us") < end_us)).drop("day")


def write_report(ranked: DataFrame, path: str, top: int = 20) -> None:
    """The first ``top`` functions as JSON lines."""
    ranked.orderBy("rank").limit(top).write.mode("overwrite").json(path)


RAW_SCHEMA = RAW_LOG
