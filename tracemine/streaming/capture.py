"""Traces as streams: capture, detectors, incremental units, and triggered inference."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery
from pyspark.sql.types import StructType

from tracemine.session import ship


def calls_stream(spark: SparkSession, folder: str, schema: StructType | str, name: str = "*", files: int = 1) -> DataFrame:
    """Files of one table as a stream, ``files`` at a time."""
    return spark.readStream.schema(schema).option("pathGlobFilter", name).option("maxFilesPerTrigger", files).parquet(folder)


def with_time(calls: DataFrame, watermark: str = "1 hour") -> DataFrame:
    """``calls`` with an event time column ``ts`` and a watermark on it."""
    return calls.withColumn("ts", F.timestamp_micros("start_us")).withWatermark("ts", watermark)


def rates(timed: DataFrame, width: str = "1 hour", slide: str | None = None) -> DataFrame:
    """Calls and mean duration of each host by tumbling or sliding window."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return timed.groupBy(w.alias("w"), "host").agg(F.count("*").alias("calls"), F.avg("dur_us").alias("mean_us")).select(F.col("w.start").alias("start"), "host", "calls", "mean_us")


def stalls(rated: DataFrame, least_calls: int = 1, longest_us: float | None = None) -> DataFrame:
    """Windows without enough progress, or with too long calls: the signal of a sample detector."""
    bad = F.col("calls") < least_calls
    return rated.where(bad | (F.col("mean_us") > longest_us)) if longest_us is not None else rated.where(bad)


def session_units(timed: DataFrame, gap: str = "12 hours") -> DataFrame:
    """Units by a fixed gap, as session windows of each thread."""
    s = F.session_window("ts", gap)
    return timed.groupBy("host", "pid", "tid", s.alias("s")).agg(F.count("*").alias("n")).select("host", "pid", "tid", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "n")


def distinct_calls(timed: DataFrame) -> DataFrame:
    """Records that a tracer sent twice count once, within the watermark."""
    return timed.dropDuplicatesWithinWatermark(["host", "pid", "tid", "seq"])


class RunningUnits(StatefulProcessor):
    """Splits a thread's stream at gaps beyond the running mean + k standard deviations.

    The threshold is that of the gaps seen so far on the thread, so units differ from those
    of the two-pass batch form. State: last end, number, sum and square sum of gaps, and the open unit.
    """

    def __init__(self, k: float = 2.0):
        self.k = k

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("s", "last long, n long, total double, square double, unit long, first long, calls long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        got = pd.concat(list(rows)).sort_values(["start_us", "seq"])
        last, n, total, square, unit, first, calls = self.state.get() if self.state.exists() else (None, 0, 0.0, 0.0, 0, None, 0)
        out = []
        for start, end in zip(got["start_us"], got["end_us"], strict=True):
            if last is not None:
                gap = float(start - last)
                if n >= 2 and gap > total / n + self.k * max(square / n - (total / n) ** 2, 0) ** 0.5:
                    out.append((*key, unit, first, calls))
                    unit, first, calls = unit + 1, None, 0
                n, total, square = n + 1, total + gap, square + gap * gap
            first = int(start) if first is None else first
            last, calls = int(end), calls + 1
        self.state.update((last, n, total, square, unit, first, calls))
        yield pd.DataFrame(out, columns=["host", "pid", "tid", "unit_no", "first_us", "n"])

    def close(self) -> None:
        pass


def running_units(calls: DataFrame, k: float = 2.0) -> DataFrame:
    """Closed units of a stream of calls; the open one of each thread stays in the state."""
    ship(calls.sparkSession)
    return calls.groupBy("host", "pid", "tid").transformWithStateInPandas(RunningUnits(k), outputStructType="host string, pid long, tid long, unit_no long, first_us long, n long", outputMode="Append", timeMode="None")


def archive(stream: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """Append a stream of calls to the long trace store."""
    day = F.floor(F.col("start_us") / 86_400_000_000)
    return stream.withColumn("day", day).writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).partitionBy("day", "host").trigger(availableNow=True).start()


def on_alarm(alarms: DataFrame, action: Callable[[DataFrame, int], None], checkpoint: str, mode: str = "append") -> StreamingQuery:
    """Call ``action(alarm rows, batch id)`` for every batch with an alarm, and only then."""

    def run(batch: DataFrame, number: int) -> None:
        if not batch.isEmpty():
            action(batch, number)

    return alarms.writeStream.outputMode(mode).foreachBatch(run).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def incidents(alarms: DataFrame, width_us: int = 3_600_000_000) -> DataFrame:
    """Alarms (start, host) of a day as one incident: (day, until_us, hosts)."""
    start = F.unix_micros("start")
    return alarms.groupBy(F.floor(start / 86_400_000_000).alias("day")).agg((F.max(start) + width_us).alias("until_us"), F.sort_array(F.collect_set("host")).alias("hosts"))


def triggered(stream: DataFrame, folder: str, detector: Callable[[DataFrame], DataFrame], diagnose: Callable[[DataFrame, int, list[str]], DataFrame]) -> dict[int, DataFrame]:
    """Archive a stream of calls, test ``detector`` on its hourly rates, and diagnose each incident.

    ``diagnose(archived calls, until_us, hosts)`` runs in the batch that raises the alarm. An incident
    that grows in a later batch is diagnosed again. All windows seen are tested, open ones too.
    """
    spark = stream.sparkSession
    archive(stream, f"{folder}/trace", f"{folder}/archived").awaitTermination()
    found: dict[int, DataFrame] = {}
    told: dict[int, tuple[int, list[str]]] = {}

    def act(alarms: DataFrame, number: int) -> None:
        # One row a day with an alarm.
        for r in incidents(alarms).collect():
            if told.get(r["day"]) != (r["until_us"], r["hosts"]):
                told[r["day"]] = (r["until_us"], r["hosts"])
                found[r["day"]] = diagnose(spark.read.parquet(f"{folder}/trace").drop("day"), r["until_us"], r["hosts"])

    on_alarm(detector(rates(with_time(stream))), act, f"{folder}/alarmed", "complete").awaitTermination()
    return found
