"""Entry and exit records into calls."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tracemine.schema import THREAD


def pair_calls(raw: DataFrame, keys: tuple[str, ...] = THREAD, unmatched: str = "drop") -> DataFrame:
    """Each entry with the exit that follows it on its thread; duration is their difference.

    An entry followed by another entry, or by nothing, has no exit: ``unmatched`` "drop"
    leaves it out, "keep" gives it null times. Lone exits give no call.
    """
    order = Window.partitionBy(*keys).orderBy("ts_us", "line")
    follows = F.lead("kind").over(order) == "exit"
    end = F.when(follows, F.lead("ts_us").over(order))
    paired = raw.withColumn("end_us", end).where(F.col("kind") == "enter")
    if unmatched == "drop":
        paired = paired.where(F.col("end_us").isNotNull())
    return paired.select(*keys, "cpu", "name", F.col("ts_us").alias("start_us"), "end_us", (F.col("end_us") - F.col("ts_us")).alias("dur_us"), F.col("line").alias("seq"))
