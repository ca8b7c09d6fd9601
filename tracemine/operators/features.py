"""Features of execution units: appearance, frequency and time vectors."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def build(segmented: DataFrame) -> DataFrame:
    """One row per unit: n, the sorted types it has (``pattern``), and count and mean duration by type.

    ``types``, ``freq`` and ``time`` are aligned arrays, sorted by type: a vector without the
    zeros, so the schema does not depend on how many types the trace has.
    """
    by_type = segmented.groupBy("unit_id", "name").agg(F.count("*").alias("c"), F.avg("dur_us").alias("d"))
    entry = F.array_sort(F.collect_list(F.struct("name", "c", "d")))
    rows = by_type.groupBy("unit_id").agg(F.sum("c").alias("n"), entry.alias("e"))
    pick = lambda f: F.transform("e", lambda x: x[f])
    return rows.select("unit_id", "n", F.array_join(pick("name"), ",").alias("pattern"), pick("name").alias("types"), F.transform("e", lambda x: x["c"].cast("double")).alias("freq"), pick("d").alias("time"))


def dictionary(features: DataFrame) -> DataFrame:
    """One row: all call types of the trace in order. Types are few (hundreds), not data-sized."""
    return features.select(F.explode("types").alias("t")).groupBy().agg(F.array_sort(F.collect_set("t")).alias("dict"))


def appearance(features: DataFrame) -> DataFrame:
    """``features`` with the 0/1 appearance vector over the trace's dictionary."""
    whole = features.crossJoin(F.broadcast(dictionary(features)))
    return whole.withColumn("appearance", F.transform("dict", lambda t: F.array_contains(F.col("types"), t).cast("int"))).drop("dict")


def dense(features: DataFrame, vector: str) -> DataFrame:
    """``features`` with ``vector`` spread over the dictionary; a type that is absent counts 0."""
    whole = features.crossJoin(F.broadcast(dictionary(features)))
    at: Column = F.transform("dict", lambda t: F.coalesce(F.get(F.col(vector), (F.array_position(F.col("types"), t) - 1).cast("int")), F.lit(0.0)))
    missing: Column = F.transform("dict", lambda t: F.array_contains(F.col("types"), t))
    spread = F.zip_with(at, missing, lambda v, m: F.when(m, v).otherwise(F.lit(0.0)))
    return whole.withColumn(vector, spread).drop("dict")
