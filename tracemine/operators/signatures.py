"""Function signatures: the frequent episodes of each function, built offline and stored."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tracemine.functions.alphabet import symbols
from tracemine.operators.episodes import close, mine


def build_signatures(profiled: DataFrame, letters: dict[str, str], closure: str = "maximal", **mining) -> DataFrame:
    """(owner, episode, len, cnt) of every function of a profile; ``mining`` goes to ``mine``."""
    return close(mine(symbols(profiled, letters), **mining), closure, mining.get("gap", "any"))


def write_signatures(signatures: DataFrame, name: str, app: str, version: str, buckets: int = 64, mode: str = "overwrite") -> None:
    """A table bucketed by episode, so that matching need not shuffle the store."""
    rows = signatures.withColumn("app", F.lit(app)).withColumn("version", F.lit(version))
    rows.write.mode(mode).partitionBy("app", "version").bucketBy(buckets, "episode").sortBy("episode").saveAsTable(name)


def read_signatures(spark: SparkSession, name: str, app: str, version: str) -> DataFrame:
    return spark.table(name).where((F.col("app") == app) & (F.col("version") == version)).select("owner", "episode", "len", "cnt")


def signature_change(a: DataFrame, b: DataFrame) -> DataFrame:
    """Per owner: episodes in both, only in a, only in b, and the share that changed."""
    side = lambda df, c: df.select("owner", "episode").distinct().withColumn(c, F.lit(1))
    both = side(a, "in_a").join(side(b, "in_b"), ["owner", "episode"], "full")
    n = lambda cond: F.sum(F.when(cond, 1).otherwise(0))
    have_a, have_b = F.col("in_a").isNotNull(), F.col("in_b").isNotNull()
    counted = both.groupBy("owner").agg(n(have_a & have_b).alias("common"), n(have_a & ~have_b).alias("only_a"), n(have_b & ~have_a).alias("only_b"))
    return counted.withColumn("changed", 1 - F.col("common") / (F.col("common") + F.col("only_a") + F.col("only_b")))


def total_change(a: DataFrame, b: DataFrame) -> DataFrame:
    """The same over all owners: one row."""
    c = signature_change(a, b).agg(F.sum("common").alias("common"), F.sum("only_a").alias("only_a"), F.sum("only_b").alias("only_b"))
    return c.withColumn("changed", 1 - F.col("common") / F.greatest(F.col("common") + F.col("only_a") + F.col("only_b"), F.lit(1)))
