"""The methods in SQL: temporary views and functions, a table function and an aggregate."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from tracemine.operators.episodes import count_plain, mine_plain
from tracemine.session import ship


def register_views(views: dict[str, DataFrame]) -> None:
    for name, df in views.items():
        df.createOrReplaceTempView(name)


def register_functions(spark: SparkSession) -> None:
    """``episode_support(n)`` and ``count_episode(symbols, episode)`` in SQL; ``mine_episodes`` as a table function."""
    ship(spark)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION episode_support(n DOUBLE) RETURNS DOUBLE RETURN greatest(least(n * 0.01D, 10D), 2D)")
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION count_episode(s STRING, e STRING) RETURNS INT RETURN "
        "regexp_count(s, concat(left(e, 1), array_join(transform(filter(split(substr(e, 2), ''), c -> c <> ''), c -> concat('[^', c, ']*+', c)), '')))"
    )
    spark.udtf.register("mine_episodes", MineEpisodes)


@udtf(returnType="episode string, len int, cnt int")
class MineEpisodes:
    """Frequent gap-tolerant episodes of one string: ``mine_episodes(symbols, least_count, max_len)``."""

    def eval(self, symbols: str, least: float, max_len: int) -> Iterator[tuple[str, int, int]]:
        if symbols:
            for e, n in mine_plain([symbols], float(least), max_len=max_len).items():
                yield e, len(e), n


def episode_counts(episode: str):
    """A grouped aggregate over symbol strings: all gap-tolerant occurrences of ``episode``."""

    @pandas_udf("long")
    def total(symbols: pd.Series) -> int:
        return int(sum(count_plain(s, episode) for s in symbols if s))

    return total


def episode_total(symbols: Column, episode: Column) -> Column:
    """The same as a native aggregate, to be preferred."""
    from pyspark.sql import functions as F

    from tracemine.functions.counting import count_gaps

    return F.sum(count_gaps(symbols, episode))
