"""Call types as single characters, so that sequences are strings and episodes are patterns."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Types a trace may have; an operating system has hundreds.
MAX_TYPES = 20_000


def letter(i: int) -> str:
    """The character of the i-th type: a-z, then letters far from any pattern's signs."""
    return chr(97 + i) if i < 26 else chr(0x4E00 + i - 26)


def alphabet(rows: DataFrame, column: str = "name") -> dict[str, str]:
    """Type -> character, in the order of the names. Only the distinct names reach the driver."""
    names = sorted(r[0] for r in rows.where(F.col(column).isNotNull()).select(column).distinct().limit(MAX_TYPES + 1).collect())
    if len(names) > MAX_TYPES:
        raise ValueError(f"over {MAX_TYPES} call types: column {column!r} is not a type")
    return {n: letter(i) for i, n in enumerate(names)}


def encode(names: Column, letters: dict[str, str]) -> Column:
    """An array of names as a string; names outside the alphabet become '?'."""
    if not letters:
        return F.array_join(F.transform(names, lambda _: F.lit("?")), "")
    table = F.create_map(*[F.lit(x) for pair in letters.items() for x in pair])
    return F.array_join(F.transform(names, lambda n: F.coalesce(F.element_at(table, n), F.lit("?"))), "")


def decode(episode: Column, letters: dict[str, str]) -> Column:
    """An episode string as its names, joined by '>'."""
    if not letters:
        return episode
    table = F.create_map(*[F.lit(x) for n, c in letters.items() for x in (c, n)])
    return F.array_join(F.transform(F.split(episode, ""), lambda c: F.element_at(table, c)), ">")


def symbols(sequences: DataFrame, letters: dict[str, str]) -> DataFrame:
    """(owner, seq_id, symbols) of (owner, seq_id, names, ...)."""
    return sequences.select("owner", "seq_id", encode(F.col("names"), letters).alias("symbols"))


def all_tuples(chars: list[str], length: int) -> list[str]:
    """Every string of ``length`` over ``chars``."""
    return reduce(lambda acc, _: [a + c for a in acc for c in chars], range(length), [""])
