"""Episode counts in symbol strings, by three forms of one automaton.

Gap-tolerant: the automaton waits in its state until the next symbol comes; a full match
counts one and starts anew, so counts do not overlap. The regex form finds leftmost matches
that cannot overlap, which is the same; the fold form walks arrays; the chunked form sums up
a piece of a sequence as a function of the state it is entered in, so pieces of one sequence
can be counted on different executors and composed in order.

Contiguous: ``drop`` takes the automaton at its word (a mismatching symbol is consumed and
not tried as a start), ``retry`` counts leftmost occurrences as a substring.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Strings longer than this are counted by the form that never looks at a symbol twice.
LONG = 4_000
#: Ends a string where several stand in one text; no type has it.
END = "\x00"


def gap_pattern(episode: Column) -> Column:
    """A regex for the gap-tolerant episode, e.g. a[^b]*+b."""
    rest = F.transform(F.split(F.substr(episode, F.lit(2)), ""), lambda c: F.concat(F.lit("[^"), c, F.lit("]*+"), c))
    return F.concat(F.substr(episode, F.lit(1), F.lit(1)), F.when(F.length(episode) > 1, F.array_join(rest, "")).otherwise(""))


def _linear_pattern(episode: Column) -> Column:
    """The same, but a match that the string's end cuts short takes the end mark with it."""
    inner = F.aggregate(F.reverse(F.split(F.substr(episode, F.lit(2)), "")), F.lit(""), lambda acc, c: F.concat(F.lit("[^"), c, F.lit(f"{END}]*+(?:"), c, acc, F.lit(f"|{END})")))
    return F.concat(F.substr(episode, F.lit(1), F.lit(1)), F.when(F.length(episode) > 1, inner).otherwise(""))


def count_gaps(symbols: Column, episode: Column) -> Column:
    """Non-overlapping gap-tolerant occurrences of ``episode`` in ``symbols``."""
    short = F.regexp_count(symbols, gap_pattern(episode))
    closed = F.concat(symbols, F.lit(END))
    pattern = _linear_pattern(episode)
    cut = F.instr(F.regexp_replace(closed, pattern, F.lit("")), END) == 0
    long = F.regexp_count(closed, pattern) - cut.cast("int")
    return F.when(F.length(symbols) <= LONG, short).otherwise(long)


def drop_pattern(episode: Column) -> Column:
    """Tokens of the contiguous automaton: full match first, then each way to fail, then any symbol."""

    def failing(i: Column) -> Column:
        head = F.substring(episode, F.lit(1), i)
        return F.concat(head, F.lit("[^"), F.substring(episode, i + 1, F.lit(1)), F.lit("]"))

    fails = F.when(F.length(episode) > 1, F.transform(F.reverse(F.sequence(F.lit(1), F.length(episode) - 1)), failing)).otherwise(F.array().cast("array<string>"))
    return F.array_join(F.concat(F.array(episode), fails, F.array(F.concat(F.lit("[^"), F.substring(episode, F.lit(1), F.lit(1)), F.lit("]")))), "|")


def count_episode(symbols: Column, episode: Column, gap: str = "any", on_mismatch: str = "drop") -> Column:
    if gap == "any":
        return count_gaps(symbols, episode)
    if on_mismatch == "retry":
        return F.regexp_count(symbols, episode)
    tokens = F.regexp_extract_all(symbols, drop_pattern(episode), F.lit(0))
    return F.size(F.filter(tokens, lambda t: t == episode))


def count_fold(names: Column, episode: Column, gap: str = "any") -> Column:
    """The automaton as a fold over arrays of symbols; ``gap`` "none" drops on mismatch."""
    k = F.size(episode)
    start = F.struct(F.lit(0).alias("at"), F.lit(0).alias("n"))

    def step(s: Column, x: Column) -> Column:
        hit = F.get(episode, s["at"]) == x
        done = hit & (s["at"] + 1 == k)
        miss = s["at"] if gap == "any" else F.lit(0)
        return F.struct(F.when(done, 0).when(hit, s["at"] + 1).otherwise(miss).alias("at"), (s["n"] + done.cast("int")).alias("n"))

    return F.aggregate(names, start, step, lambda s: s["n"])


def count_chunked(chunks: DataFrame, episode: str) -> DataFrame:
    """(owner, cnt) of the gap-tolerant episode over (owner, chunk_no, symbols).

    Each chunk is summed up for every start state; the summaries of an owner, a few
    numbers a chunk, are then composed in order.
    """
    k = len(episode)
    letters = F.array(*[F.lit(c) for c in episode])

    def walk(state: int) -> Column:
        start = F.struct(F.lit(state).alias("at"), F.lit(0).alias("n"))

        def step(s: Column, x: Column) -> Column:
            hit = F.get(letters, s["at"]) == x
            done = hit & (s["at"] + 1 == k)
            return F.struct(F.when(done, 0).when(hit, s["at"] + 1).otherwise(s["at"]).alias("at"), (s["n"] + done.cast("int")).alias("n"))

        return F.aggregate(F.split("symbols", ""), start, step)

    summed = chunks.select("owner", "chunk_no", F.array(*[walk(i) for i in range(k)]).alias("by_state"))
    ordered = summed.groupBy("owner").agg(F.array_sort(F.collect_list(F.struct("chunk_no", "by_state"))).alias("all"))
    start = F.struct(F.lit(0).alias("at"), F.lit(0).cast("long").alias("n"))

    def compose(s: Column, c: Column) -> Column:
        then = F.get(c["by_state"], s["at"])
        return F.struct(then["at"].alias("at"), (s["n"] + then["n"]).alias("n"))

    return ordered.select("owner", F.aggregate("all", start, compose, lambda s: s["n"]).alias("cnt"))


def chunked(sequences: DataFrame, size: int) -> DataFrame:
    """(owner, chunk_no, symbols): the strings of (owner, symbols) cut every ``size`` symbols."""
    cuts = F.sequence(F.lit(0), F.ceil(F.length("symbols") / size).cast("int") - 1)
    return sequences.where("length(symbols) > 0").select("owner", F.explode(cuts).alias("chunk_no"), "symbols").select(
        "owner", "chunk_no", F.substring("symbols", F.col("chunk_no") * size + 1, F.lit(size)).alias("symbols")
    )


def occurrence_span(symbols: Column, episode: Column) -> Column:
    """Struct (first, last): 1-based positions of the first symbol of the first match and the
    last symbol of the last match; null without a match."""
    parts = F.split(symbols, gap_pattern(episode))
    return F.when(F.size(parts) > 1, F.struct((F.length(F.get(parts, F.lit(0))) + 1).alias("first"), (F.length(symbols) - F.length(F.get(parts, F.size(parts) - 1))).alias("last")))


