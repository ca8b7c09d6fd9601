"""Frequent episodes: support, level-wise and local mining, closure."""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tracemine.functions.counting import END, count_episode
from tracemine.session import cut, ship

#: Frequent episodes an owner may have at one level; beyond it the length must be bounded lower.
MAX_EPISODES = 200_000
#: Symbols of an owner that are counted in one row.
PACK = 1 << 16


def support(n: Column, p: float = 0.01, cap: float | None = 10, floor: float = 2, fixed: float | None = None) -> Column:
    """Least count of a frequent episode for an owner of ``n`` calls: n * p, at most cap, at least floor."""
    if fixed is not None:
        return F.lit(float(fixed))
    share = n * F.lit(float(p))
    bounded = F.least(share, F.lit(float(cap))) if cap is not None else share
    return F.greatest(bounded, F.lit(float(floor)))


def _frequent(counted: DataFrame, limits: DataFrame, strict: bool) -> DataFrame:
    test = F.col("cnt") > F.col("limit") if strict else F.col("cnt") >= F.col("limit")
    return counted.join(limits, "owner").where(test).select("owner", "episode", "len", "cnt")


def _count_native(sequences: DataFrame, candidates: DataFrame, gap: str, on_mismatch: str) -> DataFrame:
    """All candidates of an owner in one pass over each of its strings, by SQL expressions."""
    wanted = candidates.groupBy("owner").agg(F.collect_list("episode").alias("episodes"))
    hits = F.transform("episodes", lambda e: F.struct(e.alias("episode"), count_episode(F.col("symbols"), e, gap, on_mismatch).cast("long").alias("c")))
    found = sequences.join(wanted, "owner").select("owner", F.explode(hits).alias("h")).where("h.c > 0")
    return found.groupBy("owner", F.col("h.episode").alias("episode")).agg(F.sum("h.c").alias("cnt")).withColumn("len", F.length("episode"))


def _packed(kinds: DataFrame) -> DataFrame:
    """(owner, texts): an owner's different strings, joined by how often they occur, in rows of about ``PACK`` symbols.

    A busy owner has many rows, so its counting spreads over tasks; a longer string is a row of its own at most.
    """
    parts = kinds.groupBy("owner").agg(F.ceil(F.sum(F.length("symbols")) / PACK).alias("parts"))
    dealt = kinds.join(parts, "owner").withColumn("part", F.pmod(F.xxhash64("symbols"), F.col("parts")))
    joined = dealt.groupBy("owner", "part", "m").agg(F.concat(F.array_join(F.collect_list("symbols"), END), F.lit(END)).alias("text"))
    return joined.groupBy("owner", "part").agg(F.collect_list(F.struct("m", "text")).alias("texts")).drop("part")


def _count(packs: DataFrame, candidates: DataFrame, gap: str, on_mismatch: str) -> DataFrame:
    """All candidates of an owner over its packs; each pattern is compiled once for a batch."""
    ship(packs.sparkSession)
    wanted = candidates.groupBy("owner").agg(F.collect_list("episode").alias("episodes"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            matchers: dict[str, Callable[[str], int]] = {}
            for owner, texts, wanted in zip(b["owner"], b["texts"], b["episodes"], strict=True):
                out = []
                for e in wanted:
                    count = matchers.get(e) or matchers.setdefault(e, matcher(e, gap, on_mismatch))
                    if n := sum(t["m"] * count(t["text"]) for t in texts):
                        out.append((owner, e, n))
                yield pd.DataFrame(out, columns=["owner", "episode", "c"])

    kind = dict(packs.dtypes)["owner"]
    found = packs.join(wanted, "owner").select("owner", "texts", "episodes").mapInPandas(run, f"owner {kind}, episode string, c long")
    return found.groupBy("owner", "episode").agg(F.sum("c").alias("cnt")).withColumn("len", F.length("episode"))


def mine(
    sequences: DataFrame,
    p: float = 0.01,
    cap: float | None = 10,
    floor: float = 2,
    fixed: float | None = None,
    strict: bool = False,
    gap: str = "any",
    on_mismatch: str = "drop",
    max_len: int | None = 4,
    candidates: str = "extend",
    impl: str = "levelwise",
) -> DataFrame:
    """(owner, episode, len, cnt) of all frequent episodes of (owner, symbols) strings.

    An owner's count is the sum over its strings; equal ones are counted once and multiplied. ``candidates`` "extend" adds a frequent
    symbol to a frequent episode, "concat" joins any two frequent episodes whose lengths add
    up. Levels end at ``max_len`` or, with None, where no episode is frequent. ``impl``
    "local" mines each owner in one task, for many short owners.
    """
    # Every level reads the strings again; what made them runs once.
    rows = sequences.select("owner", "symbols").where("symbols <> ''")
    kinds = cut(rows.groupBy("owner", "symbols").agg(F.count("*").alias("m")))
    limits = kinds.groupBy("owner").agg(F.sum(F.length("symbols") * F.col("m")).alias("n")).select("owner", support(F.col("n"), p, cap, floor, fixed).alias("limit"))
    if impl == "local":
        return _local(kinds, limits, strict, gap, on_mismatch, max_len)
    single = kinds.select("owner", "m", F.explode(F.split("symbols", "")).alias("episode")).where("episode <> ''")
    level = _frequent(single.groupBy("owner", "episode").agg(F.sum("m").alias("cnt")).withColumn("len", F.lit(1)), limits, strict)
    level = cut(level)
    packs = cut(_packed(kinds)) if max_len is None or max_len > 1 else None
    rule = _pruning(gap, on_mismatch)
    first, levels = level, [level]
    length = 1
    while (max_len is None or length < max_len) and not level.isEmpty():
        length += 1
        if candidates == "extend":
            new = level.select("owner", F.col("episode").alias("a")).join(first.select("owner", F.col("episode").alias("b")), "owner")
        else:
            known = _union(levels)
            a = known.select("owner", F.col("episode").alias("a"), F.col("len").alias("la"))
            b = known.select("owner", F.col("episode").alias("b"), F.col("len").alias("lb"))
            new = a.join(b, "owner").where(F.col("la") + F.col("lb") == length)
        new = new.select("owner", F.concat("a", "b").alias("episode")).distinct()
        level = cut(_frequent(_count(packs, new, gap, rule), limits, strict))
        widest = level.groupBy("owner").agg(F.count("*").alias("c")).agg(F.max("c")).first()[0]
        if widest and widest > MAX_EPISODES:
            raise ValueError(f"an owner has {widest} frequent episodes of length {length}: lower max_len")
        levels.append(level)
    if rule == on_mismatch or len(levels) == 1:
        return _union(levels)
    return levels[0].unionByName(_frequent(_count(packs, _union(levels[1:]), gap, on_mismatch), limits, strict))


def mine_settings(sequences: DataFrame, settings: list[tuple[float, int | None]], impl: str = "levelwise") -> Callable[[float, int | None], DataFrame]:
    """``mine`` for several (p, max_len) at once: the result, called with one of them, gives its episodes.

    Counts with gaps depend on neither and do not rise with length, so the lowest support and the
    greatest length hold the episodes of all.
    """
    rows = sequences.select("owner", "symbols").where("symbols <> ''")
    lengths = [n for _, n in settings]
    every = cut(mine(rows, p=min(p for p, _ in settings), max_len=None if None in lengths else max(lengths), impl=impl))
    sizes = cut(rows.groupBy("owner").agg(F.sum(F.length("symbols")).alias("n")))

    def of(p: float, max_len: int | None) -> DataFrame:
        short = every if max_len is None else every.where(F.col("len") <= max_len)
        return _frequent(short, sizes.select("owner", support(F.col("n"), p).alias("limit")), False)

    return of


def _pruning(gap: str, on_mismatch: str) -> str:
    """The count to prune levels by. Where mismatches are dropped, an episode may count more than
    its parts; leftmost occurrences are never fewer and do not rise with length, so a level
    that holds them loses nothing."""
    return "retry" if gap == "none" else on_mismatch


def _union(levels: list[DataFrame]) -> DataFrame:
    out = levels[0]
    for df in levels[1:]:
        out = out.unionByName(df)
    return out


def count_plain(text: str, episode: str, gap: str = "any", on_mismatch: str = "drop") -> int:
    """The automaton in plain Python, one string and one episode."""
    if gap == "none" and on_mismatch == "retry":
        return text.count(episode)
    at = n = 0
    for c in text:
        if c == episode[at]:
            at += 1
            if at == len(episode):
                n, at = n + 1, 0
        elif gap == "none":
            at = 0
    return n


def matcher(episode: str, gap: str = "any", on_mismatch: str = "drop") -> Callable[[str], int]:
    """Counts an episode in strings that each end with ``END``, looking at no symbol twice."""
    if len(episode) == 1 or (gap == "none" and on_mismatch == "retry"):
        return lambda text: text.count(episode)
    signs = [re.escape(c) for c in episode]
    if gap == "any":
        rest = f"[^{signs[-1]}{END}]*+(?:({signs[-1]})|{END})"
        for c in reversed(signs[1:-1]):
            rest = f"[^{c}{END}]*+(?:{c}{rest}|{END})"
        pattern = re.compile(signs[0] + rest)
    else:
        fails = ["".join(signs[:i]) + f"[^{signs[i]}]" for i in range(len(signs) - 1, -1, -1)]
        pattern = re.compile("|".join([f"({''.join(signs)})", *fails]))
    return lambda text: sum(map(bool, pattern.findall(text)))


def mine_plain(texts: list[str] | dict[str, int], limit: float, strict: bool = False, gap: str = "any", on_mismatch: str = "drop", max_len: int | None = 4) -> dict[str, int]:
    """Frequent episodes of one owner's strings, given as a list or with how often each occurs."""
    enough = (lambda c: c > limit) if strict else (lambda c: c >= limit)
    texts = [(times, "".join(t + END for t in same)) for times, same in _by_times(texts).items()]
    count = lambda e, rule: sum(m * f(t) for f in [matcher(e, gap, rule)] for m, t in texts)
    rule = _pruning(gap, on_mismatch)
    singles = {c: n for c in sorted(set("".join(t for _, t in texts)) - {END}) if enough(n := count(c, rule))}
    out, level = dict(singles), list(singles)
    while level and (max_len is None or len(level[0]) < max_len):
        found = {e: n for a in level for b in singles if enough(n := count(e := a + b, rule))}
        if len(found) > MAX_EPISODES:
            raise ValueError("too many frequent episodes: lower max_len")
        out |= found
        level = list(found)
    if rule != on_mismatch:
        out = {e: n for e in out if enough(n := count(e, on_mismatch))}
    return out


def _by_times(texts: list[str] | dict[str, int]) -> dict[int, list[str]]:
    """Different strings by how often they occur."""
    out: dict[int, list[str]] = {}
    for t, times in (texts if isinstance(texts, dict) else Counter(texts)).items():
        out.setdefault(times, []).append(t)
    return out


def _local(kinds: DataFrame, limits: DataFrame, strict: bool, gap: str, on_mismatch: str, max_len: int | None) -> DataFrame:
    ship(kinds.sparkSession)
    owners = kinds.groupBy("owner").agg(F.collect_list(F.struct("symbols", "m")).alias("texts")).join(limits, "owner")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            out = []
            for owner, texts, limit in zip(b["owner"], b["texts"], b["limit"], strict=True):
                out += [(owner, e, len(e), n) for e, n in mine_plain({t["symbols"]: t["m"] for t in texts}, limit, strict, gap, on_mismatch, max_len).items()]
            yield pd.DataFrame(out, columns=["owner", "episode", "len", "cnt"])

    return owners.select("owner", "texts", "limit").mapInPandas(run, "owner string, episode string, len int, cnt long")


def _shortened(episodes: DataFrame, gap: str) -> DataFrame:
    """Each episode's sub-episodes of one symbol less, or all its contiguous ones, with the episode's count."""
    n = F.length("episode")
    without = lambda i: F.concat(F.substring("episode", F.lit(1), i - 1), F.substr(F.col("episode"), i + 1))
    if gap == "any":
        subs = F.array_distinct(F.transform(F.sequence(F.lit(1), n), without))
    else:
        runs = F.transform(F.sequence(F.lit(1), n), lambda i: F.transform(F.sequence(F.lit(1), n - i + 1), lambda k: F.substring("episode", i, k)))
        subs = F.array_remove(F.array_distinct(F.flatten(runs)), F.col("episode"))
    return episodes.where("len > 1").select("owner", F.explode(subs).alias("episode"), F.col("cnt").alias("super_cnt"))


def close(episodes: DataFrame, mode: str = "maximal", gap: str = "any") -> DataFrame:
    """Keep maximal episodes (no frequent longer one contains them), standard closed ones (no
    longer one with the same count does), or all.

    Gap-tolerant counts do not rise with length, so it is enough to look one symbol further.
    Contiguous ones may, so all longer ones are looked at; one that counts more closes a shorter one too.
    """
    if mode == "all":
        return episodes
    longer = _shortened(episodes, gap)
    if mode == "maximal":
        return episodes.join(longer.select("owner", "episode").distinct(), ["owner", "episode"], "left_anti")
    best = longer.groupBy("owner", "episode").agg(F.max("super_cnt").alias("super_cnt"))
    return episodes.join(best, ["owner", "episode"], "left").where("super_cnt IS NULL OR super_cnt < cnt").drop("super_cnt")


def mine_bruteforce(sequences: DataFrame, letters: list[str], max_len: int = 3, p: float = 0.01, gap: str = "any", on_mismatch: str = "drop", **bounds) -> DataFrame:
    """Frequent episodes by counting every tuple over the alphabet, without pruning."""
    from tracemine.functions.alphabet import all_tuples

    rows = sequences.select("owner", "symbols")
    every = [e for k in range(1, max_len + 1) for e in all_tuples(letters, k)]
    limits = rows.groupBy("owner").agg(F.sum(F.length("symbols")).alias("n")).select("owner", support(F.col("n"), p, **bounds).alias("limit"))
    owners = rows.select("owner").distinct().select("owner", F.explode(F.array(*[F.lit(e) for e in every])).alias("episode"))
    return _frequent(_count_native(rows, owners, gap, on_mismatch), limits, False)
