"""Call sequences of functions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracemine.session import cut, ship


def profile(annotated: DataFrame, per: str = "invocation", distinct: bool = False) -> DataFrame:
    """(owner, seq_id, names, n): the time-ordered calls of each function.

    ``per``: one sequence an invocation, a thread or a function. ``distinct`` keeps one of
    equal sequences, as branches of a function do.
    """
    grain = {"invocation": ["invocation_id"], "thread": ["tid"], "function": []}[per]
    rows = annotated.where(F.col("function").isNotNull())
    ordered = F.transform(F.array_sort(F.collect_list(F.struct("start_us", "tie", "name"))), lambda x: x["name"])
    key = F.concat_ws("/", *[F.col(c).cast("string") for c in grain]) if grain else F.lit("")
    out = rows.groupBy(F.col("function").alias("owner"), *grain).agg(ordered.alias("names")).select("owner", key.alias("seq_id"), "names", F.size("names").cast("long").alias("n"))
    return out.dropDuplicates(["owner", "names"]) if distinct else out


def metric_signature(annotated: DataFrame) -> DataFrame:
    """Mean and spread of call durations by function: a signature that moves with the platform."""
    return annotated.where(F.col("function").isNotNull()).groupBy(F.col("function").alias("owner")).agg(
        F.count("*").alias("n"), F.avg("dur_us").alias("mean_us"), F.stddev_pop("dur_us").alias("sd_us")
    )


def raw_signature(profiled: DataFrame) -> DataFrame:
    """Whole call sequences as signature: a digest of each and how often it occurs."""
    digest = F.sha2(F.array_join("names", ","), 256)
    return profiled.groupBy("owner", digest.alias("sequence_sha")).agg(F.count("*").alias("cnt"))


def edits(xs: list[str], ys: list[str]) -> np.ndarray:
    """Edit distances (deletion, insertion, replacement) of all ``xs`` to all ``ys``.

    Rows of the distance table are taken for all of ``ys`` at once: as bits of a machine word where
    the longest of ``xs`` fits in one, else as numbers.
    """
    signs = {c: i for i, c in enumerate(sorted(set("".join(xs)) | set("".join(ys))))}
    width, size = max(map(len, ys), default=0), np.array([len(x) for x in xs], int)
    text = np.full((width, len(ys)), len(signs))  # past its end a string has a sign of its own
    for k, y in enumerate(ys):
        text[: len(y), k] = [signs[c] for c in y]
    ends = np.array([len(y) for y in ys], int)
    out = np.empty((len(xs), len(ys)), np.int32)
    for word in (np.uint16, np.uint32, np.uint64):
        if size.max(initial=0) <= np.iinfo(word).bits:
            for i in range(0, len(xs), 64):
                out[i : i + 64] = _edits_by_bits(xs[i : i + 64], signs, text, ends, word)
            return out
    for i, x in enumerate(xs):
        out[i] = _edits_by_numbers(np.array([signs[c] for c in x], int), text, ends)
    return out


def _edits_by_bits(xs: list[str], signs: dict[str, int], text: np.ndarray, ends: np.ndarray, word: type) -> np.ndarray:
    """A row's steps up and down are kept as bits, one for each sign of ``xs``."""
    places = np.zeros((len(xs), len(signs) + 1), word)
    for k, x in enumerate(xs):
        for p, c in enumerate(x):
            places[k, signs[c]] |= word(1 << p)
    size = np.array([len(x) for x in xs], int)
    last = np.array([1 << max(n - 1, 0) for n in size], word)[:, None]
    score = np.repeat(size.astype(np.int32)[:, None], len(ends), axis=1)
    out = score.copy()
    one = word(1)
    up, down = np.full(score.shape, np.iinfo(word).max, word), np.zeros(score.shape, word)
    for j, signs_there in enumerate(text):
        same = places[:, signs_there]
        diagonal = (((same & up) + up) ^ up) | same | down
        rise, fall = down | ~(diagonal | up), up & diagonal
        score += (rise & last) != 0
        score -= (fall & last) != 0
        rise, fall = (rise << one) | one, fall << one
        up, down = fall | ~(diagonal | rise), rise & diagonal
        done = ends == j + 1
        out[:, done] = score[:, done]
    out[size == 0] = ends
    return out


def _edits_by_numbers(x: np.ndarray, text: np.ndarray, ends: np.ndarray) -> np.ndarray:
    steps = np.arange(len(x) + 1, dtype=np.int32)
    row = np.repeat(steps[None, :], len(ends), axis=0)
    out = row[:, -1].copy()
    for j, signs_there in enumerate(text):
        new = np.empty_like(row)
        new[:, 0] = j + 1
        new[:, 1:] = np.minimum(row[:, :-1] + (x[None, :] != signs_there[:, None]), row[:, 1:] + 1)
        row = np.minimum.accumulate(new - steps, axis=1) + steps
        done = ends == j + 1
        out[done] = row[done, -1]
    return out


def nearest_sequences(sequences: DataFrame, block: int = 2048) -> DataFrame:
    """(a, b, s, edits): for each different sequence ``s`` of ``a`` the edits to the nearest one of ``b``.

    ``sequences`` (owner, s). A sequence counts once, whatever functions have it. Each pair of blocks of about ``block``
    sequences is one task's work, for both sides at once.
    """
    spark = sequences.sparkSession
    ship(spark)
    rows = cut(sequences.select("owner", "s").where("owner IS NOT NULL AND s IS NOT NULL").distinct())
    kinds = rows.groupBy("s").agg(F.array_sort(F.collect_list("owner")).alias("owners"))
    total = kinds.agg(F.ceil(F.count("*") / block).cast("int").alias("nb"))
    dealt = kinds.crossJoin(F.broadcast(total)).withColumn("mine", F.pmod(F.xxhash64("s"), F.col("nb")).cast("int"))
    dealt = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
    dealt = dealt.select("s", "owners", "mine", F.least("mine", "other").alias("lo"), F.greatest("mine", "other").alias("hi"))

    def nearest(d: np.ndarray, names: pd.Series, owners: pd.Series) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        at = np.repeat(np.arange(len(owners)), owners.map(len))
        whose = np.concatenate(owners.to_numpy())
        order = np.argsort(whose, kind="stable")
        known, first = np.unique(whose[order], return_index=True)
        least = np.minimum.reduceat(d[:, at[order]], first, axis=1)
        return np.repeat(names.to_numpy(object), len(known)), np.tile(known, len(names)), least.ravel()

    def compare(g: pd.DataFrame) -> pd.DataFrame:
        left, right = g[g["mine"] == g["lo"]], g[g["mine"] == g["hi"]]
        parts = [(np.empty(0, object), np.empty(0, object), np.empty(0, int))]
        if len(left) and len(right):
            d = edits(left["s"].tolist(), right["s"].tolist())
            parts.append(nearest(d, left["s"], right["owners"]))
            if g["lo"].iloc[0] != g["hi"].iloc[0]:
                parts.append(nearest(d.T, right["s"], left["owners"]))
        return pd.DataFrame({c: np.concatenate(x) for c, x in zip(("s", "b", "edits"), zip(*parts, strict=True), strict=True)})

    kind = dict(rows.dtypes)["owner"]
    found = dealt.groupBy("lo", "hi").applyInPandas(compare, f"s string, b {kind}, edits long").groupBy("s", "b").agg(F.min("edits").alias("edits"))
    return rows.withColumnRenamed("owner", "a").join(found, "s").where("a <> b").select("a", "b", "s", "edits")
