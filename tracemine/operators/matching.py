"""From abnormal units to a ranked list of functions and the order in which they ran."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tracemine.functions.counting import occurrence_span


def _contained(episode: Column) -> Column:
    """All sub-sequences of an episode, itself included; 2^len, and len is bounded by mining."""
    grow = lambda acc, c: F.array_union(acc, F.transform(acc, lambda s: F.concat(s, c)))
    return F.filter(F.aggregate(F.split(episode, ""), F.array(F.lit("")), grow), lambda s: s != "")


def candidates(unit_episodes: DataFrame, signatures: DataFrame, match: str = "equal") -> DataFrame:
    """(unit, function, episode, cnt_unit, cnt_func) of every matching episode.

    ``equal`` joins equal episodes. ``subsequence`` lets a signature episode match any unit
    episode that contains it, and takes the largest such count.
    """
    units = unit_episodes.select(F.col("owner").alias("unit"), "episode", F.col("cnt").alias("cnt_unit"))
    if match == "subsequence":
        units = units.select("unit", F.explode(_contained(F.col("episode"))).alias("episode"), "cnt_unit").groupBy("unit", "episode").agg(F.max("cnt_unit").alias("cnt_unit"))
    functions = signatures.select(F.col("owner").alias("function"), "episode", F.col("cnt").alias("cnt_func"))
    return units.join(functions, "episode").select("unit", "function", "episode", "cnt_unit", "cnt_func")


def identify(cands: DataFrame, enabled: bool = True) -> DataFrame:
    """(unit, function, total_unit, total_func, matched, score, best_episode).

    A function is identified if the unit's total over matching episodes is at least the
    function's. ``score`` is the largest relative increase in percent.
    """
    increase = (F.col("cnt_unit") - F.col("cnt_func")) / F.col("cnt_func") * 100
    grouped = cands.withColumn("increase", increase).groupBy("unit", "function").agg(
        F.sum("cnt_unit").alias("total_unit"),
        F.sum("cnt_func").alias("total_func"),
        F.count("*").alias("matched"),
        F.max("increase").alias("score"),
        # Ties of the increase go to the first episode by name.
        F.min_by("episode", F.struct((-F.col("increase")).alias("i"), "episode")).alias("best_episode"),
    )
    return grouped.where("total_unit >= total_func") if enabled else grouped


def with_share(identified: DataFrame, unit_episodes: DataFrame, signatures: DataFrame, denom: str = "function") -> DataFrame:
    """``pct``: matching episodes in percent of the function's, the unit's or both sides' episodes."""
    per_f = signatures.groupBy(F.col("owner").alias("function")).agg(F.count("*").alias("n_func"))
    per_u = unit_episodes.groupBy(F.col("owner").alias("unit")).agg(F.count("*").alias("n_unit"))
    both = identified.join(per_f, "function").join(per_u, "unit")
    base = {"function": F.col("n_func"), "unit": F.col("n_unit"), "union": F.col("n_func") + F.col("n_unit") - F.col("matched")}[denom]
    return both.withColumn("pct", 100 * F.col("matched") / base)


def rank(scored: DataFrame, direction: str = "desc", per: str = "function", tie: bool = True) -> DataFrame:
    """Functions with ``rank`` from 1. Ties of the score go to the higher share, then to the name.

    ``per`` "function" takes a function's best unit first; "unit" ranks inside each unit.
    """
    key = ([F.col("score").desc()] if direction == "desc" else [F.col("score").asc()]) + ([F.col("pct").desc()] if tie else []) + [F.col("function").asc()]
    if per == "unit":
        return scored.withColumn("rank", F.row_number().over(Window.partitionBy("unit").orderBy(*key)))
    best = Window.partitionBy("function").orderBy(F.col("score").desc(), F.col("pct").desc(), F.col("unit").asc())
    top = scored.withColumn("__r", F.row_number().over(best)).where("__r = 1").drop("__r")
    # One row per identified function: a list for people, small beside the trace.
    return top.withColumn("rank", F.row_number().over(Window.orderBy(*key)))


def rank_random(identified: DataFrame) -> DataFrame:
    """The identified functions in an order that knows nothing of the trace: by a hash of their names."""
    names = identified.select("function").distinct()
    return names.withColumn("rank", F.row_number().over(Window.orderBy(F.md5("function"), "function")))


def match_raw(sequences: DataFrame, profiled: DataFrame) -> DataFrame:
    """(function, units): units whose whole sequence equals one of the function's; the baseline without episodes.

    Both sides have (owner, symbols).
    """
    mine = sequences.select(F.col("owner").alias("unit"), F.sha2("symbols", 256).alias("h"))
    known = profiled.select(F.col("owner").alias("function"), F.sha2("symbols", 256).alias("h")).distinct()
    return mine.join(known, "h").groupBy("function").agg(F.countDistinct("unit").alias("units"))


def call_path(identified: DataFrame, cands: DataFrame, sequences: DataFrame) -> DataFrame:
    """(function, first_us, last_us, position): when each identified function was active.

    ``sequences`` has the units' (owner, symbols, starts). The interval spans all
    occurrences of its matching episodes in its units.
    """
    pairs = identified.select("unit", "function").join(cands.select("unit", "function", "episode"), ["unit", "function"])
    spots = pairs.join(sequences.select(F.col("owner").alias("unit"), "symbols", "starts"), "unit")
    spots = spots.withColumn("span", occurrence_span(F.col("symbols"), F.col("episode"))).where("span IS NOT NULL")
    times = spots.select("function", F.element_at("starts", F.col("span.first")).alias("a"), F.element_at("starts", F.col("span.last")).alias("b"))
    active = times.groupBy("function").agg(F.min("a").alias("first_us"), F.max("b").alias("last_us"))
    return active.withColumn("position", F.row_number().over(Window.orderBy("first_us", "last_us", "function")))


def refine_path(path: DataFrame, edges: DataFrame) -> DataFrame:
    """Neighbours of the path that the call graph (caller, callee) allows, in either direction."""
    nxt = path.select(F.col("function").alias("after"), (F.col("position") - 1).alias("position"))
    steps = path.select("function", "position").join(nxt, "position")
    known = edges.select(F.col("caller").alias("function"), F.col("callee").alias("after")).unionByName(edges.select(F.col("callee").alias("function"), F.col("caller").alias("after"))).distinct()
    return steps.join(known, ["function", "after"], "left_semi").select("position", "function", "after")


def call_edges(spans: DataFrame) -> DataFrame:
    """(caller, callee) from function intervals of ``annotate.intervals``: parent and child by depth."""
    child = spans.select("host", "pid", "tid", F.col("function").alias("callee"), F.col("from_us").alias("at"), (F.col("depth") - 1).alias("depth"))
    parent = spans.select("host", "pid", "tid", F.col("function").alias("caller"), "from_us", "to_us", "depth")
    inside = (F.col("at") >= F.col("from_us")) & (F.col("at") < F.col("to_us"))
    return child.join(parent, ["host", "pid", "tid", "depth"]).where(inside).select("caller", "callee").distinct()


def drop_common(scored: DataFrame, signatures: DataFrame, max_share: float = 0.5, utilities: DataFrame | None = None) -> DataFrame:
    """Leave out functions whose every episode occurs in more than ``max_share`` of the
    signatures, and listed utility functions."""
    total = signatures.agg(F.countDistinct("owner").alias("t"))
    spread = signatures.groupBy("episode").agg(F.countDistinct("owner").alias("o")).crossJoin(F.broadcast(total))
    own = signatures.join(spread, "episode").groupBy("owner").agg(F.min(F.col("o") / F.col("t")).alias("least"))
    common = own.where(F.col("least") > max_share).select(F.col("owner").alias("function"))
    out = scored.join(common, "function", "left_anti")
    return out.join(utilities.select("function"), "function", "left_anti") if utilities is not None else out
