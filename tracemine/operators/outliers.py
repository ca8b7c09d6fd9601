"""Nearest-neighbour outliers inside clusters, small clusters, and abnormal units.

Equal vectors are collapsed first: a vector that occurs twice has a neighbour at distance 0
and needs no search. What is left is searched exactly by a join inside the cluster
(``exact``), by blocks of vectors compared in tasks (``blocked``), by a band of norms that
the triangle inequality allows (``pruned``), or approximately by MLlib's hashing (``lsh``).

The join deals a cluster to cells, cut at quantiles. A vector meets its own cell, and then the
cells that are no farther than the neighbour it found there: all that may hold a nearer one.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tracemine.session import cut, ship

#: Slack for float sums at the threshold: a cluster of equal distances has no outlier.
SLACK = 1e-9
#: Quantiles at which a key may be cut.
CUTS = 512


def _distance(a: str, b: str):
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, d: s + d))


def nearest(vectors: DataFrame, algo: str = "exact", block: int = 1024, bucket_length: float | None = None, tables: int = 4) -> DataFrame:
    """(id, cluster, nn): the distance of each (id, cluster, vector) to the nearest other one.

    A vector alone in its cluster has a null distance.
    """
    # What made the vectors runs once.
    rows = cut(vectors.select("id", "cluster", "vector"))
    kinds = rows.groupBy("cluster", "vector").agg(F.min("id").alias("rep"), F.count("*").alias("m"))
    search = {"exact": _exact, "blocked": lambda k: _blocked(k, block), "pruned": _pruned, "lsh": lambda k: _lsh(k, bucket_length, tables)}[algo]
    found = search(kinds)
    known = kinds.join(found, ["cluster", "rep"], "left").select("cluster", "vector", F.when(F.col("m") > 1, F.lit(0.0)).otherwise(F.col("d")).alias("nn"))
    return rows.join(known, ["cluster", "vector"]).select("id", "cluster", "nn")


def _exact(kinds: DataFrame) -> DataFrame:
    return _joined(_celled(kinds.withColumn("keys", F.col("vector")), 64), True)


def _celled(rows: DataFrame, size: int) -> DataFrame:
    """``rows`` with ``at``, its chosen keys, ``cuts``, the quantiles at which the cluster cuts each of them, and ``cell``.

    The k keys that take most values are cut so that about ``size`` rows share a cell; a cluster of less than
    2 ``size`` rows is one. Cells are numbered by a hash: two under one number cost time, no result.
    """
    sizes = rows.groupBy("cluster").agg(F.count("*").alias("__n"))
    shares = [i / CUTS for i in range(1, CUTS)]
    spread = rows.select("cluster", F.posexplode("keys").alias("__i", "__v")).groupBy("cluster", "__i").agg(F.percentile_approx("__v", shares).alias("__p"))
    each = F.struct((-F.size(F.array_distinct("__p"))).alias("few"), F.col("__i").alias("i"), F.col("__p").alias("p"))
    plan = spread.groupBy("cluster").agg(F.array_sort(F.collect_list(each)).alias("__by")).join(sizes, "cluster")
    share = F.col("__n") / size
    plan = plan.withColumn("__k", F.least(F.size("__by"), F.greatest(F.lit(0), F.floor(F.log2(share)).cast("int"))))
    plan = plan.withColumn("__q", F.least(F.lit(CUTS), F.when(F.col("__k") > 0, F.ceil(F.pow(share, 1 / F.col("__k")))).otherwise(1)).cast("int"))
    points = F.filter(F.sequence(F.lit(0), F.lit(CUTS - 1)), lambda j: (j > 0) & (j < F.col("__q")))
    cut_at = lambda x: F.array_distinct(F.transform(points, lambda j: F.element_at(x["p"], F.floor(j * CUTS / F.col("__q")).cast("int"))))
    chosen = F.slice("__by", F.lit(1), F.col("__k"))
    plan = plan.select("cluster", F.transform(chosen, lambda x: x["i"]).alias("__pick"), F.transform(chosen, cut_at).alias("cuts"))
    out = rows.join(plan, "cluster", "left").withColumn("at", F.transform("__pick", lambda i: F.get("keys", i))).drop("__pick", "keys")
    return out.withColumn("cell", F.xxhash64(F.zip_with("at", "cuts", _place)))


def _place(x, cuts):
    """The number of cuts below ``x``."""
    return F.size(F.filter(cuts, lambda c: c < x))


def _reach(euclidean: bool):
    """The cells, but its own, that a vector's ``bound`` reaches: ranges of each key, of coordinates only those in the ball."""
    # Keys are rounded, and so is a key less the bound.
    r = F.col("bound") * (1 + SLACK) + 1e-12 * F.coalesce(F.array_max(F.transform("at", F.abs)), F.lit(0.0))

    def further(acc, key):
        x, cuts = key["x"], key["c"]

        def beside(j):
            low = F.when(j > 0, F.element_at(cuts, j) - x)
            high = F.when(j < F.size(cuts), x - F.element_at(cuts, j + 1))
            return F.greatest(F.lit(0.0), low, high)

        reached = F.transform(F.sequence(_place(x - r, cuts), _place(x + r, cuts)), lambda j: F.struct(j.alias("j"), (F.pow(beside(j), 2.0) if euclidean else F.lit(0.0)).alias("d")))
        grown = F.transform(acc, lambda a: F.transform(F.filter(reached, lambda e: a["d"] + e["d"] <= r * r), lambda e: F.struct(F.concat(a["to"], F.array(e["j"])).alias("to"), (a["d"] + e["d"]).alias("d"))))
        return F.flatten(grown)

    start = F.array(F.struct(F.array().cast("array<int>").alias("to"), F.lit(0.0).alias("d")))
    cells = F.aggregate(F.arrays_zip(F.col("at").alias("x"), F.col("cuts").alias("c")), start, further)
    return F.array_remove(F.array_distinct(F.transform(cells, lambda a: F.xxhash64(a["to"]))), F.col("cell"))


def _bounded(celled: DataFrame, own: DataFrame) -> DataFrame:
    """The vectors to search with ``bound``: the distance in their own cell, or, alone there, to some other vector of the cluster."""
    some = celled.groupBy("cluster").agg(F.min(F.struct("rep", "vector")).alias("__a"), F.max(F.struct("rep", "vector")).alias("__b"))
    known = celled.where("m = 1").join(own, ["cluster", "rep"], "left").join(some, "cluster")
    other = F.when(F.col("__a.rep") != F.col("rep"), _distance("vector", "__a.vector")).when(F.col("__b.rep") != F.col("rep"), _distance("vector", "__b.vector"))
    return known.withColumn("bound", F.coalesce("d", other)).drop("__a", "__b", "d").where("bound IS NOT NULL")


def _joined(celled: DataFrame, euclidean: bool) -> DataFrame:
    """(cluster, rep, d) by joins on the cell; a key may differ by no more than the distance does."""
    celled = cut(celled)
    other = celled.select("cluster", "cell", F.col("rep").alias("o"), F.col("vector").alias("y"))
    search = lambda asked: asked.join(other.hint("merge"), ["cluster", "cell"]).where("rep <> o").groupBy("cluster", "rep").agg(F.min(_distance("x", "y")).alias("d"))
    own = search(celled.where("m = 1").select("cluster", "cell", "rep", F.col("vector").alias("x")))
    bounded = cut(_bounded(celled, own))
    asked = bounded.select("cluster", F.explode(_reach(euclidean)).alias("cell"), "rep", F.col("vector").alias("x"))
    found = bounded.select("cluster", "rep", F.col("bound").alias("d")).unionByName(search(asked))
    return found.groupBy("cluster", "rep").agg(F.min("d").alias("d"))


def _blocked(kinds: DataFrame, block: int) -> DataFrame:
    """The same in tasks: blocks of a cell against each other, then what a cell is asked against its blocks.

    Memory is two blocks, rows out are linear.
    """
    ship(kinds.sparkSession)
    kind = dict(kinds.dtypes)
    celled = cut(_celled(kinds.withColumn("keys", F.col("vector")), block))
    sizes = celled.groupBy("cluster", "cell").agg(F.ceil(F.count("*") / block).cast("int").alias("nb"))
    dealt = celled.join(sizes, ["cluster", "cell"]).withColumn("mine", F.pmod(F.xxhash64("rep"), F.col("nb")).cast("int"))
    own = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
    own = own.withColumn("lo", F.least("mine", "other")).withColumn("hi", F.greatest("mine", "other"))

    def least(x: np.ndarray, y: np.ndarray, same: bool) -> np.ndarray:
        best = np.full(len(x), np.inf)
        # Without the cancellation of the expanded form: differences, a few rows at a time.
        for i in range(0, len(x), 64):
            d = np.sqrt(((x[i : i + 64, None, :] - y[None, :, :]) ** 2).sum(axis=2))
            if same:
                d[np.arange(len(d)), i + np.arange(len(d))] = np.inf
            best[i : i + 64] = d.min(axis=1, initial=np.inf)
        return best

    def inside(g: pd.DataFrame) -> pd.DataFrame:
        x = np.stack(g["vector"].to_numpy())
        best = least(x, x, True)
        return pd.DataFrame({"cluster": g["cluster"], "rep": g["rep"], "d": best})[np.isfinite(best)]

    def across(key: tuple, asking: pd.DataFrame, there: pd.DataFrame) -> pd.DataFrame:
        best = least(np.stack(asking["vector"].to_numpy()), np.stack(there["vector_there"].to_numpy()), False) if len(asking) and len(there) else np.full(len(asking), np.inf)
        return pd.DataFrame({"cluster": asking["cluster"], "rep": asking["rep"], "d": best})[np.isfinite(best)]

    out = f"cluster {kind['cluster']}, rep {kind['rep']}, d double"
    found = own.select("cluster", "cell", "rep", "vector", "lo", "hi").groupBy("cluster", "cell", "lo", "hi").applyInPandas(inside, out)
    bounded = cut(_bounded(celled, found.groupBy("cluster", "rep").agg(F.min("d").alias("d"))))
    asked = bounded.select("cluster", F.explode(_reach(True)).alias("cell"), "rep", "vector").join(sizes, ["cluster", "cell"])
    # A cell that many ask is asked in lots of about a block.
    lots = asked.groupBy("cluster", "cell").agg(F.ceil(F.count("*") / block).cast("int").alias("lots"))
    asked = asked.join(lots, ["cluster", "cell"]).withColumn("lot", F.pmod(F.xxhash64("rep"), F.col("lots")).cast("int")).withColumn("mine", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
    there = dealt.join(lots, ["cluster", "cell"]).withColumn("lot", F.explode(F.sequence(F.lit(0), F.col("lots") - 1)))
    key = ["cluster", "cell", "mine", "lot"]
    there = there.select(*[F.col(c).alias(f"{c}_there") for c in (*key, "vector")])
    other = asked.select(*key, "rep", "vector").groupBy(*key).cogroup(there.groupBy(*[f"{c}_there" for c in key])).applyInPandas(across, out)
    both = bounded.select("cluster", "rep", F.col("bound").alias("d")).unionByName(other)
    return both.groupBy("cluster", "rep").agg(F.min("d").alias("d"))


def _pruned(kinds: DataFrame) -> DataFrame:
    """Only vectors are compared whose norms, and distances to points on the axes, differ by no more than a known neighbour's distance."""
    return _joined(_celled(_pivoted(kinds), 64), False)


def _pivoted(kinds: DataFrame, pivots: int = 7) -> DataFrame:
    """``kinds`` with ``keys``: the norm, and the distances to the farthest points of the first axes."""
    tops = kinds.select("cluster", F.posexplode("vector").alias("i", "v")).where(F.col("i") < pivots).groupBy("cluster", "i").agg(F.max("v").alias("top"))
    axes = tops.groupBy("cluster").agg(F.collect_list(F.struct("i", "top")).alias("__axes"))
    norm = F.sqrt(F.aggregate("vector", F.lit(0.0), lambda s, v: s + v * v))
    gone = lambda p: F.transform("vector", lambda v, i: v - F.when(i == p["i"], p["top"]).otherwise(0.0))
    far = F.transform(F.coalesce("__axes", F.array().cast("array<struct<i:int,top:double>>")), lambda p: F.sqrt(F.aggregate(gone(p), F.lit(0.0), lambda s, v: s + v * v)))
    return kinds.join(axes, "cluster", "left").withColumn("keys", F.concat(F.array(norm), far)).drop("__axes")


def _lsh(kinds: DataFrame, bucket_length: float | None, tables: int) -> DataFrame:
    """Approximate: neighbours that share a hash bucket. Clusters are kept apart after the join."""
    from pyspark.ml.feature import BucketedRandomProjectionLSH
    from pyspark.ml.functions import array_to_vector

    # Zeros at the end make all vectors as long as the longest; distances inside a cluster stay.
    widest = kinds.agg(F.max(F.size("vector")).alias("w"))
    padded = F.concat("vector", F.array_repeat(F.lit(0.0), F.col("w") - F.size("vector")))
    rows = kinds.crossJoin(F.broadcast(widest)).withColumn("features", array_to_vector(padded)).drop("w")
    length = bucket_length or 2.0
    model = BucketedRandomProjectionLSH(inputCol="features", outputCol="hashes", bucketLength=length, numHashTables=tables, seed=1).fit(rows)
    pairs = model.approxSimilarityJoin(rows, rows, float("inf"), distCol="d")
    same = pairs.where("datasetA.cluster = datasetB.cluster AND datasetA.rep <> datasetB.rep")
    return same.groupBy(F.col("datasetA.cluster").alias("cluster"), F.col("datasetA.rep").alias("rep")).agg(F.min("d").alias("d"))


def flag(distances: DataFrame, sizes: DataFrame, k: float = 2.0, min_cluster: int = 4, ddof: int = 0) -> DataFrame:
    """(id, cluster, nn, limit, is_outlier): beyond mean + k standard deviations of the cluster.

    Clusters smaller than ``min_cluster`` are not tested.
    """
    sd = F.stddev_pop if ddof == 0 else F.stddev_samp
    stats = distances.groupBy("cluster").agg(F.avg("nn").alias("mean"), sd("nn").alias("sd")).join(sizes, "cluster")
    limit = F.when(F.col("cluster_size") >= min_cluster, F.col("mean") + k * F.col("sd"))
    out = distances.join(stats.withColumn("limit", limit), "cluster")
    far = F.col("nn") > F.col("limit") + SLACK * F.greatest(F.lit(1.0), F.col("mean"))
    return out.select("id", "cluster", "nn", "limit", F.coalesce(far, F.lit(False)).alias("is_outlier"))


def nn_outliers(clustered: DataFrame, feature: str, k: float = 2.0, min_cluster: int = 4, ddof: int = 0, algo: str = "blocked", ignore_clusters: bool = False) -> DataFrame:
    """Outliers of clustered features by ``feature`` ("freq" or "time"); ids are unit ids.

    ``ignore_clusters`` tests all units as one cluster, over dense vectors.
    """
    from tracemine.operators.features import dense

    if ignore_clusters:
        clustered = dense(clustered, feature).withColumn("cluster_id", F.lit("all"))
    rows = clustered.select(F.col("unit_id").alias("id"), F.col("cluster_id").alias("cluster"), F.col(feature).alias("vector"))
    sizes = rows.groupBy("cluster").agg(F.count("*").alias("cluster_size"))
    return flag(nearest(rows, algo), sizes, k, min_cluster, ddof)


def abnormal_units(
    clustered: DataFrame, features: tuple[str, ...] = ("freq", "time"), k: float = 2.0, min_cluster: int = 4, ddof: int = 0, algo: str = "blocked"
) -> DataFrame:
    """(unit_id, cluster_id, by_small, by_freq, by_time) of the units that any reason flags.

    Vectors of one cluster must be aligned, as they are under ``pattern``; other clusterings
    mix patterns, so their vectors are spread over the dictionary first.
    """
    from tracemine.operators.features import dense

    # Both features and the sizes read the units; what made them runs once.
    clustered = cut(clustered)
    mixed = not clustered.where("cluster_id <> pattern").isEmpty()
    out = clustered.select("unit_id", "cluster_id", (F.col("cluster_size") < min_cluster).alias("by_small"))
    for name in ("freq", "time"):
        if name in features:
            source = dense(clustered, name) if mixed else clustered
            found = nn_outliers(source, name, k, min_cluster, ddof, algo).select(F.col("id").alias("unit_id"), F.col("is_outlier").alias(f"by_{name}"))
            out = out.join(found, "unit_id", "left")
        else:
            out = out.withColumn(f"by_{name}", F.lit(False))
    out = out.select("unit_id", "cluster_id", "by_small", F.coalesce("by_freq", F.lit(False)).alias("by_freq"), F.coalesce("by_time", F.lit(False)).alias("by_time"))
    return out.where("by_small OR by_freq OR by_time")


def recall(approximate: DataFrame, exact: DataFrame) -> DataFrame:
    """Share of ids whose approximate neighbour is as near as the exact one."""
    both = exact.where("nn IS NOT NULL").select("id", F.col("nn").alias("e")).join(approximate.select("id", F.col("nn").alias("a")), "id", "left")
    return both.agg(F.avg(F.coalesce(F.col("a") <= F.col("e") + 1e-9, F.lit(False)).cast("double")).alias("recall"))
