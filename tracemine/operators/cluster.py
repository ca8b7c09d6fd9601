"""Top-down clustering of execution units by the call types that appear in them.

All methods work on the distinct appearance patterns, of which a trace has few, and join the
answer back to the units: ``pattern`` gives each pattern its own cluster (the leaves of the
full tree, plain SQL); ``divisive`` and ``monothetic`` split the pattern set until a cluster's
diameter is small enough; ``bisecting_kmeans`` is MLlib's divisive method.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracemine.session import ship

#: Distinct patterns that one task may split; a trace beyond it needs ``pattern``.
MAX_PATTERNS = 20_000


def distances(x: np.ndarray, y: np.ndarray, metric: str) -> np.ndarray:
    """Hamming or Jaccard distances between 0/1 rows."""
    both = x.astype(float) @ y.T.astype(float)
    size = x.sum(axis=1)[:, None] + y.sum(axis=1)[None, :]
    return size - 2 * both if metric == "hamming" else 1 - both / np.maximum(size - both, 1)


def _split_divisive(x: np.ndarray, metric: str) -> np.ndarray:
    """Members of the splinter group: seeded by the farthest row, joined while that is closer."""
    d = distances(x, x, metric)
    out = np.zeros(len(x), bool)
    out[int(np.argmax(d.mean(axis=1)))] = True
    while True:
        stay = ~out
        if stay.sum() <= 1:
            return out
        gain = d[:, stay].sum(axis=1) / np.maximum(stay.sum() - 1, 1) - d[:, out].mean(axis=1)
        gain[out] = -np.inf
        best = int(np.argmax(gain))
        if gain[best] <= 0:
            return out
        out[best] = True


def _split_monothetic(x: np.ndarray, metric: str) -> np.ndarray:
    """Members that have the type which splits the rows most evenly."""
    have = x.sum(axis=0)
    return x[:, int(np.argmin(np.abs(have - len(x) / 2)))] > 0


def tree(x: np.ndarray, method: str, metric: str, max_diameter: float) -> np.ndarray:
    """A cluster number for each row, by splitting until no cluster is wider than allowed."""
    split = _split_divisive if method == "divisive" else _split_monothetic
    label = np.zeros(len(x), int)
    todo, fresh = [np.arange(len(x))], 0
    while todo:
        rows = todo.pop()
        if len(rows) > 1 and distances(x[rows], x[rows], metric).max() > max_diameter:
            side = split(x[rows], metric)
            if 0 < side.sum() < len(rows):
                todo += [rows[~side], rows[side]]
                continue
        label[rows] = fresh
        fresh += 1
    return label


def cluster(features: DataFrame, method: str = "pattern", metric: str = "hamming", max_diameter: float = 1, k: int = 8) -> DataFrame:
    """``features`` with ``cluster_id`` (string) and ``cluster_size`` (units in it)."""
    patterns = features.select("pattern", "types").distinct()
    if method == "pattern":
        labelled = patterns.select("pattern", F.col("pattern").alias("cluster_id"))
    elif method == "bisecting_kmeans":
        labelled = _kmeans(features, k)
    else:
        if patterns.limit(MAX_PATTERNS + 1).count() > MAX_PATTERNS:
            raise ValueError(f"over {MAX_PATTERNS} distinct patterns: use method='pattern'")
        ship(features.sparkSession)

        def split(rows: pd.DataFrame) -> pd.DataFrame:
            rows = rows.sort_values("pattern")
            names = sorted({t for types in rows["types"] for t in types})
            at = {t: i for i, t in enumerate(names)}
            x = np.zeros((len(rows), len(names)), int)
            for i, types in enumerate(rows["types"]):
                x[i, [at[t] for t in types]] = 1
            return pd.DataFrame({"pattern": rows["pattern"].to_numpy(), "cluster_id": [f"c{n}" for n in tree(x, method, metric, max_diameter)]})

        labelled = patterns.withColumn("all", F.lit(0)).groupBy("all").applyInPandas(split, "pattern string, cluster_id string")
    sized = features.join(F.broadcast(labelled), "pattern") if method != "pattern" else features.withColumn("cluster_id", F.col("pattern"))
    sizes = sized.groupBy("cluster_id").agg(F.count("*").alias("cluster_size"))
    return sized.join(sizes, "cluster_id")


def _kmeans(features: DataFrame, k: int) -> DataFrame:
    from pyspark.ml.clustering import BisectingKMeans
    from pyspark.ml.functions import array_to_vector

    from tracemine.operators.features import appearance

    vectors = appearance(features).groupBy("pattern", "appearance").agg(F.count("*").cast("double").alias("weight"))
    vectors = vectors.withColumn("features", array_to_vector(F.col("appearance").cast("array<double>")))
    model = BisectingKMeans(k=k, seed=1, weightCol="weight").fit(vectors)
    return model.transform(vectors).select("pattern", F.concat(F.lit("k"), F.col("prediction").cast("string")).alias("cluster_id"))
