"""The whole diagnosis: from a recent trace and stored signatures to ranked functions."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracemine.functions.alphabet import encode
from tracemine.operators import cluster as clusters
from tracemine.operators import episodes, features, matching, outliers, units
from tracemine.session import cut


@dataclass(frozen=True)
class InferConfig:
    """Every choice of an inference. ``max_len`` bounds episodes and should be reported with results."""

    gap_k: float = 2.0
    gap: str = "exit_enter"
    switch: str = "cpu"
    scope: str = "global"
    cluster: str = "pattern"
    outlier_k: float = 2.0
    min_cluster: int = 4
    features: tuple[str, ...] = ("freq", "time")
    algo: str = "blocked"
    p: float = 0.01
    max_len: int | None = 3
    closure: str = "maximal"
    match: str = "equal"
    direction: str = "desc"
    denom: str = "function"
    impl: str = "levelwise"
    check_totals: bool = True


@dataclass
class Inference:
    segmented: DataFrame
    clustered: DataFrame
    abnormal: DataFrame
    unit_episodes: DataFrame
    candidates: DataFrame
    identified: DataFrame
    ranked: DataFrame
    path: DataFrame
    sequences: DataFrame
    views: dict[str, DataFrame] = field(default_factory=dict)


def recent(calls: DataFrame, end_us: int, seconds: float = 90, hosts: list[str] | None = None) -> DataFrame:
    """Calls of the last ``seconds`` before ``end_us``, of the hosts under suspicion."""
    out = calls.where((F.col("start_us") >= end_us - int(seconds * 1_000_000)) & (F.col("start_us") < end_us))
    return out.where(F.col("host").isin(hosts)) if hosts else out


def detect(calls: DataFrame, config: InferConfig = InferConfig()) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(segmented calls, clustered units, abnormal units)."""
    segmented = units.segment(calls, k=config.gap_k, scope=config.scope, gap=config.gap, switch=config.switch)
    clustered = clusters.cluster(features.build(segmented), config.cluster)
    return segmented, clustered, outliers.abnormal_units(clustered, config.features, config.outlier_k, config.min_cluster, algo=config.algo)


def abnormal_sequences(segmented: DataFrame, abnormal: DataFrame, letters: dict[str, str]) -> DataFrame:
    """(owner, seq_id, symbols, starts) of abnormal units; their ids are few beside the calls."""
    mine = segmented.join(abnormal.select("unit_id").distinct(), "unit_id", "left_semi")
    return units.unit_sequences(mine).select("owner", "seq_id", encode(F.col("names"), letters).alias("symbols"), "starts")


def observe(calls: DataFrame, letters: dict[str, str], config: InferConfig = InferConfig()) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    """(segmented calls, clustered units, abnormal units, their sequences)."""
    segmented, clustered, abnormal = detect(calls, config)
    # Few units are abnormal; all that follows works on these and on their strings.
    abnormal = cut(abnormal)
    return segmented, clustered, abnormal, cut(abnormal_sequences(segmented, abnormal, letters))


def infer(calls: DataFrame, signatures: DataFrame, letters: dict[str, str], config: InferConfig = InferConfig()) -> Inference:
    """Abnormal units of ``calls``, matched with ``signatures`` (owner, episode, len, cnt)."""
    segmented, clustered, abnormal, sequences = observe(calls, letters, config)
    found = episodes.close(episodes.mine(sequences, p=config.p, max_len=config.max_len, impl=config.impl), config.closure)
    cands, identified, ranked = match(found, signatures, config)
    path = matching.call_path(identified, cands, sequences)
    views = {"calls": calls, "units": units.unit_spans(segmented), "clusters": clustered, "abnormal": abnormal, "episodes": found, "signatures": signatures, "ranked": ranked}
    return Inference(segmented, clustered, abnormal, found, cands, identified, ranked, path, sequences, views)


def match(found: DataFrame, signatures: DataFrame, config: InferConfig = InferConfig()) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(candidates, identified functions, ranked functions) of units' episodes."""
    cands = matching.candidates(found, signatures, config.match)
    identified = matching.identify(cands, config.check_totals)
    scored = matching.with_share(identified, found, signatures, config.denom)
    return cands, identified, matching.rank(scored, config.direction)
