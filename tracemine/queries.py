"""Registered queries: each method, variant, baseline, measure and workload on the given tables."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from dataclasses import replace
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tracemine.functions import alphabet as abc
from tracemine.functions import counting
from tracemine.operators import annotate as ann
from tracemine.operators import cluster as clusters
from tracemine.operators import episodes as ep
from tracemine.operators import features as feat
from tracemine.operators import matching, measures, outliers, pairing, profile, signatures, units
from tracemine.plans.infer import InferConfig, abnormal_sequences, detect, infer, match, observe, recent
from tracemine.session import cut
from tracemine.sources import adapters as src
from tracemine.sources import faults
from tracemine.sources import io as tio

Query = Callable[[SparkSession, str], DataFrame]
DAY_US = src.DAY_US
QUERIES: dict[str, Query] = {}


def query(name: str) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        return f

    return add


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def events_calls(spark: SparkSession, sf_dir: str) -> DataFrame:
    return src.calls_from_events(table(spark, sf_dir, "events"))


def r6(c: str, name: str | None = None):
    return F.round(F.col(c), 6).alias(name or c)


# --- tracing, pairing, attribution -------------------------------------------------------


@query("pair_calls")
def _pair(spark, d):
    raw = src.rawlog_from_calls(events_calls(spark, d))
    return pairing.pair_calls(raw).select("host", "pid", "tid", "name", "start_us", "dur_us")


@query("pair_calls_keep")
def _pair_keep(spark, d):
    raw = src.rawlog_from_calls(events_calls(spark, d))
    return pairing.pair_calls(raw, unmatched="keep").groupBy("name").agg(F.count("*").alias("calls"), F.count("end_us").alias("matched"), F.sum("dur_us").alias("total_us"))


def _annotated(how):
    def run(spark, d):
        calls = events_calls(spark, d)
        return how(calls, src.stacklog_from_calls(calls)).select("seq", "tid", "function")

    return run


QUERIES["annotate"] = _annotated(ann.annotate)
QUERIES["annotate_enter"] = _annotated(partial(ann.annotate, clock="enter", orphan="drop"))
QUERIES["annotate_range_join"] = _annotated(ann.annotate_range_join)


@query("annotate_selected")
def _selected(spark, d):
    calls = events_calls(spark, d)
    log = ann.select_functions(src.stacklog_from_calls(calls), prefix="block_")
    return ann.annotate(calls, log).groupBy("function").agg(F.count("*").alias("calls"))


@query("call_edges")
def _edges(spark, d):
    return matching.call_edges(ann.intervals(src.stacklog_from_calls(events_calls(spark, d))))


def orders_profile(spark, d, per="invocation", distinct=False):
    return profile.profile(src.annotated_from_orders(table(spark, d, "orders"), table(spark, d, "lineitem")), per, distinct)


def parts_profile(spark, d):
    return profile.profile(src.annotated_from_parts(table(spark, d, "lineitem"), table(spark, d, "part")))


LINE_LETTERS = {n: abc.letter(i) for i, n in enumerate(("AF", "AO", "NF", "NO", "RF", "RO"))}


@query("profile_sequences")
def _profile(spark, d):
    p = orders_profile(spark, d).withColumn("text", F.array_join("names", ","))
    return p.groupBy("owner").agg(F.count("*").alias("sequences"), F.countDistinct("text").alias("different"), F.sum("n").alias("calls"), F.min("text").alias("least"), F.max("text").alias("most"))


@query("profile_distinct")
def _profile_distinct(spark, d):
    return orders_profile(spark, d, distinct=True).groupBy("owner").agg(F.count("*").alias("sequences"), F.sum("n").alias("calls"))


@query("profile_threads")
def _profile_threads(spark, d):
    return orders_profile(spark, d, per="thread").groupBy("owner").agg(F.count("*").alias("sequences"), F.max("n").alias("longest"))


# --- units -------------------------------------------------------------------------------

SEGMENTS = {
    "segment_global": {"switch": "none"},
    "segment_thread": {"scope": "thread", "switch": "none"},
    "segment_process": {"scope": "process", "switch": "none"},
    "segment_entry_gap": {"gap": "enter_enter", "switch": "none"},
    "segment_switch_cpu": {"switch": "cpu"},
    "segment_switch_tid": {"switch": "tid"},
    "segment_switch_both": {"switch": "both"},
    "segment_no_split_only": {"switch": "cpu", "switch_gaps": "no_split_only"},
    "segment_sliced": {"switch": "cpu", "slice_us": DAY_US},
    "segment_fixed": {"switch": "none", "fixed_gap_us": 86_400_000_000},
    "thread_only": {"mode": "thread_only"},
}


def _segment(options):
    def run(spark, d):
        return units.unit_spans(units.segment(events_calls(spark, d), **options)).select("unit_id", F.col("unit_no").cast("long").alias("unit_no"), "n", "first_us", "last_us")

    return run


for _name, _options in SEGMENTS.items():
    QUERIES[_name] = _segment(_options)


@query("gap_stats")
def _gap_stats(spark, d):
    g = units.gap_stats(units.with_gaps(events_calls(spark, d), switch="cpu"), scope="process")
    return g.select("host", "pid", "n_gaps", F.round(F.col("mean_us") / 1e6, 4).alias("mean_s"), F.round(F.col("sd_us") / 1e6, 4).alias("sd_s"))


def events_features(spark, d, **options):
    return feat.build(units.segment(events_calls(spark, d), **({"switch": "none"} | options)))


def events_clusters(spark, d, **options):
    return clusters.cluster(events_features(spark, d, **options))


@query("appearance")
def _appearance(spark, d):
    return feat.appearance(events_features(spark, d)).select("unit_id", F.array_join(F.transform("appearance", lambda x: x.cast("string")), "").alias("bits"))


@query("pattern_clusters")
def _patterns(spark, d):
    return events_clusters(spark, d).groupBy("cluster_id").agg(F.count("*").alias("units"), F.sum("n").alias("calls"))


@query("small_clusters")
def _small(spark, d):
    return events_clusters(spark, d).where("cluster_size < 4").select("unit_id", "cluster_id", "cluster_size")


@query("freq_vectors")
def _freq(spark, d):
    return events_features(spark, d).select("unit_id", "pattern", F.array_join(F.transform("freq", lambda x: x.cast("int").cast("string")), ",").alias("vector"))


@query("time_vectors")
def _time(spark, d):
    return feat.dense(events_features(spark, d), "time").select("unit_id", F.posexplode("time").alias("place", "v")).select("unit_id", "place", F.round("v", 3).alias("mean_us"))


def _nearest(feature, algo="exact"):
    def run(spark, d):
        rows = events_clusters(spark, d).select(F.col("unit_id").alias("id"), F.col("cluster_id").alias("cluster"), F.col(feature).alias("vector"))
        return outliers.nearest(rows, algo).select("id", "cluster", F.round("nn", 4).alias("nn"))

    return run


for _f in ("freq", "time"):
    QUERIES[f"nn_{_f}"] = _nearest(_f)
    QUERIES[f"nn_{_f}_blocked"] = _nearest(_f, "blocked")
    QUERIES[f"nn_{_f}_pruned"] = _nearest(_f, "pruned")


def _outliers(feature, **options):
    def run(spark, d):
        found = outliers.nn_outliers(events_clusters(spark, d), feature, **options).where("is_outlier")
        return found.select(F.col("id").alias("unit_id"), "cluster", F.round("nn", 4).alias("nn"))

    return run


QUERIES["outliers_freq"] = _outliers("freq")
QUERIES["outliers_time"] = _outliers("time")
QUERIES["outliers_unclustered"] = _outliers("freq", ignore_clusters=True)


def _abnormal(features=("freq", "time"), **options):
    def run(spark, d):
        return outliers.abnormal_units(events_clusters(spark, d, **options), features).select("unit_id", "cluster_id", "by_small", "by_freq", "by_time")

    return run


QUERIES["abnormal_units"] = _abnormal()
QUERIES["abnormal_units_cpu"] = _abnormal(switch="cpu")
QUERIES["abnormal_freq_only"] = _abnormal(("freq",))
QUERIES["abnormal_time_only"] = _abnormal(("time",))


@query("lsh_recall")
def _lsh(spark, d):
    rows = events_clusters(spark, d).select(F.col("unit_id").alias("id"), F.col("cluster_id").alias("cluster"), F.col("freq").alias("vector"))
    return outliers.recall(outliers.nearest(rows, "lsh"), outliers.nearest(rows)).select(F.round("recall", 4).alias("recall"))


def _tree(method):
    def run(spark, d):
        got = clusters.cluster(events_features(spark, d), method, max_diameter=1, k=6)
        return got.groupBy("cluster_id").agg(F.count("*").alias("units"), F.countDistinct("pattern").alias("patterns"))

    return run


for _m in ("divisive", "monothetic", "bisecting_kmeans"):
    QUERIES[f"cluster_{_m}"] = _tree(_m)


# --- episodes ----------------------------------------------------------------------------


def thread_strings(spark, d):
    """(owner, symbols): each events thread as one string, and the alphabet."""
    calls = events_calls(spark, d)
    letters = abc.alphabet(calls)
    rows = units.unit_sequences(units.segment(calls, mode="thread_only"))
    return rows.select("owner", abc.encode(F.col("names"), letters).alias("symbols")), letters


def unit_strings(spark, d, **options):
    calls = events_calls(spark, d)
    letters = abc.alphabet(calls)
    rows = units.unit_sequences(units.segment(calls, **({"switch": "cpu"} | options)))
    return rows.select("owner", abc.encode(F.col("names"), letters).alias("symbols")), letters


def _pair_counts(**options):
    def run(spark, d):
        rows, letters = thread_strings(spark, d)
        tuples = abc.all_tuples(list(letters.values()), 2)
        hits = F.explode(F.transform(F.array(*[F.lit(t) for t in tuples]), lambda e: F.struct(e.alias("episode"), counting.count_episode(F.col("symbols"), e, **options).cast("long").alias("c"))))
        return rows.select(hits.alias("h")).groupBy(F.col("h.episode").alias("episode")).agg(F.sum("h.c").alias("cnt"))

    return run


QUERIES["count_gap_any"] = _pair_counts(gap="any")
QUERIES["count_gap_none_drop"] = _pair_counts(gap="none", on_mismatch="drop")
QUERIES["count_gap_none_retry"] = _pair_counts(gap="none", on_mismatch="retry")


@query("count_fold")
def _fold(spark, d):
    rows, _ = thread_strings(spark, d)
    names = F.split("symbols", "")
    return rows.select("owner", *[counting.count_fold(names, F.array(*[F.lit(c) for c in e])).cast("long").alias(f"n_{e}") for e in ("ac", "aa", "ebd")])


@query("count_chunked")
def _chunked(spark, d):
    rows, _ = thread_strings(spark, d)
    return counting.count_chunked(counting.chunked(rows, 16), "ebd").select("owner", F.col("cnt").alias("n_ebd"))


@query("support_values")
def _support(spark, d):
    rows, _ = unit_strings(spark, d)
    n = F.length("symbols")
    return rows.select("owner", n.cast("long").alias("n"), ep.support(n).alias("default_l"), ep.support(n, cap=None, floor=0).alias("plain_l"), ep.support(n, fixed=10).alias("fixed_l"))


def _mined(length, closure="all", strings=thread_strings, **options):
    def run(spark, d):
        rows, _ = strings(spark, d)
        found = ep.close(ep.mine(rows, **({"max_len": length} | options)), closure, options.get("gap", "any"))
        return found.select("owner", "episode", F.col("cnt").cast("long").alias("cnt"))

    return run


QUERIES["mine_l1"] = _mined(1)
QUERIES["mine_l2"] = _mined(2)
QUERIES["mine_l3"] = _mined(3)
QUERIES["mine_concat"] = _mined(3, candidates="concat")
QUERIES["mine_local"] = _mined(3, impl="local")
QUERIES["mine_strict"] = _mined(2, strict=True)
QUERIES["mine_fixed"] = _mined(2, fixed=10)
QUERIES["mine_contiguous"] = _mined(2, gap="none", on_mismatch="retry")
QUERIES["mine_contiguous_drop"] = _mined(3, gap="none", on_mismatch="drop")
QUERIES["mine_maximal"] = _mined(3, "maximal")
QUERIES["mine_closed"] = _mined(3, "closed")
QUERIES["aeu_mine_units"] = _mined(2, "maximal", unit_strings)


@query("mine_bruteforce")
def _brute(spark, d):
    rows, letters = thread_strings(spark, d)
    return ep.mine_bruteforce(rows, list(letters.values()), 3).select("owner", "episode", F.col("cnt").cast("long").alias("cnt"))


# --- signatures --------------------------------------------------------------------------


def _signatures(make, length=2, closure="maximal"):
    def run(spark, d):
        return signatures.build_signatures(make(spark, d), LINE_LETTERS, closure, max_len=length).select("owner", "episode", F.col("cnt").cast("long").alias("cnt"))

    return run


QUERIES["signatures_orders"] = _signatures(orders_profile, 3)
QUERIES["signatures_parts"] = _signatures(parts_profile, 2)
QUERIES["w_profile_orders"] = _signatures(orders_profile, 2, "all")
QUERIES["w_profile_parts"] = _signatures(parts_profile, 2, "all")


@query("raw_signature")
def _raw(spark, d):
    return profile.raw_signature(orders_profile(spark, d))


@query("metric_signature")
def _metric(spark, d):
    m = profile.metric_signature(src.annotated_from_orders(table(spark, d, "orders"), table(spark, d, "lineitem")))
    return m.select("owner", "n", F.round(F.col("mean_us") / 1e6, 6).alias("mean_s"), F.round(F.col("sd_us") / 1e6, 6).alias("sd_s"))


def _halves(spark, d):
    orders, lines = table(spark, d, "orders"), table(spark, d, "lineitem")
    build = lambda o: signatures.build_signatures(profile.profile(src.annotated_from_orders(o, lines)), LINE_LETTERS, "all", max_len=2)
    return build(orders), build(orders.where("o_custkey % 5 < 2"))


@query("signature_change")
def _change(spark, d):
    whole, part = _halves(spark, d)
    return signatures.signature_change(whole, part).select("owner", "common", "only_a", "only_b", r6("changed"))


@query("w_stability")
def _stability(spark, d):
    whole, part = _halves(spark, d)
    return signatures.total_change(whole, part).select("common", "only_a", "only_b", r6("changed"))


# --- diagnosis ---------------------------------------------------------------------------

ONLINE = InferConfig(switch="none", max_len=4)


def calendar_signatures(calls: DataFrame, letters: dict[str, str], last_day: int, max_len: int | None = 4, closure: str = "maximal", p: float = 0.01) -> DataFrame:
    """Signatures from the trace before ``last_day``, functions named by the calendar."""
    before = calls.where(F.col("start_us") < last_day * DAY_US)
    return signatures.build_signatures(profile.profile(src.annotated_from_calendar(before)), letters, closure, max_len=max_len, p=p)


def diagnosis(spark: SparkSession, d: str, loop_tid: int | None = None, factor: int = 50, config: InferConfig = ONLINE, days: int = 3, hosts: list[str] | None = None):
    """Profile on all but the last 15 days of the trace, infer on the last ``days`` of ``hosts`` (None: all)."""
    calls = events_calls(spark, d)
    end = calls.agg(F.max("start_us")).first()[0] + 1
    online = recent(calls, end, days * 86_400, hosts)
    if loop_tid is not None:
        online = faults.inject(online, "loop", loop_tid, factor)
    letters = abc.alphabet(calls)
    store = calendar_signatures(calls, letters, end // DAY_US - 14, config.max_len, config.closure, config.p)
    return infer(online, store, letters, config), store, letters


@query("aeu_episodes")
def _aeu(spark, d):
    out, _, _ = diagnosis(spark, d)
    return out.unit_episodes.select("owner", "episode", F.col("cnt").cast("long").alias("cnt"))


@query("candidates")
def _cands(spark, d):
    return diagnosis(spark, d)[0].candidates.select("unit", "function", "episode", F.col("cnt_unit").cast("long").alias("cnt_unit"), F.col("cnt_func").cast("long").alias("cnt_func"))


@query("candidates_subsequence")
def _cands_sub(spark, d):
    out, store, _ = diagnosis(spark, d)
    return matching.candidates(out.unit_episodes, store, "subsequence").select("unit", "function", "episode", F.col("cnt_unit").cast("long").alias("cnt_unit"), F.col("cnt_func").cast("long").alias("cnt_func"))


@query("identify")
def _identify(spark, d):
    return diagnosis(spark, d, loop_tid=8)[0].identified.select("unit", "function", F.col("total_unit").cast("long").alias("total_unit"), F.col("total_func").cast("long").alias("total_func"), "matched", r6("score"))


@query("identify_off")
def _identify_off(spark, d):
    out, _, _ = diagnosis(spark, d)
    return matching.identify(out.candidates, enabled=False).groupBy("function").agg(F.count("*").alias("units"), F.max("matched").alias("matched"))


def _ranked(**options):
    def run(spark, d):
        out, store, _ = diagnosis(spark, d, loop_tid=8)
        scored = matching.with_share(out.identified, out.unit_episodes, store, options.get("denom", "function"))
        got = matching.rank(scored, options.get("direction", "desc"), options.get("per", "function"), options.get("tie", True))
        return got.select(*(["unit"] if options.get("per") == "unit" else []), F.col("rank").cast("long").alias("rank"), "function", r6("score"), r6("pct"))

    return run


QUERIES["rank"] = _ranked()
QUERIES["w_online_infer"] = QUERIES["rank"]
QUERIES["rank_asc"] = _ranked(direction="asc")
QUERIES["rank_no_tie"] = _ranked(tie=False)
QUERIES["rank_per_unit"] = _ranked(per="unit")
QUERIES["rank_union_share"] = _ranked(denom="union")


def _ranked_with(**options):
    def run(spark, d):
        hosts = options.get("hosts")
        ranked = diagnosis(spark, d, loop_tid=8, config=replace(ONLINE, **{k: v for k, v in options.items() if k != "hosts"}), hosts=hosts)[0].ranked
        return ranked.select(F.col("rank").cast("long").alias("rank"), "function", r6("score"), r6("pct"))

    return run


QUERIES["rank_l2"] = _ranked_with(max_len=2)
QUERIES["rank_l3"] = _ranked_with(max_len=3)
QUERIES["rank_host"] = _ranked_with(hosts=["h2"])


@query("rank_random")
def _rank_random(spark, d):
    return matching.rank_random(diagnosis(spark, d, loop_tid=8)[0].identified).select(F.col("rank").cast("long").alias("rank"), "function")


@query("match_raw")
def _match_raw(spark, d):
    out, _, letters = diagnosis(spark, d, loop_tid=8)
    profiled = profile.profile(src.annotated_from_calendar(profiled_calls(events_calls(spark, d))))
    return matching.match_raw(out.sequences, profiled.select("owner", abc.encode(F.col("names"), letters).alias("symbols")))


def profiled_calls(calls: DataFrame) -> DataFrame:
    """The part of the trace that ``diagnosis`` profiles."""
    last = calls.agg(((F.floor((F.max("start_us") + 1) / DAY_US) - 14) * DAY_US).alias("__until"))
    return calls.crossJoin(F.broadcast(last)).where("start_us < __until").drop("__until")


def _true_ranks(spark, d, settings: dict[str, dict]) -> DataFrame:
    """Rank of the true functions, those that the looping thread ran, under each setting.

    Signatures are mined once for all settings, and units are found once for those that differ in mining only.
    """
    calls = events_calls(spark, d)
    end = calls.agg(F.max("start_us")).first()[0] + 1
    letters = abc.alphabet(calls)
    chosen = {name: (replace(ONLINE, **{k: v for k, v in options.items() if k != "days"}), options.get("days", 3)) for name, options in settings.items()}
    before = src.annotated_from_calendar(calls.where(F.col("start_us") < (end // DAY_US - 14) * DAY_US))
    known = ep.mine_settings(abc.symbols(profile.profile(before), letters), [(c.p, c.max_len) for c, _ in chosen.values()])
    seen, out = {}, None
    alike = lambda config, days: (replace(config, p=0.0, max_len=0), days)
    for name, (config, days) in chosen.items():
        online = recent(calls, end, days * 86_400)
        if (key := alike(config, days)) not in seen:
            sequences = observe(faults.inject(online, "loop", 8, 50), letters, config)[-1]
            seen[key] = ep.mine_settings(sequences, [(c.p, c.max_len) for c, n in chosen.values() if alike(c, n) == key], config.impl)
        found, store = (ep.close(mined(config.p, config.max_len), config.closure) for mined in (seen[key], known))
        ranked = match(found, store, config)[-1]
        truth = src.annotated_from_calendar(online).where("tid = 8").select(F.lit(name).alias("bug"), "function").distinct()
        hit = measures.true_rank(ranked.withColumn("bug", F.lit(name)), truth)
        listed = ranked.agg(F.count("*").alias("identified"))
        best = hit.agg(F.count("*").alias("truth"), F.count("rank").alias("hits"), F.min("rank").cast("long").alias("best_rank"))
        one = best.crossJoin(listed).select(F.lit(name).alias("setting"), "truth", "hits", "best_rank", "identified")
        out = one if out is None else out.unionByName(one)
    return out


@query("true_rank")
def _true_rank(spark, d):
    return _true_ranks(spark, d, {"base": {}})


#: Settings of the ranks' sensitivity: each changes one choice of ``ONLINE``.
RANK_SETTINGS: dict[str, dict] = {
    "base": {}, "support 0.005": {"p": 0.005}, "support 0.02": {"p": 0.02}, "gap 1": {"gap_k": 1.0}, "gap 3": {"gap_k": 3.0}, "outlier 1": {"outlier_k": 1.0}, "outlier 3": {"outlier_k": 3.0}, "window 10": {"days": 10}, "length 2": {"max_len": 2},
}


@query("w_rank_sensitivity")
def _rank_sensitivity(spark, d):
    """How the true functions' rank moves with support, gap, outlier bound, window and episode length."""
    return _true_ranks(spark, d, RANK_SETTINGS)


@query("w_scope_reduction")
def _scope_reduction(spark, d):
    out, store, _ = diagnosis(spark, d, loop_tid=8)
    return measures.scope_reduction(out.ranked, store, 1000).select("identified", "profiled", "total", r6("of_profiled_pct"), r6("of_total_pct"))


@query("path_refined")
def _path_refined(spark, d):
    """The call path's neighbours that follow one another on some thread of the profiled trace."""
    from pyspark.sql import Window

    out, _, _ = diagnosis(spark, d, loop_tid=8)
    steps = src.annotated_from_calendar(profiled_calls(events_calls(spark, d)))
    follows = steps.select(F.col("function").alias("caller"), F.lead("function").over(Window.partitionBy("tid").orderBy("start_us", "tie")).alias("callee"))
    return matching.refine_path(out.path, follows.where("caller <> callee").distinct()).select(F.col("position").cast("long").alias("position"), "function", "after")


@query("drop_listed")
def _drop_listed(spark, d):
    out, store, _ = diagnosis(spark, d, loop_tid=8)
    listed = spark.createDataFrame([("w_0_0",), ("w_3_2",)], "function string")
    return matching.drop_common(out.identified, store, 1.0, listed).select("unit", "function", r6("score"))


@query("w_control_infer")
def _control(spark, d):
    out, _, _ = diagnosis(spark, d)
    return out.ranked.select(F.col("rank").cast("long").alias("rank"), "function", r6("score"), r6("pct"))


@query("explain_function")
def _explain(spark, d):
    out, _, letters = diagnosis(spark, d, loop_tid=8)
    return out.identified.select("unit", "function", abc.decode(F.col("best_episode"), letters).alias("interaction"), r6("score"))


@query("call_path")
def _path(spark, d):
    return diagnosis(spark, d, loop_tid=8)[0].path.select("function", "first_us", "last_us", F.col("position").cast("long").alias("position"))


@query("drop_common")
def _common(spark, d):
    out, store, _ = diagnosis(spark, d, loop_tid=8)
    return matching.drop_common(out.identified, store, 0.9).select("unit", "function", r6("score"))


@query("pct_identified")
def _pct(spark, d):
    out, store, _ = diagnosis(spark, d, loop_tid=8)
    return measures.pct_identified(out.identified, store.agg(F.countDistinct("owner").alias("total"))).select("identified", "total", r6("pct"))


@query("scope")
def _scope(spark, d):
    log = src.stacklog_from_calls(events_calls(spark, d))
    return measures.profiled_scope(log, 1000).select("profiled", r6("pct"))


@query("w_bug_stats")
def _bugs(spark, d):
    return measures.bug_stats(measures.bug_study(spark)).select("bugs", r6("with_calls_pct"), r6("slowdown_pct"), r6("hang_pct"))


@query("topk_hit")
def _topk(spark, d):
    return measures.topk_hit(measures.paper_results(spark)).select("bugs", "hits", "worst", r6("hit_rate"))


@query("run_stats")
def _stats(spark, d):
    c = events_clusters(spark, d)
    return measures.run_stats(c, outliers.abnormal_units(c))


def _case(k):
    def run(spark, d):
        c = events_clusters(spark, d, k=k)
        return measures.run_stats(c, outliers.abnormal_units(c))

    return run


QUERIES["w_case_fine"] = _case(1.0)
QUERIES["w_case_coarse"] = _case(3.0)


@query("w_case_scales")
def _case_scales(spark, d):
    """Units, clusters and abnormal units of three sizes of trace."""
    calls = events_calls(spark, d)
    end = calls.agg(F.max("start_us")).first()[0] + 1
    out = None
    for days in (3, 10, 30):
        _, c, bad = detect(recent(calls, end, days * 86_400), InferConfig(switch="none"))
        one = measures.run_stats(c, bad).select(F.lit(days).alias("days"), "*")
        out = one if out is None else out.unionByName(one)
    return out


@query("sweep_p")
def _sweep_p(spark, d):
    rows, _ = thread_strings(spark, d)
    out = None
    for p in (0.005, 0.01, 0.02, 0.05):
        one = ep.mine(rows, p=p, max_len=2, cap=None).agg(F.count("*").alias("episodes"), F.sum("cnt").cast("long").alias("total")).withColumn("p", F.lit(p))
        out = one if out is None else out.unionByName(one)
    return out.select("p", "episodes", "total")


@query("sweep_k")
def _sweep_k(spark, d):
    out = None
    for k in (1.0, 1.5, 2.0, 2.5, 3.0):
        c = cut(events_clusters(spark, d, k=k))
        one = measures.run_stats(c, outliers.abnormal_units(c, k=k)).select(F.lit(k).alias("k"), "units", "clusters", "n_abnormal")
        out = one if out is None else out.unionByName(one)
    return out


@query("w_sensitivity")
def _sensitivity(spark, d):
    c = events_clusters(spark, d)
    out = None
    for least in (2, 4, 8):
        one = outliers.abnormal_units(c, min_cluster=least).agg(F.lit(least).alias("min_cluster"), F.count("*").alias("abnormal"), F.sum(F.col("by_small").cast("int")).alias("small"))
        out = one if out is None else out.unionByName(one)
    return out


@query("w_longer_window")
def _window(spark, d):
    calls = events_calls(spark, d)
    end = calls.agg(F.max("start_us")).first()[0] + 1
    out = None
    for days in (1, 3, 10):
        one = units.segment(recent(calls, end, days * 86_400), switch="none").agg(F.lit(days).alias("days"), F.count("*").alias("calls"), F.countDistinct("unit_id").alias("units"))
        out = one if out is None else out.unionByName(one)
    return out


def _fault(kind, tid, **options):
    def run(spark, d):
        calls = faults.inject(events_calls(spark, d), kind, tid, **options)
        _, _, bad = detect(calls, InferConfig(switch="none"))
        return bad.where(F.split("unit_id", "/")[2] == str(tid)).select("unit_id", "by_small", "by_freq", "by_time")

    return run


QUERIES["fault_loop"] = QUERIES["w_hang_loop"] = _fault("loop", 8, factor=50)
QUERIES["fault_block"] = QUERIES["w_slow_block"] = _fault("block", 8, factor=500)
QUERIES["fault_rare"] = _fault("rare", 8, factor=50)
QUERIES["w_wait"] = _fault("block", 8, factor=500, name="error")


@query("aeu_prf")
def _prf(spark, d):
    calls = faults.inject(events_calls(spark, d), "loop", 8, 50)
    segmented, _, bad = detect(calls, InferConfig(switch="none"))
    truth = segmented.where("tid = 8").select("unit_id").distinct()
    return measures.aeu_prf(bad, truth).select("hits", r6("precision"), r6("recall"))


@query("w_trace_profile")
def _trace_profile(spark, d):
    return measures.trace_profile(events_calls(spark, d)).select(F.coalesce("host", F.lit("all")).alias("host"), "threads", "calls", "types", "errors", "log_bytes")


@query("log_fit")
def _log_fit(spark, d):
    line = F.length(F.concat_ws(" ", "host", "pid", "tid", "cpu", "name", "start_us", "end_us"))
    days = events_calls(spark, d).groupBy(F.floor(F.col("start_us") / DAY_US).alias("day")).agg(F.count("*").cast("double").alias("calls"), F.sum(line).cast("double").alias("bytes"))
    out = measures.predict(measures.fit_line(days, "calls", "bytes"), 900.0)
    return out.select(F.round("slope", 5).alias("slope"), F.round("intercept", 3).alias("intercept"), F.round("r2", 6).alias("r2"), F.round("predicted", 3).alias("predicted"))


@query("w_overhead")
def _overhead(spark, d):
    """Log bytes at rates of 50, 75, 100 and 125 in 125 of the trace, and the line through them."""
    calls = events_calls(spark, d)
    line = F.length(F.concat_ws(" ", "host", "pid", "tid", "cpu", "name", "start_us", "end_us"))
    rate = F.explode(F.array(*[F.lit(x) for x in (50, 75, 100, 125)]))
    return calls.select("seq", line.alias("b"), rate.alias("rate")).where("seq % 125 < rate").groupBy("rate").agg(F.count("*").alias("calls"), F.sum("b").alias("bytes"))


@query("w_overhead_fit")
def _overhead_fit(spark, d):
    """The line through the log bytes of the four rates, and its forecast for a million calls."""
    out = measures.predict(measures.fit_line(_overhead(spark, d), "calls", "bytes"), 1_000_000.0)
    return out.select(F.round("slope", 5).alias("slope"), F.round("intercept", 3).alias("intercept"), F.round("r2", 6).alias("r2"), F.round("predicted", 3).alias("predicted"))


@query("w_overhead_time")
def _overhead_time(spark, d):
    """Seconds and slowdown in percent of five runs that pair the records of the trace, with and without writing them as lines first."""
    raw = src.rawlog_from_calls(events_calls(spark, d))
    run = lambda records: lambda: pairing.pair_calls(records).write.format("noop").mode("overwrite").save()
    plain, traced = run(raw), run(tio.parse_lines(tio.format_lines(raw)))
    plain()
    seconds, _ = measures.timed(plain)
    return spark.createDataFrame([(5, seconds, measures.overhead(plain, traced))], "runs long, plain_s double, overhead_pct double")


# --- operator surface --------------------------------------------------------------------


@query("hourly_windows")
def _hourly(spark, d):
    w = F.window(F.timestamp_micros("start_us"), "6 hours", "3 hours")
    return events_calls(spark, d).groupBy(w.alias("w"), "host").agg(F.count("*").alias("calls"), F.sum("dur_us").alias("dur_us")).select(F.unix_micros("w.start").alias("start_us"), "host", "calls", "dur_us")


@query("session_units")
def _sessions(spark, d):
    from tracemine.streaming.capture import session_units, with_time

    got = session_units(with_time(events_calls(spark, d)), "12 hours")
    return got.select("tid", F.unix_micros("start").alias("first_us"), F.unix_micros("end").alias("until_us"), "n")


@query("rollup_calls")
def _rollup(spark, d):
    g = events_calls(spark, d).rollup("host", "pid", "tid").agg(F.count("*").alias("calls"), F.sum("dur_us").alias("dur_us"), F.grouping_id().alias("level"))
    return g.select("host", "pid", "tid", F.col("level").cast("long").alias("level"), "calls", "dur_us")


@query("cube_types")
def _cube(spark, d):
    g = events_calls(spark, d).cube("host", "name").agg(F.count("*").alias("calls"), F.max("dur_us").alias("longest_us"))
    return g.select("host", "name", "calls", "longest_us")


@query("pivot_types")
def _pivot(spark, d):
    return events_calls(spark, d).groupBy("host").pivot("name", ["click", "error", "purchase", "signup", "view"]).agg(F.count("name"))


@query("moving_rate")
def _moving(spark, d):
    return measures.moving_rate(events_calls(spark, d), 3_600_000_000).select("seq", "host", "rate")


@query("topk_per_unit")
def _topk_types(spark, d):
    from pyspark.sql import Window

    c = events_calls(spark, d).groupBy("tid", "name").agg(F.count("*").alias("c"))
    return c.withColumn("r", F.row_number().over(Window.partitionBy("tid").orderBy(F.col("c").desc(), "name"))).where("r <= 2").select("tid", "name", "c", F.col("r").cast("long").alias("r"))


@query("episode_diff")
def _diff(spark, d):
    whole, part = _halves(spark, d)
    return whole.select("owner", "episode").exceptAll(part.select("owner", "episode"))


@query("raw_similarity")
def _similarity(spark, d):
    """Edits between the longest sequences of two functions only; ``raw_similarity_all`` compares all."""
    p = orders_profile(spark, d, distinct=True).select("owner", abc.encode(F.col("names"), LINE_LETTERS).alias("s"))
    first = p.groupBy("owner").agg(F.max(F.struct(F.length("s"), "s")).alias("x")).select("owner", F.col("x.s").alias("s"))
    a, b = first.alias("a"), first.alias("b")
    return a.join(b, F.col("a.owner") < F.col("b.owner")).select(F.col("a.owner").alias("a"), F.col("b.owner").alias("b"), F.levenshtein("a.s", "b.s").cast("long").alias("edits"))


@query("raw_similarity_all")
def _similarity_all(spark, d):
    """Functions over all their different sequences: each sequence of ``a`` with its nearest one of ``b``."""
    p = orders_profile(spark, d, distinct=True).select("owner", abc.encode(F.col("names"), LINE_LETTERS).alias("s"))
    near = profile.nearest_sequences(p).groupBy("a", "b").agg(F.count("*").alias("sequences"), F.sum((F.col("edits") == 0).cast("long")).alias("shared"), F.avg("edits").alias("mean"), F.max("edits").alias("max_edits"))
    return near.select("a", "b", "sequences", "shared", r6("mean", "mean_edits"), "max_edits")


@query("embed_outliers")
def _embed(spark, d):
    e = table(spark, d, "embeddings").select(F.col("vec_id").alias("id"), F.col("label").cast("string").alias("cluster"), F.col("embedding").cast("array<double>").alias("vector"))
    sizes = e.groupBy("cluster").agg(F.count("*").alias("cluster_size"))
    return outliers.flag(outliers.nearest(e), sizes).select("id", "cluster", r6("nn"), "is_outlier")


QUERIES["w_embed_outliers"] = QUERIES["embed_outliers"]


@query("mine_unbounded")
def _mine_unbounded(spark, d):
    """Levels until one is empty."""
    rows = orders_profile(spark, d).select("owner", abc.encode(F.col("names"), LINE_LETTERS).alias("symbols"))
    return ep.mine(rows, cap=None, max_len=None).select("owner", "episode", F.col("cnt").cast("long").alias("cnt"))


def _table_episodes(make, name, max_len):
    def run(spark, d):
        calls = make(table(spark, d, name))
        letters = abc.alphabet(calls)
        rows = units.unit_sequences(units.segment(calls, mode="thread_only"))
        found = ep.mine(rows.select("owner", abc.encode(F.col("names"), letters).alias("symbols")), max_len=max_len)
        return found.groupBy("episode", "len").agg(F.count("*").alias("owners"), F.sum("cnt").cast("long").alias("total")).select(abc.decode(F.col("episode"), letters).alias("episode"), F.col("len").cast("long").alias("len"), "owners", "total")

    return run


QUERIES["pages_episodes"] = QUERIES["w_pages_episodes"] = _table_episodes(src.calls_from_pages, "pages", 2)
QUERIES["conv_episodes"] = QUERIES["w_conv_episodes"] = _table_episodes(src.calls_from_conversations, "conversations", 3)


@query("text_lines")
def _lines(spark, d):
    """Raw records written as a tracer's text lines, parsed again, and paired."""
    parsed = tio.parse_lines(tio.format_lines(src.rawlog_from_calls(events_calls(spark, d))))
    return parsed.groupBy("kind").agg(F.count("*").alias("records"), F.countDistinct("tid").alias("threads"), F.sum(F.col("ts_us") % 1000).alias("check"), F.count("corrupt").alias("corrupt"))


@query("sql_functions")
def _sql(spark, d):
    from tracemine.functions.sqlsurface import register_functions, register_views

    rows, _ = thread_strings(spark, d)
    register_functions(spark)
    register_views({"tracemine_threads": rows})
    return spark.sql("SELECT owner, episode_support(CAST(length(symbols) AS DOUBLE)) AS least, CAST(count_episode(symbols, 'ac') AS BIGINT) AS n_ac FROM tracemine_threads")


@query("udtf_episodes")
def _udtf(spark, d):
    from tracemine.functions.sqlsurface import register_functions, register_views

    rows, _ = thread_strings(spark, d)
    register_functions(spark)
    register_views({"tracemine_threads": rows})
    return spark.sql(
        "SELECT owner, m.episode, CAST(m.cnt AS BIGINT) AS cnt FROM tracemine_threads, LATERAL mine_episodes(symbols, greatest(least(length(symbols) * 0.01D, 10D), 2D), 2) AS m"
    )


@query("udaf_episodes")
def _udaf(spark, d):
    from tracemine.functions.sqlsurface import episode_counts
    from tracemine.session import ship

    ship(spark)
    rows, _ = thread_strings(spark, d)
    return rows.groupBy(F.split("owner", "/")[0].alias("host")).agg(episode_counts("ac")("symbols").alias("n_ac"))


@query("w_stream_trigger")
def _stream(spark, d):
    """Hourly rates of a stream of the events file, all windows in a table at the end."""
    from tracemine.streaming.capture import calls_stream, rates, with_time

    schema = table(spark, d, "events").schema
    stream = src.calls_from_events(calls_stream(spark, d, schema, "events.parquet"))
    name = "tracemine_rates"
    run = rates(with_time(stream), "1 hour").writeStream.outputMode("complete").format("memory").queryName(name).trigger(availableNow=True).start()
    run.awaitTermination()
    return spark.table(name).select(F.unix_micros("start").alias("start_us"), "host", "calls", F.round("mean_us", 2).alias("mean_us"))


def stream_diagnosis(spark: SparkSession, d: str, config: InferConfig = ONLINE):
    """(first time tested, longest mean duration allowed, diagnose) of the streamed diagnosis.

    Signatures and the limit, mean + ``outlier_k`` standard deviations of the hourly means, are of all but the last 15
    days, and alarms of the last 3 days count, as in ``diagnosis``; each looks 3 days back.
    """
    from tracemine.streaming.capture import rates

    calls = events_calls(spark, d)
    end = calls.agg(F.max("start_us")).first()[0] + 1
    letters = abc.alphabet(calls)
    store = cut(calendar_signatures(calls, letters, end // DAY_US - 14, config.max_len, config.closure))
    known = rates(calls.where(F.col("start_us") < (end // DAY_US - 14) * DAY_US).withColumn("ts", F.timestamp_micros("start_us")))
    limit = known.agg(F.avg("mean_us") + config.outlier_k * F.stddev_pop("mean_us")).first()[0]

    def diagnose(trace: DataFrame, until_us: int, hosts: list[str]) -> DataFrame:
        return cut(infer(recent(trace, until_us, 3 * 86_400, hosts), store, letters, config).ranked)

    return end - 3 * DAY_US, limit, diagnose


@query("w_stream_infer")
def _stream_infer(spark, d):
    """Streamed capture, trigger and inference: ranked functions of each day with an alarm."""
    import tempfile

    from tracemine.streaming.capture import calls_stream, stalls, triggered

    since, limit, diagnose = stream_diagnosis(spark, d)
    stream = src.calls_from_events(calls_stream(spark, d, table(spark, d, "events").schema, "events.parquet"))
    named = spark.conf.get("spark.checkpoint.dir", None)
    folder = f"{named.rstrip('/')}/stream-{uuid.uuid4().hex}" if named else tempfile.mkdtemp(prefix="stream-")
    found = triggered(stream, folder, lambda rated: stalls(rated.where(F.unix_micros("start") >= since), longest_us=limit), diagnose)
    out = spark.createDataFrame([], "day long, rank long, function string, score double, pct double")
    for day, ranked in sorted(found.items()):
        out = out.unionByName(ranked.select(F.lit(day).cast("long").alias("day"), F.col("rank").cast("long").alias("rank"), "function", r6("score"), r6("pct")))
    return out


#: The simulated bugs: one for each row of the study's result table, by kind.
BUGS = {
    "b01": ("read_replica", "hang"), "b02": ("write_log", "hang"), "b03": ("scan_index", "hang"), "b04": ("take_lock", "hang"), "b05": ("spawn_worker", "hang"), "b06": ("wait_peer", "hang"),
    "b07": ("accept_request", "hang"), "b08": ("send_reply", "slowdown"), "b09": ("collect_dead", "hang"), "b10": ("read_file", "slowdown"), "b11": ("flush_page", "hang"), "b12": ("parse_header", "slowdown"),
}
SIMULATED = InferConfig(switch="none", max_len=4, closure="maximal", match="subsequence", impl="local")


def simulated_signatures(spark: SparkSession, config: InferConfig = SIMULATED, threads: int = 60) -> tuple[DataFrame, dict[str, str]]:
    """Signatures from a run without a fault, a third of its threads profiled; and the alphabet."""
    clean = faults.simulate(spark, threads)
    letters = abc.alphabet(clean)
    profiled = profile.profile(clean.where(F.col("tid") < threads // 3))
    store = signatures.build_signatures(profiled, letters, config.closure, p=config.p, max_len=config.max_len, impl=config.impl)
    return cut(store), letters


def simulated_bug(spark: SparkSession, faulty: str, kind: str, store: DataFrame, letters: dict[str, str], config: InferConfig = SIMULATED, threads: int = 60) -> DataFrame:
    """Ranked functions of one simulated bug."""
    trace = faults.simulate(spark, threads, faulty=faulty, kind=kind).drop("function", "broken", "invocation_id", "tie")
    return infer(trace, store, letters, config).ranked


def simulated_bugs(spark: SparkSession, bugs: dict[str, tuple[str, str]] = BUGS, config: InferConfig = SIMULATED) -> DataFrame:
    """(bug, kind, function, rank, identified) of the true function of each bug; null rank: not listed."""
    store, letters = simulated_signatures(spark, config)
    out = None
    for bug, (faulty, kind) in bugs.items():
        ranked = simulated_bug(spark, faulty, kind, store, letters, config)
        one = ranked.agg(F.min(F.when(F.col("function") == faulty, F.col("rank"))).cast("long").alias("rank"), F.count("*").alias("identified"))
        one = one.select(F.lit(bug).alias("bug"), F.lit(kind).alias("kind"), F.lit(faulty).alias("function"), "rank", "identified")
        out = one if out is None else out.unionByName(one)
    return out


@query("w_sim12")
def _sim(spark, d):
    return simulated_bugs(spark)


@query("sim_topk")
def _sim_topk(spark, d):
    """The hit rate over all simulated bugs; ``topk_hit`` is that of the published results. Rank 99: not listed."""
    found = simulated_bugs(spark).select("bug", F.coalesce("rank", F.lit(99)).alias("best_rank"))
    return measures.topk_hit(found)


@query("simulate_calls")
def _simulate(spark, d):
    return faults.simulate(spark, 40).groupBy("function").agg(F.count("*").alias("calls"), F.countDistinct("invocation_id").alias("invocations"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ranked functions for a trace with a looping thread."""
    return QUERIES["rank"](spark, sf_dir)


__all__ = ["QUERIES", "abnormal_sequences", "flagship", "simulated_bugs"]
