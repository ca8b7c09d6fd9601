"""Worked examples, invariants and edge cases of the diagnosis methods."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from tracemine.functions import alphabet as abc
from tracemine.functions import counting
from tracemine.operators import annotate, cluster, episodes, features, matching, measures, outliers, pairing, profile, signatures, units
from tracemine.schema import CALLS, STACK_LOG
from tracemine.sources import faults
from tracemine.sources import io as tio
from tracemine.sources.adapters import calls_from_events, rawlog_from_calls, stacklog_from_calls

SF = "/root/testdata/sf0.001"


def call(tid, name, start, dur=1, cpu=0, seq=None, host="h", pid=0):
    return (host, pid, tid, cpu, name, start, start + dur, dur, start if seq is None else seq)


def strings(spark, rows):
    return spark.createDataFrame(rows, "owner string, symbols string")


def found(df):
    return {(r["owner"], r["episode"]): r["cnt"] for r in df.collect()}


def test_fig2_levels(spark):
    """Two of three types reach ten, one ordered pair does, and none of its four extensions."""
    text = "wr" * 10 + "p" * 9
    df = strings(spark, [("f", text)])
    got = found(episodes.mine(df, fixed=10, max_len=None))
    assert got == {("f", "w"): 10, ("f", "r"): 10, ("f", "wr"): 10}
    third = {e: episodes.count_plain(text, e) for e in ("wrw", "wrr", "wwr", "rwr")}
    assert max(third.values()) < 10 and set(third) == {a + b for a in ("w", "r") for b in ("wr",)} | {a + b for a in ("wr",) for b in ("w", "r")}
    assert found(episodes.close(episodes.mine(df, fixed=10, max_len=None))) == {("f", "wr"): 10}


@pytest.mark.parametrize("mismatch", ["drop", "retry"])
def test_contiguous_mining_loses_nothing(spark, mismatch):
    rng = random.Random(4)
    rows = [(str(i), "".join(rng.choice("abc") for _ in range(rng.randrange(5, 60)))) for i in range(60)]
    df = strings(spark, rows + rows[:20])
    every = [e for k in (1, 2, 3, 4) for e in abc.all_tuples(list("abc"), k)]
    want = {}
    for i, (owner, text) in enumerate(rows):
        times = 2 if i < 20 else 1
        limit = max(min(times * len(text) * 0.01, 10), 2)
        want |= {(owner, e): n for e in every if (n := times * episodes.count_plain(text, e, "none", mismatch)) >= limit}
    for impl in ("levelwise", "local"):
        assert found(episodes.mine(df, gap="none", on_mismatch=mismatch, impl=impl)) == want
    assert found(episodes.mine_bruteforce(df, list("abc"), 4, gap="none", on_mismatch=mismatch)) == want
    maximal = {(o, e): n for (o, e), n in want.items() if not any(o == p and e != x and e in x for p, x in want)}
    assert found(episodes.close(episodes.mine(df, gap="none", on_mismatch=mismatch), "maximal", "none")) == maximal


@pytest.mark.parametrize(("gap", "mismatch"), [("any", "drop"), ("none", "drop"), ("none", "retry")])
def test_matcher_counts_as_the_automaton(gap, mismatch):
    rng = random.Random(5)
    texts = ["".join(rng.choice("ab?") for _ in range(rng.randrange(0, 30))) for _ in range(80)]
    for e in [e for k in (1, 2, 3, 4) for e in abc.all_tuples(list("ab?"), k)]:
        want = sum(t.count(e) if len(e) == 1 else episodes.count_plain(t, e, gap, mismatch) for t in texts)
        assert episodes.matcher(e, gap, mismatch)("".join(t + "\x00" for t in texts)) == want, e


def test_support_values(spark):
    rows = spark.createDataFrame([(n,) for n in (1, 100, 200, 500, 1000, 5000)], "n long")
    assert [r[0] for r in rows.select(episodes.support(F.col("n"))).collect()] == [2, 2, 2, 5, 10, 10]


@pytest.mark.parametrize(("gap", "mismatch"), [("any", "drop"), ("none", "drop"), ("none", "retry")])
def test_counting_forms_agree(spark, gap, mismatch):
    rng = random.Random(3)
    texts = ["".join(rng.choice("abc") for _ in range(rng.randrange(0, 40))) for _ in range(60)]
    tuples = [e for k in (1, 2, 3, 4) for e in abc.all_tuples(list("abc"), k)][:60]
    rows = spark.createDataFrame([(t,) for t in texts], "s string")
    cols = [counting.count_episode(F.col("s"), F.lit(e), gap, mismatch).alias(e) for e in tuples]
    for t, r in zip(texts, rows.select("s", *cols).collect(), strict=True):
        for e in tuples:
            assert r[e] == episodes.count_plain(t, e, gap, mismatch), (t, e)


def test_long_strings_fold_and_chunks(spark):
    rng = random.Random(5)
    texts = ["a" * 6000, "ab" * 4000, "b" * 5000 + "a" * 3000, "".join(rng.choice("abcd") for _ in range(9000)), "acb" * 2001 + "a"]
    rows = strings(spark, [(str(i), t) for i, t in enumerate(texts)])
    for e in ("ab", "aba", "abc", "aa"):
        want = {str(i): episodes.count_plain(t, e) for i, t in enumerate(texts)}
        got = {r[0]: r[1] for r in rows.select("owner", counting.count_gaps(F.col("symbols"), F.lit(e))).collect()}
        assert got == want, e
        folded = {r[0]: r[1] for r in rows.select("owner", counting.count_fold(F.split("symbols", ""), F.array(*map(F.lit, e)))).collect()}
        assert folded == want
        pieces = {r["owner"]: r["cnt"] for r in counting.count_chunked(counting.chunked(rows, 777), e).collect()}
        assert pieces == want


def test_miners_agree_and_closure_nests(spark):
    rng = random.Random(9)
    rows = [(str(i % 5), "".join(rng.choice("abc") for _ in range(rng.randrange(5, 40)))) for i in range(12)]
    df = strings(spark, rows)
    level = found(episodes.mine(df, max_len=3))
    assert level == found(episodes.mine(df, max_len=3, impl="local")) == found(episodes.mine(df, max_len=3, candidates="concat"))
    assert level == found(episodes.mine_bruteforce(df, list("abc"), 3))
    for (owner, e), n in level.items():
        for i in range(len(e)):
            if len(e) > 1:
                assert level[owner, e[:i] + e[i + 1 :]] >= n
    closed, maximal = found(episodes.close(episodes.mine(df, max_len=3), "closed")), found(episodes.close(episodes.mine(df, max_len=3)))
    assert set(maximal) <= set(closed) <= set(level)


def test_settings_are_mined_together(spark, monkeypatch):
    rng = random.Random(3)
    df = strings(spark, [(str(i % 3), "".join(rng.choice("abc") for _ in range(rng.randrange(5, 90)))) for i in range(12)])
    settings, mine, runs = [(0.01, 3), (0.03, 3), (0.01, 2), (0.05, 1)], episodes.mine, []
    want = [found(mine(df, p=p, max_len=n)) for p, n in settings]
    monkeypatch.setattr(episodes, "mine", lambda *a, **k: runs.append(k) or mine(*a, **k))
    of = episodes.mine_settings(df, settings)
    assert [found(of(p, n)) for p, n in settings] == want and len(runs) == 1 and len(set(map(len, want))) > 2


def test_annotation_nested_and_tied(spark):
    log = spark.createDataFrame(
        [("h", 0, 1, "enter", "f", 10, 0), ("h", 0, 1, "enter", "g", 20, 0), ("h", 0, 1, "exit", "g", 30, 0), ("h", 0, 1, "enter", "k", 30, 1), ("h", 0, 1, "exit", "k", 40, 0), ("h", 0, 1, "exit", "f", 50, 0)],
        STACK_LOG,
    )
    ends = [5, 10, 19, 20, 29, 30, 40, 49, 50]
    calls = spark.createDataFrame([call(1, "x", e - 1, 1, seq=i) for i, e in enumerate(ends)], CALLS)
    want = [None, "f", "f", "g", "g", "k", "f", "f", None]
    for how in (annotate.annotate, annotate.annotate_range_join):
        got = {r["seq"]: r["function"] for r in how(calls, log).collect()}
        assert [got[i] for i in range(len(ends))] == want
    assert annotate.annotate(calls, log, orphan="drop").count() == 7


def test_range_join_deals_few_rows_and_broadcasts_none(spark):
    """Long intervals take two buckets at most, whatever their length; equal calls stay apart; a small log is not broadcast."""
    day, hour = 86_400_000_000, 3_600_000_000
    rows = [("h", 0, 1, "enter", "f", 0, 0), ("h", 0, 1, "enter", "g", 5 * hour, 0), ("h", 0, 1, "exit", "g", 5 * hour + 9, 0), ("h", 0, 1, "exit", "f", 400 * day, 0), ("h", 0, 1, "enter", "open", 500 * day, 0)]
    log = spark.createDataFrame(rows, STACK_LOG)
    ends = [hour, 5 * hour, 5 * hour + 8, 5 * hour + 9, 399 * day, 400 * day, 501 * day]
    calls = spark.createDataFrame([call(1, "x", e - 1, 1, seq=i) for i, e in enumerate(ends)] + [call(1, "x", hour - 1, 1, seq=0), call(2, "x", hour - 1, 1, seq=9)], CALLS)
    got = annotate.annotate_range_join(calls, log)
    assert sorted((r["seq"], r["function"] or "") for r in got.collect()) == [(0, "f"), (0, "f"), (1, "g"), (2, "g"), (3, "f"), (4, "f"), (5, ""), (6, ""), (9, "")]
    plan = annotate.annotate_range_join(calls, stacklog_from_calls(calls))._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" not in plan and "SortMergeJoin" in plan


def test_pairing_unmatched(spark):
    raw = spark.createDataFrame([("h", 0, 1, 0, "enter", "a", 1, 0), ("h", 0, 1, 0, "exit", None, 3, 1), ("h", 0, 1, 0, "enter", "b", 4, 2), ("h", 0, 1, 0, "enter", "c", 5, 3), ("h", 0, 1, 0, "exit", None, 9, 4), ("h", 0, 2, 0, "exit", None, 9, 5)], "host string, pid long, tid long, cpu int, kind string, name string, ts_us long, line long")
    assert {(r["name"], r["dur_us"]) for r in pairing.pair_calls(raw).collect()} == {("a", 2), ("c", 4)}
    assert {(r["name"], r["dur_us"]) for r in pairing.pair_calls(raw, unmatched="keep").collect()} == {("a", 2), ("b", None), ("c", 4)}


def test_lines_round_trip(spark):
    calls = calls_from_events(spark.read.parquet(f"{SF}/events.parquet"))
    raw = rawlog_from_calls(calls)
    back = tio.parse_lines(tio.format_lines(raw)).select("pid", "tid", "cpu", "kind", "name", "ts_us")
    assert back.exceptAll(raw.select(*back.columns)).isEmpty()
    bad = tio.parse_lines(spark.createDataFrame([("nonsense",)], "value string")).first()
    assert bad["corrupt"] == "nonsense" and bad["kind"] is None


def test_units_gap_switch_and_slices(spark):
    rows = [call(1, "a", t) for t in (0, 2, 4, 6, 8, 10, 1000, 1002)] + [call(2, "a", t, cpu=t % 2) for t in (1, 3, 5, 2000)]
    calls = spark.createDataFrame(rows, CALLS)
    plain = {r["unit_id"]: r["n"] for r in units.unit_spans(units.segment(calls, k=1.0, switch="none")).collect()}
    assert plain == {"h/0/1/0": 6, "h/0/1/1": 2, "h/0/2/0": 3, "h/0/2/1": 1}
    ignored = units.segment(calls, k=1.0, switch="cpu").where("tid = 2").select("unit_id").distinct().count()
    assert ignored == 1
    events = calls_from_events(spark.read.parquet(f"{SF}/events.parquet"))
    for switch in ("none", "cpu", "both"):
        a = units.segment(events, switch=switch).select("seq", "unit_id")
        b = units.segment(events, switch=switch, slice_us=7_200_000_000).select("seq", "unit_id")
        assert a.exceptAll(b).isEmpty() and a.count() == b.count()


def test_appearance_and_small_clusters(spark):
    rows = [call(1, "write", 0), call(1, "read", 1), call(2, "poll", 0), call(2, "read", 1)]
    seg = units.segment(spark.createDataFrame(rows, CALLS), mode="thread_only")
    got = {r["unit_id"]: r["appearance"] for r in features.appearance(features.build(seg)).collect()}
    assert got == {"h/0/1/0": [0, 1, 1], "h/0/2/0": [1, 1, 0]}  # poll, read, write
    sizes = [(t, "a", t) for t in range(3)] + [(10 + t, "b", t) for t in range(4)]
    seg = units.segment(spark.createDataFrame([call(t, n, s) for t, n, s in sizes], CALLS), mode="thread_only")
    bad = outliers.abnormal_units(cluster.cluster(features.build(seg)))
    assert {r["unit_id"].split("/")[2] for r in bad.collect()} == {"0", "1", "2"}


@pytest.mark.parametrize("algo", ["blocked", "pruned"])
def test_nearest_forms_agree(spark, algo):
    rng = random.Random(1)
    rows = [(i, str(i % 3), [float(rng.randrange(6)) for _ in range(3)]) for i in range(150)] + [(999, "alone", [1.0])]
    v = spark.createDataFrame(rows, "id long, cluster string, vector array<double>")
    want = {r["id"]: r["nn"] for r in outliers.nearest(v).collect()}
    got = {r["id"]: r["nn"] for r in outliers.nearest(v, algo).collect()}
    assert want.keys() == got.keys() and want[999] is None and got[999] is None
    assert all(abs(want[i] - got[i]) < 1e-9 for i in want if i != 999)


def spread_vectors(spark, n=2000):
    """Vectors of three keys, one far off, and a second cluster whose first key is constant; and the true distances."""
    rng = random.Random(4)
    rows = [(i, "a", [rng.random(), rng.gauss(0, 1), rng.random() ** 3]) for i in range(n - 1)] + [(n - 1, "a", [90.0, -90.0, 90.0])]
    rows += [(n + i, "b", [1.0, float(rng.randrange(100_000))]) for i in range(300)]
    want = {}
    for c in "ab":
        ids, x = [r[0] for r in rows if r[1] == c], np.array([r[2] for r in rows if r[1] == c])
        d = np.sqrt(((x[:, None, :] - x[None, :, :]) ** 2).sum(axis=2))
        np.fill_diagonal(d, np.inf)
        want |= dict(zip(ids, d.min(axis=1).tolist(), strict=True))
    return spark.createDataFrame(rows, "id long, cluster string, vector array<double>"), want


def test_exact_search_skips_far_cells(spark):
    v, want = spread_vectors(spark)
    got = {r["id"]: r["nn"] for r in outliers.nearest(v).collect()}
    assert got.keys() == want.keys() and all(abs(got[i] - want[i]) < 1e-9 for i in want)
    compared = compared_pairs(v.where("cluster = 'a'").withColumn("keys", F.col("vector")), True)
    assert compared < 2000 * 2000 / 5


def test_blocked_search_asks_cells_in_reach(spark, monkeypatch):
    v, want = spread_vectors(spark)
    reach, asked = outliers._reach, []
    monkeypatch.setattr(outliers, "_reach", lambda euclidean: asked.append(euclidean) or reach(euclidean))
    got = {r["id"]: r["nn"] for r in outliers.nearest(v, "blocked", block=64).collect()}
    assert got.keys() == want.keys() and all(abs(got[i] - want[i]) < 1e-9 for i in want) and asked == [True]


def test_pruned_search_compares_few(spark):
    """Vectors of nearly one norm: the band of norms alone holds them all."""
    rng = random.Random(8)
    turns = [rng.random() * 1.57 for _ in range(2000)]
    v = spark.createDataFrame([(i, "a", [np.cos(t).item(), np.sin(t).item()]) for i, t in enumerate(turns)], "id long, cluster string, vector array<double>")
    order = sorted(turns)
    gaps = {t: min([t - order[i - 1]] * (i > 0) + [u - t for u in order[i + 1 : i + 2]]) for i, t in enumerate(order)}
    got = {r["id"]: r["nn"] for r in outliers.nearest(v, "pruned").collect()}
    assert all(abs(got[i] - 2 * np.sin(gaps[t] / 2)) < 1e-9 for i, t in enumerate(turns)) and len(got) == 2000
    assert compared_pairs(outliers._pivoted(v), False) < 2000 * 2000 / 3


def compared_pairs(rows, euclidean):
    """Pairs that the search by cells looks at."""
    celled = outliers._celled(rows.withColumn("rep", F.col("id")).withColumn("m", F.lit(1)), 64).cache()
    own = celled.alias("x").join(celled.alias("y"), ["cluster", "cell"]).where("x.rep <> y.rep").groupBy("cluster", "x.rep").agg(F.min(outliers._distance("x.vector", "y.vector")).alias("d"))
    asked = outliers._bounded(celled, own).select("cluster", F.explode(outliers._reach(euclidean)).alias("cell"))
    sizes = celled.groupBy("cluster", "cell").agg(F.count("*").alias("n"))
    return sizes.agg(F.sum(F.col("n") * F.col("n"))).first()[0] + asked.join(sizes, ["cluster", "cell"]).agg(F.sum("n")).first()[0]


def test_equal_distances_have_no_outlier(spark):
    rows = [(i, "c", [float(i) * 0.1]) for i in range(10)]
    v = spark.createDataFrame(rows, "id long, cluster string, vector array<double>")
    sizes = v.groupBy("cluster").agg(F.count("*").alias("cluster_size"))
    assert outliers.flag(outliers.nearest(v), sizes).where("is_outlier").isEmpty()


def test_tree_methods(spark):
    rows = [call(t, n, i) for t, names in enumerate(["ab", "ab", "abc", "xyz", "xyz", "xy"]) for i, n in enumerate(names)]
    f = features.build(units.segment(spark.createDataFrame(rows, CALLS), mode="thread_only"))
    for method in ("divisive", "monothetic", "bisecting_kmeans"):
        got = {r["unit_id"].split("/")[2]: r["cluster_id"] for r in cluster.cluster(f, method, k=2).collect()}
        assert got["0"] == got["1"] == got["2"] != got["3"] == got["4"] == got["5"], method


def test_identify_rank_ties(spark):
    eps = "owner string, episode string, len int, cnt long"
    unit = spark.createDataFrame([("u", "ab", 2, 10), ("u", "cd", 2, 4)], eps)
    store = spark.createDataFrame([("f", "ab", 2, 10), ("g", "ab", 2, 5), ("h", "ab", 2, 5), ("h", "zz", 2, 1), ("k", "ab", 2, 11), ("m", "zz", 2, 1)], eps)
    cands = matching.candidates(unit, store)
    assert {r["function"] for r in cands.collect()} == {"f", "g", "h", "k"}
    ident = matching.identify(cands)
    assert {r["function"]: r["score"] for r in ident.collect()} == {"f": 0.0, "g": 100.0, "h": 100.0}
    ranked = matching.rank(matching.with_share(ident, unit, store)).orderBy("rank").collect()
    assert [r["function"] for r in ranked] == ["g", "h", "f"]
    assert [r["function"] for r in matching.rank(matching.with_share(ident, unit, store), "asc").orderBy("rank").collect()] == ["f", "g", "h"]
    sub = matching.candidates(unit, spark.createDataFrame([("f", "a", 1, 3), ("f", "ab", 2, 3)], eps), "subsequence")
    assert {(r["episode"], r["cnt_unit"]) for r in sub.collect()} == {("a", 10), ("ab", 10)}


def test_call_path_order(spark):
    seqs = spark.createDataFrame([("u", "xabyab", [1, 2, 3, 4, 5, 6])], "owner string, symbols string, starts array<long>")
    ident = spark.createDataFrame([("u", "f"), ("u", "g")], "unit string, function string")
    cands = spark.createDataFrame([("u", "f", "ab"), ("u", "g", "xy")], "unit string, function string, episode string")
    got = [(r["function"], r["first_us"], r["last_us"]) for r in matching.call_path(ident, cands, seqs).orderBy("position").collect()]
    assert got == [("g", 1, 4), ("f", 2, 6)]


def test_empty_and_single(spark):
    empty = spark.createDataFrame([], CALLS)
    seg = units.segment(empty)
    assert seg.isEmpty() and features.build(seg).isEmpty()
    assert episodes.mine(strings(spark, []), max_len=2).isEmpty()
    one = units.segment(spark.createDataFrame([call(1, "a", 0)], CALLS))
    assert one.first()["unit_no"] == 0
    assert outliers.abnormal_units(cluster.cluster(features.build(one))).first()["by_small"]


def test_signature_store(spark):
    rows = spark.createDataFrame([("f", "1", ["a", "b"] * 3, 6), ("g", "2", ["b"] * 4, 4)], "owner string, seq_id string, names array<string>, n long")
    sigs = signatures.build_signatures(rows, {"a": "a", "b": "b"}, max_len=2)
    signatures.write_signatures(sigs, "sig_store", "app", "v1", buckets=4)
    back = signatures.read_signatures(spark, "sig_store", "app", "v1")
    assert found(back) == found(sigs)
    assert signatures.total_change(sigs, back).first()["changed"] == 0
    spark.sql("DROP TABLE sig_store")


def test_simulated_loop_is_found(spark):
    from tracemine import queries as q

    store, letters = q.simulated_signatures(spark)
    ranked = q.simulated_bug(spark, "take_lock", "hang", store, letters).orderBy("rank").collect()
    assert ranked and ranked[0]["function"] == "take_lock"
    clean = faults.simulate(spark, 10)
    assert clean.where("broken").isEmpty()


def test_hit_rate_is_of_all_simulated_bugs(spark, monkeypatch):
    from tracemine import queries as q

    asked = []

    def ranked(spark, faulty, kind, *rest):
        asked.append((faulty, kind))
        return spark.createDataFrame([(faulty if kind == "hang" else "other", 1)], "function string, rank int")

    monkeypatch.setattr(q, "simulated_signatures", lambda *a: (None, {}))
    monkeypatch.setattr(q, "simulated_bug", ranked)
    r = q.QUERIES["sim_topk"](spark, SF).first()
    assert sorted(asked) == sorted(q.BUGS.values()) and (r["bugs"], r["hits"], r["worst"]) == (12, 9, 99)


def test_archive_and_stream(spark, tmp_path):
    from tracemine.streaming import capture

    calls = calls_from_events(spark.read.parquet(f"{SF}/events.parquet"))
    tio.write_archive(calls, str(tmp_path / "archive"))
    end = calls.agg(F.max("start_us")).first()[0]
    part = tio.read_archive(spark, str(tmp_path / "archive"), end - 5 * 86_400_000_000, end)
    assert part.count() == calls.where((F.col("start_us") >= end - 5 * 86_400_000_000) & (F.col("start_us") < end)).count()
    folder = tmp_path / "files"
    calls.repartition(4).write.parquet(str(folder))
    stream = capture.calls_stream(spark, str(folder), calls.schema)
    seen = []
    alarms = capture.with_time(stream).where("dur_us > 200000000")
    capture.on_alarm(alarms, lambda rows, n: seen.append(rows.count()), str(tmp_path / "ck")).awaitTermination()
    assert sum(seen) == calls.where("dur_us > 200000000").count() > 0
    capture.archive(stream, str(tmp_path / "out"), str(tmp_path / "ck2")).awaitTermination()
    assert spark.read.parquet(str(tmp_path / "out")).count() == calls.count()


def test_stream_infers_as_batch(spark):
    """The streamed trigger gives the ranked functions of the batch form, incident by incident."""
    from tracemine import queries as q
    from tracemine.streaming import capture

    since, limit, diagnose = q.stream_diagnosis(spark, SF)
    calls = calls_from_events(spark.read.parquet(f"{SF}/events.parquet"))
    rated = capture.rates(calls.withColumn("ts", F.timestamp_micros("start_us")))
    alarms = rated.where((F.unix_micros("start") >= since) & (F.col("mean_us") > limit))
    want = set()
    for r in capture.incidents(alarms).collect():
        want |= {(r["day"], x["rank"], x["function"], round(x["score"], 6)) for x in diagnose(calls, r["until_us"], r["hosts"]).collect()}
    got = {(r["day"], r["rank"], r["function"], r["score"]) for r in q.QUERIES["w_stream_infer"](spark, SF).collect()}
    assert got == want and got


def test_stacklog_edges(spark):
    calls = spark.createDataFrame([call(1, "a", 3 * 86_400_000_000 + 5)], CALLS)
    edges = {(r["caller"], r["callee"]) for r in matching.call_edges(annotate.intervals(stacklog_from_calls(calls))).collect()}
    assert ("block_0", "hour_odd") in edges and not any(b.startswith("day") for _, b in edges)


def test_similarity_compares_all_sequences(spark):
    """f and g share their longest sequence; only their short ones tell them apart."""
    rows = spark.createDataFrame([("f", "aaaa"), ("f", "aaaa"), ("f", "bb"), ("g", "aaaa"), ("g", "c"), ("h", "bb")], "owner string, s string")
    for block in (1, 2, 256):
        got = {(r["a"], r["b"], r["s"]): r["edits"] for r in profile.nearest_sequences(rows, block).collect()}
        assert got == {("f", "g", "aaaa"): 0, ("f", "g", "bb"): 2, ("g", "f", "aaaa"): 0, ("g", "f", "c"): 2, ("f", "h", "aaaa"): 4, ("f", "h", "bb"): 0, ("h", "f", "bb"): 0, ("g", "h", "aaaa"): 4, ("g", "h", "c"): 2, ("h", "g", "bb"): 2}
    assert profile.nearest_sequences(rows.limit(0)).isEmpty()


@pytest.mark.parametrize("longest", [0, 3, 16, 17, 33, 64, 70])
def test_edits_of_many_pairs_at_once(longest):
    def one(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            new = [i]
            for j, y in enumerate(b, 1):
                new.append(min(row[j - 1] + (x != y), row[j] + 1, new[-1] + 1))
            row = new
        return row[-1]

    rng = random.Random(longest)
    xs = ["".join(rng.choice("abcd") for _ in range(rng.randrange(longest + 1))) for _ in range(66)] + ["a" * longest, ""]
    ys = ["".join(rng.choice("abc\u4e00") for _ in range(rng.randrange(40))) for _ in range(30)] + [""]
    assert profile.edits(xs, ys).tolist() == [[one(x, y) for y in ys] for x in xs]


def test_profile_distinct(spark):
    rows = spark.createDataFrame([("f", "1", 0, 1, "a", 0, 1), ("f", "1", 0, 2, "b", 0, 2), ("f", "2", 0, 1, "a", 0, 1), ("f", "2", 0, 5, "b", 0, 2)], "function string, invocation_id string, tid long, start_us long, name string, dur_us long, tie long")
    assert profile.profile(rows).count() == 2 and profile.profile(rows, distinct=True).count() == 1
    assert measures.topk_hit(measures.paper_results(spark)).first()["hits"] == 8
