"""DuckDB SQL for the registered queries, put together from a few named steps."""

from __future__ import annotations

DAY = 86_400_000_000
HOUR = 3_600_000_000

CALLS = """calls AS (SELECT 'h' || (user_id % 3) AS host, user_id % 10 AS pid, user_id AS tid, CAST(json_extract_string(props, '$.k') AS INT) % 4 AS cpu,
  event_type AS name, epoch_us(ts) AS start_us, epoch_us(ts) + CAST(round(value * 1000000) AS BIGINT) AS end_us, CAST(round(value * 1000000) AS BIGINT) AS dur_us, event_id AS seq FROM events)"""
LOG_BYTES = "length(concat_ws(' ', host, pid, tid, cpu, name, start_us, end_us))"


def segmented(k: float = 2.0, gap: str = "end_us", switch: str = "none", scope: str = "", exclude: bool = True, limit: str | None = None, calls: str = "calls", out: str = "seg", split: bool = True) -> str:
    """``out``: the calls with unit_no and unit_id."""
    moved = {"none": "FALSE", "cpu": "coalesce(cpu <> pcpu, FALSE)", "tid": "coalesce(otid <> tid, FALSE)", "both": "coalesce(cpu <> pcpu, FALSE) OR coalesce(otid <> tid, FALSE)"}[switch]
    stat = limit or f"avg(gap_us) + {k} * stddev_pop(gap_us)"
    cols = f"{scope}, " if scope else ""
    lim = f"""{out}_l AS (SELECT {cols}{stat} AS lim FROM {out}_f WHERE gap_us IS NOT NULL {'AND NOT is_switch' if exclude else ''} {'GROUP BY ' + scope if scope else ''})"""
    join = f"LEFT JOIN {out}_l USING ({scope})" if scope else f", {out}_l"
    test = "coalesce(gap_us > lim AND NOT is_switch, FALSE)" if split else "FALSE"
    return f"""{out}_g AS (SELECT *, start_us - lag({gap}) OVER w AS gap_us, lag(cpu) OVER w AS pcpu, lag(tid) OVER (PARTITION BY host, cpu ORDER BY start_us, seq) AS otid
  FROM {calls} WINDOW w AS (PARTITION BY host, pid, tid ORDER BY start_us, seq)),
{out}_f AS (SELECT *, gap_us IS NOT NULL AND ({moved}) AS is_switch FROM {out}_g),
{lim},
{out}_n AS (SELECT f.*, CAST(sum(CASE WHEN {test} THEN 1 ELSE 0 END) OVER (PARTITION BY host, pid, tid ORDER BY start_us, seq ROWS UNBOUNDED PRECEDING) AS BIGINT) AS unit_no FROM {out}_f f {join}),
{out} AS (SELECT *, concat_ws('/', host, pid, tid, unit_no) AS unit_id FROM {out}_n)"""


FEATURES = """bt AS (SELECT unit_id, name, count(*) AS c, avg(dur_us) AS d FROM seg GROUP BY ALL),
feat AS MATERIALIZED (SELECT unit_id, CAST(sum(c) AS BIGINT) AS n, string_agg(name, ',' ORDER BY name) AS pattern, list(CAST(c AS DOUBLE) ORDER BY name) AS freq, list(d ORDER BY name) AS time FROM bt GROUP BY unit_id),
size AS (SELECT pattern, count(*) AS cluster_size FROM feat GROUP BY pattern)"""


def nearest(f: str) -> str:
    return f"""nn_{f} AS MATERIALIZED (SELECT a.unit_id, a.pattern, min(list_distance(a.{f}, b.{f})) AS nn FROM feat a LEFT JOIN feat b ON a.pattern = b.pattern AND a.unit_id <> b.unit_id GROUP BY ALL)"""


def flagged(f: str, k: float = 2.0, least: int = 4) -> str:
    return f"""st_{f} AS (SELECT pattern, avg(nn) AS m, stddev_pop(nn) AS s, count(*) AS size FROM nn_{f} GROUP BY pattern),
out_{f} AS (SELECT unit_id, pattern, nn, coalesce(size >= {least} AND nn > m + {k} * s + 1e-9 * greatest(1, m), FALSE) AS hit FROM nn_{f} JOIN st_{f} USING (pattern))"""


def abnormal(k: float = 2.0, least: int = 4, use: tuple[str, ...] = ("freq", "time")) -> str:
    hit = lambda f: f"coalesce(o{f}.hit, FALSE)" if f in use else "FALSE"
    return f"""{nearest('freq')}, {nearest('time')}, {flagged('freq', k, least)}, {flagged('time', k, least)},
bad AS (SELECT * FROM (SELECT feat.unit_id, feat.pattern AS cluster_id, cluster_size < {least} AS by_small, {hit('freq')} AS by_freq, {hit('time')} AS by_time
  FROM feat JOIN size USING (pattern) LEFT JOIN out_freq ofreq ON ofreq.unit_id = feat.unit_id LEFT JOIN out_time otime ON otime.unit_id = feat.unit_id) WHERE by_small OR by_freq OR by_time)"""


STATS = """SELECT (SELECT count(*) FROM feat) AS units, (SELECT count(DISTINCT pattern) FROM feat) AS clusters, CAST(coalesce(sum(CAST(by_small AS INT)), 0) AS BIGINT) AS n_small,
CAST(coalesce(sum(CAST(by_freq AS INT)), 0) AS BIGINT) AS n_freq, CAST(coalesce(sum(CAST(by_time AS INT)), 0) AS BIGINT) AS n_time, count(*) AS n_abnormal FROM bad"""


def with_(*parts: str, recursive: bool = False) -> str:
    return ("WITH RECURSIVE " if recursive else "WITH ") + ",\n".join(parts) + "\n"


def letters(source: str = "calls", column: str = "name") -> str:
    return f"letters AS (SELECT name, CASE WHEN i <= 26 THEN chr(96 + i) ELSE chr(19968 + i - 27) END AS c FROM (SELECT {column} AS name, CAST(row_number() OVER (ORDER BY {column}) AS INT) AS i FROM (SELECT DISTINCT {column} FROM {source})))"


def strings(seg: str = "seg", key: str = "unit_id", out: str = "strs", source_letters: str = "letters") -> str:
    return f"{out} AS MATERIALIZED (SELECT {key} AS owner, string_agg(c, '' ORDER BY start_us, seq) AS symbols FROM {seg} JOIN {source_letters} USING (name) GROUP BY {key})"


def gap_pattern(e: str, n: int) -> str:
    return " || ".join([f"{e}[1]", *[f"'[^' || {e}[{i}] || ']*' || {e}[{i}]" for i in range(2, n + 1)]])


def mined(strs: str = "strs", length: int = 2, limit: str = "greatest(least(sum(length(symbols)) * 0.01, 10), 2)", test: str = ">=", out: str = "ep", pattern=gap_pattern) -> str:
    """``out``: (owner, episode, cnt) of all frequent episodes up to ``length``."""
    parts = [
        f"{out}_lim AS (SELECT owner, {limit} AS lim FROM {strs} GROUP BY owner)",
        f"{out}_1 AS MATERIALIZED (SELECT owner, e AS episode, count(*) AS cnt FROM (SELECT owner, unnest(string_split(symbols, '')) AS e FROM {strs}) JOIN {out}_lim USING (owner) GROUP BY owner, e, lim HAVING count(*) {test} lim)",
    ]
    for n in range(2, length + 1):
        parts.append(
            f"{out}_{n} AS MATERIALIZED (SELECT owner, e AS episode, CAST(sum(len(regexp_extract_all(symbols, {pattern('e', n)}))) AS BIGINT) AS cnt "
            f"FROM (SELECT DISTINCT a.owner, a.episode || b.episode AS e FROM {out}_{n - 1} a JOIN {out}_1 b USING (owner)) JOIN {strs} USING (owner) JOIN {out}_lim USING (owner) "
            f"GROUP BY owner, e, lim HAVING sum(len(regexp_extract_all(symbols, {pattern('e', n)}))) {test} lim)"
        )
    parts.append(f"{out} AS (" + " UNION ALL ".join(f"SELECT * FROM {out}_{n}" for n in range(1, length + 1)) + ")")
    return ",\n".join(parts)


def closed(ep: str, out: str, mode: str = "maximal") -> str:
    subs = f"{out}_s AS (SELECT DISTINCT owner, substr(episode, 1, CAST(i - 1 AS INT)) || substr(episode, CAST(i + 1 AS INT)) AS episode, cnt AS up FROM (SELECT *, unnest(range(1, length(episode) + 1)) AS i FROM {ep} WHERE length(episode) > 1))"
    if mode == "maximal":
        return f"{subs}, {out} AS MATERIALIZED (SELECT * FROM {ep} e WHERE NOT EXISTS (SELECT 1 FROM {out}_s s WHERE s.owner = e.owner AND s.episode = e.episode))"
    return f"{subs}, {out} AS MATERIALIZED (SELECT * FROM {ep} e WHERE NOT EXISTS (SELECT 1 FROM {out}_s s WHERE s.owner = e.owner AND s.episode = e.episode AND s.up = e.cnt))"


# One thread of events as a string.
THREADS = [CALLS, letters(), "seg AS (SELECT *, concat_ws('/', host, pid, tid, 0) AS unit_id FROM calls)", strings()]

LINES = """lines AS (SELECT o_orderkey AS inv, o_custkey AS cust, o_orderpriority || '/' || o_orderstatus AS function, l_returnflag || l_linestatus AS name, epoch_us(l_shipdate) AS start_us,
  l_quantity AS q, (l_linenumber, l_orderkey, l_partkey, l_suppkey, l_quantity, l_extendedprice) AS tie FROM orders JOIN lineitem ON o_orderkey = l_orderkey)"""
LINE_LETTERS = "ll(name, c) AS (VALUES ('AF', 'a'), ('AO', 'b'), ('NF', 'c'), ('NO', 'd'), ('RF', 'e'), ('RO', 'f'))"
ORDER_STRINGS = [LINES, LINE_LETTERS, "strs AS MATERIALIZED (SELECT function AS owner, string_agg(c, '' ORDER BY start_us, tie) AS symbols FROM lines JOIN ll USING (name) GROUP BY function, inv)"]
PARTS = """lines AS (SELECT p_partkey AS inv, p_brand || '/' || p_partkey AS function, l_returnflag || l_linestatus AS name, epoch_us(l_shipdate) AS start_us,
  (l_linenumber, l_orderkey, l_partkey, l_suppkey, l_quantity, l_extendedprice) AS tie FROM lineitem JOIN part ON l_partkey = p_partkey)"""
PART_STRINGS = [PARTS, *ORDER_STRINGS[1:]]
HALF = "half AS MATERIALIZED (SELECT function AS owner, string_agg(c, '' ORDER BY start_us, tie) AS symbols FROM lines JOIN ll USING (name) WHERE cust % 5 < 2 GROUP BY function, inv)"
EPISODES = "SELECT owner, episode, CAST(cnt AS BIGINT) AS cnt FROM "


CALENDAR = f"'w_' || (((start_us // {DAY}) + 3) % 7) || '_' || ((start_us % {DAY}) // {6 * HOUR})"


def diagnosis(factor: int = 1, seg_k: float = 2.0, outlier_k: float = 2.0, share: float = 0.01, days: int = 3, host: str | None = None, length: int = 4) -> list[str]:
    """The chain from the last ``days`` to identified functions; ``factor`` loops thread 8."""
    only = f" AND host = '{host}'" if host else ""
    limit = f"greatest(least(sum(length(symbols)) * CAST({share} AS DOUBLE), 10), 2)"
    online = f"""bounds AS (SELECT max(start_us) + 1 AS fin FROM calls),
online0 AS (SELECT calls.* FROM calls, bounds WHERE start_us >= fin - {days * DAY} AND start_us < fin{only})"""
    if factor > 1:
        online += f""", online AS (SELECT host, pid, tid, cpu, name, start_us + i AS start_us, greatest(start_us + i, end_us) AS end_us, dur_us, seq * {factor} + i AS seq
  FROM (SELECT *, unnest(CASE WHEN tid = 8 THEN range({factor}) ELSE [0] END) AS i FROM online0))"""
    else:
        online += ", online AS (SELECT * FROM online0)"
    calendar = f"""cal AS (SELECT {CALENDAR} AS function, tid || '/' || (start_us // {DAY}) AS inv, name, start_us, seq
  FROM calls, bounds WHERE start_us < (fin // {DAY} - 14) * {DAY}),
cal_s AS MATERIALIZED (SELECT function AS owner, string_agg(c, '' ORDER BY start_us, seq) AS symbols FROM cal JOIN letters USING (name) GROUP BY function, inv)"""
    return [
        CALLS,
        letters(),
        online,
        segmented(k=seg_k, calls="online"),
        FEATURES,
        abnormal(outlier_k),
        "aeu AS (SELECT seg.* FROM seg WHERE unit_id IN (SELECT unit_id FROM bad))",
        strings("aeu", out="strs"),
        mined("strs", length, limit, out="ue_all"),
        closed("ue_all", "ue"),
        calendar,
        mined("cal_s", length, limit, out="fe_all"),
        closed("fe_all", "fe"),
        "cands AS MATERIALIZED (SELECT u.owner AS unit, f.owner AS function, u.episode, u.cnt AS cnt_unit, f.cnt AS cnt_func FROM ue u JOIN fe f ON u.episode = f.episode)",
        """ident AS MATERIALIZED (SELECT unit, function, CAST(sum(cnt_unit) AS BIGINT) AS total_unit, CAST(sum(cnt_func) AS BIGINT) AS total_func, count(*) AS matched, max((cnt_unit - cnt_func) / cnt_func * 100) AS score,
  arg_min(episode, (-((cnt_unit - cnt_func) / cnt_func * 100), episode)) AS best FROM cands GROUP BY unit, function HAVING sum(cnt_unit) >= sum(cnt_func))""",
        "share AS (SELECT ident.*, nf, nu, 100 * matched / nf AS pct, 100 * matched / (nf + nu - matched) AS pct_u FROM ident JOIN (SELECT owner AS function, count(*) AS nf FROM fe GROUP BY owner) USING (function) JOIN (SELECT owner AS unit, count(*) AS nu FROM ue GROUP BY owner) USING (unit))",
    ]


RANK_SETTINGS: dict[str, dict] = {
    "base": {}, "support 0.005": {"share": 0.005}, "support 0.02": {"share": 0.02}, "gap 1": {"seg_k": 1.0}, "gap 3": {"seg_k": 3.0}, "outlier 1": {"outlier_k": 1.0}, "outlier 3": {"outlier_k": 3.0}, "window 10": {"days": 10}, "length 2": {"length": 2},
}


def ranked(order: str = "score DESC, pct DESC, function", pct: str = "pct", per_unit: bool = False) -> str:
    if per_unit:
        return f"SELECT unit, row_number() OVER (PARTITION BY unit ORDER BY {order}) AS rank, function, round(score, 6) AS score, round({pct}, 6) AS pct FROM share"
    return f"""SELECT row_number() OVER (ORDER BY {order}) AS rank, function, round(score, 6) AS score, round(pct, 6) AS pct FROM (SELECT function, unit, score, {pct} AS pct FROM share
  QUALIFY row_number() OVER (PARTITION BY function ORDER BY score DESC, {pct} DESC, unit) = 1)"""


def _stacklog() -> str:
    """The function that is innermost at a call's exit (or entry), by date arithmetic."""
    return f"""days AS (SELECT DISTINCT tid, start_us // {DAY} AS day FROM calls)"""


def _active(at: str) -> str:
    inner = f"CASE WHEN ({at} % {DAY}) // {HOUR} % 3 <> 0 THEN CASE WHEN ({at} % {DAY}) // {HOUR} % 2 = 0 THEN 'hour_even' ELSE 'hour_odd' END ELSE 'block_' || (({at} % {DAY}) // {6 * HOUR}) END"
    return f"CASE WHEN EXISTS (SELECT 1 FROM days d WHERE d.tid = calls.tid AND d.day = calls.{at} // {DAY}) THEN {inner} END"


def _pairs_counts(expr: str) -> str:
    return with_(*THREADS) + f"""SELECT a.c || b.c AS episode, CAST(sum({expr}) AS BIGINT) AS cnt FROM strs, letters a, letters b GROUP BY a.c || b.c"""


def _table_episodes(calls: str, length: int) -> str:
    base = with_(calls, letters("t"), "strs AS MATERIALIZED (SELECT CAST(tid AS VARCHAR) AS owner, string_agg(c, '' ORDER BY start_us) AS symbols FROM t JOIN letters USING (name) GROUP BY tid)", mined("strs", length))
    per = []
    for n in range(1, length + 1):
        joins = " ".join(f"JOIN letters l{i} ON l{i}.c = episode[{i}]" for i in range(1, n + 1))
        text = " || '>' || ".join(f"l{i}.name" for i in range(1, n + 1))
        per.append(f"SELECT {text} AS episode, CAST({n} AS BIGINT) AS len, owners, total FROM g {joins} WHERE length(episode) = {n}")
    return base[:-1] + ",\ng AS (SELECT episode, count(*) AS owners, CAST(sum(cnt) AS BIGINT) AS total FROM ep GROUP BY episode)\n" + " UNION ALL ".join(per)


def _sweep_p() -> str:
    parts, out = list(THREADS), []
    for i, p in enumerate((0.005, 0.01, 0.02, 0.05)):
        parts.append(mined("strs", 2, limit=f"greatest(sum(length(symbols)) * CAST({p} AS DOUBLE), 2)", out=f"e{i}"))
        out.append(f"SELECT CAST({p} AS DOUBLE) AS p, count(*) AS episodes, CAST(sum(cnt) AS BIGINT) AS total FROM e{i}")
    return with_(*parts) + " UNION ALL ".join(out)


def _case(k: float, outlier_k: float = 2.0, least: int = 4, final: str = STATS) -> str:
    return with_(CALLS, segmented(k=k), FEATURES, abnormal(outlier_k, least)) + final


def _fault(change: str, tid: int = 8) -> str:
    return with_(CALLS, change, segmented(calls="hurt"), FEATURES, abnormal()) + f"SELECT unit_id, by_small, by_freq, by_time FROM bad WHERE split_part(unit_id, '/', 3) = '{tid}'"


LOOP = "hurt AS (SELECT host, pid, tid, cpu, name, start_us + i AS start_us, greatest(start_us + i, end_us) AS end_us, dur_us, seq * 50 + i AS seq FROM (SELECT *, unnest(CASE WHEN tid = 8 THEN range(50) ELSE [0] END) AS i FROM calls))"


def _block(cond: str) -> str:
    return f"hurt AS (SELECT host, pid, tid, cpu, name, start_us, start_us + d AS end_us, d AS dur_us, seq FROM (SELECT *, CASE WHEN {cond} THEN dur_us * 500 ELSE dur_us END AS d FROM calls))"


def oracle_sql() -> dict[str, str]:
    o: dict[str, str] = {}
    raw = with_(
        CALLS,
        "raw AS (SELECT host, pid, tid, name, 'enter' AS kind, start_us AS ts_us, seq * 2 AS line FROM calls UNION ALL SELECT host, pid, tid, NULL, 'exit', end_us, seq * 2 + 1 FROM calls)",
        "led AS (SELECT *, lead(kind) OVER w AS k2, lead(ts_us) OVER w AS t2 FROM raw WINDOW w AS (PARTITION BY host, pid, tid ORDER BY ts_us, line))",
    )
    o["pair_calls"] = raw + "SELECT host, pid, tid, name, ts_us AS start_us, t2 - ts_us AS dur_us FROM led WHERE kind = 'enter' AND k2 = 'exit'"
    o["pair_calls_keep"] = raw + "SELECT name, count(*) AS calls, count(*) FILTER (WHERE k2 = 'exit') AS matched, CAST(sum(t2 - ts_us) FILTER (WHERE k2 = 'exit') AS BIGINT) AS total_us FROM led WHERE kind = 'enter' GROUP BY name"
    o["annotate"] = o["annotate_range_join"] = with_(CALLS, _stacklog()) + f"SELECT seq, tid, {_active('end_us')} AS function FROM calls"
    o["annotate_enter"] = with_(CALLS, _stacklog()) + f"SELECT seq, tid, {_active('start_us')} AS function FROM calls"
    o["annotate_selected"] = with_(CALLS, _stacklog(), f"f AS (SELECT CASE WHEN EXISTS (SELECT 1 FROM days d WHERE d.tid = calls.tid AND d.day = calls.end_us // {DAY}) THEN 'block_' || ((end_us % {DAY}) // {6 * HOUR}) END AS function FROM calls)") + "SELECT function, count(*) AS calls FROM f GROUP BY function"
    o["call_edges"] = with_(
        CALLS,
        "d AS (SELECT DISTINCT 'day_' || ((start_us // 86400000000 + 3) % 7) AS day FROM calls)",
        "b AS (SELECT unnest(range(4)) AS b)",
        "h AS (SELECT h, CASE WHEN h % 2 = 0 THEN 'hour_even' ELSE 'hour_odd' END AS f FROM (SELECT unnest(range(24)) AS h) WHERE h % 3 <> 0)",
    ) + "SELECT day AS caller, 'block_' || b AS callee FROM d, b UNION SELECT 'block_' || b, f FROM b JOIN h ON h // 6 = b"
    seqs = with_(LINES, "s AS (SELECT function AS owner, inv, cust, string_agg(name, ',' ORDER BY start_us, tie) AS text, count(*) AS n FROM lines GROUP BY ALL)")
    o["profile_sequences"] = seqs + "SELECT owner, count(*) AS sequences, count(DISTINCT text) AS different, CAST(sum(n) AS BIGINT) AS calls, min(text) AS least, max(text) AS most FROM s GROUP BY owner"
    o["profile_distinct"] = seqs + "SELECT owner, count(*) AS sequences, CAST(sum(n) AS BIGINT) AS calls FROM (SELECT DISTINCT owner, text, n FROM s) GROUP BY owner"
    o["profile_threads"] = with_(LINES, "s AS (SELECT function AS owner, cust, count(*) AS n FROM lines GROUP BY ALL)") + "SELECT owner, count(*) AS sequences, max(n) AS longest FROM s GROUP BY owner"
    o["raw_signature"] = seqs + "SELECT owner, sha256(text) AS sequence_sha, count(*) AS cnt FROM s GROUP BY owner, text"
    o["metric_signature"] = with_(LINES) + "SELECT function AS owner, count(*) AS n, round(avg(CAST(q * 1000000 AS BIGINT)) / 1e6, 6) AS mean_s, round(stddev_pop(CAST(q * 1000000 AS BIGINT)) / 1e6, 6) AS sd_s FROM lines GROUP BY function"

    spans = "SELECT unit_id, unit_no, count(*) AS n, min(start_us) AS first_us, max(start_us) AS last_us FROM seg GROUP BY unit_id, unit_no"
    for name, options in {
        "segment_global": {},
        "segment_thread": {"scope": "host, pid, tid"},
        "segment_process": {"scope": "host, pid"},
        "segment_entry_gap": {"gap": "start_us"},
        "segment_switch_cpu": {"switch": "cpu"},
        "segment_switch_tid": {"switch": "tid"},
        "segment_switch_both": {"switch": "both"},
        "segment_no_split_only": {"switch": "cpu", "exclude": False},
        "segment_sliced": {"switch": "cpu"},
        "segment_fixed": {"limit": "any_value(CAST(86400000000 AS DOUBLE))"},
        "thread_only": {"split": False},
    }.items():
        o[name] = with_(CALLS, segmented(**options)) + spans
    o["gap_stats"] = with_(CALLS, segmented(switch="cpu")) + "SELECT host, pid, count(*) AS n_gaps, round(avg(gap_us) / 1e6, 4) AS mean_s, round(stddev_pop(gap_us) / 1e6, 4) AS sd_s FROM seg_f WHERE gap_us IS NOT NULL AND NOT is_switch GROUP BY host, pid"
    units = with_(CALLS, segmented(), FEATURES)
    o["appearance"] = units + "SELECT unit_id, string_agg(CASE WHEN list_contains(string_split(pattern, ','), name) THEN '1' ELSE '0' END, '' ORDER BY name) AS bits FROM feat, (SELECT DISTINCT name FROM calls) GROUP BY unit_id"
    o["pattern_clusters"] = units + "SELECT pattern AS cluster_id, count(*) AS units, CAST(sum(n) AS BIGINT) AS calls FROM feat GROUP BY pattern"
    o["small_clusters"] = units + "SELECT unit_id, pattern AS cluster_id, cluster_size FROM feat JOIN size USING (pattern) WHERE cluster_size < 4"
    o["freq_vectors"] = units + "SELECT unit_id, pattern, array_to_string(list_transform(freq, lambda x: CAST(CAST(x AS INT) AS VARCHAR)), ',') AS vector FROM feat"
    o["time_vectors"] = units + "SELECT f.unit_id, CAST(row_number() OVER (PARTITION BY f.unit_id ORDER BY t.name) - 1 AS INT) AS place, round(coalesce(d, 0.0), 3) AS mean_us FROM feat f CROSS JOIN (SELECT DISTINCT name FROM calls) t LEFT JOIN bt ON bt.unit_id = f.unit_id AND bt.name = t.name"
    for f in ("freq", "time"):
        o[f"nn_{f}"] = o[f"nn_{f}_blocked"] = o[f"nn_{f}_pruned"] = with_(CALLS, segmented(), FEATURES, nearest(f)) + f"SELECT unit_id AS id, pattern AS cluster, round(nn, 4) AS nn FROM nn_{f}"
        o[f"outliers_{f}"] = with_(CALLS, segmented(), FEATURES, nearest(f), flagged(f)) + f"SELECT unit_id, pattern AS cluster, round(nn, 4) AS nn FROM out_{f} WHERE hit"
    o["outliers_unclustered"] = with_(
        CALLS, segmented(), FEATURES,
        "wide AS MATERIALIZED (SELECT f.unit_id, list(CAST(coalesce(c, 0) AS DOUBLE) ORDER BY t.name) AS v FROM feat f CROSS JOIN (SELECT DISTINCT name FROM calls) t LEFT JOIN bt ON bt.unit_id = f.unit_id AND bt.name = t.name GROUP BY f.unit_id)",
        "nn AS (SELECT a.unit_id, min(list_distance(a.v, b.v)) AS nn FROM wide a JOIN wide b ON a.unit_id <> b.unit_id GROUP BY a.unit_id)", "st AS (SELECT avg(nn) AS m, stddev_pop(nn) AS s FROM nn)",
    ) + "SELECT unit_id, 'all' AS cluster, round(nn, 4) AS nn FROM nn, st WHERE nn > m + 2 * s + 1e-9 * greatest(1, m)"
    bad = "SELECT unit_id, cluster_id, by_small, by_freq, by_time FROM bad"
    o["abnormal_units"] = with_(CALLS, segmented(), FEATURES, abnormal()) + bad
    o["abnormal_units_cpu"] = with_(CALLS, segmented(switch="cpu"), FEATURES, abnormal()) + bad
    o["abnormal_freq_only"] = with_(CALLS, segmented(), FEATURES, abnormal(use=("freq",))) + bad
    o["abnormal_time_only"] = with_(CALLS, segmented(), FEATURES, abnormal(use=("time",))) + bad

    o["count_gap_any"] = _pairs_counts("len(regexp_extract_all(symbols, a.c || '[^' || b.c || ']*' || b.c))")
    o["count_gap_none_retry"] = _pairs_counts("len(regexp_extract_all(symbols, a.c || b.c))")
    o["count_gap_none_drop"] = _pairs_counts("len(list_filter(regexp_extract_all(symbols, a.c || b.c || '|' || a.c || '[^' || b.c || ']|[^' || a.c || ']'), lambda t: t = a.c || b.c))")
    n = lambda e: "CAST(len(regexp_extract_all(symbols, '" + e[0] + "".join(f"[^{c}]*{c}" for c in e[1:]) + "')) AS BIGINT)"
    o["count_fold"] = with_(*THREADS) + f"SELECT owner, {n('ac')} AS n_ac, {n('aa')} AS n_aa, {n('ebd')} AS n_ebd FROM strs"
    o["count_chunked"] = with_(*THREADS) + f"SELECT owner, {n('ebd')} AS n_ebd FROM strs"
    unit_strings = [CALLS, letters(), segmented(switch="cpu"), strings()]
    o["support_values"] = with_(*unit_strings) + "SELECT owner, length(symbols) AS n, CAST(greatest(least(length(symbols) * 0.01, 10), 2) AS DOUBLE) AS default_l, CAST(greatest(length(symbols) * CAST(0.01 AS DOUBLE), 0) AS DOUBLE) AS plain_l, CAST(10 AS DOUBLE) AS fixed_l FROM strs"
    for length in (1, 2, 3):
        o[f"mine_l{length}"] = with_(*THREADS, mined(length=length)) + EPISODES + "ep"
    o["mine_concat"] = o["mine_local"] = o["mine_bruteforce"] = o["mine_l3"]
    o["udtf_episodes"] = o["mine_l2"]
    o["mine_strict"] = with_(*THREADS, mined(test=">")) + EPISODES + "ep"
    o["mine_fixed"] = with_(*THREADS, mined(limit="10")) + EPISODES + "ep"
    o["mine_contiguous"] = with_(*THREADS, mined(pattern=lambda e, n: e)) + EPISODES + "ep"
    tokens = "CASE length(e) WHEN 1 THEN e WHEN 2 THEN e || '|' || e[1] || '[^' || e[2] || ']|[^' || e[1] || ']' ELSE e || '|' || e[1:2] || '[^' || e[3] || ']|' || e[1] || '[^' || e[2] || ']|[^' || e[1] || ']' END"
    o["mine_contiguous_drop"] = with_(
        *THREADS,
        "lim AS (SELECT owner, greatest(least(sum(length(symbols)) * 0.01, 10), 2) AS lim FROM strs GROUP BY owner)",
        "cand AS (SELECT c AS e FROM letters UNION ALL SELECT a.c || b.c FROM letters a, letters b UNION ALL SELECT a.c || b.c || d.c FROM letters a, letters b, letters d)",
        f"counted AS (SELECT owner, e AS episode, CAST(sum(len(list_filter(regexp_extract_all(symbols, {tokens}), lambda t: t = e))) AS BIGINT) AS cnt FROM strs, cand GROUP BY owner, e)",
    ) + "SELECT owner, episode, cnt FROM counted JOIN lim USING (owner) WHERE cnt >= lim"
    o["mine_maximal"] = with_(*THREADS, mined(length=3), closed("ep", "kept")) + EPISODES + "kept"
    o["mine_closed"] = with_(*THREADS, mined(length=3), closed("ep", "kept", "closed")) + EPISODES + "kept"
    o["aeu_mine_units"] = with_(*unit_strings, mined(), closed("ep", "kept")) + EPISODES + "kept"
    o["sql_functions"] = with_(*THREADS) + f"SELECT owner, CAST(greatest(least(length(symbols) * 0.01, 10), 2) AS DOUBLE) AS least, {n('ac')} AS n_ac FROM strs"
    o["udaf_episodes"] = with_(*THREADS) + f"SELECT split_part(owner, '/', 1) AS host, CAST(sum({n('ac')}) AS BIGINT) AS n_ac FROM strs GROUP BY 1"

    o["signatures_orders"] = with_(*ORDER_STRINGS, mined(length=3), closed("ep", "kept")) + EPISODES + "kept"
    o["signatures_parts"] = with_(*PART_STRINGS, mined(), closed("ep", "kept")) + EPISODES + "kept"
    o["w_profile_orders"] = with_(*ORDER_STRINGS, mined()) + EPISODES + "ep"
    o["w_profile_parts"] = with_(*PART_STRINGS, mined()) + EPISODES + "ep"
    halves = with_(*ORDER_STRINGS, HALF, mined(out="a"), mined("half", out="b"), "x AS (SELECT coalesce(a.owner, b.owner) AS owner, a.episode AS ea, b.episode AS eb FROM a FULL JOIN b ON a.owner = b.owner AND a.episode = b.episode)")
    count = "count(*) FILTER (WHERE ea IS NOT NULL AND eb IS NOT NULL) AS common, count(*) FILTER (WHERE eb IS NULL) AS only_a, count(*) FILTER (WHERE ea IS NULL) AS only_b, round(1 - count(*) FILTER (WHERE ea IS NOT NULL AND eb IS NOT NULL) / count(*), 6) AS changed FROM x"
    o["signature_change"] = halves + f"SELECT owner, {count} GROUP BY owner"
    o["w_stability"] = halves + f"SELECT {count}"
    o["episode_diff"] = halves + "SELECT owner, ea AS episode FROM x WHERE eb IS NULL"
    o["raw_similarity"] = with_(LINES, LINE_LETTERS, "s AS (SELECT DISTINCT owner, s FROM (SELECT function AS owner, string_agg(c, '' ORDER BY start_us, tie) AS s FROM lines JOIN ll USING (name) GROUP BY function, inv))", "f AS (SELECT owner, arg_max(s, (length(s), s)) AS s FROM s GROUP BY owner)") + "SELECT a.owner AS a, b.owner AS b, levenshtein(a.s, b.s) AS edits FROM f a JOIN f b ON a.owner < b.owner"
    o["raw_similarity_all"] = with_(LINES, LINE_LETTERS, "s AS (SELECT DISTINCT owner, s FROM (SELECT function AS owner, string_agg(c, '' ORDER BY start_us, tie) AS s FROM lines JOIN ll USING (name) GROUP BY function, inv))", "near AS (SELECT a.owner AS a, b.owner AS b, a.s, min(levenshtein(a.s, b.s)) AS edits FROM s a JOIN s b ON a.owner <> b.owner GROUP BY ALL)") + "SELECT a, b, count(*) AS sequences, CAST(sum(CAST(edits = 0 AS INT)) AS BIGINT) AS shared, round(avg(edits), 6) AS mean_edits, max(edits) AS max_edits FROM near GROUP BY a, b"

    plain, looped = with_(*diagnosis()), with_(*diagnosis(50))
    o["aeu_episodes"] = plain + EPISODES + "ue"
    o["candidates"] = plain + "SELECT unit, function, episode, CAST(cnt_unit AS BIGINT) AS cnt_unit, CAST(cnt_func AS BIGINT) AS cnt_func FROM cands"
    o["candidates_subsequence"] = plain[:-1] + """,
subs AS (SELECT owner, array_to_string(list_transform(list_filter(range(1, length(episode) + 1), lambda i: (m >> (i - 1)) % 2 = 1), lambda i: episode[i]), '') AS episode, cnt FROM (SELECT *, unnest(range(1, CAST(1 << length(episode) AS BIGINT))) AS m FROM ue)),
um AS (SELECT owner, episode, max(cnt) AS cnt FROM subs GROUP BY owner, episode)
SELECT um.owner AS unit, fe.owner AS function, episode, CAST(um.cnt AS BIGINT) AS cnt_unit, CAST(fe.cnt AS BIGINT) AS cnt_func FROM um JOIN fe USING (episode)"""
    o["identify"] = looped + "SELECT unit, function, total_unit, total_func, matched, round(score, 6) AS score FROM ident"
    o["identify_off"] = plain + "SELECT function, count(*) AS units, max(m) AS matched FROM (SELECT unit, function, count(*) AS m FROM cands GROUP BY ALL) GROUP BY function"
    o["rank"] = o["w_online_infer"] = looped + ranked()
    o["rank_asc"] = looped + ranked("score ASC, pct DESC, function")
    o["rank_no_tie"] = looped + ranked("score DESC, function")
    o["rank_per_unit"] = looped + ranked(per_unit=True)
    o["rank_union_share"] = looped + ranked(pct="pct_u")
    o["w_control_infer"] = plain + ranked()
    inter = "(SELECT l.name FROM letters l WHERE l.c = best[1])" + "".join(f" || coalesce('>' || (SELECT l.name FROM letters l WHERE l.c = best[{i}]), '')" for i in (2, 3, 4))
    o["explain_function"] = looped + f"SELECT unit, function, {inter} AS interaction, round(score, 6) AS score FROM ident"
    o["call_path"] = looped[:-1] + f""",
times AS (SELECT unit_id AS unit, list(start_us ORDER BY start_us, seq) AS ts FROM aeu GROUP BY unit_id),
pat AS (SELECT i.function, c.unit, CASE length(c.episode) {" ".join(f"WHEN {n} THEN {gap_pattern('c.episode', n)}" for n in (1, 2, 3, 4))} END AS p FROM ident i JOIN cands c ON i.unit = c.unit AND i.function = c.function),
parts AS (SELECT function, ts, symbols, regexp_split_to_array(symbols, p) AS s FROM pat JOIN strs ON strs.owner = pat.unit JOIN times USING (unit)),
act AS (SELECT function, min(ts[length(s[1]) + 1]) AS first_us, max(ts[length(symbols) - length(s[len(s)])]) AS last_us FROM parts WHERE len(s) > 1 GROUP BY function)
SELECT function, first_us, last_us, row_number() OVER (ORDER BY first_us, last_us, function) AS position FROM act"""
    o["drop_common"] = looped[:-1] + """,
spread AS (SELECT episode, count(DISTINCT owner) / (SELECT count(DISTINCT owner) FROM fe) AS share FROM fe GROUP BY episode),
own AS (SELECT owner, min(share) AS least FROM fe JOIN spread USING (episode) GROUP BY owner)
SELECT unit, function, round(score, 6) AS score FROM ident WHERE function NOT IN (SELECT owner FROM own WHERE least > 0.9)"""
    for n in (2, 3):
        o[f"rank_l{n}"] = with_(*diagnosis(50, length=n)) + ranked()
    o["rank_host"] = with_(*diagnosis(50, host="h2")) + ranked()
    o["rank_random"] = looped + "SELECT row_number() OVER (ORDER BY md5(function), function) AS rank, function FROM (SELECT DISTINCT function FROM ident)"
    o["drop_listed"] = looped + "SELECT unit, function, round(score, 6) AS score FROM ident WHERE function NOT IN ('w_0_0', 'w_3_2')"
    o["match_raw"] = looped[:-1] + """,
fu AS (SELECT DISTINCT owner AS function, sha256(symbols) AS h FROM cal_s)
SELECT function, count(DISTINCT strs.owner) AS units FROM strs JOIN fu ON sha256(symbols) = h GROUP BY function"""
    o["path_refined"] = o["call_path"].rsplit("SELECT function, first_us, last_us", 1)[0].rstrip() + f""",
path AS (SELECT function, row_number() OVER (ORDER BY first_us, last_us, function) AS position FROM act),
seen AS (SELECT tid, {CALENDAR} AS f, lead({CALENDAR}) OVER (PARTITION BY tid ORDER BY start_us, seq) AS g FROM calls, bounds WHERE start_us < (fin // {DAY} - 14) * {DAY}),
edges AS (SELECT f, g FROM seen WHERE f <> g UNION SELECT g, f FROM seen WHERE f <> g)
SELECT a.position, a.function, b.function AS after FROM path a JOIN path b ON b.position = a.position + 1 JOIN edges ON f = a.function AND g = b.function"""
    truth = f"""truth AS (SELECT DISTINCT {CALENDAR} AS function FROM online0 WHERE tid = 8),
listed AS ({{ranked}})
SELECT {{setting}} AS setting, (SELECT count(*) FROM truth) AS truth, count(*) AS hits, CAST(min(rank) AS BIGINT) AS best_rank, (SELECT count(*) FROM listed) AS identified FROM listed JOIN truth USING (function)"""
    variant = lambda name, **options: with_(*diagnosis(50, **options))[:-1] + ",\n" + truth.format(ranked=ranked(), setting=f"'{name}'")
    o["true_rank"] = variant("base")
    o["w_rank_sensitivity"] = " UNION ALL ".join(f"SELECT * FROM ({variant(name, **options)})" for name, options in RANK_SETTINGS.items())
    o["w_scope_reduction"] = looped + "SELECT count(DISTINCT function) AS identified, (SELECT count(DISTINCT function) FROM cal) AS profiled, 1000 AS total, round(100 * count(DISTINCT function) / (SELECT count(DISTINCT function) FROM cal), 6) AS of_profiled_pct, round(count(DISTINCT function) / 10, 6) AS of_total_pct FROM ident"
    o["pct_identified"] = looped + "SELECT count(DISTINCT function) AS identified, (SELECT count(DISTINCT owner) FROM fe) AS total, round(100 * count(DISTINCT function) / (SELECT count(DISTINCT owner) FROM fe), 6) AS pct FROM ident"
    o["scope"] = with_(CALLS) + "SELECT count(DISTINCT (start_us // 86400000000 + 3) % 7) + 6 AS profiled, round(100 * (count(DISTINCT (start_us // 86400000000 + 3) % 7) + 6) / 1000, 6) AS pct FROM calls"
    study = ", ".join(f"({b}, {w}, {s}, {h})" for b, w, s, h in ((40, 83, 10, 90), (32, 100, 38, 62), (47, 85, 28, 72), (22, 95, 18, 82), (17, 100, 41, 59), (10, 90, 30, 70), (60, 90, 38, 62)))
    o["w_bug_stats"] = f"SELECT CAST(sum(b) AS BIGINT) AS bugs, round(sum(b * w) / sum(b), 6) AS with_calls_pct, round(sum(b * s) / sum(b), 6) AS slowdown_pct, round(sum(b * h) / sum(b), 6) AS hang_pct FROM (VALUES {study}) t(b, w, s, h)"
    o["topk_hit"] = "SELECT count(*) AS bugs, CAST(sum(CAST(r <= 5 AS INT)) AS BIGINT) AS hits, max(r) AS worst, round(avg(CAST(r <= 5 AS INT)), 6) AS hit_rate FROM (VALUES (4), (3), (4), (2), (11), (3), (14), (9), (1), (3), (14), (4)) t(r)"
    o["run_stats"] = _case(2.0)
    o["w_case_fine"], o["w_case_coarse"] = _case(1.0), _case(3.0)
    recent = lambda days: with_(CALLS, "b AS (SELECT max(start_us) + 1 AS fin FROM calls)", f"w AS (SELECT calls.* FROM calls, b WHERE start_us >= fin - {days * DAY} AND start_us < fin)", segmented(calls="w"), FEATURES, abnormal()) + STATS
    o["w_case_scales"] = " UNION ALL ".join(f"SELECT {days} AS days, * FROM ({recent(days)})" for days in (3, 10, 30))
    one = "SELECT CAST({k} AS DOUBLE) AS k, (SELECT count(*) FROM feat) AS units, (SELECT count(DISTINCT pattern) FROM feat) AS clusters, count(*) AS n_abnormal FROM bad"
    o["sweep_k"] = " UNION ALL ".join(f"SELECT * FROM ({_case(k, k, 4, one.format(k=k))})" for k in (1.0, 1.5, 2.0, 2.5, 3.0))
    least = "SELECT {m} AS min_cluster, count(*) AS abnormal, CAST(sum(CAST(by_small AS INT)) AS BIGINT) AS small FROM bad"
    o["w_sensitivity"] = " UNION ALL ".join(f"SELECT * FROM ({_case(2.0, 2.0, m, least.format(m=m))})" for m in (2, 4, 8))
    o["sweep_p"] = _sweep_p()
    window = lambda days: with_(CALLS, "b AS (SELECT max(start_us) + 1 AS fin FROM calls)", f"w AS (SELECT calls.* FROM calls, b WHERE start_us >= fin - {days * DAY} AND start_us < fin)", segmented(calls="w")) + f"SELECT {days} AS days, count(*) AS calls, count(DISTINCT unit_id) AS units FROM seg"
    o["w_longer_window"] = " UNION ALL ".join(f"SELECT * FROM ({window(days)})" for days in (1, 3, 10))
    o["fault_loop"] = o["w_hang_loop"] = _fault(LOOP)
    o["fault_block"] = o["w_slow_block"] = _fault(_block("tid = 8"))
    o["w_wait"] = _fault(_block("tid = 8 AND name = 'error'"))
    o["fault_rare"] = _fault("hurt AS (SELECT * REPLACE (CASE WHEN tid = 8 AND seq % 50 = 0 THEN '~rare' ELSE name END AS name) FROM calls)")
    o["aeu_prf"] = with_(CALLS, LOOP, segmented(calls="hurt"), FEATURES, abnormal(), "truth AS (SELECT DISTINCT unit_id FROM seg WHERE tid = 8)") + "SELECT count(*) FILTER (WHERE unit_id IN (SELECT unit_id FROM truth)) AS hits, round(count(*) FILTER (WHERE unit_id IN (SELECT unit_id FROM truth)) / count(*), 6) AS precision, round(count(*) FILTER (WHERE unit_id IN (SELECT unit_id FROM truth)) / (SELECT count(*) FROM truth), 6) AS recall FROM bad"
    o["w_trace_profile"] = with_(CALLS) + f"SELECT coalesce(host, 'all') AS host, count(DISTINCT tid) AS threads, count(*) AS calls, count(DISTINCT name) AS types, CAST(sum(CAST(name = 'error' AS INT)) AS BIGINT) AS errors, CAST(sum({LOG_BYTES}) AS BIGINT) AS log_bytes FROM calls GROUP BY ROLLUP (host)"
    o["log_fit"] = with_(CALLS, f"d AS (SELECT start_us // {DAY} AS day, CAST(count(*) AS DOUBLE) AS x, CAST(sum({LOG_BYTES}) AS DOUBLE) AS y FROM calls GROUP BY 1)") + "SELECT round(regr_slope(y, x), 5) AS slope, round(regr_intercept(y, x), 3) AS intercept, round(regr_r2(y, x), 6) AS r2, round(regr_slope(y, x) * 900 + regr_intercept(y, x), 3) AS predicted FROM d"
    o["w_overhead"] = with_(CALLS) + f"SELECT rate, count(*) AS calls, CAST(sum({LOG_BYTES}) AS BIGINT) AS bytes FROM calls, (SELECT unnest([50, 75, 100, 125]) AS rate) WHERE seq % 125 < rate GROUP BY rate"

    o["w_overhead_fit"] = f"WITH r AS ({o['w_overhead']}) SELECT round(regr_slope(bytes, calls), 5) AS slope, round(regr_intercept(bytes, calls), 3) AS intercept, round(regr_r2(bytes, calls), 6) AS r2, round(regr_slope(bytes, calls) * 1000000 + regr_intercept(bytes, calls), 3) AS predicted FROM r"

    # Lines of an order: at most seven, so levels end there.
    o["mine_unbounded"] = with_(*ORDER_STRINGS, mined(length=8, limit="greatest(sum(length(symbols)) * CAST(0.01 AS DOUBLE), 2)")) + EPISODES + "ep"
    w3 = 3 * HOUR
    o["hourly_windows"] = with_(CALLS) + f"SELECT s AS start_us, host, count(*) AS calls, CAST(sum(dur_us) AS BIGINT) AS dur_us FROM (SELECT *, unnest([start_us // {w3} * {w3}, start_us // {w3} * {w3} - {w3}]) AS s FROM calls) GROUP BY s, host"
    o["session_units"] = with_(CALLS, f"g AS (SELECT *, coalesce(start_us - lag(start_us) OVER (PARTITION BY host, pid, tid ORDER BY start_us, seq) >= {12 * HOUR}, TRUE) AS new FROM calls)", "s AS (SELECT *, sum(CAST(new AS INT)) OVER (PARTITION BY host, pid, tid ORDER BY start_us, seq ROWS UNBOUNDED PRECEDING) AS no FROM g)") + f"SELECT tid, min(start_us) AS first_us, max(start_us) + {12 * HOUR} AS until_us, count(*) AS n FROM s GROUP BY host, pid, tid, no"
    o["rollup_calls"] = with_(CALLS) + "SELECT host, pid, tid, CAST(grouping_id(host, pid, tid) AS BIGINT) AS level, count(*) AS calls, CAST(sum(dur_us) AS BIGINT) AS dur_us FROM calls GROUP BY ROLLUP (host, pid, tid)"
    o["cube_types"] = with_(CALLS) + "SELECT host, name, count(*) AS calls, max(dur_us) AS longest_us FROM calls GROUP BY CUBE (host, name)"
    o["pivot_types"] = with_(CALLS) + "SELECT host, " + ", ".join(f"count(*) FILTER (WHERE name = '{x}') AS {x}" for x in ("click", "error", "purchase", "signup", "view")) + " FROM calls GROUP BY host"
    o["moving_rate"] = with_(CALLS) + "SELECT seq, host, count(*) OVER (PARTITION BY host ORDER BY start_us RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS rate FROM calls"
    o["topk_per_unit"] = with_(CALLS) + "SELECT tid, name, c, r FROM (SELECT tid, name, count(*) AS c, row_number() OVER (PARTITION BY tid ORDER BY count(*) DESC, name) AS r FROM calls GROUP BY tid, name) WHERE r <= 2"
    o["embed_outliers"] = o["w_embed_outliers"] = """WITH e AS (SELECT vec_id AS id, CAST(label AS VARCHAR) AS cluster, CAST(embedding AS DOUBLE[]) AS v FROM embeddings),
nn AS (SELECT a.id, a.cluster, min(list_distance(a.v, b.v)) AS nn FROM e a LEFT JOIN e b ON a.cluster = b.cluster AND a.id <> b.id GROUP BY ALL),
st AS (SELECT cluster, avg(nn) AS m, stddev_pop(nn) AS s, count(*) AS size FROM nn GROUP BY cluster)
SELECT id, nn.cluster AS cluster, round(nn, 6) AS nn, coalesce(size >= 4 AND nn > m + 2 * s + 1e-9 * greatest(1, m), FALSE) AS is_outlier FROM nn JOIN st ON nn.cluster = st.cluster"""
    o["pages_episodes"] = o["w_pages_episodes"] = _table_episodes("t AS (SELECT page_id AS tid, unnest(regexp_extract_all(html, '<([a-z][a-z0-9]*)', 1)) AS name, unnest(range(len(regexp_extract_all(html, '<([a-z][a-z0-9]*)', 1)))) AS start_us FROM pages)", 2)
    o["conv_episodes"] = o["w_conv_episodes"] = _table_episodes("t AS (SELECT conv_id AS tid, role AS name, turn AS start_us FROM conversations)", 3)
    o["text_lines"] = with_(CALLS) + "SELECT kind, count(*) AS records, count(DISTINCT tid) AS threads, CAST(sum(t % 1000) AS BIGINT) AS check, CAST(0 AS BIGINT) AS corrupt FROM (SELECT tid, 'enter' AS kind, start_us AS t FROM calls UNION ALL SELECT tid, 'exit', end_us FROM calls) GROUP BY kind"
    o["w_stream_trigger"] = with_(CALLS) + f"SELECT start_us // {HOUR} * {HOUR} AS start_us, host, count(*) AS calls, round(avg(dur_us), 2) AS mean_us FROM calls GROUP BY 1, 2"
    return o
