"""Plans that should hold at any size."""

from tracemine import queries as q

SF = "/root/testdata/sf0.001"


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_scan_reads_only_what_it_needs(spark):
    text = plan(q.QUERIES["thread_only"](spark, SF))
    scan = next(x for x in text.splitlines() if "FileScan" in x)
    assert "value" not in scan and "props" not in scan and "Python" not in text


def test_threshold_is_broadcast_not_collected(spark):
    text = plan(q.QUERIES["segment_global"](spark, SF))
    assert "BroadcastNestedLoopJoin" in text and "Cartesian" not in text


def test_main_path_is_native(spark):
    for name in ("pair_calls", "annotate", "segment_switch_both", "count_gap_any", "pattern_clusters", "nn_freq", "support_values"):
        text = plan(q.QUERIES[name](spark, SF))
        assert "Python" not in text and "Pandas" not in text and "CartesianProduct" not in text, name


def test_recent_filter_is_pushed(spark, tmp_path):
    from tracemine.sources import io as tio
    from tracemine.sources.adapters import calls_from_events

    calls = calls_from_events(spark.read.parquet(f"{SF}/events.parquet"))
    tio.write_archive(calls, str(tmp_path / "a"))
    text = plan(tio.read_archive(spark, str(tmp_path / "a"), 1_704_067_200_000_000, 1_704_153_600_000_000))
    assert "PartitionFilters: [isnotnull(day" in text and "GreaterThanOrEqual(start_us" in text
