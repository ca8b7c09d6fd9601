"""Schemas of the engine's tables.

Times are long microseconds, which keeps gaps and durations exact. ``seq`` is the order in
the log and breaks ties of time.
"""

CALLS = "host string, pid long, tid long, cpu int, name string, start_us long, end_us long, dur_us long, seq long"
RAW_LOG = "host string, pid long, tid long, cpu int, kind string, name string, ts_us long, line long"
STACK_LOG = "host string, pid long, tid long, action string, function string, ts_us long, line long"
EPISODES = "owner string, episode string, len int, cnt long"

THREAD = ("host", "pid", "tid")
