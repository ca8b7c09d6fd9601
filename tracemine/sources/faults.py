"""Known faults put into a trace, and whole traces simulated with a known culprit."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def inject(calls: DataFrame, kind: str, tid: int, factor: int = 50, name: str | None = None) -> DataFrame:
    """``calls`` with a fault in thread ``tid``.

    ``loop`` repeats each of its calls ``factor`` times, a microsecond apart; ``block``
    makes its calls (of ``name``, if given) ``factor`` times as long; ``rare`` renames
    those whose number in the log ``factor`` divides to a type that nothing else has.
    """
    mine = F.col("tid") == tid
    if kind == "block":
        hit = mine & (F.col("name") == name) if name else mine
        dur = F.when(hit, F.col("dur_us") * factor).otherwise(F.col("dur_us"))
        return calls.withColumn("dur_us", dur).withColumn("end_us", F.col("start_us") + F.col("dur_us"))
    if kind == "rare":
        return calls.withColumn("name", F.when(mine & (F.col("seq") % factor == 0), F.lit("~rare")).otherwise(F.col("name")))
    copies = F.explode(F.sequence(F.lit(0), F.when(mine, factor - 1).otherwise(0)))
    out = calls.withColumn("__i", copies)
    shift = F.col("__i").cast("long")
    return out.withColumn("start_us", F.col("start_us") + shift).withColumn("end_us", F.greatest(F.col("start_us"), F.col("end_us"))).withColumn("seq", F.col("seq") * factor + shift).drop("__i")


#: Programs of simulated functions: call types in the order of a body.
PROGRAMS = {
    "accept_request": "poll accept read",
    "parse_header": "read read futex",
    "read_file": "open stat read close",
    "send_reply": "write write futex",
    "write_log": "open write fsync close",
    "take_lock": "futex futex sched",
    "read_replica": "connect read write close",
    "scan_index": "seek read seek read",
    "flush_page": "seek write fsync",
    "wait_peer": "poll poll recv",
    "spawn_worker": "clone mmap futex",
    "collect_dead": "wait munmap",
}


def simulate(spark: SparkSession, threads: int = 200, steps: int = 60, faulty: str | None = None, kind: str = "hang", factor: int = 40, seed: int = 7) -> DataFrame:
    """Annotated calls of threads that run functions one after another.

    Each step of a thread runs one function, chosen by a hash, once in full; functions
    follow each other closely and after every few steps the thread rests. With ``faulty``,
    one thread in forty repeats that function ``factor`` times in its last steps (``hang``), or half
    as often with calls ``factor`` times as long (``slowdown``).
    """
    names = sorted(PROGRAMS)
    table = F.array(*[F.struct(F.lit(n).alias("function"), F.array(*[F.lit(x) for x in PROGRAMS[n].split()]).alias("body")) for n in names])
    noise = lambda *c: F.pmod(F.xxhash64(F.lit(seed), *c), F.lit(1_000_000))
    rows = spark.range(threads * steps).select(F.floor(F.col("id") / steps).alias("tid"), (F.col("id") % steps).alias("step"))
    # A thread has a habit of four functions, as a pool worker has.
    pick = F.pmod(F.col("tid") + noise("tid", "step") % 4, F.lit(len(names))).cast("int")
    rows = rows.withColumn("f", F.get(table, pick)).select("tid", "step", "f.function", "f.body")
    broken = F.lit(False) if faulty is None else (F.pmod(F.xxhash64(F.lit(seed + 1), "tid"), F.lit(40)) == 0) & (F.col("step") >= steps - 6)
    body = F.get(table, F.lit(names.index(faulty) if faulty else 0))["body"]
    if faulty is not None:
        rows = rows.withColumn("function", F.when(broken, F.lit(faulty)).otherwise(F.col("function"))).withColumn("body", F.when(broken, body).otherwise(F.col("body")))
    times = F.when(broken, factor if kind == "hang" else max(1, factor // 2)).otherwise(1)
    rows = rows.withColumn("broken", broken).withColumn("lap", F.explode(F.sequence(F.lit(1), times)))
    rows = rows.select("tid", "step", "function", "broken", "lap", F.posexplode("body").alias("pos", "name"))
    # Ten steps run back to back; then the thread rests for a second.
    base = F.col("step") * 20_000 + F.floor(F.col("step") / 10) * 1_000_000
    dur = 50 + noise("tid", "step", "lap", "pos") % 30
    dur = F.when(F.col("broken") & F.lit(kind == "slowdown"), dur * factor).otherwise(dur)
    start = base + F.col("lap") * 400 + F.col("pos") * 90
    calls = rows.select(
        F.lit("h0").alias("host"), (F.col("tid") % 8).alias("pid"), "tid", (F.col("tid") % 4).cast("int").alias("cpu"), "name",
        start.cast("long").alias("start_us"), (start + dur).cast("long").alias("end_us"), dur.cast("long").alias("dur_us"),
        (F.col("step") * 100_000 + F.col("lap") * 100 + F.col("pos")).cast("long").alias("seq"), "function", "broken", F.concat_ws("/", "tid", "step").alias("invocation_id"),
    )
    return calls.withColumn("tie", F.col("seq"))
