"""Top keys at regular moments, finalize intervals, and the stream forms of both."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.lazy import lazy_aggregate
from ..operators.spec import Field, StateSpec, count_state
from ..sources.tables import table
from ..streaming import lazy_stream as ls
from .words import scratch

TOP, INTERVALS = 10, {"6 hours": 21600, "1 day": 86400, "5 days": 432000}


def _events(spark, sf_dir):
    return table(spark, sf_dir, "events")


def _first_day(df: DataFrame) -> int:
    """Days from the epoch to the day of the earliest record."""
    return df.agg(F.min(F.unix_date(F.to_date("ts")))).first()[0] or 0


def _tick(seconds: int, day: int):
    """The number of the finalize moment that first sees a record."""
    return (F.floor((F.unix_seconds(F.col("ts").cast("timestamp")) - F.lit(day * 86400)) / seconds) + 1).cast("bigint")


def cumulative(df: DataFrame, seconds: int) -> DataFrame:
    """tick, user_id, n: counts as of each moment, for every user seen by then.  Per-tick counts are merged first,
    so the window runs over (user, tick) and not over records."""
    per = lazy_aggregate(df.select(_tick(seconds, _first_day(df)).alias("tick"), "user_id"), count_state("tick", "user_id"))
    last = per.agg(F.max("tick").alias("last"))
    ticks = F.explode(F.sequence(F.col("first"), F.col("last"))).alias("tick")
    users = per.groupBy("user_id").agg(F.min("tick").alias("first")).join(F.broadcast(last)).select("user_id", ticks)
    w = Window.partitionBy("user_id").orderBy("tick")
    return users.join(per, ["user_id", "tick"], "left").select("tick", "user_id", F.sum(F.coalesce("n", F.lit(0))).over(w).alias("n"))


def topk_ticks(spark, sf_dir):
    c = cumulative(_events(spark, sf_dir), 86400)
    w = Window.partitionBy("tick").orderBy(F.desc("n"), "user_id")
    return c.withColumn("rnk", F.row_number().over(w).cast("bigint")).where(F.col("rnk") <= TOP).select("tick", "rnk", "user_id", "n")


def finalize_interval_sweep(spark, sf_dir):
    """Whatever the interval, the last finalize gives the same counts; the tree finalizes every so many records."""
    out = None
    for k, name in enumerate((*INTERVALS, "end")):
        got = lazy_aggregate(_events(spark, sf_dir), count_state("user_id"), engine="tree", buffer_bytes=16 << 10, fanout=4, finalize_every=[500, 2000, 5000, None][k])
        got = got.select(F.lit(name).alias("interval"), "user_id", "n")
        out = got if out is None else out.union(got)
    return out


def _files(spark: SparkSession, sf_dir: str, n: int = 6) -> tuple[str, object]:
    """The events as a stream of files, one written after the other in the order of their ids: a file source reads by age."""
    path = scratch(spark)
    ev = _events(spark, sf_dir)
    top = (ev.agg(F.max("event_id")).first()[0] or 0) + 1
    for k in range(n):
        ev.where((F.col("event_id") >= top * k // n) & (F.col("event_id") < top * (k + 1) // n)).coalesce(1).write.mode("append").parquet(path)
        ls.set_age(spark, path, k)
    return path, ev.schema


def _files_by_time(spark: SparkSession, sf_dir: str, n: int) -> tuple[str, object]:
    """The events as a stream of files in the order of time, whatever their ids, and a closing record: no event is late, and each file's are all later than those before."""
    path, ev = scratch(spark), _events(spark, sf_dir)
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    edge = ev.agg(F.percentile_approx(at, [k / n for k in range(1, n)])).first()[0] or [0] * (n - 1)
    for k in range(n):
        part = ev.where((at >= edge[k - 1] if k else at.isNotNull()) & (at < edge[k] if k < n - 1 else at.isNotNull()))
        part.coalesce(1).write.mode("append").parquet(path)
        ls.set_age(spark, path, k)
    late = ev.agg(F.max("ts").alias("ts")).select(*[(F.col("ts") + F.expr("INTERVAL 40 DAYS") if f.name == "ts" else F.lit(None)).cast(f.dataType).alias(f.name) for f in ev.schema.fields])
    late.coalesce(1).write.mode("append").parquet(path)
    ls.set_age(spark, path, n)
    return path, ev.schema


def stream_lazy_counts(spark, sf_dir):
    """Deferred through the store: batches appended, finalized at the end."""
    path, schema = _files(spark, sf_dir)
    store = ls.stream_lazy_aggregate(ls.read_stream(spark, path, schema), count_state("user_id"), scratch(spark), scratch(spark))
    return store.finalize(_events(spark, sf_dir))


def stream_lazy_topk(spark, sf_dir):
    """Trees in the state store, a timer a day, the best of each tick, up to the tick of the last event."""
    path, schema = _files_by_time(spark, sf_dir, 8)
    state = "spark.sql.streaming.stateStore."
    want = {f"{state}providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider", f"{state}rocksdb.boundedMemoryUsage": "true"}
    old, out = {k: spark.conf.get(k, None) for k in want}, scratch(spark)
    trees = max(4, int(spark.conf.get("spark.sql.shuffle.partitions")))
    stream = ls.stream_tree(ls.read_stream(spark, path, schema), count_state("user_id"), 86_400_000, trees)
    try:
        for k, v in want.items():
            spark.conf.set(k, v)
        ls.run_all(stream, scratch(spark), path=out)
    finally:
        for k, v in old.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    ev = _events(spark, sf_dir)
    day0 = _first_day(ev)
    last = ev.agg(F.max(_tick(86400, day0)).alias("last"))
    c = spark.read.schema(stream.schema).parquet(out).select((F.col("tick") - day0).cast("bigint").alias("tick"), F.get_json_object("key", "$.user_id").cast("bigint").alias("user_id"), F.col("n").cast("bigint").alias("n"))
    # a slice speaks at the ticks of its own records; between them its states stay as they were
    span = c.where("user_id is not null").groupBy("user_id").agg(F.min("tick").alias("first")).join(F.broadcast(last))
    every = span.select("user_id", F.explode(F.sequence(F.col("first"), F.col("last"))).alias("tick"))
    so_far = Window.partitionBy("user_id").orderBy("tick")
    full = every.join(c, ["user_id", "tick"], "left").withColumn("n", F.last("n", ignorenulls=True).over(so_far))
    w = Window.partitionBy("tick").orderBy(F.desc("n"), "user_id")
    return full.withColumn("rnk", F.row_number().over(w).cast("bigint")).where(F.col("rnk") <= TOP).select("tick", "rnk", "user_id", "n")


def _run_files(spark, sf_dir, make):
    """Rows that are final when given: each batch adds files to a shared folder, none passes the driver."""
    path, schema = _files(spark, sf_dir)
    out, stream = scratch(spark), make(ls.read_stream(spark, path, schema))
    ls.run_all(stream, scratch(spark), path=out)
    return spark.read.schema(stream.schema).parquet(out)


def _run_memory(spark, sf_dir, make, mode):
    path, schema = _files(spark, sf_dir)
    name = "mem_" + tempfile.mktemp(prefix="", dir="").replace("/", "")
    ls.run_all(make(ls.read_stream(spark, path, schema)), scratch(spark), table=name, mode=mode)
    return spark.table(name)


def _naive(c):
    return F.col(c).cast("timestamp_ntz")


def stream_tumbling(spark, sf_dir):
    out = _run_memory(spark, sf_dir, lambda s: ls.windowed_counts(s, "event_type", "1 day"), "complete")
    return out.select(_naive("w.start").alias("day"), "event_type", "n")


def stream_sliding(spark, sf_dir):
    out = _run_memory(spark, sf_dir, lambda s: ls.windowed_counts(s, "event_type", "2 days", "1 day"), "complete")
    return out.select(_naive("w.start").alias("day"), "event_type", "n")


def stream_session(spark, sf_dir):
    out = _run_memory(spark, sf_dir, lambda s: ls.session_counts(s, "user_id", "12 hours"), "complete")
    return out.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("n").alias("n"))


def stream_dedup(spark, sf_dir):
    """The stream read twice over; repeats within the watermark are dropped."""
    return _run_files(spark, sf_dir, lambda s: ls.without_repeats(s.union(s), ["event_id"], "60 days").select("event_id", "user_id"))


def stream_static(spark, sf_dir):
    """Stream joined with a static table of user totals' bounds (customers), counted by segment."""
    cust = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("segment"))
    return _run_memory(spark, sf_dir, lambda s: s.join(cust, "user_id").groupBy("segment").agg(F.count(F.lit(1)).alias("n")), "complete")


def stream_interval_join(spark, sf_dir):
    """Purchases at most an hour after a view of the same user, from two streams."""
    kinds = lambda s, k: s.where(F.col("event_type") == k).select("event_id", "user_id", "ts")
    out = _run_memory(spark, sf_dir, lambda s: ls.interval_join(kinds(s, "view"), kinds(s, "purchase"), "user_id", "1 HOUR").select("event_id", "r_event_id"), "append")
    return out.select("event_id", F.col("r_event_id").alias("bought"))


def state_users(spark, sf_dir):
    """Three members in one state: count, latest second, value in cents."""
    spec = StateSpec(["user_id"], [Field("n", "sum", F.lit(1)), Field("last_s", "max", F.unix_seconds(F.col("ts").cast("timestamp"))), Field("cents", "sum", F.round(F.col("value") * 100))])
    return lazy_aggregate(_events(spark, sf_dir), spec, engine="tree", buffer_bytes=64 << 10)


def state_list(spark, sf_dir):
    got = lazy_aggregate(_events(spark, sf_dir), StateSpec(["user_id"], [Field("ids", "list", F.col("event_id"))]), engine="tree", buffer_bytes=64 << 10)
    return got.select("user_id", F.size("ids").cast("bigint").alias("n"), F.array_join(F.transform("ids", lambda x: x.cast("string")), ",").alias("ids"))


QUERIES = {f.__name__: f for f in (topk_ticks, finalize_interval_sweep, stream_lazy_counts, stream_lazy_topk, stream_tumbling, stream_sliding, stream_session, stream_dedup, stream_static, stream_interval_join, state_users, state_list)}
_T = "(SELECT *, (floor((epoch(ts) - epoch((SELECT date_trunc('day', min(ts)) FROM events))) / 86400) + 1)::BIGINT AS tick FROM events)"
_TOPK = f"""
WITH e AS {_T}, t AS (SELECT DISTINCT tick FROM (SELECT unnest(range(1, (SELECT max(tick) FROM e) + 1)) AS tick)),
c AS (SELECT t.tick, user_id, count(*) AS n FROM t JOIN e ON e.tick <= t.tick GROUP BY ALL)
SELECT * FROM (SELECT tick, row_number() OVER (PARTITION BY tick ORDER BY n DESC, user_id) AS rnk, user_id, n FROM c) WHERE rnk <= {TOP}
"""
_USERS = "SELECT user_id, count(*) AS n FROM events GROUP BY user_id"
ORACLES = {
    "topk_ticks": _TOPK,
    "stream_lazy_topk": _TOPK,
    "finalize_interval_sweep": f"SELECT interval, user_id, n FROM ({_USERS}), (SELECT unnest(['6 hours', '1 day', '5 days', 'end']) AS interval)",
    "stream_lazy_counts": _USERS,
    "stream_tumbling": "SELECT date_trunc('day', ts)::TIMESTAMP AS day, event_type, count(*) AS n FROM events GROUP BY ALL",
    "stream_sliding": "SELECT (date_trunc('day', ts) - k * INTERVAL 1 DAY)::TIMESTAMP AS day, event_type, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY ALL",
    "stream_session": "SELECT user_id, sum(new)::BIGINT AS sessions, count(*) AS n FROM (SELECT user_id, CASE WHEN lag(ts) OVER w IS NULL OR ts >= lag(ts) OVER w + INTERVAL 12 HOUR THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)) GROUP BY user_id",
    "stream_dedup": "SELECT event_id, user_id FROM events",
    "stream_static": "SELECT c_mktsegment AS segment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1",
    "stream_interval_join": "SELECT a.event_id, b.event_id AS bought FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'view' AND b.event_type = 'purchase'",
    "state_users": "SELECT user_id, count(*) AS n, max(floor(epoch(ts)))::BIGINT AS last_s, sum(round(value * 100))::BIGINT AS cents FROM events GROUP BY user_id",
    "state_list": "SELECT user_id, count(*) AS n, array_to_string(list_sort(list(event_id)), ',') AS ids FROM events GROUP BY user_id",
}
