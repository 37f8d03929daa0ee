"""Streams: windowed (built-in state), deferred into the fragment store, and deferred in the state store itself.

Event times without a zone are read as UTC, since a watermark needs a zone.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor

from ..operators.fragment import Fragment, FragmentCodec
from ..operators.kernel import Shape, concat, fold, from_batch, sort_by_hash, to_batch
from ..operators.spec import StateSpec
from ..operators.store import LazyAggregation


def read_stream(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def set_age(spark: SparkSession, path: str, k: int) -> None:
    """Give files that have no place yet the k-th second of an early day: a file source takes the oldest first, and
    stores keep times by the second."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = p.getFileSystem(spark._jsc.hadoopConfiguration())
    for s in fs.listStatus(p):
        if s.getModificationTime() > 2_000_000_000 and s.isFile():
            fs.setTimes(s.getPath(), 1_000_000_000 + 1000 * k, -1)


def zoned(df: DataFrame, col: str = "ts") -> DataFrame:
    return df.withColumn(col, F.col(col).cast("timestamp"))


def windowed_counts(df: DataFrame, key: str, size: str, slide: str | None = None, late: str = "1 day") -> DataFrame:
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return zoned(df).withWatermark("ts", late).groupBy(w.alias("w"), key).agg(F.count(F.lit(1)).alias("n"))


def session_counts(df: DataFrame, key: str, gap: str, late: str = "1 day") -> DataFrame:
    return zoned(df).withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), key).agg(F.count(F.lit(1)).alias("n"))


def without_repeats(df: DataFrame, ids: list[str], late: str = "1 day") -> DataFrame:
    return zoned(df).withWatermark("ts", late).dropDuplicatesWithinWatermark(ids)


def interval_join(left: DataFrame, right: DataFrame, key: str, within: str, late: str = "1 day") -> DataFrame:
    """Pairs of one key in which the right event comes at most ``within`` after the left; both sides keep rows only as long as needed.
    right's columns carry r_ names."""
    a = zoned(left).withWatermark("ts", late)
    b = zoned(right).select(*[F.col(c).alias(f"r_{c}") for c in right.columns]).withWatermark("r_ts", late)
    return a.join(b, (F.col(key) == F.col(f"r_{key}")) & (F.col("r_ts") >= F.col("ts")) & (F.col("r_ts") <= F.col("ts") + F.expr(f"INTERVAL {within}")))


def run_all(stream: DataFrame, checkpoint: str, each: Callable[[DataFrame, int], None] | None = None, table: str | None = None, mode: str = "append", path: str | None = None) -> None:
    """Everything available, then stop.  The result goes to a callback, to files under path, or to a table in the driver's memory."""
    w = stream.writeStream.option("checkpointLocation", checkpoint).trigger(availableNow=True).outputMode(mode)
    q = (w.foreachBatch(each) if each else w.format("parquet").option("path", path) if path else w.format("memory").queryName(table)).start()
    q.awaitTermination()


def stream_lazy_aggregate(stream: DataFrame, spec: StateSpec, path: str, checkpoint: str, *, finalize_every: int | None = None, on_result: Callable[[DataFrame, int], None] | None = None, top_k: tuple[str, int] | None = None) -> LazyAggregation:
    """Each micro-batch is folded and appended under its batch id, so a batch that is run again changes nothing; every
    n-th batch, and the end, the store is finalized and given to on_result (its top k by a column if asked)."""
    spark = stream.sparkSession
    store, last = LazyAggregation(spark, path, spec), {"id": -1}

    def give(batch: int) -> None:
        out = store.finalize()
        if top_k:
            out = out.orderBy(F.desc(top_k[0]), *spec.key).limit(top_k[1])
        if on_result:
            on_result(out, batch)

    def each(df: DataFrame, batch: int) -> None:
        store.insert(df, batch)
        store.compact()
        last["id"] = batch
        if finalize_every and (batch + 1) % finalize_every == 0:
            give(batch)

    run_all(stream, checkpoint, each)
    if last["id"] >= 0 and not (finalize_every and (last["id"] + 1) % finalize_every == 0):
        give(last["id"])
    return store


class TreeProcessor(StatefulProcessor):
    """Per hash slice, packed fragments by tick: a batch adds one a tick without reading state.  A timer finalizes at each tick: fragments up to the tick
    are merged into one, whose states are emitted; later ones are neither read nor written.  Fragments carry the tick they belong to, since a timer fires after its batch was added."""

    def __init__(self, shape: Shape, tick_ms: int, buffer_rows: int = 1 << 19):
        self.shape, self.tick, self.most = shape, tick_ms, buffer_rows

    def init(self, handle) -> None:
        self.handle = handle
        self.fragments = handle.getMapState("fragments", "tick bigint, part bigint", "n bigint, size_raw bigint, hash binary, size binary, payload binary")

    def _put(self, s, tick: int, part: int) -> None:
        f = Fragment(s, self.shape, FragmentCodec())
        self.fragments.updateValue((tick, part), (f.n, f.raw["payload"], f.columns["hash"], f.columns["size"], f.columns["payload"]))

    def _get(self, row):
        f = Fragment.__new__(Fragment)
        f.codec, f.shape, f.n, f.path = FragmentCodec(), self.shape, row[0], None
        f.raw, f.columns = {"payload": row[1]}, {"hash": bytes(row[2]), "size": bytes(row[3]), "payload": bytes(row[4])}
        return f.states()

    def handleInputRows(self, key, rows, timerValues):
        import pyarrow as pa

        parts, held = {}, 0

        def put():
            for tick, some in parts.items():
                self._put(fold(sort_by_hash(concat(some)), self.shape), tick, uuid.uuid4().int >> 66)  # no two batches share a part
                self.handle.registerTimer(tick * self.tick)
            parts.clear()

        for frame in rows:
            for tick, part in frame.groupby(frame["event_ms"] // self.tick + 1):
                b = pa.RecordBatch.from_pandas(part[["hash", "key", *(n for n, _ in self.shape.columns)]], preserve_index=False)
                s = fold(sort_by_hash(from_batch(b, self.shape)), self.shape)
                parts.setdefault(int(tick), []).append(s)
                held += len(s)
            if held >= self.most:
                put()
                held = 0
        put()
        yield self._none()

    def _none(self) -> pd.DataFrame:
        kinds = {"tick": "int64", "key": "object", **dict.fromkeys((n for n, _ in self.shape.columns), "int64")}
        return pd.DataFrame({k: pd.Series([], dtype=t) for k, t in kinds.items()})

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo):
        tick = expiredTimerInfo.getExpiryTimeInMs() // self.tick
        due = sorted(tuple(k) for k in self.fragments.keys() if k[0] <= tick)
        if not due:
            yield self._none()
            return
        s = fold(sort_by_hash(concat([self._get(self.fragments.getValue(k)) for k in due])), self.shape)
        for k in due:
            self.fragments.removeKey(k)
        self._put(s, 0, 0)
        out = to_batch(s, self.shape, with_hash=False).to_pandas()
        out.insert(0, "tick", tick)
        yield out

    def close(self) -> None:
        pass


def stream_tree(stream: DataFrame, spec: StateSpec, tick_ms: int, trees: int = 4, late: str = "0 seconds") -> DataFrame:
    """(tick, key, fields): cumulative states at the end of every tick, kept as compressed fragments in the state store."""
    shape = Shape.of(spec)
    timed = zoned(stream).withWatermark("ts", late)
    ms = F.unix_millis("ts")
    key = spec.key_text(stream)
    cols = [F.coalesce(f.init.cast("bigint"), F.lit(0)).alias(f.name) for f in spec.fields]
    states = timed.select("ts", ms.alias("event_ms"), key.alias("key"), *cols).withColumn("hash", F.hash("key").cast("bigint").bitwiseAND(F.lit(4294967295)))
    states = states.withColumn("tree_id", F.shiftright(F.col("hash") * trees, 32))
    return states.groupBy("tree_id").transformWithStateInPandas(
        statefulProcessor=TreeProcessor(shape, tick_ms), outputStructType="tick bigint, key string, " + spec.ddl(), outputMode="Append", timeMode="EventTime",
    )
