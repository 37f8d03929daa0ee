"""The tree's inner steps as queries: root folds, duplication by level, hash ranges, deltas, runs, varints, collisions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.hashing import k32, varint_size
from ..operators.lazy import lazy_aggregate
from ..operators.spec import count_state
from ..plans.live import CLASS, HEADER, POINTER
from ..plans.tuning import duplication_ladder
from ..sources.tables import table
from .words import COUNT, tokens

RUN = 1000


def _counted(spark, sf_dir):
    return lazy_aggregate(tokens(table(spark, sf_dir, "documents")), count_state("word"), hash_fn="md5")


def root_fold_runs(spark, sf_dir):
    """States left when each thousand events are folded by user."""
    ev = table(spark, sf_dir, "events").select(F.floor(F.col("event_id") / RUN).alias("run"), "user_id")
    return ev.groupBy("run", "user_id").agg(F.count(F.lit(1)).alias("n")).groupBy("run").agg(F.count(F.lit(1)).alias("states"), F.sum("n").alias("records"))


def level_duplication(spark, sf_dir):
    return duplication_ladder(table(spark, sf_dir, "events"), "user_id", "event_id", [100, 1000], [4, 16], 2)


def md5_ranges(spark, sf_dir):
    """Keys and records of 64 children of equal hash ranges: fixed slices balance without a sample."""
    return _counted(spark, sf_dir).groupBy(F.shiftright(k32(F.col("word")), 26).alias("child")).agg(F.count(F.lit(1)).alias("keys"), F.sum("n").alias("records"))


def leaf_ranges(spark, sf_dir):
    """Ranges of 256 leaves: least and greatest hash, keys; ranges are disjoint."""
    h = k32(F.col("word"))
    return _counted(spark, sf_dir).groupBy(F.shiftright(h, 24).alias("leaf")).agg(F.min(h).alias("lo"), F.max(h).alias("hi"), F.count(F.lit(1)).alias("keys"))


def hash_delta(spark, sf_dir):
    """Gaps of sorted hashes within each child, and their bytes as varints (the first hash counts from the range's start)."""
    d = _counted(spark, sf_dir).select(k32(F.col("word")).alias("h")).distinct().withColumn("child", F.shiftright("h", 26))
    w = Window.partitionBy("child").orderBy("h")
    gap = F.col("h") - F.coalesce(F.lag("h").over(w), F.col("child") * (1 << 26))
    return d.withColumn("gap", gap).groupBy("child").agg(F.min("gap").alias("min_delta"), F.max("gap").alias("max_delta"), F.sum(varint_size(F.col("gap"))).alias("varint_bytes"))


def size_runs(spark, sf_dir):
    """Runs of equal state sizes in (hash, key) order: what run-length coding makes of the size column."""
    d = _counted(spark, sf_dir).select(k32(F.col("word")).alias("h"), "word", F.octet_length("word").alias("size")).withColumn("child", F.shiftright("h", 26))
    w = Window.partitionBy("child").orderBy("h", "word")
    new = F.when(F.lag("size").over(w) == F.col("size"), 0).otherwise(1)
    return d.withColumn("new", new).groupBy("child").agg(F.sum("new").alias("runs"), F.count(F.lit(1)).alias("states"))


def varint_sizes(spark, sf_dir):
    return _counted(spark, sf_dir).groupBy(varint_size(F.col("n")).alias("bytes")).agg(F.count(F.lit(1)).alias("states"))


def collision_groups(spark, sf_dir):
    """16 bits of hash: buckets with several keys, which only (hash, key) grouping keeps apart."""
    b = F.pmod(k32(F.col("word")), F.lit(65536)).alias("bucket")
    return _counted(spark, sf_dir).groupBy(b).agg(F.count(F.lit(1)).alias("keys"), F.sum("n").alias("records")).where("keys > 1")


def aggregatability(spark, sf_dir):
    """Records for each key, and bytes in for each byte out, by key."""
    li, out = table(spark, sf_dir, "lineitem"), None
    for k in ("l_suppkey", "l_partkey", "l_orderkey"):
        got = lazy_aggregate(li.select(k), count_state(k)).agg(F.lit(k).alias("key_name"), F.sum("n").alias("records"), F.count(F.lit(1)).alias("unique"))
        out = got if out is None else out.union(got)
    return out.withColumn("ratio", F.round(F.col("records") / F.col("unique"), 6))


def keys_growth(spark, sf_dir):
    """Distinct keys in the first quarter, half and whole of the orders: unique keys grow, or stop growing."""
    li = table(spark, sf_dir, "lineitem")
    top = li.agg(F.max("l_orderkey").alias("top"))
    out = None
    for k in ("l_suppkey", "l_partkey", "l_orderkey"):
        seen = li.groupBy(F.col(k).alias("k")).agg(F.min("l_orderkey").alias("first")).join(F.broadcast(top))
        for quarter in (1, 2, 4):
            got = seen.where(F.col("first") * 4 <= F.col("top") * quarter).agg(F.lit(k).alias("key_name"), F.lit(quarter).cast("bigint").alias("quarters"), F.count(F.lit(1)).alias("unique"))
            out = got if out is None else out.union(got)
    return out


def state_size_growth(spark, sf_dir):
    """Composite keys of growing length: keys and their bytes."""
    li = table(spark, sf_dir, "lineitem")
    parts, out = ["l_returnflag", "l_linestatus", "l_suppkey", "l_partkey"], None
    for k in range(1, 5):
        name = "+".join(parts[:k])
        key = F.concat_ws("|", *[F.col(p).cast("string") for p in parts[:k]]).alias("k")
        got = lazy_aggregate(li.select(key), count_state("k")).agg(F.lit(name).alias("key_name"), F.count(F.lit(1)).alias("unique"), F.sum(F.octet_length("k")).alias("bytes"))
        out = got if out is None else out.union(got)
    return out


def live_bytes(spark, sf_dir):
    """Bytes of all word states serialized, behind pointers, and in inline slots."""
    n = F.octet_length("word").cast("bigint")
    c = _counted(spark, sf_dir).agg(
        F.sum(n + 8 + 1).alias("serialized"), F.sum(POINTER + F.ceil((n + 8 + HEADER) / CLASS) * CLASS).alias("pointer"), (F.count(F.lit(1)) * (F.max(n) + 8)).alias("inline")
    )
    return c.select(F.explode(F.array(*[F.struct(F.lit(k).alias("layout"), F.col(k).cast("bigint").alias("bytes")) for k in ("serialized", "pointer", "inline")])).alias("r")).select("r.*")


QUERIES = {f.__name__: f for f in (root_fold_runs, level_duplication, md5_ranges, leaf_ranges, hash_delta, size_runs, varint_sizes, collision_groups, aggregatability, keys_growth, state_size_growth, live_bytes)}
_K = "(('0x' || substr(md5(word), 1, 8))::BIGINT)"
_W = f"(SELECT *, {_K} AS h FROM ({COUNT}))"


def _vs(x: str) -> str:
    return "CASE " + " ".join(f"WHEN {x} < {1 << 7 * k} THEN {k}" for k in range(1, 9)) + " ELSE 9 END"


ORACLES = {
    "root_fold_runs": f"SELECT run, count(*) AS states, sum(n)::BIGINT AS records FROM (SELECT event_id // {RUN} AS run, user_id, count(*) AS n FROM events GROUP BY ALL) GROUP BY run",
    "level_duplication": "SELECT c, f, level, states, uniq AS \"unique\", round(states / uniq, 6) AS factor FROM (SELECT c, f, level, count(*) AS states, count(DISTINCT user_id) AS uniq FROM (SELECT DISTINCT c, f, level, event_id // (c * f ** level)::BIGINT AS r, user_id FROM events, (SELECT unnest([100, 1000])::BIGINT AS c), (SELECT unnest([4, 16])::BIGINT AS f), (SELECT unnest([0, 1])::INTEGER AS level)) GROUP BY ALL)",
    "md5_ranges": f"SELECT h >> 26 AS child, count(*) AS keys, sum(n)::BIGINT AS records FROM {_W} GROUP BY 1",
    "leaf_ranges": f"SELECT h >> 24 AS leaf, min(h) AS lo, max(h) AS hi, count(*) AS keys FROM {_W} GROUP BY 1",
    "hash_delta": f"SELECT child, min(gap) AS min_delta, max(gap) AS max_delta, sum({_vs('gap')})::BIGINT AS varint_bytes FROM (SELECT child, h - coalesce(lag(h) OVER (PARTITION BY child ORDER BY h), child << 26) AS gap FROM (SELECT DISTINCT h, h >> 26 AS child FROM {_W})) GROUP BY child",
    "size_runs": f"SELECT child, sum(new)::BIGINT AS runs, count(*) AS states FROM (SELECT child, CASE WHEN lag(size) OVER w = size THEN 0 ELSE 1 END AS new FROM (SELECT h, word, strlen(word) AS size, h >> 26 AS child FROM {_W}) WINDOW w AS (PARTITION BY child ORDER BY h, word)) GROUP BY child",
    "varint_sizes": f"SELECT ({_vs('n')})::BIGINT AS bytes, count(*) AS states FROM {_W} GROUP BY 1",
    "collision_groups": f"SELECT h % 65536 AS bucket, count(*) AS keys, sum(n)::BIGINT AS records FROM {_W} GROUP BY 1 HAVING count(*) > 1",
    "aggregatability": " UNION ALL ".join(f"SELECT '{k}' AS key_name, count(*) AS records, count(DISTINCT {k}) AS \"unique\", round(count(*) / count(DISTINCT {k}), 6) AS ratio FROM lineitem" for k in ("l_suppkey", "l_partkey", "l_orderkey")),
    "keys_growth": " UNION ALL ".join(f"SELECT '{k}' AS key_name, {q}::BIGINT AS quarters, count(*) AS \"unique\" FROM (SELECT {k}, min(l_orderkey) AS first FROM lineitem GROUP BY 1) WHERE first * 4 <= (SELECT max(l_orderkey) FROM lineitem) * {q}" for k in ("l_suppkey", "l_partkey", "l_orderkey") for q in (1, 2, 4)),
    "state_size_growth": " UNION ALL ".join(f"SELECT '{'+'.join(p)}' AS key_name, count(*) AS \"unique\", sum(strlen(k))::BIGINT AS bytes FROM (SELECT DISTINCT concat_ws('|', {', '.join(p)}) AS k FROM lineitem)" for p in (["l_returnflag", "l_linestatus", "l_suppkey", "l_partkey"][:k] for k in range(1, 5))),
    "live_bytes": f"SELECT unnest(['serialized', 'pointer', 'inline']) AS layout, unnest([sum(strlen(word) + 9)::BIGINT, sum({POINTER} + ceil((strlen(word) + 8 + {HEADER}) / {CLASS}) * {CLASS})::BIGINT, (count(*) * (max(strlen(word)) + 8))::BIGINT]) AS bytes FROM {_W}",
}
