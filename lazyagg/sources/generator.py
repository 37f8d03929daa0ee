"""Synthetic keys whose answer is known: every key comes ``repeats`` times.  A batch and stream data source."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

DEFAULTS = {"unique_keys": "10000", "repeats": "10", "dist": "uniform", "min_len": "6", "max_len": "60", "p": "0.15", "seed": "1", "partitions": "4"}


def key_length(i: int, dist: str, lo: int, hi: int, p: float, seed: int) -> int:
    """The length of key i: fixed by (seed, i).  ``fixed`` gives lo; zipf falls with the square of the length's rank."""
    u = int.from_bytes(hashlib.md5(f"{seed}:{i}:len".encode()).digest()[:8], "big") / 2**64
    if dist == "fixed":
        return lo
    if dist == "uniform":
        return lo + int(u * (hi - lo + 1))
    if dist == "zipf":
        weight = [1 / (k + 1) ** 2 for k in range(hi - lo + 1)]
    elif dist == "binomial":
        n, w = hi - lo, (1 - p) ** (hi - lo)
        weight = []
        for k in range(n + 1):
            weight.append(w)
            w = w * (n - k) / (k + 1) * p / (1 - p)
    else:
        raise ValueError(f"unknown length distribution {dist}")
    u *= sum(weight)
    for k, w in enumerate(weight):
        u -= w
        if u < 0:
            return lo + k
    return hi


def key_of(i: int, length: int, seed: int) -> str:
    """Distinct keys: the number itself in base 26 leads, hashed letters fill up."""
    head, x = "", i
    while True:
        head, x = head + chr(97 + x % 26), x // 26
        if not x:
            break
    head += "_"
    fill = hashlib.sha256(f"{seed}:{i}".encode()).hexdigest().translate(str.maketrans("0123456789", "ghijklmnop")) * (1 + length // 64)
    return (head + fill)[: max(length, len(head))]


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.o = DEFAULTS | {k: v for k, v in options.items() if k in DEFAULTS}

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(k) for k in range(int(self.o["partitions"]))]

    def read(self, part: InputPartition) -> Iterator[tuple]:
        o = self.o
        n, reps, parts, seed = int(o["unique_keys"]), int(o["repeats"]), int(o["partitions"]), int(o["seed"])
        mine = [key_of(i, key_length(i, o["dist"], int(o["min_len"]), int(o["max_len"]), float(o["p"]), seed), seed) for i in range(n)] if n <= 200_000 else None
        total = n * reps
        for r in range(part.value, total, parts):  # keys recur far apart, as in a stream
            i = (r * 7919 + r // n) % n if n % 7919 else (r + r // n) % n
            yield (mine[i] if mine else key_of(i, key_length(i, o["dist"], int(o["min_len"]), int(o["max_len"]), float(o["p"]), seed), seed), 1)


class _StreamReader(SimpleDataSourceStreamReader):
    def __init__(self, options: dict):
        self.r, self.step = _Reader(options | {"partitions": "1"}), int(options.get("rows_per_batch", "5000"))

    def initialOffset(self) -> dict:
        return {"row": 0}

    def _rows(self, a: int, b: int) -> list[tuple]:
        from itertools import islice

        return list(islice(self.r.read(InputPartition(0)), a, b))

    def read(self, start: dict) -> tuple[Iterator[tuple], dict]:
        rows = self._rows(start["row"], start["row"] + self.step)
        return iter(rows), {"row": start["row"] + len(rows)}

    def readBetweenOffsets(self, start: dict, end: dict) -> Iterator[tuple]:
        return iter(self._rows(start["row"], end["row"]))


class SyntheticStates(DataSource):
    @classmethod
    def name(cls) -> str:
        return "synthetic_states"

    def schema(self) -> str:
        return "key string, n bigint"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(dict(self.options))

    def simpleStreamReader(self, schema) -> SimpleDataSourceStreamReader:
        return _StreamReader(dict(self.options))


def synthetic_states(spark: SparkSession, **options) -> DataFrame:
    spark.dataSource.register(SyntheticStates)
    return spark.read.format("synthetic_states").options(**{k: str(v) for k, v in options.items()}).load()


def synthetic_native(spark: SparkSession, unique_keys: int, repeats: int, min_len: int = 6, max_len: int = 60, partitions: int = 4, dist: str = "uniform", p: float = 0.15) -> DataFrame:
    """The same promise from expressions only, for large runs: lengths from hashes of the number, uniform,
    binomial (one more for each trial that succeeds) or zipf (short ones most often)."""
    i, span = F.col("id") % unique_keys, max_len - min_len
    if dist == "uniform":
        more = F.pmod(F.xxhash64(i), F.lit(span + 1)).cast("int")
    elif dist == "binomial":
        trials = F.transform(F.sequence(F.lit(1), F.lit(max(1, span))), lambda k: (F.pmod(F.xxhash64(i, k), F.lit(1 << 20)) < int(p * (1 << 20))).cast("int"))
        more = F.least(F.aggregate(trials, F.lit(0), lambda a, b: a + b), F.lit(span))
    elif dist == "zipf":
        unit = (F.pmod(F.xxhash64(i), F.lit(1 << 20)) + 1) / F.lit(float(1 << 20))
        more = F.least(F.floor(1 / unit) - 1, F.lit(span)).cast("int")
    else:
        raise ValueError(f"unknown distribution {dist}")
    size = F.lit(min_len) + more
    head = F.concat(F.conv(i.cast("string"), 10, 36), F.lit("_"))
    fill = F.repeat(F.sha2(i.cast("string").cast("binary"), 256), 1 + max_len // 64)
    return spark.range(0, unique_keys * repeats, 1, partitions).select(F.substring(F.concat(head, fill), F.lit(1), F.greatest(size, F.length(head))).alias("key"), F.lit(1).cast("bigint").alias("n"))
