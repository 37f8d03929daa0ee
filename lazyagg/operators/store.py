"""Incremental aggregation in a fragment store: the long-lived form of the tree.

A range of hashes is a directory of hash-sorted Parquet fragments.  ``insert`` folds a batch and
appends one fragment a range, reading nothing.  Ranges with too many fragments are compacted, all
full ones in one job; ranges too large divide at a hash.  ``finalize`` merges what is left at reading time.

The manifest is one small JSON file a version, written last; readers see whole versions only, a batch
id already in it is ignored, and files of a failed attempt are never listed.  The manifest holds one entry a
fragment, not a key, and a span for batch ids in a row; ``clean`` removes what no kept version lists.
"""

from __future__ import annotations

import json
import time
import uuid
from bisect import bisect_left
from collections import defaultdict

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .spec import StateSpec

PARQUET = {"compression": "snappy", "parquet.writer.version": "PARQUET_2_0", "parquet.enable.dictionary": "false"}


class _Files:
    """The few file operations a manifest needs, through Hadoop, so that any store works."""

    def __init__(self, spark: SparkSession, path: str):
        jvm = spark._jvm
        self.path, self.jvm = path, jvm
        self.fs = jvm.org.apache.hadoop.fs.Path(path).getFileSystem(spark._jsc.hadoopConfiguration())

    def _p(self, name: str):
        return self.jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}")

    def names(self) -> list[str]:
        if not self.fs.exists(self._p("manifest")):
            return []
        return sorted(s.getPath().getName() for s in self.fs.listStatus(self._p("manifest")))

    def read(self, name: str) -> dict:
        f = self.fs.open(self._p(f"manifest/{name}"))
        try:
            return json.loads(self.jvm.org.apache.commons.io.IOUtils.toString(f, "UTF-8"))
        finally:
            f.close()

    def write(self, name: str, x: dict) -> None:
        tmp = self._p(f"manifest-tmp/{uuid.uuid4().hex}")
        f = self.fs.create(tmp, True)
        f.write(bytearray(json.dumps(x).encode()))
        f.close()
        self.fs.mkdirs(self._p("manifest"))
        if not self.fs.rename(tmp, self._p(f"manifest/{name}")):
            raise RuntimeError("another writer made this version")


    def remove(self, name: str) -> None:
        self.fs.delete(self._p(name), True)

    def older(self, folder: str, seconds: float) -> list[str]:
        """Entries of a folder that were last changed so long ago."""
        if not self.fs.exists(self._p(folder)):
            return []
        return [s.getPath().getName() for s in self.fs.listStatus(self._p(folder)) if s.getModificationTime() <= 1000 * (time.time() - seconds)]


def _known(batches: dict, batch: int | str) -> bool:
    return any(lo <= batch <= hi for lo, hi in batches["spans"]) if isinstance(batch, int) else batch in batches["names"]


def _noted(batches: dict, batch: int | str) -> dict:
    """Ids in a row, as a stream's are, make one span."""
    if not isinstance(batch, int):
        return batches | {"names": [*batches["names"], batch]}
    spans = []
    for lo, hi in sorted([*batches["spans"], [batch, batch]]):
        if spans and lo == spans[-1][1] + 1:
            spans[-1][1] = hi
        else:
            spans.append([lo, hi])
    return batches | {"spans": spans}


class LazyAggregation:
    """insert, compact, finalize and lookup over a folder; ``ranges`` slices of the hash to begin with, rounded up to a power of two."""

    #: Slots of the lookup table from a hash's leading bits to its range; beyond, ranges are searched on Arrow batches.
    SLOTS = 1 << 18

    def __init__(self, spark: SparkSession, path: str, spec: StateSpec, *, ranges: int = 16, max_fragments: int = 8, max_states: int = 5_000_000, hash_fn: str = "murmur3"):
        self.spark, self.path, self.spec, self.hash_fn = spark, path.rstrip("/"), spec, hash_fn
        self.max_fragments, self.max_states, self.files = max_fragments, max_states, _Files(spark, path.rstrip("/"))
        if not self.files.names():
            ranges = 1 << (ranges - 1).bit_length()
            step = (1 << 32) // ranges
            first = [{"id": k, "lo": k * step, "hi": (k + 1) * step, "depth": 0} for k in range(ranges)]
            self.files.write("v000000000", {"version": 0, "batches": {"spans": [], "names": []}, "next": ranges, "ranges": first, "fragments": []})

    def manifest(self) -> dict:
        return self.files.read(self.files.names()[-1])

    def _commit(self, m: dict) -> None:
        m["version"] += 1
        self.files.write(f"v{m['version']:09d}", m)

    def catalog(self) -> DataFrame:
        """range_id, lo, hi, depth, n_fragments, states of every range."""
        m = self.manifest()
        mine = self._by_range(m)
        rows = [(r["id"], r["lo"], r["hi"], r["depth"], len(mine[r["id"]]), sum(f["states"] for f in mine[r["id"]])) for r in m["ranges"]]
        return self.spark.createDataFrame(rows, "range_id int, lo bigint, hi bigint, depth int, n_fragments int, states bigint")

    @staticmethod
    def _by_range(m: dict) -> dict[int, list[dict]]:
        out = defaultdict(list)
        for f in m["fragments"]:
            out[f["range"]].append(f)
        return out

    def _ranged(self, states: DataFrame, ranges: list[dict]) -> DataFrame:
        """Ranges are halvings of equal slices, so the leading bits of a hash, as many as the narrowest range has, tell its range."""
        width = min(r["hi"] - r["lo"] for r in ranges)
        if (1 << 32) // width <= self.SLOTS:
            slots = np.full((1 << 32) // width, -1, np.int32)
            for r in ranges:
                slots[r["lo"] // width : r["hi"] // width] = r["id"]
            return states.withColumn("range_id", F.get(F.lit(slots), F.shiftright("hash", width.bit_length() - 1).cast("int")))
        los = sorted((r["lo"], r["id"]) for r in ranges)
        low, ids = np.array([lo for lo, _ in los]), np.array([i for _, i in los])

        @F.pandas_udf("int")
        def find(h: pd.Series) -> pd.Series:
            return pd.Series(ids[np.searchsorted(low, h.to_numpy(), side="right") - 1])

        return states.withColumn("range_id", find("hash"))

    def _write(self, states: DataFrame, ranges: list[dict]) -> list[dict]:
        """One sorted fragment a range; the manifest entries of what was written."""
        if not ranges:
            return []
        name = uuid.uuid4().hex
        n = max(r["id"] for r in ranges) + 1
        out = self._ranged(states, ranges).repartitionById(n, F.col("range_id")).sortWithinPartitions("range_id", "hash", "key")
        out.write.partitionBy("range_id").options(**PARQUET).parquet(f"{self.path}/data/{name}")
        got = self.spark.read.parquet(f"{self.path}/data/{name}") if self._any(name) else None
        if got is None:
            return []
        return [{"range": r[0], "path": f"data/{name}/range_id={r[0]}", "states": r[1], "lo": r[2], "hi": r[3]} for r in got.groupBy("range_id").agg(F.count(F.lit(1)), F.min("hash"), F.max("hash")).collect()]

    def _any(self, name: str) -> bool:
        return any(s.getPath().getName().startswith("range_id=") for s in self.files.fs.listStatus(self.files._p(f"data/{name}")))

    def insert(self, df: DataFrame, batch_id: int | str) -> bool:
        """Fold a batch and append it; False when this id was inserted before."""
        m = self.manifest()
        if _known(m["batches"], batch_id):
            return False
        self.kinds = df.limit(0)
        folded = self.spec.states(df, self.hash_fn).groupBy("hash", "key").agg(*self.spec.merged())
        m["fragments"] += self._write(folded, m["ranges"])
        m["batches"] = _noted(m["batches"], batch_id)
        self._commit(m)
        return True

    def _read(self, fragments: list[dict]) -> DataFrame:
        if not fragments:
            return self.spark.createDataFrame([], f"hash bigint, key string, {self.spec.ddl()}")
        return self.spark.read.schema(f"hash bigint, key string, {self.spec.ddl()}").parquet(*[f"{self.path}/{f['path']}" for f in fragments])

    def compact(self, force: bool = False) -> int:
        """Merge the fragments of every full range in one job; how many ranges were full.  Ranges over max_states divide first."""
        m = self.manifest()
        mine = self._by_range(m)
        full = [r for r in m["ranges"] if len(mine[r["id"]]) >= (2 if force else self.max_fragments)]
        if not full:
            return 0
        old = [f for r in full for f in mine[r["id"]]]
        target, gone = [], {r["id"] for r in full}
        for r in full:
            states = sum(f["states"] for f in mine[r["id"]])
            mid = (r["lo"] + r["hi"]) // 2  # hashes are uniform: the middle balances without a sample
            if states > self.max_states and mid > r["lo"]:
                target += [{"id": m["next"], "lo": r["lo"], "hi": mid, "depth": r["depth"] + 1}, {"id": m["next"] + 1, "lo": mid, "hi": r["hi"], "depth": r["depth"] + 1}]
                m["next"] += 2
            else:
                target.append(r)
        merged = self._read(old).groupBy("hash", "key").agg(*self.spec.merged())
        new = self._write(merged, target)
        m["fragments"] = [f for f in m["fragments"] if f["range"] not in gone] + new
        m["ranges"] = sorted([r for r in m["ranges"] if r["id"] not in gone] + target, key=lambda r: r["lo"])
        self._commit(m)
        return len(full)

    def clean(self, versions: int = 2, seconds: float = 86_400) -> int:
        """Remove manifests but the latest, and data that no kept one lists; how many folders of data went.  What is younger
        than so many seconds stays, since a writer may be about to list it, or a reader be at work on it."""
        names = self.files.names()
        kept = names[-versions:]
        used = {f["path"].split("/")[1] for name in kept for f in self.files.read(name)["fragments"]}
        old = set(self.files.older("manifest", seconds))
        for name in names[:-versions]:
            if name in old:
                self.files.remove(f"manifest/{name}")
            else:
                used |= {f["path"].split("/")[1] for f in self.files.read(name)["fragments"]}
        gone = [d for d in self.files.older("data", seconds) if d not in used]
        for d in gone:
            self.files.remove(f"data/{d}")
        return len(gone)

    def states(self) -> DataFrame:
        return self._read(self.manifest()["fragments"]).groupBy("hash", "key").agg(*self.spec.merged())

    def finalize(self, like: DataFrame | None = None) -> DataFrame:
        """One row a key as of the last committed batch; the store goes on."""
        return self.spec.finished(like if like is not None else self.kinds, self.states())

    def lookup(self, keys: DataFrame, like: DataFrame | None = None) -> DataFrame:
        """The states of some keys: their hashes prune ranges, row groups by least and greatest hash, then a join on (hash, key)."""
        like = like if like is not None else self.kinds
        want = keys.select(self.spec.key_text(keys).alias("key")).distinct()
        want = want.select(_hash_of(self.spec, self.hash_fn).alias("hash"), "key")
        hashes = [r[0] for r in want.select("hash").distinct().limit(10_001).collect()]
        m = self.manifest()
        if len(hashes) > 10_000:  # many keys: no pruning on the driver
            found = self._read(m["fragments"]).join(want, ["hash", "key"], "left_semi")
        else:
            hashes.sort()
            near = ((f, bisect_left(hashes, f["lo"])) for f in m["fragments"])
            hit = [f for f, k in near if k < len(hashes) and hashes[k] <= f["hi"]]
            found = self._read(hit).where(F.col("hash").isin(hashes)).join(F.broadcast(want), ["hash", "key"], "left_semi")
        return self.spec.finished(like, found.groupBy("hash", "key").agg(*self.spec.merged()))

    def stats(self) -> dict:
        m = self.manifest()
        return {"version": m["version"], "batches": len(m["batches"]["names"]) + sum(hi - lo + 1 for lo, hi in m["batches"]["spans"]), "fragments": len(m["fragments"]), "resident": sum(f["states"] for f in m["fragments"]), "ranges": len(m["ranges"])}


def _hash_of(spec: StateSpec, fn: str):
    from ..functions.hashing import hash32

    return hash32(F.substring("key", 2, 1 << 30) if fn == "md5" and len(spec.key) == 1 else F.col("key"), fn)
