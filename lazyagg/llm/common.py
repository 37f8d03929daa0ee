"""Shared kernels of the text operators: byte-level tokenising and hashing over
Arrow batches, packed shuffles, and connected components.

Texts are handled as UTF-8 buffers straight from Arrow.  A chunk is a slice of a
batch of at most ``CHUNK_BYTES`` of text (one longer text is a chunk of its own),
which bounds the memory of every kernel below.
"""

from __future__ import annotations

import ctypes
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

CHUNK_BYTES = 1 << 20
U64 = np.uint64

#: Fixed odd multipliers of the 64-bit finaliser and of the rolling hash.
MIX_A = U64(0xFF51AFD7ED558CCD)
MIX_B = U64(0xC4CEB9FE1A85EC53)
ROLL = 0x9E3779B97F4A7C15 | 1

#: Blanks that part words: space and the six controls from tab to carriage return.
BLANKS = [0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]
IS_WORD = np.ones(256, bool)
IS_WORD[BLANKS] = False
IS_ALNUM = np.zeros(256, bool)
IS_ALNUM[0x30:0x3A] = IS_ALNUM[0x41:0x5B] = IS_ALNUM[0x61:0x7B] = IS_ALNUM[0x80:] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 32


def tune(spark: SparkSession) -> None:
    """Small Arrow batches, so that a Python worker holds a few MB at a time."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "1000")
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(4 << 20))


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def ids_and_text(docs: DataFrame, *more: str) -> DataFrame:
    """Only the columns that an operator needs, so that others may have any name."""
    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"), *more)


def fresh(df: DataFrame, name: str) -> str:
    """A column name that the table lacks, whatever the case."""
    have = {c.lower() for c in df.columns}
    name = "_" + name
    while name.lower() in have:
        name = "_" + name
    return name


def parts(df: DataFrame, mb: int = 16, grow: float = 1.0) -> int:
    """Shuffle partitions of about ``mb`` MB for ``grow`` times the input, never under the session's number."""
    least = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    if size >= 1 << 55:  # Spark's way to say that it doesn't know
        return least
    return int(max(least, min(size * grow / (mb << 20), 200_000)))


def shared_dir(spark: SparkSession) -> str:
    """A fresh folder below spark.checkpoint.dir; only where that is unset and no cluster is used (tests), a local one."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        import tempfile

        base = "file://" + tempfile.gettempdir() + "/lazyagg-checkpoints"
    return f"{base.rstrip('/')}/{uuid.uuid4().hex}"


def cut(df: DataFrame) -> DataFrame:
    """Write and read again in the shared folder: lineage ends there, and lost executors lose nothing."""
    path = shared_dir(df.sparkSession)
    df.write.parquet(path)
    return df.sparkSession.read.parquet(path)


#: Bytes that every executor may hold of a broadcast table.
SMALL_BYTES = 64 << 20


def width(table: DataFrame):
    """Bytes of a row as a broadcast holds it: eight for each number, and the length of texts and lists."""
    out = F.lit(16)
    for f in table.schema.fields:
        kind, c = f.dataType.simpleString(), F.col(f"`{f.name}`")
        if kind in ("string", "binary"):
            out = out + F.coalesce(F.octet_length(c), F.lit(0)) + 8
        elif kind.startswith("array"):
            out = out + F.coalesce(F.greatest(F.size(c), F.lit(0)), F.lit(0)) * (32 if "struct" in kind else 8) + 16
        else:
            out = out + 8
    return out


def hinted(table: DataFrame, limit: int | None = None) -> DataFrame:
    """A written table, marked for broadcast only where its counted bytes are few; else Spark shuffles both sides."""
    size = table.agg(F.sum(width(table).cast("bigint"))).first()[0] or 0
    return F.broadcast(table) if size <= (SMALL_BYTES if limit is None else limit) else table


# ---------------------------------------------------------------- hashing


def fmix(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> U64(33))
    h = h * MIX_A
    h = h ^ (h >> U64(33))
    h = h * MIX_B
    return h ^ (h >> U64(33))


BYTE_CODE = fmix(np.arange(1, 257, dtype=U64) * U64(0xD6E8FEB86659FD93))
_powers = [np.ones(1, U64), np.ones(1, U64)]


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the rolling multiplier and of its inverse, kept for the worker's next chunk."""
    if len(_powers[0]) < n:
        n = max(n, CHUNK_BYTES + 65536)
        for k, base in enumerate((ROLL, pow(ROLL, -1, 1 << 64))):
            p = np.full(n, base, U64)
            p[0] = 1
            _powers[k] = np.multiply.accumulate(p)
    return _powers[0], _powers[1]


class Spans:
    """Hashes of arbitrary byte ranges of a buffer from one pass of prefix sums."""

    def __init__(self, data: np.ndarray):
        p, self.inv = powers(len(data) + 1)
        self.sum = np.zeros(len(data) + 1, U64)
        np.cumsum(BYTE_CODE[data] * p[: len(data)], out=self.sum[1:])

    def hash(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        raw = (self.sum[end] - self.sum[start]) * self.inv[start]
        return fmix(raw + (end - start).astype(U64) * MIX_B)

    def every(self, n: int) -> np.ndarray:
        """Hashes of all ranges of n bytes, as ``hash`` would give them."""
        m = len(self.sum) - n
        raw = (self.sum[n:] - self.sum[:m]) * self.inv[:m]
        return fmix(raw + U64(n) * MIX_B)


def hash_bytes(x: bytes) -> int:
    a = np.frombuffer(x, np.uint8)
    return int(Spans(a).hash(np.array([0]), np.array([len(a)]))[0])


def grams(h: np.ndarray, n: int) -> np.ndarray:
    """Order-sensitive hashes of n consecutive hashes; len(h) - n + 1 of them."""
    m = max(0, len(h) - n + 1)
    out = np.zeros(m, U64)
    for k in range(n):
        out = (out ^ h[k : k + m]) * U64(ROLL)
        out ^= out >> U64(29)
    return fmix(out)


# ---------------------------------------------------------------- chunks


class Chunk:
    """Rows of a batch: their texts as one buffer with offsets."""

    def __init__(self, rows: pa.RecordBatch, column: str = "text"):
        self.rows, self.n = rows, rows.num_rows
        text = pc.fill_null(rows.column(column), "").cast(pa.large_binary())
        _, off, data = text.buffers()
        off = np.frombuffer(off, np.int64)[text.offset : text.offset + self.n + 1] if off is not None else np.zeros(self.n + 1, np.int64)
        raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
        self.data, self.off = raw[off[0] : off[-1]], off - off[0]

    def bytes(self, i: int) -> bytes:
        return self.data[self.off[i] : self.off[i + 1]].tobytes()

    def text(self, i: int) -> str:
        return self.bytes(i).decode("utf-8", "replace")

    def owner(self, at: np.ndarray) -> np.ndarray:
        """The row that holds each byte position."""
        return np.searchsorted(self.off, at, side="right") - 1

    def runs(self, mask: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Start, end and row of the maximal runs of set bytes; runs never cross rows."""
        if not len(mask):
            return (np.zeros(0, np.int64),) * 3
        first, last = mask.copy(), mask.copy()
        first[1:] &= ~mask[:-1]
        last[:-1] &= ~mask[1:]
        inner = self.off[1:-1]
        inner = inner[(inner > 0) & (inner < len(mask))]
        first[inner] = mask[inner]
        last[inner - 1] = mask[inner - 1]
        start, end = np.flatnonzero(first), np.flatnonzero(last) + 1
        return start, end, self.owner(start)

    def lines(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Start, end, row and number in its row of every line, as a split at newlines gives them."""
        nl = np.flatnonzero(self.data == 10)
        row_nl = self.owner(nl)
        count = np.bincount(row_nl, minlength=self.n) + 1
        row = np.repeat(np.arange(self.n), count)
        begin = np.concatenate([[0], np.cumsum(count)[:-1]])
        no = np.arange(len(row)) - begin[row]
        start, end = np.empty(len(row), np.int64), np.empty(len(row), np.int64)
        start[no == 0], start[no > 0] = self.off[:-1], nl + 1
        tail = no == count[row] - 1
        end[tail], end[~tail] = self.off[1:], nl
        return start, end, row, no


def trim() -> None:
    """Give freed memory back at the end of a task: workers wait for the next one with what they hold."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not glibc
        pass


def chunks(batches, column: str = "text", limit: int = CHUNK_BYTES):
    for b in batches:
        if not b.num_rows:
            continue
        size = pc.fill_null(pc.binary_length(b.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        total, lo = np.cumsum(size), 0
        while lo < b.num_rows:
            base = total[lo - 1] if lo else 0
            hi = max(lo + 1, int(np.searchsorted(total, base + limit, side="right")))
            yield Chunk(b.slice(lo, hi - lo), column)
            lo = hi
    trim()


def per_row(row: np.ndarray, n: int, weight: np.ndarray | None = None) -> np.ndarray:
    return np.bincount(row, weights=weight, minlength=n).astype(np.int64)


def ints(batch: pa.RecordBatch, column: str) -> np.ndarray:
    """An id column as int64; null becomes the least int64, which no real id uses."""
    return pc.fill_null(batch.column(column), -(1 << 63)).to_numpy(zero_copy_only=False).astype(np.int64)


NO_ID = -(1 << 63)


# ---------------------------------------------------------------- packed shuffles

PACKED = "bucket int, payload binary"


def bucket_of(key: np.ndarray, n: int) -> np.ndarray:
    return ((key >> U64(32)) * U64(n) >> U64(32)).astype(np.int64)


class Packer:
    """Gathers fixed-width records by bucket of their key and gives them as a few
    binary rows a flush, so that a shuffle moves bytes instead of tiny rows.
    ``limit`` bounds what a task holds."""

    def __init__(self, n: int, dtype: np.dtype, limit: int = 24 << 20):
        self.n, self.dtype, self.limit, self.held, self.size = n, np.dtype(dtype), limit, [], 0

    def add(self, by: np.ndarray, **columns: np.ndarray):
        rec = np.empty(len(by), self.dtype)
        for k, v in columns.items():
            rec[k] = v
        self.held.append((bucket_of(by, self.n), rec))
        self.size += rec.nbytes
        if self.size >= self.limit:
            yield from self.flush()

    def flush(self):
        if not self.size:
            self.held = []
            return
        b, rec = (np.concatenate(x) for x in zip(*self.held, strict=True))
        self.held, self.size = [], 0
        order = np.argsort(b, kind="stable")
        b, rec = b[order], rec[order]
        at = np.flatnonzero(np.concatenate([[True], b[1:] != b[:-1]]))
        ends = np.concatenate([at[1:], [len(b)]])
        for lo in range(0, len(at), 1024):
            hi = min(lo + 1024, len(at))
            yield pa.RecordBatch.from_arrays(
                [pa.array(b[at[lo:hi]].astype(np.int32)), pa.array([rec[x:y].tobytes() for x, y in zip(at[lo:hi], ends[lo:hi], strict=True)], pa.binary())],
                names=["bucket", "payload"],
            )


def unpack(batches, dtype) -> np.ndarray:
    """All records of a partition."""
    got = [np.frombuffer(x.as_buffer(), dtype) for b in batches for x in b.column("payload") if x.is_valid]
    return np.concatenate(got) if got else np.zeros(0, dtype)


def by_bucket(packed: DataFrame, n: int) -> DataFrame:
    return packed.repartitionById(n, F.col("bucket"))


def edges(sorted_key: np.ndarray) -> np.ndarray:
    """Where each run of equal keys starts, with the end appended."""
    if not len(sorted_key):
        return np.zeros(1, np.int64)
    return np.concatenate([[0], np.flatnonzero(sorted_key[1:] != sorted_key[:-1]) + 1, [len(sorted_key)]])


# ---------------------------------------------------------------- components


def components(links: DataFrame) -> DataFrame:
    """(a bigint, b bigint) -> (id, root): the least id that links reach, for every id in a link.

    Each round hooks every group of one label under the least label that it touches, and that one's
    group under the next, so rounds grow with the logarithm of the longest chain.  Each round is written
    to the shared folder; nothing is collected but a flag.  Labels are broadcast while their
    counted bytes are few; beyond, both sides are shuffled.
    """
    both = cut(links.select("a", "b").where("a <> b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b")).where("a <> b")).distinct())
    label = cut(both.groupBy(F.col("a").alias("id")).agg(F.least(F.min("b"), F.first("a")).alias("root")))
    known = F.broadcast if label.count() * 32 <= SMALL_BYTES else (lambda table: table)
    while True:
        near = both.join(known(label.select(F.col("id").alias("b"), F.col("root").alias("near"))), "b").groupBy(F.col("a").alias("id")).agg(F.min("near").alias("near"))
        seen = cut(near.join(known(label), "id").select("id", "root", F.least("root", "near").alias("low")))
        hook = seen.groupBy("root").agg(F.min("low").alias("to"))
        new = seen.select("id", "root").join(known(hook), "root").join(known(hook.select(F.col("root").alias("to"), F.col("to").alias("next"))), "to")
        nxt = cut(new.select("id", "root", F.least("to", "next").alias("new")))
        if nxt.where("new <> root").isEmpty():
            return label
        label = nxt.select("id", F.col("new").alias("root"))
