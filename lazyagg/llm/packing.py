"""Best-fit packing under conflicts.

Documents become pieces of at most ``capacity`` words.  Within a shard, pieces come in
descending length; open bins stand in order of residual space, and each carries two
bitmaps, one bit for each source and one for each duplicate cluster of the shard.  A
piece starts at the tightest bin that can hold it and steps to successors until one
has neither bit set; if none is left, it opens a bin.

Shards are independent and hold about ``shard_docs`` documents each, dealt by hash of the
row and its place, so that hot sources, shared or missing ids and equal rows spread evenly and no task holds
more than one shard.

Defined results: null or wordless texts give one piece of no words; pieces that fill a bin stand
alone; a null source conflicts with no source, as does a null cluster; ties go to the older bin and the
smaller id; repeated rows are pieces of their own.
"""

from __future__ import annotations

from bisect import bisect_left, insort

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import IS_WORD, Spans, chunks, fmix, grams, ids_and_text, per_row, powers, tune

CAPACITY, SHARD_DOCS = 4096, 4000


def best_fit(pieces: list[tuple[int, int | None, int | None]], capacity: int) -> list[tuple[int, int]]:
    """(bin, offset) of each (size, source, cluster), taken in the given order."""
    order: list[tuple[int, int]] = []  # (residual, bin), ascending
    bits: list[list[int]] = []
    out = []
    for size, source, cluster in pieces:
        s = 0 if source is None else 1 << source
        c = 0 if cluster is None else 1 << cluster
        k = bisect_left(order, (size, -1))
        while k < len(order) and (bits[order[k][1]][0] & s or bits[order[k][1]][1] & c):
            k += 1
        if k < len(order):
            room, b = order.pop(k)
        else:
            room, b = capacity, len(bits)
            bits.append([0, 0])
        bits[b][0] |= s
        bits[b][1] |= c
        out.append((b, capacity - room))
        if room > size:
            insort(order, (room - size, b))
    return out


def measured(docs: DataFrame) -> DataFrame:
    """doc_id, source, row (hash of id and text), place, n_words, and a fingerprint of the words as cluster where the caller has none."""

    def run(batches):
        for c in chunks(batches):
            s, e, row = c.runs(IS_WORD[c.data])
            n = per_row(row, c.n)
            h = grams(Spans(c.data).hash(s, e), 1)
            p, inv = powers(len(h) + 1)
            total = np.zeros(len(h) + 1, np.uint64)
            np.cumsum(h * p[: len(h)], out=total[1:])
            b = np.cumsum(n)
            key = fmix((total[b] - total[b - n]) * inv[b - n])
            yield pa.RecordBatch.from_arrays([c.rows.column("doc_id"), c.rows.column("source"), c.rows.column("row"), c.rows.column("place"), pa.array(n), pa.array(key.view(np.int64), mask=n == 0)], names=["doc_id", "source", "row", "place", "n_words", "cluster"])

    src = ids_and_text(docs, F.col("source").cast("string").alias("source")).withColumn("row", F.xxhash64("doc_id", "text"))
    src = src.withColumn("place", F.monotonically_increasing_id())  # tells rows that are equal apart
    return src.mapInArrow(run, "doc_id bigint, source string, row bigint, place bigint, n_words bigint, cluster bigint")


def pack(docs: DataFrame, capacity: int = CAPACITY, shard_docs: int = SHARD_DOCS, clusters: DataFrame | None = None) -> DataFrame:
    """One row for each piece: doc_id, piece, start and n_words in the text, bin_id, bin_offset.

    clusters: (row, cluster) from a near-duplicate operator, one for each distinct hash of
    id and text; without it documents of equal words form a cluster.
    """
    tune(docs.sparkSession)
    rows = measured(docs)
    if clusters is not None:
        rows = rows.drop("cluster").join(clusters.select("row", F.col("cluster").cast("bigint").alias("cluster")), "row", "left")
    total = docs.select(F.lit(1)).count()
    shards = max(1, total // shard_docs)
    rows = rows.withColumn("shard", F.pmod(F.xxhash64("row", "place"), F.lit(shards)).cast("int"))

    def run(batches):
        shelves: dict[int, list] = {}
        for b in batches:
            for shard, *row in zip(*(b.column(x).to_pylist() for x in ("shard", "doc_id", "source", "n_words", "cluster")), strict=True):
                shelves.setdefault(shard, []).append(row)
        for shard, g in sorted(shelves.items()):
            src = {x: k for k, x in enumerate(sorted({r[1] for r in g} - {None}))}
            clu = {x: k for k, x in enumerate(sorted({r[3] for r in g} - {None}))}
            pieces = []
            for doc, source, n, cluster in g:
                for k in range(max(1, -(-n // capacity))):
                    pieces.append((-min(capacity, n - k * capacity), (doc is not None, doc or 0), k, src.get(source), clu.get(cluster)))
            pieces.sort(key=lambda x: (x[:3], *(-1 if k is None else k for k in x[3:])))
            at = best_fit([(-p[0], p[3], p[4]) for p in pieces], capacity)
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array([p[1][1] if p[1][0] else None for p in pieces], pa.int64()), pa.array([p[2] for p in pieces], pa.int64()),
                    pa.array([p[2] * capacity for p in pieces], pa.int64()), pa.array([-p[0] for p in pieces], pa.int64()),
                    pa.array([int(shard) * (1 << 32) + b for b, _ in at], pa.int64()), pa.array([o for _, o in at], pa.int64()),
                ],
                names=["doc_id", "piece", "start", "n_words", "bin_id", "bin_offset"],
            )

    n = max(shards, 1)
    return rows.repartitionById(n, F.col("shard")).mapInArrow(run, "doc_id bigint, piece bigint, start bigint, n_words bigint, bin_id bigint, bin_offset bigint")


def fill(packed: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """One row: bins, words, and the share of the bins' capacity that words take."""
    words = F.coalesce(F.sum("n_words"), F.lit(0))
    bins = F.count_distinct("bin_id")
    return packed.agg(bins.alias("bins"), words.alias("words"), (words / (bins * F.lit(capacity))).alias("fill"))
