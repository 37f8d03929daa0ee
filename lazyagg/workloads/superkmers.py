"""Counts of k-mers that cross one exchange as runs, not one by one.

Neighbouring k-mers whose least m-mer (by a hash) is the same go together as one string, so a run of r k-mers takes
r + k - 1 letters instead of r * k.  The hash of that m-mer tells the bucket: all copies of a k-mer meet in one bucket, and
any aggregator can complete it there without a further exchange.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.fragment import squeeze, unsqueeze
from ..operators.kernel import Shape, States

M, WORD, SUB = 8, 13, 16
#: Letters held before runs are cut and sent; k-mers that are sorted at once; k-mers given to an aggregator at once.
BUFFER, MOST, CHUNK = 4 << 20, 4 << 20, 1 << 20
LETTER = np.zeros(256, bool)
LETTER[97:123] = True
MIX = np.uint64(0x9E3779B97F4A7C15)
SHAPE = Shape((("n", "sum"),))


def _ahead(x: np.ndarray, by: int) -> np.ndarray:
    return np.concatenate([x[by:], np.zeros(min(by, len(x)), x.dtype)])


def packed(letters: np.ndarray, size: int) -> np.ndarray:
    """The number, to base 26, of the size letters from each place on, by doubling; 13 letters fit in 64 bits."""
    part = (letters - np.uint8(97)).astype(np.uint64)
    whole, done, width = np.zeros(len(letters), np.uint64), 0, 1
    while width <= size:
        if size & width:
            whole = whole * np.uint64(26**width) + (_ahead(part, done) if done else part)
            done += width
        width *= 2
        if width <= size:
            part = part * np.uint64(26 ** (width // 2)) + _ahead(part, width // 2)
    return whole


def _least(x: np.ndarray, width: int) -> np.ndarray:
    """The least of each width neighbours, from each place on."""
    have = 1
    while 2 * have <= width:
        x, have = np.minimum(x, np.append(x[have:], x[:have])), 2 * have
    return np.minimum(x, np.append(x[width - have :], x[: width - have])) if have < width else x


def runs(texts: list[np.ndarray], k: int, buckets: int) -> tuple[pa.Array, np.ndarray, np.ndarray]:
    """Distinct runs of k-mers with one bucket each, their counts and buckets."""
    size = np.array([len(t) for t in texts])
    start, letters = np.cumsum(size) - size, np.concatenate(texts)
    m = min(M, k)
    low = _least((packed(letters, m) * MIX >> np.uint64(32)).astype(np.uint32), k - m + 1)
    at = np.arange(int((size - k + 1).sum())) + np.repeat(start - (np.cumsum(size - k + 1) - (size - k + 1)), size - k + 1)
    low = low[at]
    first = np.flatnonzero(np.concatenate([[True], (at[1:] != at[:-1] + 1) | (low[1:] != low[:-1])]))
    length = np.diff(np.append(first, len(at))) + k - 1
    off = np.concatenate([[0], np.cumsum(length)])
    data = letters[np.arange(off[-1]) + np.repeat(at[first] - off[:-1], length)]
    text = pa.Array.from_buffers(pa.large_binary(), len(first), [None, pa.py_buffer(off.astype(np.int64)), pa.py_buffer(data)])
    code = text.dictionary_encode()
    index = code.indices.to_numpy()
    one = np.empty(len(code.dictionary), np.int64)
    one[index] = first
    return code.dictionary, np.bincount(index, minlength=len(one)), ((low[one].astype(np.uint64) + np.uint64(1)) * MIX >> np.uint64(24)).astype(np.int64) % buckets


def _send(k: int, parts: int, buffer: int):
    def sent(texts):
        text, count, bucket = runs(texts, k, parts * SUB)
        order = np.argsort(bucket, kind="stable")
        text, count, bucket = text.take(pa.array(order)), count[order], bucket[order]
        off = np.frombuffer(text.buffers()[1], np.int64)[: len(text) + 1]
        data, edge = np.frombuffer(text.buffers()[2], np.uint8), np.flatnonzero(np.append(True, bucket[1:] != bucket[:-1]))
        rows = []
        for a, b in zip(edge.tolist(), [*edge[1:].tolist(), len(bucket)], strict=True):
            own = int(bucket[a])
            rows.append((own % parts, own // parts, b - a, int(off[b] - off[a]), *(squeeze(x.tobytes(), "zstd") for x in (data[off[a] : off[b]], np.diff(off[a : b + 1]).astype(np.uint32), count[a:b].astype(np.uint32)))))
        names = ["part", "sub", "runs", "letters", "text", "length", "count"]
        return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True), [pa.int32()] * 2 + [pa.int64()] * 2 + [pa.binary()] * 3, strict=True)], names=names)

    def run(batches):
        held, size = [], 0
        for b in batches:
            for x in b.column("s"):
                if not x.is_valid:
                    continue
                raw = np.frombuffer(x.as_buffer(), np.uint8)
                raw = raw[LETTER[raw]]
                for lo in range(0, len(raw) - k + 1, buffer):
                    held.append(raw[lo : lo + buffer + k - 1])
                    size += len(held[-1])
                    if size >= buffer:
                        yield sent(held)
                        held, size = [], 0
        if held:
            yield sent(held)

    return run


def _fold(letters: np.ndarray, length: np.ndarray, count: np.ndarray, k: int, pick: tuple[int, int] = (0, 1)) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Mixes, k-mers as k bytes and counts, each k-mer once; pick (p, n) takes those with mix % n = p."""
    each = length - k + 1
    at = np.arange(int(each.sum())) + np.repeat(np.cumsum(length) - length - (np.cumsum(each) - each), each)
    weight = np.repeat(count.astype(np.int64), each)
    sizes = [WORD] * (k // WORD) + ([k % WORD] if k % WORD else [])
    words = {s: packed(letters, s) for s in set(sizes)}
    codes = [words[s][at + WORD * j] for j, s in enumerate(sizes)]
    mix = codes[0] * MIX
    for c in codes[1:]:
        mix = ((mix ^ mix >> np.uint64(32)) + c) * MIX
    if pick[1] > 1:
        mine = (mix >> np.uint64(8)) % np.uint64(pick[1]) == pick[0]
        at, weight, mix, codes = at[mine], weight[mine], mix[mine], [c[mine] for c in codes]
    if not len(at):
        return mix, np.zeros(0, f"V{k}"), weight
    order = np.argsort(mix)
    new, differ = _changes([mix], order), _changes(codes, order)
    if (differ & ~new).any():  # two k-mers share a mix: by their codes then
        order = np.lexsort(codes)
        differ = _changes(codes, order)
    first = np.flatnonzero(differ)
    rows = np.ndarray((len(letters) - k + 1,), f"V{k}", letters, strides=(1,))
    return mix[order[first]], rows[at[order[first]]], np.add.reduceat(weight[order], first)


def _changes(codes: list[np.ndarray], order: np.ndarray) -> np.ndarray:
    return np.append(True, np.logical_or.reduce([(c := x[order])[1:] != c[:-1] for x in codes]))


def _strings(rows: np.ndarray, k: int, kind: pa.DataType = pa.string()) -> pa.Array:
    off = np.arange(len(rows) + 1, dtype=np.int32) * k
    return pa.Array.from_buffers(kind, len(rows), [None, pa.py_buffer(off), pa.py_buffer(rows.tobytes())])


def _receive(k: int, make: Callable | None, most: int):
    def whole(held, name, kind, size) -> np.ndarray:
        return np.frombuffer(b"".join(unsqueeze(x[name], x[size] * kind().itemsize, "zstd") for x in held), kind)

    def counted(held):
        letters, length, count = whole(held, "text", np.uint8, "letters"), whole(held, "length", np.uint32, "runs").astype(np.int64), whole(held, "count", np.uint32, "runs")
        each = length - k + 1
        if make is None:
            n = max(1, -(-int(each.sum()) // most))
            for p in range(n):
                _, rows, total = _fold(letters, length, count, k, (p, n))
                for lo in range(0, len(rows), 1 << 16):
                    yield _strings(rows[lo : lo + (1 << 16)], k), pa.array(total[lo : lo + (1 << 16)])
            return
        add, results, close = make(SHAPE)
        edge = np.flatnonzero(np.diff(np.cumsum(each) // CHUNK, prepend=-1))
        off = np.append(0, np.cumsum(length))
        for a, b in zip(edge.tolist(), [*edge[1:].tolist(), len(each)], strict=True):
            mix, rows, total = _fold(letters[off[a] : off[b]], length[a:b], count[a:b], k)
            add(States((mix >> np.uint64(32)).astype(np.uint32), _strings(rows, k, pa.binary()), [pa.array(total)]))
        for s in results():
            for lo in range(0, len(s), 1 << 16):
                part = s.slice(lo, min(len(s), lo + (1 << 16)))
                yield part.key.cast(pa.string()), part.cols[0]
        close()

    def run(batches):
        held, sub = [], None
        for b in batches:
            for x in b.to_pylist():
                if x["sub"] != sub and held:
                    for cols in counted(held):
                        yield pa.RecordBatch.from_arrays(list(cols), names=["kmer", "n"])
                    held = []
                sub = x["sub"]
                held.append(x)
        if held:
            for cols in counted(held):
                yield pa.RecordBatch.from_arrays(list(cols), names=["kmer", "n"])

    return run


def count_kmers(docs: DataFrame, k: int, make: Callable | None = None, buffer: int = BUFFER, most: int = MOST) -> DataFrame:
    """(kmer, n) of each text's ``a`` to ``z``, lower-cased.  make(shape) gives the (add, results, close) of an aggregator that
    completes a bucket; without it buckets are sorted.  A task holds one of its ``SUB`` buckets at a time."""
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    sent = docs.select(F.lower("text").alias("s")).mapInArrow(_send(k, parts, buffer), "part int, sub int, runs bigint, letters bigint, text binary, length binary, count binary")
    return sent.repartitionById(parts, F.col("part")).sortWithinPartitions("sub").mapInArrow(_receive(k, make, most), "kmer string, n bigint")
