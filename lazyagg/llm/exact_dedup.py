"""Removal of repeated byte strings of a given length, from suffix order.

A byte goes when a string of ``LENGTH`` = 200 bytes that covers it starts anywhere else too.

1. Anchors: a place is one where the hash of 8 bytes is least in some window of 56 places.
   Whatever the text around, a 200-byte string has an anchor with 64 bytes of the string
   on either side, chosen by bytes of the string alone.  So equal strings share an anchor and the
   128 bytes around it, and only anchors whose 128 bytes occur again go on.
2. Anchors whose full surroundings (up to 55 more bytes before, 72 after) occur again are
   settled: every string there is repeated.  Tasks settle what they see twice and
   send one record for it, so copies by the million stay small on the wire.
3. What is left lies at the edges of repeats.  There, suffixes from the anchor to the right, and
   from it to the left in reverse, are put in order by the suffix array of ``suffix_groups`` over
   7-byte blocks, whose integer order is byte order.  Neighbours in either order with common
   bytes enough form classes; a string is repeated when another has both its classes.

Defined results: a null text is empty; texts shorter than the length keep everything; rows are
told apart by id and text, so repeated rows repeat each other; a null id is one more id.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import MIX_A, U64, Chunk, Spans, bucket_of, chunks, cut, edges, fmix, hinted, ids_and_text, parts, trim, tune
from .suffix_groups import suffix_array

LENGTH, SIDE, GRAM = 200, 64, 8
WINDOW = 56
LEFT, RIGHT = WINDOW - 1, LENGTH - 2 * SIDE  # bytes beyond the sides that strings of an anchor can take
BLOCK = 7
#: Rows of 40 bytes each, so 80 MB, that may be broadcast.
SMALL = 2_000_000
REC = np.dtype([("key", "<u8"), ("around", "<u8"), ("row", "<i8"), ("at", "<i4"), ("many", "?")])
SPAN = np.dtype([("row", "<i8"), ("lo", "<i4"), ("hi", "<i4")])


def _keyed(docs: DataFrame) -> DataFrame:
    """Rows told apart by a hash of id and text, taken inside the scan's code."""
    src = ids_and_text(docs)
    return src.select(F.xxhash64("doc_id", "text").alias("row"), "doc_id", "text")


def _sliding(x: np.ndarray, w: int, fill, acc) -> np.ndarray:
    m = len(x)
    y = np.concatenate([x, np.full((-m) % w, fill, x.dtype)]).reshape(-1, w)
    pre = acc.accumulate(y, 1).ravel()
    suf = acc.accumulate(y[:, ::-1], 1)[:, ::-1].ravel()
    return acc(suf[: m - w + 1], pre[w - 1 : m])


def anchors(c: Chunk, span: Spans) -> tuple[np.ndarray, np.ndarray]:
    """Places and rows of anchors with SIDE bytes of their text on either side."""
    n = len(c.data)
    if n < LENGTH:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    h = span.every(GRAM)
    least = _sliding(h, WINDOW, np.iinfo(U64).max, np.minimum)
    pad = np.zeros(WINDOW - 1, U64)
    high = _sliding(np.concatenate([pad, least, pad]), WINDOW, U64(0), np.maximum)
    at = np.flatnonzero(high[: len(h)] == h)
    row = c.owner(at)
    ok = (at - SIDE >= c.off[row]) & (at + SIDE <= c.off[row + 1])
    return at[ok], row[ok]


def _batch(kind: int, bucket, payload) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.full(len(payload), kind, np.int32)), pa.array(np.asarray(bucket, np.int32)), pa.array(payload, pa.binary())], names=["kind", "bucket", "payload"])


def _settle(rec: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """One record for each (key, around), marked when there are more; and the spans of all that are repeated."""
    rec = rec[np.lexsort((rec["at"], rec["row"], rec["around"], rec["key"]))]
    new = np.ones(len(rec), bool)
    new[1:] = (rec["key"][1:] != rec["key"][:-1]) | (rec["around"][1:] != rec["around"][:-1])
    at = np.flatnonzero(new)
    size = np.diff(np.append(at, len(rec)))
    # a record marked by its task has its own span out already
    many = (size > 1) | (np.add.reduceat(rec["many"].astype(np.int64), at) > 0 if len(at) else size > 1)
    out = np.repeat(many, size) & ~rec["many"]
    spans = np.empty(int(out.sum()), SPAN)
    spans["row"], spans["lo"], spans["hi"] = rec["row"][out], rec["at"][out] - SIDE - LEFT, rec["at"][out] - SIDE
    one = rec[at].copy()
    one["many"] = many
    return one, spans


def repeated_anchors(docs: DataFrame) -> DataFrame:
    """Packed rows: kind 0, settled spans; kind 1, one anchor for each surrounding of the keys that have several."""
    n = parts(docs.select("text"), 8)

    def emit(batches):
        held, size = [], 0

        def give():
            rec, spans = _settle(np.concatenate(held))
            b = bucket_of(rec["key"], n)
            order = np.argsort(b, kind="stable")
            b, rec, cuts = b[order], rec[order], edges(b[order])
            for lo in range(0, len(cuts) - 1, 512):
                p = cuts[lo : lo + 513]
                yield _batch(1, b[p[:-1]], [pack(rec[x:y]) for x, y in zip(p[:-1], p[1:], strict=True)])
            for lo in range(0, len(spans), 65536):
                yield _batch(0, [int(spans["row"][lo]) % n], [spans[lo : lo + 65536].tobytes()])

        for c in chunks(batches):
            span = Spans(c.data)
            at, row = anchors(c, span)
            if not len(at):
                continue
            lo, hi = np.maximum(at - SIDE - LEFT, c.off[row]), np.minimum(at + SIDE + RIGHT, c.off[row + 1])
            rec = np.empty(len(at), REC)
            rec["key"] = span.hash(at - SIDE, at + SIDE)
            rec["around"] = fmix(span.hash(lo, hi) ^ ((at - lo).astype(U64) * MIX_A))
            rec["row"], rec["at"], rec["many"] = c.rows.column("row").to_numpy()[row], at - c.off[row], False
            held.append(rec)
            size += len(rec)
            if size >= 400_000:
                yield from give()
                held, size = [], 0
        if size:
            yield from give()

    def meet(batches):
        recs = []
        for b in batches:
            for kind, x in zip(b.column("kind").to_pylist(), b.column("payload"), strict=True):
                if kind:
                    recs.append(unpack_columns(x.as_py()))
                else:
                    yield _batch(0, [0], [x.as_py()])
        if recs:
            one, spans = _settle(np.concatenate(recs))
            for lo in range(0, len(spans), 65536):
                yield _batch(0, [0], [spans[lo : lo + 65536].tobytes()])
            cuts = edges(one["key"])
            several = one[np.repeat(np.diff(cuts) > 1, np.diff(cuts))]
            if len(several):
                yield _batch(1, [0], [several.tobytes()])
            del recs, one, spans, several
        trim()

    packed = _keyed(docs).select("row", "text").mapInArrow(emit, "kind int, bucket int, payload binary").repartitionById(n, F.col("bucket"))
    return cut(packed.mapInArrow(meet, "kind int, bucket int, payload binary"))


def pack(rec: np.ndarray) -> bytes:
    """Column after column, in row order, so that the shuffle's codec sees the repeats; six bytes of the surroundings' hash."""
    rec = rec[np.lexsort((rec["at"], rec["row"]))]
    around = np.ascontiguousarray(rec["around"]).view(np.uint8).reshape(-1, 8)[:, :6]
    return b"".join([np.ascontiguousarray(rec["key"]).tobytes(), around.tobytes(), np.ascontiguousarray(rec["row"]).tobytes(), np.ascontiguousarray(rec["at"]).tobytes(), np.ascontiguousarray(rec["many"]).tobytes()])


def unpack_columns(x: bytes) -> np.ndarray:
    n = len(x) // 27
    rec, raw = np.empty(n, REC), np.frombuffer(x, np.uint8)
    rec["key"] = raw[: 8 * n].view(U64)
    around = np.zeros((n, 8), np.uint8)
    around[:, :6] = raw[8 * n : 14 * n].reshape(n, 6)
    rec["around"] = around.view(U64).ravel()
    rec["row"] = np.frombuffer(x, np.int64, n, 14 * n)
    rec["at"] = np.frombuffer(x, np.int32, n, 22 * n)
    rec["many"] = np.frombuffer(x, bool, n, 26 * n)
    return rec


# ---------------------------------------------------------------- edges of repeats


def _padded(parts_: list[bytes], width: int) -> tuple[np.ndarray, np.ndarray]:
    size = np.array([len(p) for p in parts_], np.int64)
    flat = np.frombuffer(b"".join(parts_), np.uint8)
    out = np.zeros((len(parts_), width), np.uint8)
    row = np.repeat(np.arange(len(parts_)), size)
    out[row, np.arange(len(flat)) - np.repeat(np.cumsum(size) - size, size)] = flat
    return out, size


def sorted_order(texts: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order of byte strings through the suffix array of their blocks, and the common bytes of neighbours."""
    m, width = texts.shape
    count = -(-width // BLOCK)
    wide = np.zeros((m, count * BLOCK), np.uint8)
    wide[:, :width] = texts
    cells = np.zeros((m, count, 8), np.uint8)
    cells[:, :, :BLOCK] = wide.reshape(m, count, BLOCK)
    cells[:, :, 7] = np.clip(size[:, None] - BLOCK * np.arange(count), 0, BLOCK)  # fewer bytes sort first
    block = cells.reshape(m, count * 8).view(">u8").astype(U64)
    used = cells[:, :, 7] > 0
    flow = np.ones((m, count + 1), bool)
    flow[:, :count] = used
    symbols = np.zeros((m, count + 1), U64)  # 0 parts the strings
    symbols[:, :count] = block
    flat = symbols[flow]
    start = np.cumsum(flow.sum(1)) - flow.sum(1)
    rank = np.empty(len(flat), np.int64)
    rank[suffix_array(flat)] = np.arange(len(flat))
    order = np.argsort(rank[start])
    a, b = texts[order[:-1]], texts[order[1:]]
    differ = a != b
    common = np.where(differ.any(1), differ.argmax(1), width)
    return order, np.minimum(common, np.minimum(size[order[:-1]], size[order[1:]]))


def repeated_starts(key: np.ndarray, left: list[bytes], right: list[bytes]) -> np.ndarray:
    """(anchor, LEFT + 1) flags: whether the string that starts that many bytes before the anchor's side occurs at another anchor of the key.
    left parts are given in reverse."""
    m = len(key)
    out = np.zeros((m, LEFT + 1), bool)
    if m < 2:
        return out
    lt, ln = _padded(left, LEFT)
    rt, rn = _padded(right, RIGHT)
    lo, lc = sorted_order(lt, ln)
    ro, rc = sorted_order(rt, rn)
    _, kid = np.unique(key, return_inverse=True)
    for d in range(LEFT + 1):
        has = (ln >= d) & (rn >= RIGHT - d)
        lid, rid = np.empty(m, np.int64), np.empty(m, np.int64)
        lid[lo] = np.concatenate([[0], np.cumsum(lc < d)])
        rid[ro] = np.concatenate([[0], np.cumsum(rc < RIGHT - d)])
        who = np.flatnonzero(has)
        order = who[np.lexsort((rid[who], lid[who], kid[who]))]
        if len(order) < 2:
            continue
        a, b = order[:-1], order[1:]
        same = (kid[a] == kid[b]) & (lid[a] == lid[b]) & (rid[a] == rid[b])
        out[a[same], d] = out[b[same], d] = True
    return out


def edge_spans(docs: DataFrame, packed: DataFrame) -> DataFrame:
    """Packed spans of the strings that repeat at the edges."""
    n = parts(docs.select("text"), 3)

    def open_up(batches):
        for b in batches:
            for x in b.column("payload"):
                r = np.frombuffer(x.as_buffer(), REC)
                yield pa.RecordBatch.from_arrays([pa.array(r["row"]), pa.array(r["at"]), pa.array(r["key"].view(np.int64)), pa.array(r["many"])], names=["row", "at", "key", "many"])

    need = cut(packed.where("kind = 1").select("payload").mapInArrow(open_up, "row bigint, at int, key bigint, many boolean"))
    lists = need.groupBy("row").agg(F.collect_list(F.struct("at", "key", "many")).alias("need"))
    if need.count() <= SMALL:  # about 40 bytes each
        lists = F.broadcast(lists)

    def bytes_around(batches):
        for c in chunks(batches):
            rows, keys, ats, manys, lefts, rights = [], [], [], [], [], []
            seen = set()
            for i, (row, need_) in enumerate(zip(c.rows.column("row").to_pylist(), c.rows.column("need").to_pylist(), strict=True)):
                raw = c.bytes(i)
                for x in need_:
                    at = x["at"]
                    if (row, at) in seen:
                        continue
                    seen.add((row, at))
                    rows.append(row)
                    ats.append(at)
                    keys.append(x["key"])
                    manys.append(x["many"])
                    lefts.append(raw[max(0, at - SIDE - LEFT) : at - SIDE][::-1])
                    rights.append(raw[at + SIDE : at + SIDE + RIGHT])
            yield pa.RecordBatch.from_arrays([pa.array(rows, pa.int64()), pa.array(ats, pa.int32()), pa.array(keys, pa.int64()), pa.array(manys, pa.bool_()), pa.array(lefts, pa.binary()), pa.array(rights, pa.binary())], names=["row", "at", "key", "many", "l", "r"])

    got = _keyed(docs).join(lists, "row").select("row", "text", "need").mapInArrow(bytes_around, "row bigint, at int, key bigint, many boolean, l binary, r binary")

    def compare(batches):
        t = pa.Table.from_batches(batches) if (batches := [b for b in batches if b.num_rows]) else None
        if t is None:
            return
        key = t["key"].to_numpy()
        flag = repeated_starts(key, t["l"].to_pylist(), t["r"].to_pylist())
        flag[t["many"].to_numpy(zero_copy_only=False)] = False  # settled already
        wide = np.zeros((len(key), LEFT + 3), np.int8)
        wide[:, 1:-1] = flag
        step = np.diff(wide, axis=1)
        row, first = np.nonzero(step == 1)
        last = np.nonzero(step == -1)[1] - 1
        at = t["at"].to_numpy()[row]
        spans = np.empty(len(row), SPAN)
        spans["row"], spans["lo"], spans["hi"] = t["row"].to_numpy()[row], at - SIDE - last, at - SIDE - first
        del t, flag, wide
        trim()
        for lo in range(0, len(spans), 65536):
            yield _batch(0, [0], [spans[lo : lo + 65536].tobytes()])

    return got.repartition(n, "key").mapInArrow(compare, "kind int, bucket int, payload binary").select("payload")


def repeats(docs: DataFrame) -> DataFrame:
    """(row, starts): for rows with repeated strings, merged ranges (lo, hi) of the places where such strings start; lo may be negative and hi too far, to be cut to the text."""
    tune(docs.sparkSession)
    n = parts(docs.select("text"), 64)
    packed = repeated_anchors(docs)
    spans = packed.where("kind = 0").select("payload").union(edge_spans(docs, packed))

    def deal(batches):
        for b in batches:
            for x in b.column("payload"):
                r = np.frombuffer(x.as_buffer(), SPAN)
                own = bucket_of(fmix(r["row"].view(U64) if r["row"].flags.c_contiguous else np.ascontiguousarray(r["row"]).view(U64)), n)
                order = np.argsort(own, kind="stable")
                own, r, at = own[order], r[order], edges(own[order])
                yield pa.RecordBatch.from_arrays([pa.array(own[at[:-1]].astype(np.int32)), pa.array([r[a:z].tobytes() for a, z in zip(at[:-1], at[1:], strict=True)], pa.binary())], names=["bucket", "payload"])

    def merge(batches):
        got = [np.frombuffer(x.as_buffer(), SPAN) for b in batches for x in b.column("payload")]
        if not got:
            return
        r = np.unique(np.concatenate(got))
        r = r[np.lexsort((r["lo"], r["row"]))]
        new = np.ones(len(r), bool)
        # ranges of a row in order; one begins anew where it starts after the highest end so far
        wall = np.where(np.concatenate([[True], r["row"][1:] != r["row"][:-1]]))[0]
        size = np.diff(np.append(wall, len(r)))
        base = np.repeat(np.arange(len(wall), dtype=np.int64) << 33, size)
        top = np.maximum.accumulate(base + r["hi"])
        new[1:] = (base[1:] + r["lo"][1:] > top[:-1] + 1) | (r["row"][1:] != r["row"][:-1])
        at = np.flatnonzero(new)
        out = np.empty((len(at), 2), np.int32)
        out[:, 0] = r["lo"][at]
        out[:, 1] = (top - base)[np.append(at[1:], len(r)) - 1]
        rows = r["row"][at]
        cuts = edges(rows)
        yield pa.RecordBatch.from_arrays([pa.array(rows[cuts[:-1]]), pa.array([out[a:z].tobytes() for a, z in zip(cuts[:-1], cuts[1:], strict=True)], pa.binary())], names=["row", "starts"])

    return cut(spans.mapInArrow(deal, "bucket int, payload binary").repartitionById(n, F.col("bucket")).mapInArrow(merge, "row bigint, starts binary"))


def covered(starts: bytes | None, n: int) -> list[tuple[int, int]]:
    """Maximal runs of removed bytes of a text of n bytes."""
    out: list[tuple[int, int]] = []
    for lo, hi in np.frombuffer(starts, np.int32).reshape(-1, 2).tolist() if starts else ():
        lo, hi = max(lo, 0), min(hi, n - LENGTH)
        if lo <= hi:
            if out and lo <= out[-1][1]:
                out[-1] = (out[-1][0], max(out[-1][1], hi + LENGTH))
            else:
                out.append((lo, hi + LENGTH))
    return out


def remove(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, removed (start, end) runs, kept bytes' SHA-256 and the kept bytes, for every row."""
    found = hinted(repeats(docs))
    kind = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))

    def run(batches):
        for c in chunks(batches):
            runs, kept = [], []
            for i, s in enumerate(c.rows.column("starts").to_pylist()):
                raw = c.bytes(i)
                spans = covered(s, len(raw))
                at, out = 0, []
                for a, z in spans:
                    out.append(raw[at:a])
                    at = z
                kept.append(b"".join([*out, raw[at:]]) if spans else raw)
                runs.append([{"start": a, "end": z} for a, z in spans])
            sha = [hashlib.sha256(x).hexdigest() for x in kept]
            yield pa.RecordBatch.from_arrays([c.rows.column("doc_id"), pa.array(np.diff(c.off)), pa.array(runs, kind), pa.array(sha), pa.array(kept, pa.binary())], names=["doc_id", "n_bytes", "runs", "kept_sha256", "kept"])

    return _keyed(docs).join(found, "row", "left").select("doc_id", "text", "starts").mapInArrow(run, "doc_id bigint, n_bytes bigint, runs array<struct<start: bigint, end: bigint>>, kept_sha256 string, kept binary")


def digest(removed: DataFrame) -> DataFrame:
    gone = F.aggregate("runs", F.lit(0).cast("bigint"), lambda s, r: s + r["end"] - r["start"])
    return removed.select("doc_id", "n_bytes", gone.alias("n_removed"), F.size("runs").cast("bigint").alias("n_spans"), "kept_sha256")
