"""Quality rules with cross-document line frequency.

Text statistics and the words of common lines come from one pass over each text, so each row is judged
by itself, whatever ids rows share.  Line frequency hashes normalised lines (blanks trimmed and squeezed, ASCII lower
case, digits as one class), counts the distinct documents of each host that hold a
line, removes lines above the limits, and rejects a document when too little is left.

A line is above the limits when at least ``min_docs`` documents of the host hold it,
however large the host; ``min_share`` of the host's documents can be asked for besides.
The set grows with the corpus: it is broadcast only under ``BROADCAST_BYTES``.  Beyond,
the most frequent lines of that size are, and the others, each in few documents, are
joined by shuffle.  Counts leave a batch already combined, so a line that every document
holds reaches its bucket once a batch.

Defined results: a null text has no words and fails the base rules; a null source is
a host of its own; repeated rows count as documents of their own; lines without a
word are never counted nor removed.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import IS_WORD, LOWER, MIX_A, PACKED, Chunk, Packer, Spans, by_bucket, chunks, cut, edges, fmix, grams, hash_bytes, ids_and_text, parts, per_row, powers, tune, unpack

#: The signs that the symbol rule counts.
SYMBOLS = b"#*$%&|<>"
IS_SYMBOL = np.zeros(256, bool)
IS_SYMBOL[list(SYMBOLS)] = True
BROADCAST_BYTES = 8 << 20
REC = np.dtype([("key", "<u8"), ("host", "<u8"), ("docs", "<i4")])


def repeated_words(chunk: Chunk, word_hash: np.ndarray, row: np.ndarray, n: int = 5) -> np.ndarray:
    """For each row, the words inside n-word windows that its text holds twice or more."""
    g = grams(word_hash, n)
    at = np.flatnonzero(row[: len(g)] == row[n - 1 :][: len(g)]) if len(g) else np.zeros(0, np.int64)
    key = fmix(g[at] + (row[at].astype(np.uint64) + np.uint64(1)) * MIX_A)
    order = np.argsort(key)
    k = key[order]
    same = np.zeros(len(k), bool)
    same[1:] = k[1:] == k[:-1]
    same[:-1] |= same[1:]
    cover = np.zeros(len(row) + 1, np.int32)
    hit = at[order[same]]
    np.add.at(cover, hit, 1)
    np.add.at(cover, hit + n, -1)
    inside = np.cumsum(cover)[: len(row)] > 0
    return per_row(row[inside], chunk.n)


COUNTS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]


def row_counts(c: Chunk) -> list[np.ndarray]:
    """The five counts of the base rules, for each row of a chunk."""
    s, e, row = c.runs(IS_WORD[c.data])
    span = Spans(c.data)
    words = per_row(row, c.n)
    points = np.concatenate([[0], np.cumsum(IS_WORD[c.data] & ((c.data & 0xC0) != 0x80))])
    signs = np.concatenate([[0], np.cumsum(IS_SYMBOL[c.data])])
    ls, le, lrow, _ = c.lines()
    full = np.searchsorted(s, le) > np.searchsorted(s, ls)
    lrow = lrow[full]
    key = fmix(span.hash(ls[full], le[full]) + (lrow.astype(np.uint64) + np.uint64(1)) * MIX_A)
    _, first = np.unique(key, return_index=True)
    dup = per_row(lrow, c.n) - per_row(lrow[first], c.n)
    out = (words, points[c.off[1:]] - points[c.off[:-1]], signs[c.off[1:]] - signs[c.off[:-1]], dup, repeated_words(c, span.hash(s, e), row))
    return [x.astype(np.int64) for x in out]


def normal_lines(c: Chunk):
    """Hash, row, number and words of each line with a word; hashes ignore case, digits' values and blanks."""
    data = LOWER[c.data]
    data[(data >= 0x30) & (data <= 0x39)] = 0x30
    s, e, wrow = c.runs(IS_WORD[data])
    wh = Spans(data).hash(s, e)
    ls, le, lrow, no = c.lines()
    a, b = np.searchsorted(s, ls), np.searchsorted(s, le)
    full = b > a
    a, b, lrow, no = a[full], b[full], lrow[full], no[full]
    # a polynomial over word hashes: prefix sums again, here over words
    p, inv = powers(len(wh) + 1)
    total = np.zeros(len(wh) + 1, np.uint64)
    np.cumsum(wh * p[: len(wh)], out=total[1:])
    return fmix((total[b] - total[a]) * inv[a] + (b - a).astype(np.uint64)), lrow, no, b - a


def _hosts(c: Chunk) -> np.ndarray:
    names = c.rows.column("source").dictionary_encode()
    code = np.array([hash_bytes(x.encode()) for x in names.dictionary.to_pylist()] + [7], np.uint64)
    return code[pc.fill_null(names.indices, len(code) - 1).to_numpy(zero_copy_only=False)]


def common_lines(docs: DataFrame, min_docs: int, min_share: float) -> DataFrame:
    """(host, key, docs): lines above the limits."""
    src = docs.select("text", F.col("source").cast("string").alias("source"))
    n = parts(src.select("text"), 64)

    def emit(batches):
        pack = Packer(n, REC)
        for c in chunks(batches):
            key, row, _, _ = normal_lines(c)
            host = _hosts(c)[row]
            both = fmix(key ^ fmix(host))
            once = np.unique(np.stack([both, row.astype(np.uint64)]), axis=1, return_index=True)[1] if len(both) else np.zeros(0, np.int64)
            u, at, count = np.unique(both[once], return_index=True, return_counts=True)
            yield from pack.add(u, key=key[once][at], host=host[once][at], docs=count)
        yield from pack.flush()

    def total(batches):
        r = unpack(batches, REC)
        r = r[np.lexsort((r["host"], r["key"]))]
        at = edges(fmix(r["key"] ^ fmix(r["host"])))
        docs_of = np.add.reduceat(r["docs"].astype(np.int64), at[:-1]) if len(r) else np.zeros(0, np.int64)
        often = docs_of >= min_docs
        at = at[:-1][often]
        yield pa.RecordBatch.from_arrays([pa.array(r["host"][at].view(np.int64)), pa.array(r["key"][at].view(np.int64)), pa.array(docs_of[often])], names=["host", "key", "docs"])

    often = by_bucket(src.mapInArrow(emit, PACKED), n).mapInArrow(total, "host bigint, key bigint, docs bigint")

    def tally(batches):
        for b in batches:
            t = pa.table({"host": pa.array(_hosts(Chunk(b, "source")).view(np.int64))}).group_by("host").aggregate([("host", "count")])
            yield from t.rename_columns(["host", "in_host"]).to_batches()

    if min_share <= 0:
        return often
    hosts = src.select("source").mapInArrow(tally, "host bigint, in_host bigint").groupBy("host").agg(F.sum("in_host").alias("in_host"))
    return often.join(hosts, "host").where(F.col("docs") >= min_share * F.col("in_host")).select("host", "key", "docs")


def counted(docs: DataFrame, lines: DataFrame) -> DataFrame:
    """doc_id, the five counts, and removed, the words in lines above the limits, for every row."""
    src = ids_and_text(docs, F.col("source").cast("string").alias("source"))
    most = BROADCAST_BYTES // 16
    few = lines.count() <= most
    got = (lines if few else lines.orderBy(F.desc("docs"), "host", "key").limit(most)).select("host", "key").toPandas()
    held = docs.sparkSession.sparkContext.broadcast(np.sort(fmix(got["key"].to_numpy(np.int64).view(np.uint64) ^ fmix(got["host"].to_numpy(np.int64).view(np.uint64)))))
    counts = ", ".join(f"{k} bigint" for k in COUNTS)
    if few:

        def run(batches):
            for c in chunks(batches):
                key, row, _, words = normal_lines(c)
                bad = np.isin(fmix(key ^ fmix(_hosts(c)[row])), held.value)
                yield pa.RecordBatch.from_arrays([c.rows.column("doc_id"), *map(pa.array, row_counts(c)), pa.array(per_row(row, c.n, words * bad))], names=["doc_id", *COUNTS, "removed"])

        return src.mapInArrow(run, f"doc_id bigint, {counts}, removed bigint")

    def spread(batches):
        for c in chunks(batches):
            key, row, _, words = normal_lines(c)
            host = _hosts(c)[row]
            hit = np.isin(fmix(key ^ fmix(host)), held.value)
            # a row's counts, and what the frequent lines take, come as one record under a key of its own
            place = c.rows.column("row").to_numpy()
            own = fmix(place.view(np.uint64))
            rest = int((~hit).sum())
            none = lambda x: pa.concat_arrays([pa.nulls(rest, pa.int64()), pa.array(x)])  # noqa: B023, E731
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(np.concatenate([place[row[~hit]], place])), pa.array(np.concatenate([host[~hit], own]).view(np.int64)), pa.array(np.concatenate([key[~hit], own]).view(np.int64)),
                    pa.array(np.concatenate([words[~hit], per_row(row[hit], c.n, words[hit])]).astype(np.int64)), pa.array(np.arange(rest + c.n) >= rest),
                    pa.concat_arrays([pa.nulls(rest, pa.int64()), c.rows.column("doc_id")]), *map(none, row_counts(c)),
                ],
                names=["row", "host", "key", "words", "own", "doc_id", *COUNTS],
            )

    each = src.withColumn("row", F.monotonically_increasing_id()).mapInArrow(spread, f"row bigint, host bigint, key bigint, words bigint, own boolean, doc_id bigint, {counts}")
    each = each.join(lines.select("host", "key", F.lit(True).alias("common")), ["host", "key"], "left").where("own or common")
    return each.groupBy("row").agg(F.max("doc_id").alias("doc_id"), *(F.max(k).alias(k) for k in COUNTS), F.sum("words").alias("removed")).drop("row")


def assess(docs: DataFrame, min_docs: int = 10, min_share: float = 0.0, least_left: float = 0.3) -> DataFrame:
    """Base counts, base_failed, the words that line frequency leaves, and kept, for every row."""
    tune(docs.sparkSession)
    base = counted(docs, cut(common_lines(docs, min_docs, min_share)))
    left = F.col("n_words") - F.col("removed")
    failed = (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))
    return base.select("doc_id", *COUNTS, failed.alias("base_failed"), (~failed & (left >= least_left * F.col("n_words"))).alias("kept"), left.alias("n_left_words"))
