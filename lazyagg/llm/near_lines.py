"""Line deduplication by a deletion-neighbourhood join.

Lines are compared trimmed and in ASCII lower case, by code points.  A line with a word goes when an
earlier one (by document id, row, then place) is equal; one of at least ``min_chars`` also when
such a one of at least that length is at most ``edits`` (1 by default, or 2) edits away.  The judgement is
on the input, so the earliest always stays.

Lines within the bound share one of edits + 1 segments, cut by the shorter one's length, up to a shift of
the bound; lines whose segments no other line shares need no neighbourhood.  The rest send the
hashes of all texts that up to ``edits`` deletions leave.  In a group of equal variants, links go to the
earliest member that the kind of deletion allows, never to all:

* a line that is the variant itself is within the bound of all others;
* lines that lost one character at the same gap (with a bound of 2, at any gaps) are within it of each other;
* with a bound of 2, lines that lost two are where both gaps agree, or where they share a gap with one that lost one.

The edit distance of each link is verified on the texts.

Copies within a task are settled there: a task sends each distinct line, and each segment that it holds,
once per flush, and names the lines whose segment it has seen twice itself.  So neither a
line that a third of the documents hold nor a beginning that a third of the lines share gathers in one task.

A row is known by a hash of its id and text, so rows of one id, or of none, with different texts
are documents of their own and only rows equal in both count as one.

Defined results: a null text stays null and has no lines; lines without a word always stay; null ids come
last; among rows of one id, or of none, the hash decides which is earlier.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import IS_WORD, LOWER, MIX_A, MIX_B, NO_ID, ROLL, U64, Chunk, Spans, bucket_of, chunks, cut, edges, fmix, fresh, hinted, ids_and_text, ints, parts, powers, tune, unpack

EDITS, MIN_CHARS = 1, 24
LAST_ID = (1 << 63) - 1
REC = np.dtype([("line", "<u8"), ("doc", "<i8"), ("row", "<i8"), ("no", "<i4"), ("shared", "?")])
HALF = np.dtype([("key", "<u8"), ("line", "<u8")])
PLACE = np.dtype([("row", "<i8"), ("no", "<i4")])
#: Candidate lines up to this number are known to every task by hash; more meet by a join.
KNOWN = 1_000_000


def _keyed(docs: DataFrame) -> DataFrame:
    src = ids_and_text(docs)
    return src.select("doc_id", "text", F.xxhash64("doc_id", "text").alias("row"))


def _ids(c: Chunk) -> tuple[np.ndarray, np.ndarray]:
    """Ids for the order, null ones last, and row hashes."""
    d = ints(c.rows, "doc_id")
    return np.where(d == NO_ID, LAST_ID, d), ints(c.rows, "row")


def tidy_lines(c: Chunk, min_chars: int):
    """Lower-cased bytes and, for each line long enough: start and end without outer blanks, row, number, code points."""
    data = LOWER[c.data]
    ws, we, _ = c.runs(IS_WORD[data])
    s, e, row, no = c.lines()
    a, b = np.searchsorted(ws, s), np.searchsorted(ws, e)
    ok = b > a
    s, e, row, no = ws[a[ok]], we[b[ok] - 1], row[ok], no[ok]
    lead = np.concatenate([[0], np.cumsum((data & 0xC0) != 0x80)])
    n = lead[e] - lead[s]
    ok = n >= min_chars
    return data, s[ok], e[ok], row[ok], no[ok], n[ok], lead


def _batch(kind: int, bucket, payload) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.full(len(payload), kind, np.int32)), pa.array(np.asarray(bucket, np.int32)), pa.array(payload, pa.binary())], names=["kind", "bucket", "payload"])


def _dealt(kind: int, rec: np.ndarray, by: np.ndarray, n: int):
    b = bucket_of(by, n)
    order = np.argsort(b, kind="stable")
    b, rec, at = b[order], rec[order], edges(b[order])
    for lo in range(0, len(at) - 1, 512):
        p = at[lo : lo + 513]
        yield _batch(kind, b[p[:-1]], [rec[x:y].tobytes() for x, y in zip(p[:-1], p[1:], strict=True)])


def segments(cps: np.ndarray, edits: int, min_chars: int):
    """(line, start, length, tag) of the code points whose equality two lines within the bound must share once.

    A class is the length of a pair's shorter line; each line takes part in its own class and in those of lines up to ``edits`` shorter."""
    every = np.arange(len(cps))
    for less in range(edits + 1):
        who = every[cps - less >= min_chars]
        cls = cps[who] - less
        size = cls // (edits + 1)
        for k in range(edits + 1):
            # the first counts from the start, the last from the end; those between may have moved
            if k == 0:
                starts = [np.zeros(len(who), np.int64)]
            elif k == edits:
                starts = [cps[who] - size]
            else:
                starts = [k * size + move for move in range(-edits, edits + 1)]
            for start in starts:
                ok = (start >= 0) & (start + size <= cps[who])
                yield who[ok], start[ok], size[ok], cls[ok] * 16 + k


def shared_lines(docs: DataFrame, min_chars: int, edits: int) -> DataFrame:
    """Packed hashes, by bucket, of the lines that share a segment with another line."""
    n = parts(docs.select("text"), 32)

    def emit(batches):
        held, size = [], 0

        def give():
            rec = np.unique(np.concatenate(held))
            at = edges(rec["key"])
            several = np.diff(at) > 1
            yield from _dealt(1, rec[at[:-1]], rec["key"][at[:-1]], n)  # one line stands for the task's
            both = np.unique(rec["line"][np.repeat(several, np.diff(at))])
            yield from _dealt(0, both, both, n)

        for c in chunks(batches):
            data, s, e, _, _, cps, lead = tidy_lines(c, min_chars)
            span = Spans(data)
            full = span.hash(s, e)
            starts = np.append(np.flatnonzero((data & 0xC0) != 0x80), len(data))
            for who, start, length, tag in segments(cps, edits, min_chars):
                rec, base = np.empty(len(who), HALF), lead[s[who]] + start
                rec["key"] = fmix(span.hash(starts[base], starts[base + length]) ^ (tag.astype(U64) * MIX_A))
                rec["line"] = full[who]
                held.append(rec)
                size += len(rec)
            if size >= 1_000_000:
                yield from give()
                held, size = [], 0
        if size:
            yield from give()

    def meet(batches):
        recs, lines = [], []
        for b in batches:
            for kind, x in zip(b.column("kind").to_pylist(), b.column("payload"), strict=True):
                (recs if kind else lines).append(np.frombuffer(x.as_buffer(), HALF if kind else U64))
        if recs:
            rec = np.unique(np.concatenate(recs))
            size = np.diff(edges(rec["key"]))
            lines.append(rec["line"][np.repeat(size > 1, size)])
        if lines and len(lines := np.unique(np.concatenate(lines))):
            yield from _dealt(1, lines, lines, n)

    packed = _keyed(docs).select("text").mapInArrow(emit, "kind int, bucket int, payload binary").repartitionById(n, F.col("bucket"))
    return cut(packed.mapInArrow(meet, "kind int, bucket int, payload binary"))


def placed_lines(docs: DataFrame, shared: DataFrame) -> DataFrame:
    """Packed rows: kind 0, places of exact repeats; kind 1, (line, first place) of each line that shares a segment."""
    n = parts(docs.select("text"), 32)

    def settle(rec: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The first place of each line, and the other places."""
        rec = rec[np.lexsort((rec["no"], rec["row"], rec["doc"], rec["line"]))]
        at = edges(rec["line"])
        head = np.repeat(rec[at[:-1]], np.diff(at))
        other = (rec["row"] != head["row"]) | (rec["no"] != head["no"])
        gone = np.empty(int(other.sum()), PLACE)
        gone["row"], gone["no"] = rec["row"][other], rec["no"][other]
        return rec[at[:-1]], gone

    def emit(batches):
        held, size = [], 0

        def give():
            rec, gone = settle(np.concatenate(held))
            yield from _dealt(1, rec, rec["line"], n)
            for lo in range(0, len(gone), 65536):
                yield _batch(0, [int(gone["row"][lo] % n)], [gone[lo : lo + 65536].tobytes()])

        for c in chunks(batches):
            data, s, e, row, no, _, _ = tidy_lines(c, 1)
            doc, own = _ids(c)
            rec = np.empty(len(s), REC)
            rec["line"], rec["doc"], rec["row"], rec["no"], rec["shared"] = Spans(data).hash(s, e), doc[row], own[row], no, False
            held.append(rec)
            size += len(rec)
            if size >= 800_000:
                yield from give()
                held, size = [], 0
        if size:
            yield from give()

    def meet(batches):
        recs, known = [], []
        for b in batches:
            for kind, x in zip(b.column("kind").to_pylist(), b.column("payload"), strict=True):
                if kind == 1:
                    recs.append(np.frombuffer(x.as_buffer(), REC))
                elif kind == 2:
                    known.append(np.frombuffer(x.as_buffer(), U64))
                else:
                    yield _batch(0, [0], [x.as_py()])
        if recs:
            one, gone = settle(np.concatenate(recs))
            if len(gone):
                yield _batch(0, [0], [gone.tobytes()])
            if known:
                one = one[np.isin(one["line"], np.concatenate(known))]
                if len(one):
                    yield _batch(1, [0], [one.tobytes()])

    lines = _keyed(docs).mapInArrow(emit, "kind int, bucket int, payload binary")
    both = lines.union(shared.select(F.lit(2).alias("kind"), "bucket", "payload"))
    return cut(both.repartitionById(n, F.col("bucket")).mapInArrow(meet, "kind int, bucket int, payload binary"))


def _rows(kind: int, packed: DataFrame) -> DataFrame:
    def run(batches):
        for b in batches:
            r = unpack([b], REC if kind else PLACE)
            cols = [pa.array(r["row"]), pa.array(r["no"])] + ([pa.array(r["doc"]), pa.array(r["line"].view(np.int64))] if kind else [])
            yield pa.RecordBatch.from_arrays(cols, names=["row", "no", "doc", "line"][: len(cols)])

    return packed.where(f"kind = {kind}").select("payload").mapInArrow(run, "row bigint, no int" + ", doc bigint, line bigint" * kind)


def variants(text: str, edits: int = EDITS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of a text and of it without up to ``edits`` code points; the gaps in what is left, -1 for none."""
    cp = np.frombuffer(text.encode("utf-32-le"), np.uint32).astype(U64)
    n = len(cp)
    p, inv = powers(n + 2)
    total = np.concatenate([[U64(0)], np.cumsum(fmix(cp * MIX_B + U64(1)) * p[:n])])
    none = np.full(1, -1, np.int32)
    raw, size, g, h = [total[n:]], [n], [none], [none]
    one = np.arange(n)
    raw.append(total[:n] + (total[n] - total[1:]) * inv[1])
    size.append(n - 1)
    g.append(one)
    h.append(np.full(n, -1))
    if edits > 1 and n > 1:
        i, j = np.triu_indices(n, 1)
        raw.append(total[i] + (total[j] - total[i + 1]) * inv[1] + (total[n] - total[j + 1]) * inv[2])
        size.append(n - 2)
        g.append(i)
        h.append(j - 1)
    key = np.concatenate([fmix(r * U64(ROLL) + U64(max(k, 0))) for r, k in zip(raw, size, strict=True)])
    return key, np.concatenate(g).astype(np.int32), np.concatenate(h).astype(np.int32)


VAR = np.dtype([("key", "<u8"), ("g", "<i4"), ("h", "<i4"), ("line", "<i8"), ("doc", "<i8"), ("row", "<i8"), ("no", "<i4")])


def _earliest(key: np.ndarray, rank: np.ndarray, ask: np.ndarray) -> np.ndarray:
    """The least rank of each asked key; a great number where it has none."""
    none = np.iinfo(np.int64).max
    if not len(key):
        return np.full(len(ask), none)
    order = np.lexsort((rank, key))
    key, rank = key[order], rank[order]
    at = edges(key)[:-1]
    key, rank = key[at], rank[at]
    pos = np.minimum(np.searchsorted(key, ask), len(key) - 1)
    return np.where(key[pos] == ask, rank[pos], none)


def group_links(rec: np.ndarray, edits: int) -> tuple[np.ndarray, np.ndarray]:
    """(line, earlier line) links among variants, by the kinds of deletion that stay within the bound."""
    lines, first = np.unique(rec["line"], return_index=True)
    head = rec[first]
    rank_of = np.empty(len(lines), np.int64)
    by_rank = np.lexsort((head["no"], head["row"], head["doc"]))
    rank_of[by_rank] = np.arange(len(lines))
    rank = rank_of[np.searchsorted(lines, rec["line"])]
    lost = (rec["g"] >= 0).astype(int) + (rec["h"] >= 0)
    v = rec["key"]
    at = lambda gap: fmix(v ^ fmix(gap.astype(np.int64).view(U64) + U64(5)))
    one, two = lost == 1, lost == 2
    g, h = at(rec["g"]), at(rec["h"])
    out = []

    def link(who: np.ndarray, ask: np.ndarray, key: np.ndarray, of: np.ndarray):
        best = _earliest(key, of, ask)
        ok = best < rank[who]
        out.append(np.stack([rank[who][ok], best[ok]]))

    every, own = np.arange(len(rec)), lost == 0
    i1, i2 = every[one], every[two]
    link(every, v, v[own], rank[own])
    link(every[own], v[own], v[~own], rank[~own])
    if edits == 1:
        link(i1, g[one], g[one], rank[one])
    else:
        link(i1, v[one], v[one], rank[one])
        both = fmix(g + U64(3) * h)
        link(i2, both[two], both[two], rank[two])
        link(i2, g[two], g[one], rank[one])
        link(i2, h[two], g[one], rank[one])
        link(i1, g[one], np.concatenate([g[two], h[two]]), np.concatenate([rank[two], rank[two]]))
    pair = np.unique(np.concatenate(out, axis=1), axis=1)
    names = lines[by_rank]
    return names[pair[0]], names[pair[1]]


def near_links(lines: DataFrame, edits: int = EDITS) -> DataFrame:
    """(line, doc, row, no, text) of distinct lines -> (line, other): other is earlier and shares a variant."""
    n = parts(lines, 4)

    def emit(batches):
        held, size = [], 0
        for b in batches:
            for line, doc, row, no, text in zip(*(b.column(k).to_pylist() for k in ("line", "doc", "row", "no", "text")), strict=True):
                key, g, h = variants(text, edits)
                rec = np.empty(len(key), VAR)
                rec["key"], rec["g"], rec["h"], rec["line"], rec["doc"], rec["row"], rec["no"] = key, g, h, line, doc, row, no
                held.append(rec)
                size += len(rec)
                if size >= 500_000:
                    rec = np.concatenate(held)
                    yield from _dealt(0, rec, rec["key"], n)
                    held, size = [], 0
        if size:
            rec = np.concatenate(held)
            yield from _dealt(0, rec, rec["key"], n)

    def meet(batches):
        rec = unpack(batches, VAR)
        size = np.diff(edges(np.sort(rec["key"])))
        if len(size) and size.max() > 1:
            a, b = group_links(rec, edits)
            yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["line", "other"])

    return lines.mapInArrow(emit, "kind int, bucket int, payload binary").repartitionById(n, F.col("bucket")).mapInArrow(meet, "line bigint, other bigint").distinct()


def repeats(docs: DataFrame, min_chars: int = MIN_CHARS, edits: int = EDITS) -> DataFrame:
    """(row, gone): the sorted numbers of the lines to remove, for rows that have some."""
    if edits not in (1, 2):
        raise ValueError("the bound is one or two edits")
    spark = docs.sparkSession
    tune(spark)
    packed = placed_lines(docs, shared_lines(docs, min_chars, edits))
    cand = cut(_rows(1, packed).groupBy("line").agg(F.min(F.struct("doc", "row", "no")).alias("at")).select("line", "at.doc", "at.row", "at.no"))
    known = None
    if cand.count() <= KNOWN:
        known = spark.sparkContext.broadcast(np.sort(cand.select("line").toPandas()["line"].to_numpy(np.int64)))

    def texts(batches):
        for c in chunks(batches):
            data, s, e, row, no, _, _ = tidy_lines(c, min_chars)
            h, (doc, own) = Spans(data).hash(s, e).view(np.int64), _ids(c)
            if known is not None and len(known.value):
                at = np.minimum(np.searchsorted(known.value, h), len(known.value) - 1)
                ok = known.value[at] == h
            else:
                ok = np.full(len(h), known is None)
            raw = data.tobytes()
            k = np.flatnonzero(ok)
            yield pa.RecordBatch.from_arrays([pa.array(h[k]), pa.array(doc[row[k]]), pa.array(own[row[k]]), pa.array(no[k].astype(np.int32)), pa.array([raw[a:b].decode("utf-8", "replace") for a, b in zip(s[k].tolist(), e[k].tolist(), strict=True)], pa.string())], names=["line", "doc", "row", "no", "text"])

    lines = _keyed(docs).mapInArrow(texts, "line bigint, doc bigint, row bigint, no int, text string")
    lines = cut(lines.join(cand, ["line", "doc", "row", "no"]).dropDuplicates(["line"]))
    text = lines.select("line", "text")
    links = near_links(lines, edits).join(text, "line").join(text.select(F.col("line").alias("other"), F.col("text").alias("other_text")), "other")
    near = links.where(F.levenshtein("text", "other_text", edits) >= 0).select("line").distinct().join(cand, "line").select("row", "no")
    return _rows(0, packed).union(near).groupBy("row").agg(F.array_sort(F.collect_set("no")).alias("gone"))


def _applied(docs: DataFrame, min_chars: int, edits: int) -> tuple[DataFrame, str]:
    """The documents with the numbers of the lines to remove, in a column of a name that they lack."""
    row, name = fresh(docs, "row"), fresh(docs, "gone")
    gone = hinted(cut(repeats(docs, min_chars, edits).select(F.col("row").alias(row), F.col("gone").alias(name))))
    return docs.join(gone, F.xxhash64(F.col("doc_id").cast("bigint"), F.col("text").cast("string")) == F.col(row), "left"), name


def _rest(text, gone):
    left = F.filter(F.split(text, "\n", -1), lambda x, i: ~F.array_contains(gone, i))
    return F.when(gone.isNull(), text).otherwise(F.array_join(left, "\n"))


def drop_lines(docs: DataFrame, min_chars: int = MIN_CHARS, edits: int = EDITS) -> DataFrame:
    """The documents without repeated lines; one that loses lines and keeps no word goes.  All columns stay."""
    full, name = _applied(docs, min_chars, edits)
    gone = F.col(name)
    full = full.withColumn("text", _rest(F.col("text"), gone))
    return full.where(gone.isNull() | F.col("text").rlike(r"[^\x20\x09-\x0D]")).select(*docs.columns)


def report(docs: DataFrame, min_chars: int = MIN_CHARS, edits: int = EDITS) -> DataFrame:
    """doc_id, n_lines, n_removed and the hash of the remaining text, for every row."""
    full, name = _applied(ids_and_text(docs), min_chars, edits)
    rest = F.coalesce(_rest(F.col("text"), F.col(name)), F.lit(""))
    return full.select(
        "doc_id", F.coalesce(F.size(F.split("text", "\n", -1)), F.lit(0)).cast("bigint").alias("n_lines"),
        F.coalesce(F.size(name), F.lit(0)).cast("bigint").alias("n_removed"), F.sha2(rest.cast("binary"), 256).alias("kept_sha256"),
    )
