"""Exact Jaccard join of word-shingle sets, as a metric-space join.

Jaccard distance is a metric, so a pivot p splits a set of documents into Voronoi regions,
and a document whose distance to p exceeds that to its own pivot by at most twice the bound
is copied to p's region: no pair is lost.  Documents of a corpus at large are all about
distance 1 apart, where no pivot tells them apart; so an exact first split comes before
the pivots:

1. Sets of size a that can have a partner at the bound differ in at most k shingles.  Dealing the
   shingles to k + 1 + spare parts by hash leaves at least spare + 1 parts equal, so partners
   share the sum over a part.  Each size class has its own k; larger partners join the class
   below.  Parts that are empty, or hold nothing but common shingles, count only for documents with
   more than ``spare`` of them: any other partner shares a better part.  That holds for any fixed set of
   common shingles, so a sample of documents names them; it decides the speed, not the result.
   One shared part is often chance, and such links connect more of a corpus the larger it is. So sets drop out
   that share fewer parts with any others than partners must share (``spare`` + 1, less the parts not sent), and what is left
   is counted by pair; only keys of more than ``GROUP`` sets that are left connect all of theirs at once.
   Keys of more than ``HOT`` sets of a task are sent once and the rest kept as links, so a hot group stays small.
2. Connected candidates are points of one space.  A space of up to ``MEMBERS`` sets is joined in one task:
   rarest-shingle prefixes split it further, exactly, then Voronoi regions around pivots with
   triangle-inequality windows are joined recursively, and small ones pairwise.
3. A larger space is split across tasks by the same rule.  A few pivots meet the members in salted parts;
   each member is linked to the pivots within the bound, and where the windows part a space (copies stay under
   ``COPIES`` times the members) it is copied to each region whose pivot is at most twice the bound
   farther than its own; regions are spaces of their own.  Members of pivots that such links connect are
   known to be one, so what is left to compare are those outside the largest known group; the next
   pivots come from them.  Once they fit a task, or after ``ROUNDS``, they meet blocks of all members.
   Families of texts that drifted apart are connected by shared parts though few of them are within the bound, and
   pivots part none of it.  So what is large after the first pivots is split by parity sketches: two sets'
   sketches differ in at most as many bits as the sets in shingles, so every pair within the bound
   stays together, and only sketches (at most half a byte a shingle, or one word) are copied to blocks.

Documents of equal sets are one point; sets are told apart by 64-bit fingerprints, rows by a 64-bit hash
of id and text (each candidate is checked on its shingles, so a collision of keys or rows links nothing wrong).

Defined results: a null or wordless text is empty, linked with nothing, and its own component; fewer
words than a shingle make one shingle; a null id takes its partners' least id, or null; repeated
rows share everything.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import IS_WORD, LOWER, MIX_B, NO_ID, U64, Chunk, Spans, bucket_of, chunks, components, cut, edges, fmix, fresh, grams, hinted, ids_and_text, parts, per_row, tune

REGION_SHINGLES = 4_000_000
MEMBERS, PIVOTS, ROUNDS, COPIES = 1000, 12, 4, 1.5
LEAF = 8
#: Sketches meet in blocks of this many times MEMBERS sets.
SKETCHED = 4
#: Sets that hold this share of all rows are told to every task; there are at most its inverse.
HOT_SHARE = 1e-4


def shingle_sets(c: Chunk, words: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of all rows, and the offsets of rows."""
    data = LOWER[c.data]
    s, e, row = c.runs(IS_WORD[data])
    h = Spans(data).hash(s, e)
    g = grams(h, words)
    ok = row[: len(g)] == row[words - 1 :][: len(g)]
    own, val = row[: len(g)][ok], g[ok]
    n = per_row(row, c.n)
    first = np.cumsum(n) - n
    for k in range(1, words):
        few = np.flatnonzero(n == k)
        if len(few):
            x = np.full(len(few), U64(k))
            for j in range(k):
                x = fmix(x ^ h[first[few] + j]) * MIX_B
            own, val = np.concatenate([own, few]), np.concatenate([val, fmix(x)])
    # one sort of the row and the hash's upper bits; the lower bits decide only where those are equal
    key = own.astype(U64) << U64(44) | val >> U64(20)
    order = np.argsort(key)
    key, low = key[order], val[order]
    tie = (key[1:] == key[:-1]) & (low[1:] != low[:-1])
    if c.n > 1 << 20 or tie.any():
        order = np.lexsort((val, own))
    own, val = own[order], val[order]
    if len(own):
        new = np.ones(len(own), bool)
        new[1:] = (own[1:] != own[:-1]) | (val[1:] != val[:-1])
        own, val = own[new], val[new]
    return val, np.concatenate([[0], np.cumsum(np.bincount(own, minlength=c.n))])


def sums(val: np.ndarray, seg: np.ndarray, n: int) -> np.ndarray:
    out = np.zeros(n, U64)
    np.add.at(out, seg, fmix(val))
    return out


def fingerprints(val: np.ndarray, off: np.ndarray) -> np.ndarray:
    size = np.diff(off)
    return fmix(sums(val, np.repeat(np.arange(len(size)), size), len(size)) + size.astype(U64) * MIX_B).view(np.int64)


class Bound:
    """Jaccard at least num / den, and the size classes that follow from it."""

    def __init__(self, num: int, den: int):
        self.num, self.den, self.eps = num, den, 1 - num / den
        low = max(1, -(-num // (den - num)))  # smaller sets have no partner but themselves
        self.low = [low]
        ratio = max(1.37, den / num)
        while self.low[-1] < 1 << 40:
            self.low.append(int(np.ceil(self.low[-1] * ratio)) + 1)
        self.low = np.array(self.low, np.int64)
        self.k = (self.low[1:] - 1) * (den - num) // num
        self.spare = 2 + self.k // 8
        self.parts = self.k + 1 + self.spare

    def classes(self, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The class of each size, and that of its smallest possible partner; -1: none."""
        own = np.searchsorted(self.low, size, side="right") - 1
        least = -(-size * self.num // self.den)
        return own, np.searchsorted(self.low, least, side="right") - 1

    def linked(self, both: np.ndarray, union: np.ndarray) -> np.ndarray:
        return both * self.den >= union * self.num


def signatures(val: np.ndarray, off: np.ndarray, bound: Bound, common: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(key, row): two rows within the bound share a key."""
    return counted_signatures(val, off, bound, common)[:2]


def counted_signatures(val: np.ndarray, off: np.ndarray, bound: Bound, common: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(key, row), and for every row how many keys at least it shares with a partner, for even and odd classes:
    partners share as many keys of one class, told by the key's last bit, as the larger of their numbers."""
    need = np.ones((len(off) - 1, 2), np.int64)
    size = np.diff(off)
    rare = np.ones(len(val), bool)
    if common is not None and len(common):
        rare = common[np.minimum(np.searchsorted(common, val), len(common) - 1)] != val
    own, down = bound.classes(size)
    keys, rows = [], []
    for cls, use in ((own, own >= 0), (down, (down >= 0) & (down != own))):
        r = np.flatnonzero(use)
        if not len(r):
            continue
        n = bound.parts[cls[r]]
        base = np.cumsum(n) - n
        flat = np.concatenate([np.arange(off[i], off[i + 1]) for i in r])
        which = np.repeat(np.arange(len(r)), size[r])
        part = base[which] + ((val[flat] >> U64(20)) % n[which].astype(U64)).astype(np.int64)
        total = sums(val[flat], part, int(n.sum()))
        filled = np.bincount(part[rare[flat]], minlength=int(n.sum())) > 0
        row = np.repeat(np.arange(len(r)), n)
        place = np.arange(len(row)) - base[row]
        empty = n - np.bincount(row[filled], minlength=len(r))
        spare = bound.spare[cls[r]]
        send = filled | (empty > spare)[row]
        need[r, cls[r] & 1] = spare + 1 - np.minimum(empty, spare)
        code = (cls[r][row].astype(U64) << U64(32)) + place.astype(U64)
        key = fmix(total + fmix(code + U64(1))) & ~U64(1) | (code >> U64(32)) & U64(1)
        keys.append(key[send])
        rows.append(r[row[send]])
    return (np.concatenate(keys), np.concatenate(rows), need) if keys else (np.zeros(0, U64), np.zeros(0, np.int64), need)


#: Sets of a key in one task beyond which it is sent once, and sets of a key beyond which its pairs are not counted.
HOT, GROUP = 64, 16
REC = np.dtype([("key", "<u8"), ("fp", "<i8")])
#: Documents of the sample for common shingles, and in how many of them a shingle is common.
SAMPLE_DOCS, COMMON = 20_000, 6


def common_shingles(docs: DataFrame, words: int) -> np.ndarray:
    """Shingles in many documents of a sample by hash: a bounded set, for speed only."""
    total = docs.select(F.lit(1)).count()
    unit = F.pmod(F.xxhash64("text"), F.lit(1 << 20)) < int((1 << 20) * min(1.0, SAMPLE_DOCS / max(1, total)))
    some = ids_and_text(docs).where(unit).select("text")

    def run(batches):
        for c in chunks(batches):
            val, _ = shingle_sets(c, words)
            u, n = np.unique(val, return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(u.view(np.int64)), pa.array(n)], names=["s", "n"])

    often = some.mapInArrow(run, "s bigint, n bigint").groupBy("s").agg(F.sum("n").alias("n")).where(F.col("n") >= COMMON)
    got = often.orderBy(F.desc("n"), "s").limit(200_000).toPandas()["s"].to_numpy(np.int64)
    return np.sort(got.view(U64))


def pack(rec: np.ndarray) -> bytes:
    """Six bytes of the key (a collision adds a candidate, no more), and fingerprints in order, so that the codec sees repeats."""
    rec = rec[np.argsort(rec["fp"], kind="stable")]
    key = np.ascontiguousarray(rec["key"]).view(np.uint8).reshape(-1, 8)[:, :6]
    return key.tobytes() + np.ascontiguousarray(rec["fp"]).tobytes()


def unpack_pairs(x: bytes) -> np.ndarray:
    n = len(x) // 14
    rec, key = np.empty(n, REC), np.zeros((n, 8), np.uint8)
    key[:, :6] = np.frombuffer(x, np.uint8, 6 * n).reshape(n, 6)
    rec["key"], rec["fp"] = key.view(U64).ravel(), np.frombuffer(x, np.int64, n, 6 * n)
    return rec


def _distinct(key: np.ndarray, fp: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct (key, fp) in order, and where each key starts."""
    order = np.lexsort((fp, key))
    key, fp = key[order], fp[order]
    if len(key):
        new = np.ones(len(key), bool)
        new[1:] = (key[1:] != key[:-1]) | (fp[1:] != fp[:-1])
        key, fp = key[new], fp[new]
    return key, fp, edges(key)


def _star(key: np.ndarray, fp: np.ndarray) -> np.ndarray:
    """Links from the least fp of each key to the others, of distinct (key, fp) in order."""
    at = edges(key)
    head = np.repeat(fp[at[:-1]], np.diff(at))
    other = head != fp
    return np.unique(np.stack([head[other], fp[other]]), axis=1) if other.any() else np.zeros((2, 0), np.int64)


def shared_keys(docs: DataFrame, words: int, bound: Bound, with_rows: bool) -> DataFrame:
    """(kind, a, b): a key of several fingerprints and one of them (kind 0), links of hot keys (1), and for every row with words the row
    (hash of id and text) and its fingerprint (2, where asked for), the fingerprint and the keys that a partner shares at least (3)."""
    n = parts(docs.select("text"), 8)
    common = docs.sparkSession.sparkContext.broadcast(common_shingles(docs, words))

    def bytes_of(kind: int, pair: np.ndarray):
        for lo in range(0, pair.shape[1], 65536):
            part = np.ascontiguousarray(pair[:, lo : lo + 65536])
            yield pa.RecordBatch.from_arrays([pa.array([kind], pa.int32()), pa.array([int(part[0, 0]) % n], pa.int32()), pa.array([part.tobytes()], pa.binary())], names=["kind", "bucket", "payload"])

    def emit(batches):
        held, size = [], 0

        def give():
            key, fp, at = _distinct(*(np.concatenate(x) for x in zip(*held, strict=True)))
            hot = np.repeat(np.diff(at) > HOT, np.diff(at))
            yield from bytes_of(1, _star(key[hot], fp[hot]))
            mark = at[:-1][np.diff(at) > HOT]
            rec = np.empty(len(key) - int(hot.sum()) + 2 * len(mark), REC)
            rec["key"] = np.concatenate([key[~hot], key[mark], key[mark]])
            rec["fp"] = np.concatenate([fp[~hot], fp[mark], np.full(len(mark), NO_ID)])  # no fingerprint: the key is hot
            b = bucket_of(rec["key"], n)
            order = np.argsort(b, kind="stable")
            b, rec, at = b[order], rec[order], edges(b[order])
            for lo in range(0, len(at) - 1, 512):
                p = at[lo : lo + 513]
                yield pa.RecordBatch.from_arrays([pa.array(np.zeros(len(p) - 1, np.int32)), pa.array(b[p[:-1]].astype(np.int32)), pa.array([pack(rec[x:y]) for x, y in zip(p[:-1], p[1:], strict=True)], pa.binary())], names=["kind", "bucket", "payload"])

        for c in chunks(batches):
            val, off = shingle_sets(c, words)
            key, row, need = counted_signatures(val, off, bound, common.value)
            name = fingerprints(val, off)
            held.append((key, name[row]))
            full = np.flatnonzero(np.diff(off) > 0)
            yield from bytes_of(3, np.stack([name[full], need[full, 0] | need[full, 1] << 32]))
            if with_rows:
                yield from bytes_of(2, np.stack([c.rows.column("row").to_numpy()[full], name[full]]))
            size += len(key)
            if size >= 500_000:
                yield from give()
                held, size = [], 0
        if size:
            yield from give()

    def rows_of(kind: int, a: np.ndarray, b: np.ndarray):
        for lo in range(0, len(a), 1 << 20):
            x, y = a[lo : lo + (1 << 20)], b[lo : lo + (1 << 20)]
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(x), kind, np.int32)), pa.array(x), pa.array(y)], names=["kind", "a", "b"])

    def meet(batches):
        recs, links = [], []
        for b in batches:
            for kind, x in zip(b.column("kind").to_pylist(), b.column("payload"), strict=True):
                if kind == 0:
                    recs.append(unpack_pairs(x.as_py()))
                    continue
                pair = np.frombuffer(x.as_buffer(), np.int64).reshape(2, -1)
                if kind == 1:
                    links.append(pair)
                else:
                    yield from rows_of(kind, *pair)
        if recs:
            r = np.concatenate(recs)
            recs.clear()
            key, fp, at = _distinct(r["key"], r["fp"])
            hot = np.repeat(fp[at[:-1]] == NO_ID, np.diff(at))
            several = np.repeat(np.diff(at) > 1, np.diff(at)) & ~hot
            yield from rows_of(0, key[several].view(np.int64), fp[several])
            real = hot & (fp != NO_ID)
            links.append(_star(key[real], fp[real]))
        if links:
            yield from rows_of(1, *np.unique(np.concatenate(links, axis=1), axis=1))

    src = ids_and_text(docs).select("text", *([F.xxhash64("doc_id", "text").alias("row")] if with_rows else []))
    return src.mapInArrow(emit, "kind int, bucket int, payload binary").repartitionById(n, F.col("bucket")).mapInArrow(meet, "kind int, a bigint, b bigint")


def paired(kept: DataFrame, n: int) -> DataFrame:
    """(a, b) of (key, fp, need): pairs that share as many keys of their class as partners must, and links within keys of more than GROUP sets."""

    def run(batches):
        got = [[b.column(k).to_numpy() for k in ("key", "fp", "need")] for b in batches if b.num_rows]
        if not got:
            return
        key, fp, need = (np.concatenate(x) for x in zip(*got, strict=True))
        order = np.lexsort((fp, key))
        key, fp, need = key[order], fp[order], need[order]
        at = edges(key)
        size = np.diff(at)

        def give(a, b, odd, count, least):
            return pa.RecordBatch.from_arrays([pa.array(x) for x in (a, b, odd, count, least)], names=["a", "b", "odd", "n", "need"])

        large = np.repeat(size > GROUP, size)
        link = _star(key[large], fp[large])
        for lo in range(0, link.shape[1], 65536):
            a, b = link[:, lo : lo + 65536]
            yield give(a, b, np.zeros(len(a), np.int64), np.full(len(a), 1 << 40), np.ones(len(a), np.int64))
        for g in range(2, GROUP + 1):
            first = at[:-1][size == g]
            i, j = np.triu_indices(g, 1)
            step = max(1, (1 << 20) // len(i))
            for lo in range(0, len(first), step):
                x, y = ((first[lo : lo + step, None] + k).ravel() for k in (i, j))
                a, b, odd, least = fp[x], fp[y], key[x] & 1, np.maximum(need[x], need[y])
                order = np.lexsort((odd, b, a))
                a, b, odd, least = a[order], b[order], odd[order], least[order]
                new = np.ones(len(a), bool)
                new[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1]) | (odd[1:] != odd[:-1])
                new = np.flatnonzero(new)
                yield give(a[new], b[new], odd[new], np.diff(np.append(new, len(a))), least[new])

    pairs = kept.select("key", "fp", "need").repartition(n, "key").mapInArrow(run, "a bigint, b bigint, odd bigint, n bigint, need bigint")
    return pairs.groupBy("a", "b", "odd").agg(F.sum("n").alias("n"), F.max("need").alias("need")).where("n >= need").select("a", "b")


def candidate_links(docs: DataFrame, words: int, bound: Bound, with_rows: bool = False) -> DataFrame:
    """(kind, a, b): fingerprints whose components hold every pair within the bound (kind 1); with_rows: besides, the row (hash of id and text) and fingerprint of every row with words (kind 2)."""
    found = cut(shared_keys(docs, words, bound, with_rows))
    odd = F.col("key").bitwiseAND(F.lit(1)).alias("odd")
    shared = found.where("kind = 0").select(F.col("a").alias("key"), F.col("b").alias("fp")).select("key", "fp", odd)
    need = found.where("kind = 3").select(F.col("a").alias("fp"), F.col("b").alias("needs")).distinct()
    least = F.when(F.col("odd") == 0, F.col("needs").bitwiseAND(F.lit((1 << 32) - 1))).otherwise(F.shiftright("needs", 32))
    enough = shared.groupBy("fp", "odd").agg(F.count(F.lit(1)).alias("n")).join(need, "fp").withColumn("need", least)
    enough = cut(enough.where(F.col("n") >= F.col("need")).select("fp", "odd", "need"))
    links = paired(shared.join(hinted(enough), ["fp", "odd"]), parts(found, 16))
    return found.where("kind = 2" if with_rows else "false").union(found.where("kind = 1")).union(links.select(F.lit(1).alias("kind"), "a", "b"))


class Region:
    """Sets that meet in one task, linked exactly; only what connects them is kept."""

    def __init__(self, sets: list[np.ndarray], bound: Bound):
        self.bound, self.size = bound, np.array([len(s) for s in sets], np.int64)
        vocab, ids = np.unique(np.concatenate(sets), return_inverse=True)
        self.off = np.concatenate([[0], np.cumsum(self.size)])
        self.ids, self.mark = ids, np.zeros(len(vocab), bool)
        self.root = np.arange(len(sets))

    def find(self, x: int) -> int:
        while self.root[x] != x:
            self.root[x] = self.root[self.root[x]]
            x = self.root[x]
        return int(x)

    def join(self, a: int, b: int) -> None:
        a, b = self.find(a), self.find(b)
        if a != b:
            self.root[max(a, b)] = min(a, b)

    def flat(self, who: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        n = self.size[who]
        start = np.cumsum(n) - n
        at = np.arange(int(n.sum())) + np.repeat(self.off[who] - start, n)
        return self.ids[at], start

    def common(self, x: int, who: np.ndarray) -> np.ndarray:
        own = self.ids[self.off[x] : self.off[x + 1]]
        self.mark[own] = True
        ids, start = self.flat(who)
        out = np.add.reduceat(self.mark[ids].astype(np.int64), start)
        self.mark[own] = False
        return out

    def near(self, x: int, who: np.ndarray) -> np.ndarray:
        """Distances from x; documents within the bound join it."""
        both = self.common(x, who)
        union = self.size[x] + self.size[who] - both
        for y in who[self.bound.linked(both, union)].tolist():
            self.join(x, y)
        return 1 - both / union

    def solve(self) -> np.ndarray:
        todo = [np.arange(len(self.size))]
        while todo:
            who = todo.pop()
            for part in self.by_prefix(who):
                if len(part) > 1:
                    self.voronoi(part, 0)
        return np.array([self.find(x) for x in range(len(self.size))])

    def by_prefix(self, who: np.ndarray) -> list[np.ndarray]:
        """Partners share one of their rarest shingles; the groups that such sharing connects."""
        ids, start = self.flat(who)
        n = self.size[who]
        often = np.bincount(ids, minlength=len(self.mark))
        owner = np.repeat(np.arange(len(who)), n)
        order = np.lexsort((ids, often[ids], owner))
        ids = ids[order]
        rank = np.arange(len(ids)) - np.repeat(start, n)
        head = rank < np.repeat(n - -(-n * self.bound.num // self.bound.den) + 1, n)
        key, doc = ids[head], owner[head]
        order = np.argsort(key, kind="stable")
        key, doc = key[order], doc[order]
        same = np.flatnonzero(key[1:] == key[:-1])
        label = np.arange(len(who))
        a, b = doc[same], doc[same + 1]
        while len(a):
            low = np.minimum(label[a], label[b])
            new = label.copy()
            np.minimum.at(new, a, low)
            np.minimum.at(new, b, low)
            np.minimum.at(new, label[a], low)
            np.minimum.at(new, label[b], low)
            new = new[new]
            if (new == label).all():
                break
            label = new
        order = np.argsort(label, kind="stable")
        at = edges(label[order])
        return [who[order[x:y]] for x, y in zip(at[:-1], at[1:], strict=True) if y - x > 1]

    def voronoi(self, who: np.ndarray, depth: int) -> None:
        eps = self.bound.eps + 1e-9
        if len(who) <= LEAF or depth > 12:
            self.pairs(who, None)
            return
        pivots = who[np.linspace(0, len(who) - 1, min(24, 2 + len(who) // 200)).astype(int)]
        dist = np.stack([self.near(int(p), who) for p in pivots])
        if len({self.find(x) for x in who.tolist()}) == 1:
            return
        home, least = dist.argmin(0), dist.min(0)
        for k in range(len(pivots)):
            inside = dist[k] <= least + 2 * eps
            part = who[inside]
            if not (home == k).any() or len(part) < 2:
                continue
            if len(part) <= 0.7 * len(who):
                self.voronoi(part, depth + 1)
            else:
                self.pairs(part, dist[k][inside])

    def pairs(self, who: np.ndarray, dist: np.ndarray | None) -> None:
        """All pairs of a region but those of one component and those that the pivot's distance, or the size, parts."""
        if dist is not None:
            order = np.argsort(dist, kind="stable")
            who, dist = who[order], dist[order]
        eps = self.bound.eps + 1e-9
        for i in range(len(who) - 1):
            x = int(who[i])
            hi = len(who) if dist is None else int(np.searchsorted(dist, dist[i] + eps, side="right"))
            rest = who[i + 1 : hi]
            small, large = np.minimum(self.size[x], self.size[rest]), np.maximum(self.size[x], self.size[rest])
            rest = rest[self.bound.linked(small, large)]
            if not len(rest):
                continue
            mine = self.find(x)
            roots = self.root[rest]
            while not (roots == (up := self.root[roots])).all():
                roots = up
            rest = rest[roots != mine]
            if len(rest):
                self.near(x, rest)


SPACE = "root bigint, fp bigint, label bigint, items binary"


def solve(spaces: DataFrame, bound: Bound, n: int) -> DataFrame:
    """(a, b) links within spaces that fit a task; sets of one label are connected already."""

    def run(batches):
        held: dict[int, dict[int, tuple[int, bytes]]] = {}
        for b in batches:
            for root, fp, label, items in zip(*(b.column(k).to_pylist() for k in ("root", "fp", "label", "items")), strict=True):
                held.setdefault(root, {})[fp] = (label, items)
        while held:
            _, sets = held.popitem()
            fps = sorted(sets)
            if len(fps) < 2 or len({sets[f][0] for f in fps}) < 2:
                continue
            region, first = Region([np.frombuffer(sets[f][1], U64) for f in fps], bound), {}
            for k, f in enumerate(fps):
                region.join(first.setdefault(sets[f][0], k), k)
            top = region.solve()
            own = np.array(fps, np.int64)
            moved = top != np.arange(len(top))
            yield pa.RecordBatch.from_arrays([pa.array(own[top[moved]]), pa.array(own[moved])], names=["a", "b"])

    return spaces.select("root", "fp", "label", "items").repartition(n, "root").mapInArrow(run, "a bigint, b bigint")


def pivot_distances(big: DataFrame, salt: int, n: int) -> DataFrame:
    """root, fp, label, items, the root's pivots in order, and the distance to each; members meet pivots in parts of about MEMBERS."""
    unit = F.pmod(F.xxhash64("fp", F.lit(salt)), F.lit(1 << 30))
    keyed = big.withColumn("unit", unit).withColumn("salts", F.ceil(F.col("m") / MEMBERS).cast("int"))
    open_ = keyed.where((F.col("c") == 1) | (F.col("label") != F.col("main")))
    least = open_.groupBy("root").agg(F.min("unit").alias("least"))
    picked = open_.join(hinted(cut(least)), "root").where((F.col("unit") == F.col("least")) | (F.col("unit") * (F.col("m") - F.col("c")) < PIVOTS << 30))
    picked = picked.select("root", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)).alias("salt"), F.lit(0).alias("kind"), "fp", "label", "items")
    members = keyed.select("root", F.pmod(F.xxhash64("fp"), F.col("salts")).cast("int").alias("salt"), F.lit(1).alias("kind"), "fp", "label", "items")
    dealt = picked.union(members).repartition(n, "root", "salt").sortWithinPartitions("root", "salt", "kind", "fp")

    def run(batches):
        at, pivots = None, {}
        for b in batches:
            root, part, kind, fp = (b.column(k).to_numpy() for k in ("root", "salt", "kind", "fp"))
            cuts = np.flatnonzero((np.diff(root) != 0) | (np.diff(part) != 0) | (np.diff(kind) != 0)) + 1
            for lo, hi in zip([0, *cuts.tolist()], [*cuts.tolist(), b.num_rows], strict=True):
                if lo == hi:
                    continue
                if at != (root[lo], part[lo]):
                    at, pivots = (root[lo], part[lo]), {}
                items = b.column("items").slice(lo, hi - lo)
                if kind[lo] == 0:
                    pivots |= {int(f): np.frombuffer(x.as_buffer(), U64) for f, x in zip(fp[lo:hi], items, strict=True)}
                    continue
                sets = [np.frombuffer(x.as_buffer(), U64) for x in items]
                size = np.array([len(x) for x in sets])
                flat, start = np.concatenate(sets), np.cumsum(size) - size
                names = sorted(pivots)
                dist = np.empty((len(sets), len(names)))
                for k, f in enumerate(names):
                    p = pivots[f]
                    hit = p[np.minimum(np.searchsorted(p, flat), len(p) - 1)] == flat
                    both = np.add.reduceat(hit.astype(np.int64), start)
                    dist[:, k] = 1 - both / (size + len(p) - both)
                rest = b.slice(lo, hi - lo)
                yield pa.RecordBatch.from_arrays(
                    [rest.column("root"), rest.column("fp"), rest.column("label"), rest.column("items"), pa.array([names] * len(sets), pa.list_(pa.int64())), pa.array(dist.tolist(), pa.list_(pa.float64()))],
                    names=["root", "fp", "label", "items", "pivots", "dist"],
                )

    return dealt.mapInArrow(run, SPACE + ", pivots array<bigint>, dist array<double>")


def _pivot_groups(masks: DataFrame) -> DataFrame:
    """The name that each pivot shares with those it is connected to by members within the bound of both:
    the largest known group's where one of its members is among them, else the least pivot's."""

    def run(batches):
        for b in batches:
            out = []
            for pivots, main, masks in zip(b.column("pivots").to_pylist(), b.column("main").to_pylist(), b.column("masks").to_pylist(), strict=True):
                top = list(range(len(pivots) + 1))  # the last stands for the known group
                for m in masks:
                    near = [*m["near"], len(pivots)] if m["known"] else m["near"]
                    old = {top[k] for k in near}
                    top = [min(old) if t in old else t for t in top]
                out.append([main if t == top[-1] else pivots[t] for t in top[:-1]])
            yield pa.RecordBatch.from_arrays([b.column("root"), pa.array(out, pa.list_(pa.int64()))], names=["root", "names"])

    return masks.mapInArrow(run, "root bigint, names array<bigint>")


def voronoi_round(big: DataFrame, bound: Bound, salt: int, n: int) -> tuple[DataFrame, DataFrame]:
    """Links to pivots within the bound; and the spaces that hold sets not known to be connected, as regions where windows part them."""
    eps = bound.eps + 1e-9
    far = cut(pivot_distances(big, salt, n))
    every = F.sequence(F.lit(0), F.size("dist") - 1)
    near = F.filter(every, lambda k: F.element_at("dist", k + 1) <= eps)
    window = F.filter(every, lambda k: F.element_at("dist", k + 1) <= F.array_min("dist") + 2 * eps)
    top = big.groupBy("root").agg(F.max("m").alias("m"), F.max("main").alias("main"), F.max("c").alias("c"))
    far = far.withColumn("near", near).withColumn("window", window).join(hinted(cut(top)), "root")
    known = (F.col("c") > 1) & (F.col("label") == F.col("main"))
    seen = far.where(F.size("near") > 0).groupBy("root").agg(F.collect_set(F.struct("near", known.alias("known"))).alias("masks"))
    size = far.groupBy("root").agg(F.any_value("pivots").alias("pivots"), F.any_value("main").alias("main"), (F.sum(F.size("window")) <= COPIES * F.any_value("m")).alias("parted"))
    size = cut(size.join(seen, "root", "left").withColumn("masks", F.coalesce("masks", F.array().cast("array<struct<near: array<int>, known: boolean>>"))))
    named = far.drop("pivots", "main").join(hinted(size.select("root", "parted")), "root").join(hinted(cut(_pivot_groups(size))), "root")
    to = F.when(F.size("near") > 0, F.element_at("names", F.element_at("near", 1) + 1)).otherwise(F.col("label"))
    named = named.withColumn("to", to)
    links = named.where((F.size("near") > 0) & (F.col("to") != F.col("fp"))).select(F.col("to").alias("a"), F.col("fp").alias("b"))
    links = links.union(named.where((F.size("near") > 0) & (F.col("label") != F.col("fp"))).select(F.col("label").alias("a"), F.col("fp").alias("b")))
    whole = F.array(F.lit(-1))
    spaces = named.select("root", "fp", F.col("to").alias("label"), "items", F.explode(F.when(F.col("parted"), F.col("window")).otherwise(whole)).alias("k"))
    spaces = cut(spaces.select(F.when(F.col("k") < 0, F.col("root")).otherwise(F.xxhash64("root", "k", F.lit(salt))).alias("root"), "fp", "label", "items"))
    open_ = spaces.groupBy("root").agg(F.min("label").alias("x"), F.max("label").alias("y")).where("x <> y").select("root")
    return cut(links), spaces.join(hinted(cut(open_)), "root", "left_semi")


def dealt_blocks(big: DataFrame) -> DataFrame:
    """Blocks of the sets outside the largest known group, each with every block of all sets."""
    rows = big.withColumn("blocks", F.ceil(F.col("m") / MEMBERS).cast("int"))
    rows = rows.withColumn("others", F.greatest(F.lit(1), F.ceil((F.col("m") - F.col("c")) / MEMBERS)).cast("int"))
    rows = rows.withColumn("i", F.pmod(F.xxhash64("fp"), F.col("blocks")).cast("int")).withColumn("j", F.pmod(F.xxhash64("fp", F.lit(1)), F.col("others")).cast("int"))
    across = rows.withColumn("j", F.explode(F.sequence(F.lit(0), F.col("others") - 1)))
    down = rows.where((F.col("label") != F.col("main")) | (F.col("c") == 1)).withColumn("i", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    keep = ["root", "fp", "label", "items", "i", "j"]
    return across.select(*keep).union(down.select(*keep)).select(F.xxhash64("root", "i", "j").alias("root"), "fp", "label", "items")


def parity(items: np.ndarray) -> np.ndarray:
    """Bits that an odd number of shingles falls on, twice as many as shingles at least; the halves' xor is the next narrower sketch."""
    out = np.zeros(max(1, 1 << (2 * len(items) - 1).bit_length() >> 6), U64)
    bit = items & U64(64 * len(out) - 1)
    np.bitwise_xor.at(out, (bit >> U64(6)).astype(np.int64), U64(1) << (bit & U64(63)))
    return out


def narrowed(bits: list[np.ndarray], words: int) -> np.ndarray:
    out = np.empty((len(bits), words), U64)
    for k, x in enumerate(bits):
        out[k] = np.bitwise_xor.reduce(x.reshape(-1, words), axis=0)
    return out


class Sketches:
    """Sets of a task by size, label and sketch; what may be within the bound is connected."""

    def __init__(self, size: np.ndarray, label: np.ndarray, bits: list[np.ndarray], bound: Bound):
        self.size, self.label, self.bits, self.bound = size, label, bits, bound
        self.words = np.array([len(x) for x in bits], np.int64)
        self.root = np.arange(len(bits))

    def meet(self, one: np.ndarray, other: np.ndarray) -> np.ndarray:
        """The least place that each is connected to by pairs of one and other."""
        for w in np.unique(self.words).tolist():
            self._meet(one[self.words[one] == w], other[self.words[other] >= w], w)
            self._meet(one[self.words[one] > w], other[self.words[other] == w], w)
        return np.array([self._find(x) for x in range(len(self.root))], np.int64)

    def _find(self, x: int) -> int:
        while self.root[x] != x:
            self.root[x] = self.root[self.root[x]]
            x = self.root[x]
        return int(x)

    def _meet(self, one: np.ndarray, other: np.ndarray, words: int) -> None:
        if not len(one) or not len(other):
            return
        num, den = self.bound.num, self.bound.den
        other = other[np.argsort(self.size[other], kind="stable")]
        size, label, there = self.size[other], self.label[other], narrowed([self.bits[k] for k in other.tolist()], words)
        for x, here in zip(one.tolist(), narrowed([self.bits[k] for k in one.tolist()], words), strict=True):
            n = int(self.size[x])
            lo, hi = np.searchsorted(size, -(-n * num // den)), np.searchsorted(size, n * den // num, side="right")
            apart = np.bitwise_count(there[lo:hi] ^ here).sum(1, dtype=np.int64)
            near = (apart * (den + num) <= (size[lo:hi] + n) * (den - num)) & (label[lo:hi] != self.label[x])
            for y in other[lo:hi][near].tolist():
                a, b = self._find(x), self._find(y)
                if a != b:
                    self.root[max(a, b)] = min(a, b)


def sketch_spaces(big: DataFrame, bound: Bound, n: int) -> DataFrame:
    """(root, fp, label, items) of smaller spaces that hold every pair within the bound of sets not known to be connected."""
    node = F.xxhash64("root", "fp")  # a collision joins two spaces, no more
    per = SKETCHED * MEMBERS
    rows = big.withColumn("blocks", F.ceil(F.col("m") / per).cast("int")).withColumn("others", F.greatest(F.lit(1), F.ceil((F.col("m") - F.col("c")) / per)).cast("int"))
    rows = rows.select(node.alias("node"), "root", "fp", "label", ((F.col("label") != F.col("main")) | (F.col("c") == 1)).alias("open"), "blocks", "others", "items")

    def sign(batches):
        for b in batches:
            sets = [np.frombuffer(x.as_buffer(), U64) for x in b.column("items")]
            own = pa.array([len(x) for x in sets], pa.int64()), pa.array([parity(x).tobytes() for x in sets], pa.binary())
            yield pa.RecordBatch.from_arrays([*b.drop_columns(["items"]).columns, *own], names=["node", "root", "fp", "label", "open", "blocks", "others", "size", "bits"])

    def meet(batches):
        held: dict[int, list] = {}
        for b in batches:
            for root, *row in zip(*(b.column(k).to_pylist() for k in ("root", "down", "node", "label", "size", "bits")), strict=True):
                held.setdefault(root, []).append(row)
        while held:
            _, rows = held.popitem()
            down, node, label, size, bits = zip(*rows, strict=True)
            down, node = np.array(down, bool), np.array(node, np.int64)
            found = Sketches(np.array(size, np.int64), np.array(label, np.int64), [np.frombuffer(x, U64) for x in bits], bound)
            top = node[found.meet(np.flatnonzero(down), np.flatnonzero(~down))]
            moved = top != node
            yield pa.RecordBatch.from_arrays([pa.array(top[moved]), pa.array(node[moved])], names=["a", "b"])

    signed = cut(rows.mapInArrow(sign, "node bigint, root bigint, fp bigint, label bigint, open boolean, blocks int, others int, size bigint, bits binary"))
    signed = signed.withColumn("i", F.pmod(F.xxhash64("fp"), F.col("blocks")).cast("int")).withColumn("j", F.pmod(F.xxhash64("fp", F.lit(1)), F.col("others")).cast("int"))
    across = signed.withColumn("j", F.explode(F.sequence(F.lit(0), F.col("others") - 1))).withColumn("down", F.lit(False))
    down = signed.where("open").withColumn("i", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).withColumn("down", F.lit(True))
    keep = ["down", "node", "label", "size", "bits"]
    dealt = across.select("root", "i", "j", *keep).union(down.select("root", "i", "j", *keep)).select(F.xxhash64("root", "i", "j").alias("root"), *keep)
    label = components(cut(dealt.repartition(n, "root").mapInArrow(meet, "a bigint, b bigint"))).select("id", F.col("root").alias("to"))
    return big.select(node.alias("id"), "fp", "label", "items").join(hinted(label), "id").select(F.col("to").alias("root"), "fp", "label", "items")


def _large(todo: DataFrame, members: int, shingles: int) -> DataFrame:
    """Spaces beyond one task: their sets (more, where those are long), and the largest known group with its sets."""
    group = todo.groupBy("root", "label").agg(F.count(F.lit(1)).alias("c"), (F.sum(F.octet_length("items")) / 8).alias("load"))
    stat = group.groupBy("root").agg(F.sum("c").alias("m"), F.sum("load").alias("load"), F.max(F.struct("c", "label")).alias("top"))
    large = stat.where((F.col("m") > members) | (F.col("load") > shingles))
    return cut(large.select("root", F.greatest("m", F.ceil(F.col("load") * members / shingles)).cast("bigint").alias("m"), F.col("top.label").alias("main"), F.col("top.c").alias("c")))


def join_spaces(sets: DataFrame, bound: Bound, n: int, members: int, shingles: int) -> tuple[DataFrame, list[dict]]:
    """All links of (root, fp, items), and what each round did: spaces split, sets in them, copies in open regions."""
    out, notes = [], []
    todo = sets.withColumn("label", F.col("fp"))
    for k in range(ROUNDS + 1):
        large = _large(todo, members, shingles)
        spaces = large.count()
        if spaces and k == min(1, ROUNDS):
            finer = sketch_spaces(todo.join(hinted(large), "root"), bound, n)
            todo = cut(todo.join(hinted(large), "root", "left_anti").select("root", "fp", "label", "items").union(finer))
            large = _large(todo, members, shingles)
            spaces = large.count()
        if not spaces:
            out.append(solve(todo, bound, n))
            break
        big = todo.join(hinted(large), "root")
        out.append(solve(todo.join(hinted(large), "root", "left_anti"), bound, n))
        last = F.lit(k == ROUNDS) | ((F.col("c") > 1) & (F.col("m") - F.col("c") <= members))
        out.append(solve(dealt_blocks(big.where(last)), bound, n))
        if large.where(~last).isEmpty():
            break
        links, todo = voronoi_round(big.where(~last), bound, k, n)
        todo = cut(todo)
        notes.append({"spaces": spaces, "sets": big.count(), "copies": todo.count()})
        out.append(links)
    links = out[0]
    for x in out[1:]:
        links = links.union(x)
    return links, notes


def _load_sets(src: DataFrame, wanted: DataFrame, words: int) -> DataFrame:
    """(root, fp, items) of the wanted (fp, root, rep), from the rows that rep names."""

    def load(batches):
        for c in chunks(batches):
            val, off = shingle_sets(c, words)
            same = fingerprints(val, off) == c.rows.column("fp").to_numpy()
            sets = pa.array([val[a:b].tobytes() for a, b in zip(off[:-1], off[1:], strict=True)], pa.binary())
            yield pa.RecordBatch.from_arrays([c.rows.column("root"), c.rows.column("fp"), sets], names=["root", "fp", "items"]).filter(pa.array(same))

    return src.join(hinted(cut(wanted)), F.col("row") == F.col("rep")).select("text", "root", "fp").mapInArrow(load, "root bigint, fp bigint, items binary")


def _linked(src: DataFrame, words: int, num: int, den: int, members: int | None = None, notes: list | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """doc_id, row, n_shingles and fp of every row; the distinct sets; (id, root) of the linked sets."""
    tune(src.sparkSession)
    bound, members = Bound(num, den), members or MEMBERS
    src = ids_and_text(src).withColumn("row", F.xxhash64("doc_id", "text"))

    def points(batches):
        for c in chunks(batches):
            val, off = shingle_sets(c, words)
            yield pa.RecordBatch.from_arrays([c.rows.column("doc_id"), c.rows.column("row"), pa.array(np.diff(off)), pa.array(fingerprints(val, off))], names=["doc_id", "row", "n_shingles", "fp"])

    base = cut(src.mapInArrow(points, "doc_id bigint, row bigint, n_shingles bigint, fp bigint"))
    first = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row"))
    point = base.where("n_shingles > 0").groupBy("fp").agg(first.alias("first"), F.count(F.lit(1)).alias("rows"))
    label = components(candidate_links(src, words, bound).select("a", "b"))
    wanted = label.join(point, label["id"] == point["fp"]).select("fp", "root", F.col("first.row").alias("rep"))

    sets = _load_sets(src, wanted, words)
    links, made = join_spaces(cut(sets.dropDuplicates(["fp"])), bound, parts(src.select("text"), 16), members, REGION_SHINGLES)
    if notes is not None:
        notes += made
    return base, point, components(cut(links))


def _placed(src: DataFrame, words: int, num: int, den: int, members: int | None = None, notes: list | None = None) -> DataFrame:
    """doc_id, row, n_shingles, and the first (none, doc_id, row) of the component, for every row."""
    base, point, final = _linked(src, words, num, den, members, notes)
    point = cut(point)
    best = final.join(point, final["id"] == point["fp"]).groupBy("root").agg(F.min("first").alias("top"))
    named = final.join(best, "root").select(F.col("id").alias("fp"), "top")
    home = point.join(named, "fp", "left").select("fp", "rows", F.coalesce("top", "first").alias("top"))
    # sets of many rows are few: they are told to every task, so no task gathers the rows of one
    least = max(2, HOT_SHARE * base.count())
    hot = home.where(F.col("rows") >= least).select("fp", "top")
    full = base.where("n_shingles > 0")
    busy = full.join(F.broadcast(cut(hot)), "fp")
    rest = full.join(F.broadcast(cut(point.where(F.col("rows") >= least).select("fp"))), "fp", "left_anti").join(home.where(F.col("rows") < least).select("fp", "top"), "fp")
    alone = base.where("n_shingles = 0").withColumn("top", F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row"))
    cols = ["doc_id", "row", "n_shingles", "top"]
    return busy.select(*cols).union(rest.select(*cols)).union(alone.select(*cols))


def cluster(docs: DataFrame, words: int = 5, num: int = 8, den: int = 10, members: int | None = None, notes: list | None = None) -> DataFrame:
    """doc_id, n_shingles, component_id (the least id that links reach), for every row."""
    return _placed(docs, words, num, den, members, notes).select("doc_id", "n_shingles", F.col("top.doc_id").alias("component_id"))


def row_clusters(docs: DataFrame, words: int = 5, num: int = 8, den: int = 10) -> DataFrame:
    """(row, cluster) of rows with words: the hash of id and text, and a number that rows share, whatever their ids, exactly where
    links within the bound connect them; so the sample of common shingles has no say in it."""
    tune(docs.sparkSession)
    bound, src = Bound(num, den), ids_and_text(docs).withColumn("row", F.xxhash64("doc_id", "text"))
    found = cut(candidate_links(docs, words, bound, with_rows=True))
    label = components(found.where("kind = 1"))
    rows = found.where("kind = 2").select(F.col("a").alias("row"), F.col("b").alias("fp")).distinct()
    point = rows.groupBy("fp").agg(F.min("row").alias("rep"))
    wanted = label.join(point, label["id"] == point["fp"]).select("fp", "root", "rep")
    sets = cut(_load_sets(src, wanted, words).dropDuplicates(["fp"]))
    links, _ = join_spaces(sets, bound, parts(src.select("text"), 16), MEMBERS, REGION_SHINGLES)
    final = hinted(components(cut(links)).withColumnRenamed("id", "fp"))
    return rows.join(final, "fp", "left").select("row", F.coalesce("root", "fp").alias("cluster"))


def keep_first(docs: DataFrame, words: int = 5, num: int = 8, den: int = 10) -> DataFrame:
    """The first document of each component, by id and then the hash of its row (null ids last); all columns stay.
    Rows equal in id and text count as one document."""
    name = fresh(docs, "later")
    later = _placed(docs, words, num, den).where(F.col("row") != F.col("top.row")).select(F.col("row").alias(name)).distinct()
    row = F.xxhash64(F.col("doc_id").cast("bigint"), F.col("text").cast("string"))
    return docs.join(hinted(cut(later)), row == F.col(name), "left_anti").select(*docs.columns)
