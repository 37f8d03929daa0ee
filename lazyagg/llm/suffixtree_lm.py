"""Language-model scores from a probabilistic suffix tree over words, beside a smoothed unigram base.

A token is a lower-cased word, or the end of its text.  Its symbol is one of 65,534 classes by hash,
ranked by frequency; within a class the word has its share of the (count + 1) mass.
The tree predicts the next symbol from a context of up to ``DEPTH`` = 3 earlier ones:

* A context is kept when it was seen ``LEAST`` times or more and its next symbols diverge from what its
  longest kept shorter suffix predicts: twice the log-likelihood gain exceeds ``DIVERGENCE`` for each symbol.
* Its distribution is smoothed by ``PULL`` counts of that suffix's.  The longest kept suffix scores.

The tree grows with the corpus, so most of it never reaches one machine:

* Contexts of one word, pairs of a share of ``HOT`` or more of all positions, and triples of such
  a share form the upper tree.  There, next symbols under a share of ``P_MIN`` are pooled (left to the
  suffix), so at most DEPTH / P_MIN entries are broadcast, whatever the corpus.
* All other contexts live in buckets.  One exchange brings each position, packed, to the bucket of its
  pair (of its triple, where the pair is hot): the bucket learns from the training positions,
  scores all of them, and answers each block of documents with sums of corrections.

So no bucket holds a context of a share above ``HOT``.  Counts of words work alike: words of a share of
``HOT_WORD`` are broadcast, others are asked for.  Words are told apart by 64-bit hashes.

With ``whole``, as the query asks, nothing is pooled and only the root is broadcast: every context seen ``LEAST``
times keeps all its next symbols, whatever their share.  A position goes to the bucket of its nearest symbol,
which so counts all contexts that begin there.  Contexts above a ``PIECES``-th of a bucket are split by their
next earlier symbol (of three symbols: by blocks), and each piece gets the context's whole row, at most 65,535
numbers.  Sizes are counted first, so pieces are dealt evenly.

Defined results: a null text is one end token; with nothing to learn from, the base score is 0 and
the tree uniform; a null id is not held out; repeated rows are learnt from and scored each.
"""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import IS_WORD, LOWER, U64, Chunk, Spans, bucket_of, chunks, cut, edges, fmix, hash_bytes, ids_and_text, parts, per_row, trim, tune

DEPTH, LEAST, DIVERGENCE, PULL = 3, 2, 16.0, 4.0
HOT, P_MIN, HOT_WORD = 1e-5, 2e-6, 2e-5
PIECES = 8
START, STOP = 0, 65535
END = U64(hash_bytes(b"\n"))  # no word holds a newline
BLOCK_WORDS, BLOCK_DOCS = 1_500_000, 32_000
SHARED = pa.Codec("zstd", compression_level=1)
PACKED = "kind int, bucket int, block bigint, payload binary"
#: Kinds of packed rows: counts of words, of pairs, of a hot pair's next symbols, of its triples' next symbols.
WORD, PAIR, AFTER_PAIR, AFTER_TRIPLE = range(4)
#: Kinds of what a block sends: its own sums, words asked for, positions asked for; and the corpus's counts of words.
OWN, ASK_WORDS, ASK_PLACES, KNOWN = range(4)
#: Kinds of both: rows of split contexts of one, two and three symbols.
ROWS = (4, 5, 6)


def squeeze(*cols: np.ndarray) -> bytes:
    """Columns of one length as planes of bytes, packed; the first is sorted and kept as differences."""
    n, planes = len(cols[0]), []
    for k, c in enumerate(cols):
        c = np.ascontiguousarray(np.diff(c, prepend=c.dtype.type(0)) if k == 0 and n else c)
        planes.append(np.ascontiguousarray(c.view(np.uint8).reshape(n, c.dtype.itemsize).T).tobytes())
    return n.to_bytes(8, "little") + SHARED.compress(b"".join(planes), asbytes=True)


def unsqueeze(x: bytes, *kinds: str) -> list[np.ndarray]:
    n, kinds = int.from_bytes(x[:8], "little"), [np.dtype(k) for k in kinds]
    raw = np.frombuffer(SHARED.decompress(x[8:], decompressed_size=n * sum(k.itemsize for k in kinds), asbytes=True), np.uint8) if n else np.zeros(0, np.uint8)
    out, at = [], 0
    for k, kind in enumerate(kinds):
        c = np.ascontiguousarray(raw[at : at + n * kind.itemsize].reshape(kind.itemsize, n).T).view(kind).ravel()
        out.append(np.cumsum(c, dtype=kind) if k == 0 else c)
        at += n * kind.itemsize
    return out


def add_up(k: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.argsort(k, kind="stable")
    k, c = k[order], c[order]
    at = edges(k)[:-1]
    return k[at], (np.add.reduceat(c, at) if len(k) else c)


def dealt(b: np.ndarray, *cols: np.ndarray):
    """(bucket, columns) of each bucket, in the columns' order."""
    order = np.argsort(b, kind="stable")
    b, cols = b[order], [c[order] for c in cols]
    at = edges(b)
    for x, y in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
        yield int(b[x]), [c[x:y] for c in cols]


def rows_out(rows: list[tuple]) -> pa.RecordBatch:
    kind, bucket, block, payload = zip(*rows, strict=True)
    return pa.RecordBatch.from_arrays([pa.array(kind, pa.int32()), pa.array(bucket, pa.int32()), pa.array(block, pa.int64()), pa.array(payload, pa.binary())], names=["kind", "bucket", "block", "payload"])


class Tally:
    """Counts by key, combined in the task and given away by bucket when it grows large."""

    def __init__(self, kind: int, n: int, limit: int = 1_500_000):
        self.kind, self.n, self.limit, self.held, self.size = kind, n, limit, [], 0

    def add(self, keys: np.ndarray):
        u, c = np.unique(keys, return_counts=True)
        self.held.append((u, c))
        self.size += len(u)
        if self.size >= 2 * self.limit:
            self._fold()
            if self.size >= self.limit:
                yield from self.flush()

    def _fold(self):
        if self.held:
            k, c = (np.concatenate(x) for x in zip(*self.held, strict=True))
            self.held = [add_up(k, c)]
            self.size = len(self.held[0][0])

    def flush(self):
        self._fold()
        if not self.size:
            return
        (k, c), self.held, self.size = self.held[0], [], 0
        own = k >> U64(16) if self.kind in (AFTER_PAIR, AFTER_TRIPLE) else k
        rows = []
        for b, (key, n) in dealt(bucket_of(fmix(own), self.n), k, c):
            rows.append((self.kind, b, 0, squeeze(key, n)))
            if len(rows) == 256:
                yield rows_out(rows)
                rows = []
        if rows:
            yield rows_out(rows)


def symbols(c: Chunk) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Word hashes and rows; then the classes of all tokens with the ends, their rows, and their places in them."""
    data = LOWER[c.data]
    s, e, row = c.runs(IS_WORD[data])
    words = Spans(data).hash(s, e)
    n = per_row(row, c.n) + 1
    begin = np.cumsum(n) - n
    flow = np.full(int(n.sum()), STOP, np.int64)
    flow[np.arange(len(words)) + row] = classes(words)
    owner = np.repeat(np.arange(c.n), n)
    return words, row, flow, owner, np.arange(len(flow)) - begin[owner]


def classes(words: np.ndarray) -> np.ndarray:
    return np.where(words == END, STOP, 1 + ((words >> U64(40)) % U64(STOP - 1)).astype(np.int64))


def full_keys(flow: np.ndarray, inside: np.ndarray) -> np.ndarray:
    """The three symbols before each position, nearest first, and its own, 16 bits each."""
    sym = flow.astype(U64)
    out = sym.copy()
    for d in range(1, DEPTH + 1):
        prev = np.zeros(len(sym), U64)
        prev[d:] = sym[:-d]
        prev[inside < d] = START
        out |= prev << U64(64 - 16 * d)
    return out


def short_key(key: np.ndarray, d: int) -> np.ndarray:
    """The d nearest symbols and the position's own."""
    return key if d == DEPTH else (key >> U64(64 - 16 * d)) << U64(16) | key & U64(0xFFFF)


def context(key: np.ndarray, d: int) -> np.ndarray:
    return key >> U64(64 - 16 * d)


def find(table: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Whether, and where, each x is in a sorted table."""
    if not len(table):
        return np.zeros(len(x), bool), np.zeros(len(x), np.int64)
    at = np.minimum(np.searchsorted(table, x), len(table) - 1)
    return table[at] == x, at


class Level:
    """Kept contexts of one length: entries (context, next) -> count, and each context's total and pooled share."""

    def __init__(self, key: np.ndarray, n: np.ndarray, total: np.ndarray, before: np.ndarray, divergence: float):
        """key sorted and distinct; total: the count of each entry's context; before: what its suffix predicts."""
        ctx = key >> U64(16)
        at = edges(ctx)
        start, size = at[:-1], np.diff(at)
        n, total = n.astype(float), total.astype(float)
        gain = np.add.reduceat(n * np.log(n / total / before), start) if len(key) else np.zeros(0)
        keep = 2 * gain > divergence * size
        flat = np.repeat(keep, size)
        self.ctx, self.total = ctx[start][keep], total[start][keep]
        self.key, self.n = key[flat], n[flat]
        seen = np.add.reduceat(n, start)[keep] if len(key) else np.zeros(0)
        self.rest = (self.total - seen + PULL) / (self.total + PULL)

    def refine(self, key: np.ndarray, before: np.ndarray) -> np.ndarray:
        """The predictions for keys of this length, given their suffixes'."""
        has, i = find(self.ctx, key >> U64(16))
        if not has.any():
            return before
        hit, j = find(self.key, key)
        n = np.where(hit, self.n[j], 0.0) if len(self.n) else 0.0
        return np.where(has, n / (self.total[i] + PULL) + self.rest[i] * before, before)


class Upper:
    """The root and the contexts of large share; ranks of classes; what a class's words share."""

    def __init__(self, mass: np.ndarray, divergence: float):
        self.divergence = divergence
        order = np.argsort(-mass[1:], kind="stable") + 1
        self.rank = np.zeros(65536, np.int64)
        self.rank[order] = np.arange(1, 65536)
        self.log_mass = np.log10(mass)
        self.root = np.empty(65536)
        self.root[self.rank] = mass / mass[1:].sum()
        self.levels: list[Level] = []
        self.hot_pairs, self.hot_triples = np.zeros(0, U64), np.zeros(0, U64)

    def predict(self, key: np.ndarray) -> np.ndarray:
        p = self.root[(key & U64(0xFFFF)).astype(np.int64)]
        for d, level in enumerate(self.levels, 1):
            p = level.refine(short_key(key, d), p)
        return p

    def grow(self, key: np.ndarray, n: np.ndarray, total: np.ndarray) -> None:
        """Adds the next level from its sorted entries."""
        d = len(self.levels) + 1
        full = key if d == DEPTH else (key >> U64(16)) << U64(64 - 16 * d) | key & U64(0xFFFF)
        self.levels.append(Level(key, n, total, self.predict(full), self.divergence))

    def bucket(self, key: np.ndarray, block: int, n: int) -> np.ndarray:
        hot = find(self.hot_pairs, context(key, 2))[0]
        return bucket_of(fmix(np.where(hot, context(key, 3), context(key, 2)) + hot.astype(U64)), n)

    def deeper(self, key: np.ndarray, rows: list) -> list[tuple[int, Level]]:
        return list(enumerate(deep_levels(key, self), 2))


class Whole(Upper):
    """The root, and the buckets that count each context whole; hot triples are answered there, too."""

    def __init__(self, mass: np.ndarray, divergence: float):
        super().__init__(mass, divergence)
        self.split, self.triples = np.zeros(65536, bool), np.zeros(0, U64)

    def settle(self, size: np.ndarray, pair_size: np.ndarray, triples: np.ndarray, triple_size: np.ndarray, unit: float, n: int) -> None:
        """Pieces of at most about ``unit`` positions, their buckets, and the buckets that need each row."""
        self.triples, pairs = triples, self.hot_pairs
        rest = [size - np.bincount((pairs >> U64(16)).astype(np.int64), pair_size, 65536), pair_size - np.bincount(find(pairs, triples >> U64(16))[1], triple_size, len(pairs)), triple_size.astype(float)]
        self.pieces = [np.maximum(1, np.ceil(r / unit)).astype(np.int64) for r in rest]
        self.pieces[0][~self.split] = 1
        k = np.concatenate(self.pieces)
        first = np.cumsum(k) - k
        self.first = np.split(first, np.cumsum([len(x) for x in self.pieces])[:-1])
        self.home = deal_evenly(np.repeat(np.concatenate(rest) / k, k), n)
        home = np.split(self.home, np.cumsum([x.sum() for x in self.pieces])[:-1])
        own = [np.repeat(c, x) for c, x in zip((np.arange(65536, dtype=U64), pairs, triples), self.pieces, strict=True)]
        self.to = []
        for d in range(DEPTH):
            ctx = np.concatenate([own[e] >> U64(16 * (e - d)) for e in range(d, DEPTH)])
            to = np.concatenate(home[d:])
            if d == 0:
                ok = self.split[ctx.astype(np.int64)]
                ctx, to = ctx[ok], to[ok]
            order = np.lexsort((to, ctx))
            ctx, to = ctx[order], to[order]
            new = np.ones(len(ctx), bool)
            new[1:] = (ctx[1:] != ctx[:-1]) | (to[1:] != to[:-1])
            self.to.append((ctx[new], to[new]))

    def bucket(self, key: np.ndarray, block: int, n: int) -> np.ndarray:
        part = lambda d: fmix((key >> U64(64 - 16 * d)) & U64(0xFFFF)).view(np.int64) & 0x7FFFFFFF
        one = context(key, 1).astype(np.int64)
        at = self.first[0][one] + part(2) % self.pieces[0][one]
        for d, table, by in ((2, self.hot_pairs, part(3)), (3, self.triples, np.full(len(key), int(fmix(np.array([block], U64))[0]) & 0x7FFFFFFF))):
            has, i = find(table, context(key, d))
            i = i[has]
            at[has] = self.first[d - 1][i] + by[has] % self.pieces[d - 1][i]
        return self.home[at]

    def deeper(self, key: np.ndarray, rows: list) -> list[tuple[int, Level]]:
        """All levels of a bucket's training positions; contexts that are split come as rows."""
        key, n = np.unique(key, return_counts=True)
        away = [self.split[context(key, 1).astype(np.int64)], find(self.hot_pairs, context(key, 2))[0], find(self.triples, context(key, 3))[0]]
        levels: list[tuple[int, Level]] = []
        for d in range(1, DEPTH + 1):
            here = ~away[d - 1]
            got = [(short_key(key[here], d), n[here]), *rows[d - 1]]
            k, c, total = _seen(*add_up(*(np.concatenate(x) for x in zip(*got, strict=True))))
            full = k if d == DEPTH else (k >> U64(16)) << U64(64 - 16 * d) | k & U64(0xFFFF)
            before = self.predict(full)
            for e, level in levels:
                before = level.refine(short_key(full, e), before)
            levels.append((d, Level(k, c, total, before, self.divergence)))
        return levels


def deal_evenly(weight: np.ndarray, n: int) -> np.ndarray:
    """A bucket for each piece: the heaviest first, to the bucket that holds least."""
    load = [(0.0, b) for b in range(n)]
    out = np.zeros(len(weight), np.int64)
    for i in np.argsort(-weight, kind="stable").tolist():
        w, out[i] = load[0]
        heapq.heapreplace(load, (w + max(1.0, weight[i]), int(out[i])))
    return out


def _learn_counts(docs: DataFrame, learn: Column, n: int) -> DataFrame:
    """Counts of words (all) and of pairs (from LEAST on), by bucket, in the shared folder."""

    def count(batches):
        words, pairs = Tally(WORD, n), Tally(PAIR, n)
        for c in chunks(batches):
            w, _, flow, _, inside = symbols(c)
            yield from words.add(np.concatenate([w, np.full(c.n, END, U64)]))
            yield from pairs.add(short_key(full_keys(flow, inside), 1))
        yield from words.flush()
        yield from pairs.flush()

    packed = ids_and_text(docs).where(learn).select("text").mapInArrow(count, PACKED).repartitionById(n, F.col("bucket"))
    return cut(packed.mapInArrow(_totals, PACKED + ", total bigint, distinct bigint"))


def _totals(batches):
    held: dict[tuple[int, int], list] = {}
    for b in batches:
        for kind, bucket, x in zip(b.column("kind").to_pylist(), b.column("bucket").to_pylist(), b.column("payload"), strict=True):
            held.setdefault((kind, bucket), []).append(unsqueeze(x.as_py(), "u8", "i8"))
    for (kind, bucket), got in held.items():
        k, c = add_up(*(np.concatenate(x) for x in zip(*got, strict=True)))
        total, distinct = int(c.sum()), len(k)
        if kind == PAIR:
            k, c = k[c >= LEAST], c[c >= LEAST]
        yield pa.RecordBatch.from_arrays([*rows_out([(kind, bucket, 0, squeeze(k, c))]).columns, pa.array([total]), pa.array([distinct])], names=["kind", "bucket", "block", "payload", "total", "distinct"])


def _entries(counts: DataFrame, kind: int, least: float) -> tuple[np.ndarray, np.ndarray]:
    """Entries of at least that count, sorted: a bounded number where least is a share of all positions."""

    def run(batches):
        for b in batches:
            for x in b.column("payload"):
                k, c = unsqueeze(x.as_py(), "u8", "i8")
                ok = c >= least
                yield pa.RecordBatch.from_arrays([pa.array(k[ok].view(np.int64)), pa.array(c[ok])], names=["k", "n"])

    got = counts.where(F.col("kind") == kind).mapInArrow(run, "k bigint, n bigint").toPandas()
    k, n = got["k"].to_numpy(np.int64).view(U64), got["n"].to_numpy(np.int64)
    order = np.argsort(k)
    return k[order], n[order]


def _class_mass(counts: DataFrame) -> np.ndarray:
    """Count, distinct words and one place for the unknown, by class; START has none of its own."""

    def run(batches):
        for b in batches:
            for x in b.column("payload"):
                k, c = unsqueeze(x.as_py(), "u8", "i8")
                cls, c = add_up(classes(k), c + 1)
                yield pa.RecordBatch.from_arrays([pa.array(cls), pa.array(c)], names=["cls", "n"])

    got = counts.where(F.col("kind") == WORD).mapInArrow(run, "cls bigint, n bigint").groupBy("cls").agg(F.sum("n").alias("n")).toPandas()
    mass = np.ones(65536)
    mass[got["cls"].to_numpy(np.int64)] += got["n"].to_numpy(float)
    return mass


def learn_upper(docs: DataFrame, learn: Column, n: int, counts: DataFrame, total: int) -> Upper:
    """The upper tree: pairs of words from the counts, then what follows hot pairs and triples from one more pass."""
    up = Upper(_class_mass(counts), DIVERGENCE)
    least, hot = max(LEAST, P_MIN * total), max(LEAST, HOT * total)
    key, m = _entries(counts, PAIR, least)
    a, b = up.rank[(key >> U64(16)).astype(np.int64)].astype(U64), up.rank[(key & U64(0xFFFF)).astype(np.int64)].astype(U64)
    key = a << U64(16) | b
    order = np.argsort(key)
    key, m, a, b = key[order], m[order], a[order], b[order]
    ends = int(counts.where(F.col("kind") == WORD).mapInArrow(_count_of(END), "n bigint").agg(F.sum("n")).first()[0] or 0)
    # a class comes before another token as often as it occurs; the start, as often as texts begin
    often = np.zeros(65536)
    found, where = _class_counts(counts)
    often[up.rank[found]] = where
    often[START] = ends
    up.grow(key, m, often[a.astype(np.int64)])
    pair, size = b << U64(16) | a, m  # the pair that the next position sees, nearest first
    stop = U64(up.rank[STOP])
    ok = (size >= hot) & (b != stop)
    pair, size = np.append(pair[ok], U64(0)), np.append(size[ok], ends)  # both before the start
    order = np.argsort(pair)
    up.hot_pairs, size = pair[order], size[order]
    after = _after_hot(docs, learn, n, up, hot, least)
    key, m = _entries(after, AFTER_PAIR, least)
    up.grow(key, m, size[find(up.hot_pairs, key >> U64(16))[1]])
    rows = after.where(F.col("kind") == AFTER_TRIPLE).mapInArrow(_triples, "k bigint, n bigint, total bigint").toPandas()
    key = rows["k"].to_numpy(np.int64).view(U64)
    order = np.argsort(key)
    key, m, tot = key[order], rows["n"].to_numpy(np.int64)[order], rows["total"].to_numpy(np.int64)[order]
    up.hot_triples = np.unique(key >> U64(16))
    ok = m >= least
    up.grow(key[ok], m[ok], tot[ok])
    return up


def _count_of(word):
    def run(batches):
        for b in batches:
            for x in b.column("payload"):
                k, c = unsqueeze(x.as_py(), "u8", "i8")
                yield pa.RecordBatch.from_arrays([pa.array([int(c[k == word].sum())])], names=["n"])

    return run


def _class_counts(counts: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    def run(batches):
        for b in batches:
            for x in b.column("payload"):
                k, c = unsqueeze(x.as_py(), "u8", "i8")
                cls, c = add_up(classes(k), c)
                yield pa.RecordBatch.from_arrays([pa.array(cls), pa.array(c)], names=["cls", "n"])

    got = counts.where(F.col("kind") == WORD).mapInArrow(run, "cls bigint, n bigint").groupBy("cls").agg(F.sum("n").alias("n")).toPandas()
    return got["cls"].to_numpy(np.int64), got["n"].to_numpy(np.int64)


def _triples(batches):
    """Entries and totals of triples; one entry at least for each, so that every hot triple is known."""
    for b in batches:
        for x in b.column("payload"):
            k, c, total = unsqueeze(x.as_py(), "u8", "i8", "i8")
            yield pa.RecordBatch.from_arrays([pa.array(k.view(np.int64)), pa.array(c), pa.array(total)], names=["k", "n", "total"])


def _after_hot(docs: DataFrame, learn: Column, n: int, up: Upper, hot: float, least: float) -> DataFrame:
    """What follows hot pairs, and hot triples, with counts of at least ``least`` (or a hot triple's most frequent)."""
    shared = docs.sparkSession.sparkContext.broadcast(up)

    def count(batches):
        up = shared.value
        pairs, triples = Tally(AFTER_PAIR, n), Tally(AFTER_TRIPLE, n)
        for c in chunks(batches):
            _, _, flow, _, inside = symbols(c)
            key = full_keys(up.rank[flow], inside)
            key = key[find(up.hot_pairs, context(key, 2))[0]]
            yield from pairs.add(short_key(key, 2))
            yield from triples.add(key)
        yield from pairs.flush()
        yield from triples.flush()

    def total(batches):
        held: dict[int, list] = {}
        for b in batches:
            for kind, x in zip(b.column("kind").to_pylist(), b.column("payload"), strict=True):
                held.setdefault(kind, []).append(unsqueeze(x.as_py(), "u8", "i8"))
        for kind, got in held.items():
            k, c = add_up(*(np.concatenate(x) for x in zip(*got, strict=True)))
            at = edges(k >> U64(16))
            size = np.diff(at)
            tot = np.repeat(np.add.reduceat(c, at[:-1]), size)
            if kind == AFTER_PAIR:
                ok = c >= least
                yield rows_out([(kind, 0, 0, squeeze(k[ok], c[ok]))])
            else:
                best = c == np.repeat(np.maximum.reduceat(c, at[:-1]), size)
                first = np.zeros(len(k), bool)
                first[np.minimum.reduceat(np.where(best, np.arange(len(k)), len(k)), at[:-1])] = True
                ok = (tot >= hot) & ((c >= least) | first)
                yield rows_out([(kind, 0, 0, squeeze(k[ok], c[ok], tot[ok]))])

    return cut(ids_and_text(docs).where(learn).select("text").mapInArrow(count, PACKED).repartitionById(n, F.col("bucket")).mapInArrow(total, PACKED))


def learn_whole(docs: DataFrame, learn: Column, n: int, counts: DataFrame, total: int) -> tuple[Whole, DataFrame]:
    """The root, the sizes that decide the pieces, and the rows of the contexts that are split."""
    up = Whole(_class_mass(counts), DIVERGENCE)
    unit = max(LEAST, total / (PIECES * n))
    size = np.zeros(65536, np.int64)
    found, where = _class_counts(counts)
    size[up.rank[found]] = where
    stop = up.rank[STOP]
    size[START], size[stop] = size[stop], 0  # texts begin as often as they end, and nothing follows an end
    up.split = size >= unit
    key, m = _entries(counts, PAIR, unit)
    a, b = up.rank[(key >> U64(16)).astype(np.int64)].astype(U64), up.rank[(key & U64(0xFFFF)).astype(np.int64)].astype(U64)
    pair, m = np.append(b << U64(16) | a, U64(0)), np.append(m, size[START])  # nearest first; both before the start
    ok = (m >= unit) & (pair >> U64(16) != U64(stop))
    order = np.argsort(pair[ok])
    up.hot_pairs, m = pair[ok][order], m[ok][order]
    rows = _split_rows(docs, learn, n, up, unit)

    def sizes(batches):
        for b in batches:
            for x in b.column("payload"):
                k, c = unsqueeze(x.as_py(), "u8", "i8")
                k, c = add_up(k >> U64(16), c)
                yield pa.RecordBatch.from_arrays([pa.array(k.view(np.int64)), pa.array(c)], names=["k", "n"])

    got = rows.where(F.col("kind") == ROWS[2]).mapInArrow(sizes, "k bigint, n bigint").toPandas().sort_values("k")
    up.settle(size, m, got["k"].to_numpy(np.int64).view(U64), got["n"].to_numpy(np.int64), unit, n)
    return up, rows


def _split_rows(docs: DataFrame, learn: Column, n: int, up: Whole, unit: float) -> DataFrame:
    """Every next symbol, with its count, of each split context: entries are added up apart, then gathered by context."""
    shared = docs.sparkSession.sparkContext.broadcast(up)

    def count(batches):
        up, tallies = shared.value, [Tally(kind, n) for kind in ROWS]
        for c in chunks(batches):
            _, _, flow, _, inside = symbols(c)
            key = full_keys(up.rank[flow], inside)
            key = key[up.split[context(key, 1).astype(np.int64)]]
            yield from tallies[0].add(short_key(key, 1))
            key = key[find(up.hot_pairs, context(key, 2))[0]]
            yield from tallies[1].add(short_key(key, 2))
            yield from tallies[2].add(key)
        for t in tallies:
            yield from t.flush()

    def summed(batches):
        held: dict[int, list] = {}
        for b in batches:
            for kind, x in zip(b.column("kind").to_pylist(), b.column("payload"), strict=True):
                held.setdefault(kind, []).append(unsqueeze(x.as_py(), "u8", "i8"))
        for kind, got in held.items():
            yield kind, *add_up(*(np.concatenate(x) for x in zip(*got, strict=True)))

    def by_context(batches):
        for kind, k, c in summed(batches):
            for b, (key, m) in dealt(bucket_of(fmix(k >> U64(16)), n), k, c):
                yield rows_out([(kind, b, 0, squeeze(key, m))])

    def gathered(batches):
        for kind, k, c in summed(batches):
            if kind == ROWS[2]:
                at = edges(k >> U64(16))
                ok = np.repeat(np.add.reduceat(c, at[:-1]), np.diff(at)) >= unit
                k, c = k[ok], c[ok]
            if len(k):
                yield rows_out([(kind, 0, 0, squeeze(k, c))])

    packed = ids_and_text(docs).where(learn).select("text").mapInArrow(count, PACKED)
    return cut(packed.repartitionById(n, F.col("bucket")).mapInArrow(by_context, PACKED).repartitionById(n, F.col("bucket")).mapInArrow(gathered, PACKED))


def _sent_rows(rows: DataFrame, up) -> DataFrame:
    """Each row of a split context, for every bucket that holds a piece of it."""

    def run(batches):
        for b in batches:
            for kind, x in zip(b.column("kind").to_pylist(), b.column("payload"), strict=True):
                k, c = unsqueeze(x.as_py(), "u8", "i8")
                own, to = up.value.to[kind - ROWS[0]]
                at = edges(k >> U64(16))
                for lo, hi in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
                    ctx, row = k[lo] >> U64(16), squeeze(k[lo:hi], c[lo:hi])
                    for bucket in to[np.searchsorted(own, ctx) : np.searchsorted(own, ctx, side="right")].tolist():
                        yield rows_out([(kind, bucket, 0, row)])

    return rows.mapInArrow(run, PACKED)


def deep_levels(key: np.ndarray, up: Upper) -> tuple[Level, Level]:
    """Levels two and three of a bucket's training positions, without those that the upper tree holds."""
    key, n = np.unique(key, return_counts=True)
    plain = ~find(up.hot_pairs, context(key, 2))[0]
    two, m = add_up(short_key(key[plain], 2), n[plain])
    two, m, total = _seen(two, m)
    before = up.predict((two >> U64(16)) << U64(32) | two & U64(0xFFFF))
    second = Level(two, m, total, before, up.divergence)
    key, n, total = _seen(key, n)
    return second, Level(key, n, total, second.refine(short_key(key, 2), up.predict(key)), up.divergence)


def _seen(key: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Entries of the contexts seen LEAST times, with those times."""
    at = edges(key >> U64(16))
    total = np.repeat(np.add.reduceat(n, at[:-1]), np.diff(at)) if len(key) else n
    ok = total >= LEAST
    return key[ok], n[ok], total[ok]


OWN_KINDS = ("i8", "u1", "u1", "i8", "f8", "i8", "f8")


def score_texts(docs: DataFrame, held_out: Column, whole: bool = False) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score for every row; whole: nothing is pooled."""
    spark = docs.sparkSession
    tune(spark)
    n = parts(docs.select("text"), 8)
    counts = _learn_counts(docs, ~held_out, n)
    total, distinct = counts.where(F.col("kind") == WORD).agg(F.sum("total"), F.sum("distinct")).first()
    total, distinct = int(total or 0), int(distinct or 0)
    top, rows = learn_whole(docs, ~held_out, n, counts, total) if whole else (learn_upper(docs, ~held_out, n, counts, total), None)
    up = spark.sparkContext.broadcast(top)
    frequent = spark.sparkContext.broadcast(_entries(counts, WORD, max(1, HOT_WORD * total)))
    norm = float(np.log10(total + distinct + 1))

    def ask(batches):
        from pyspark import TaskContext

        task, made, held, docs_held, size = TaskContext.get().partitionId(), 0, [], 0, 0

        def give():
            block, top = task << 32 | made, up.value
            word, wdoc, flow, owner, inside, ids, none, out = (np.concatenate(x) for x in zip(*held, strict=True))
            m = len(ids)
            key = full_keys(top.rank[flow], inside)
            by = np.argsort(key)  # neighbours share their searches
            key, spot = key[by], owner[by]
            tree = np.bincount(spot, np.log10(top.predict(key)), m) - np.bincount(owner, top.log_mass[flow], m)
            by = np.argsort(word)
            word, wdoc = word[by], wdoc[by]
            has, at = find(frequent.value[0], word)
            c = frequent.value[1][at] if len(frequent.value[0]) else np.zeros(len(word), np.int64)
            base = np.bincount(wdoc[has], np.log10(c[has] + 1.0), m)
            known = np.bincount(wdoc[has], minlength=m)
            tokens = np.bincount(owner, minlength=m)
            order = np.arange(m, dtype=np.int64)
            rows = [(OWN, block % n, block, squeeze(order, ids, none, out, tokens.astype(np.int64), base, known.astype(np.int64), tree))]
            # words: each distinct (word, document) once, with how often
            w, d = word[~has], wdoc[~has]
            by = np.lexsort((d, np.cumsum(np.diff(w, prepend=U64(0)) > 0)))
            w, d = w[by], d[by]
            new = np.ones(len(w), bool)
            new[1:] = (w[1:] != w[:-1]) | (d[1:] != d[:-1])
            at = np.flatnonzero(new)
            times = np.diff(np.append(at, len(w)))
            rows += [(ASK_WORDS, b, block, squeeze(x, y.astype(np.uint16), t.astype(np.uint32))) for b, (x, y, t) in dealt(bucket_of(fmix(w[at]), n), w[at], d[at], times)]
            # positions that a deeper context may know, each with its document and whether it is learnt from
            open_ = ~find(top.hot_triples, context(key, DEPTH))[0]
            key, ref = key[open_], (spot[open_] << 1 | (out[spot[open_]] == 0)).astype(np.uint16)
            for b, (x, r) in dealt(top.bucket(key, block, n), key, ref):
                sym = [((x >> U64(s)) & U64(0xFFFF)).astype(np.uint16) for s in (48, 32, 16, 0)]
                rows.append((ASK_PLACES, b, block, squeeze(*sym, r)))
            for lo in range(0, len(rows), 256):
                yield rows_out(rows[lo : lo + 256])

        for c in chunks(batches):
            for lo in range(0, c.n, BLOCK_DOCS):
                one = c if c.n <= BLOCK_DOCS else Chunk(c.rows.slice(lo, BLOCK_DOCS))
                if held and (size >= BLOCK_WORDS or docs_held + one.n > BLOCK_DOCS):
                    yield from give()
                    made, held, docs_held, size = made + 1, [], 0, 0
                w, row, flow, owner, inside = symbols(one)
                ids = one.rows.column("doc_id")
                none = np.asarray(ids.is_null().to_numpy(zero_copy_only=False), np.uint8)
                out = one.rows.column("held_out").to_numpy(zero_copy_only=False).astype(np.uint8)
                word, wdoc = np.concatenate([w, np.full(one.n, END, U64)]), np.concatenate([row, np.arange(one.n)])
                held.append((word, wdoc + docs_held, flow, owner + docs_held, inside, ids.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64), none, out))
                docs_held += one.n
                size += len(flow)
        if held:
            yield from give()
        trim()

    def answer(batches):
        table, words, places, rows = [], [], [], [[] for _ in ROWS]
        for b in batches:
            for kind, block, x in zip(b.column("kind").to_pylist(), b.column("block").to_pylist(), b.column("payload"), strict=True):
                x = x.as_py()
                if kind == OWN:
                    yield rows_out([(OWN, 0, block, x)])
                elif kind == KNOWN:
                    table.append(unsqueeze(x, "u8", "i8"))
                elif kind in ROWS:
                    rows[ROWS.index(kind)].append(unsqueeze(x, "u8", "i8"))
                else:
                    (words if kind == ASK_WORDS else places).append((block, x))
        key, count = (np.concatenate(x) for x in zip(*table, strict=True)) if table else (np.zeros(0, U64), np.zeros(0, np.int64))
        order = np.argsort(key)
        key, count = key[order], count[order]
        for block, x in words:
            w, d, times = unsqueeze(x, "u8", "u2", "u4")
            has, at = find(key, w)
            c = np.where(has, count[at], 0) if len(key) else np.zeros(len(w), np.int64)
            base, known = np.bincount(d, times * np.log10(c + 1.0)), np.bincount(d, times * (c > 0))
            who = np.flatnonzero((base > 0) | (known > 0))
            if len(who):
                yield rows_out([(ASK_WORDS, 0, block, squeeze(who.astype(np.uint16), base[who], known[who].astype(np.int64)))])
        del table, words, key, count
        if not places:
            trim()
            return
        top, keys, refs = up.value, [], []
        for _, x in places:
            *sym, r = unsqueeze(x, *["u2"] * 5)
            k = np.zeros(len(r), U64)
            for s, part in zip((48, 32, 16, 0), sym, strict=True):
                k |= part.astype(U64) << U64(s)
            keys.append(k)
            refs.append(r)
        levels = top.deeper(np.concatenate([k[(r & 1) == 1] for k, r in zip(keys, refs, strict=True)]), rows)
        for (block, _), k, r in zip(places, keys, refs, strict=True):
            near = np.any([find(level.ctx, context(k, e))[0] for e, level in levels], 0)
            if near.any():
                k, d = k[near], r[near] >> 1
                p = deep = top.predict(k)
                for e, level in levels:
                    deep = level.refine(short_key(k, e), deep)
                gain = np.bincount(d, np.log10(deep) - np.log10(p))
                who = np.flatnonzero(gain)
                if len(who):
                    yield rows_out([(ASK_PLACES, 0, block, squeeze(who.astype(np.uint16), gain[who]))])
        del keys, refs
        trim()

    known_words = counts.where(F.col("kind") == WORD).select(F.lit(KNOWN).alias("kind"), "bucket", "block", "payload")
    asked = ids_and_text(docs, F.coalesce(held_out, F.lit(False)).alias("held_out")).mapInArrow(ask, PACKED)
    if whole:
        known_words = known_words.union(_sent_rows(rows, up))
    replies = known_words.union(asked).repartitionById(n, F.col("bucket")).mapInArrow(answer, PACKED)

    def finish(batches):
        own, more = {}, {}
        for b in batches:
            for kind, block, x in zip(b.column("kind").to_pylist(), b.column("block").to_pylist(), b.column("payload"), strict=True):
                if kind == OWN:
                    own[block] = x.as_py()
                else:
                    more.setdefault(block, []).append((kind, x.as_py()))
        for block in sorted(own):
            _, ids, none, out, tokens, base, known, tree = unsqueeze(own.pop(block), "i8", *OWN_KINDS)
            for kind, x in more.pop(block, ()):
                if kind == ASK_WORDS:
                    who, a, k = unsqueeze(x, "u2", "f8", "i8")
                    base[who] += a
                    known[who] += k
                else:
                    who, a = unsqueeze(x, "u2", "f8")
                    tree[who] += a
            cols = [pa.array(ids, mask=none == 1), pa.array(out == 1), pa.array(tokens), pa.array(known), pa.array(np.full(len(ids), total)), pa.array(base - tokens * norm), pa.array(base + tree)]
            yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"])
        trim()

    schema = "doc_id bigint, held_out boolean, n_tokens bigint, n_known bigint, train_tokens bigint, base_score double, score double"
    return replies.repartition(parts(docs.select("text"), 16), "block").mapInArrow(finish, schema)
