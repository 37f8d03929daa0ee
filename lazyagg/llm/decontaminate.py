"""Benchmark decontamination by a generalised suffix automaton.

The automaton holds every test item as a sequence of words.  Training words stream
through it and keep the longest match that ends at each word; a match of
``window`` words, or of a whole item that is shorter, marks its words as hit.

Words that cannot take part are skipped first: a run of text can only match where
each pair of neighbouring words is a pair of some item, which numpy tests for whole
buffers.  Only such runs, their words compared as bytes, reach the automaton.

Items travel to the tasks in blocks of at most ``BLOCK_BYTES`` of text, each one broadcast.  A task keeps
their words and pairs as arrays while all fit ``KEEP_BYTES``; beyond that it gathers ``GROUP_BYTES`` of
documents and takes the blocks one after the other, so a block is prepared once for many chunks.  The
automaton itself is built for the few items whose pairs the gathered runs can cover, so it stays small
however many items there are.

Defined results: null or wordless texts have no words and no hits; items without
words match nothing; an item with a null id can hit but is not listed; repeated rows
and items count once each per row; an empty benchmark leaves all documents clean.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import IS_ALNUM, LOWER, ROLL, U64, Chunk, Spans, chunks, fmix, ids_and_text, per_row, tune

BLOCK_BYTES, KEEP_BYTES, GROUP_BYTES = 4 << 20, 16 << 20, 16 << 20
WINDOW = 10


class SuffixAutomaton:
    """All factors of a set of word sequences, with the items that hold them."""

    def __init__(self, items: list[tuple[str | None, list[int]]], window: int):
        self.step: list[dict[int, int]] = [{}]
        self.link, self.len = [-1], [0]
        items = [x for x in items if x[1]]
        for _, words in items:
            at = 0
            for w in words:
                at = self._grow(at, w)
        n = len(self.len)
        self.items: list[set[str]] = [set() for _ in range(n)]
        ends: list[list[tuple[int, str | None]]] = [[] for _ in range(n)]
        for name, words in items:
            at, seen = 0, set()
            for w in words:
                at = up = self.step[at][w]
                while up > 0 and up not in seen:
                    seen.add(up)
                    if name is not None:
                        self.items[up].add(name)
                    up = self.link[up]
            if len(words) < window:
                ends[at].append((len(words), name))
        # the state that a match of window words falls back to, and all short items that end with a state
        self.at_window, self.short = [0] * n, [()] * n
        for v in sorted(range(1, n), key=self.len.__getitem__):
            up = self.link[v]
            self.at_window[v] = v if self.len[up] < window <= self.len[v] else self.at_window[up]
            self.short[v] = (*self.short[up], *ends[v])

    def _grow(self, last: int, w: int) -> int:
        have = self.step[last].get(w)
        if have is not None:
            return have if self.len[have] == self.len[last] + 1 else self._split(last, w, have)
        new = self._state(self.len[last] + 1, {}, 0)
        p = last
        while p >= 0 and w not in self.step[p]:
            self.step[p][w] = new
            p = self.link[p]
        if p >= 0:
            q = self.step[p][w]
            self.link[new] = q if self.len[q] == self.len[p] + 1 else self._split(p, w, q)
        return new

    def _split(self, p: int, w: int, q: int) -> int:
        twin = self._state(self.len[p] + 1, dict(self.step[q]), self.link[q])
        self.link[q] = twin
        while p >= 0 and self.step[p].get(w) == q:
            self.step[p][w] = twin
            p = self.link[p]
        return twin

    def _state(self, length: int, step: dict, link: int) -> int:
        self.len.append(length)
        self.step.append(step)
        self.link.append(link)
        return len(self.len) - 1

    def scan(self, words, window: int):
        """(end, matched length, items) of every window or whole short item in a run of words."""
        v = size = 0
        step, link, length = self.step, self.link, self.len
        for i, w in enumerate(words):
            while v and w not in step[v]:
                v = link[v]
                size = length[v]
            if w in step[v]:
                v, size = step[v][w], size + 1
            else:
                v = size = 0
            if size >= window:
                yield i + 1, window, self.items[self.at_window[v]]
            for m, name in self.short[v]:
                if m <= size:
                    yield i + 1, m, () if name is None else (name,)


def words_of(chunk: Chunk) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Lower-cased bytes, and start, end and row of each word of letters, digits and non-ASCII."""
    data = LOWER[chunk.data]
    return (data, *chunk.runs(IS_ALNUM[data]))


def pair_codes(h: np.ndarray) -> np.ndarray:
    return fmix(h[:-1] * U64(ROLL) + h[1:])


def among(x: np.ndarray, table: np.ndarray) -> np.ndarray:
    """Whether each x is in a sorted table."""
    if not len(table):
        return np.zeros(len(x), bool)
    return table[np.minimum(np.searchsorted(table, x), len(table) - 1)] == x


class Words:
    """The words of a chunk's rows, with their hashes."""

    def __init__(self, chunk: Chunk):
        self.chunk = chunk
        self.data, self.s, self.e, self.row = words_of(chunk)
        self.hash = Spans(self.data).hash(self.s, self.e)
        self.hit, self.found = np.zeros(len(self.s) + 1, np.int32), {}

    def hits(self) -> np.ndarray:
        return np.cumsum(self.hit)[: len(self.s)] > 0

    def spell(self, raw: bytes, at) -> list[bytes]:
        return [raw[self.s[i] : self.e[i]] for i in at]


class Items:
    """One block of items as arrays: their words, and the pairs of neighbours that filter documents."""

    def __init__(self, items: list[tuple[str | None, str]], window: int):
        self.window, self.names = window, [n for n, _ in items]
        self.words = w = Words(Chunk(pa.record_batch({"text": pa.array([t for _, t in items], pa.string())})))
        self.raw = w.data.tobytes()
        self.size = per_row(w.row, len(items))
        self.first = np.cumsum(self.size) - self.size
        self.code, self.same = pair_codes(w.hash) if len(w.hash) else np.zeros(0, U64), w.row[1:] == w.row[:-1]
        self.pairs = np.unique(self.code[self.same])
        self.ones = np.unique(w.hash) if window == 1 else np.unique(w.hash[self.first[self.size == 1]])
        self.least = int(np.minimum(self.size[self.size > 0], window).min(initial=window))
        self.low = np.zeros(65536, bool)
        self.low[(w.hash & U64(65535)).astype(np.int64)] = True

    def runs(self, doc: Words) -> list[tuple[int, int]]:
        """Runs of words all of whose neighbouring pairs are pairs of some item, long enough to match."""
        n, may = len(doc.s), self.low[(doc.hash & U64(65535)).astype(np.int64)]
        pair = np.zeros(n + 1, bool)  # pair[i]: words i-1 and i are neighbours in an item
        k = np.flatnonzero(may[:-1] & may[1:] & (doc.row[:-1] == doc.row[1:]))
        pair[k[among(fmix(doc.hash[k] * U64(ROLL) + doc.hash[k + 1]), self.pairs)] + 1] = True
        first = np.flatnonzero(~pair[:n] & pair[1:])
        last = np.flatnonzero(pair[:n] & ~pair[1:]) + 1
        out = [(a, b) for a, b in zip(first.tolist(), last.tolist(), strict=True) if b - a >= self.least]
        if len(self.ones):
            out += [(a, a + 1) for a in np.flatnonzero(may & among(doc.hash, self.ones) & ~pair[:n] & ~pair[1:]).tolist()]
        return out

    def automaton(self, docs: list[tuple[Words, list[tuple[int, int]]]]) -> tuple[SuffixAutomaton, dict[bytes, int]]:
        """The automaton of the items that these runs can hold, and the numbers of its words."""
        at = [np.concatenate([np.arange(a, b) for a, b in runs]) for _, runs in docs]
        seen = np.unique(np.concatenate([d.hash[i] for (d, _), i in zip(docs, at, strict=True)]))
        codes = [pair_codes(d.hash)[np.concatenate([np.arange(a, b - 1) for a, b in runs])] for d, runs in docs if len(d.hash) > 1]
        codes = np.unique(np.concatenate(codes)) if codes else np.zeros(0, U64)
        own = self.words.row[:-1][self.same & among(self.code, codes)]
        shared = np.bincount(own, minlength=len(self.size))
        known = np.bincount(self.words.row[among(self.words.hash, seen)], minlength=len(self.size))
        want = np.minimum(self.size, self.window)
        pick = np.flatnonzero((want > 0) & (shared >= want - 1) & (known >= want))
        vocab: dict[bytes, int] = {}
        seqs = []
        for i in pick.tolist():
            words = self.words.spell(self.raw, range(self.first[i], self.first[i] + self.size[i]))
            seqs.append((self.names[i], [vocab.setdefault(x, len(vocab)) for x in words]))
        return SuffixAutomaton(seqs, self.window), vocab

    def mark(self, group: list[Words]) -> None:
        """Adds this block's hits to all documents of a group."""
        todo = [(d, runs) for d in group if len(d.s) and (runs := self.runs(d))]
        if not todo or not len(self.words.s):
            return
        auto, vocab = self.automaton(todo)
        for d, runs in todo:
            raw = d.data.tobytes()
            for a, b in runs:
                seq = [vocab.get(x, -1) for x in d.spell(raw, range(a, b))]
                for end, size, items in auto.scan(seq, self.window):
                    d.hit[a + end - size] += 1
                    d.hit[a + end] -= 1
                    d.found.setdefault(int(d.row[a]), set()).update(items)


class Blocks:
    """Broadcast handles, one for each block of items, and what a task keeps of them."""

    def __init__(self, docs: DataFrame, items: DataFrame, window: int):
        """The driver holds one block at a time."""
        spark = docs.sparkSession
        items = items.select(F.col("item_id").cast("string").alias("item"), F.col("text").cast("string").alias("text")).where("text is not null")
        size = int(items.agg(F.sum(F.octet_length("text") + 64)).first()[0] or 0)
        k = 1 + size // BLOCK_BYTES
        self.window, self.keep, self.group, self.handles, self.held = window, size <= KEEP_BYTES, GROUP_BYTES, [], None
        for b in range(k):
            part = items if k == 1 else items.where(F.pmod(F.xxhash64("item", "text"), F.lit(k)) == b)
            rows = [(r[0], r[1]) for r in part.collect()]
            if rows:
                self.handles.append(spark.sparkContext.broadcast(rows))

    def _prepared(self):
        if self.keep:
            if self.held is None:
                self.held = [Items(h.value, self.window) for h in self.handles]
                for h in self.handles:
                    h.__dict__.pop("_value", None)
            yield from self.held
            return
        for h in self.handles:
            yield Items(h.value, self.window)
            h.__dict__.pop("_value", None)

    def matched(self, batches):
        """Every chunk's words with all hits."""
        group, size = [], 0

        def settle():
            for block in self._prepared():
                block.mark(group)
            yield from group

        for c in chunks(batches):
            group.append(Words(c))
            size += len(c.data)
            if self.keep or size >= self.group:
                yield from settle()
                group, size = [], 0
        if group:
            yield from settle()


def match_items(docs: DataFrame, items: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id, n_words, n_hit and the sorted ids of the items that occur, for every document."""
    tune(docs.sparkSession)
    blocks = Blocks(docs, items, window)

    def scan(batches):
        for w in blocks.matched(batches):
            c, row, hit, found = w.chunk, w.row, w.hits(), w.found
            yield pa.RecordBatch.from_arrays(
                [c.rows.column("doc_id"), pa.array(per_row(row, c.n)), pa.array(per_row(row[hit], c.n)), pa.array([sorted(found.get(i, ())) for i in range(c.n)], pa.list_(pa.string()))],
                names=["doc_id", "n_words", "n_hit", "items"],
            )

    return ids_and_text(docs).mapInArrow(scan, "doc_id bigint, n_words bigint, n_hit bigint, items array<string>")


def decontaminate(docs: DataFrame, items: DataFrame, window: int = WINDOW, max_coverage: float = 0.5) -> DataFrame:
    """The documents without their hit spans.

    A maximal run of hit words goes from its first to its last byte; a document of
    which more than ``max_coverage`` of the words are hit goes as a whole.  Clean
    documents come back byte for byte; all columns stay.
    """
    tune(docs.sparkSession)
    blocks, schema = Blocks(docs, items, window), docs.schema

    def scan(batches):
        for w in blocks.matched(batches):
            c, s, e, row, hit = w.chunk, w.s, w.e, w.row, w.hits()
            n, k = per_row(row, c.n), per_row(row[hit], c.n)
            at = np.flatnonzero(hit)
            if not len(at):
                yield c.rows
                continue
            starts = np.flatnonzero(np.concatenate([[True], (np.diff(at) > 1) | (np.diff(row[at]) > 0)]))
            ends = np.concatenate([starts[1:], [len(at)]]) - 1
            gone = {}
            for a, b in zip(at[starts].tolist(), at[ends].tolist(), strict=True):
                gone.setdefault(int(row[a]), []).append((int(s[a] - c.off[row[a]]), int(e[b] - c.off[row[a]])))
            texts = c.rows.column("text").to_pylist()
            for i, spans in gone.items():
                raw, out, last = c.bytes(i), [], 0
                for x, y in spans:
                    out.append(raw[last:x])
                    last = y
                texts[i] = b"".join([*out, raw[last:]]).decode("utf-8", "replace")
            cols = [pa.array(texts, c.rows.schema.field(f).type) if f == "text" else c.rows.column(f) for f in c.rows.schema.names]
            yield pa.RecordBatch.from_arrays(cols, schema=c.rows.schema).filter(pa.array(k <= max_coverage * n))

    return docs.mapInArrow(scan, schema)


def digest(matches: DataFrame) -> DataFrame:
    """The contract's columns: the items hashed, and whether any word is hit."""
    return matches.select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("bigint").alias("n_items"),
        F.sha2(F.concat_ws(",", "items").cast("binary"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"),
    )


EMPTY_SHA = hashlib.sha256(b"").hexdigest()
