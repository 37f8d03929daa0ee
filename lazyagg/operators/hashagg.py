"""Hash-table aggregators of one task: the tables hold the states, and their arrays are what is measured.

Two tables, each in two layouts.  The sparse table keeps its entries dense, in the order of their slots, behind a
bitmap with a count for each group of 48 slots; it probes quadratically and doubles at a load of 0.8.  The
shared table is open-addressed, with a lock byte and a whole slot for each place, at half load.  Slots
hold whole pairs (inline: all as wide as the widest key) or pointers to records of exact size on a heap.

Batches are probed as arrays: all keys of a batch take a step at a time, equal keys merge into the
entry that they find, and of several new keys at one empty slot the first claims it.
"""

from __future__ import annotations

import time

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from .kernel import Shape, States, concat, fold, is_list, sort_by_hash

GROUP, LOAD, SHARED_LOAD, START = 48, 0.8, 0.5, 1024
BIG, SMALL = np.iinfo(np.int64).max, np.iinfo(np.int64).min


def key_rows(key: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Keys as rows of bytes, padded with zeros, and their lengths."""
    x = key.cast(pa.large_binary())
    off = np.frombuffer(x.buffers()[1], np.int64)[x.offset : x.offset + len(x) + 1]
    data = np.frombuffer(x.buffers()[2], np.uint8) if x.buffers()[2] is not None else np.zeros(0, np.uint8)
    size = np.diff(off)
    out = np.zeros((len(x), int(size.max(initial=1))), np.uint8)
    row = np.repeat(np.arange(len(x)), size)
    out[row, np.arange(len(row)) - np.repeat(off[:-1] - off[0], size)] = data[off[0] : off[-1]]
    return out, size


class Members:
    """Integer members of entries in arrays, merged in place; a mask tells nulls.  Lists wait as (entry, bytes) and are joined when read."""

    def __init__(self, shape: Shape):
        self.shape = shape
        self.value = {k: np.zeros(0, np.int64) for k in shape.plain}
        self.valid = {k: np.zeros(0, bool) for k in shape.plain}
        self.lists: list[tuple[np.ndarray, list[pa.Array]]] = []

    def insert(self, at: np.ndarray) -> None:
        for k in self.value:
            self.value[k], self.valid[k] = np.insert(self.value[k], at, 0), np.insert(self.valid[k], at, False)

    def place(self, order: np.ndarray, n: int) -> None:
        """Entry i moves to place order[i] of n."""
        for k in self.value:
            v, ok = np.zeros(n, np.int64), np.zeros(n, bool)
            v[order], ok[order] = self.value[k], self.valid[k]
            self.value[k], self.valid[k] = v, ok

    def merge(self, at: np.ndarray, s: States) -> None:
        k = 0
        for _, merge in self.shape.fields:
            if is_list(merge):
                k += 1
                continue
            x, ok = pc.fill_null(s.cols[k], 0).to_numpy(zero_copy_only=False).astype(np.int64), pc.is_valid(s.cols[k]).to_numpy(zero_copy_only=False)
            old, had = self.value[k][at], self.valid[k][at]
            if merge == "argmin":
                y, yes = pc.fill_null(s.cols[k + 1], 0).to_numpy(zero_copy_only=False).astype(np.int64), pc.is_valid(s.cols[k + 1]).to_numpy(zero_copy_only=False)
                a, b = np.where(ok, x, BIG), np.where(had, old, BIG)
                c, d = np.where(yes, y, BIG), np.where(self.valid[k + 1][at], self.value[k + 1][at], BIG)
                take = (a < b) | (a == b) & (c < d) | ~had & ~self.valid[k + 1][at]
                for j, v, u in ((k, x, ok), (k + 1, y, yes)):
                    self.value[j][at], self.valid[j][at] = np.where(take, v, self.value[j][at]), np.where(take, u, self.valid[j][at])
                k += 2
                continue
            f, start = {"sum": (np.add, 0), "min": (np.minimum, BIG), "max": (np.maximum, SMALL)}[merge]
            both = f(np.where(had, old, start), np.where(ok, x, start))
            self.value[k][at], self.valid[k][at] = np.where(ok | had, both, 0), ok | had
            k += 1

    def columns(self, at: np.ndarray) -> list:
        return [pa.array(self.value[k][at], mask=~self.valid[k][at]) if k in self.value else pa.array([b""] * len(at), pa.binary()) for k in range(len(self.shape.columns))]

    def bytes(self) -> int:
        return sum(v.nbytes for v in self.value.values()) + sum(v.nbytes for v in self.valid.values())


class HashTable:
    """What both tables share: probing, growth, and the two layouts of an entry."""

    load, step = LOAD, 1

    def __init__(self, shape: Shape, layout: str):
        self.shape, self.inline = shape, layout == "inline"
        self.slots, self.n = START, 0
        self.members = Members(shape)
        self.count = dict.fromkeys(("records", "probes", "compares", "resizes", "updates", "inserts"), 0)
        self.seconds = dict.fromkeys(("map", "search", "create", "resize", "merge"), 0.0)
        self.peak, self.side = 0, []
        # inline: by place; pointer: the place holds the record's number, and records stay in order of arrival
        self.hash, self.size = np.zeros(self.places(), np.uint32), np.zeros(self.places(), np.int32)
        self.rows, self.ptr = np.zeros((self.places(), 1), np.uint8), np.zeros(self.places() if not self.inline else 0, np.int64)
        self.heap, self.start = np.zeros(1 << 12, np.uint8), np.zeros(1, np.int64)
        if self.inline:
            self.members.place(np.zeros(0, np.int64), self.places())
        else:
            self.hash, self.size, self.rows = np.zeros(0, np.uint32), np.zeros(0, np.int32), np.zeros((0, 1), np.uint8)

    # ---- by table

    def places(self) -> int:
        raise NotImplementedError

    def taken(self, slot: np.ndarray) -> np.ndarray:
        raise NotImplementedError

    def place(self, slot: np.ndarray) -> np.ndarray:
        raise NotImplementedError

    def open(self, slot: np.ndarray) -> np.ndarray:
        """Takes new slots, in order; where their entries go."""
        raise NotImplementedError

    # ---- adding

    def add(self, s: States) -> None:
        self.count["records"] += len(s)
        s = self._timed("merge", lambda: fold(sort_by_hash(s), self.shape))
        rows, size = self._timed("map", lambda: key_rows(s.key))
        if self.n + len(s) > self.load * self.slots:
            self._timed("resize", lambda: self._grow(self.n + len(s)))
        slot, known = self._timed("search", lambda: self._find(s.hash, rows, size))
        if (~known).any():
            self._timed("create", lambda: self._create(slot[~known], s.hash[~known], rows[~known], size[~known]))
        at = self._entry(slot)
        self._timed("merge", lambda: self.members.merge(at, s))
        if self.shape.plain != list(range(len(self.shape.columns))):
            self.side.append(s)
            if sum(map(len, self.side)) > 4 * max(self.n, 50_000):
                self.side = [fold(sort_by_hash(concat(self.side)), self.shape)]
        self.count["updates"] += int(known.sum())
        self.peak = max(self.peak, self.bytes())

    def _timed(self, what: str, do):
        t = time.perf_counter()
        out = do()
        self.seconds[what] += time.perf_counter() - t
        return out

    def _entry(self, slot: np.ndarray) -> np.ndarray:
        return self.place(slot) if self.inline else self.ptr[self.place(slot)]

    def _find(self, hash_: np.ndarray, rows: np.ndarray | None, size: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
        """The slot of each key, found or claimed, and whether it was found; without rows all are new."""
        n, mask = len(hash_), self.slots - 1
        at, slot, known = hash_.astype(np.int64) & mask, np.full(n, -1), np.zeros(n, bool)
        claimed = np.zeros(self.slots, bool)
        todo, tries = np.arange(n), 0
        while len(todo):
            self.count["probes"] += len(todo)
            here = at[todo]
            full = self.taken(here) if rows is not None or self.n else np.zeros(len(todo), bool)
            miss = full | claimed[here]
            if rows is not None and full.any():
                mine, e = todo[full], self._entry(here[full])
                same = (self.hash[e] == hash_[mine]) & (self.size[e] == size[mine])
                self.count["compares"] += int(same.sum())
                same[same] = self._equal(e[same], rows[mine[same]], size[mine[same]])
                slot[mine[same]], known[mine[same]] = here[full][same], True
            free = ~miss
            first = np.unique(here[free], return_index=True)[1]
            winners = todo[free][first]
            slot[winners] = at[winners]
            claimed[at[winners]] = True
            todo = todo[slot[todo] < 0]
            tries += 1
            at[todo] = (at[todo] + tries) & mask
        return slot, known

    def _equal(self, e: np.ndarray, rows: np.ndarray, size: np.ndarray) -> np.ndarray:
        if not len(e):
            return np.zeros(0, bool)
        if self.inline:
            w = min(rows.shape[1], self.rows.shape[1])
            return (self.rows[e, :w] == rows[:, :w]).all(1)  # equal lengths: what is beyond is padding
        row = np.repeat(np.arange(len(e)), size)
        inside = np.arange(len(row)) - np.repeat(np.cumsum(size) - size, size)
        differ = self.heap[self.start[e][row] + inside] != rows[row, inside]
        return np.bincount(row, differ, len(e)) == 0

    def _create(self, slot: np.ndarray, hash_: np.ndarray, rows: np.ndarray, size: np.ndarray) -> None:
        order = np.argsort(slot)
        slot, hash_, rows, size = slot[order], hash_[order], rows[order], size[order]
        at = self.open(slot)
        self.count["inserts"] += len(slot)
        if self.inline:
            if rows.shape[1] > self.rows.shape[1]:  # a wider key widens every slot
                self.rows = np.pad(self.rows, ((0, 0), (0, rows.shape[1] - self.rows.shape[1])))
            self.hash[at], self.size[at] = hash_, size
            self.rows[at, : rows.shape[1]] = rows
        else:
            first = len(self.hash)
            self.ptr[at] = first + np.arange(len(slot))
            self.hash, self.size = np.append(self.hash, hash_), np.append(self.size, size.astype(np.int32))
            begin = self.start[-1] + np.cumsum(size) - size
            while begin[-1] + size[-1] > len(self.heap):
                self.heap = np.pad(self.heap, (0, len(self.heap)))
            row = np.repeat(np.arange(len(slot)), size)
            inside = np.arange(len(row)) - np.repeat(np.cumsum(size) - size, size)
            self.heap[begin[row] + inside] = rows[row, inside]
            self.start = np.concatenate([self.start[:-1], begin, [begin[-1] + size[-1]]])
            self.members.insert(np.full(len(slot), first))
        self.n += len(slot)

    def _grow(self, want: int) -> None:
        old = self.used()
        at = self.place(old)
        hash_ = self.hash[at] if self.inline else self.hash[self.ptr[at]]
        keep = (self.hash[at], self.size[at], self.rows[at]) if self.inline else self.ptr[at]
        value = {k: (self.members.value[k][at], self.members.valid[k][at]) for k in self.members.value} if self.inline else {}
        while want > self.load * self.slots:
            self.slots *= 2
            self.count["resizes"] += 1
        n, self.n = self.n, 0
        self.clear()
        slot, _ = self._find(hash_, None, None)
        order = np.argsort(slot)
        to = self.open(slot[order])
        if self.inline:
            for a, b in zip((self.hash, self.size, self.rows), keep, strict=True):
                a[to] = b[order]
            for k, (v, ok) in value.items():
                self.members.value[k][to], self.members.valid[k][to] = v[order], ok[order]
        else:
            self.ptr[to] = keep[order]
        self.n = n

    def clear(self) -> None:
        """Empty places for the new number of slots; the heap's records stay."""
        if self.inline:
            self.hash, self.size = np.zeros(self.places(), np.uint32), np.zeros(self.places(), np.int32)
            self.rows = np.zeros((self.places(), self.rows.shape[1]), np.uint8)
            for k in self.members.value:
                self.members.value[k], self.members.valid[k] = np.zeros(self.places(), np.int64), np.zeros(self.places(), bool)
        else:
            self.ptr = np.zeros(self.places(), np.int64)

    # ---- results

    def results(self):
        if not self.n:
            return
        e = self._entry(self.used())
        size = self.size[e].astype(np.int64)
        off = np.concatenate([[0], np.cumsum(size)]).astype(np.int64)
        row = np.repeat(np.arange(len(e)), size)
        inside = np.arange(len(row)) - np.repeat(off[:-1], size)
        data = self.rows[e][row, inside] if self.inline else self.heap[self.start[e][row] + inside]
        key = pa.Array.from_buffers(pa.large_binary(), len(e), [None, pa.py_buffer(off.tobytes()), pa.py_buffer(data.tobytes())]).cast(pa.binary())
        s = States(self.hash[e], key, self.members.columns(e))
        if self.side:  # lists come from the side
            lists = fold(sort_by_hash(concat(self.side)), self.shape)
            s = States(lists.hash, lists.key, lists.cols)
        yield s

    def overhead(self) -> int:
        raise NotImplementedError

    def bytes(self) -> int:
        """Of the arrays that hold the entries, with what the table itself takes."""
        own = self.hash.nbytes + self.size.nbytes + self.members.bytes() + self.overhead()
        own += sum(c.nbytes for s in self.side for c in s.cols)
        return own + (self.rows.nbytes if self.inline else self.ptr.nbytes + int(self.start[-1]) + self.start.nbytes)

    def stats(self) -> dict:
        return self.count | self.seconds | {"unique": self.n, "peak_bytes": max(self.peak, self.bytes()), "bits_per_entry": 8 * self.overhead() / max(1, self.n)}


class SparseTable(HashTable):
    """Entries dense, in slot order; a bit for each slot, and where each group's entries begin."""

    load = LOAD

    def __init__(self, shape: Shape, layout: str):
        self.bits, self.before = np.zeros(-(-START // GROUP), np.uint64), np.zeros(-(-START // GROUP), np.uint32)
        super().__init__(shape, layout)

    def places(self) -> int:
        return self.n

    def taken(self, slot):
        return (self.bits[slot // GROUP] >> (slot % GROUP).astype(np.uint64) & np.uint64(1)).astype(bool)

    def place(self, slot):
        g = slot // GROUP
        low = self.bits[g] & ((np.uint64(1) << (slot % GROUP).astype(np.uint64)) - np.uint64(1))
        return self.before[g].astype(np.int64) + np.bitwise_count(low)

    def open(self, slot):
        at = self.place(slot)  # among the entries so far
        if self.inline:
            self.hash, self.size = np.insert(self.hash, at, 0), np.insert(self.size, at, 0)
            self.rows = np.insert(self.rows, at, 0, axis=0)
            self.members.insert(at)
        else:
            self.ptr = np.insert(self.ptr, at, 0)
        np.bitwise_or.at(self.bits, slot // GROUP, np.uint64(1) << (slot % GROUP).astype(np.uint64))
        count = np.bitwise_count(self.bits).astype(np.uint32)
        self.before = np.cumsum(count, dtype=np.uint32) - count
        return self.place(slot)

    def used(self):
        every = np.arange(self.slots)
        return every[self.taken(every)]

    def clear(self):
        groups = -(-self.slots // GROUP)
        self.bits, self.before = np.zeros(groups, np.uint64), np.zeros(groups, np.uint32)
        super().clear()

    def overhead(self):
        return self.bits.nbytes * GROUP // 64 + self.before.nbytes


class SharedTable(HashTable):
    """A whole place for every slot, with a lock byte that also tells whether it is taken."""

    load = SHARED_LOAD

    def __init__(self, shape: Shape, layout: str):
        self.lock = np.zeros(START, np.uint8)
        super().__init__(shape, layout)

    def places(self) -> int:
        return self.slots

    def taken(self, slot):
        return self.lock[slot] > 0

    def place(self, slot):
        return slot

    def open(self, slot):
        self.lock[slot] = 1
        return slot

    def used(self):
        return np.flatnonzero(self.lock)

    def clear(self):
        self.lock = np.zeros(self.slots, np.uint8)
        super().clear()

    def overhead(self):
        return self.lock.nbytes


def table_for(table: str, layout: str, shape: Shape) -> HashTable:
    return (SparseTable if table == "sparse" else SharedTable)(shape, layout)
