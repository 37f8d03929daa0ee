"""Arrow and numpy kernels over batches of states: sort by hash, fold equal keys, encode and decode."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from ..functions import varints


def keeps(merge: str) -> int:
    """k of a merge that keeps the k largest entries, else 0."""
    return int(merge[3:]) if merge.startswith("top") and merge[3:].isdigit() else 0


def is_list(merge: str) -> bool:
    return merge in ("list", "set") or keeps(merge) > 0


@dataclass(frozen=True)
class Shape:
    """Fields of a state as a task sees them: (name, merge), an argmin with its order column first."""

    fields: tuple[tuple[str, str], ...]

    @classmethod
    def of(cls, spec) -> Shape:
        return cls(tuple((f.name, f.merge) for f in spec.fields))

    @property
    def columns(self) -> list[tuple[str, str]]:
        return [c for n, m in self.fields for c in ([(f"{n}_by", "int"), (n, "int")] if m == "argmin" else [(n, "list" if is_list(m) else "int")])]

    @property
    def plain(self) -> list[int]:
        """Places of integer columns."""
        return [k for k, (_, kind) in enumerate(self.columns) if kind == "int"]


@dataclass
class States:
    """A batch: hashes, keys, and member columns (int64 with validity, or lists of entries as bytes)."""

    hash: np.ndarray
    key: pa.Array
    cols: list

    def __len__(self) -> int:
        return len(self.hash)

    def take(self, at) -> States:
        ix = pa.array(at)
        return States(self.hash[at], self.key.take(ix), [c.take(ix) for c in self.cols])

    def slice(self, a: int, b: int) -> States:
        return States(self.hash[a:b], self.key.slice(a, b - a), [c.slice(a, b - a) for c in self.cols])


def from_batch(b: pa.RecordBatch, shape: Shape) -> States:
    return States(b.column("hash").to_numpy(zero_copy_only=False).astype(np.uint32), b.column("key").cast(pa.binary()), [b.column(n) for n, _ in shape.columns])


def to_batch(s: States, shape: Shape, with_hash: bool = True) -> pa.RecordBatch:
    cols = ([pa.array(s.hash.astype(np.int64))] if with_hash else []) + [s.key.cast(pa.string()), *s.cols]
    return pa.RecordBatch.from_arrays(cols, names=["hash"] * with_hash + ["key", *(n for n, _ in shape.columns)])


def concat(parts: list[States]) -> States:
    if len(parts) == 1:
        return parts[0]
    return States(np.concatenate([p.hash for p in parts]), pa.concat_arrays([p.key for p in parts]), [pa.concat_arrays([p.cols[k] for p in parts]) for k in range(len(parts[0].cols))])


def empty(shape: Shape) -> States:
    return States(np.zeros(0, np.uint32), pa.array([], pa.binary()), [pa.array([], pa.int64() if kind == "int" else pa.binary()) for _, kind in shape.columns])


def sort_by_hash(s: States) -> States:
    """Stable; on 32-bit hashes numpy sorts by radix of the two halves."""
    low = np.argsort((s.hash & np.uint32(0xFFFF)).astype(np.uint16), kind="stable")
    order = low[np.argsort((s.hash[low] >> np.uint32(16)).astype(np.uint16), kind="stable")]
    return s.take(order)


def _ints(col: pa.Array, fill: int) -> np.ndarray:
    return pc.fill_null(col, fill).to_numpy(zero_copy_only=False).astype(np.int64)


def _reduced(data: np.ndarray, edge: np.ndarray, k: int) -> tuple[np.ndarray, pa.Buffer]:
    """Entries of each group, sorted: the k largest, or with k = 0 the distinct ones."""
    count = np.diff(edge) // 8
    value = np.frombuffer(data[edge[0] : edge[-1]].tobytes(), ">i8").astype(np.int64)
    group = np.repeat(np.arange(len(count)), count)
    order = np.lexsort((value, group))
    value, group = value[order], group[order]
    if k:
        keep = np.cumsum(count)[group] - np.arange(len(value)) <= k
    else:
        keep = np.ones(len(value), bool)
        keep[1:] = (value[1:] != value[:-1]) | (group[1:] != group[:-1])
    left = np.bincount(group[keep], minlength=len(count))
    return np.concatenate([[0], 8 * np.cumsum(left)]).astype(np.int64), pa.py_buffer(value[keep].astype(">i8").tobytes())


def fold(s: States, shape: Shape, counters: dict | None = None) -> States:
    """Merge equal keys of hash-sorted states: one state for each (hash, key), still in hash order.

    Within a run of one hash, keys may interleave; grouping by the key itself keeps them apart."""
    n = len(s)
    if n < 2:
        return s
    same_hash = s.hash[1:] == s.hash[:-1]
    if not same_hash.any():
        return s
    # only runs of two or more can hold equal keys; number their keys exactly
    in_run = np.zeros(n, bool)
    in_run[1:] |= same_hash
    in_run[:-1] |= same_hash
    code = np.arange(n, dtype=np.int64) + n
    at = np.flatnonzero(in_run)
    code[at] = s.key.take(pa.array(at)).dictionary_encode().indices.to_numpy(zero_copy_only=False)
    order = np.lexsort((code, s.hash))
    h, c = s.hash[order], code[order]
    new = np.ones(n, bool)
    new[1:] = (h[1:] != h[:-1]) | (c[1:] != c[:-1])
    first = np.flatnonzero(new)
    if counters is not None:
        counters["collision_runs"] = counters.get("collision_runs", 0) + int(len(np.unique(h[first][1:][h[first][1:] == h[first][:-1]])))
    if len(first) == n:
        return s.take(order)
    cols, k = [], 0
    big, small = np.iinfo(np.int64).max, np.iinfo(np.int64).min
    for _, merge in shape.fields:
        if merge == "argmin":
            by, val = s.cols[k].take(pa.array(order)), s.cols[k + 1].take(pa.array(order))
            group = np.cumsum(new) - 1
            o = np.lexsort((_ints(val, big), _ints(by, big), group))
            pick = pa.array(o[np.searchsorted(group[o], np.arange(len(first)))])
            cols += [by.take(pick), val.take(pick)]
            k += 2
            continue
        col = s.cols[k].take(pa.array(order))
        if is_list(merge):
            off = np.frombuffer(col.cast(pa.large_binary()).buffers()[1], np.int64)
            flat = col.cast(pa.large_binary())
            start = off[flat.offset : flat.offset + n + 1]
            edge = np.append(start[first], start[n])
            data = flat.buffers()[2]
            if merge != "list" and data is not None:
                edge, data = _reduced(np.frombuffer(data, np.uint8), edge, keeps(merge))
            cols.append(pa.Array.from_buffers(pa.large_binary(), len(first), [None, pa.py_buffer(edge.tobytes()), data]).cast(pa.binary()))
        else:
            f = {"sum": np.add, "min": np.minimum, "max": np.maximum}[merge]
            out = f.reduceat(_ints(col, {"sum": 0, "min": big, "max": small}[merge]), first)
            none = np.add.reduceat(pc.is_valid(col).to_numpy(zero_copy_only=False).astype(np.int64), first) == 0 if col.null_count else None
            cols.append(pa.array(out, mask=none))
        k += 1
    return States(h[first], s.key.take(pa.array(order[first])), cols)


# ---------------------------------------------------------------- serialized form


def _flat(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    x = pc.fill_null(col, b"").cast(pa.large_binary())
    off = np.frombuffer(x.buffers()[1], np.int64)[x.offset : x.offset + len(x) + 1]
    return off, np.frombuffer(x.buffers()[2], np.uint8) if x.buffers()[2] is not None else np.zeros(0, np.uint8)


def _scatter(buf: np.ndarray, at: np.ndarray, off: np.ndarray, data: np.ndarray) -> np.ndarray:
    n = np.diff(off)
    if len(n):
        place = np.repeat(at - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
        buf[place] = data[off[0] : off[-1]]
    return at + n


def encode(s: States, shape: Shape) -> tuple[np.ndarray, bytes]:
    """Sizes and payload of all states: key length, key, members, each state's bytes in a row.
    Integers are zigzag varints after a byte for null; lists a length and their entries."""
    off, data = _flat(s.key)
    klen = np.diff(off).astype(np.uint64)
    size = varints.sizes(klen) + np.diff(off)
    ready = []
    for (_, kind), col in zip(shape.columns, s.cols, strict=True):
        if kind == "int":
            ok = pc.is_valid(col).to_numpy(zero_copy_only=False)
            x = varints.zigzag(_ints(col, 0))
            x = np.where(ok, x + np.uint64(1), np.uint64(0)) if (x < np.uint64(1 << 63)).all() else None
            if x is None:
                raise OverflowError("members must stay below 2**62 in size")
            size += varints.sizes(x)
            ready.append((x, None))
        else:
            o, d = _flat(col)
            size += varints.sizes(np.diff(o).astype(np.uint64)) + np.diff(o)
            ready.append((o, d))
    buf = np.empty(int(size.sum()), np.uint8)
    at = np.cumsum(size) - size
    at = _scatter(buf, varints.put(buf, at, klen), off, data)
    for x, d in ready:
        at = varints.put(buf, at, x) if d is None else _scatter(buf, varints.put(buf, at, np.diff(x).astype(np.uint64)), x, d)
    return size, buf.tobytes()


def _gather(buf: np.ndarray, at: np.ndarray, n: np.ndarray) -> pa.Array:
    place = np.repeat(at - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
    off = np.concatenate([[0], np.cumsum(n)]).astype(np.int64)
    return pa.Array.from_buffers(pa.large_binary(), len(n), [None, pa.py_buffer(off.tobytes()), pa.py_buffer(buf[place].tobytes())]).cast(pa.binary())


def decode(hash_: np.ndarray, size: np.ndarray, payload: bytes, shape: Shape) -> States:
    buf = np.frombuffer(payload, np.uint8)
    n, at = varints.get(buf, np.cumsum(size) - size)
    n = n.astype(np.int64)
    key, at, cols = _gather(buf, at, n), at + n, []
    for _, kind in shape.columns:
        x, at = varints.get(buf, at)
        if kind == "int":
            none = x == 0
            cols.append(pa.array(varints.unzigzag(np.where(none, x, x - np.uint64(1))), mask=none))
        else:
            x = x.astype(np.int64)
            cols.append(_gather(buf, at, x))
            at = at + x
    return States(hash_, key, cols)
