"""The lazy tree: a buffer tree over hashes whose nodes keep compressed fragments.

A node is filling, full, unpacked, folded, drained, in that order (the raw root skips
unpacking).  States are appended to a root buffer; nothing is looked up.  A full root is
sorted by hash and folded; alone it splits in two under a new root, else it is cut at the
children's ranges and pushed down as packed fragments.  A full child is drained before its
parent gives it more.  With workers, sorting and folding of root buffers, unpacking and merging of the next full
nodes, and packing of the pieces pushed to children are stages that a pool runs; the thread that drains
takes their results in order, so the tree is the same with any number of workers.  Leaves divide between two different hashes; a leaf of one
hash stays whole.  Finalizing drains level by level, after which every key has one state, in a leaf.
"""

from __future__ import annotations

import tempfile
import time
from bisect import bisect_right
from collections import deque
from collections.abc import Callable, Iterator
from concurrent.futures import Future, ThreadPoolExecutor
from dataclasses import dataclass, field
from itertools import islice
from threading import Lock

import numpy as np

from .fragment import Fragment, FragmentCodec
from .kernel import Shape, States, concat, empty, encode, fold, sort_by_hash


@dataclass(eq=False)
class Node:
    """Children and the hashes that part them (child k takes hashes below separators[k]); fragments wait in its buffer."""

    children: list[Node] = field(default_factory=list)
    separators: list[int] = field(default_factory=list)
    fragments: list[Fragment] = field(default_factory=list)

    @property
    def leaf(self) -> bool:
        return not self.children

    def bytes(self, by: str) -> int:
        return sum(f.raw_bytes if by == "raw" else f.packed_bytes for f in self.fragments)


class LazyTree:
    """Deferred aggregation of one hash range in one task.

    buffer_bytes: capacity of the root buffer and of every node; fanout: most children of an inner
    node (the least is half of it); root_buffers: how many of them wait or fill; workers: threads of the stages (a stage holds at most that many unpacked nodes); compressed=False is the plain tree; full_by: raw or packed bytes tell when a node is full;
    min_fill: a leaf that folds below this share of its capacity is kept whole; finalize_split: divide leaves even when under capacity;
    memory_bytes: packed bytes above which fragments move to files of the task, those of the deepest level first (low_levels) or of
    the child of the root that was pushed to longest ago (cold_subtrees)."""

    def __init__(self, shape: Shape, *, buffer_bytes: int = 30 << 20, fanout: int = 64, codec: FragmentCodec | None = None, compressed: bool = True, root_buffers: int = 4, workers: int = 1, full_by: str = "raw", min_fill: float = 0.0, finalize_split: bool = False, memory_bytes: int | None = None, spill_policy: str = "low_levels"):
        if fanout < 4:
            raise ValueError("fanout must be at least 4")
        if spill_policy not in ("low_levels", "cold_subtrees"):
            raise ValueError(f"unknown spill policy {spill_policy}")
        self.shape, self.cap, self.fanout, self.full_by = shape, buffer_bytes, fanout, full_by
        self.codec = (codec or FragmentCodec()) if compressed else FragmentCodec.off()
        self.min_fill, self.finalize_split = min_fill, finalize_split
        self.root = Node()
        self.filling: list[States] = []
        self.filled = 0
        self.waiting: list[Future] = []
        self.root_buffers, self.workers, self.pool = root_buffers, workers, ThreadPoolExecutor(workers) if workers > 1 else None
        self.lock, self.stage_s = Lock(), dict.fromkeys(("sort", "merge", "pack", "unpack"), 0.0)
        self.stats = dict.fromkeys(("records", "packs", "unpacks", "bytes_in", "bytes_out", "sorts", "fold_in", "fold_out", "spills", "splits", "blocked_s", "collision_runs", "peak_bytes", "peak_states"), 0)
        self.by_column: dict[str, list[int]] = {}
        self.memory, self.policy, self.dir, self.clock, self.touched = memory_bytes, spill_policy, None, 0, {}
        self.held_bytes = self.held_states = self.inside_bytes = 0
        self.stats |= {"spilled_fragments": 0, "spilled_bytes": 0, "peak_memory": 0}

    # ---- adding

    def append(self, s: States) -> None:
        if not len(s):
            return
        self.stats["records"] += len(s)
        # a batch larger than the buffer goes in pieces
        each = max(1, int(self._size(s) / len(s)))
        step = max(1, self.cap // each)
        for lo in range(0, len(s), step):
            part = s.slice(lo, min(len(s), lo + step))
            self.filling.append(part)
            self.filled += each * len(part)
            if self.filled >= self.cap:
                self._turn_over()

    def _size(self, s: States) -> int:
        return 8 * len(s) + s.key.nbytes + sum(c.nbytes for c in s.cols)

    def _timed(self, stage: str, work: Callable, *given):
        """CPU seconds of the thread that runs a stage."""
        t = time.thread_time()
        out = work(*given)
        with self.lock:
            self.stage_s[stage] += time.thread_time() - t
        return out

    def _ready(self, parts: list[States]) -> States:
        s = self._timed("sort", lambda: sort_by_hash(concat(parts)))
        with self.lock:
            self.stats["sorts"] += 1
        return self._fold(s)

    def _turn_over(self) -> None:
        parts, self.filling, self.filled = self.filling, [], 0
        if not parts:
            return
        if self.pool is None:
            self._empty_root(self._ready(parts))
            return
        self.waiting.append(self.pool.submit(self._ready, parts))
        while len(self.waiting) >= self.root_buffers:  # all buffers are full: the inserter waits
            t = time.perf_counter()
            done = self.waiting.pop(0).result()
            self.stats["blocked_s"] += time.perf_counter() - t
            self._empty_root(done)

    def _fold(self, s: States) -> States:
        seen = {"collision_runs": 0}
        out = self._timed("merge", fold, s, self.shape, seen)
        with self.lock:
            self.stats["fold_in"] += len(s)
            self.stats["fold_out"] += len(out)
            self.stats["collision_runs"] += seen["collision_runs"]
        return out

    # ---- packing

    def _pack(self, s: States) -> Fragment:
        return self._taken(self._squeeze(s))

    def _squeeze(self, s: States) -> Fragment:
        return self._timed("pack", Fragment, s, self.shape, self.codec)

    def _packed(self, pieces: list[States]) -> list[Fragment]:
        made = map(self._squeeze, pieces) if self.pool is None or len(pieces) < 2 else self.pool.map(self._squeeze, pieces)
        return [self._taken(f) for f in made]

    def _taken(self, f: Fragment) -> Fragment:
        self.stats["packs"] += 1
        self.stats["bytes_out"] += f.packed_bytes
        self.held_bytes += f.packed_bytes
        self.inside_bytes += f.packed_bytes
        self.held_states += f.n
        for k, v in f.packed.items():
            a = self.by_column.setdefault(k, [0, 0])
            a[0] += f.raw.get(k, f.raw_bytes)
            a[1] += v
        return f

    def _unpack(self, node: Node) -> States:
        s = self._merge(node.fragments)
        self._dropped(node)
        return s

    def _merge(self, fragments: list[Fragment]) -> States:
        if not fragments:
            return empty(self.shape)
        parts = [self._timed("unpack", f.states) for f in fragments]
        return self._fold(self._timed("sort", lambda: sort_by_hash(concat(parts))))

    def _merged(self, nodes: list[Node]) -> Iterator[tuple[Node, States]]:
        """Each node emptied, with its folded states; the pool unpacks and merges the next few while the caller pushes one down.
        Draining a node leaves the fragments of those after it alone, so reading ahead is safe."""
        if self.pool is None:
            yield from ((n, self._unpack(n)) for n in nodes)
            return
        todo, ahead = iter(nodes), deque()
        for n in islice(todo, self.workers):
            ahead.append((n, self.pool.submit(self._merge, n.fragments)))
        while ahead:
            node, job = ahead.popleft()
            t = time.perf_counter()
            s = job.result()
            self.stats["blocked_s"] += time.perf_counter() - t
            self._dropped(node)
            for n in islice(todo, 1):
                ahead.append((n, self.pool.submit(self._merge, n.fragments)))
            yield node, s

    def _dropped(self, node: Node) -> None:
        self.stats["unpacks"] += len(node.fragments)
        self.stats["bytes_in"] += sum(f.packed_bytes for f in node.fragments)
        for f in node.fragments:
            self.held_bytes -= f.packed_bytes
            self.held_states -= f.n
            if f.path is None:
                self.inside_bytes -= f.packed_bytes
            f.drop()
        node.fragments = []

    def _full(self, node: Node) -> bool:
        return node.bytes(self.full_by) >= self.cap

    # ---- draining

    def _empty_root(self, s: States) -> None:
        if self.root.leaf:
            at = self._middle(s.hash)
            if at is None:
                self.root.fragments.append(self._pack(s))
            else:
                left, right = Node(fragments=[self._pack(s.slice(0, at))]), Node(fragments=[self._pack(s.slice(at, len(s)))])
                if self.root.fragments:  # a leaf of one hash waited here
                    old = self.root.fragments[0]
                    (left if old.lo < int(s.hash[at]) else right).fragments.extend(self.root.fragments)
                self.root = Node([left, right], [int(s.hash[at])])
                self.stats["splits"] += 1
        else:
            self._push(self.root, s)
            self._settle(self.root)
        self._note()

    @staticmethod
    def _middle(hashes: np.ndarray) -> int | None:
        """Where to cut: the change of hash nearest the middle; none within one hash."""
        change = np.flatnonzero(hashes[1:] != hashes[:-1]) + 1
        return int(change[np.abs(change - len(hashes) // 2).argmin()]) if len(change) else None

    def _push(self, node: Node, s: States) -> None:
        """Cut sorted states at the children's ranges and append the pieces to them."""
        self.stats["spills"] += 1
        cuts = [0, *np.searchsorted(s.hash, np.array(node.separators, np.uint64).astype(np.uint32)).tolist(), len(s)]
        given = [(c, a, b) for c, a, b in zip(node.children, cuts[:-1], cuts[1:], strict=True) if b > a]
        for (child, *_), f in zip(given, self._packed([s.slice(a, b) for _, a, b in given]), strict=True):
            child.fragments.append(f)
            if node is self.root:
                self.clock += 1
                self.touched[id(child)] = self.clock

    def _settle(self, node: Node) -> None:
        """Drain full children; their list grows meanwhile by parts that need no draining."""
        for child, s in self._merged([c for c in node.children if self._full(c)]):
            self._drain(node, node.children.index(child), s)
        if len(node.children) > self.fanout and node is self.root:
            right, sep = self._halve(node)
            self.root = Node([node, right], [sep])

    def _drain(self, parent: Node, k: int, s: States) -> None:
        """Push the states of child k down, or divide it."""
        node = parent.children[k]
        if node.leaf:
            at = self._middle(s.hash)
            small = 8 * len(s) + (len(encode(s, self.shape)[1]) if self.min_fill else self.cap) < self.min_fill * self.cap
            if at is None or small:
                node.fragments = [self._pack(s)]
            else:
                self._divide(parent, k, s, at)
            return
        self._push(node, s)
        self._settle(node)
        while len(node.children) > self.fanout:  # node is empty now, so it can be halved
            right, sep = self._halve(node)
            parent.children.insert(k + 1, right)
            parent.separators.insert(k, sep)
            node, k = right, k + 1

    def _divide(self, parent: Node, k: int, s: States, at: int) -> int:
        node, right = parent.children[k], Node(fragments=[self._pack(s.slice(at, len(s)))])
        node.fragments = [self._pack(s.slice(0, at))]
        parent.children.insert(k + 1, right)
        parent.separators.insert(k, int(s.hash[at]))
        self.stats["splits"] += 1
        return k + 1

    def _halve(self, node: Node) -> tuple[Node, int]:
        m = len(node.children) // 2
        right = Node(node.children[m:], node.separators[m:])
        sep = node.separators[m - 1]
        node.children, node.separators = node.children[:m], node.separators[: m - 1]
        right.fragments = []
        return right, sep

    # ---- results

    def finalize(self) -> None:
        """Drain every level from the root down; the tree goes on working afterwards."""
        for f in self.waiting:
            self._empty_root(f.result())
        self.waiting = []
        parts, self.filling, self.filled = self.filling, [], 0
        if parts:
            s = self._ready(parts)
            if self.root.leaf:
                self.root.fragments.append(self._pack(s))
            else:
                self._push(self.root, s)
                self._settle(self.root)
        level = [self.root]
        while level:
            for node, s in self._merged([n for n in level if len(n.fragments) > n.leaf]):
                if node.leaf:
                    node.fragments = [self._pack(s)]
                else:
                    self._push(node, s)
            level = [c for n in level for c in n.children]
        self._split_leaves()
        self._note()

    def _split_leaves(self) -> None:
        """After folding, leaves over capacity divide (all leaves with finalize_split)."""

        def visit(node: Node) -> None:
            k = 0
            while k < len(node.children):
                child = node.children[k]
                if child.leaf:
                    if child.fragments and (self._full(child) or self.finalize_split):
                        s = self._unpack(child)
                        at = self._middle(s.hash)
                        if at is None:
                            child.fragments = [self._pack(s)]
                        else:
                            k = self._divide(node, k, s, at)
                else:
                    visit(child)
                    while len(child.children) > self.fanout:
                        right, sep = self._halve(child)
                        node.children.insert(k + 1, right)
                        node.separators.insert(k, sep)
                        child, k = right, k + 1
                k += 1

        visit(self.root)
        while len(self.root.children) > self.fanout:
            parts, seps, node = [self.root], [], self.root
            while len(node.children) > self.fanout:
                node, sep = self._halve(node)
                parts.append(node)
                seps.append(sep)
            self.root = Node(parts, seps)

    def close(self) -> None:
        if self.pool is not None:
            self.pool.shutdown()

    def iterate(self) -> Iterator[States]:
        """One state a key in hash order, after finalize."""
        for leaf in self.leaves():
            for f in leaf.fragments:
                yield f.states()

    def lookup(self, hash_: int, key: bytes) -> States | None:
        """Unpack the buffers on the path of a key and merge what they hold of it; slower than a hash table's probe."""
        held, node = [], self.root
        while True:
            for f in node.fragments:
                if f.lo <= hash_ <= f.hi:
                    self.stats["unpacks"] += 1
                    s = f.states()
                    at = np.flatnonzero(s.hash == hash_)
                    at = [k for k in at.tolist() if s.key[k].as_py() == key]
                    if at:
                        held.append(s.take(np.array(at)))
            if node.leaf:
                break
            node = node.children[bisect_right(node.separators, hash_)]
        for s in self.filling:
            at = [k for k in np.flatnonzero(s.hash == hash_).tolist() if s.key[k].as_py() == key]
            if at:
                held.append(s.take(np.array(at)))
        return fold(sort_by_hash(concat(held)), self.shape) if held else None

    def leaves(self) -> list[Node]:
        level = [self.root]
        while level and not level[0].leaf:
            level = [c for n in level for c in n.children]
        return level

    def levels(self) -> list[list[Node]]:
        out, level = [], [self.root]
        while level:
            out.append(level)
            level = [c for n in level for c in n.children]
        return out

    def _note(self) -> None:
        """Running sums, so a root buffer costs the same however many fragments the tree holds."""
        self.stats["peak_bytes"] = max(self.stats["peak_bytes"], self.held_bytes + self.filled)
        self.stats["peak_states"] = max(self.stats["peak_states"], self.held_states)
        if self.memory is not None and self.inside_bytes > self.memory:
            self.inside_bytes = self._spill(self.inside_bytes)
        self.stats["peak_memory"] = max(self.stats["peak_memory"], self.inside_bytes + self.filled)

    def _spill(self, inside: int) -> int:
        if self.dir is None:
            self.dir = tempfile.TemporaryDirectory(prefix="tree")
        if self.policy == "low_levels":
            order = [n for level in reversed(self.levels()) for n in level]
        else:
            cold = sorted(self.root.children, key=lambda c: self.touched.get(id(c), 0)) or [self.root]
            order = []
            for c in cold:
                todo = [c]
                while todo:
                    n = todo.pop()
                    order.append(n)
                    todo += n.children
        for f in (f for n in order for f in n.fragments if f.path is None):
            if inside <= self.memory:
                break
            f.spill(f"{self.dir.name}/{self.stats['spilled_fragments']}")
            self.stats["spilled_fragments"] += 1
            self.stats["spilled_bytes"] += f.packed_bytes
            inside -= f.packed_bytes
        return inside

    def resident(self) -> list[int]:
        """States held at each level."""
        return [sum(f.n for n in level for f in n.fragments) for level in self.levels()]

    def check(self, finalized: bool = False) -> None:
        """Structure: equal leaf depth, child counts, order and ranges of fragments; after finalize, empty inner buffers and one state a key."""
        low = self.fanout // 2

        def walk(node: Node, lo: int, hi: int, depth: int) -> set[int]:
            for f in node.fragments:
                h = f.states().hash.astype(np.int64)
                assert (np.diff(h) >= 0).all() and lo <= h[0] and h[-1] < hi
            if node.leaf:
                assert not finalized or len(node.fragments) <= 1
                return {depth}
            assert not finalized or not node.fragments
            assert len(node.separators) == len(node.children) - 1 and node.separators == sorted(set(node.separators))
            assert len(node.children) <= self.fanout and (node is self.root or len(node.children) >= low)
            edges = [lo, *node.separators, hi]
            return set().union(*(walk(c, a, b, depth + 1) for c, a, b in zip(node.children, edges[:-1], edges[1:], strict=True)))

        assert len(walk(self.root, 0, 1 << 32, 0)) == 1
        held = [f for level in self.levels() for n in level for f in n.fragments]
        assert (self.held_bytes, self.held_states) == (sum(f.packed_bytes for f in held), sum(f.n for f in held))
        assert self.inside_bytes == sum(f.packed_bytes for f in held if f.path is None)
        if finalized:
            seen = [(int(h), k) for s in self.iterate() for h, k in zip(s.hash, s.key.to_pylist(), strict=True)]
            assert len(seen) == len(set(seen)) and [h for h, _ in seen] == sorted(h for h, _ in seen)
