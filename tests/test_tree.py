"""The tree against dictionaries: structure after every step, any sizes, codecs, orders and schedules."""

import random
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from lazyagg.functions import varints
from lazyagg.operators.fragment import Fragment, FragmentCodec, delta_decode, delta_encode, rle_decode, rle_encode
from lazyagg.operators.kernel import Shape, States, concat, decode, encode, fold, sort_by_hash
from lazyagg.operators.tree import LazyTree

COUNT = Shape((("n", "sum"),))


def states(rows):
    return States(np.array([h for h, _, _ in rows], np.uint32), pa.array([k.encode() for _, k, _ in rows], pa.binary()), [pa.array([n for *_, n in rows], pa.int64())])


def result(tree):
    out = {}
    for s in tree.iterate():
        for k, n in zip(s.key.to_pylist(), s.cols[0].to_pylist(), strict=True):
            assert k not in out
            out[k] = n
    return out


def test_two_counts_of_a_key_add_up():
    assert fold(states([(1, "a", 2), (1, "a", 5)]), COUNT).cols[0].to_pylist() == [7]


def test_interleaved_keys_of_one_hash():
    got = fold(states([(1, "x", 1), (1, "y", 3), (1, "x", 2), (2, "z", 1)]), COUNT)
    assert sorted(zip(got.key.to_pylist(), got.cols[0].to_pylist(), strict=True)) == [(b"x", 3), (b"y", 3), (b"z", 1)]
    assert got.hash.tolist() == [1, 1, 2]


@pytest.mark.parametrize("codec", [FragmentCodec(), FragmentCodec.off(), FragmentCodec.row_block("zstd"), FragmentCodec(payload="lz4"), FragmentCodec("raw", "rle", "gzip"), FragmentCodec(payload=(lambda x: x[::-1], lambda x: x[::-1]))])
def test_fragment_round_trip(codec):
    shape = Shape((("n", "sum"), ("at", "argmin"), ("ids", "list")))
    r = random.Random(1)
    n = 50
    s = States(
        np.sort(np.array([r.choice([0, 5, 2**32 - 1, r.getrandbits(32)]) for _ in range(n)], np.uint32)), pa.array([bytes(r.choice(b"abc\0\xff") for _ in range(r.choice([0, 3, 200]))) for _ in range(n)], pa.binary()),
        [*(pa.array([r.choice([None, 0, -1, 127, 128, -(2**40), 2**61]) for _ in range(n)], pa.int64()) for _ in range(3)), pa.array([b"x" * (8 * r.randint(0, 4)) for _ in range(n)], pa.binary())],
    )
    back = Fragment(s, shape, codec).states()
    assert back.hash.tolist() == s.hash.tolist() and back.key.to_pylist() == s.key.to_pylist()
    assert [c.to_pylist() for c in back.cols] == [c.to_pylist() for c in s.cols]


def test_codecs_reject_unknown_names():
    for bad in ({"payload": "nope"}, {"hash": "zip"}, {"size": "delta"}):
        with pytest.raises(ValueError):
            FragmentCodec(**bad)


@given(st.lists(st.integers(0, 2**32 - 1)), st.lists(st.integers(0, 2**40)))
def test_column_codecs(h, x):
    h = np.sort(np.array(h, np.uint32))
    assert delta_decode(delta_encode(h), len(h)).tolist() == h.tolist()
    assert rle_decode(rle_encode(np.array(x, np.int64))).tolist() == x
    assert varints.decode(varints.encode(np.array(x, np.uint64)), len(x)).tolist() == x
    assert varints.unzigzag(varints.zigzag(np.array(x, np.int64) * -1)).tolist() == [-v for v in x]


def test_varint_bytes():
    assert [len(varints.encode(np.array([v], np.uint64))) for v in (0, 127, 128, 2**31)] == [1, 1, 2, 5]
    assert rle_encode(np.array([5, 5, 5, 7, 7, 5])) == bytes([5, 3, 7, 2, 5, 1])


@settings(max_examples=60, deadline=None)
@given(st.data())
def test_any_tree_counts_exactly(data):
    bits = data.draw(st.sampled_from([1, 4, 8, 32]))
    keys = data.draw(st.integers(1, 60))
    r = random.Random(data.draw(st.integers(0, 10**6)))
    hash_of = {f"k{i}": r.getrandbits(32) & ((1 << bits) - 1) for i in range(keys)}
    tree = LazyTree(COUNT, buffer_bytes=data.draw(st.sampled_from([60, 200, 900])), fanout=data.draw(st.sampled_from([4, 5, 8])), compressed=data.draw(st.booleans()), workers=data.draw(st.sampled_from([1, 3])), root_buffers=data.draw(st.sampled_from([1, 2, 4])), full_by=data.draw(st.sampled_from(["raw", "packed"])), min_fill=data.draw(st.sampled_from([0.0, 0.5])), finalize_split=data.draw(st.booleans()))
    want = Counter()
    for step in range(data.draw(st.integers(0, 12))):
        rows = [(hash_of[k], k, 1) for k in r.choices(sorted(hash_of), k=r.randint(0, 60))]
        if rows:
            tree.append(states(rows))
            want.update(k for _, k, _ in rows)
        tree.check()
        if step % 4 == 3:
            tree.finalize()
            tree.check(finalized=True)
            assert result(tree) == {k.encode(): v for k, v in want.items()}
    tree.finalize()
    tree.check(finalized=True)
    assert result(tree) == {k.encode(): v for k, v in want.items()}
    for k in list(want)[:3]:
        assert tree.lookup(hash_of[k], k.encode()).cols[0].to_pylist() == [want[k]]
    assert tree.lookup(3, b"none") is None


@pytest.mark.parametrize("order", ["up", "down", "shuffled"])
def test_tree_grows_levels(order):
    rows = [(i << 20, f"key{i:05d}", 1) for i in range(3000)]
    rows = rows[::-1] if order == "down" else rows
    if order == "shuffled":
        random.Random(2).shuffle(rows)
    tree = LazyTree(COUNT, buffer_bytes=300, fanout=4)
    for lo in range(0, len(rows), 64):
        tree.append(states(rows[lo : lo + 64]))
    tree.finalize()
    tree.check(finalized=True)
    assert len(tree.levels()) > 3 and len(result(tree)) == 3000 and tree.stats["splits"] > 100


def test_one_hash_keeps_a_leaf_whole_and_one_key_one_state():
    tree = LazyTree(COUNT, buffer_bytes=100, fanout=4)
    for k in range(200):
        tree.append(states([(9, f"k{k}", 1)]))
    tree.finalize()
    tree.check(finalized=True)
    assert len(tree.leaves()) == 1 and len(result(tree)) == 200
    tree = LazyTree(COUNT, buffer_bytes=100, fanout=4)
    for _ in range(500):
        tree.append(states([(9, "same", 1)]))
    tree.finalize()
    assert result(tree) == {b"same": 500}
    tree = LazyTree(COUNT, buffer_bytes=100)
    tree.finalize()
    assert result(tree) == {}
    tree.append(states([(1, "w" * 5000, 1)]))
    tree.finalize()
    assert result(tree) == {b"w" * 5000: 1}


def test_compression_pays_and_larger_buffers_do_less():
    r = random.Random(3)
    rows = [(r.getrandbits(32), f"http://host{r.randint(0, 50)}.example/{r.randint(0, 3000)}", 1) for _ in range(20000)]
    rows = [(hash(k) & 0xFFFFFFFF, k, n) for _, k, n in rows]
    seen = {}
    for name, kw in {"lazy": {"compressed": True}, "plain": {"compressed": False}, "large": {"buffer_bytes": 200_000}}.items():
        t = LazyTree(COUNT, **({"buffer_bytes": 20_000, "fanout": 8} | kw))
        for lo in range(0, len(rows), 500):
            t.append(states(rows[lo : lo + 500]))
        t.finalize()
        seen[name] = t.stats
    assert seen["lazy"]["peak_bytes"] < 0.7 * seen["plain"]["peak_bytes"]
    assert seen["large"]["packs"] < seen["lazy"]["packs"]


def test_encode_is_stable_under_concat_and_sort():
    a, b = states([(3, "b", 1), (1, "a", 2)]), states([(2, "c", 3)])
    s = sort_by_hash(concat([a, b]))
    size, raw = encode(s, COUNT)
    assert decode(s.hash, size, raw, COUNT).key.to_pylist() == [b"a", b"c", b"b"]


@pytest.mark.parametrize("policy", ["low_levels", "cold_subtrees"])
def test_spilled_fragments_change_nothing(policy):
    r, want = random.Random(7), Counter()
    tree = LazyTree(COUNT, buffer_bytes=2000, fanout=4, memory_bytes=5000, spill_policy=policy)
    for _ in range(60):
        rows = [(hash((3, i)) & 0xFFFFFFFF, f"key{i}", 1) for i in r.choices(range(1500), k=100)]
        want.update(k for _, k, _ in rows)
        tree.append(states(rows))
    tree.finalize()
    tree.check(finalized=True)
    assert result(tree) == {k.encode(): v for k, v in want.items()}
    assert tree.stats["spilled_fragments"] > 10 and tree.stats["peak_memory"] <= 5000 + 2000 + 1000


@pytest.mark.parametrize("spill", [None, 5000])
def test_stages_of_workers_build_the_same_tree(spill):
    r, built = random.Random(11), []
    batches = [[(hash((5, i)) & 0xFFFFFFFF, f"key{i}", 1) for i in r.choices(range(1500), k=100)] for _ in range(60)]
    for workers in (1, 3):
        tree = LazyTree(COUNT, buffer_bytes=2000, fanout=4, workers=workers, root_buffers=1, memory_bytes=spill)
        for k, rows in enumerate(batches):
            tree.append(states(rows))
            if k == 30:
                tree.finalize()
                tree.check(finalized=True)
        tree.finalize()
        tree.check(finalized=True)
        assert all(v > 0 for v in tree.stage_s.values())
        built.append((result(tree), tree.resident(), {k: v for k, v in tree.stats.items() if k != "blocked_s"}))
        tree.close()
    assert built[0] == built[1] and len(built[0][0]) > 1000
