import random

import numpy as np
import pyarrow as pa
import pytest
from helpers import SCHEMA, WORD, empty_docs, lower, odd_docs, rows_of
from lazyagg.llm import jaccard
from pyspark.sql import functions as F


def plain(docs, words, num, den):
    rows = [(r["doc_id"], r["text"] or "") for r in docs.collect()]
    sets = []
    for _, t in rows:
        w = WORD.findall(lower(t))
        sets.append({tuple(w[k : k + words]) for k in range(len(w) - words + 1)} or ({tuple(w)} if w else set()))
    root = list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            a, b = sets[i], sets[j]
            if a and b and len(a & b) * den >= len(a | b) * num:
                x, y = sorted((find(i), find(j)))
                root[y] = x
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[find(i)] = min(d, least.get(find(i), d))
    return sorted(((d, len(sets[i]), least.get(find(i)) if sets[i] else d) for i, (d, _) in enumerate(rows)), key=repr)


def near_copies(r, n_base=12, copies=14, first=2000):
    rows, d = [], first
    for _ in range(n_base):
        base = [f"w{r.randint(0, 400)}" for _ in range(r.choice([8, 11, 14, 30, 60, 150, 400]))]
        for _ in range(copies):
            t = list(base)
            for _ in range(r.randint(0, max(1, len(t) // 25))):
                k = r.randrange(len(t))
                t[k : k + r.randint(0, 1)] = [f"v{r.randint(0, 30)}"] * r.randint(0, 2)
            rows.append((d, " ".join(t), "en", "s0"))
            d += 1
    r.shuffle(rows)
    return rows


@pytest.mark.parametrize("words,num,den,members", [(3, 90, 100, None), (5, 8, 10, None), (2, 8, 10, 10)])
def test_components_against_plain(spark, words, num, den, members):
    docs = odd_docs(spark, extra=near_copies(random.Random(words)))
    notes = []
    assert rows_of(jaccard.cluster(docs, words, num, den, members, notes)) == plain(docs, words, num, den)
    assert members is None or notes and notes[0]["spaces"] > 0


@pytest.mark.parametrize("rounds", [0, 1, 3])
def test_a_large_space_is_split_across_tasks(spark, monkeypatch, rounds):
    """Chains of near copies: regions, windows and blocks find what all pairs find."""
    monkeypatch.setattr(jaccard, "ROUNDS", rounds)
    monkeypatch.setattr(jaccard, "MEMBERS", 20)
    monkeypatch.setattr(jaccard, "PIVOTS", 3)
    r, rows, d = random.Random(11), [], 1
    for drift in (1, 2, 6):
        t = [f"w{r.randint(0, 500)}" for _ in range(60)]
        for k in range(70):
            rows.append((d, " ".join(t)))
            d += 1
            for _ in range(drift):
                t[r.randrange(len(t))] = f"w{r.randint(0, 500)}"
    r.shuffle(rows)
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    notes = []
    assert rows_of(jaccard.cluster(docs, 1, 8, 10, 20, notes)) == plain(docs, 1, 8, 10)
    assert len(notes) >= min(rounds, 1) and all(x["copies"] >= 0 for x in notes)


def test_a_hot_group_ends_at_its_pivots(spark):
    """Near copies all within the bound of a pivot leave no open region."""
    base = [f"w{k}" for k in range(200)]
    rows = [(k, " ".join([*base[: k % 199], f"x{k}", *base[k % 199 + 1 :]])) for k in range(600)]
    docs, notes = spark.createDataFrame(rows, "doc_id bigint, text string"), []
    got = jaccard.cluster(docs, 3, 8, 10, 50, notes).collect()
    assert {r["component_id"] for r in got} == {0} and notes == [{"spaces": 1, "sets": 600, "copies": 0}]


def test_keep_first_goes_by_row_and_not_by_id(spark):
    a, b = " ".join(f"a{k}" for k in range(40)), " ".join(f"b{k}" for k in range(40))
    rows = [(1, a, 0, 0), (2, a + " z", 0, 1), (2, b, 0, 2), (None, b + " z", 0, 3), (None, "c d e f g h i j k l m n o p", 0, 4), (None, "c d e f g h i j k l m n o p q", 0, 5)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, _later int, k int")
    kept = jaccard.keep_first(docs)
    assert kept.columns == docs.columns
    assert {r["k"] for r in kept.collect()} in ({0, 2, 4}, {0, 2, 5})


def test_region_links_match_all_pairs():
    r, bound = random.Random(4), jaccard.Bound(8, 10)
    sets = []
    for _ in range(6):
        base = set(r.sample(range(3000), 80))
        for _ in range(70):
            s = set(base)
            for x in r.sample(sorted(s), r.randint(0, 14)):
                s.discard(x)
            s |= set(r.sample(range(3000), r.randint(0, 6)))
            sets.append(np.array(sorted(s), np.uint64))
    got = jaccard.Region(sets, bound).solve()
    root = list(range(len(sets)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    py = [set(s.tolist()) for s in sets]
    for i in range(len(py)):
        for j in range(i):
            if len(py[i] & py[j]) * 10 >= len(py[i] | py[j]) * 8:
                a, b = sorted((find(i), find(j)))
                root[b] = a
    assert got.tolist() == [find(x) for x in range(len(sets))]


def test_signatures_lose_no_pair():
    r = random.Random(8)
    for num, den in ((9, 10), (8, 10)):
        bound = jaccard.Bound(num, den)
        for _ in range(300):
            a = {r.getrandbits(63) for _ in range(r.randint(9, 300))}
            b = set(a)
            for x in r.sample(sorted(a), r.randint(0, len(a) // 9)):
                b.discard(x)
            b |= {r.getrandbits(63) for _ in range(r.randint(0, len(a) // 9))}
            if len(a & b) * den < len(a | b) * num or a == b:
                continue
            val = np.array(sorted(a) + sorted(b), np.uint64)
            key, row = jaccard.signatures(val, np.array([0, len(a), len(a) + len(b)]), bound)
            assert set(key[row == 0].tolist()) & set(key[row == 1].tolist())


def test_empty_and_first(spark):
    assert rows_of(jaccard.cluster(empty_docs(spark))) == []
    docs = odd_docs(spark)
    kept = jaccard.keep_first(docs)
    assert kept.columns == docs.columns and kept.schema == spark.createDataFrame([], SCHEMA).schema
    assert {r["doc_id"] for r in kept.collect()} >= {1, 2, 3, 4, 5}


def test_sketches_keep_every_pair_within_the_bound():
    r, bound = random.Random(5), jaccard.Bound(8, 10)
    sets = []
    for n in (1, 4, 9, 30, 33, 64, 70, 260, 900):
        base = {r.getrandbits(64) for _ in range(n)}
        for _ in range(12):
            s = set(base)
            for x in r.sample(sorted(s), r.randint(0, n // 4)):
                s.discard(x)
            sets.append(np.array(sorted(s | {r.getrandbits(64) for _ in range(r.randint(0, n // 5))}), np.uint64))
    size, every = np.array([len(s) for s in sets]), np.arange(len(sets))
    top = jaccard.Sketches(size, every, [jaccard.parity(s) for s in sets], bound).meet(every, every)
    py = [set(s.tolist()) for s in sets]
    near = [(i, j) for i in range(len(py)) for j in range(i) if len(py[i] & py[j]) * 10 >= len(py[i] | py[j]) * 8]
    assert len(near) > 50 and all(top[i] == top[j] for i, j in near)
    assert len(set(top.tolist())) > 9


def test_a_family_that_drifted_apart_is_split_by_sketches(spark, monkeypatch):
    """Texts that share parts but are beyond the bound leave no large space after the first pivots, and no pair is lost."""
    monkeypatch.setattr(jaccard, "MEMBERS", 50)
    r = random.Random(3)
    base, rows = [f"w{k}" for k in range(200)], []
    for k in range(300):
        t = [w if r.random() < 0.85 else f"v{r.randint(0, 9999)}" for w in base]
        rows.append((2 * k, " ".join(t)))
        if k % 10 == 0:
            rows.append((2 * k + 1, " ".join([*t[:-9], "x"])))
    docs, notes, blocks = spark.createDataFrame(rows, "doc_id bigint, text string"), [], []
    dealt = jaccard.dealt_blocks
    monkeypatch.setattr(jaccard, "dealt_blocks", lambda big: blocks.append(big.count()) or dealt(big))
    assert rows_of(jaccard.cluster(docs, 1, 8, 10, 50, notes)) == plain(docs, 1, 8, 10)
    assert notes[0]["sets"] > 200 and len(notes) == 1 and not any(blocks)


def shingles_of(words):
    batch = pa.RecordBatch.from_arrays([pa.array([" ".join(words)])], names=["text"])
    return jaccard.shingle_sets(jaccard.Chunk(batch), 1)[0].tolist()


def test_row_clusters_are_linked_whatever_the_sample(spark, monkeypatch):
    """Clusters are what links within the bound connect, however many shingles a sample calls common."""
    r = random.Random(7)
    base, rows = [f"w{k}" for k in range(120)], []
    for k in range(40):
        t = [w if r.random() < 0.85 else f"v{r.randint(0, 9999)}" for w in base]
        rows += [(3 * k, " ".join(t)), (3 * k + 1, " ".join([*t[:-5], "x"]))]
    docs = spark.createDataFrame([*rows, (None, None), (500, "")], "doc_id bigint, text string")
    want = {d: c for d, n, c in plain(docs, 1, 8, 10) if n}
    name = {x["row"]: x["doc_id"] for x in docs.select(F.xxhash64("doc_id", "text").alias("row"), "doc_id").collect()}
    for common in ([], shingles_of(base[:100])):
        monkeypatch.setattr(jaccard, "common_shingles", lambda *a, common=common: np.sort(np.array(common, np.uint64)))
        got = {name[x["row"]]: x["cluster"] for x in jaccard.row_clusters(docs, 1, 8, 10).collect()}
        assert set(got) == set(want)
        assert all((got[a] == got[b]) == (want[a] == want[b]) for a in want for b in want)


def test_parts_shared_by_chance_make_no_candidates(spark, monkeypatch):
    """A chain of texts that share a tenth of their words with the next is no space of candidates; near copies in it are."""
    monkeypatch.setattr(jaccard, "common_shingles", lambda *a: np.zeros(0, np.uint64))
    rows = [(k, " ".join(f"w{x}" for x in range(270 * k, 270 * k + 300))) for k in range(120)]
    rows += [(1000 + k, rows[k][1] + f" z{k}") for k in range(0, 120, 20)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    links = jaccard.candidate_links(docs, 1, jaccard.Bound(8, 10)).where("kind = 1").select("a", "b").distinct().collect()
    assert len(links) == 6 and len({x for r in links for x in r}) == 12
    assert rows_of(jaccard.cluster(docs, 1, 8, 10)) == plain(docs, 1, 8, 10)


@pytest.mark.parametrize("hot,group", [(2, 2), (64, 2), (2, 16), (1000, 1000)])
def test_hot_keys_and_large_groups_lose_no_pair(spark, monkeypatch, hot, group):
    monkeypatch.setattr(jaccard, "HOT", hot)
    monkeypatch.setattr(jaccard, "GROUP", group)
    docs = odd_docs(spark, extra=near_copies(random.Random(group))).repartition(3)
    assert rows_of(jaccard.cluster(docs, 2, 8, 10)) == plain(docs, 2, 8, 10)


def test_partners_share_as_many_keys_as_counted():
    r = random.Random(9)
    for num, den in ((9, 10), (8, 10)):
        bound, pairs = jaccard.Bound(num, den), 0
        while pairs < 200:
            a = [r.getrandbits(63) for _ in range(r.randint(5, 300))]
            cut = r.randint(0, max(1, len(a) * (den - num) // num))
            b = set(a[cut // 2 :]) | {r.getrandbits(63) for _ in range(cut - cut // 2)}
            a = set(a)
            if len(a & b) * den < len(a | b) * num or a == b:
                continue
            pairs += 1
            val = np.array(sorted(a) + sorted(b), np.uint64)
            common = np.array(sorted(r.sample(sorted(a), r.randint(0, len(a)))), np.uint64)
            key, row, need = jaccard.counted_signatures(val, np.array([0, len(a), len(a) + len(b)]), bound, common)
            both = set(key[row == 0].tolist()) & set(key[row == 1].tolist())
            assert any(sum(x % 2 == odd for x in both) >= need[:, odd].max() for odd in (0, 1))
