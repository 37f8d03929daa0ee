import hashlib
import random
from collections import Counter

import pytest
from helpers import empty_docs, odd_docs, rows_of
from lazyagg.llm import exact_dedup


def plain(docs, size=200):
    rows = [(r["doc_id"], (r["text"] or "").encode()) for r in docs.collect()]
    seen = Counter(t[k : k + size] for _, t in rows for k in range(len(t) - size + 1))
    out = []
    for d, t in rows:
        gone = bytearray(len(t))
        for k in range(len(t) - size + 1):
            if seen[t[k : k + size]] > 1:
                gone[k : k + size] = b"\1" * size
        kept = bytes(b for b, g in zip(t, gone, strict=True) if not g)
        runs = sum(g and (not k or not gone[k - 1]) for k, g in enumerate(gone))
        out.append((d, len(t), sum(gone), runs, hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=repr)


def passages(seed):
    r = random.Random(seed)
    text = lambda n: "".join(r.choice("abcdefgh éñ\n\0") for _ in range(n))
    shared = [text(n) for n in (150, 199, 200, 201, 230, 280, 400, 900)]
    rows = []
    for k in range(90):
        parts = []
        for _ in range(r.randint(1, 4)):
            x = r.choice(shared)
            a = r.choice([0, 0, r.randint(0, 40)])
            parts += [text(r.randint(0, 120)), x[a : len(x) - r.choice([0, 0, r.randint(0, 40)])]]
        t = list("".join(parts))
        for _ in range(r.choice([0, 0, 1, 2])):
            t[r.randrange(len(t))] = "#"
        rows.append((5000 + k, "".join(t), "en", "s0"))
    rows += [(6000, "ab" * 400, "en", "s0"), (6001, "z" * 450, "en", "s0"), (6002, text(300) * 2, "en", "s0"), (6003, "y" * 200, "en", "s0")]
    return rows


@pytest.mark.parametrize("seed,small", [(1, 2_000_000), (2, 0)])
def test_against_plain(spark, seed, small, monkeypatch):
    monkeypatch.setattr(exact_dedup, "SMALL", small)
    docs = odd_docs(spark, extra=passages(seed)).where("doc_id is null or doc_id <> 7")
    want = plain(docs)
    assert sum(r[2] for r in want) > 10_000
    assert rows_of(exact_dedup.digest(exact_dedup.remove(docs))) == want


def test_whole_table(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    assert rows_of(exact_dedup.digest(exact_dedup.remove(docs))) == plain(docs)
    assert rows_of(exact_dedup.digest(exact_dedup.remove(empty_docs(spark)))) == []
