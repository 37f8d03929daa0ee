import math
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from helpers import WORD, empty_docs, lower, odd_docs, rows_of
from lazyagg.llm import suffixtree_lm as lm
from lazyagg.llm.common import hash_bytes
from pyspark.sql import functions as F


def held(d):
    return d is not None and zlib.crc32(str(d).encode()) % 7 == 2


def held_column():
    return F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(7)) == 2, F.lit(False))


def plain_scores(learn, texts):
    """Counts, kept contexts and smoothed predictions from dictionaries; upper contexts pool their rare next symbols."""
    tokens = lambda t: [*WORD.findall(lower(t)), "\n"]
    cls = lambda w: lm.STOP if w == "\n" else 1 + (hash_bytes(w.encode()) >> 40) % (lm.STOP - 1)
    count = Counter(w for t in learn for w in tokens(t))
    total, v = sum(count.values()), len(count)
    mass = Counter()
    for w, c in count.items():
        mass[cls(w)] += c + 1
    whole = sum(mass.values()) + lm.STOP
    step = [defaultdict(Counter) for _ in range(lm.DEPTH + 1)]

    def past(s, t, d):
        return tuple(s[t - k] if t >= k else 0 for k in range(1, d + 1))

    for t in learn:
        s = [cls(w) for w in tokens(t)]
        for k, b in enumerate(s):
            for d in range(1, lm.DEPTH + 1):
                step[d][past(s, k, d)][b] += 1
    least, hot = max(lm.LEAST, lm.P_MIN * total), max(lm.LEAST, lm.HOT * total)
    size = [{c: sum(n.values()) for c, n in level.items()} for level in step]
    nodes = [{} for _ in step]

    def predict(ctx, b):
        p = (mass[b] + 1) / whole
        for d in range(1, len(ctx) + 1):
            if ctx[:d] in nodes[d]:
                n, tot, rest = nodes[d][ctx[:d]]
                p = n.get(b, 0) / (tot + lm.PULL) + rest * p
        return p

    for d in range(1, lm.DEPTH + 1):
        for c, n in step[d].items():
            tot = size[d][c]
            upper = d == 1 or (tot >= hot and size[2][c[:2]] >= hot) or c == (0, 0)
            kept = {b: k for b, k in n.items() if k >= least} if upper else n
            if tot < lm.LEAST or not kept:
                continue
            gain = sum(k * math.log(k / tot / predict(c[:-1], b)) for b, k in kept.items())
            if 2 * gain > lm.DIVERGENCE * len(kept):
                nodes[d][c] = (kept, tot, (tot - sum(kept.values()) + lm.PULL) / (tot + lm.PULL))
    out = []
    for t in texts:
        s, tok = [cls(w) for w in tokens(t)], tokens(t)
        base = sum(math.log10((count[w] + 1) / (total + v + 1)) for w in tok)
        score = sum(math.log10((count[w] + 1) / (mass[b] + 1)) + math.log10(predict(past(s, k, lm.DEPTH), b)) for k, (w, b) in enumerate(zip(tok, s, strict=True)))
        out.append((len(tok), sum(count[w] > 0 for w in tok), total, base, score))
    return out, [len(n) for n in nodes]


@pytest.mark.parametrize("hot", [1e-5, 0.0012, 0.004])
def test_scores_against_plain(spark, monkeypatch, hot):
    monkeypatch.setattr(lm, "BLOCK_WORDS", 300)
    monkeypatch.setattr(lm, "BLOCK_DOCS", 20)
    monkeypatch.setattr(lm, "HOT", hot)
    monkeypatch.setattr(lm, "P_MIN", hot / 3)
    monkeypatch.setattr(lm, "HOT_WORD", 0.02)
    monkeypatch.setattr(lm, "DIVERGENCE", 2.0)
    r = random.Random(1)
    again = " ".join(r.choice("pqrstuvw") + r.choice("abc") for _ in range(60))
    docs = odd_docs(spark, extra=[(500 + k, f"{again} {again[: 7 * k]}", "en", "s0") for k in range(6)])
    rows = [(x["doc_id"], x["text"] or "") for x in docs.collect()]
    got, kept = plain_scores([t for d, t in rows if not held(d)], [t for _, t in rows])
    assert min(kept[1:]) > 5
    want = [(d, held(d), *x) for (d, _), x in zip(rows, got, strict=True)]
    have = rows_of(lm.score_texts(docs, held_column()))
    by = lambda x: (repr(x[:5]), round(x[5], 6))
    for a, b in zip(sorted(have, key=by), sorted(want, key=by), strict=True):
        assert a[:5] == b[:5] and np.allclose(a[5:], b[5:], rtol=1e-5), (a, b)


def test_empty_and_unlearnt(spark):
    assert rows_of(lm.score_texts(empty_docs(spark), held_column())) == []
    docs = odd_docs(spark, n=30)
    got = rows_of(lm.score_texts(docs, F.lit(True)))
    assert all(r[3] == 0 and r[4] == 0 and r[5] == 0 for r in got)


def test_probabilities_sum_to_one(spark):
    docs = odd_docs(spark)
    counts = lm._learn_counts(docs, F.lit(True), 4)
    total = counts.where("kind = 0").agg(F.sum("total")).first()[0]
    up = lm.learn_upper(docs, F.lit(True), 4, counts, total)
    assert len(up.levels) == 3 and all(len(x.ctx) for x in up.levels)
    every = np.arange(1, 65536, dtype=np.uint64)
    for ctx in [0, *up.levels[1].ctx[:5].tolist(), *up.levels[2].ctx[:5].tolist()]:
        full = ctx << (16 if ctx >= 1 << 32 else 32)
        assert abs(up.predict(np.uint64(full) | every).sum() - 1) < 1e-9


def test_beats_the_base_and_tells_repeats_apart(spark, small):
    """On real rows: better than the base on texts held out, and texts that occur twice stand apart."""
    docs = spark.read.parquet(f"{small}/documents.parquet")
    got = lm.score_texts(docs, held_column()).toPandas()
    out = got[got["held_out"]]
    assert out["score"].sum() > out["base_score"].sum()
    # texts learnt from twice or more; near copies of others make some of the rest look alike, so those count by their median
    learnt = docs.toPandas().merge(got[~got["held_out"]], on="doc_id")
    learnt["often"] = learnt.groupby("text")["doc_id"].transform("count")
    learnt = learnt[learnt["n_tokens"] >= 30]
    gain = (learnt["score"] - learnt["base_score"]) / learnt["n_tokens"]
    twice, once = gain[learnt["often"] >= 2], gain[learnt["often"] == 1]
    assert len(twice) > 50 and twice.quantile(0.05) > 4 * once.median()
