"""op9 as the query runs it: every next symbol of every kept context counts, whatever its share."""

import math
import random
from collections import Counter, defaultdict

import numpy as np
import pytest
from helpers import empty_docs, lower, odd_docs, rows_of
from lazyagg.llm import registry
from lazyagg.llm import suffixtree_lm as lm
from lazyagg.llm.common import hash_bytes
from test_suffixtree_lm import WORD, held, held_column


def whole_scores(learn, texts):
    """Counts, kept contexts and predictions from dictionaries, without any floor for next symbols."""
    tokens = lambda t: [*WORD.findall(lower(t)), "\n"]
    cls = lambda w: lm.STOP if w == "\n" else 1 + (hash_bytes(w.encode()) >> 40) % (lm.STOP - 1)
    count = Counter(w for t in learn for w in tokens(t))
    mass = Counter()
    for w, c in count.items():
        mass[cls(w)] += c + 1
    everything = sum(mass.values()) + lm.STOP
    places = lambda t: (lambda s: [(tuple(s[k - d] if k >= d else 0 for d in range(1, lm.DEPTH + 1)), b) for k, b in enumerate(s)])([cls(w) for w in tokens(t)])
    step = defaultdict(Counter)
    for t in learn:
        for past, b in places(t):
            for d in range(1, lm.DEPTH + 1):
                step[past[:d]][b] += 1
    nodes = {}

    def predict(ctx, b):
        p = (mass[b] + 1) / everything
        for d in range(1, len(ctx) + 1):
            if ctx[:d] in nodes:
                n, tot = nodes[ctx[:d]]
                p = (n[b] + lm.PULL * p) / (tot + lm.PULL)
        return p

    for c in sorted(step, key=len):
        n, tot = step[c], sum(step[c].values())
        if tot >= lm.LEAST and 2 * sum(k * math.log(k / tot / predict(c[:-1], b)) for b, k in n.items()) > lm.DIVERGENCE * len(n):
            nodes[c] = (n, tot)
    return [sum(math.log10((count[w] + 1) / (mass[b] + 1)) + math.log10(predict(past, b)) for w, (past, b) in zip(tokens(t), places(t), strict=True)) for t in texts]


def some_docs(spark):
    r = random.Random(1)
    again = " ".join(r.choice("pqrstuvw") + r.choice("abc") for _ in range(60))
    return odd_docs(spark, extra=[(500 + k, f"{again} {again[: 7 * k]}", "en", "s0") for k in range(6)])


@pytest.mark.parametrize("pieces", [1, 8, 300])
def test_query_counts_every_next_symbol(spark, tmp_path, monkeypatch, pieces):
    """The pieces of split contexts, of one to three symbols, change nothing; nor do the shares of the pooled form."""
    monkeypatch.setattr(lm, "PIECES", pieces, raising=False)
    monkeypatch.setattr(lm, "BLOCK_WORDS", 300)
    monkeypatch.setattr(lm, "BLOCK_DOCS", 20)
    monkeypatch.setattr(lm, "P_MIN", 0.001)
    monkeypatch.setattr(lm, "DIVERGENCE", 2.0)
    docs = some_docs(spark)
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    rows = [(x["doc_id"], x["text"] or "") for x in docs.collect()]
    want = zip([d for d, _ in rows], whole_scores([t for d, t in rows if not held(d)], [t for _, t in rows]), strict=True)
    have = [(x["doc_id"], x["score"]) for x in registry.op9_suffix_tree_score(spark, str(tmp_path)).collect()]
    by = lambda x: (repr(x[0]), round(x[1], 3))
    for a, b in zip(sorted(have, key=by), sorted(want, key=by), strict=True):
        assert a[0] == b[0] and np.isclose(a[1], b[1], rtol=1e-5), (a, b)


def test_split_contexts_of_every_length(spark, monkeypatch):
    monkeypatch.setattr(lm, "PIECES", 300)
    docs = some_docs(spark)
    counts = lm._learn_counts(docs, ~held_column(), 4)
    total = counts.where("kind = 0").selectExpr("sum(total)").first()[0]
    up, _ = lm.learn_whole(docs, ~held_column(), 4, counts, total)
    assert up.split.sum() > 3 and len(up.hot_pairs) > 3 and len(up.triples) > 3
    assert all(x.max() > 1 for x in up.pieces) and len(np.unique(up.home)) == 4


def test_nothing_to_learn_from(spark):
    assert rows_of(lm.score_texts(empty_docs(spark), held_column(), whole=True)) == []
    got = rows_of(lm.score_texts(odd_docs(spark, n=30), lm.F.lit(True), whole=True))
    assert len(got) == len(odd_docs(spark, n=30).collect()) and all(r[3] == 0 and r[4] == 0 and r[5] == 0 for r in got)
