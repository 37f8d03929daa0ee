"""op3's network learns from every labelled window of the corpus, and its threshold counts all that are held out."""

import numpy as np
import pytest
from helpers import odd_docs
from lazyagg.llm import secrets


def many_docs(spark, n=16, each=400):
    """Texts with some 6,000 distinct labelled windows: rule hits, and word-like runs."""
    r = np.random.default_rng(5)
    some = lambda k, alphabet: "".join(alphabet[i] for i in r.integers(0, len(alphabet), k))
    low, key = "abcdefghijklmnopqrstuvwxyz", "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789"
    texts = [" ".join(f"token={some(24, key)}7a ." if k % 4 == 0 else f"{some(6, low)}_{some(7, low)}/{some(5, low)}1 ," for k in range(each)) for _ in range(n)]
    return odd_docs(spark, extra=[(1000 + k, t, "en", "s0") for k, t in enumerate(texts)])


def plain_windows(docs):
    out = {}
    for r in docs.collect():
        text = r["text"] or ""
        spans = secrets.candidates(text)
        for (a, b), free in zip(spans, secrets.outside(spans, secrets.rule_spans(text)), strict=True):
            if not free or sum("0" <= ch <= "9" for ch in text[a:b]) < 3:
                for w in secrets.windows(text, a, b):
                    out[w.tobytes()] = max(out.get(w.tobytes(), 0), int(not free))
    return out


@pytest.mark.parametrize("group", [1500, 100_000])
def test_all_windows_teach_and_calibrate(spark, monkeypatch, group):
    monkeypatch.setattr(secrets, "GROUP", group, raising=False)
    docs = many_docs(spark)
    want = plain_windows(docs)
    assert len(want) > 5000
    net = secrets.fit(docs)
    assert net.report["corpus_windows"] > 1600 and net.report["corpus_windows"] + net.report["corpus_learnt"] == len(want)
    assert net.report["recall"] >= secrets.RECALL and net.report["false_alarms"] < 0.1
    x = np.array([np.frombuffer(w, np.int64) for w in want])
    y = np.array(list(want.values()))
    hit = net.probability(x) >= net.threshold
    assert hit[y > 0].mean() > 0.9 and hit[y == 0].mean() < 0.05


def test_files_change_nothing(spark, monkeypatch):
    monkeypatch.setattr(secrets, "GROUP", 300)
    monkeypatch.setattr(secrets, "ROUNDS", 3)
    docs = many_docs(spark, 3)
    a, b = secrets.fit(docs), secrets.fit(docs.repartition(7))
    assert np.allclose(a.w["conv"], b.w["conv"]) and np.isclose(a.threshold, b.threshold)


def test_counts_of_scores_stand_for_the_windows():
    rows = secrets.made_findings(900)
    x = np.array([secrets.windows(s, a, b)[0] for s, a, b, _ in rows])
    y = np.array([k for *_, k in rows], float)
    net = secrets.CharNet().train(x[:400], y[:400], epochs=2).calibrate(x[400:], y[400:])
    one = (net.scale, net.shift, net.threshold, net.recall)
    keys, n = np.unique(np.stack([net.score(x[400:]), y[400:].astype(int)]), axis=1, return_counts=True)
    net.calibrate_counts(keys[0], keys[1].astype(float), n.astype(float))
    assert np.allclose(one, (net.scale, net.shift, net.threshold, net.recall))
    pos = net.probability(x[400:][y[400:] > 0])
    assert (pos >= net.threshold).mean() >= secrets.RECALL > (pos > net.threshold + 1e-9).mean()
