import hashlib
import re
from collections import Counter, defaultdict

import numpy as np
import pytest
from helpers import WORD, empty_docs, lower, odd_docs, rows_of
from lazyagg.llm import decontaminate, langid, packing, quality, registry, secrets
from pyspark.sql import functions as F


# ------------------------------------------------------------ op1


def plain_quality(docs, min_docs, min_share, least_left):
    rows = [(r["doc_id"], r["text"] or "", r["source"]) for r in docs.collect()]
    norm = lambda x: " ".join(WORD.findall(re.sub("[0-9]", "0", lower(x))))
    host, seen = Counter(s for _, _, s in rows), defaultdict(int)
    for _, t, s in rows:
        for x in {norm(x) for x in t.split("\n") if WORD.search(x)}:
            seen[s, x] += 1
    bad = {k for k, v in seen.items() if v >= min_docs and v >= min_share * host[k[0]]}
    out = []
    for d, t, s in rows:
        w = WORD.findall(t)
        five = Counter(tuple(w[k : k + 5]) for k in range(len(w) - 4))
        inside = set()
        for k in range(len(w) - 4):
            if five[tuple(w[k : k + 5])] > 1:
                inside |= set(range(k, k + 5))
        ls = [x for x in t.split("\n") if WORD.search(x)]
        gone = sum(len(WORD.findall(x)) for x in ls if (s, norm(x)) in bad)
        failed = len(w) < 10 or 100 * len(inside) > 20 * len(w)
        out.append((d, len(w), sum(map(len, w)), sum(ch in "#*$%&|<>" for ch in t), len(ls) - len(set(ls)), len(inside), failed, not failed and len(w) - gone >= least_left * len(w), len(w) - gone))
    return sorted(out, key=repr)


@pytest.mark.parametrize("limit", [8 << 20, 0])
def test_quality_against_plain(spark, limit, monkeypatch):
    monkeypatch.setattr(quality, "BROADCAST_BYTES", limit)
    docs = odd_docs(spark)
    got = rows_of(quality.assess(docs, min_docs=3, min_share=0.05, least_left=0.5))
    assert got == plain_quality(docs, 3, 0.05, 0.5)
    assert any(not r[7] and not r[6] for r in got)
    assert rows_of(quality.assess(empty_docs(spark))) == []


@pytest.mark.parametrize("limit", [8 << 20, 16])
def test_line_limit_does_not_rise_with_the_host(spark, limit, monkeypatch):
    monkeypatch.setattr(quality, "BROADCAST_BYTES", limit)
    plain = lambda k: " ".join(f"w{chr(97 + k % 26)}{chr(97 + k // 26 % 26)}{chr(97 + k // 676)}{j * 'x'}" for j in range(12))
    often = "read our terms of use and the privacy notice before you sign up for letters and offers of this site today or at any later time please"
    seldom = "all rights to the words and pictures of these pages stay with the house that made them and with nobody else under any law of any land"
    rows = [(k, plain(k), "h") for k in range(1000)]
    rows += [(2000 + k, f"{plain(k)[:8]}\n{often}", "h") for k in range(15)] + [(3000 + k, f"{plain(k)[:8]}\n{seldom}", "h") for k in range(10)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, source string")
    got = {r["doc_id"]: r["kept"] for r in quality.assess(docs).collect()}
    assert all(got[k] == (k < 1000) for k in got) and len(got) == len(rows)


@pytest.mark.parametrize("limit", [8 << 20, 16])
def test_rows_that_share_an_id_keep_their_own_counts(spark, limit, monkeypatch):
    monkeypatch.setattr(quality, "BROADCAST_BYTES", limit)
    often = "this line of eight words is in many"
    own = [" ".join(f"k{k}w{j}" for j in range(n)) for k, n in enumerate((10, 14, 12))]
    rows = [(5, f"{own[0]}\n{often}", "h"), (5, own[1], "h"), (None, f"{own[2]}\n{often}", "h"), (None, own[1], "h")]
    rows += [(100 + k, f"{often}\nother {k}", "h") for k in range(10)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, source string")
    got = sorted((r["doc_id"] or -1, r["n_words"], r["n_left_words"]) for r in quality.assess(docs).collect() if r["doc_id"] in (5, None))
    assert got == [(-1, 14, 14), (-1, 20, 12), (5, 14, 14), (5, 18, 10)]


# ------------------------------------------------------------ op3


def test_rule_spans_and_digest(spark):
    key = "AKIA" + "Z9" * 8
    text = f'é password = "abcdefgh1" and PASSWORD:short API_key=\'{"0af3" * 9}\' {key} AKIA12 {"ab12" * 8}'
    docs = odd_docs(spark, extra=[(900, text, "en", "s0"), (901, "see Gh7tRq2LmN8vXc3ZpK5wYb9d6Hs0Qa4Ue1Jk8Tz2 here", "en", "s0")])
    net = secrets.fit(docs)
    assert net.recall >= secrets.RECALL and 0 < net.threshold < 1
    got = {r["doc_id"]: r for r in secrets.digest(secrets.scan(docs, net)).collect()}
    spans = []
    for kind, p, g, least in [("assign", r"(?ai)(password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", 2, 8), ("access", "AKIA[A-Z0-9]+", 0, 16), ("hex", "[0-9a-f]+", 0, 32)]:
        spans += [(m.start(), kind, m.end()) for m in re.finditer(p, text) if len(m.group(g)) >= least]
    spans.sort(key=lambda x: (x[0], ["assign", "access", "hex"].index(x[1])))
    want = ",".join(f"{k}:{a}:{b}" for a, k, b in spans)
    r = got[900]
    assert (r["n_assign"], r["n_access"], r["n_hex"]) == (2, 1, 2)
    assert r["base_sha256"] == hashlib.sha256(want.encode()).hexdigest()
    assert all(x in r["spans"].split(",") for x in want.split(","))
    assert got[901]["n_cnn"] == 1 and got[1]["base_sha256"] == secrets.empty_digest()
    assert sum(r["n_cnn"] for d, r in got.items() if d not in (900, 901)) == 0
    assert rows_of(secrets.digest(secrets.scan(empty_docs(spark), net))) == []
    secrets.fit(empty_docs(spark))


def test_windows_cover_every_candidate_whole():
    alphabet = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    for n in range(20, 180):
        body = "".join(alphabet[(k * 7 + k // 62) % 62] for k in range(n))
        last = secrets.windows(f"see {body} here", 4, 4 + n)[-1][secrets.BEFORE : secrets.BEFORE + secrets.BODY]
        end = [secrets.CLASS[x] for x in body[-secrets.BODY :]]
        assert last[: len(end)].tolist() == end, n
        assert len(secrets.windows(body, 0, n)) == -(-n // secrets.BODY)


def test_network_learns_and_gradient(spark):
    rows = secrets.made_findings(600)
    x = np.array([secrets.windows(s, a, b)[0] for s, a, b, _ in rows])
    y = np.array([k for *_, k in rows], float)
    net = secrets.CharNet().train(x[:400], y[:400]).calibrate(x[400:], y[400:])
    assert ((net.probability(x[400:]) >= 0.5) == (y[400:] > 0)).mean() > 0.93


def test_base_spans_against_plain(spark, tiny, small):
    """Rules of every whole text by the patterns alone, on real rows, odd ones and texts full of secrets."""
    many = " ".join(f"token=abcdefgh{k} q{k}Zx{k * 7}Yw{k * 13}V " for k in range(4000))
    docs = odd_docs(spark, extra=[(902, many, "en", "s0"), (903, "x " * 600_000 + "secret: abcdefgh12 AKIA" + "Q" * 16, "en", "s0")])
    docs = docs.select("doc_id", "text").union(spark.read.parquet(f"{tiny}/documents.parquet").select("doc_id", "text"))
    net = secrets.fit(spark.read.parquet(f"{small}/documents.parquet"))
    assert net.report["recall"] >= secrets.RECALL and net.report["false_alarms"] < 0.1 and net.report["corpus_windows"] > 0
    rules = [("assign", re.compile(r"(?ai)(password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)"), 2, 8), ("access", re.compile("AKIA[A-Z0-9]+"), 0, 16), ("hex", re.compile("[0-9a-f]+"), 0, 32)]
    want = []
    for r in docs.collect():
        spans = [(m.start(), k, kind, m.end()) for k, (kind, p, g, least) in enumerate(rules) for m in p.finditer(r["text"] or "") if len(m.group(g)) >= least]
        base = ",".join(f"{kind}:{a}:{b}" for a, _, kind, b in sorted(spans))
        n = Counter(kind for _, _, kind, _ in spans)
        want.append((r["doc_id"], n["assign"], n["access"], n["hex"], hashlib.sha256(base.encode()).hexdigest()))
    got = secrets.digest(secrets.scan(docs, net))
    assert rows_of(got.select("doc_id", "n_assign", "n_access", "n_hex", "base_sha256")) == sorted(want, key=repr)
    added = {r["doc_id"]: r["n_cnn"] for r in got.collect()}
    assert added[902] > 3000  # keys without a keyword, each judged by the network


def test_sweep_finds_overlaps():
    r = np.random.default_rng(2)
    for _ in range(300):
        taken = [(int(a), int(a + n), "x") for a, n in zip(r.integers(0, 60, 6), r.integers(1, 9, 6), strict=True)]
        spans = sorted((int(a), int(a + n)) for a, n in zip(r.integers(0, 60, 6), r.integers(1, 9, 6), strict=True))
        assert secrets.outside(spans, taken) == [not any(x < b and a < y for x, y, _ in taken) for a, b in spans]


# ------------------------------------------------------------ op5


def test_language_accuracy_on_held_out(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    net = langid.fit(docs, ~langid.held_out(5, 0))
    got = langid.predict(docs, net).join(docs.select("doc_id", "lang"), "doc_id").where(langid.held_out(5, 0)).toPandas()
    assert (got["lang"] == got["lang_pred"]).mean() > 0.97
    assert got["score"].between(0, 1).all()


def test_language_odd_rows(spark):
    docs = odd_docs(spark)
    got = {r[0]: r for r in langid.predict(docs, langid.fit(docs)).collect()}
    assert [got[k][1] for k in (1, 2, 3, 6)] == ["und"] * 4 and got[5][1] != "und"
    assert rows_of(langid.predict(empty_docs(spark), None)) == []
    assert {r[1] for r in langid.predict(docs, langid.fit(empty_docs(spark))).collect()} == {"und"}
    kept = langid.keep_identified(docs, langid.fit(docs), 0.0)
    assert kept.columns == docs.columns and {1, 2, 3, 6}.isdisjoint({r[0] for r in kept.collect()})


def test_kernel_matches_sets():
    import pyarrow as pa
    from lazyagg.llm.common import Chunk

    texts = ["abcab", "abd", "é"]
    phi = langid.presence(Chunk(pa.record_batch({"text": pa.array(texts)})))
    sets = [[{x.encode()[k : k + n] for k in range(len(x.encode()) - n + 1)} for n in range(1, 5)] for x in texts]
    for i in range(3):
        for j in range(3):
            want = sum(len(a & b) / (len(a) * len(b)) ** 0.5 for a, b in zip(sets[i], sets[j], strict=True) if a and b) / 4
            assert abs(float(phi[i] @ phi[j]) - want) < 1e-5


def test_predictions_against_a_plain_kernel(spark, tiny, monkeypatch):
    """Kernel values from sets of n-grams, landmarks and ridge regression spelled out; languages equal, scores close (n-grams are hashed)."""
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    learnt = langid.sample(docs.select("doc_id", "text", "lang"), ~langid.held_out(5, 0), 20)
    texts, langs = [t for t, _ in learnt], [x for _, x in learnt]
    net = langid.Ridge(texts, langs, landmarks=6, ridge=0.01)
    grams = lambda t: [{b[k : k + n] for k in range(len(b) - n + 1)} for n in range(1, 5) for b in [lower(t).encode()]]
    kernel = lambda x, y: sum(len(a & b) / (len(a) * len(b)) ** 0.5 for a, b in zip(x, y, strict=True) if a and b) / 4
    names = sorted(set(langs))
    land = [k for x in names for k in [j for j, y in enumerate(langs) if y == x][:6]]
    sets = [grams(t) for t in texts]
    k_nm = np.array([[kernel(x, sets[j]) for j in land] for x in sets])
    val, vec = np.linalg.eigh(k_nm[land])
    keep = val > 1e-8 * val[-1]
    root = vec[:, keep] / np.sqrt(val[keep])
    z, y = k_nm @ root, np.array([names.index(x) for x in langs])
    share = (1 / np.bincount(y)[y])[:, None]
    w = np.linalg.solve((z * share).T @ z + 0.01 * np.eye(z.shape[1]), (z * share).T @ np.where(y[:, None] == np.arange(len(names)), 1.0, -1.0))
    got = {r["doc_id"]: r for r in langid.predict(docs, net).collect()}
    same, gap, n = 0, 0.0, 0
    for r in docs.limit(80).collect():
        s = np.array([kernel(grams(r["text"]), sets[j]) for j in land]) @ root @ w
        if got[r["doc_id"]]["lang_pred"] == "und":
            continue
        n += 1
        same += names[int(s.argmax())] == got[r["doc_id"]]["lang_pred"]
        gap = max(gap, abs(float(np.clip((s.max() + 1) / 2, 0, 1)) - got[r["doc_id"]]["score"]))
    assert n > 60 and same >= n - 2 and gap < 0.1
    monkeypatch.setattr(langid, "TEXT_BYTES", 10)
    assert all(len(t.encode()) <= 10 for t, _ in langid.sample(docs.select("doc_id", "text", "lang"), F.lit(True), 20))


# ------------------------------------------------------------ op6


def test_packing_is_best_fit_and_free_of_conflicts(spark):
    docs = odd_docs(spark)
    got = packing.pack(docs, capacity=50, shard_docs=1000).collect()
    assert sum(r["n_words"] for r in got) == sum(len(WORD.findall(r["text"] or "")) for r in docs.collect())
    assert len({(r["doc_id"], r["piece"]) for r in got}) == len(got) - 2  # one row is there three times
    src = {r["doc_id"]: (r["source"], " ".join(WORD.findall(r["text"] or ""))) for r in docs.collect()}
    bins = defaultdict(list)
    for r in got:
        bins[r["bin_id"]].append(r)
    for b in bins.values():
        b.sort(key=lambda r: r["bin_offset"])
        at = 0
        for r in b:
            assert r["bin_offset"] == at
            at += r["n_words"]
        assert at <= 50
        for k in (0, 1):
            names = [src[r["doc_id"]][k] for r in b]
            names = [x for x in names if x]
            assert len(names) == len(set(names))
    assert rows_of(packing.pack(empty_docs(spark))) == []


def test_rows_of_one_id_or_of_none_spread_over_shards(spark):
    docs = spark.createDataFrame([(None, f"a b c {k}", "s") for k in range(200)] + [(7, "x y z", "s")] * 200, "doc_id bigint, text string, source string")
    got = packing.pack(docs, capacity=16, shard_docs=20)
    size = Counter(r["bin_id"] >> 32 for r in got.collect())
    assert len(size) == 20 and max(size.values()) < 60 and sum(size.values()) == 400
    r = packing.fill(got, 16).first()
    assert r["words"] == 200 * 4 + 200 * 3 and abs(r["fill"] - r["words"] / (16 * r["bins"])) < 1e-12


def test_registered_packing_parts_near_copies(spark, tmp_path):
    base = [f"word{k}" for k in range(60)]
    near = [" ".join([*base[:k], f"other{k}", *base[k + 1 :]]) for k in range(0, 60, 6)]
    rows = [(k if k < 6 else 77 if k < 8 else None, t, f"n{k}") for k, t in enumerate(near)]
    rows += [(100 + k, " ".join(f"f{k}x{j}" for j in range(61 + k)), f"f{k}") for k in range(20)]
    spark.createDataFrame(rows, "doc_id bigint, text string, source string").write.parquet(f"{tmp_path}/documents.parquet")
    bins = Counter(r["bin_id"] for r in registry.op6_packing(spark, str(tmp_path)).collect() if r["n_words"] == 60)
    assert len(bins) == len(near) and set(bins.values()) == {1}


def test_best_fit_against_plain():
    import random

    r = random.Random(1)
    pieces = sorted([(r.randint(0, 30), r.choice([None, *range(6)]), r.choice([None, *range(40)])) for _ in range(300)], key=lambda p: -p[0])
    bins, want = [], []
    for size, s, c in pieces:
        fit = [(room, k) for k, (room, ss, cc) in enumerate(bins) if 0 < room >= size and not (s is not None and s in ss) and not (c is not None and c in cc)]
        if fit:
            k = min(fit)[1]
        else:
            k = len(bins)
            bins.append([40, set(), set()])
        want.append((k, 40 - bins[k][0]))
        bins[k][0] -= size
        bins[k][1] |= {s} - {None}
        bins[k][2] |= {c} - {None}
    assert packing.best_fit(pieces, 40) == want


# ------------------------------------------------------------ op10

BENCH = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def plain_hits(docs, items, window):
    grams = defaultdict(set)
    for r in items.collect():
        w = BENCH.findall(lower(r["text"] or ""))
        for k in range(max(1, len(w) - window + 1) if w else 0):
            grams[tuple(w[k : k + window])].add(None if r["item_id"] is None else str(r["item_id"]))
    out = []
    for r in docs.collect():
        w, hit, found = BENCH.findall(lower(r["text"] or "")), set(), set()
        for m in {len(g) for g in grams}:
            for k in range(len(w) - m + 1):
                if tuple(w[k : k + m]) in grams:
                    hit |= set(range(k, k + m))
                    found |= grams[tuple(w[k : k + m])]
        found = sorted(found - {None})
        out.append((r["doc_id"], len(w), len(hit), len(found), hashlib.sha256(",".join(found).encode()).hexdigest(), bool(hit)))
    return sorted(out, key=repr)


def bench_items(spark, docs):
    texts = [r["text"] for r in docs.collect() if r["text"]]
    rows = [(1, None), (2, ""), (3, "Alpha béta"), (4, "zeta"), (None, "gamma, delta x1"), (11, "béta alpha ñ ñ"), (11, "béta alpha ñ ñ")]
    rows += [(20 + k, " ".join(BENCH.findall(t)[k : k + 16])) for k, t in enumerate(texts[8:30])]
    return spark.createDataFrame(rows, "item_id bigint, text string")


@pytest.mark.parametrize("window,block", [(10, 16 << 20), (4, 16 << 20), (3, 300), (1, 16 << 20)])
def test_decontamination_against_plain(spark, window, block, monkeypatch):
    monkeypatch.setattr(decontaminate, "BLOCK_BYTES", block)
    docs = odd_docs(spark)
    items = bench_items(spark, docs)
    if window == 10:
        items = items.where("item_id is null or item_id > 4")
    assert rows_of(decontaminate.digest(decontaminate.match_items(docs, items, window))) == plain_hits(docs, items, window)


def test_decontamination_removes_spans(spark):
    item = " ".join(f"w{k}" for k in range(12))
    clean = "nothing to see here, at all. " * 3
    docs = spark.createDataFrame([(1, clean), (2, f"{clean}Before {item.upper()}; after"), (3, item), (4, None)], "doc_id bigint, text string")
    items = spark.createDataFrame([(1, item)], "item_id bigint, text string")
    got = {r[0]: r[1] for r in decontaminate.decontaminate(docs, items).collect()}
    assert got == {1: clean, 2: f"{clean}Before ; after", 4: None}
    assert rows_of(decontaminate.match_items(docs, items.limit(0)))[0][2] == 0
    assert rows_of(decontaminate.match_items(empty_docs(spark), items)) == []


def test_decontamination_takes_many_blocks_one_after_the_other(spark, monkeypatch):
    """Items beyond what a task keeps, short ones and repeated ones among them, and a text of over a chunk."""
    monkeypatch.setattr(decontaminate, "BLOCK_BYTES", 1 << 14)
    monkeypatch.setattr(decontaminate, "KEEP_BYTES", 1 << 15)
    monkeypatch.setattr(decontaminate, "GROUP_BYTES", 1 << 13)
    words = [f"w{k}" for k in range(400)]
    rnd = np.random.default_rng(4)
    text = lambda k: " ".join(words[i] for i in rnd.integers(0, len(words), k))
    items = [(k, text(int(rnd.integers(1, 60)))) for k in range(1200)]
    items += [(5000, None), (5001, "--"), (5002, items[3][1]), (None, items[4][1])]
    docs = [(k, text(30) + " " + items[int(rnd.integers(0, 1200))][1][5:] + " " + text(20), None, None, 0, "x", 1) for k in range(60)]
    docs.append((900, text(250_000) + " " + items[7][1] + " " + text(40_000), None, None, 0, "x", 1))
    d, i = spark.createDataFrame(docs, "doc_id bigint, text string, lang string, source string, n_chars bigint, text_ string, key int"), spark.createDataFrame(items, "item_id bigint, text string")
    assert len(decontaminate.Blocks(d, i, 10).handles) > 8
    assert rows_of(decontaminate.digest(decontaminate.match_items(d, i, 10))) == plain_hits(d, i, 10)


def test_the_automaton_holds_only_items_that_can_match():
    items = decontaminate.Items([(str(k), " ".join(f"x{k}y{j}" for j in range(40))) for k in range(500)], 10)
    import pyarrow as pa
    from lazyagg.llm.common import Chunk

    doc = decontaminate.Words(Chunk(pa.record_batch({"text": ["before " + " ".join(f"x7y{j}" for j in range(5, 25)) + " after"]})))
    auto, vocab = items.automaton([(doc, items.runs(doc))])
    assert len(vocab) == 40 and len(auto.len) == 41
    items.mark([doc])
    assert doc.hits().sum() == 20 and doc.found == {0: {"7"}}
