"""Engines, states, store and models on small frames."""

import math

import numpy as np
import pytest
from lazyagg.operators import lazy, spec
from lazyagg.operators.fragment import FragmentCodec
from lazyagg.operators.store import LazyAggregation
from lazyagg.plans import em, prices, tuning
from lazyagg.sources import generator
from lazyagg.workloads.words import scratch, tokens
from pyspark.sql import functions as F


def rows(df):
    return sorted((tuple(r) for r in df.select(*sorted(df.columns)).collect()), key=repr)


@pytest.fixture(scope="module")
def words(spark, tiny):
    return tokens(spark.read.parquet(f"{tiny}/documents.parquet").where("doc_id < 40")).cache()


@pytest.mark.parametrize("kw", [
    {"engine": "tree", "buffer_bytes": 2000, "fanout": 4}, {"engine": "tree", "buffer_bytes": 50_000, "trees": 3, "hash_bits": 8}, {"engine": "tree", "compressed": False, "workers": 3, "root_buffers": 2, "buffer_bytes": 9000},
    {"engine": "tree", "codec": FragmentCodec.row_block("lz4"), "buffer_bytes": 9000, "finalize_every": 700}, {"engine": "log"}, {"engine": "log", "hash_bits": 4}, {"engine": "catalyst", "hash_bits": 1}, {"engine": "tree", "hash_fn": "xx64low"},
])
def test_engines_agree(words, kw):
    assert rows(lazy.lazy_aggregate(words, spec.count_state("word"), **kw)) == rows(words.groupBy("word").agg(F.count(F.lit(1)).alias("n")))


@pytest.mark.parametrize("f", [lambda w, s: lazy.hash_aggregate(w, s, table="sparse", layout="pointer", instances=3), lambda w, s: lazy.hash_aggregate(w, s, table="shared"), lambda w, s: lazy.mr_ordered_aggregate(w, s, 5), lambda w, s: lazy.mr_container_aggregate(w, s, 5), lazy.eager_aggregate])
def test_baselines_agree(words, f):
    s = spec.count_state("word")
    assert rows(f(words, s)) == rows(lazy.lazy_aggregate(words, s))


def test_keys_of_all_kinds_and_nulls(spark):
    df = spark.createDataFrame([(None, 1, 2.5, 5), ("", 1, None, 6), ("s", None, 2.5, 7), (None, 1, 2.5, 8), ("n", None, 2.5, None)], "a string, b int, c double, v bigint")
    s = spec.StateSpec(["a", "b", "c"], [spec.Field("n", "sum", F.lit(1)), spec.Field("v", "max", F.col("v"))])
    want = rows(df.groupBy("a", "b", "c").agg(F.count(F.lit(1)).alias("n"), F.max("v").alias("v")))
    for kw in ({}, {"engine": "tree", "buffer_bytes": 100}, {"engine": "log"}):
        assert rows(lazy.lazy_aggregate(df, s, **kw)) == want
    one = spec.sum_state(["a"], v=F.col("v"))
    assert rows(lazy.lazy_aggregate(df, one, engine="tree")) == rows(df.groupBy("a").agg(F.sum("v").alias("v")))
    assert rows(lazy.lazy_aggregate(df.limit(0), one, engine="tree")) == []


def test_bad_specs(spark, words):
    with pytest.raises(ValueError):
        lazy.lazy_aggregate(words, spec.count_state("nope"))
    with pytest.raises(ValueError):
        lazy.hash_aggregate(words, spec.list_state(["word"], "x", F.lit(1)), layout="inline")
    with pytest.raises(ValueError):
        lazy.lazy_aggregate(words, spec.count_state("word"), engine="nope")
    with pytest.raises(ValueError):
        spec.Field("x", "median", F.lit(1))
    with pytest.raises(ValueError):
        spec.count_state("m").check(spark.sql("SELECT map('a', 1) AS m"))


def test_merge_laws(words):
    s = spec.StateSpec(["word"], [spec.Field("n", "sum", F.lit(1)), spec.Field("lo", "min", F.length("word")), spec.Field("at", "argmin", (F.length("word"), F.ascii("word"))), spec.Field("all", "list", F.ascii("word"))])
    assert spec.check_merge_laws(s, words.limit(400)) == 0


def test_stats_of_trees_and_tables(words):
    import json

    got = [json.loads(r[0]) for r in lazy.lazy_aggregate(words, spec.count_state("word"), engine="tree", trees=3, buffer_bytes=4000, with_stats=True).collect()]
    assert len(got) == 3 and sum(g["unique"] for g in got) == words.distinct().count() and all(g["peak_bytes"] > 0 for g in got)
    got = [json.loads(r[0]) for r in lazy.hash_aggregate(words, spec.count_state("word"), with_stats=True, layout="pointer").collect()]
    assert sum(g["inserts"] for g in got) == words.distinct().count()


def test_store_is_incremental_and_idempotent(spark, words):
    path, s = scratch(spark), spec.count_state("word")
    store = LazyAggregation(spark, path, s, ranges=4, max_fragments=2, max_states=500)
    parts = words.randomSplit([0.25] * 4, 3)
    for k, p in enumerate(parts):
        p = p.cache()
        assert store.insert(p, k) and not store.insert(p, k)
        store.compact()
    want = rows(lazy.lazy_aggregate(parts[0].union(parts[1]).union(parts[2]).union(parts[3]), s))
    assert rows(store.finalize()) == want
    again = LazyAggregation(spark, path, s)  # another process, from the manifest alone
    assert rows(again.finalize(words)) == want and again.stats()["batches"] == 4 and again.stats()["ranges"] > 4
    again.compact(force=True)
    assert rows(again.finalize(words)) == want and again.stats()["resident"] == len(want)
    cat = again.catalog().orderBy("lo").collect()
    assert cat[0]["lo"] == 0 and cat[-1]["hi"] == 1 << 32 and all(a["hi"] == b["lo"] for a, b in zip(cat, cat[1:], strict=False))
    assert rows(again.lookup(spark.createDataFrame([("the",), ("zzz",)], "word string"), words)) == [r for r in want if r[1] == "the"]
    assert again.insert(words.limit(0), 99) and again.insert(words.limit(0), "a name") and not again.insert(words.limit(0), "a name")
    assert again.manifest()["batches"] == {"spans": [[0, 3], [99, 99]], "names": ["a name"]}
    assert again.clean() == 0  # all is too young
    assert again.clean(1, seconds=0) > 3 and again.clean(1, seconds=0) == 0
    assert rows(again.finalize(words)) == want and len(again.files.names()) == 1


def test_ranges_by_leading_bits_or_search(spark, words, monkeypatch):
    store = LazyAggregation(spark, scratch(spark), spec.count_state("word"), ranges=5)
    assert store.stats()["ranges"] == 8
    ranges = [{"id": 7, "lo": 0, "hi": 1 << 31}, {"id": 1, "lo": 1 << 31, "hi": 3 << 30}, {"id": 4, "lo": 3 << 30, "hi": 1 << 32}]
    h = spark.createDataFrame([(x,) for x in (0, (1 << 31) - 1, 1 << 31, (3 << 30) - 1, 3 << 30, (1 << 32) - 1)], "hash bigint")
    for slots in (1 << 18, 2):
        monkeypatch.setattr(LazyAggregation, "SLOTS", slots)
        assert [r["range_id"] for r in store._ranged(h, ranges).orderBy("hash").collect()] == [7, 7, 1, 1, 4, 4]


def test_em_shapes(spark):
    got = {(r["structure"], r["n"]): r for r in em.simulated(spark, [(s, n, 1024, 32) for s in em.STRUCTURES for n in (8192, 65536)]).collect()}
    per = {s: got[s, 65536]["ios_per_insert"] for s in em.STRUCTURES}
    assert per["log"] < per["buffer_tree"] <= per["lsm"] < per["hash"] <= per["b_tree"] + 1
    assert got["log", 65536]["reads_per_get"] > got["lsm", 65536]["reads_per_get"] > got["hash", 65536]["reads_per_get"]
    for s in em.STRUCTURES:
        assert got[s, 65536]["reads"] + got[s, 65536]["writes"] >= got[s, 8192]["reads"] + got[s, 8192]["writes"]
    with pytest.raises(ValueError):
        em.em_cost("heap", "get")


def test_simulators_follow_their_closed_forms():
    keys = np.random.default_rng(2).integers(0, em.DOMAIN, 1 << 17)
    n, b, m = len(keys), 32, 1024
    # a run is merged once for each doubling above the memory, and each merge reads and writes it
    reads, writes, get = em.simulate("lsm", keys, b, m)
    assert reads == n // b * 7 and writes == n // b * 8 and get == 1 + np.ceil(np.log(n / b) / np.log(b))
    assert em.simulate("lookahead", keys, b, m)[:2] == (reads, writes)
    assert 0.5 <= em.simulate("lookahead", keys, b, m)[2] / np.log2(n / b) <= 1.5
    reads, writes, get = em.simulate("buffer_tree", keys, b, m)
    levels = np.log(n / b) / np.log(m / b)
    assert 0.5 <= (reads + writes) / n / (levels / b) <= 3 and get == (reads + writes) / n
    # equal keys cannot be dealt apart: they stay in one buffer
    assert em.simulate("buffer_tree", np.zeros(5000, np.int64), b, m)[0] > 0


def test_trees_sized_for_a_cluster(spark, words):
    s = spec.count_state("word")
    fit = lazy.tuned(words, s, 1 << 20, 2)
    assert fit["trees"] >= 2 and rows(lazy.lazy_aggregate(words, s, engine="tree", cluster=(1 << 20, 2))) == rows(lazy.lazy_aggregate(words, s))


def test_price_fit_matches_least_squares(spark):
    r = np.random.default_rng(0)
    a = r.uniform(1, 30, (12, 3))
    b = a @ np.array([1.51, 1.93, 0.018]) + r.normal(0, 0.2, 12)
    df = spark.createDataFrame([(*map(float, x), float(y)) for x, y in zip(a, b, strict=True)], "cpu double, mem_gb double, disk_gb double, price double")
    assert np.allclose(prices.fit_unit_prices(df).first(), np.linalg.lstsq(a, b, rcond=None)[0], atol=1e-9)


def test_published_savings(spark, tiny):
    from lazyagg.workloads.models import cost_savings

    got = {r["workload"]: (r["saving_pct"], r["winner"]) for r in cost_savings(spark, tiny).collect()}
    assert got == {"uniform words": (9.7, "plain"), "binomial words": (32.6, "plain"), "2-grams": (35.8, "plain"), "25-mers": (22.1, "lazy"), "near images": (40.0, "lazy")}


def test_recall_by_rotations(spark, small):
    from lazyagg.workloads.images import exact_nn, hashes, ph_recall, prefix_bits, recall

    df = hashes(spark, small)
    got = {r["rotations"]: r["hits"] / r["total"] for r in recall(df, every=1).collect()}
    assert [round(got[k], 3) for k in (1, 4, 8, 16)] == [0.146, 0.478, 0.706, 0.88]
    assert got[64] >= 0.9 and {r["total"] for r in ph_recall(spark, small).collect()} == {5}
    assert exact_nn(df).count() == 5 and exact_nn(df, 1).count() == 500
    assert prefix_bits(500) == 6 and prefix_bits(10**9) == 25


def test_generator_and_tuning(spark):
    for d in ("fixed", "uniform", "binomial", "zipf"):
        sizes = [generator.key_length(i, d, 6, 60, 0.15, 1) for i in range(500)]
        assert 6 <= min(sizes) and max(sizes) <= 60 and sizes == [generator.key_length(i, d, 6, 60, 0.15, 1) for i in range(500)]
    mean = sum(generator.key_length(i, "binomial", 6, 60, 0.15, 1) for i in range(2000)) / 2000
    assert abs(mean - (6 + 54 * 0.15)) < 0.4
    big, small = tuning.suggest_parameters(10**9, 30, 1 << 34, 16), tuning.suggest_parameters(10**6, 30, 1 << 34, 16)
    assert big["trees"] >= small["trees"] and big["memory_bytes"] >= 2 * big["buffer_bytes"] and math.log2(big["buffer_bytes"]) >= 20


def test_stream_of_generated_states(spark):
    from lazyagg.streaming.lazy_stream import run_all

    spark.dataSource.register(generator.SyntheticStates)
    s = spark.readStream.format("synthetic_states").option("unique_keys", "50").option("repeats", "4").load()
    got = []
    q = s.writeStream.option("checkpointLocation", scratch(spark)).foreachBatch(lambda df, k: got.append(df.count())).start()
    q.processAllAvailable()
    q.stop()
    assert sum(got) == 200 and run_all


def test_plans(spark, tiny):
    li = spark.read.parquet(f"{tiny}/lineitem.parquet")
    plan = lazy.lazy_aggregate(li, spec.count_state("l_suppkey"))._jdf.queryExecution().toString()
    assert "ReadSchema: struct<l_suppkey:bigint>" in plan and "partial_sum" in plan and plan.split("== Physical Plan ==")[1].count("Exchange ") == 1
    plan = lazy.lazy_aggregate(li.where("l_quantity > 40"), spec.count_state("l_suppkey"), engine="tree")._jdf.queryExecution().toString().split("== Physical Plan ==")[1]
    assert plan.count("Exchange ") == 1 and "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity,40.0)]" in plan


@pytest.mark.parametrize("table", ["sparse", "shared"])
@pytest.mark.parametrize("layout", ["inline", "pointer"])
def test_hash_tables_hold_the_states(table, layout):
    """The answer comes from the table: batches of growing keys, colliding hashes, nulls and all integer merges."""
    import pyarrow as pa
    from lazyagg.operators import hashagg
    from lazyagg.operators.kernel import Shape, States

    r = np.random.default_rng(3)
    shape = Shape((("n", "sum"), ("low", "min"), ("high", "max"), ("who", "argmin")))
    t, want = hashagg.table_for(table, layout, shape), {}
    for k in range(30):
        ids = r.integers(0, 400 * (k + 1), 3000)
        keys = [f"{'k' * (i % 7)}{i}".encode() for i in ids.tolist()]
        h = (ids * 2654435761 % (1 << 32) >> 20).astype(np.uint32)  # few hashes: many collisions
        x = r.integers(-9, 9, (4, len(ids)))
        null = r.random(len(ids)) < 0.2
        t.add(States(h, pa.array(keys, pa.binary()), [pa.array(x[0]), pa.array(x[1], mask=null), pa.array(x[2]), pa.array(x[3]), pa.array(x[0])]))
        for j, key in enumerate(keys):
            n, low, high, who = want.get(key, (0, None, -99, None))
            low = low if null[j] else int(x[1, j]) if low is None else min(low, int(x[1, j]))
            mine = (int(x[3, j]), int(x[0, j]))
            want[key] = (n + int(x[0, j]), low, max(high, int(x[2, j])), mine if who is None else min(who, mine))
    (s,) = t.results()
    got = {k: (n, low, high, (a, b)) for k, n, low, high, a, b in zip(s.key.to_pylist(), *(c.to_pylist() for c in s.cols), strict=True)}
    assert got == want and t.n == len(want) == t.count["inserts"] and t.count["resizes"] > 0
    bits = t.stats()["bits_per_entry"]
    assert bits < 8 if table == "sparse" else bits >= 16


@pytest.mark.parametrize("engine", ["catalyst", "tree"])
def test_sets_and_tops_stay_as_small_as_their_results(spark, engine):
    df = spark.range(6000).select((F.col("id") % 3).cast("string").alias("k"), (F.col("id") * 7919 % 50 - 25).alias("x"))
    opt = {} if engine == "catalyst" else {"buffer_bytes": 4000, "fanout": 4}
    got = {r["k"]: r["d"] for r in lazy.lazy_aggregate(df, spec.distinct_state(["k"], "d", F.col("x")), engine=engine, **opt).collect()}
    assert got == {k: list(range(-25, 25)) for k in "012"}
    top = {r["k"]: r["t"] for r in lazy.lazy_aggregate(df, spec.topk_state(["k"], "t", F.col("x"), 4), engine=engine, **opt).collect()}
    assert all(v == sorted((x for x, in df.where(f"k = '{k}'").select("x").collect()), reverse=True)[:4] for k, v in top.items()) and len(top) == 3
    for s in (spec.distinct_state(["k"], "d", F.col("x")), spec.topk_state(["k"], "t", F.col("x"), 4)):
        folded = lazy.fold_root_buffers(s.states(df.coalesce(1)), s, 1 << 30).collect()
        assert len(folded) == 3 and max(len(r[2]) for r in folded) <= 8 * 50
        assert spec.check_merge_laws(s, df) == 0


@pytest.mark.parametrize("k", [1, 8, 12, 13, 24, 25])
def test_kmers_of_any_length(spark, k):
    from collections import Counter

    from lazyagg.workloads.words import kmers

    r = np.random.default_rng(k)
    texts = ["".join(r.choice(list("abzAB -1é"), n)) for n in (0, 5, k, k + 1, 60, 400)] + [None, "ab" * 40, "ab" * 40]
    want = Counter()
    for t in texts:
        x = "".join(c for c in (t or "").lower() if "a" <= c <= "z")
        want.update(x[i : i + k] for i in range(len(x) - k + 1))
    got = kmers(spark.createDataFrame([(t,) for t in texts], "text string"), k, False, buffer=64).groupBy("kmer").agg(F.sum("n").alias("n"))
    assert {r["kmer"]: r["n"] for r in got.collect()} == want
