"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line.

``--ladder`` adds the feature ladder, intervals and the aggregators' memory, each repeated; it takes minutes.
"""

from __future__ import annotations

import json
import os
import statistics
import sys
import time

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "4")
HEADLINE = [
    "wordcount_lazy", "wordcount_eager", "wordcount_tree", "wordcount_plain", "wordcount_log", "wordcount_sparse_inline", "wordcount_sparse_ptr", "wordcount_mr_ordered", "wordcount_mr_container",
    "wordcount_top5", "ngram_by_lang", "kmer25", "ph_clusters", "ph_nearest_rotated", "topk_ticks", "level_duplication", "aggregatability", "state_custom", "revenue_lazy", "incremental_store", "stream_lazy_counts",
]


def session():
    from pyspark.sql import SparkSession

    s = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "6g")).config("spark.sql.shuffle.partitions", str(2 * int(CPUS)))
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").config("spark.sql.execution.arrow.maxRecordsPerBatch", "65536").getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    return s


def seconds(df) -> float:
    t = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - t


def repeat(make, n: int = 12, keep: int = 10) -> tuple[float, float]:
    """Mean and deviation of the last runs, as the published figures were taken."""
    got = [seconds(make()) for _ in range(n)][-keep:]
    return statistics.mean(got), statistics.pstdev(got)


def measures(spark, repeats: tuple[int, int] = (3, 2)) -> dict:
    """Memory, throughput, duplication, saving, ladder and intervals on the words of the documents."""
    from lazyagg.operators import lazy, spec
    from lazyagg.operators.fragment import FragmentCodec
    from lazyagg.plans.prices import UNIT
    from lazyagg.sources.generator import synthetic_native
    from lazyagg.workloads.words import grams, kmer_state, kmers, tokens

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    small = docs.where("doc_id % 8 = 0")
    work = {
        "words": (tokens(docs), "word"), "2-grams": (grams(docs, 2), "gram"), "25-mers": (kmers(small, 25, False), "kmer"),
        "uniform words": (synthetic_native(spark, 100_000, 10), "key"), "binomial words": (synthetic_native(spark, 100_000, 10, dist="binomial"), "key"), "events": (spark.read.parquet(f"{SF}/events.parquet").select("user_id"), "user_id"),
    }
    out = {}
    for name, (df, key) in work.items():
        s = kmer_state() if key == "kmer" else spec.count_state(key)
        base = {"engine": "tree", "buffer_bytes": 4 << 20, "fanout": 64, "trees": 5}
        runs = {
            "lazy": lambda st, df=df, s=s, b=base: lazy.lazy_aggregate(df, s, with_stats=st, **b),
            "plain": lambda st, df=df, s=s, b=base: lazy.lazy_aggregate(df, s, with_stats=st, compressed=False, **b),
            "sparse_inline": lambda st, df=df, s=s: lazy.hash_aggregate(df, s, layout="inline", instances=5, with_stats=st),
            "sparse_ptr": lambda st, df=df, s=s: lazy.hash_aggregate(df, s, layout="pointer", instances=5, with_stats=st),
        }
        row = {}
        for variant, make in runs.items():
            sec, sd = repeat(lambda m=make: m(False), *repeats)
            stats = [json.loads(r[0]) for r in make(True).collect()]
            unique, size = sum(x["unique"] for x in stats), sum(x["peak_bytes"] for x in stats)
            row[variant] = {"sec": round(sec, 3), "sd": round(sd, 3), "bytes_per_key": round(size / max(1, unique), 2), "unique": unique, "cpu_s": round(sum(x.get("cpu_s", 0) + x.get("search", 0) + x.get("merge", 0) + x.get("resize", 0) for x in stats), 3), "cost": sec * (1.0 * UNIT["cpu"] + size / 2**30 * UNIT["mem"])}
            if variant in ("lazy", "plain"):
                row[variant]["duplication"] = round(sum(x["peak_states"] for x in stats) / max(1, unique), 3)
        best = min(row["lazy"]["cost"], row["plain"]["cost"])
        row["saving_pct"] = round(100 * (1 - best / min(row["sparse_inline"]["cost"], row["sparse_ptr"]["cost"])), 1)
        row["memory_saving_pct"] = round(100 * (1 - row["lazy"]["bytes_per_key"] / min(row["sparse_inline"]["bytes_per_key"], row["sparse_ptr"]["bytes_per_key"])), 1)
        out[name] = row
    gen, s = synthetic_native(spark, 100_000, 10, dist="binomial"), spec.count_state("key")
    steps = [("base", {"trees": 1, "workers": 4, "root_buffers": 1, "codec": FragmentCodec.row_block()}), ("workers", {"trees": 1, "workers": 16, "root_buffers": 1, "codec": FragmentCodec.row_block()}), ("trees", {"trees": 5, "workers": 16, "root_buffers": 1, "codec": FragmentCodec.row_block()}), ("root buffers", {"trees": 5, "workers": 16, "root_buffers": 4, "codec": FragmentCodec.row_block()}), ("column codecs", {"trees": 5, "workers": 16, "root_buffers": 4})]
    out["ladder"] = {}
    for k, o in steps:
        stats = [json.loads(r[0]) for r in lazy.lazy_aggregate(gen, s, engine="tree", buffer_bytes=1 << 20, with_stats=True, **o).collect()]
        sec = repeat(lambda o=o: lazy.lazy_aggregate(gen, s, engine="tree", buffer_bytes=1 << 20, **o), *repeats)[0]
        out["ladder"][k] = {"sec": round(sec, 3), "records_per_s": round(1_000_000 / sec), "packed_mb": round(sum(x["peak_bytes"] for x in stats) / 1e6, 2), "cpu_s": round(sum(x["cpu_s"] for x in stats), 3)}
    out["finalize_every"] = {str(e): round(repeat(lambda e=e: lazy.lazy_aggregate(gen, s, engine="tree", buffer_bytes=1 << 20, finalize_every=e), *repeats)[0], 3) for e in (None, 100_000, 20_000)}
    none = out["finalize_every"]["None"]
    out["finalize_loss_pct"] = {k: round(100 * (1 - none / v), 1) for k, v in out["finalize_every"].items()}
    one = lambda **o: repeat(lambda: lazy.lazy_aggregate(gen, s, engine="tree", **({"buffer_bytes": 1 << 20} | o)), *repeats)[0]
    out["scaling"] = {f"trees {t}": round(one(trees=t), 3) for t in (1, 2, 4, 8)} | {f"workers {w}": round(one(trees=2, workers=w), 3) for w in (1, 2, 4)}
    out["heat"] = {}
    for size in (256 << 10, 1 << 20, 4 << 20):
        for fan in (8, 64):
            stats = [json.loads(r[0]) for r in lazy.lazy_aggregate(gen, s, engine="tree", buffer_bytes=size, fanout=fan, with_stats=True, trees=2).collect()]
            unique = sum(x["unique"] for x in stats)
            out["heat"][f"{size >> 10} KB x {fan}"] = {"cpu_s": round(sum(x["cpu_s"] for x in stats), 3), "duplication": round(sum(x["peak_states"] for x in stats) / unique, 3), "bytes_per_key": round(sum(x["peak_bytes"] for x in stats) / unique, 1), "packs": sum(x["packs"] for x in stats)}
    out["properties"] = {}
    for name, (u, r, lo, hi) in {"unique 20k": (20_000, 10, 6, 60), "unique 100k": (100_000, 10, 6, 60), "unique 300k": (300_000, 10, 6, 60), "repeats 2": (100_000, 2, 6, 60), "repeats 40": (50_000, 40, 6, 60), "keys 16 B": (100_000, 10, 16, 16), "keys 200 B": (50_000, 10, 200, 200)}.items():
        df = synthetic_native(spark, u, r, lo, hi)
        stats = [json.loads(x[0]) for x in lazy.lazy_aggregate(df, s, engine="tree", buffer_bytes=1 << 20, with_stats=True, trees=2).collect()]
        out["properties"][name] = round(sum(x["peak_bytes"] for x in stats) / sum(x["unique"] for x in stats), 1)
    out["lengths"] = {}
    for dist in ("uniform", "binomial", "zipf"):
        df = synthetic_native(spark, 100_000, 10, 6, 14 if dist == "uniform" else 32, dist=dist)
        mb = df.selectExpr("sum(octet_length(key)) / 1e6").first()[0]
        for engine, run in {"lazy": lambda d: lazy.lazy_aggregate(d, s, engine="tree", buffer_bytes=1 << 20), "sparse_ptr": lambda d: lazy.hash_aggregate(d, s, layout="pointer")}.items():
            out["lengths"][f"{dist}, {engine}"] = round(float(mb) / repeat(lambda run=run, df=df: run(df), *repeats)[0], 2)  # MB/s
    return out


def main() -> None:
    spark = session()
    sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
    from lazyagg import registry

    for name in ("wordcount_lazy", "wordcount_tree"):  # code and workers warm up on the smallest tables
        seconds(registry.QUERIES[name](spark, os.path.join(os.path.dirname(SF.rstrip("/")), "sf0.001")))
    times = {}
    for name in HEADLINE:
        t = time.perf_counter()
        seconds(registry.QUERIES[name](spark, SF))
        times[name] = round(time.perf_counter() - t, 3)
    out = {"metric": "headline queries", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": SF}
    if "--ladder" in sys.argv:
        out["measures"] = measures(spark)
    print(json.dumps(out))


if __name__ == "__main__":
    main()
