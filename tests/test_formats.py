import pytest
from lazyagg.operators import spec
from lazyagg.sources.formats import read_as, write_as, write_ranged
from lazyagg.sources.tables import table
from lazyagg.workloads.words import scratch, tokens
from pyspark.sql import functions as F


@pytest.mark.parametrize("fmt", ["parquet", "orc", "json", "csv"])
def test_round_trip(spark, tiny, fmt):
    df, path = table(spark, tiny, "nation"), scratch(spark)
    write_as(df, path, fmt, partition_by=("n_regionkey",))
    got = read_as(spark, path, fmt, "n_nationkey int, n_name string, n_regionkey int").select(*df.columns)
    assert got.exceptAll(df).isEmpty() and got.count() == 25
    with pytest.raises(ValueError):
        read_as(spark, path, "xml")


def test_text_and_ranged_sinks(spark, tiny):
    path = scratch(spark)
    write_as(table(spark, tiny, "region").select("r_name"), path, "text")
    assert read_as(spark, path, "text").count() == 5
    words, path = tokens(table(spark, tiny, "benchmark")), scratch(spark)
    states = spec.count_state("word").states(words).groupBy("hash", "key").agg(F.sum("n").alias("n"))
    write_ranged(states, path, 8)
    got = spark.read.parquet(path)
    assert got.count() == states.count() and got.where("shiftright(hash * 8, 32) <> range_id").isEmpty()


def test_sketches_within_their_bounds(spark, tiny):
    words = tokens(table(spark, tiny, "documents"))
    exact = words.agg(F.countDistinct("word")).first()[0]
    assert abs(words.agg(F.approx_count_distinct("word", 0.02)).first()[0] - exact) < 0.06 * exact
    size = F.length("word")
    low, high = words.agg(F.percentile_approx(size, 0.5, 10000), F.percentile(size, 0.5)).first()
    assert abs(low - high) <= 1
    top = words.groupBy("word").count().orderBy(F.desc("count")).first()
    sketch = words.agg(F.count_min_sketch("word", F.lit(0.001), F.lit(0.99), F.lit(1))).first()[0]
    cms = spark._jvm.org.apache.spark.util.sketch.CountMinSketch.readFrom(sketch)
    assert top[1] <= cms.estimateCount(top[0]) <= top[1] + 0.002 * words.count()


def test_late_rows_are_dropped(spark):
    import datetime as dt

    from lazyagg.streaming.lazy_stream import run_all, set_age, windowed_counts

    path, day = scratch(spark), dt.datetime(2024, 1, 1)
    for at, k in enumerate((0, 5, 6, 1, 9)):  # the fourth file is days late; the bound for late rows is one batch behind
        spark.createDataFrame([(k, day + dt.timedelta(days=k))], "u int, ts timestamp_ntz").coalesce(1).write.mode("append").parquet(path)
        set_age(spark, path, at)
    s = spark.readStream.schema("u int, ts timestamp_ntz").option("maxFilesPerTrigger", 1).parquet(path)
    run_all(windowed_counts(s, "u", "1 day", late="2 days"), scratch(spark), table="late_rows")
    assert {r["u"] for r in spark.table("late_rows").collect()} == {0, 5, 6}
