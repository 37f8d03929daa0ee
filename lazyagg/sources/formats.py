"""Readers and writers of other formats, with explicit schemas; nothing is inferred."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

FORMATS = ("parquet", "orc", "json", "csv", "text")


def read_as(spark: SparkSession, path: str, fmt: str, schema: str | None = None, **options) -> DataFrame:
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt}")
    r = spark.read.format(fmt).options(**options)
    return (r.schema(schema) if schema and fmt != "text" else r).load(path)


def write_as(df: DataFrame, path: str, fmt: str, partition_by: tuple[str, ...] = (), mode: str = "errorifexists", **options) -> None:
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt}")
    w = df.write.format(fmt).mode(mode).options(**options)
    (w.partitionBy(*partition_by) if partition_by else w).save(path)


def write_ranged(states: DataFrame, path: str, ranges: int) -> None:
    """States as hash-sorted, delta-coded fragments, one folder a range."""
    from pyspark.sql import functions as F

    from ..operators.store import PARQUET

    out = states.withColumn("range_id", F.shiftright(F.col("hash") * ranges, 32).cast("int"))
    out.repartitionById(ranges, F.col("range_id")).sortWithinPartitions("range_id", "hash", "key").write.partitionBy("range_id").options(**PARQUET).parquet(path)
