"""Sizes from measures: fewer duplicate states with smaller buffers and wider nodes, less work with larger buffers."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def suggest_parameters(unique: int, bytes_per_state: float, memory_bytes: int, cores: int) -> dict:
    """Trees by memory (each takes at most 0.3 of a core's share), fan-out for a depth of three or less, buffers of a
    sixteenth of a tree's states between 1 and 512 MB.  Fragments beyond a tree's memory go to files of its task."""
    total = unique * bytes_per_state
    trees = max(cores, math.ceil(total / max(1.0, 0.3 * memory_bytes / cores)))
    each = total / trees
    buffer = int(min(512 << 20, max(1 << 20, each / 16)))
    leaves = max(1.0, each / buffer)
    fanout = max(16, min(256, math.ceil(leaves ** (1 / 2))))
    return {"trees": trees, "buffer_bytes": buffer, "fanout": fanout, "depth": 1 + math.ceil(math.log(max(leaves, 1.0), fanout)) if leaves > 1 else 1, "memory_bytes": max(2 * buffer, int(0.3 * memory_bytes / cores))}


def duplication_ladder(records: DataFrame, key: str, seq: str, buffers: list[int], fanouts: list[int], levels: int = 3) -> DataFrame:
    """States left when runs of C * f^level records are folded: what a tree holds at that level beyond one state a key."""
    grid = [(c, f, lv) for c in buffers for f in fanouts for lv in range(levels)]
    shelf = F.explode(F.array(*[F.struct(F.lit(c).cast("bigint").alias("c"), F.lit(f).cast("bigint").alias("f"), F.lit(lv).alias("level"), F.lit(c * f**lv).cast("bigint").alias("run")) for c, f, lv in grid]))
    rows = records.select(F.col(key).alias("k"), F.col(seq).alias("seq"), shelf.alias("g")).select("k", "g.c", "g.f", "g.level", F.floor(F.col("seq") / F.col("g.run")).alias("r")).distinct()
    return rows.groupBy("c", "f", "level").agg(F.count(F.lit(1)).alias("states"), F.countDistinct("k").alias("unique")).withColumn("factor", F.round(F.col("states") / F.col("unique"), 6))
