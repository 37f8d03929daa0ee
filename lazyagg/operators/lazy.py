"""Group-aggregation by deferred merging, with interchangeable engines, and the eager and log forms beside it.

Shuffles: one for every engine.  States are projected inside the scan's code, folded in bounded
root buffers before the exchange, sent by hash slice (so a key lives in one tree), and completed there.
"""

from __future__ import annotations

import time

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.tuning import suggest_parameters
from .fragment import FragmentCodec
from .hashagg import table_for
from .kernel import Shape, States, concat, fold, from_batch, sort_by_hash, to_batch
from .spec import StateSpec
from .tree import LazyTree

DEFAULT_BUFFER, DEFAULT_FANOUT = 30 << 20, 64


def _schema(spec: StateSpec) -> str:
    return f"hash bigint, key string, {spec.ddl()}"


def _trees(df: DataFrame, trees: int | None) -> int:
    return trees or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def route(states: DataFrame, trees: int, bits: int = 32) -> DataFrame:
    """By the top bits of the hash: slice k of the range goes to tree k, whatever AQE thinks of sizes."""
    return states.repartitionById(trees, F.shiftright(F.col("hash") * trees, bits).cast("int"))


def fold_root_buffers(states: DataFrame, spec: StateSpec, buffer_bytes: int) -> DataFrame:
    """Sort and fold each buffer-full before the exchange; memory is one buffer, hot keys collapse to one state per buffer."""
    shape = Shape.of(spec)

    def run(batches):
        held, size = [], 0
        for b in batches:
            if not b.num_rows:
                continue
            held.append(from_batch(b, shape))
            size += b.nbytes
            if size >= buffer_bytes:
                yield to_batch(fold(sort_by_hash(concat(held)), shape), shape)
                held, size = [], 0
        if held:
            yield to_batch(fold(sort_by_hash(concat(held)), shape), shape)

    return states.mapInArrow(run, _schema(spec))


def _tree_results(states: DataFrame, spec: StateSpec, options: dict, finalize_every: int | None) -> DataFrame:
    """Final states, and one row of counters for each tree (kind 1) told apart by a column: counters are rows, so retries cannot count twice."""
    shape = Shape.of(spec)

    def run(batches):
        from pyspark import TaskContext

        tree, cpu, seen = LazyTree(shape, **options), time.process_time(), 0
        for b in batches:
            if b.num_rows:
                tree.append(from_batch(b, shape))
                seen += b.num_rows
                if finalize_every and seen >= finalize_every:
                    tree.finalize()
                    seen = 0
        tree.finalize()
        unique = 0
        for s in tree.iterate():
            unique += len(s)
            out = to_batch(s, shape)
            yield pa.RecordBatch.from_arrays([*out.columns, pa.array([0] * len(s), pa.int32()), pa.nulls(len(s), pa.string())], names=[*out.schema.names, "kind", "stats"])
        import json

        note = tree.stats | {"tree": TaskContext.get().partitionId(), "unique": unique, "cpu_s": time.process_time() - cpu, "levels": len(tree.levels()), "columns": tree.by_column, "resident": tree.resident()} | {f"{k}_s": v for k, v in tree.stage_s.items()}
        tree.close()
        none = [pa.nulls(1, pa.int64()), pa.nulls(1, pa.string()), *(pa.nulls(1, pa.int64() if k == "int" else pa.binary()) for _, k in shape.columns)]
        yield pa.RecordBatch.from_arrays([*none, pa.array([1], pa.int32()), pa.array([json.dumps(note)])], names=["hash", "key", *(n for n, _ in shape.columns), "kind", "stats"])

    return states.mapInArrow(run, _schema(spec) + ", kind int, stats string")


def tuned(df: DataFrame, spec: StateSpec, memory_bytes: int, cores: int) -> dict:
    """Tree sizes for a cluster's memory and cores, from one pass that sketches distinct keys and sums bytes of states."""
    size = F.octet_length("key") + 8 + sum((F.octet_length(c) if k == "binary" else F.lit(8) for c, k in spec.states(df).select(*spec.columns).dtypes), F.lit(0))
    unique, each = spec.states(df).agg(F.approx_count_distinct("key"), F.avg(size)).first()
    return suggest_parameters(max(1, unique), float(each or 1.0), memory_bytes, cores)


def lazy_aggregate(
    df: DataFrame, spec: StateSpec, *, engine: str = "catalyst", trees: int | None = None, fanout: int = DEFAULT_FANOUT, buffer_bytes: int = DEFAULT_BUFFER,
    root_buffers: int = 4, workers: int = 1, codec: FragmentCodec | None = None, compressed: bool = True, hash_fn: str = "murmur3", hash_bits: int = 32,
    finalize_every: int | None = None, with_stats: bool = False, cluster: tuple[int, int] | None = None, **tree,
) -> DataFrame:
    """One row a key.  engine: ``catalyst`` (built-in merges; partial and final aggregate),
    ``tree`` (one LazyTree a hash slice), or ``log`` (append, sort everything at the end).
    with_stats gives the trees' counters instead of the result; cluster (bytes of memory, cores) sizes the trees by ``tuned``."""
    if engine == "catalyst":
        # both folds are Catalyst's: partial before the exchange, final after it
        return spec.native(df)
    states = spec.states(df, hash_fn, hash_bits)
    if engine == "log":
        return log_aggregate(df, spec, hash_fn=hash_fn, hash_bits=hash_bits)
    if engine != "tree":
        raise ValueError(f"unknown engine {engine}")
    if cluster:
        fit = tuned(df, spec, *cluster)
        trees, buffer_bytes, fanout = trees or fit["trees"], fit["buffer_bytes"], fit["fanout"]
        tree = {"memory_bytes": fit["memory_bytes"]} | tree
    options = {"fanout": fanout, "buffer_bytes": buffer_bytes, "root_buffers": root_buffers, "workers": workers, "codec": codec, "compressed": compressed, **tree}
    sent = route(fold_root_buffers(states, spec, buffer_bytes), _trees(df, trees), hash_bits)
    got = _tree_results(sent, spec, options, finalize_every)
    if with_stats:
        return got.where("kind = 1").select("stats")
    return spec.finished(df, got.where("kind = 0").select("hash", "key", *spec.columns))


def eager_aggregate(df: DataFrame, spec: StateSpec) -> DataFrame:
    """Read-modify-update for each record: Spark's hash aggregate on the key itself, always current."""
    return spec.native(df)


def _fold_sorted(sorted_states: DataFrame, spec: StateSpec) -> DataFrame:
    """Fold runs of equal keys of partitions sorted by (hash, key); the run at a batch's end is carried over."""
    shape = Shape.of(spec)

    def run(batches):
        held: States | None = None
        for b in batches:
            if not b.num_rows:
                continue
            s = from_batch(b, shape)
            s = fold(s if held is None else concat([held, s]), shape)
            last = int(np.searchsorted(s.hash, s.hash[-1]))
            if last:
                yield to_batch(s.slice(0, last), shape)
            held = s.slice(last, len(s))
        if held is not None:
            yield to_batch(held, shape)

    return sorted_states.mapInArrow(run, _schema(spec))


def log_aggregate(df: DataFrame, spec: StateSpec, *, hash_fn: str = "murmur3", hash_bits: int = 32) -> DataFrame:
    """Append only: every record crosses the exchange unfolded and the whole log is sorted when asked."""
    states = route(spec.states(df, hash_fn, hash_bits), _trees(df, None), hash_bits).sortWithinPartitions("hash", "key")
    return spec.finished(df, _fold_sorted(states, spec))


def mr_ordered_aggregate(df: DataFrame, spec: StateSpec, mappers: int = 24) -> DataFrame:
    """Mappers keep each hash entry's values in key order: sorted and folded map-side, then the runs merged."""
    states = spec.states(df).repartition(mappers).sortWithinPartitions("hash", "key")
    merged = route(_fold_sorted(states, spec), _trees(df, None)).sortWithinPartitions("hash", "key")
    return spec.finished(df, _fold_sorted(merged, spec))


def mr_container_aggregate(df: DataFrame, spec: StateSpec, mappers: int = 24) -> DataFrame:
    """Each mapper combines in a container of its own; containers are merged by hash aggregate."""
    states = spec.states(df).repartition(mappers)
    return spec.finished(df, states.groupBy("hash", "key").agg(*spec.merged()))


def hash_aggregate(df: DataFrame, spec: StateSpec, *, table: str = "sparse", layout: str = "inline", instances: int | None = None, with_stats: bool = False) -> DataFrame:
    """The hash-table aggregators: ``sparse`` tables, one serial instance a hash slice, or ``shared``.

    A shared table is one structure for all threads of a machine; a task is a thread here, so each hash slice has
    a share of it: its slots, locks and records, with the shared table's load and layout."""
    if layout not in ("inline", "pointer") or table not in ("sparse", "shared"):
        raise ValueError("table is sparse or shared, layout inline or pointer")
    if layout == "inline" and spec.unbounded:
        raise ValueError("inline slots are of one width: states with lists need the pointer layout")
    states, shape = spec.states(df), Shape.of(spec)

    def run(batches):
        import json

        t = table_for(table, layout, shape)
        for b in batches:
            if b.num_rows:
                t.add(from_batch(b, shape))
        for s in t.results():
            out = to_batch(s, shape)
            yield pa.RecordBatch.from_arrays([*out.columns, pa.array([0] * len(s), pa.int32()), pa.nulls(len(s), pa.string())], names=[*out.schema.names, "kind", "stats"])
        none = [pa.nulls(1, pa.int64()), pa.nulls(1, pa.string()), *(pa.nulls(1, pa.int64() if k == "int" else pa.binary()) for _, k in shape.columns)]
        yield pa.RecordBatch.from_arrays([*none, pa.array([1], pa.int32()), pa.array([json.dumps(t.stats())])], names=["hash", "key", *(n for n, _ in shape.columns), "kind", "stats"])

    n = instances or _trees(df, None)
    got = route(states, n).mapInArrow(run, _schema(spec) + ", kind int, stats string")
    if with_stats:
        return got.where("kind = 1").select("stats")
    return spec.finished(df, got.where("kind = 0").select("hash", "key", *spec.columns))
