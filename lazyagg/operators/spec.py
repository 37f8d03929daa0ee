"""Mergeable partial states.

A state has a key and fields; each field has a start value, a merge that is commutative
and associative, and the whole has a finish.  Fields are 64-bit integers merged by ``sum``,
``min`` or ``max``; pairs merged by ``argmin``; or lists merged by ``list`` (all entries,
sorted when finished), ``set`` (distinct entries) or ``top3`` and the like (the three largest), which stay as small as their results.  The same declaration drives the built-in aggregates of Spark
and the Arrow kernels of the tree.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import hash32
from .kernel import is_list, keeps

MERGES = ("sum", "min", "max", "argmin", "list", "set")


@dataclass(frozen=True)
class Field:
    """One member: its name, merge, and how a record starts it.  argmin starts from (order, value); list from a long."""

    name: str
    merge: str
    init: Column | tuple[Column, Column]

    def __post_init__(self):
        if self.merge not in MERGES and not keeps(self.merge):
            raise ValueError(f"unknown merge {self.merge}")

    @property
    def columns(self) -> list[str]:
        return [f"{self.name}_by", self.name] if self.merge == "argmin" else [self.name]

    @property
    def kind(self) -> str:
        return "binary" if is_list(self.merge) else "bigint"


@dataclass(frozen=True)
class StateSpec:
    key: Sequence[str]
    fields: Sequence[Field]
    finish: dict[str, Column] | None = None

    @property
    def columns(self) -> list[str]:
        return [c for f in self.fields for c in f.columns]

    @property
    def unbounded(self) -> bool:
        return any(is_list(f.merge) for f in self.fields)

    def ddl(self) -> str:
        return ", ".join(f"`{c}` {f.kind}" for f in self.fields for c in f.columns)

    def check(self, df: DataFrame) -> None:
        missing = [k for k in self.key if k not in df.columns]
        if missing:
            raise ValueError(f"key columns not in the input: {missing}")
        if any(dict(df.dtypes)[k].startswith("map") for k in self.key):
            raise ValueError("a map cannot be a key")
        if len(set(self.columns)) != len(self.columns):
            raise ValueError("two fields share a name")

    def key_text(self, df: DataFrame) -> Column:
        """The key as one string: a lone string with a mark before it, anything else as JSON.  Null is a key of its own."""
        if len(self.key) == 1 and dict(df.dtypes)[self.key[0]] == "string":
            return F.coalesce(F.concat(F.lit("s"), F.col(self.key[0])), F.lit("n"))
        return F.to_json(F.struct(*self.key))

    def key_back(self, df: DataFrame) -> list[Column]:
        if len(self.key) == 1 and dict(df.dtypes)[self.key[0]] == "string":
            return [F.when(F.col("key").startswith("s"), F.substring("key", 2, 1 << 30)).alias(self.key[0])]
        kinds = dict(df.dtypes)
        ddl = ", ".join(f"`{k}` {kinds[k]}" for k in self.key)
        return [F.from_json("key", ddl)[k].alias(k) for k in self.key]

    def _members(self) -> list[Column]:
        cols = []
        for f in self.fields:
            if f.merge == "argmin":
                cols += [f.init[0].cast("bigint").alias(f.columns[0]), f.init[1].cast("bigint").alias(f.name)]
            elif is_list(f.merge):
                cols.append(F.when(f.init.isNotNull(), F.unhex(F.lpad(F.hex(f.init.cast("bigint")), 16, "0"))).otherwise(F.lit(b"")).alias(f.name))
            else:
                cols.append(f.init.cast("bigint").alias(f.name))
        return cols

    def native(self, df: DataFrame) -> DataFrame:
        """The whole aggregation by Catalyst on the key's own columns: partial and final merge, no hash and no key text."""
        self.check(df)
        clash = set(self.key) & set(self.columns)
        if clash:
            raise ValueError(f"key and member share a name: {sorted(clash)}")
        return self.finished(df, df.select(*self.key, *self._members()).groupBy(*self.key).agg(*self.merged()), [F.col(k) for k in self.key])

    def states(self, df: DataFrame, hash_fn: str = "murmur3", bits: int = 32) -> DataFrame:
        """hash, key and fields of each record, as expressions inside the scan's generated code."""
        self.check(df)
        key, cols = self.key_text(df), self._members()
        # the hash is taken over the text of the key, so that an SQL engine can follow it
        return df.select(key.alias("key"), *cols).select(hash32(F.substring("key", 2, 1 << 30) if hash_fn == "md5" and len(self.key) == 1 else F.col("key"), hash_fn, bits).alias("hash"), "key", *self.columns)

    def merged(self) -> list[Column]:
        """The merge as built-in aggregates with partial and final steps."""
        out = []
        for f in self.fields:
            c = F.col(f.name)
            if f.merge == "argmin":
                by = F.min(F.struct(f.columns[0], f.name))
                out += [by[f.columns[0]].alias(f.columns[0]), by[f.name].alias(f.name)]
            elif is_list(f.merge) and f.merge != "list":
                every = F.flatten(F.transform(F.collect_set(F.hex(c)) if f.merge == "set" else F.collect_list(F.hex(c)), lambda h: F.regexp_extract_all(h, F.lit("(.{16})"), F.lit(1))))
                whole = F.sort_array(F.transform(every, lambda h: F.conv(h, 16, -10).cast("bigint")), asc=f.merge == "set")
                kept = F.array_distinct(whole) if f.merge == "set" else F.slice(whole, 1, keeps(f.merge))
                out.append(F.unhex(F.array_join(F.transform(kept, lambda x: F.lpad(F.hex(x), 16, "0")), "")).alias(f.name))
            elif f.merge == "list":
                out.append(F.unhex(F.array_join(F.array_sort(F.collect_list(F.hex(c))), "")).alias(f.name))
            else:
                out.append({"sum": F.sum, "min": F.min, "max": F.max}[f.merge](c).alias(f.name))
        return out

    def finished(self, df: DataFrame, states: DataFrame, key: list[Column] | None = None) -> DataFrame:
        """Keys in their own types and fields finished: lists as sorted arrays, then the caller's expressions."""
        cols = []
        for f in self.fields:
            if is_list(f.merge):
                at = F.sequence(F.lit(0), F.floor(F.octet_length(f.name) / 8).cast("int") - 1)
                part = F.transform(at, _entry(f.name))
                cols.append(F.when(F.octet_length(f.name) == 0, F.array().cast("array<bigint>")).otherwise(F.array_sort(part)).alias(f.name))
            else:
                cols += [F.col(c) for c in f.columns]
        out = states.select(*(self.key_back(df) if key is None else key), *cols)
        return out if self.finish is None else out.select(*self.key, *[v.alias(k) for k, v in self.finish.items()])


def _entry(name: str):
    """The i-th entry of a list field: eight bytes, high byte first."""
    return lambda i: F.conv(F.hex(F.substring(F.col(name), i * 8 + 1, F.lit(8))), 16, -10).cast("bigint")


def count_state(*key: str, name: str = "n") -> StateSpec:
    return StateSpec(key, [Field(name, "sum", F.lit(1))])


def sum_state(key: Sequence[str], **sums: Column) -> StateSpec:
    return StateSpec(key, [Field(k, "sum", v) for k, v in sums.items()])


def min_state(key: Sequence[str], name: str, x: Column) -> StateSpec:
    return StateSpec(key, [Field(name, "min", x)])


def max_state(key: Sequence[str], name: str, x: Column) -> StateSpec:
    return StateSpec(key, [Field(name, "max", x)])


def avg_state(key: Sequence[str], name: str, x: Column) -> StateSpec:
    """Sum and count; the ratio at the end."""
    return StateSpec(key, [Field("total", "sum", F.coalesce(x, F.lit(0))), Field("n", "sum", x.isNotNull().cast("bigint"))], {name: F.col("total") / F.col("n")})


def variance_state(key: Sequence[str], name: str, x: Column) -> StateSpec:
    """Count, sum and sum of squares of integers; the population variance at the end."""
    n, s, q = F.col("n"), F.col("total").cast("double"), F.col("squares").cast("double")
    return StateSpec(key, [Field("n", "sum", F.lit(1)), Field("total", "sum", x), Field("squares", "sum", x * x)], {name: q / n - (s / n) * (s / n)})


def list_state(key: Sequence[str], name: str, x: Column) -> StateSpec:
    return StateSpec(key, [Field(name, "list", x)])


def distinct_state(key: Sequence[str], name: str, x: Column) -> StateSpec:
    """The distinct values: merges drop repeats, so a hot key holds each value once."""
    return StateSpec(key, [Field(name, "set", x)], {name: F.array_distinct(F.col(name))})


def argmin_state(key: Sequence[str], name: str, order: Column, value: Column) -> StateSpec:
    """The least (order, value): ties go to the least value."""
    return StateSpec(key, [Field(name, "argmin", (order, value))])


def topk_state(key: Sequence[str], name: str, x: Column, k: int) -> StateSpec:
    """The k largest values: a merge keeps k entries, so a hot key's state stays that small."""
    return StateSpec(key, [Field(name, f"top{k}", x)], {name: F.slice(F.reverse(F.col(name)), 1, k)})


def check_merge_laws(spec: StateSpec, sample: DataFrame, trials: int = 3) -> int:
    """Regroup a sample in random orders and depths; the rows in which the outcome differs (0: the laws hold)."""
    states = spec.states(sample)
    whole = states.groupBy("hash", "key").agg(*spec.merged())
    bad = 0
    for seed in range(trials):
        parts = states.withColumn("part", F.floor(F.rand(seed) * 7)).groupBy("part", "hash", "key").agg(*spec.merged())
        parts = parts.withColumn("half", F.col("part") % 2).groupBy("half", "hash", "key").agg(*spec.merged())
        again = parts.groupBy("hash", "key").agg(*spec.merged())
        bad += again.exceptAll(whole).count() + whole.exceptAll(again).count()
    return bad
