"""What rented resources cost, fitted from a price list, and what a job costs with them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Published unit prices: a compute unit, a GB of memory and a GB of storage, for an hour.  Fixed values.
UNIT = {"cpu": 1.51, "mem": 1.93, "disk": 0.018}


def _det(a: Column, b: Column, c: Column, d: Column, e: Column, f: Column, g: Column, h: Column, i: Column) -> Column:
    return a * (e * i - f * h) - b * (d * i - f * g) + c * (d * h - e * g)


def fit_unit_prices(kinds: DataFrame) -> DataFrame:
    """(cpu, mem_gb, disk_gb, price) -> least-squares unit prices, one aggregate pass and Cramer's rule."""
    names = ["cpu", "mem_gb", "disk_gb"]
    sums = {f"{a}_{b}": F.sum(F.col(a) * F.col(b)) for k, a in enumerate(names) for b in [*names[k:], "price"]}
    s = kinds.agg(*[v.alias(k) for k, v in sums.items()])
    rows = [[F.col(f"{a}_{b}" if f"{a}_{b}" in sums else f"{b}_{a}") for b in names] for a in names]
    rhs = [F.col(f"{a}_price") for a in names]
    base = _det(*[x for r in rows for x in r])
    out = []
    for k, name in enumerate(("cpu", "mem", "disk")):
        swapped = [[rhs[i] if j == k else rows[i][j] for j in range(3)] for i in range(3)]
        out.append((_det(*[x for r in swapped for x in r]) / base).alias(name))
    return s.select(*out)


def cost_share(kinds: DataFrame, unit: dict[str, float] = UNIT) -> DataFrame:
    """Per cent of each kind's cost that goes to each resource."""
    part = {"cpu": F.col("cpu") * unit["cpu"], "mem": F.col("mem_gb") * unit["mem"], "disk": F.col("disk_gb") * unit["disk"]}
    total = part["cpu"] + part["mem"] + part["disk"]
    return kinds.select("kind", *[F.round(100 * v / total, 3).alias(f"{k}_pct") for k, v in part.items()])


def job_cost(cpu: Column, gb: Column, hours: Column, unit: dict[str, float] = UNIT) -> Column:
    return (cpu * unit["cpu"] + gb * unit["mem"]) * hours


def saving(lazy: Column, plain: Column, *others: Column) -> Column:
    """1 - best tree / best hash variant, in per cent; missing variants are left out."""
    return 100 * (1 - F.least(lazy, plain) / F.least(*others))
