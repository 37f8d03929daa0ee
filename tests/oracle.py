"""Compare a query with its SQL on DuckDB: names, rows and values without order."""

import datetime
import decimal
from collections import Counter

import duckdb
from lazyagg.sources.tables import NAMES


def connect(sf_dir):
    c = duckdb.connect()
    c.execute("SET timezone = 'UTC'")
    for n in NAMES:
        c.execute(f"CREATE VIEW {n} AS SELECT * FROM '{sf_dir}/{n}.parquet'")
    return c


def plain(x):
    if isinstance(x, float):
        return float(f"{x:.9g}")
    if isinstance(x, decimal.Decimal):
        return int(x) if x == int(x) else float(x)
    if isinstance(x, datetime.date) and not isinstance(x, datetime.datetime):
        return datetime.datetime(x.year, x.month, x.day)
    return x


def compare(got, con, sql):
    """An empty string, or what differs."""
    want = con.execute(sql)
    names = sorted(d[0] for d in want.description)
    if sorted(got.columns) != names:
        return f"columns {sorted(got.columns)} and {names}"
    at = [[d[0] for d in want.description].index(n) for n in names]
    b = Counter(tuple(plain(r[k]) for k in at) for r in want.fetchall())
    a = Counter(tuple(plain(r[n]) for n in names) for r in got.collect())
    if a != b:
        return f"{sum(a.values())} and {sum(b.values())} rows; only here {list((a - b).items())[:3]}, only there {list((b - a).items())[:3]}"
    return ""
