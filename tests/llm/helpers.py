"""Small documents with every odd case, and plain-Python versions of the shared rules."""

import random
import re

WORD = re.compile(r"[^\x20\x09-\x0D]+")
BENCH = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, text_ string, key int"


def lower(x):
    return re.sub("[A-Z]", lambda m: m.group().lower(), x)


def odd_docs(spark, seed=3, n=60, extra=()):
    r = random.Random(seed)
    vocab = ["alpha", "béta", "gamma", "delta", "Éps", "zeta", "eta", "x1", "ñ", "1234567", "##", "a|b", "<p>"]
    line = lambda k: " ".join(r.choice(vocab) for _ in range(k))
    common = [line(7) for _ in range(3)]
    rows = [(1, None, None, None), (2, "", "en", "s0"), (3, " \n\t\n ", "en", "s0"), (4, "one", "en", None), (5, "é", "fr", "s1"), (6, "12 34\x0b56", "fr", "s1"), (7, "x " * 30000, "en", "s0")]
    for k in range(8, n):
        ls = [r.choice(common) if r.random() < 0.4 else line(r.randint(0, 12)) for _ in range(r.randint(1, 9))]
        rows.append((k, r.choice(["\n", "\n\n", "\r\n"]).join(ls), r.choice(["en", "fr", None]), r.choice(["s0", "s0", "s1", "s2"])))
    for k in range(n, n + 8):
        rows.append((k, rows[r.randint(8, 20)][1], "en", "s0"))
    rows += [rows[9], rows[9], (None, "null id text here " * 4, "en", "s0"), *extra]
    return spark.createDataFrame([(*x, None if x[1] is None else len(x[1]), "clash", 1) for x in rows], SCHEMA)


def empty_docs(spark):
    return spark.createDataFrame([], SCHEMA)


def rows_of(df):
    return sorted((tuple(r) for r in df.collect()), key=repr)
