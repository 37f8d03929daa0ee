"""Quotation links against plain Python and SQL: rings, long chains, nested levels, repeated and odd rows."""

import random
import re

import duckdb
from helpers import WORD, lower, rows_of
from lazyagg.llm import oracles, quotes
from oracle import compare

KIND = "conv_id bigint, turn bigint, role string, text string, units string"
NAMES = ["conv_id", "turn", "role", "n_quoted", "up_conv", "up_turn", "root_conv", "root_turn", "depth", "text_sha256"]


def units(text):
    """Levels and normalised words of passages and of their paragraphs."""
    runs = []
    for line in text.split("\n"):
        m = re.match(r"[ \t]*((?:>[ \t]?)+)", line)
        k = m.group(1).count(">") if m else 0
        if not runs or runs[-1][0] != k:
            runs.append((k, []))
        runs[-1][1].append(line[m.end() :] if m else line)
    out = set()
    for k, ls in runs:
        whole = "\n".join(ls)
        for x in [whole, *re.split(r"\n[ \t]*\n", whole)]:
            w = WORD.findall(lower(x))
            if len(w) >= 3:
                out.add((k, " ".join(w)))
    return out


def parents(rows):
    wrote, quoted = {}, {}
    for c, t, _, text, _ in rows:
        if c is not None and t is not None and text is not None:
            for k, x in units(text):
                if k:
                    old = quoted.setdefault((c, t), {}).get(x, k)
                    quoted[c, t][x] = min(k, old)
                else:
                    wrote.setdefault(x, set()).add((c, t))
    up = {}
    for (c, t), found in quoted.items():
        options = []
        for x, k in found.items():
            same = [p for p in wrote.get(x, ()) if p[0] == c and p[1] < t]
            first = min(wrote.get(x, ()), default=None)
            if same:
                options.append((k, False, -max(same)[1], max(same)))
            elif first is not None and first[0] < c:
                options.append((k, True, -first[1], first))
        if options:
            up[c, t] = min(options)[3]
    return up


def check(spark, rows):
    m = spark.createDataFrame(rows, KIND)
    got = quotes.threads(m)
    up = parents(rows)
    for r in got.collect():
        me, steps = (r["conv_id"], r["turn"]), 0
        assert (r["up_conv"], r["up_turn"]) == up.get(me, (None, None)), me
        while me in up:
            me, steps = up[me], steps + 1
        assert (r["root_conv"], r["root_turn"], r["depth"]) == (*me, steps)
    con = duckdb.connect()
    con.register("conversations", m.toPandas())
    con.execute("CREATE TABLE t AS SELECT conv_id::BIGINT AS conv_id, turn::BIGINT AS turn, role, text FROM conversations")
    con.unregister("conversations")
    con.execute("CREATE VIEW conversations AS SELECT * FROM t")
    out = quotes.digest(quotes.conversations(m))
    assert set(out.columns) == set(NAMES)
    assert compare(out, con, oracles.quotations()) == ""
    return up


def test_rings_keep_the_links_to_earlier_messages(spark):
    a, b = "the first thing that was said", "another matter that came up here"
    rows = [(1, 0, "user", f"{a}\n> {b}", "x"), (2, 0, "user", f"{b}\n> {a}", "x"), (3, 0, "user", f"> {a}\nI agree with this one", "x"), (3, 1, "user", "> I agree with this one\nand so do I, friends", "x")]
    assert check(spark, rows) == {(2, 0): (1, 0), (3, 0): (1, 0), (3, 1): (3, 0)}


def test_chains_of_a_hundred(spark):
    say = lambda k: f"message number {k} says this"
    rows = [(k // 7, k % 7, "user", say(k) + (f"\n> {say(k - 1)}\n>> {say(k - 2)}" if k else ""), "x") for k in range(100)]
    assert len(check(spark, rows)) == 99
    assert max(r["depth"] for r in quotes.threads(spark.createDataFrame(rows, KIND)).collect()) == 99


def test_random_threads(spark):
    r = random.Random(8)
    said = [" ".join(r.choice(["tea", "Égal", "maps", "noon", "x1", "Rain"]) for _ in range(r.randint(1, 5))) for _ in range(25)]
    rows = [(None, 0, "user", "> " + said[0], "x"), (1, None, "user", said[0], "x"), (2, 0, None, None, "x"), (2, 1, "user", "", "x")]
    for c in range(40):
        for t in range(r.randint(1, 6)):
            ls = []
            for _ in range(r.randint(1, 6)):
                mark = r.choice(["", "", "> ", ">> ", " >\t>", ">>> "])
                ls.append(r.choice([mark + r.choice(said), mark + r.choice(said), mark, ""]))
            rows.append((c, t, "user", r.choice(["\n", "\n\n"]).join(ls), "x"))
    rows += rows[10:14]
    assert len(check(spark, rows)) > 30
    assert rows_of(quotes.digest(quotes.threads(spark.createDataFrame([], KIND)))) == []


def test_a_very_long_message(spark):
    long = " ".join(f"w{k}" for k in range(300_000))
    assert check(spark, [(1, 0, "user", long, "x"), (1, 1, "user", "> " + long + "\nyes to all of it", "x")]) == {(1, 1): (1, 0)}
