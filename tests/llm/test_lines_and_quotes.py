import hashlib
import random

import numpy as np
import pytest
from helpers import WORD, empty_docs, lower, odd_docs, rows_of
from lazyagg.llm import near_lines, quotes


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        old, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            old, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, old + (x != y))
    return row[-1]


def plain(docs, least, edits=1):
    lines = []
    for r in docs.collect():
        for k, x in enumerate((r["text"] or "").split("\n")):
            y = lower(x).strip(" \t\n\r\x0b\x0c")
            if y:
                lines.append(((1 << 63) - 1 if r["doc_id"] is None else r["doc_id"], k, y))
    gone = set()
    for d, k, y in lines:
        near = lambda z: y == z or min(len(y), len(z)) >= least and abs(len(z) - len(y)) <= edits and distance(y, z) <= edits  # noqa: B023, E731
        if any((a, b) < (d, k) and near(z) for a, b, z in lines):
            gone.add((d, k))
    out = []
    for r in docs.collect():
        t, d = r["text"], (1 << 63) - 1 if r["doc_id"] is None else r["doc_id"]
        ls = [] if t is None else t.split("\n")
        rest = [x for k, x in enumerate(ls) if (d, k) not in gone]
        out.append((r["doc_id"], len(ls), len(ls) - len(rest), hashlib.sha256("\n".join(rest).encode()).hexdigest()))
    return sorted(out, key=repr)


def plain_lines_left(rows, least):
    """{doc_id: text} after removal, without documents that lose lines and keep no word; lines of one length class meet by hash of their deletions."""
    seen, out = {}, {}
    for r in sorted(rows, key=lambda r: r["doc_id"]):
        ls, rest = r["text"].split("\n"), []
        for x in ls:
            y = lower(x).strip(" \t\n\r\x0b\x0c")
            keys = {y, *(y[:k] + "\0" + y[k + 1 :] for k in range(len(y)))} | {y[:k] + y[k + 1 :] for k in range(len(y))} if len(y) >= least else set()
            # equal or inserted: one text is the other's deletion; substituted: equal with a gap at one place
            subs = {z for z in keys if "\0" in z}
            cuts = {z for z in keys if "\0" not in z and z != y}
            near = y in seen.get("every", set()) or subs & seen.get("gap", set()) or cuts & seen.get("text", set()) or len(y) >= least and y in seen.get("cut", set())
            if not near or not y:
                rest.append(x)
            seen.setdefault("every", set()).add(y)
            if len(y) >= least:
                seen.setdefault("text", set()).add(y)
                seen.setdefault("gap", set()).update(subs)
                seen.setdefault("cut", set()).update(cuts)
        t = "\n".join(rest)
        if len(rest) == len(ls) or WORD.search(t):
            out[r["doc_id"]] = t
    return out


def edited(r, n=60):
    base = ["".join(r.choice("abcdé fghi") for _ in range(r.randint(20, 60))) for _ in range(8)]
    rows = []
    for k in range(n):
        ls = []
        for _ in range(3):
            x = list(r.choice(base))
            for _ in range(r.choice([0, 1, 1, 2])):
                at = r.randrange(len(x))
                x[at : at + r.randint(0, 1)] = r.choice(["", "z", "é", "a"])
            ls.append(r.choice(["", " ", "\t"]) + "".join(x))
        rows.append((3000 + k, "\n".join(ls), "en", "s0"))
    return rows


@pytest.mark.parametrize("edits", [1, 2])
def test_lines_against_plain(spark, monkeypatch, edits):
    docs = odd_docs(spark, n=40, extra=edited(random.Random(2))).where("doc_id is null or doc_id <> 7")
    want = plain(docs, 24, edits)
    assert rows_of(near_lines.report(docs, edits=edits)) == want
    monkeypatch.setattr(near_lines, "KNOWN", -1)
    assert rows_of(near_lines.report(docs, edits=edits)) == want
    kept = near_lines.drop_lines(docs, edits=edits)
    assert kept.columns == docs.columns
    have = {r["doc_id"] for r in kept.collect()}
    assert {1, 2, 3, 4, 5, 6} <= have and len(have) < docs.select("doc_id").distinct().count()
    assert rows_of(near_lines.report(empty_docs(spark))) == []


def test_names_that_clash_and_a_text_of_over_a_chunk(spark):
    long = "\n".join(f"line {k} of a very long text, which says nothing new" for k in range(30_000))
    rows = [(1, long, 1, 2, 3, 4), (2, "line 77 of a very long text, which says nothing new\nand one of its own, which no other has", 1, 2, 3, 4)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, _row int, _gone int, __gone int, _id int")
    got = near_lines.drop_lines(docs)
    assert got.columns == docs.columns
    text = {r["doc_id"]: r["text"] for r in got.collect()}
    assert text[2] == "and one of its own, which no other has" and text[1].startswith("line 0 of") and len(text[1]) < len(long)


def test_a_beginning_that_many_lines_share(spark):
    """Lines of one length with equal first halves: only those one edit apart go."""
    r = random.Random(6)
    tail = lambda: "".join(r.choice("abcdefgh") for _ in range(16))
    own = [tail() for _ in range(3000)]
    rows = [(k, f"the same beginning {x}") for k, x in enumerate(own)] + [(9000 + k, f"the same beginning {own[k][:7]}z{own[k][8:]}") for k in range(20)]
    got = {r["doc_id"]: r["n_removed"] for r in near_lines.report(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert {d for d, n in got.items() if n} == {9000 + k for k in range(20)}


def test_rows_of_one_id_or_of_none_are_documents_of_their_own(spark):
    own = lambda k: f"line number {k} that stands nowhere else, {'xyz'[k % 3] * (k + 5)}"
    again = "this very line is repeated at one place of many"
    texts = [f"{own(k)}\n{again}\n{own(k + 20)}" for k in range(4)]
    texts += [f"{own(k)}\n{own(k + 20)}\n{again}" for k in range(4, 6)] + [f"{own(9)}\n{own(10)}\n{own(11)}"]
    for key in (None, 5):
        docs = spark.createDataFrame([(key, t, k) for k, t in enumerate(texts)] + [(key, texts[0], 7)], "doc_id bigint, text string, k int")
        kept = {r["k"]: r["text"].split("\n") for r in near_lines.drop_lines(docs).collect()}
        whole = {k for k, t in enumerate([*texts, texts[0]]) if again in t and again in kept[k]}
        assert len({[*texts, texts[0]][k] for k in whole}) == 1  # one stays, with its equal row if it has one
        for k, t in enumerate([*texts, texts[0]]):
            assert [x for x in kept[k] if x != again] == [x for x in t.split("\n") if x != again]
        assert {r["n_removed"] for r in near_lines.report(docs.where("k = 6 or k = 4")).collect()} == {0}


@pytest.mark.parametrize("edits", [1, 2])
def test_variants_link_exactly_the_bound(edits):
    r = random.Random(5)
    for _ in range(400):
        a = "".join(r.choice("ab") for _ in range(r.randint(3, 9)))
        b = "".join(r.choice("ab") for _ in range(r.randint(3, 9)))
        if a == b:
            continue
        recs = []
        for k, x in enumerate((a, b)):
            key, g, h = near_lines.variants(x, edits)
            rec = np.zeros(len(key), near_lines.VAR)
            rec["key"], rec["g"], rec["h"], rec["line"], rec["doc"], rec["row"] = key, g, h, k, k, k
            recs.append(rec)
        link = near_lines.group_links(np.concatenate(recs), edits)
        assert (len(link[0]) > 0) == (distance(a, b) <= edits), (a, b)


def test_quote_threads(spark):
    first = "Shall we meet on Friday at noon?\n\nBring the maps please now."
    rows = [
        (1, 0, "user", first, "x"),
        (1, 1, "assistant", "> Shall we meet on  friday at noon?\nYes, I will be there then.", "x"),
        (1, 2, "user", ">> Shall we meet on Friday at noon?\n> Yes, I will be there then.\nGood, see you there.", "x"),
        (2, 0, "user", "no quote", "x"), (2, 1, "user", "> Bring the maps please now.\nWhich ones do you mean?", "x"),
        (3, 0, None, None, "x"), (None, 0, "user", "> Which ones do you mean?", "x"), (4, 0, "user", "", "x"), (4, 0, "user", "", "x"),
    ]
    m = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string, units string")
    got = {(r["conv_id"], r["turn"]): r for r in quotes.conversations(m).collect()}
    t = lambda c, k: (got[c, k]["up_conv"], got[c, k]["up_turn"], got[c, k]["root_conv"], got[c, k]["root_turn"], got[c, k]["depth"])
    assert t(1, 0) == (None, None, 1, 0, 0) and t(1, 1) == (1, 0, 1, 0, 1) and t(1, 2) == (1, 1, 1, 0, 2)
    assert t(2, 1) == (1, 0, 1, 0, 1) and t(3, 0) == (None, None, 3, 0, 0)
    assert got[1, 2]["text"] == "Good, see you there." and got[1, 2]["n_quoted"] == 2 and got[3, 0]["text"] is None
    assert quotes.threads(m).count() == len(rows)
    assert quotes.passages("a\n> b\n>> c\n> > d\ne") == [(0, "a"), (1, "b"), (2, "c\nd"), (0, "e")]
    assert WORD and rows_of(quotes.threads(m.limit(0))) == []
