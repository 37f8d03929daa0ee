"""Secret scan: fixed rules, and a character convolutional network over further candidates.

Candidates are maximal runs of ``SHORTEST`` = 12 or more of ``[A-Za-z0-9+/_=-]`` with a digit and a
letter, or with a small letter and a capital beyond its first; the calibrated threshold chooses among them.  The network reads windows of 64 characters (16 of context, 40 of the
candidate, 8 after; a longer candidate gets more, the last flush with its end, the best counts) as one-hot
character classes: a convolution of width 5, maximum and mean pooling, a dense layer.

It learns from labelled findings: every distinct window of the corpus's candidates, labelled positive where a
rule span holds it and negative where it is word-like (under three digits; the rest stays unlabelled), and
more made from a seed (keys of common forms; identifiers, numbers, paths).  A third, by hash, is held out.  The
others are dealt, anew each round, to groups of about ``GROUP``; each group passes over its own in steps, and the
means of all groups begin the next of ``ROUNDS`` rounds.  One group is all there is in a small corpus.  Made windows
weigh as much as the corpus's where those are more, since rule hits show only some forms.

Scores are rounded to 1 / ``STEPS``, so counts of them sum up all held-out windows, however many: from these counts
come Platt scaling and the threshold, the highest that keeps the recall there at ``RECALL``.  ``CharNet.report``
holds the recall and the false alarms there, of all findings and of the corpus's own.  Rule spans always stay;
the network adds spans of kind ``cnn`` where no rule span overlaps.

Defined results: a null text is an empty one; equal texts get equal spans.
"""

from __future__ import annotations

import copy
import hashlib
import pickle
import re
from bisect import bisect_left

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import LOWER, Chunk, chunks, cut, ids_and_text, tune

RECALL, SEED, SHORTEST = 0.95, 11, 12
#: Windows of a group, groups at most (beyond, they grow, and are still read as a stream), passes, and steps of a score.
GROUP, GROUPS, ROUNDS, STEPS = 4000, 128, 12, 256
#: The three rules, fixed values: kind, pattern, least length of the tested group.
RULES = [
    ("assign", re.compile(r"(password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", re.IGNORECASE | re.ASCII), 2, 8),
    ("access", re.compile(r"AKIA[A-Z0-9]+"), 0, 16),
    ("hex", re.compile(r"[0-9a-f]+"), 0, 32),
]
KINDS = [k for k, *_ in RULES] + ["cnn"]
HINT = re.compile(rb"password|passwd|secret|token|api_?key|akia")
IS_HEX, IS_KEY, IS_DIGIT, IS_CAPITAL = (np.zeros(256, bool) for _ in range(4))
IS_CAPITAL[0x41:0x5B] = True
IS_HEX[list(b"0123456789abcdef")] = True
IS_KEY[list(b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-")] = True
IS_DIGIT[list(b"0123456789")] = True
CANDIDATE = re.compile(r"[A-Za-z0-9+/_=-]{%d,}" % SHORTEST)
MIXED = re.compile(r"(?=.*[A-Za-z])(?=.*[0-9])|(?=.*[a-z])(?=.+[A-Z])", re.DOTALL)
BEFORE, BODY, AFTER = 16, 40, 8
WIDTH = BEFORE + BODY + AFTER
#: Character classes of the network: each of a-z, A-Z and 0-9 by itself, common signs, blanks, other.
CLASS = {ch: k for k, ch in enumerate("abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/_=-.:\"'@", 1)} | {" ": 0, "\n": 0, "\t": 0}
N_CLASS = max(CLASS.values()) + 2


def rule_spans(text: str) -> list[tuple[int, int, str]]:
    out = []
    for kind, pattern, group, least in RULES:
        out += [(m.start(), m.end(), kind) for m in pattern.finditer(text) if m.end(group) - m.start(group) >= least]
    return sorted(out, key=lambda x: (x[0], KINDS.index(x[2])))


def candidates(text: str) -> list[tuple[int, int]]:
    return [m.span() for m in CANDIDATE.finditer(text) if MIXED.match(m.group())]


def outside(spans: list[tuple[int, int]], taken: list[tuple[int, int, str]]) -> list[bool]:
    """Whether each span, in order, overlaps none of the taken ones: one sweep."""
    ends, top = [], 0
    taken = sorted(taken)
    starts = [a for a, _, _ in taken]
    for _, b, _ in taken:
        top = max(top, b)
        ends.append(top)
    out = []
    for a, b in spans:
        k = bisect_left(starts, b)  # those that start before the span's end
        out.append(k == 0 or ends[k - 1] <= a)
    return out


def windows(text: str, a: int, b: int) -> list[np.ndarray]:
    out = []
    for at in [*range(a, b - BODY, BODY), max(a, b - BODY)]:
        body = text[at : min(b, at + BODY)]
        s = text[max(0, at - BEFORE) : at].rjust(BEFORE) + body.ljust(BODY) + text[b : b + AFTER].ljust(AFTER)
        out.append(np.array([CLASS.get(ch, N_CLASS - 1) for ch in s], np.int64))
    return out


class CharNet:
    """One-hot input, convolution, two poolings, dense layer; plain numpy, trained by Adam."""

    K, C = 5, 24

    def __init__(self, seed: int = SEED):
        r = np.random.default_rng(seed)
        self.w = {
            "conv": r.normal(0, 0.15, (self.K, N_CLASS, self.C)), "b": np.zeros(self.C),
            "out": r.normal(0, 0.2, 2 * self.C), "o": np.zeros(1),
        }
        self.mom, self.steps = {k: (np.zeros_like(v), np.zeros_like(v)) for k, v in self.w.items()}, 0
        self.scale, self.shift, self.threshold = 1.0, 0.0, 0.5

    def forward(self, x: np.ndarray):
        t = x.shape[1] - self.K + 1
        z = sum(self.w["conv"][k][x[:, k : k + t]] for k in range(self.K)) + self.w["b"]
        a = np.maximum(z, 0)
        top = a.argmax(1)
        feats = np.concatenate([np.take_along_axis(a, top[:, None, :], 1)[:, 0], a.mean(1)], 1)
        return feats @ self.w["out"] + self.w["o"][0], (z, top, feats, t)

    def train(self, x: np.ndarray, y: np.ndarray, epochs: int = ROUNDS, rate: float = 0.01, seed: int = SEED):
        r = np.random.default_rng(seed)
        for _ in range(epochs):
            order = r.permutation(len(x))
            for lo in range(0, len(x), 128):
                self.step(x[order[lo : lo + 128]], y[order[lo : lo + 128]], rate)
        return self

    def step(self, xb: np.ndarray, yb: np.ndarray, rate: float = 0.01) -> None:
        s, (z, top, feats, t) = self.forward(xb)
        d = (1 / (1 + np.exp(-s)) - yb) / len(yb)
        g = {"out": feats.T @ d, "o": np.array([d.sum()])}
        dz = np.repeat((d[:, None] * self.w["out"][self.C :] / t)[:, None, :], t, 1)
        np.put_along_axis(dz, top[:, None, :], np.take_along_axis(dz, top[:, None, :], 1) + (d[:, None] * self.w["out"][: self.C])[:, None, :], 1)
        dz *= z > 0
        g["b"] = dz.sum((0, 1))
        g["conv"] = np.zeros_like(self.w["conv"])
        for k in range(self.K):
            np.add.at(g["conv"][k], xb[:, k : k + t], dz)
        self.steps += 1
        for k, v in g.items():
            m, q = self.mom[k]
            m += 0.1 * (v - m)
            q += 0.001 * (v * v - q)
            self.w[k] -= rate * (m / (1 - 0.9**self.steps)) / (np.sqrt(q / (1 - 0.999**self.steps)) + 1e-8)

    def mean_of(self, nets: list[tuple[int, CharNet]]) -> None:
        """Takes the mean of nets, each weighted by the windows that it saw."""
        share = np.array([n for n, _ in nets]) / sum(n for n, _ in nets)
        mean = lambda of: sum(a * of(net) for a, (_, net) in zip(share, nets, strict=True))
        self.mom = {k: tuple(mean(lambda net, k=k, i=i: net.mom[k][i]) for i in (0, 1)) for k in self.w}
        self.w = {k: mean(lambda net, k=k: net.w[k]) for k in self.w}
        self.steps = max(net.steps for _, net in nets)

    def score(self, x: np.ndarray) -> np.ndarray:
        """Whole numbers, STEPS to one unit of the network's output."""
        return np.rint(np.clip(self.forward(x)[0], -60, 60) * STEPS).astype(np.int64)

    def calibrate(self, x: np.ndarray, y: np.ndarray, recall: float = RECALL):
        return self.calibrate_counts(self.score(x), y, np.ones(len(y)), recall)

    def calibrate_counts(self, score: np.ndarray, y: np.ndarray, n: np.ndarray, recall: float = RECALL):
        """Platt scaling by Newton steps, then the highest threshold with the recall, from counts of scores and labels."""
        s, total, good = score / STEPS, n.sum(), (n * y).sum()
        t = np.where(y > 0, (good + 1) / (good + 2), 1 / (total - good + 2))
        a, b = 1.0, 0.0
        for _ in range(30):
            p = 1 / (1 + np.exp(-np.clip(a * s + b, -30, 30)))
            u = n * p * (1 - p)
            g = np.array([(n * (p - t) * s).sum() + 1e-3 * (a - 1), (n * (p - t)).sum()])
            h = np.array([[(u * s * s).sum() + 1e-3, (u * s).sum()], [(u * s).sum(), u.sum() + 1e-6]])
            d = np.linalg.solve(h, g)
            a, b = a - np.clip(d[0], -1, 1), b - np.clip(d[1], -1, 1)
        self.scale, self.shift, self.threshold, self.recall = float(a), float(b), 0.5, 1.0
        if good:
            p, k = self.chance(score[y > 0]), n[y > 0]
            order = np.argsort(-p, kind="stable")
            reach = np.cumsum(k[order]) >= recall * good - 1e-9 * good
            self.threshold = float(p[order][np.argmax(reach)]) - 1e-12
            self.recall = float(k[p >= self.threshold].sum() / good)
        return self

    def chance(self, score: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.scale * score / STEPS + self.shift, -30, 30)))

    def probability(self, x: np.ndarray) -> np.ndarray:
        return self.chance(self.score(x))


def made_findings(n: int, seed: int = SEED) -> list[tuple[str, int, int, int]]:
    """(text, start, end, label) from a seed: keys of common forms, and harmless look-alikes."""
    r = np.random.default_rng(seed)
    low, up, dig = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"
    some = lambda alphabet, k: "".join(alphabet[i] for i in r.integers(0, len(alphabet), k))
    word = lambda: some(low, int(r.integers(2, 9)))
    out = []
    for i in range(n):
        if i % 2:
            form = int(r.integers(0, 5))
            form = 5 if i % 14 == 13 else form
            body = [some("0123456789abcdef", int(r.integers(32, 65))), some(low + up + dig + "+/", int(r.integers(20, 64))), "ghp_" + some(low + up + dig, 36), "AKIA" + some(up + dig, 16), "sk-" + some(low + up + dig, 40), some(low + up + dig, int(r.integers(SHORTEST, 20)))][form]
            lead = ["key = ", "token: ", "secret=\"", word() + " ", ""][int(r.integers(0, 5))]
        else:
            form = int(r.integers(0, 5))
            body = ["-".join(word() for _ in range(4)) + "-" + some(dig, 2), some(dig, 12) + "/" + word() + "/" + word(), "_".join(word() for _ in range(4)) + some(dig, 1), word() * 3 + some(dig, 4) + word(), f"20{some(dig, 2)}-0{some(dig[1:], 1)}-1{some(dig, 1)}/" + "-".join(word() for _ in range(3))][form]
            body = body if len(body) >= 20 else body + "/" + some(low, 20 - len(body))
            lead = [word() + " ", word() + ". ", "", "at ", word() + "\n"][int(r.integers(0, 5))]
        pre = " ".join(word() for _ in range(3)) + " " + lead
        out.append((pre + body + " " + word(), len(pre), len(pre) + len(body), i % 2))
    return out


def findings(docs: DataFrame) -> DataFrame:
    """(w, y, held): every distinct labelled window of the corpus's candidates, and whether it is held out."""
    tune(docs.sparkSession)

    def run(batches):
        for c in chunks(batches):
            rows = []
            for i, _, spans in _interesting(c):
                text = c.text(i)
                for (a, b), free in zip(spans, outside(spans, rule_spans(text)), strict=True):
                    if not free or sum("0" <= ch <= "9" for ch in text[a:b]) < 3:
                        rows += [(w.astype(np.uint8).tobytes(), int(not free)) for w in windows(text, a, b)]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in rows], pa.binary()), pa.array([y for _, y in rows])], names=["w", "y"])

    got = ids_and_text(docs).mapInArrow(run, "w binary, y bigint").groupBy("w").agg(F.max("y").alias("y"))
    return cut(got.withColumn("held", F.pmod(F.xxhash64("w"), F.lit(3)) == 0))


def _arrays(rows) -> tuple[np.ndarray, np.ndarray]:
    """Windows and labels of a batch's rows."""
    x = np.frombuffer(b"".join(rows.column("w").to_pylist()), np.uint8).reshape(-1, WIDTH)
    return x.astype(np.int64), rows.column("y").to_numpy(zero_copy_only=False).astype(float)


def _learn(net: CharNet, found: DataFrame, n: int, made: np.ndarray, label: np.ndarray) -> None:
    """Trains on all n windows of the corpus, and on made ones of at least their weight."""
    groups = min(GROUPS, -(-n // GROUP))
    if groups <= 1:
        x, y = _arrays(found.orderBy(F.xxhash64("w"), "w").toArrow())
        again = np.arange(max(len(made), n)) % len(made)
        net.train(np.concatenate([made[again], x]), np.concatenate([label[again], y]))
        return
    spark = found.sparkSession
    for k in range(ROUNDS):
        shared = spark.sparkContext.broadcast((net, made, label))

        def one_pass(batches, k=k, shared=shared):
            net, made, label = shared.value
            net, seen, draw = copy.deepcopy(net), 0, None
            for rows in batches:
                if not rows.num_rows:
                    continue
                if draw is None:
                    r = np.random.default_rng([SEED, k, rows.column("g")[0].as_py()])
                    draw = np.zeros(0, np.int64)
                x, y = _arrays(rows)
                for lo in range(0, len(x), 64):
                    xb, yb = x[lo : lo + 64], y[lo : lo + 64]
                    while len(draw) < len(xb):
                        draw = np.concatenate([draw, r.permutation(len(made))])
                    mine, draw = draw[: len(xb)], draw[len(xb) :]
                    net.step(np.concatenate([made[mine], xb]), np.concatenate([label[mine], yb]))
                    seen += len(xb)
            if seen:
                yield pa.RecordBatch.from_arrays([pa.array([seen]), pa.array([pickle.dumps(net)], pa.binary())], names=["n", "net"])

        order = F.xxhash64("w", F.lit(k))  # another order and other groups each round, whatever the files
        dealt = found.withColumn("g", F.pmod(F.xxhash64("w", F.lit(~k)), F.lit(groups)).cast("int")).repartitionById(groups, F.col("g"))
        got = dealt.sortWithinPartitions(order, "w").mapInArrow(one_pass, "n bigint, net binary").collect()
        net.mean_of([(r["n"], pickle.loads(r["net"])) for r in sorted(got, key=lambda r: bytes(r["net"]))])
        shared.destroy()


def _score_counts(found: DataFrame, net: CharNet) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Scores, labels, and how many windows have both."""
    shared = found.sparkSession.sparkContext.broadcast(net)

    def run(batches):
        for rows in batches:
            if rows.num_rows:
                x, _ = _arrays(rows)
                yield pa.RecordBatch.from_arrays([pa.array(shared.value.score(x)), rows.column("y")], names=["s", "y"])

    got = found.select("w", "y").mapInArrow(run, "s bigint, y bigint").groupBy("s", "y").agg(F.count("*").alias("n")).orderBy("s", "y").collect()
    return np.array([r["s"] for r in got], np.int64), np.array([r["y"] for r in got], float), np.array([r["n"] for r in got], float)


def fit(docs: DataFrame) -> CharNet:
    made = [(w, lab) for s, a, b, lab in made_findings(2400) for w in windows(s, a, b)]
    x, y = np.array([w for w, _ in made]), np.array([lab for _, lab in made], float)
    out = np.arange(len(x)) % 3 == 0
    found = findings(docs)
    size = {r["held"]: r["n"] for r in found.groupBy("held").agg(F.count("*").alias("n")).collect()}
    net = CharNet()
    _learn(net, found.where("not held").select("w", "y"), size.get(False, 0), x[~out], y[~out])
    score, label, n = _score_counts(found.where("held"), net)
    mine = net.score(x[out])
    weight = np.concatenate([np.ones(len(mine)), n * min(1.0, len(mine) / max(1.0, n.sum()))])
    s, t = np.concatenate([mine, score]), np.concatenate([y[out], label])
    net.calibrate_counts(s, t, weight)
    hit = net.chance(s) >= net.threshold
    own = np.arange(len(s)) >= len(mine)
    share = lambda of: float((weight * hit)[of].sum() / weight[of].sum()) if weight[of].sum() else None
    net.report = {"recall": share(t > 0), "false_alarms": share(t == 0), "corpus_recall": share(own & (t > 0)), "corpus_false_alarms": share(own & (t == 0)), "corpus_windows": int(n.sum()), "corpus_learnt": size.get(False, 0)}
    return net


def _interesting(c: Chunk):
    """(row, has a rule hint, candidate spans in code points) of rows that can hold anything."""
    start, end, row = c.runs(IS_HEX[c.data])
    hint = set(row[end - start >= 32].tolist())
    low = LOWER[c.data].tobytes()
    hint.update(c.owner(np.array([m.start() for m in HINT.finditer(low)], np.int64)).tolist())
    start, end, row = c.runs(IS_KEY[c.data])
    long = end - start >= SHORTEST
    # a digit, or a capital beyond the first character
    marks = np.concatenate([[0], np.cumsum(IS_DIGIT[c.data])]), np.concatenate([[0], np.cumsum(IS_CAPITAL[c.data])])
    may = set(row[long][(marks[0][end[long]] > marks[0][start[long]]) | (marks[1][end[long]] > marks[1][start[long] + 1])].tolist())
    for i in sorted(hint | may):
        yield i, i in hint, candidates(c.text(i)) if i in may else []


def scan(docs: DataFrame, net: CharNet) -> DataFrame:
    """doc_id and all spans (start, end, kind) in code points, for every row."""
    tune(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(net)
    kind = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("kind", pa.string())]))

    def run(batches):
        for c in chunks(batches):
            net, found, asked = shared.value, [[] for _ in range(c.n)], []
            for i, hint, spans in _interesting(c):
                text = c.text(i)
                base = rule_spans(text) if hint else []
                found[i] = base
                asked += [(i, a, b, w) for (a, b), free in zip(spans, outside(spans, base), strict=True) if free for w in windows(text, a, b)]
            seen = set()
            for lo in range(0, len(asked), 2048):
                part = asked[lo : lo + 2048]
                p = net.probability(np.array([w for *_, w in part]))
                for (i, a, b, _), ok in zip(part, (p >= net.threshold).tolist(), strict=True):
                    if ok and (i, a) not in seen:
                        seen.add((i, a))
                        found[i].append((a, b, "cnn"))
            yield pa.RecordBatch.from_arrays(
                [c.rows.column("doc_id"), pa.array([[{"start": a, "end": b, "kind": k} for a, b, k in sorted(f, key=lambda x: (x[0], KINDS.index(x[2])))] for f in found], kind)], names=["doc_id", "found"]
            )

    return ids_and_text(docs).mapInArrow(run, "doc_id bigint, found array<struct<start: bigint, end: bigint, kind: string>>")


def digest(found: DataFrame) -> DataFrame:
    """The contract's columns; spans are in order already."""
    text = lambda a: F.concat_ws(",", F.transform(a, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))))
    base = F.filter("found", lambda x: x["kind"] != "cnn")
    count = lambda k: F.size(F.filter("found", lambda x: x["kind"] == k)).cast("bigint").alias(f"n_{k}")
    return found.select("doc_id", count("assign"), count("access"), count("hex"), F.sha2(text(base).cast("binary"), 256).alias("base_sha256"), text(F.col("found")).alias("spans"), count("cnn"))


def empty_digest() -> str:
    return hashlib.sha256(b"").hexdigest()
