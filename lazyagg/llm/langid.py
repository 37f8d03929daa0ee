"""Language identification by a blended-spectrum string kernel.

The kernel of two texts is the mean over byte n-grams of 1 to 4 of the share of
n-grams present in both, each order normalised by the geometric mean of the set
sizes.  Nystroem landmarks approximate it, and one-versus-rest kernel ridge
regression learns a function for each language.  Scoring is two batched products:
presence rows by landmark rows, then kernel rows by the dual weights.

Learning takes at most ``PER_LANG`` texts of at most ``TEXT_BYTES`` of each of the ``MAX_LANGS`` most frequent
languages, those with the least hash of the id (documented bounds for a fitted classifier, which hold what
reaches the driver under about 2 * PER_LANG * TEXT_BYTES a language); prediction covers every whole text.

Defined results: a null text, or one without a letter, is ``und`` with score 0, and
so is everything when nothing can be learned; repeated rows are scored alike.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import IS_ALNUM, LOWER, Chunk, chunks, ids_and_text, tune

PER_LANG, TEXT_BYTES, MAX_LANGS = 300, 64 << 10, 200
LANDMARKS = 32
RIDGE = 1e-2
#: Bits of the feature index for n-grams of 1 to 4 bytes.
BITS = (8, 12, 13, 13)
UND = "und"


def presence(c: Chunk) -> np.ndarray:
    """Rows of the kernel's feature map: presence of hashed n-grams, each order scaled to unit length and equal weight."""
    data = LOWER[c.data].astype(np.uint32)
    row = np.repeat(np.arange(c.n), np.diff(c.off))
    out, base = np.zeros((c.n, sum(1 << b for b in BITS)), np.float32), 0
    flat = out.reshape(-1)
    width = out.shape[1]
    for n, bits in enumerate(BITS, 1):
        m = len(data) - n + 1
        if m > 0:
            code = data[:m].copy()
            for k in range(1, n):
                code |= data[k : k + m] << np.uint32(8 * k)
            index = code if n == 1 else (code * np.uint32(0x9E3779B1)) >> np.uint32(32 - bits)
            same = row[:m] == row[n - 1 :]
            flat[row[:m][same] * width + base + index[same].astype(np.int64)] = 1
        part = out[:, base : base + (1 << bits)]
        part *= (0.5 / np.sqrt(np.maximum(part.sum(1), 1)))[:, None]
        base += 1 << bits
    return out


class Ridge:
    """Nystroem features over landmarks, and dual weights for one-versus-rest ridge regression."""

    def __init__(self, texts: list[str], langs: list[str], landmarks: int = LANDMARKS, ridge: float = RIDGE):
        self.langs = sorted(set(langs))
        y = np.array([self.langs.index(x) for x in langs])
        pick = np.concatenate([np.flatnonzero(y == k)[:landmarks] for k in range(len(self.langs))])
        features = lambda rows: presence(Chunk(pa.record_batch({"text": pa.array(rows, pa.string())})))
        self.land = np.ascontiguousarray(features([texts[k] for k in pick]).T)
        k_nm = np.concatenate([features(texts[lo : lo + 64]) @ self.land for lo in range(0, len(texts), 64)])
        k_mm = k_nm[pick]
        val, vec = np.linalg.eigh(k_mm.astype(np.float64))
        keep = val > 1e-8 * val[-1]
        root = vec[:, keep] / np.sqrt(val[keep])
        z = k_nm @ root
        target = np.where(y[:, None] == np.arange(len(self.langs)), 1.0, -1.0)
        share = 1 / np.bincount(y)[y]
        w = np.linalg.solve((z * share[:, None]).T @ z + ridge * np.eye(z.shape[1]), (z * share[:, None]).T @ target)
        self.dual = (root @ w).astype(np.float32)

    def scores(self, c: Chunk) -> np.ndarray:
        return (presence(c) @ self.land) @ self.dual


def sample(docs: DataFrame, learn: Column, per_lang: int) -> list[tuple[str, str]]:
    """At most per_lang (text, lang) of each language, by the least hash of id and text.
    The hash limit comes from counts over all rows, so about twice as many rows reach the driver."""
    rows = docs.where(learn & F.col("lang").isNotNull() & (F.octet_length("text") <= TEXT_BYTES))
    count = rows.groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(MAX_LANGS).collect()
    if not count:
        return []
    unit = F.pmod(F.xxhash64("doc_id", F.octet_length("text")), F.lit(1 << 40))
    top = F.create_map(*[F.lit(x) for r in count for x in (r[0], min(1 << 40, int((1 << 40) * min(1.0, 2 * per_lang / r[1]))))])
    got = rows.where(unit < top[F.col("lang")]).select("lang", unit.alias("u"), "text").collect()
    out = []
    for lang in sorted({r[0] for r in got}):
        out += [(r[2], r[0]) for r in sorted(x for x in got if x[0] == lang)[:per_lang]]
    return out


def _letters(c: Chunk) -> np.ndarray:
    """Whether each row holds a letter; rows of ASCII digits and signs are settled without Python."""
    letter = IS_ALNUM.copy()
    letter[0x30:0x3A] = letter[0x80:] = False
    start, _, row = c.runs(letter[c.data])
    has = np.bincount(row, minlength=c.n) > 0
    for i in np.flatnonzero(~has & (np.diff(c.off) > 0)):
        has[i] = any(ch.isalpha() for ch in c.text(i))
    return has


def fit(docs: DataFrame, learn: Column | None = None, per_lang: int = PER_LANG) -> Ridge | None:
    got = sample(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text", F.col("lang").cast("string").alias("lang")), F.lit(True) if learn is None else learn, per_lang)
    return Ridge([t for t, _ in got], [x for _, x in got]) if got else None


def _judge(c: Chunk, model: Ridge | None) -> tuple[list[str], np.ndarray]:
    if model is None:
        return [UND] * c.n, np.zeros(c.n)
    has = _letters(c)
    s = model.scores(c)
    best = s.argmax(1)
    score = np.where(has, np.clip((s.max(1) + 1) / 2, 0, 1), 0.0).astype(float)
    return [model.langs[k] if ok else UND for k, ok in zip(best.tolist(), has.tolist(), strict=True)], score


def predict(docs: DataFrame, model: Ridge | None) -> DataFrame:
    """doc_id, lang_pred, score for every row."""
    tune(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)  # landmarks only: a fixed size

    def run(batches):
        for big in chunks(batches):
            for lo in range(0, big.n, 256):
                c = Chunk(big.rows.slice(lo, 256))
                lang, score = _judge(c, shared.value)
                yield pa.RecordBatch.from_arrays([c.rows.column("doc_id"), pa.array(lang, pa.string()), pa.array(score)], names=["doc_id", "lang_pred", "score"])

    return ids_and_text(docs).mapInArrow(run, "doc_id bigint, lang_pred string, score double")


def keep_identified(docs: DataFrame, model: Ridge | None, min_score: float = 0.35) -> DataFrame:
    """The documents with a language: ``und`` and scores under min_score go.  All columns stay."""
    tune(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for big in chunks(batches):
            for lo in range(0, big.n, 256):
                c = Chunk(big.rows.slice(lo, 256))
                lang, score = _judge(c, shared.value)
                yield c.rows.filter(pa.array([x != UND and s >= min_score for x, s in zip(lang, score, strict=True)], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def held_out(mod: int, at: int) -> Column:
    return F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(mod)) == at
