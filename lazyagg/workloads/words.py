"""Word and n-gram statistics through every engine and baseline."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.fragment import FragmentCodec
from ..operators.hashagg import table_for
from ..operators.lazy import eager_aggregate, hash_aggregate, lazy_aggregate, mr_container_aggregate, mr_ordered_aggregate
from ..operators.spec import Field, StateSpec, count_state
from ..operators.store import LazyAggregation
from ..operators.tree import LazyTree
from ..sources.tables import table
from .superkmers import count_kmers

SPLIT = r"[^\p{L}\p{N}]+"
def spec():
    return count_state("word")


def tokens(docs: DataFrame, *keep: str) -> DataFrame:
    """One row for each word: lower-cased runs of letters and digits."""
    return docs.select(*keep, F.explode(F.split(F.lower("text"), SPLIT)).alias("word")).where("word <> ''")


def _words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokens(table(spark, sf_dir, "documents"))


def scratch(spark: SparkSession) -> str:
    """A fresh folder that all executors see."""
    import tempfile
    import uuid

    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = "file://" + tempfile.gettempdir() + "/lazyagg-scratch"
    return f"{base.rstrip('/')}/{uuid.uuid4().hex}"


def _store(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four batches, a repeated batch id, a compaction, and the rest merged when read."""
    docs = table(spark, sf_dir, "documents")
    store = LazyAggregation(spark, scratch(spark), spec(), max_fragments=3)
    for k in range(4):
        part = tokens(docs.where(F.pmod("doc_id", F.lit(4)) == k))
        store.insert(part, k)
        if k == 2:
            store.insert(part, k)
            store.compact()
    return store.finalize()


TREE = {"engine": "tree", "buffer_bytes": 4 << 20, "fanout": 16}
ENGINES = {
    "wordcount_lazy": lambda w: lazy_aggregate(w, spec(), engine="tree"),
    "wordcount_tuned": lambda w: lazy_aggregate(w, spec(), engine="tree", cluster=(4 << 30, 8)),
    "wordcount_tree": lambda w: lazy_aggregate(w, spec(), **TREE),
    "wordcount_plain": lambda w: lazy_aggregate(w, spec(), compressed=False, **TREE),
    "wordcount_rowblock": lambda w: lazy_aggregate(w, spec(), codec=FragmentCodec.row_block("zstd"), **TREE),
    "wordcount_log": lambda w: lazy_aggregate(w, spec(), engine="log"),
    "wordcount_eager": lambda w: eager_aggregate(w, spec()),
    "wordcount_sparse_inline": lambda w: hash_aggregate(w, spec(), table="sparse", layout="inline"),
    "wordcount_sparse_ptr": lambda w: hash_aggregate(w, spec(), table="sparse", layout="pointer"),
    "wordcount_shared_inline": lambda w: hash_aggregate(w, spec(), table="shared", layout="inline"),
    "wordcount_shared_ptr": lambda w: hash_aggregate(w, spec(), table="shared", layout="pointer"),
    "wordcount_mr_ordered": lambda w: mr_ordered_aggregate(w, spec()),
    "wordcount_mr_container": lambda w: mr_container_aggregate(w, spec()),
    "wordcount_mr_tree": lambda w: lazy_aggregate(w.repartition(24), spec(), trees=5, workers=4, **TREE),
    "collision_exact": lambda w: lazy_aggregate(w, spec(), hash_bits=8, **TREE),
}
QUERIES = {k: (lambda spark, sf, f=f: f(_words(spark, sf))) for k, f in ENGINES.items()} | {"incremental_store": _store}

TOKENS = r"(SELECT word FROM (SELECT unnest(string_split_regex(lower(text), '[^\p{L}\p{N}]+')) AS word FROM documents) WHERE word <> '')"
COUNT = f"SELECT word, count(*) AS n FROM {TOKENS} GROUP BY word"
ORACLES = dict.fromkeys(QUERIES, COUNT)


def _counted(spark, sf_dir):
    return lazy_aggregate(_words(spark, sf_dir), spec())


def wordcount_top5(spark, sf_dir):
    return _counted(spark, sf_dir).orderBy(F.desc("n"), "word").limit(5)


def wordcount_by_length(spark, sf_dir):
    return _counted(spark, sf_dir).groupBy(F.length("word").cast("bigint").alias("len")).agg(F.count(F.lit(1)).alias("words"), F.sum("n").alias("tokens"))


def rank_frequency(spark, sf_dir):
    """The first hundred come from a top-k, so the window sorts a hundred rows."""
    from pyspark.sql import Window

    top = _counted(spark, sf_dir).orderBy(F.desc("n"), "word").limit(100)
    return top.withColumn("rnk", F.row_number().over(Window.orderBy(F.desc("n"), "word")).cast("bigint")).select("rnk", "word", "n")


def lookup_keys(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    store = LazyAggregation(spark, scratch(spark), spec())
    for k in range(2):
        store.insert(tokens(docs.where(F.pmod("doc_id", F.lit(2)) == k)), k)
    return store.lookup(spark.createDataFrame([("the",), ("de",), ("und",), ("no such word",)], "word string"))


def grams(docs: DataFrame, n: int, *keep: str) -> DataFrame:
    """n-grams of each text: neighbouring slices of its word list; no window, no shuffle."""
    words = F.filter(F.split(F.lower("text"), SPLIT), lambda w: w != "")
    last = F.size("w") - n + 1
    parts = F.when(last >= 1, F.transform(F.sequence(F.lit(1), F.greatest(last, F.lit(1))), lambda i: F.array_join(F.slice("w", i, F.lit(n)), " ")))
    return docs.select(*keep, words.alias("w")).select(*keep, F.explode(parts).alias("gram"))


def _ngram(n):
    return lambda spark, sf: lazy_aggregate(grams(table(spark, sf, "documents"), n), count_state("gram"), **TREE)


def ngram_by_lang(spark, sf_dir):
    return lazy_aggregate(grams(table(spark, sf_dir, "documents"), 2, "lang"), count_state("lang", "gram"))


def ngram_conversations(spark, sf_dir):
    return lazy_aggregate(grams(table(spark, sf_dir, "conversations"), 2), count_state("gram"))


LETTER = np.zeros(256, bool)
LETTER[97:123] = True
#: Letters as four: a, c, g, t in turn.
FOUR = np.frombuffer(b"acgt" * 7, np.uint8)[:26]


def kmers(docs: DataFrame, k: int, dna: bool, buffer: int = 1 << 20) -> DataFrame:
    """(kmer, n): k letters in a row of each text's ``a`` to ``z``, each buffer-full sorted and folded; dna: projected on four letters first.

    Letters are cut from Arrow's byte buffers; a k-mer is a row of bytes packed in 64-bit numbers, five bits a letter."""
    per, words = 12, -(-k // 12)

    def packed(letters: np.ndarray, size: int) -> np.ndarray:
        """The number of the size letters from each place on (beyond the end: zeros), by doubling."""
        whole, done, part, width = np.zeros(len(letters), np.uint64), 0, (letters - 96).astype(np.uint64), 1
        while width <= size:
            if size & width:
                whole = whole << np.uint64(5 * width) | ahead(part, done)
                done += width
            part, width = part << np.uint64(5 * width) | ahead(part, width), 2 * width
        return whole

    def ahead(x: np.ndarray, by: int) -> np.ndarray:
        return np.concatenate([x[by:], np.zeros(min(by, len(x)), np.uint64)])

    def fold(letters: np.ndarray, at: np.ndarray) -> pa.RecordBatch:
        full, rest = packed(letters, min(per, k)), k - per * (words - 1)
        tail = full if rest == min(per, k) else packed(letters, rest)
        codes = np.stack([(full if j < words - 1 else tail)[at + per * j] for j in range(words)])
        # one sort by a mix of the numbers; if two k-mers share a mix, their groups may part, and the next merge joins them
        mix = codes[0].copy()
        for c in codes[1:]:
            mix = mix * np.uint64(0x9E3779B97F4A7C15) + c
        order = np.argsort(mix)
        codes = codes[:, order]
        new = np.ones(len(at), bool)
        new[1:] = (codes[:, 1:] != codes[:, :-1]).any(0)
        first = np.flatnonzero(new)
        text = letters[at[order[first]][:, None] + np.arange(k)]
        off = np.arange(len(first) + 1, dtype=np.int32) * k
        kmer = pa.Array.from_buffers(pa.string(), len(first), [None, pa.py_buffer(off.tobytes()), pa.py_buffer(text.tobytes())])
        return pa.RecordBatch.from_arrays([kmer, pa.array(np.diff(np.append(first, len(at))))], names=["kmer", "n"])

    def run(batches):
        held, size = [], 0
        for b in batches:
            for x in b.column("s"):
                if not x.is_valid:
                    continue
                raw = np.frombuffer(x.as_buffer(), np.uint8)
                raw = raw[LETTER[raw]]
                if dna:
                    raw = FOUR[raw - 97]
                for lo in range(0, len(raw) - k + 1, buffer):
                    held.append(raw[lo : lo + buffer + k - 1])
                    size += len(held[-1])
                    if size >= buffer:
                        yield joined(held)
                        held, size = [], 0
        if held:
            yield joined(held)

    def joined(held):
        length = np.array([len(h) for h in held])
        start = np.cumsum(length) - length
        at = np.concatenate([np.arange(s, s + n - k + 1) for s, n in zip(start.tolist(), length.tolist(), strict=True)])
        return fold(np.concatenate(held), at)

    return docs.select(F.lower("text").alias("s")).mapInArrow(run, "kmer string, n bigint")


def kmer_state() -> StateSpec:
    return StateSpec(["kmer"], [Field("n", "sum", F.col("n"))])


def kmer25(spark, sf_dir):
    return count_kmers(table(spark, sf_dir, "documents"), 25)


def kmer8_dna(spark, sf_dir):
    return lazy_aggregate(kmers(table(spark, sf_dir, "documents"), 8, True), kmer_state(), **TREE)


#: Distinct keys of the batch experiment; every key is of 16 bytes and comes 1,000 times.
BATCH_KEYS, BATCH_REPEATS = (100, 300, 900), 1000
BATCH = {
    "tree": lambda df, s: lazy_aggregate(df, s, trees=5, **TREE),
    "mr_ordered": lambda df, s: mr_ordered_aggregate(df, s),
    "mr_container": lambda df, s: mr_container_aggregate(df, s),
}


def batch_records(spark: SparkSession, unique: int, repeats: int = BATCH_REPEATS) -> DataFrame:
    return spark.range(unique * repeats).select(F.substring(F.md5((F.col("id") % unique).cast("string").cast("binary")), 1, 16).alias("key"))


def batch_grid(spark, sf_dir):
    """The five most frequent keys by each batch aggregator, with growing numbers of keys (ties by key)."""
    out = None
    for unique in BATCH_KEYS:
        for name, run in BATCH.items():
            top = run(batch_records(spark, unique), count_state("key")).orderBy(F.desc("n"), "key").limit(5)
            got = top.select(F.lit(unique).cast("bigint").alias("keys"), F.lit(name).alias("engine"), "key", "n")
            out = got if out is None else out.union(got)
    return out


QUERIES |= {f.__name__: f for f in (batch_grid, wordcount_top5, wordcount_by_length, rank_frequency, lookup_keys, ngram_by_lang, ngram_conversations, kmer25, kmer8_dna)} | {f"ngram{n}": _ngram(n) for n in (2, 3, 5)}


#: The variants that the cost table compares, for any state of fixed size.
VARIANTS = {
    "lazy": lambda df, state: lazy_aggregate(df, state, **TREE),
    "plain": lambda df, state: lazy_aggregate(df, state, compressed=False, **TREE),
    "sparse_inline": lambda df, state: hash_aggregate(df, state, table="sparse", layout="inline"),
    "sparse_ptr": lambda df, state: hash_aggregate(df, state, table="sparse", layout="pointer"),
    "shared_inline": lambda df, state: hash_aggregate(df, state, table="shared", layout="inline"),
    "shared_ptr": lambda df, state: hash_aggregate(df, state, table="shared", layout="pointer"),
}
QUERIES |= {f"ngram2_{v}": (lambda spark, sf, f=f: f(grams(table(spark, sf, "documents"), 2), count_state("gram"))) for v, f in VARIANTS.items() if v != "lazy"}


def _tree(compressed: bool = True):
    def make(shape):
        tree = LazyTree(shape, buffer_bytes=TREE["buffer_bytes"], fanout=TREE["fanout"], compressed=compressed)
        return tree.append, lambda: tree.finalize() or tree.iterate(), tree.close

    return make


def _hashed(table: str, layout: str):
    def make(shape):
        t = table_for(table, layout, shape)
        return t.add, t.results, lambda: None

    return make


#: The same variants, each completing buckets of k-mers that came as runs.
PLACED = {
    "lazy": _tree(),
    "plain": _tree(compressed=False),
    "sparse_inline": _hashed("sparse", "inline"),
    "sparse_ptr": _hashed("sparse", "pointer"),
    "shared_inline": _hashed("shared", "inline"),
    "shared_ptr": _hashed("shared", "pointer"),
}
QUERIES |= {f"kmer25_{v}": (lambda spark, sf, f=f: count_kmers(table(spark, sf, "documents"), 25, f)) for v, f in PLACED.items()}


def _gram_sql(n: int, src: str = "documents", keep: str = "") -> str:
    lead = f"{keep}, " if keep else ""
    return (
        rf"SELECT {lead}gram, count(*) AS n FROM (SELECT {lead}unnest(list_transform(range(1, len(w) - {n} + 2), lambda i: array_to_string(w[i:i + {n} - 1], ' '))) AS gram "
        rf"FROM (SELECT {lead}list_filter(string_split_regex(lower(text), '[^\p{{L}}\p{{N}}]+'), lambda x: x <> '') AS w FROM {src})) GROUP BY {lead}gram"
    )


ORACLES |= {
    "batch_grid": "SELECT keys, unnest(['tree', 'mr_ordered', 'mr_container']) AS engine, key, n FROM (SELECT keys, key, count(*) AS n, row_number() OVER (PARTITION BY keys ORDER BY count(*) DESC, key) AS place FROM (SELECT keys, substr(md5((unnest(range(keys * 1000)) % keys)::VARCHAR), 1, 16) AS key FROM (SELECT unnest([100, 300, 900])::BIGINT AS keys)) GROUP BY keys, key) WHERE place <= 5",
    "wordcount_top5": f"{COUNT} ORDER BY n DESC, word LIMIT 5",
    "wordcount_by_length": f"SELECT length(word) AS len, count(*) AS words, sum(n)::BIGINT AS tokens FROM ({COUNT}) GROUP BY len",
    "rank_frequency": f"SELECT * FROM (SELECT row_number() OVER (ORDER BY n DESC, word) AS rnk, word, n FROM ({COUNT})) WHERE rnk <= 100",
    "lookup_keys": f"{COUNT} HAVING word IN ('the', 'de', 'und', 'no such word')",
    "ngram2": _gram_sql(2), "ngram3": _gram_sql(3), "ngram5": _gram_sql(5), "ngram_by_lang": _gram_sql(2, keep="lang"), "ngram_conversations": _gram_sql(2, "conversations"),
    "kmer25": "SELECT kmer, count(*) AS n FROM (SELECT unnest(list_transform(range(1, length(s) - 25 + 2), lambda i: substr(s, i, 25))) AS kmer FROM (SELECT regexp_replace(lower(text), '[^a-z]', '', 'g') AS s FROM documents)) GROUP BY kmer",
    "kmer8_dna": "SELECT kmer, count(*) AS n FROM (SELECT unnest(list_transform(range(1, length(s) - 8 + 2), lambda i: substr(s, i, 8))) AS kmer FROM (SELECT translate(regexp_replace(lower(text), '[^a-z]', '', 'g'), 'abcdefghijklmnopqrstuvwxyz', 'acgtacgtacgtacgtacgtacgtac') AS s FROM documents)) GROUP BY kmer",
}
ORACLES |= {q: ORACLES["ngram2"] for q in QUERIES if q.startswith("ngram2_")} | {q: ORACLES["kmer25"] for q in QUERIES if q.startswith("kmer25_")}
