import re

import corpus_pipeline
from helpers import BENCH, WORD, lower
from lazyagg.llm import langid
from test_jaccard import plain as plain_components
from test_lines_and_quotes import plain_lines_left


def test_run_against_plain(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    got = corpus_pipeline.run(spark, tiny).collect()
    # language ID rejects only texts without a letter; these documents have none such
    assert langid.keep_identified(docs, langid.fit(docs)).count() == docs.where("text rlike '[a-zA-Z]'").count()
    left = plain_lines_left(docs.collect(), 24)
    frame = spark.createDataFrame(list(left.items()), "doc_id bigint, text string")
    first = {d for d, _, c in plain_components(frame, 5, 8, 10) if d == c}
    items = {tuple(w[k : k + 10]) for r in spark.read.parquet(f"{tiny}/benchmark.parquet").collect() for w in [BENCH.findall(lower(r["text"]))] for k in range(len(w) - 9)}
    want = {}
    for d in first:
        t = left[d]
        words = [(m.start(), m.end(), m.group()) for m in BENCH.finditer(lower(t))]
        hit = set()
        for k in range(len(words) - 9):
            if tuple(w for *_, w in words[k : k + 10]) in items:
                hit |= set(range(k, k + 10))
        if len(hit) > 0.5 * len(words):
            continue
        for k in sorted(hit, reverse=True):
            a = words[k - 1][1] if k - 1 in hit else words[k][0]
            t = t[:a] + t[words[k][1] :]
        want[d] = len(WORD.findall(t))
    size = {}
    for r in got:
        size[r["doc_id"]] = size.get(r["doc_id"], 0) + r["n_words"]
    assert size == want
    assert [n for n, _ in corpus_pipeline.STAGES] and re and len(corpus_pipeline.STAGES) == 5
