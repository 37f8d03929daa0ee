from collections import Counter

import numpy as np
import pytest
from lazyagg import registry
from lazyagg.workloads.superkmers import count_kmers
from lazyagg.workloads.words import PLACED

NAMES = ["kmer25", *(f"kmer25_{v}" for v in PLACED)]


@pytest.mark.parametrize("k", [1, 8, 13, 25, 26, 40])
@pytest.mark.parametrize("engine", [None, *PLACED])
def test_runs_hold_every_kmer(spark, k, engine):
    if engine and k not in (8, 25):
        pytest.skip("by the other lengths and engines")
    r = np.random.default_rng(k)
    texts = ["".join(r.choice(list("abzAB -1é"), n)) for n in (0, 5, k, k + 1, 60, 900)] + [None, "ab" * 90, "ab" * 90, "a" * 300]
    want = Counter()
    for t in texts:
        x = "".join(c for c in (t or "").lower() if "a" <= c <= "z")
        want.update(x[i : i + k] for i in range(len(x) - k + 1))
    got = [(r["kmer"], r["n"]) for r in count_kmers(spark.createDataFrame([(t,) for t in texts], "text string"), k, PLACED.get(engine), buffer=64, most=50).collect()]
    assert len(got) == len(want) and dict(got) == want


@pytest.mark.parametrize("name", NAMES)
def test_kmers_cross_the_exchange_as_runs(spark, small, name):
    """A k-mer takes few bytes of shuffle: less than a quarter of its 25 letters."""
    tracker = spark.sparkContext._jsc.sc().statusStore()

    def written():
        stages = tracker.stageList(None, False, False, spark._jvm.PythonUtils.toArray([]) if False else spark.sparkContext._gateway.new_array(spark._jvm.double, 0), spark._jvm.java.util.ArrayList())
        return sum(stages.apply(i).shuffleWriteBytes() for i in range(stages.size()))

    before = written()
    n = registry.QUERIES[name](spark, small).agg({"n": "sum"}).first()[0]
    assert 0 < written() - before < n * 25 / 4
