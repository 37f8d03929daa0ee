"""n-grams and k-mers as SQL table functions; Arrow batches, not rows, where the engine calls them."""

from __future__ import annotations

import re

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

NOT_WORD = re.compile(r"[\W_]+")


@udtf(returnType="gram string")
class Ngrams:
    def eval(self, text: str, n: int):
        words = [w for w in NOT_WORD.split((text or "").lower()) if w]
        for k in range(len(words) - n + 1):
            yield (" ".join(words[k : k + n]),)


@udtf(returnType="kmer string")
class Kmers:
    def eval(self, text: str, k: int):
        s = re.sub("[^a-z]", "", (text or "").lower())
        for i in range(len(s) - k + 1):
            yield (s[i : i + k],)


def register(spark: SparkSession) -> None:
    spark.udtf.register("ngrams", Ngrams)
    spark.udtf.register("kmers", Kmers)
