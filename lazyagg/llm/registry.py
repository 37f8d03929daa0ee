"""Queries of the text operators, each over its whole table, with SQL where it can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate, exact_dedup, jaccard, langid, near_lines, oracles, packing, quality, quotes, secrets, suffixtree_lm
from .common import read


def op1_line_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.assess(read(spark, sf_dir, "documents"))


def op2_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.digest(exact_dedup.remove(read(spark, sf_dir, "documents")))


def op3_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    return secrets.digest(secrets.scan(docs, secrets.fit(docs)))


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_lines.report(read(spark, sf_dir, "documents"))


def op5_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    rest = langid.held_out(5, 0)
    got = langid.predict(docs, langid.fit(docs, ~rest))
    return got.select("doc_id", F.coalesce(rest, F.lit(False)).alias("held_out"), "lang_pred", "score")


def op6_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    return packing.pack(docs, clusters=jaccard.row_clusters(docs, words=5, num=8, den=10))


def op7_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.cluster(read(spark, sf_dir, "documents"), words=3, num=90, den=100)


def op8_quotation_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quotes.digest(quotes.conversations(read(spark, sf_dir, "conversations")))


def op9_suffix_tree_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixtree_lm.score_texts(read(spark, sf_dir, "documents"), F.coalesce(langid.held_out(7, 2), F.lit(False)), whole=True)


def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.digest(decontaminate.match_items(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark")))


QUERIES = {f.__name__: f for f in (op1_line_quality, op2_suffix_dedup, op3_secret_scan, op4_line_dedup, op5_language, op6_packing, op7_jaccard_join, op8_quotation_links, op9_suffix_tree_score, op10_decontamination)}
ORACLES: dict[str, str] = {"op1_line_quality": oracles.quality(), "op4_line_dedup": oracles.lines(), "op7_jaccard_join": oracles.jaccard(), "op8_quotation_links": oracles.quotations(), "op10_decontamination": oracles.hits()}
