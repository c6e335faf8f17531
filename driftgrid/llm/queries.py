"""Registered queries of the corpus operators, with production parameters, and their DuckDB SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from driftgrid.llm import langid, lattice, masked, neardup, packing, pieces, quality, topk, toxicity, urlfilter
from driftgrid.llm.common import load


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    return toxicity.score(docs, toxicity.fit(docs, load(spark, sf_dir, "labels")))


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(load(spark, sf_dir, "documents"))


def op3_masked_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return masked.pseudo_likelihood(load(spark, sf_dir, "documents"))


def op4_lattice(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lattice.near_vectors(load(spark, sf_dir, "embeddings"))


def op5_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(load(spark, sf_dir, "documents"))


def op6_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = load(spark, sf_dir, "pages").select("page_id", "url")
    captures = pages.withColumn("fetched", urlfilter.fetch_day())
    judged = urlfilter.judge(captures, urlfilter.dated_list(pages)).drop("url")
    return judged.withColumns({c: F.col(c).cast("string") for c in ("fetched", "listed_since")})


def op7_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = load(spark, sf_dir, "embeddings")
    return topk.exact_topk(vectors, vectors.filter(F.col("vec_id") % 100 == 0), k=10)


def op8_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(load(spark, sf_dir, "documents"))


def op9_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))


def op10_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per document: how many pieces, a digest of their ids, and whether decoding gives the text back."""
    coded = pieces.encode(load(spark, sf_dir, "documents"))
    return coded.select("doc_id", F.when(F.col("ids").isNotNull(), F.size("ids")).alias("n_tokens"), F.xxhash64("ids").alias("ids_digest"), "round_trip")


QUERIES = {"op10_sentencepiece": op10_sentencepiece, "op1_toxicity": op1_toxicity, "op8_langid": op8_langid, "op9_quality": op9_quality, "op2_packing": op2_packing, "op3_masked_lm": op3_masked_lm, "op6_url_filter": op6_url_filter, "op4_lattice": op4_lattice, "op5_minhash": op5_minhash, "op7_topk": op7_topk}
ORACLES = {"op6_url_filter": urlfilter.judge_sql(), "op4_lattice": lattice.near_vectors_sql(), "op2_packing": packing.pack_sql(), "op7_topk": topk.topk_sql()}
