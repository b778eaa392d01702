"""The queries of this subpackage: one for each operator, over whole tables, with the SQL twins there are."""

from __future__ import annotations

from segspark import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, decontaminate, line_dedup, near_dedup, personal_data, ppm, quality, repeated_bytes, sharding, token_files, unigram
from .common import keep, table
from .oracles import ORACLES

#: Ids of the 50k byte-level vocabulary, special ones included.
VOCABULARY = 50_257
SHARDS = [f"shard-{i:04d}" for i in range(256)]


def op1_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    learn = docs.filter(~ppm.held_out(F.col("doc_id")))
    model = ppm.train(learn)
    counts = keep(unigram.vocabulary(learn), "unigram-counts")
    scored = ppm.score(docs.withColumn("held_out", ppm.held_out(F.col("doc_id"))), model)
    return unigram.base_scores(scored, counts).select("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score")


def op2_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    # Nothing else is in the workers' memory here, so they may remember more.
    return bpe.round_trip(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, memory=1_200_000)


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return line_dedup.dedup(docs).select("doc_id", "n_lines", "n_removed", "text")


def op4_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    path = token_files.new_path(spark)
    token_files.write(docs, "doc_id", _tokenizer_assets.path("byte_bpe_50k.json"), VOCABULARY, path)
    return token_files.read(spark, path)


def op5_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return near_dedup.classes(docs, "doc_id", size=2)


def op6_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = decontaminate.matches(docs, table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", (F.size("leaks") > 0).alias("contaminated"), F.col("leaks.item_id").alias("item_ids"), F.array_max("leaks.similarity").alias("similarity"))


def op7_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = personal_data.find(table(spark, sf_dir, "documents").select("doc_id", "text"))
    count = lambda i: F.size(F.filter("base", lambda s: s["kind"] == i)).cast("long")
    counts = {f"n_{k}": count(i) for i, k in enumerate(personal_data.KINDS)}
    return docs.select("doc_id", *(c.alias(n) for n, c in counts.items()), F.sha2(personal_data.listed(F.col("base")), 256).alias("base_sha256"), personal_data.listed(F.col("spans")).alias("spans"))


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "text")
    return quality.judge(docs).select("doc_id", *quality.COUNTS, "base_failed", "kept", "lang", "source")


def op9_repeated_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return repeated_bytes.digest(repeated_bytes.strip(docs))


def op10_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id")
    return sharding.place(docs, "doc_id", SHARDS)


QUERIES = {
    "op1_lm_score": op1_lm_score,
    "op2_bpe_round_trip": op2_bpe_round_trip,
    "op3_line_dedup": op3_line_dedup,
    "op4_token_files": op4_token_files,
    "op5_near_dedup": op5_near_dedup,
    "op6_decontaminate": op6_decontaminate,
    "op7_personal_data": op7_personal_data,
    "op8_quality_rules": op8_quality_rules,
    "op9_repeated_bytes": op9_repeated_bytes,
    "op10_sharding": op10_sharding,
}
