"""The corpus pipeline: quality rules, line dedup, near-duplicate documents, decontamination, encoding.

Each stage takes all rows that the one before it kept and returns them with the columns of
documents, in their order and with whatever columns there are besides; the last adds the ids.
Decisions take effect: documents that the quality rules reject go, repeated lines leave their texts
(a document that loses all of its lines goes with them), one document of each group of near copies
stays (the one with the least id), documents that hold a benchmark item go, and what is left is
encoded and checked by decoding.

Defined results: a null or empty text fails the quality rules; given to a later stage it passes
unchanged. Rows with the same id are judged each by its own text by the quality rules, line dedup
and decontamination; near-duplicate search drops an id if a row of it repeats another id's. Rows
equal in id and text get equal verdicts. An empty table stays empty. Columns of documents never
meet those that an operator adds: they are put aside under other names meanwhile.
"""

from __future__ import annotations

from collections.abc import Callable

from segspark import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from segspark.llm import bpe, decontaminate, line_dedup, near_dedup, quality
from segspark.llm.common import forget, keep, table

#: The columns of documents that stages read.
READ = ("doc_id", "text", "lang", "source")


def aside(docs: DataFrame, work: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """work(docs), in which all columns but those that stages read are called _c0, _c1 .. meanwhile."""
    names = docs.columns
    plain = [n if n in READ else f"_c{i}" for i, n in enumerate(names)]
    done = work(docs.toDF(*plain))
    return done.select(*(F.col(p).alias(n) for p, n in zip(plain, names, strict=True)))


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    judged = quality.judge(docs.select("doc_id", F.xxhash64("text").alias("mark"), "lang", "source", "text"))
    # Rows equal in all of these have equal verdicts.
    fine = judged.filter("kept").select(F.struct("doc_id", "mark", "lang", "source").alias("_of")).distinct()

    def work(rows: DataFrame) -> DataFrame:
        of = F.struct("doc_id", F.xxhash64("text").alias("mark"), "lang", "source")
        return rows.withColumn("_of_row", of).join(fine, F.col("_of_row").eqNullSafe(F.col("_of")), "left_semi")

    return aside(docs, work)


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    done = aside(docs, lambda rows: line_dedup.dedup(rows).filter("n_removed = 0 or n_removed < n_lines"))
    return done.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else done


def dedup_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    gone = near_dedup.classes(docs.select("doc_id", "text"), "doc_id", size=5).filter("not kept").select(F.col("doc_id").alias("_gone_id")).distinct()
    return aside(docs, lambda rows: rows.join(gone, rows.doc_id.eqNullSafe(gone._gone_id), "left_anti"))


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return aside(docs, lambda rows: decontaminate.matches(rows, table(spark, sf_dir, "benchmark")).filter(F.size("leaks") == 0))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return bpe.round_trip(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


STAGES = [
    ("quality rules", quality_rules),
    ("line dedup", dedup_lines),
    ("near-duplicate documents", dedup_documents),
    ("benchmark decontamination", drop_leaks),
    ("byte-level BPE", encode),
]
#: Neither the minhashes nor the merges can be put in SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        done = keep(stage(spark, docs, sf_dir), name.replace(" ", "-"))
        forget(docs)
        docs = done
    return STAGES[-1][1](spark, docs, sf_dir)
