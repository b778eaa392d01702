"""Retrieval and answers over chunks: vectors, top chunk, prompt, answer span, and measures of the answer."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .baselines import Codebook, codebook_of, with_vectors, words_of


def text_vectors(texts: DataFrame, key: str, codebook: DataFrame | Codebook) -> DataFrame:
    """(key, v): unit vectors of texts, the normalised sum of their words' codebook vectors, rounded to six digits."""
    return with_vectors(texts.select(key, "text"), codebook, unit=True)


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


#: Queries that are sent to all tasks at a time.
BLOCK = 10_000


def best_of(found: DataFrame, k: int = 1, order: str = "sim") -> DataFrame:
    """The best k rows of each query in (qid, chunk, sim), greatest sim first, least chunk among equals, with rank."""
    rank = F.row_number().over(Window.partitionBy("qid").orderBy(F.desc(order), "chunk"))
    return found.withColumn("rank", rank).filter(F.col("rank") <= k)


def top_chunk(queries: DataFrame, chunks: DataFrame, k: int = 1, apart: bool = False) -> DataFrame:
    """(qid, chunk, sim, rank): exact; queries (qid, v) go to all tasks in blocks, each task keeps its best k, and those meet.

    apart: a query's own id is no answer to it.
    """
    rows = queries.select("qid", "v").orderBy("qid").toLocalIterator()
    blocks, held = [], []
    for r in rows:
        held.append((r.qid, r.v))
        if len(held) == BLOCK:
            blocks.append(held)
            held = []
    if held or not blocks:
        blocks.append(held)
    out = None
    for block in blocks:
        qid = [q for q, _ in block]
        shared = chunks.sparkSession.sparkContext.broadcast((qid, np.array([v for _, v in block], float)))

        def run(frames, shared=shared):
            ids, q = shared.value
            best: list[list] = [[] for _ in ids]
            for frame in frames:
                if not len(frame) or not ids:
                    continue
                sims = np.round(q @ np.stack(frame.v.to_list()).T + 1e-10, 5)
                chunk = frame.chunk.to_numpy()
                for i, row in enumerate(sims):
                    part = np.lexsort((chunk, -row))[: k + 1]
                    best[i] = sorted([*best[i], *((-row[j], chunk[j]) for j in part if not (apart and chunk[j] == ids[i]))])[:k]
            yield pd.DataFrame([(ids[i], c, -s) for i, rows in enumerate(best) for s, c in rows], columns=["qid", "chunk", "sim"])

        got = chunks.select("chunk", "v").mapInPandas(run, "qid long, chunk long, sim double")
        out = got if out is None else out.unionByName(got)
    return best_of(out, k)


#: Rows of a table on which the coarse lists of an index are fitted, least md5 of the id first.
FIT_ROWS = 20_000


def top_chunk_ivf(queries: DataFrame, chunks: DataFrame, lists: int = 16, probes: int = 4, seed: int = 1, k: int = 1, apart: bool = False) -> DataFrame:
    """(qid, chunk, sim) of the best k chunks in the `probes` nearest of `lists` coarse lists.

    The lists are fitted on at most FIT_ROWS rows; every chunk is in some list.
    """
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    sample = chunks.orderBy(F.md5(F.col("chunk").cast("string")), "chunk").limit(FIT_ROWS)
    model = KMeans(k=lists, seed=seed, maxIter=10).fit(sample.select(array_to_vector("v").alias("features")))
    data = chunks.select("chunk", "v", array_to_vector("v").alias("features"))
    centers = chunks.sparkSession.createDataFrame([(i, c.tolist()) for i, c in enumerate(model.clusterCenters())], "list int, center array<double>")
    placed = model.transform(data).select("chunk", "v", F.col("prediction").alias("list"))
    near = Window.partitionBy("qid").orderBy(F.desc("s"), "list")
    asked = queries.crossJoin(F.broadcast(centers)).withColumn("s", dot(F.col("v"), F.col("center"))).withColumn("r", F.row_number().over(near)).filter(F.col("r") <= probes)
    pairs = asked.select("qid", F.col("v").alias("q"), "list").join(placed, "list")
    pairs = pairs.filter("qid <> chunk") if apart else pairs
    return best_of(pairs.select("qid", "chunk", F.round(dot(F.col("q"), F.col("v")) + 1e-10, 5).alias("sim")), k).drop("rank")


def top_chunk_lsh(queries: DataFrame, chunks: DataFrame, radius: float = 1.4, tables: int = 16, apart: bool = False) -> DataFrame:
    """(qid, chunk, distance) of the nearest chunk among those that share a random-projection bucket; queries that meet none are searched exactly."""
    from pyspark.ml.feature import BucketedRandomProjectionLSH
    from pyspark.ml.functions import array_to_vector

    a = queries.select("qid", array_to_vector("v").alias("features"))
    b = chunks.select("chunk", array_to_vector("v").alias("features"))
    model = BucketedRandomProjectionLSH(inputCol="features", outputCol="hashes", bucketLength=0.5, numHashTables=tables, seed=1).fit(b)
    near = model.approxSimilarityJoin(a, b, radius, "distance").select("datasetA.qid", "datasetB.chunk", F.round("distance", 5).alias("distance"))
    near = near.filter("qid <> chunk") if apart else near
    found = best_of(near.withColumn("sim", -F.col("distance"))).select("qid", "chunk", "distance")
    missed = queries.join(found, "qid", "left_anti")
    # Unit vectors: the distance follows from the dot product.
    exact = top_chunk(missed, chunks, apart=apart).select("qid", "chunk", F.round(F.sqrt(F.greatest(2 - 2 * F.col("sim"), F.lit(0.0))), 5).alias("distance"))
    return found.unionByName(exact)


def build_prompt(question: Column, chunk: Column) -> Column:
    return F.format_string("Answer with words of the context.\nContext: %s\nQuestion: %s\nAnswer:", chunk, question)


def benchmark_qa(benchmark: DataFrame) -> DataFrame:
    """(qid, question, answer): a passage's first third of words asks for the rest."""
    w = F.split("text", " ")
    cut = F.greatest(F.floor(F.size(w) / 3), F.lit(1)).cast("int")
    return benchmark.select(F.col("item_id").alias("qid"), F.array_join(F.slice(w, 1, cut), " ").alias("question"), F.array_join(F.slice(w, cut + 1, F.size(w)), " ").alias("answer"))


def conversation_qa(conversations: DataFrame) -> DataFrame:
    """(conv_id, turn, question, answer): a user's turn and the assistant's next one."""
    by = Window.partitionBy("conv_id").orderBy("turn")
    rows = conversations.withColumn("next", F.lead("text").over(by)).withColumn("by", F.lead("role").over(by))
    return rows.filter("role = 'user' and by = 'assistant'").select("conv_id", "turn", F.col("text").alias("question"), F.col("next").alias("answer"))


def answer_spans(df: DataFrame, most: int = 3) -> DataFrame:
    """df (question, context) with span: the run of up to `most` sentences that shares most words with the question, shortest and first among equals."""
    import re

    def best(question: str, context: str) -> str:
        asked = set(words_of(question or ""))
        sents = [s for s in re.sub(r"([.!?])\s+", r"\1\n", context or "").split("\n") if s]
        spans = [(-len(asked & set(words_of(" ".join(sents[i : i + n])))), n, i) for i in range(len(sents)) for n in range(1, most + 1) if i + n <= len(sents)]
        if not spans:
            return ""
        _, n, i = min(spans)
        return " ".join(sents[i : i + n])

    @F.pandas_udf("string")
    def span(question: pd.Series, context: pd.Series) -> pd.Series:
        return pd.Series([best(q, c) for q, c in zip(question, context, strict=True)])

    return df.withColumn("span", span("question", "context"))


def rouge_l_of(a: str, b: str) -> float:
    """F measure of the longest common subsequence of words."""
    x, y = words_of(a or ""), words_of(b or "")
    row = np.zeros(len(y) + 1, int)
    for w in x:
        diagonal = 0
        for j, v in enumerate(y, 1):
            diagonal, row[j] = row[j], diagonal + 1 if w == v else max(row[j], row[j - 1])
    lcs = int(row[-1])
    return 2 * lcs / (len(x) + len(y)) if x and y else 0.0


def overlap_of(a: str, b: str) -> float:
    """F measure of the shared words."""
    from collections import Counter

    x, y = Counter(words_of(a or "")), Counter(words_of(b or ""))
    n = (x & y).total()
    return 2 * n / (x.total() + y.total()) if x and y else 0.0


def grade(df: DataFrame) -> DataFrame:
    """df (span, answer) with rouge_l, and overlap_judge: ten times the shared words' F, rounded. The latter is no model's judgement."""

    @F.pandas_udf("double")
    def rouge(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([rouge_l_of(x, y) for x, y in zip(a, b, strict=True)])

    @F.pandas_udf("double")
    def judge(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([float(round(10 * overlap_of(x, y))) for x, y in zip(a, b, strict=True)])

    return df.withColumn("rouge_l", F.round(rouge("span", "answer"), 6)).withColumn("overlap_judge", judge("span", "answer"))


def embed_match(df: DataFrame, codebook: DataFrame | Codebook) -> DataFrame:
    """df (span, answer) with embed_match: F of each word's best cosine in the other text, with codebook vectors by word."""
    import hashlib

    shared = codebook_of(codebook)

    def match(book: np.ndarray, a: str, b: str) -> float:
        x, y = words_of(a or ""), words_of(b or "")
        if not x or not y:
            return 0.0
        rows = lambda ws: book[[int(hashlib.md5(w.encode()).hexdigest()[:8], 16) % len(book) for w in ws]].astype(float)
        sims = rows(x) @ rows(y).T
        p, r = sims.max(1).mean(), sims.max(0).mean()
        return float(2 * p * r / (p + r)) if p + r > 0 else 0.0

    @F.pandas_udf("double")
    def score(a: pd.Series, b: pd.Series) -> pd.Series:
        book = shared.vectors()
        return pd.Series([match(book, x, y) for x, y in zip(a, b, strict=True)])

    return df.withColumn("embed_match", F.round(score("span", "answer"), 6))
