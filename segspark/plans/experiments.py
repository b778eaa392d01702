"""The paper's experiments on the given tables: choice on validation data and results on test data.

Splits are by document (60 / 20 / 20 by md5), or by chapter for the manual corpus; whatever is chosen
(weights, threshold, size of a prompt) is chosen on validation documents and applied to test documents.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..operators import baselines as B
from ..operators import chunks as K
from ..operators import cohesion, encoders, gold, metrics, rag, sentences, weights
from ..operators import windows as Wn
from ..sources.tables import load
from . import twin as T
from .workloads import CAP, STRIDE, comp, decided, weight_of

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def in_split(df: DataFrame, *parts: str) -> DataFrame:
    return df.filter(gold.split_of(F.col("doc_id")).isin(*parts))


# ---- choice of weights and threshold ------------------------------------------------------------------

RAMPS, POWERS, FLOORS = (2, 3, 5), (0.5, 2.0, 3.0), (0.05, 0.2)
GRID = [("uniform", 1, 1.0, 1.0)] + [("linear", r, 1.0, e) for r in RAMPS for e in FLOORS] + [("poly", r, q, e) for r in RAMPS for q in POWERS for e in FLOORS] + [("loss", r, 1.0, e) for r in RAMPS for e in FLOORS]
KEYS = ["family", "ramp", "degree", "eps"]


def grid_tallies(preds: DataFrame, y: DataFrame, split: Column) -> DataFrame:
    """(family, ramp, degree, eps, threshold, part, tp, fp, fn) over a grid of weights and thresholds 0.05 .. 0.95.

    preds (doc_id, win, idx, pos, m, p) are read once: a sentence's probabilities under all weights are columns of one
    aggregation, and what is counted by threshold is a histogram of them. Loss-based weights follow validation predictions.
    """
    last = F.max("idx").over(Window.partitionBy("doc_id"))
    inner = y.select("doc_id", "idx", "y").withColumn("_last", last).filter("idx < _last").drop("_last")
    val = preds.join(inner, ["doc_id", "idx"]).withColumn("part", split).filter("part = 'val'")
    # Both are small whatever the data: two sides of DEEPEST + 1 distances, and window sizes up to the capacity.
    loss = weights.complement(weights.position_loss(val))
    loss, sizes = (x.sparkSession.createDataFrame(x.collect(), x.schema) for x in (loss, preds.select("m").distinct()))
    table = reduce(lambda a, b: a.join(b, ["m", "pos"]), [weights.loss_weights(loss, sizes, r, 0.0).withColumnRenamed("w", f"best_{r}") for r in RAMPS])
    held = preds.join(F.broadcast(table), ["m", "pos"])
    near = weights.edge(F.col("pos"), F.col("m"))
    sums = []
    for i, (family, r, q, e) in enumerate(GRID):
        if family == "loss":
            w = weights.tidy(e + (1 - e) * F.col(f"best_{r}"))
        else:
            w = e + (1 - e) * (1 - F.pow(1 - F.least(near, F.lit(r)) / F.lit(float(r)), F.lit(q)))
        sums += [F.sum(w * F.col("p")).alias(f"a_{i}"), F.sum(w).alias(f"b_{i}")]
    each = held.groupBy("doc_id", "idx").agg(*sums).join(inner, ["doc_id", "idx"]).withColumn("part", split).filter("part <> 'train'")
    at = F.explode(F.array(*(F.struct(F.lit(i).alias("g"), F.floor(F.round(weights.tidy(F.col(f"a_{i}") / F.col(f"b_{i}")) * 1_000_000) / 50_000).cast("int").alias("bin")) for i in range(len(GRID)))))
    cells = each.select("part", "y", at.alias("at")).groupBy("part", "at.g", "at.bin", "y").agg(F.count(F.lit(1)).alias("n"))
    cuts = cells.sparkSession.range(1, 20).select(F.col("id").cast("int").alias("cut"))
    hit = F.col("bin") >= F.col("cut")
    count = lambda c: F.coalesce(F.sum(F.when(c, F.col("n"))), F.lit(0))
    tallies = cells.crossJoin(F.broadcast(cuts)).groupBy("part", "g", "cut").agg(count(hit & (F.col("y") == 1)).alias("tp"), count(hit & (F.col("y") == 0)).alias("fp"), count(~hit & (F.col("y") == 1)).alias("fn"))
    names = cells.sparkSession.createDataFrame([(i, *x) for i, x in enumerate(GRID)], "g int, family string, ramp int, degree double, eps double")
    return tallies.join(F.broadcast(names), "g").select(*KEYS, (F.col("cut") / 20).alias("threshold"), "part", "tp", "fp", "fn")


def chosen(tallies: DataFrame, *by: str) -> DataFrame:
    """Of each family (or by other columns), the setting with the best F1 on validation documents, with what it gives on test documents."""
    both = metrics.rates(tallies)
    setting = ["ramp", "degree", "eps", "threshold"]
    order = Window.partitionBy(*by).orderBy(F.desc("f1"), "family", *setting)
    best = both.filter("part = 'val'").withColumn("r", F.row_number().over(order)).filter("r = 1").select(*KEYS, "threshold", F.col("f1").alias("val_f1"))
    return best.join(both.filter("part = 'test'"), [*KEYS, "threshold"]).select(*KEYS, "threshold", "val_f1", "tp", "fp", "fn", "precision", "recall", "f1")


def windows_of(s: DataFrame, stride: int | None, capacity: int) -> DataFrame:
    """Members of the windows of a stride, or of single prediction."""
    return Wn.members(Wn.form_ss(s, capacity, stride)) if stride else Wn.deferred(Wn.members(Wn.form_sp(s, capacity)))


def selected(s: DataFrame, table: DataFrame, strides: dict[str, int | None], capacity: int, by: tuple[str, ...] = ()) -> DataFrame:
    split = gold.split_of(F.col("doc_id"))
    table = table.persist()
    return union([chosen(grid_tallies(cohesion.score_with(windows_of(s, k, capacity), table).persist(), s, split), *by).withColumn("windowing", F.lit(n)) for n, k in strides.items()])


_BINS = "SELECT '{n}' AS windowing, family, ramp, degree, eps, part, y, CAST(floor(round(round(sum(w * p) / sum(w) + 1e-10, 6) * 1000000) / 50000) AS INTEGER) AS bin FROM ({rows}) GROUP BY family, ramp, degree, eps, doc_id, idx, part, y"


def _selected_sql(strides: dict[str, int | None], capacity: int, by: str = "") -> str:
    """The twin of selected."""
    parts: list[dict[str, str]] = [T.comp(), T.dots(), T.gold(), {"grid": " UNION ALL ".join(f"SELECT '{f}' AS family, {r} AS ramp, {q}::DOUBLE AS degree, {e}::DOUBLE AS eps" for f, r, q, e in GRID if f != "loss")}]
    bins = []
    split = T.SPLIT.format("doc_id")
    for n, k in strides.items():
        parts += [T.windows(capacity, k, tag=n), T.preds(n), T.position_loss(n)]
        pieces = [f"SELECT family, ramp, degree, eps, doc_id, idx, {split} AS part, y, p, eps + (1 - eps) * (1 - pow(1 - least(least(pos - 1, m - pos), ramp) / ramp::DOUBLE, degree)) AS w FROM pred{n} JOIN gold USING (doc_id, idx), grid WHERE {split} <> 'train'"]
        for f, r, q, e in GRID:
            if f == "loss":
                tag = f"{n}_{r}_{str(e).replace('.', '')}"
                lw = {x.replace(f"lw{n}", f"lw{tag}"): y for x, y in ((a, b) for a, b in T.loss_weights(f"SELECT DISTINCT m FROM mem{n}", n, r).items() if a == f"lw{n}")}
                parts += [{a: b for a, b in T.loss_weights(f"SELECT DISTINCT m FROM mem{n}", n, r).items() if a != f"lw{n}"}, {a: b.replace("0.05 + 0.95 *", f"{e} + (1 - {e}) *") for a, b in lw.items()}]
                pieces.append(f"SELECT 'loss' AS family, {r} AS ramp, {q}::DOUBLE AS degree, {e}::DOUBLE AS eps, doc_id, idx, {split} AS part, y, p, lw{tag}.w AS w FROM pred{n} JOIN lw{tag} USING (m, pos) JOIN gold USING (doc_id, idx) WHERE {split} <> 'train'")
        bins.append(_BINS.format(n=n, rows=" UNION ALL ".join(pieces)))
    ctes = {
        "bins": " UNION ALL ".join(bins),
        "cells": "SELECT windowing, family, ramp, degree, eps, part, cut, CAST(sum(CASE WHEN bin >= cut AND y = 1 THEN 1 ELSE 0 END) AS BIGINT) AS tp, CAST(sum(CASE WHEN bin >= cut AND y = 0 THEN 1 ELSE 0 END) AS BIGINT) AS fp, CAST(sum(CASE WHEN bin < cut AND y = 1 THEN 1 ELSE 0 END) AS BIGINT) AS fn FROM bins, (SELECT unnest(range(1, 20)) AS cut) GROUP BY ALL",
        "rated": f"SELECT windowing, family, ramp, degree, eps, cut / 20.0::DOUBLE AS threshold, part, tp, fp, fn, {T.RATES} FROM cells",
        "best": f"SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY windowing{by} ORDER BY f1 DESC, family, ramp, degree, eps, threshold) AS r FROM rated WHERE part = 'val') WHERE r = 1",
    }
    return T.query("SELECT t.windowing, t.family, t.ramp, t.degree, t.eps, t.threshold, b.f1 AS val_f1, t.tp, t.fp, t.fn, t.precision, t.recall, t.f1 FROM best b JOIN rated t ON t.part = 'test' AND (b.windowing, b.family, b.ramp, b.degree, b.eps, b.threshold) = (t.windowing, t.family, t.ramp, t.degree, t.eps, t.threshold)", *parts, ctes)


_FIVE = {f"ss{k}": k for k in (6, 5, 4, 3, 2)}


@query("weighting_by_family_test", _selected_sql(_FIVE, CAP, ", family"))
def _(spark, d):
    """Each family at each of five strides, tuned on validation documents; results on test documents."""
    s = comp(spark, d)
    return selected(s, cohesion.contexts(s), _FIVE, CAP, ("family",))


@query("weighting_selected_test", _selected_sql({"ss4": 4, "ss2": 2}, CAP))
def _(spark, d):
    """The best family of each windowing by validation documents, applied to test documents."""
    s = comp(spark, d)
    return selected(s, cohesion.contexts(s), {"ss4": 4, "ss2": 2}, CAP)


_OVERLAP = {"sp": None, "ss6": 6, "ss4": 4, "ss2": 2}
CAPACITIES = (128, 512, 1024, 2048)


def _capacity_sql() -> str:
    parts: list[dict[str, str]] = [T.comp(), T.dots(), T.gold()]
    rows = []
    for c in CAPACITIES:
        for n, k in _OVERLAP.items():
            tag = f"{n}_{c}"
            parts += [T.windows(c, k, tag=tag), T.preds(tag), T.agg(T.WEIGHTS["linear"] if k else "1.0", tag, name=f"a_{tag}")]
            rows.append(f"SELECT {c} AS capacity, '{n}' AS windowing, tp, fp, fn, {T.RATES} FROM ({T.tally('p >= 0.5', src=f'a_{tag} JOIN gold USING (doc_id, idx)', where='WHERE ' + T.SPLIT.format('doc_id') + chr(32) + '= ' + repr('test'))})")
    return T.query(" UNION ALL ".join(rows), *parts)


@query("overlap_by_capacity_test", _capacity_sql())
def _(spark, d):
    """Single prediction and three strides at four capacities, on test documents: the gain from overlap shrinks as windows grow."""
    s = in_split(comp(spark, d), "test")
    table, y, out = cohesion.contexts(s), s.select("doc_id", "idx", "y"), []
    for c in CAPACITIES:
        for n, k in _OVERLAP.items():
            preds = cohesion.score_with(windows_of(s, k, c), table)
            dec = weights.decide(weights.aggregate(preds, weight_of("linear") if k else weights.uniform()))
            out.append(metrics.prf(dec, y).select(F.lit(c).alias("capacity"), F.lit(n).alias("windowing"), "tp", "fp", "fn", "precision", "recall", "f1"))
    return union(out)


# ---- all segmenters, tuned on validation and judged on test documents -----------------------------------


def tuned(probabilities: DataFrame, y: DataFrame, split: Column, above: bool = True) -> DataFrame:
    """(threshold, tp, fp, fn, precision, recall, f1) on test documents at the cut in 0.05 steps that is best on validation ones."""
    last = F.max("idx").over(Window.partitionBy("doc_id"))
    inner = y.select("doc_id", "idx", "y").withColumn("_last", last).filter("idx < _last").drop("_last")
    rows = probabilities.join(inner, ["doc_id", "idx"]).withColumn("part", split).filter("part <> 'train'")
    cuts = y.sparkSession.range(1, 20).select((F.col("id") / 20).alias("threshold"))
    hit = F.col("p") >= F.col("threshold") if above else F.col("p") < F.col("threshold")
    cells = metrics.rates(rows.crossJoin(F.broadcast(cuts)).withColumn("hit", hit.cast("int")).groupBy("threshold", "part").agg(*metrics.tallies()))
    best = cells.filter("part = 'val'").orderBy(F.desc("f1"), "threshold").limit(1).select("threshold")
    return cells.filter("part = 'test'").join(best, "threshold").select("threshold", "tp", "fp", "fn", "precision", "recall", "f1")


def headed(features: DataFrame, s: DataFrame) -> DataFrame:
    """(doc_id, idx, p) by a softmax head that is fitted on the training documents."""
    features = features.persist()
    train = in_split(features.join(s.select("doc_id", "idx", "y"), ["doc_id", "idx"]), "train").withColumn("mask", F.lit(1))
    return encoders.apply_head(features, encoders.fit_softmax(train)).select("doc_id", "idx", "p")


@query("segmenter_report_test")
def _(spark, d):
    """Every segmenter on the test composites, headings left out, thresholds from validation ones."""
    s = sentences.drop_headings(comp(spark, d)).persist()
    split, y = gold.split_of(F.col("doc_id")), s.select("doc_id", "idx", "y")
    table = cohesion.contexts(s)
    linear = weights.aggregate(cohesion.score_with(windows_of(s, STRIDE, CAP), table), weight_of("linear"))
    scored = {
        "overlapping windows, linear": linear,
        "single prediction": cohesion.score_with(windows_of(s, None, CAP), table).select("doc_id", "idx", "p"),
        "fixed windows, uniform": weights.aggregate(cohesion.score_with(Wn.members(Wn.form_fixed(s, 8, 4)), table), weights.uniform()),
        "recurrent stand-in": headed(B.recurrent(s), s),
        "hierarchical stand-in": headed(B.hierarchical(s), s),
    }
    out = [tuned(p, y, split).withColumn("segmenter", F.lit(n)) for n, p in scored.items()]
    sims = B.embedding_similarity(B.sentence_vectors(s, load(spark, d, "embeddings"))).withColumnRenamed("sim", "p")
    out.append(tuned(sims, y, split, above=False).withColumn("segmenter", F.lit("embedding tiling")))
    test, y = in_split(s, "test"), in_split(y, "test")
    decided_ = {
        "adaptive windows": B.adaptive_windows(test, CAP),
        "lexical tiling": B.lexical_tiling(test),
        "prompted, several at once": B.prompted(test),
        "prompted, one at a time": B.prompted(test, multi=False),
        "relatedness graph": B.relatedness_graph(test),
        "every twentieth": B.every_kth(test, 20),
        "all": B.constant(test, True),
        "none": B.constant(test, False),
    }
    cut = [metrics.prf(dec.select("doc_id", "idx", "is_break"), y).withColumns({"segmenter": F.lit(n), "threshold": F.lit(None).cast("double")}) for n, dec in decided_.items()]
    return union([*out, *cut]).select("segmenter", "threshold", "tp", "fp", "fn", "precision", "recall", "f1")


# ---- manual corpus: twelve chapters, nine to train, one to tune, two to test ------------------------------

VAL_CHAPTER, TEST_CHAPTERS = 9, (10, 11)


def chapter_split() -> Column:
    return F.when(F.col("doc_id") == VAL_CHAPTER, "val").when(F.col("doc_id").isin(*TEST_CHAPTERS), "test").otherwise("train")


def best_prompt(s: DataFrame, table: DataFrame, sizes=(12, 20, 30)) -> int:
    """The prompt size with the best F1 on the validation chapter; table: contexts of s."""
    val = s.filter(F.col("doc_id") == VAL_CHAPTER)
    f1 = [(metrics.prf(B.prompted(val, n, table=table).select("doc_id", "idx", "is_break"), val.select("doc_id", "idx", "y")).first().f1, -n) for n in sizes]
    return -max(f1)[1]


def spread(s: DataFrame) -> DataFrame:
    """s by stretches of its documents: a chapter grows with the corpus, and few tasks would have all of it."""
    return s.repartition("doc_id", F.floor((F.col("idx") - 1) / cohesion.STRETCH))


def manual_probabilities(s: DataFrame, table: DataFrame, book) -> dict[str, tuple[DataFrame, bool]]:
    """What the two chunkers with thresholds say of each sentence; whether high values are breaks. table: contexts of s; book: a codebook."""
    members = Wn.members(Wn.form_ss(s, 512, STRIDE).repartition("doc_id", "win"))
    ours = weights.aggregate(cohesion.score_with(members, table), weight_of("linear"))
    sims = B.long_similarity(s, book).withColumnRenamed("sim", "p")
    return {"overlapping windows": (ours, True), "embedding tiling": (sims, False)}


@query("manual_corpus_report")
def _(spark, d):
    """Precision, recall and F1 on the two test chapters of the method and two chunkers, each tuned on the validation chapter."""
    s = spread(gold.chapters(load(spark, d, "documents")).filter(chapter_split() != "train")).persist()
    table, book = cohesion.contexts(s, length=cohesion.STRETCH).persist(), B.codebook_of(load(spark, d, "embeddings"))
    out = [tuned(p, s, chapter_split(), above).withColumn("method", F.lit(n)) for n, (p, above) in manual_probabilities(s, table, book).items()]
    size, test = best_prompt(s, table), s.filter(chapter_split() == "test")
    cut = metrics.prf(B.prompted(test, size, table=table).select("doc_id", "idx", "is_break"), test.select("doc_id", "idx", "y"))
    out.append(cut.withColumns({"method": F.lit(f"prompted, {size} sentences"), "threshold": F.lit(None).cast("double")}))
    return union(out).select("method", "threshold", "tp", "fp", "fn", "precision", "recall", "f1")


def questions(s: DataFrame, n: int = 50) -> DataFrame:
    """(qid, doc_id, question, answer): n gold segments of at least three sentences; the first one asks for what follows it, up to three sentences."""
    own = metrics.segments(s.withColumn("is_break", F.col("y") == 1))
    parts = own.groupBy("doc_id", "chunk_id").agg(F.min("idx").alias("at"), F.transform(F.array_sort(F.collect_list(F.struct("idx", "text"))), lambda x: x["text"]).alias("t")).filter("size(t) >= 3")
    made = parts.select("doc_id", (F.col("doc_id") * (1 << 32) + F.col("at")).alias("qid"), F.col("t")[0].alias("question"), F.array_join(F.slice("t", 2, 3), " ").alias("answer"))
    return made.orderBy(F.md5(F.col("qid").cast("string")), "qid").limit(n)


def manual_chunks(s: DataFrame, book) -> dict[str, tuple[DataFrame, float]]:
    """Chunks of three chunkers with the same mean size, kept, and the seconds they took: the prompted one sets the size, the others' thresholds are moved to it.

    What a chunker says of the sentences is made once; its seconds and those of building chunks from it count, those of finding the threshold don't.
    """
    table, out = cohesion.contexts(s, length=cohesion.STRETCH), {}

    def timed(df: DataFrame) -> tuple[DataFrame, float]:
        df = df.persist()
        return df, metrics.seconds(df)

    def add(name: str, dec: DataFrame, spent: float) -> DataFrame:
        chunks, more = timed(K.build(s, dec))
        out[name] = chunks, spent + more
        return chunks

    said, spent = timed(B.prompted(s, table=table).select("doc_id", "idx", "is_break"))
    mean = add("prompted", said, spent).agg(F.avg("n_tok")).first()[0]
    for name, (p, above) in manual_probabilities(s, table, book).items():
        rising, spent = timed(p if above else p.select("doc_id", "idx", (1 - F.col("p")).alias("p")))
        cut = K.calibrate(rising, s, mean).first().threshold
        add(name, s.select("doc_id", "idx").join(rising, ["doc_id", "idx"], "left").select("doc_id", "idx", F.coalesce(F.col("p") >= cut, F.lit(False)).alias("is_break")), spent)
    return out


def answered(chunks: DataFrame, asked: DataFrame, book) -> DataFrame:
    """asked with the best chunk of each question (context), the answer's place among the best ten (rank, null if beyond), and the answer taken from it (span)."""
    held = chunks.select((F.col("doc_id") * (1 << 32) + F.col("first")).alias("chunk"), F.col("text").alias("context"))
    got = rag.top_chunk(rag.text_vectors(asked.select("qid", F.col("question").alias("text")), "qid", book), rag.text_vectors(held.select("chunk", F.col("context").alias("text")), "chunk", book), 10).persist()
    rows = got.select("qid", "chunk", "rank").join(held, "chunk").join(asked, "qid").withColumn("holds", F.contains("context", F.col("answer")))
    rank = rows.groupBy("qid").agg(F.min(F.when(F.col("holds"), F.col("rank"))).alias("found_at"))
    return rag.answer_spans(rows.filter("rank = 1").join(rank, "qid"))


@query("qa_by_chunker")
def _(spark, d):
    """One retrieved chunk answers fifty questions of the test chapters, for three chunkers with equal mean size of chunks."""
    s = spread(gold.chapters(load(spark, d, "documents")).filter(F.col("doc_id").isin(*TEST_CHAPTERS))).persist()
    asked, book, out = questions(s).persist(), B.codebook_of(load(spark, d, "embeddings")), []
    for name, (chunks, spent) in manual_chunks(s, book).items():
        size = chunks.agg(F.avg("n_tok")).first()[0]
        rows = rag.embed_match(rag.grade(answered(chunks, asked, book)), book)
        prompt = F.size(F.split(rag.build_prompt(F.col("question"), F.col("context")), " "))
        out.append(rows.agg(F.lit(name).alias("chunker"), F.count(F.lit(1)).alias("asked"), F.round(F.avg(F.contains("context", F.col("answer")).cast("double")), 4).alias("hit_at_1"), F.round(F.avg(F.coalesce(1 / F.col("found_at"), F.lit(0.0))), 4).alias("mrr"), *(F.round(F.avg(c), 4).alias(c) for c in ("overlap_judge", "embed_match", "rouge_l")), F.round(F.avg(prompt), 1).alias("prompt_words"), F.lit(round(size, 1)).alias("chunk_tokens"), F.lit(round(spent, 2)).alias("chunking_seconds")))
    return union(out)


# ---- encoder: accuracy beside speed, and fine-tuning from one corpus to others -----------------------------


def window_input(s: DataFrame, mem: DataFrame, codebook: DataFrame | B.Codebook, capacity: int) -> DataFrame:
    return encoders.window_tokens(mem, s, len(codebook) if isinstance(codebook, B.Codebook) else codebook.count(), capacity)


def training(book: B.Codebook, s: DataFrame, capacity: int, attention: str) -> DataFrame:
    """Rows (x, y, mask) of the training documents of s, over the windows that share one sentence, their last sentence masked."""
    train = in_split(s, "train")
    rows = Wn.training_rows(train, capacity)
    return encoders.frozen_features(window_input(train, rows, book, capacity), book, attention).join(rows, ["doc_id", "win", "idx"]).select("x", "y", "mask")


def predict(book: B.Codebook, s: DataFrame, heads: list, capacity: int, stride: int | None, attention: str) -> DataFrame:
    """(doc_id, win, idx, pos, m, p0, p1 ..) by the encoder and some heads."""
    mem = Wn.members(Wn.form_ss(s, capacity, stride) if stride else Wn.form_sp(s, capacity))
    scored = encoders.frozen_scores(window_input(s, mem, book, capacity), book, heads, attention)
    return scored if stride else Wn.deferred(mem.select("doc_id", "win", "idx", "n", "is_last").join(scored, ["doc_id", "win", "idx"])).drop("n", "is_last")


def encoder_rates(book: B.Codebook, s: DataFrame, heads: list, capacity: int, stride: int | None, attention: str, weight: Column) -> list[DataFrame]:
    """What tuned gives for each head. Windows are encoded once, for all heads and for both splits."""
    kept = in_split(s, "val", "test")
    preds = predict(book, kept, heads, capacity, stride, attention).withColumn("_w", weight)
    each = preds.groupBy("doc_id", "idx").agg(*(weights.tidy(F.sum(F.col("_w") * F.col(f"p{h}")) / F.sum("_w")).alias(f"p{h}") for h in range(len(heads)))).persist()
    return [tuned(each.select("doc_id", "idx", F.col(f"p{h}").alias("p")), kept.select("doc_id", "idx", "y"), gold.split_of(F.col("doc_id"))) for h in range(len(heads))]


@query("encoder_overlap_test")
def _(spark, d):
    """F1 on test documents and documents a minute, of encoder presets by windowing: median of three runs after a first one."""
    s, out, book = comp(spark, d).persist(), [], B.codebook_of(load(spark, d, "embeddings"))
    test = in_split(s, "test").persist()
    n = test.select("doc_id").distinct().count()
    for preset in ("short512b", "long2048"):
        capacity, attention = encoders.BACKBONES[preset]
        head = encoders.fit_softmax(training(book, s, capacity, attention))
        for form, k in {"sp": None, "ss6": 6, "ss3": 3}.items():
            runs = sorted(metrics.docs_per_minute(predict(book, test, [head], capacity, k, attention), n) for _ in range(4))
            row = encoder_rates(book, s, [head], capacity, k, attention, weight_of("linear") if k else weights.uniform())[0]
            tokens = Wn.work(Wn.form_ss(test, capacity, k) if k else Wn.form_sp(test, capacity), test, capacity).first().tokens
            out.append(row.select(F.lit(preset).alias("backbone"), F.lit(form).alias("windowing"), "threshold", "precision", "recall", "f1", F.lit(round((runs[1] + runs[2]) / 2, 1)).alias("docs_per_minute"), F.lit(int(tokens)).alias("tokens")))
    return union(out)


def domain(spark, d, name: str) -> DataFrame:
    """(doc_id, idx, text, n_tok, y) of one of two domains: articles of web pages, or conversations."""
    rows = gold.page_gold(load(spark, d, "pages")) if name == "pages" else gold.turn_gold(load(spark, d, "conversations"))
    return sentences.count_tokens(rows)


@query("fine_tuned_domains")
def _(spark, d):
    """A head from composites, before and after fine-tuning on each of two domains, and one fitted on the domain alone; test documents."""
    book, out = B.codebook_of(load(spark, d, "embeddings")), []
    first = encoders.fit_softmax(training(book, comp(spark, d).persist(), 512, "full"))
    for name in ("pages", "conversations"):
        s = domain(spark, d, name).persist()
        rows = training(book, s, 512, "full").persist()
        heads = {"composites alone": first, "then the domain": encoders.fit_softmax(rows, first), "domain alone": encoders.fit_softmax(rows)}
        rows.unpersist()
        for how, rated in zip(heads, encoder_rates(book, s, list(heads.values()), 512, 4, "full", weight_of("linear")), strict=True):
            out.append(rated.withColumns({"domain": F.lit(name), "head": F.lit(how)}))
    return union(out).select("domain", "head", "threshold", "tp", "fp", "fn", "precision", "recall", "f1")


for _name in ("pages", "conversations"):

    @query(f"segmented_{_name}")
    def _(spark, d, name=_name):
        """Chunks of a domain's documents by the reference scorer."""
        s = domain(spark, d, name)
        return K.build(s, decided(s))


@query("marker_vectors")
def _(spark, d):
    """The vectors of sentence markers, by place."""
    s, book = comp(spark, d), load(spark, d, "embeddings")
    made = encoders.frozen_features(window_input(s, Wn.members(Wn.form_sp(s, CAP)), book, CAP), book)
    return made.select("doc_id", "win", "idx", F.transform("x", lambda v: F.round(v, 6)).alias("x"))


@query("prompted_paragraphs")
def _(spark, d):
    """The original prompted chunker: paragraphs, one output a call."""
    lines = load(spark, d, "documents").select("doc_id", F.posexplode(F.split("text", "\n")).alias("par", "text"))
    s = sentences.count_tokens(sentences.split_sentences(lines))
    order = F.row_number().over(Window.partitionBy("doc_id").orderBy("par", "idx"))
    return B.prompted_paragraphs(s.withColumn("n", order).select("doc_id", F.col("n").alias("idx"), "text", "n_tok", "par"))


@query("call_costs")
def _(spark, d):
    """What prompted chunkers would cost at a price for a call and for a token."""
    s, out = comp(spark, d), []
    for name, multi in (("several at once", True), ("one at a time", False)):
        per = B.prompted(s, multi=multi).groupBy("doc_id").agg(F.max("calls").alias("calls"), F.max("prompt_tokens").alias("tokens"))
        out.append(per.agg(F.lit(name).alias("prompted"), F.sum("calls").alias("calls"), F.sum("tokens").alias("tokens")).withColumn("cost", F.round(metrics.call_cost(F.col("calls"), F.col("tokens"), 0.0, 2.5e-6), 6)))
    return union(out)


# ---- leakage ----------------------------------------------------------------------------------------------


@query("split_by_text", f"SELECT doc_id, {T.SPLIT.format('text')} AS part FROM documents WHERE text IS NOT NULL")
def _(spark, d):
    """Splits by the text, so exact copies are on one side."""
    docs = load(spark, d, "documents").filter("text is not null")
    return docs.select("doc_id", gold.split_of(F.col("text")).alias("part"))


@query("documents_without_copies")
def _(spark, d):
    """Documents left when of each text, and of each pair of near copies, the later one is gone."""
    return gold.without_copies(load(spark, d, "documents")).select("doc_id", gold.split_of(F.col("text")).alias("part"))
