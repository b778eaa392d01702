"""The registered queries: one for each method, baseline, measure and experiment workload, with SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..operators import baselines as B
from ..operators import chunks as K
from ..operators import cohesion, gold, metrics, rag, sentences, weights
from ..operators import windows as Wn
from ..sources.tables import load
from . import twin as T

CAP, STRIDE = 128, 4
#: Probability from which on the reference scorer's sentences end a segment.
CUT = 0.5

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


# ---- inputs --------------------------------------------------------------------------------------


def doc_sents(spark, d) -> DataFrame:
    return sentences.count_tokens(sentences.split_sentences(load(spark, d, "documents").select("doc_id", "text")))


def comp(spark, d, mix="roundrobin") -> DataFrame:
    return gold.compose(load(spark, d, "documents"), mix)


def preds_of(sents: DataFrame, stride: int | None = STRIDE, capacity: int = CAP) -> DataFrame:
    wins = Wn.form_ss(sents, capacity, stride) if stride else Wn.form_sp(sents, capacity)
    mem = Wn.members(wins)
    return cohesion.score(mem if stride else Wn.deferred(mem), sents)


def weight_of(family: str):
    pos, m = F.col("pos"), F.col("m")
    return {"uniform": weights.uniform(), "linear": weights.linear(pos, m), "poly": weights.polynomial(pos, m)}[family]


def val_preds(sents: DataFrame, preds: DataFrame) -> DataFrame:
    """Validation predictions with labels, without each document's last sentence."""
    last = F.max("idx").over(Window.partitionBy("doc_id"))
    y = sents.select("doc_id", "idx", "y").withColumn("_last", last).filter("idx < _last").drop("_last")
    return preds.filter(gold.split_of(F.col("doc_id")) == "val").join(y, ["doc_id", "idx"])


def loss_family(sents: DataFrame, preds: DataFrame) -> DataFrame:
    """preds with w, the loss-based weight estimated on the validation split."""
    comp_ = weights.complement(weights.position_loss(val_preds(sents, preds)))
    table = weights.loss_weights(comp_, preds.select("m").distinct())
    return preds.join(F.broadcast(table), ["m", "pos"])


def decided(sents: DataFrame, family: str = "linear", stride: int | None = STRIDE, capacity: int = CAP) -> DataFrame:
    preds = preds_of(sents, stride, capacity)
    if family == "loss":
        return weights.decide(weights.aggregate(loss_family(sents, preds), F.col("w")), CUT)
    return weights.decide(weights.aggregate(preds, weight_of(family)), CUT)


BASE = (T.comp(), T.windows(CAP, STRIDE), T.dots(), T.preds(), T.gold())
HIT = f"p >= {CUT}"

# ---- text preparation ----------------------------------------------------------------------------


@query("sentences_flat", T.query("SELECT doc_id, idx, text FROM sents", T.sents()))
def _(spark, d):
    return sentences.split_sentences(load(spark, d, "documents").select("doc_id", "text"))


@query("token_counts", T.query("SELECT doc_id, idx, n_tok, CAST(len(list_filter(string_split(text, ' '), lambda w: w <> '')) AS INTEGER) AS n_words, least(n_tok, 125) + 1 AS cost FROM sents", T.sents()))
def _(spark, d):
    s = doc_sents(spark, d)
    return s.select("doc_id", "idx", "n_tok", F.size(sentences.words(F.col("text"))).alias("n_words"), sentences.cost(CAP).alias("cost"))


@query("header_dropped", T.query("SELECT doc_id, CAST(row_number() OVER (PARTITION BY doc_id ORDER BY idx) AS INTEGER) AS idx, text FROM sents WHERE NOT (NOT regexp_matches(text, '[.!?]$') AND (len(list_filter(string_split(text, ' '), lambda w: w <> '')) <= 8 OR contains(text, ' | ')))", T.sents()))
def _(spark, d):
    return sentences.drop_headings(sentences.split_sentences(load(spark, d, "documents").select("doc_id", "text")))


@query("hashed_tokens", T.query("SELECT doc_id, idx, CAST(generate_subscripts(w, 1) AS INTEGER) AS at, CAST('0x' || substr(md5(lower(unnest(w))), 1, 8) AS BIGINT) % 50000 AS token FROM (SELECT doc_id, idx, list_filter(string_split(text, ' '), lambda w: w <> '') AS w FROM sents)", T.sents()))
def _(spark, d):
    s = sentences.split_sentences(load(spark, d, "documents").select("doc_id", "text"))
    rows = s.select("doc_id", "idx", F.posexplode(sentences.words(F.col("text"))).alias("i", "w"))
    return rows.select("doc_id", "idx", (F.col("i") + 1).alias("at"), sentences.hash_token(F.col("w"), 50_000).alias("token"))


@query("encoded_windows")
def _(spark, d):
    s = doc_sents(spark, d)
    mem = Wn.members(Wn.form_ss(s, CAP, STRIDE)).join(s.select("doc_id", "idx", "text"), ["doc_id", "idx"])
    return sentences.encode_windows(mem, 50_000, CAP)


# ---- documents with known boundaries -----------------------------------------------------------

for _mix in ("roundrobin", "hash", "english"):

    @query("gold_composites" + ("" if _mix == "roundrobin" else f"_{_mix}"), T.query("SELECT doc_id, idx, text, y, member, n_tok FROM sents", T.comp(_mix)))
    def _(spark, d, mix=_mix):
        return comp(spark, d, mix)


def _nested_gold(source: str, key: str, part: str) -> str:
    return T.query(f"SELECT {key} AS doc_id, CAST(row_number() OVER (PARTITION BY {key} ORDER BY {part}, idx) AS INTEGER) AS idx, text, CAST(idx = max(idx) OVER (PARTITION BY {key}, {part}) AS INTEGER) AS y FROM g1", {"g0": source, "g1": T.split("g0", f"{key}, {part}")})


@query("gold_paragraphs", _nested_gold("SELECT doc_id, generate_subscripts(ls, 1) AS line, unnest(ls) AS text FROM (SELECT doc_id, string_split(text, chr(10)) AS ls FROM documents)", "doc_id", "line"))
def _(spark, d):
    return gold.paragraph_gold(load(spark, d, "documents").select("doc_id", "text"))


@query("gold_turns", _nested_gold("SELECT conv_id, turn, text FROM conversations", "conv_id", "turn"))
def _(spark, d):
    return gold.turn_gold(load(spark, d, "conversations"))


@query("gold_pages")
def _(spark, d):
    return gold.page_gold(load(spark, d, "pages"))


@query("gold_planted", "SELECT doc_id, item_id, CAST(instr(d.text, b.text) AS INTEGER) AS first_char, CAST(instr(d.text, b.text) + length(b.text) - 1 AS INTEGER) AS last_char FROM documents d JOIN benchmark b ON contains(d.text, b.text)")
def _(spark, d):
    return gold.planted_gold(load(spark, d, "documents"), load(spark, d, "benchmark"))


_CHAPTERS = {
    "h0": "SELECT doc_id, CAST(regexp_extract(source, '([0-9]+)$', 1) AS BIGINT) AS chapter, text FROM documents",
    "h2": "SELECT chapter, doc_id AS place, text FROM h0 WHERE chapter < 12",
    "h3": T.split("h2", "chapter, place"),
    "sents": f"SELECT chapter AS doc_id, CAST(row_number() OVER (PARTITION BY chapter ORDER BY place, idx) AS INTEGER) AS idx, text, CAST(idx = max(idx) OVER (PARTITION BY chapter, place) AS INTEGER) AS y, CAST({T.TOK.format('text')} AS INTEGER) AS n_tok FROM h3",
}


@query("gold_chapters", T.query("SELECT * FROM sents", _CHAPTERS))
def _(spark, d):
    return gold.chapters(load(spark, d, "documents"))


@query("split_assignment", f"SELECT doc_id, {T.SPLIT.format('doc_id')} AS part FROM documents")
def _(spark, d):
    return load(spark, d, "documents").select("doc_id", gold.split_of(F.col("doc_id")).alias("part"))


@query("sampled_docs", "SELECT doc_id, lang FROM documents ORDER BY md5(CAST(doc_id AS VARCHAR)), doc_id LIMIT 100")
def _(spark, d):
    return gold.sample_docs(load(spark, d, "documents").select("doc_id", "lang"), 100)


@query("exact_copies", "SELECT md5(text) AS text_md5, count(*) AS copies, min(doc_id) AS first_doc FROM documents GROUP BY 1 HAVING count(*) > 1")
def _(spark, d):
    return gold.exact_copies(load(spark, d, "documents"))


@query("near_copies")
def _(spark, d):
    return gold.near_copies(load(spark, d, "documents"))


# ---- windows -----------------------------------------------------------------------------------


@query("window_stops", T.query("SELECT * FROM lim", T.sents(), T.limits(CAP)))
def _(spark, d):
    return Wn.limits(doc_sents(spark, d), CAP)


@query("windows_sp", T.query("SELECT * FROM win", T.sents(), T.windows(CAP, None)))
def _(spark, d):
    return Wn.form_sp(doc_sents(spark, d), CAP)


@query("members_sp", T.query("SELECT doc_id, win, idx, pos, m, n, is_last FROM mem", T.sents(), T.windows(CAP, None)))
def _(spark, d):
    return Wn.deferred(Wn.members(Wn.form_sp(doc_sents(spark, d), CAP)))


for _k in (2, 3, 4, 6):

    @query(f"windows_ss{_k}", T.query("SELECT * FROM win", T.sents(), T.windows(CAP, _k)))
    def _(spark, d, k=_k):
        return Wn.form_ss(doc_sents(spark, d), CAP, k)


@query("windows_ss4_t512", T.query("SELECT * FROM win", T.sents(), T.windows(512, 4)))
def _(spark, d):
    return Wn.form_ss(doc_sents(spark, d), 512, 4)


@query("windows_gap_docs", T.query("SELECT DISTINCT doc_id FROM win WHERE stop < n AND stop - start + 1 < 4", T.sents(), T.windows(CAP, STRIDE)))
def _(spark, d):
    return Wn.gap_documents(doc_sents(spark, d), CAP, STRIDE)


@query("windows_fixed", T.query("SELECT doc_id, CAST(row_number() OVER (PARTITION BY doc_id ORDER BY start) AS INTEGER) AS win, start, least(start + 7, n) AS stop, n FROM (SELECT doc_id, n, CAST(unnest(range(1, n + 1, 4)) AS INTEGER) AS start FROM (SELECT doc_id, max(idx) AS n FROM sents GROUP BY doc_id)) WHERE start = 1 OR start - 4 + 7 < n", T.sents()))
def _(spark, d):
    return Wn.form_fixed(doc_sents(spark, d), 8, 4)


@query("windows_adaptive")
def _(spark, d):
    return B.adaptive_windows(comp(spark, d), CAP)


@query("members_ss4", T.query("SELECT doc_id, win, idx, pos, m, n, is_last FROM mem", T.sents(), T.windows(CAP, STRIDE)))
def _(spark, d):
    return Wn.members(Wn.form_ss(doc_sents(spark, d), CAP, STRIDE))


@query("coverage_ss4", T.query("SELECT doc_id, idx, count(*) AS predictions, min(idx - pos + 1) AS sees_from, max(idx - pos + m) AS sees_to FROM mem GROUP BY doc_id, idx", T.sents(), T.windows(CAP, STRIDE)))
def _(spark, d):
    return Wn.coverage(Wn.members(Wn.form_ss(doc_sents(spark, d), CAP, STRIDE)))


@query("training_rows_mask", T.query("SELECT doc_id, win, idx, y, CASE WHEN is_last AND NOT (m = 1 AND idx < n) THEN 0 ELSE 1 END AS mask FROM memall JOIN sents USING (doc_id, idx)", T.comp(), T.windows(CAP, None)))
def _(spark, d):
    return Wn.training_rows(comp(spark, d), CAP)


_WORK = "SELECT '{0}' AS form, count(*) AS windows, CAST(sum(m) AS BIGINT) AS member_rows, CAST(sum(t) AS BIGINT) AS tokens, CAST(sum(t * t) AS BIGINT) AS tokens_squared FROM (SELECT doc_id, win, sum(least(n_tok, 125) + 1) + 2 AS t, count(*) AS m FROM mem{0}{1} JOIN sents USING (doc_id, idx) GROUP BY doc_id, win)"


@query("work_counters", T.query(" UNION ALL ".join([_WORK.format("sp", "all"), *(_WORK.format(f"ss{k}", "") for k in (6, 4, 2))]), T.sents(), T.windows(CAP, None, tag="sp"), *(T.windows(CAP, k, tag=f"ss{k}") for k in (6, 4, 2))))
def _(spark, d):
    s = doc_sents(spark, d)
    forms = {"sp": Wn.form_sp(s, CAP)} | {f"ss{k}": Wn.form_ss(s, CAP, k) for k in (6, 4, 2)}
    out = None
    for name, wins in forms.items():
        row = Wn.work(wins, s, CAP).select(F.lit(name).alias("form"), "windows", "member_rows", "tokens", "tokens_squared")
        out = row if out is None else out.unionByName(row)
    return out


# ---- scores, weights, combination -----------------------------------------------------------------


@query("cohesion_predictions", T.query("SELECT doc_id, win, idx, pos, m, p FROM pred", *BASE))
def _(spark, d):
    return preds_of(comp(spark, d)).select("doc_id", "win", "idx", "pos", "m", "p")


for _name, _f, _expr in (("uniform", lambda p, m: weights.uniform(), T.WEIGHTS["uniform"]), ("linear", weights.linear, T.WEIGHTS["linear"]), ("poly", weights.polynomial, T.WEIGHTS["poly"])):

    @query(f"weights_{_name}", f"SELECT m, pos, round(CAST({_expr} AS DOUBLE), 6) AS w FROM (SELECT m, CAST(unnest(range(1, m + 1)) AS INTEGER) AS pos FROM (SELECT CAST(unnest(range(1, 31)) AS INTEGER) AS m))")
    def _(spark, d, f=_f):
        rows = spark.range(1, 31).select(F.col("id").cast("int").alias("m")).select("m", F.explode(F.sequence(F.lit(1), F.col("m"))).alias("pos"))
        return rows.select("m", "pos", F.round(f(F.col("pos"), F.col("m")), 6).alias("w"))


@query("weights_loss", T.query("SELECT m, pos, w FROM lw", *BASE, T.position_loss(), T.loss_weights("SELECT CAST(30 AS INTEGER) AS m")))
def _(spark, d):
    s = comp(spark, d)
    loss = weights.complement(weights.position_loss(val_preds(s, preds_of(s))))
    return weights.loss_weights(loss, spark.range(1).select(F.lit(30).alias("m")))


@query("position_loss_ss4", T.query("SELECT side, dist, avg_loss, n FROM pl", *BASE, T.position_loss()))
def _(spark, d):
    s = comp(spark, d)
    return weights.position_loss(val_preds(s, preds_of(s)))


@query("loss_complement", T.query("SELECT side, dist, avg_loss, n, c FROM comp", *BASE, T.position_loss()))
def _(spark, d):
    s = comp(spark, d)
    return weights.complement(weights.position_loss(val_preds(s, preds_of(s))))


@query("mean_bce", T.query(f"SELECT round(avg({T.LOSS}), 6) AS mean_bce, count(*) AS n FROM pred JOIN gold USING (doc_id, idx) WHERE {T.SPLIT.format('doc_id')} = 'val'", *BASE))
def _(spark, d):
    s = comp(spark, d)
    return val_preds(s, preds_of(s)).agg(F.round(F.avg(weights.cross_entropy(F.col("p"), F.col("y"))), 6).alias("mean_bce"), F.count(F.lit(1)).alias("n"))


_SIZES = "SELECT DISTINCT m FROM mem"
_LOSS = (T.position_loss(), T.loss_weights(_SIZES), {"predw": "SELECT pred.*, lw.w FROM pred JOIN lw USING (m, pos)"})

for _name in ("uniform", "linear", "poly"):

    @query(f"aggregated_{_name}", T.query("SELECT doc_id, idx, p FROM agg", *BASE, T.agg(T.WEIGHTS[_name])))
    def _(spark, d, name=_name):
        return weights.aggregate(preds_of(comp(spark, d)), weight_of(name))


@query("aggregated_loss", T.query("SELECT doc_id, idx, p FROM agg", *BASE, *_LOSS, T.agg("w", src="predw")))
def _(spark, d):
    s = comp(spark, d)
    return weights.aggregate(loss_family(s, preds_of(s)), F.col("w"))


@query("aggregated_raw_sum", T.query("SELECT doc_id, idx, p FROM agg", *BASE, T.agg(T.WEIGHTS["linear"], raw=True)))
def _(spark, d):
    return weights.aggregate(preds_of(comp(spark, d)), weight_of("linear"), normalize=False)


for _name, _expr in (("max", "max(p)"), ("min", "min(p)"), ("vote", f"round(avg(CAST(p >= {CUT} AS DOUBLE)), 6)"), ("center", "arg_max(p, least(pos - 1, m - pos) * 100000 - win)")):

    @query(f"aggregated_{_name}", T.query(f"SELECT doc_id, idx, {_expr} AS p FROM pred GROUP BY doc_id, idx", *BASE))
    def _(spark, d, name=_name):
        return weights.combine(preds_of(comp(spark, d)), name, CUT)


@query("single_prediction", T.query("SELECT doc_id, idx, p FROM pred", T.comp(), T.windows(CAP, None), T.dots(), T.preds()))
def _(spark, d):
    return preds_of(comp(spark, d), None).select("doc_id", "idx", "p")


@query("decisions", T.query(f"SELECT doc_id, idx, p, {HIT} AS is_break FROM agg", *BASE, T.agg(T.WEIGHTS["linear"])))
def _(spark, d):
    return decided(comp(spark, d))


# ---- choice on validation data ------------------------------------------------------------------


@query("best_threshold", T.query(f"SELECT threshold, tp, fp, fn, {T.RATES} FROM (SELECT threshold, sum(CAST(y = 1 AND p >= threshold AS BIGINT))::BIGINT AS tp, sum(CAST(y = 0 AND p >= threshold AS BIGINT))::BIGINT AS fp, sum(CAST(y = 1 AND p < threshold AS BIGINT))::BIGINT AS fn FROM agg JOIN gold USING (doc_id, idx), (SELECT unnest(range(1, 50)) * 2 / 100.0::DOUBLE AS threshold) WHERE {T.SPLIT.format('doc_id')} = 'val' GROUP BY threshold) ORDER BY f1 DESC, threshold LIMIT 1", *BASE, T.agg(T.WEIGHTS["linear"])))
def _(spark, d):
    s = comp(spark, d)
    rows = val_preds(s, weights.aggregate(preds_of(s), weight_of("linear")))
    grid = spark.range(1, 50).select((F.col("id") * 2 / F.lit(100.0)).alias("threshold"))
    hits = rows.crossJoin(F.broadcast(grid)).withColumn("hit", (F.col("p") >= F.col("threshold")).cast("int"))
    return metrics.rates(hits.groupBy("threshold").agg(*metrics.tallies())).orderBy(F.desc("f1"), "threshold").limit(1)


def families(rows: DataFrame, ramps=(1, 2, 3, 5, 8), powers=(0.5, 2.0, 3.0), floors=(0.01, 0.05, 0.1, 0.3)) -> DataFrame:
    """One pass over predictions for a whole grid of weights: (family, ramp, degree, eps, doc_id, idx, p)."""
    spark = rows.sparkSession
    grid = [("uniform", 1, 1.0, 1.0)] + [("linear", r, 1.0, e) for r in ramps for e in floors] + [("poly", r, q, e) for r in ramps for q in powers for e in floors]
    table = spark.createDataFrame(grid, "family string, ramp int, degree double, eps double")
    both = rows.crossJoin(F.broadcast(table))
    share = F.least(weights.edge(F.col("pos"), F.col("m")), F.col("ramp")) / F.col("ramp").cast("double")
    w = F.col("eps") + (1 - F.col("eps")) * (1 - F.pow(1 - share, F.col("degree")))
    keys = ["family", "ramp", "degree", "eps"]
    return both.groupBy(*keys, "doc_id", "idx").agg(F.max("y").alias("y"), weights.tidy(F.sum(w * F.col("p")) / F.sum(w)).alias("p"))


_GRID = "SELECT 'uniform' AS family, 1 AS ramp, 1.0::DOUBLE AS degree, 1.0::DOUBLE AS eps UNION ALL SELECT 'linear', r, 1.0, e FROM (SELECT unnest([1, 2, 3, 5, 8]) AS r), (SELECT unnest([0.01, 0.05, 0.1, 0.3]::DOUBLE[]) AS e) UNION ALL SELECT 'poly', r, q, e FROM (SELECT unnest([1, 2, 3, 5, 8]) AS r), (SELECT unnest([0.5, 2.0, 3.0]::DOUBLE[]) AS q), (SELECT unnest([0.01, 0.05, 0.1, 0.3]::DOUBLE[]) AS e)"
_GW = "(eps + (1 - eps) * (1 - pow(1 - least(least(pos - 1, m - pos), ramp) / ramp::DOUBLE, degree)))"


@query("best_weighting", T.query(f"SELECT family, ramp, degree, eps, tp, fp, fn, {T.RATES} FROM gt ORDER BY f1 DESC, family, ramp, degree, eps LIMIT 10", *BASE, {"grid": _GRID, "ga": f"SELECT family, ramp, degree, eps, doc_id, idx, max(y) AS y, round(sum({_GW} * p) / sum({_GW}) + 1e-10, 6) AS p FROM pred JOIN gold USING (doc_id, idx), grid WHERE {T.SPLIT.format('doc_id')} = 'val' GROUP BY ALL", "gt": T.tally(HIT, "family, ramp, degree, eps", "ga")}))
def _(spark, d):
    s = comp(spark, d)
    hits = families(val_preds(s, preds_of(s))).withColumn("hit", (F.col("p") >= CUT).cast("int"))
    keys = ["family", "ramp", "degree", "eps"]
    return metrics.rates(hits.groupBy(*keys).agg(*metrics.tallies())).orderBy(F.desc("f1"), *keys).limit(10)


# ---- accuracy ----------------------------------------------------------------------------------


@query("prf_overall", T.query(f"SELECT *, {T.RATES} FROM ({T.tally(HIT)})", *BASE, T.agg(T.WEIGHTS["linear"])))
def _(spark, d):
    s = comp(spark, d)
    return metrics.prf(decided(s), s.select("doc_id", "idx", "y"))


_LANG = {"judged": f"SELECT a.doc_id, a.idx, a.p, g.y, o.lang, o.source FROM agg a JOIN gold g USING (doc_id, idx) JOIN sents s USING (doc_id, idx) JOIN documents o ON o.doc_id = s.member"}


@query("prf_by_lang_cube", T.query(f"SELECT lang, source, tp, fp, fn, {T.RATES} FROM ({T.tally(HIT, 'lang, source', 'judged').replace('GROUP BY lang, source', 'GROUP BY CUBE (lang, source)')})", *BASE, T.agg(T.WEIGHTS["linear"]), _LANG))
def _(spark, d):
    s = comp(spark, d)
    rows = metrics.judged(decided(s), s.select("doc_id", "idx", "y", "member")).join(load(spark, d, "documents").select(F.col("doc_id").alias("member"), "lang", "source"), "member")
    return metrics.rates(rows.cube("lang", "source").agg(*metrics.tallies()))


@query("prf_by_label_rollup", T.query(f"SELECT quality, toxic, tp, fp, fn, {T.RATES} FROM ({T.tally(HIT, 'quality, toxic', 'jl').replace('GROUP BY quality, toxic', 'GROUP BY ROLLUP (quality, toxic)')})", *BASE, T.agg(T.WEIGHTS["linear"]), {"jl": "SELECT a.p, g.y, l.quality, l.toxic FROM agg a JOIN gold g USING (doc_id, idx) JOIN sents s USING (doc_id, idx) JOIN labels l ON l.doc_id = s.member"}))
def _(spark, d):
    s = comp(spark, d)
    rows = metrics.judged(decided(s), s.select("doc_id", "idx", "y", "member")).join(load(spark, d, "labels").withColumnRenamed("doc_id", "member"), "member")
    return metrics.rates(rows.rollup("quality", "toxic").agg(*metrics.tallies()))


def _forms(names: list[str], families_: tuple[str, ...], strides: dict[str, int | None], mix: str = "roundrobin") -> str:
    parts: list[dict[str, str]] = [T.comp(mix), T.dots(), T.gold()]
    rows = []
    for n in names:
        k = strides[n]
        parts += [T.windows(CAP, k, tag=n), T.preds(n)]
        if "loss" in families_:
            parts += [T.position_loss(n), T.loss_weights(f"SELECT DISTINCT m FROM mem{n}", n), {f"pw{n}": f"SELECT pred{n}.*, lw{n}.w FROM pred{n} JOIN lw{n} USING (m, pos)"}]
        for f in families_ if k else ("uniform",):
            parts.append(T.agg("w", src=f"pw{n}", name=f"a_{n}_{f}") if f == "loss" else T.agg(T.WEIGHTS[f], n, name=f"a_{n}_{f}"))
            rows.append(f"SELECT '{n}' AS windowing, '{f}' AS weighting, tp, fp, fn, {T.RATES} FROM ({T.tally(HIT, src=f'a_{n}_{f} JOIN gold USING (doc_id, idx)')})")
    return T.query(" UNION ALL ".join(rows), *parts)


def ablation(spark, d, strides: dict[str, int | None], families_: tuple[str, ...], mix: str = "roundrobin", capacity: int = CAP) -> DataFrame:
    """(windowing, weighting, tp, fp, fn, precision, recall, f1): predictions of a windowing are made once for all weightings."""
    s = comp(spark, d, mix)
    y = s.select("doc_id", "idx", "y")
    out = None
    for n, k in strides.items():
        preds = preds_of(s, k, capacity)
        columns = [weights.tidy(F.sum(weight_of(f) * F.col("p")) / F.sum(weight_of(f))).alias(f) for f in (families_ if k else ("uniform",)) if f != "loss"]
        if "loss" in families_ and k:
            preds = loss_family(s, preds)
            columns.append(weights.tidy(F.sum(F.col("w") * F.col("p")) / F.sum("w")).alias("loss"))
        each = preds.groupBy("doc_id", "idx").agg(*columns)
        used = [c for c in each.columns if c not in ("doc_id", "idx")]
        long_ = each.select("doc_id", "idx", F.explode(F.array(*(F.struct(F.lit(c).alias("weighting"), F.col(c).alias("p")) for c in used))).alias("s")).select("doc_id", "idx", "s.weighting", (F.col("s.p") >= CUT).alias("is_break"))
        last = y.withColumn("_last", F.max("idx").over(Window.partitionBy("doc_id"))).filter("idx < _last").drop("_last")
        rows = last.join(long_, ["doc_id", "idx"]).withColumn("hit", F.col("is_break").cast("int")).groupBy("weighting").agg(*metrics.tallies())
        part = metrics.rates(rows).select(F.lit(n).alias("windowing"), "weighting", "tp", "fp", "fn", "precision", "recall", "f1")
        out = part if out is None else out.unionByName(part)
    return out


_OVERLAP = {"sp": None, "ss6": 6, "ss4": 4, "ss2": 2}
_STRIDES = {f"ss{k}": k for k in (2, 3, 4, 5, 6)}


@query("overlap_ablation", _forms(list(_OVERLAP), ("uniform", "linear"), _OVERLAP))
def _(spark, d):
    return ablation(spark, d, _OVERLAP, ("uniform", "linear"))


for _mix in ("hash", "english"):

    @query(f"overlap_ablation_{_mix}", _forms(list(_OVERLAP), ("uniform", "linear"), _OVERLAP, _mix))
    def _(spark, d, mix=_mix):
        return ablation(spark, d, _OVERLAP, ("uniform", "linear"), mix)


@query("weighting_ablation", _forms(list(_STRIDES), ("uniform", "linear", "poly", "loss"), _STRIDES))
def _(spark, d):
    return ablation(spark, d, _STRIDES, ("uniform", "linear", "poly", "loss"))


@query("relative_gain", T.query(f"SELECT round((a.f1 - b.f1) / b.f1, 6) AS gain FROM (SELECT {T.RATES} FROM ({T.tally(HIT)})) a, (SELECT {T.RATES} FROM ({T.tally(HIT, src='agu JOIN gold USING (doc_id, idx)')})) b", *BASE, T.agg(T.WEIGHTS["linear"]), T.agg("1.0", name="agu")))
def _(spark, d):
    rows = ablation(spark, d, {"ss4": 4}, ("uniform", "linear")).groupBy().pivot("weighting", ["uniform", "linear"]).agg(F.first("f1"))
    return rows.select(metrics.relative_gain(F.col("linear"), F.col("uniform")).alias("gain"))


_IDS = {"dec": f"SELECT doc_id, idx, {HIT} AS hit, y FROM agg JOIN sents USING (doc_id, idx)", "ids": "SELECT doc_id, idx, coalesce(sum(y) OVER w, 0) AS g, coalesce(sum(CAST(hit AS INTEGER)) OVER w, 0) AS h FROM dec WINDOW w AS (PARTITION BY doc_id ORDER BY idx ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)", "probes": "SELECT lead(g, 5) OVER w - g AS g, lead(h, 5) OVER w - h AS h FROM ids WINDOW w AS (PARTITION BY doc_id ORDER BY idx)"}


@query("pk", T.query("SELECT count(*) AS probes, round(100 * avg(CAST((g = 0) <> (h = 0) AS DOUBLE)), 4) AS pk FROM probes WHERE g IS NOT NULL", *BASE, T.agg(T.WEIGHTS["linear"]), _IDS))
def _(spark, d):
    s = comp(spark, d)
    return metrics.window_errors(decided(s), s, 5).select("probes", "pk")


@query("window_diff", T.query("SELECT count(*) AS probes, round(100 * avg(CAST(g <> h AS DOUBLE)), 4) AS window_diff FROM probes WHERE g IS NOT NULL", *BASE, T.agg(T.WEIGHTS["linear"]), _IDS))
def _(spark, d):
    s = comp(spark, d)
    return metrics.window_errors(decided(s), s, 5).select("probes", "window_diff")


# ---- chunks ------------------------------------------------------------------------------------

_CHUNKS = {"dec": f"SELECT doc_id, idx, CAST({HIT} AS INTEGER) AS hit FROM agg", "ck": "SELECT doc_id, idx, CAST(1 + coalesce(sum(hit) OVER (PARTITION BY doc_id ORDER BY idx ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS INTEGER) AS chunk_id FROM dec", "chunks": "SELECT doc_id, chunk_id, min(idx) AS first, max(idx) AS last, string_agg(text, ' ' ORDER BY idx) AS text, CAST(sum(n_tok) AS BIGINT) AS n_tok FROM ck JOIN sents USING (doc_id, idx) GROUP BY doc_id, chunk_id"}


def chunks_of(spark, d) -> DataFrame:
    s = comp(spark, d)
    return K.build(s, decided(s))


@query("chunks", T.query("SELECT * FROM chunks", *BASE, T.agg(T.WEIGHTS["linear"]), _CHUNKS))
def _(spark, d):
    return chunks_of(spark, d)


@query("chunk_stats", T.query("SELECT count(*) AS chunks, round(avg(n_tok), 4) AS mean_tok, quantile_cont(n_tok, 0.5) AS median_tok, max(n_tok) AS max_tok FROM chunks", *BASE, T.agg(T.WEIGHTS["linear"]), _CHUNKS))
def _(spark, d):
    return K.stats(chunks_of(spark, d))


@query("chunks_calibrated", T.query("SELECT p AS threshold, breaks FROM (SELECT p, CAST(sum(n) OVER (ORDER BY p DESC) AS BIGINT) AS breaks FROM (SELECT p, count(*) AS n FROM agg JOIN gold USING (doc_id, idx) GROUP BY p)) WHERE breaks >= (SELECT greatest(round(sum(n_tok) / 120.0) - count(DISTINCT doc_id), 1) FROM sents) ORDER BY p DESC LIMIT 1", *BASE, T.agg(T.WEIGHTS["linear"])))
def _(spark, d):
    s = comp(spark, d)
    return K.calibrate(weights.aggregate(preds_of(s), weight_of("linear")), s, 120.0)


# ---- comparison segmenters ------------------------------------------------------------------------


_TILES = {
    "tl0": "SELECT doc_id, idx, least(idx, 3) AS nl, least(n - idx, 3) AS nr FROM (SELECT doc_id, idx, max(idx) OVER (PARTITION BY doc_id) AS n FROM sents) WHERE idx < n",
    **T.cosines("tl0", "tl"),
    "tl1": "SELECT doc_id, idx, round(avg(round(cosine, 6)) OVER (PARTITION BY doc_id ORDER BY idx ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING) + 1e-10, 6) AS cos FROM costl",
    "tl2": "SELECT *, CAST(coalesce(lag(cos) OVER w < cos, false) AS INTEGER) AS up, CAST(coalesce(lead(cos) OVER w < cos, false) AS INTEGER) AS down FROM tl1 WINDOW w AS (PARTITION BY doc_id ORDER BY idx)",
    "tl3": "SELECT *, sum(up) OVER (PARTITION BY doc_id ORDER BY idx) AS l, sum(down) OVER (PARTITION BY doc_id ORDER BY idx ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS r FROM tl2",
    "tl4": "SELECT doc_id, idx, cos, round(max(cos) OVER (PARTITION BY doc_id, l) + max(cos) OVER (PARTITION BY doc_id, r) - 2 * cos, 6) AS depth FROM tl3",
}


@query("tiling_lexical", T.query("SELECT doc_id, idx, cos, depth, depth > 0 AND round(depth, 5) > round(avg(depth) OVER w - coalesce(stddev_pop(depth) OVER w, 0) / 2, 5) AS is_break FROM tl4 WINDOW w AS (PARTITION BY doc_id)", T.comp(), T.dots(), _TILES))
def _(spark, d):
    return B.lexical_tiling(comp(spark, d))


_VEC = {
    "book": "SELECT row_number() OVER (ORDER BY vec_id) AS slot, CAST(embedding AS DOUBLE[]) AS e FROM embeddings",
    "tf0": "SELECT doc_id, idx, unnest(list_filter(string_split(lower(text), ' '), lambda w: w <> '')) AS word FROM sents",
    "tf1": "SELECT doc_id, idx, CAST('0x' || substr(md5(word), 1, 8) AS BIGINT) % (SELECT count(*) FROM embeddings) + 1 AS slot, count(*) AS tf FROM tf0 GROUP BY ALL",
    "dim": "SELECT doc_id, idx, d, sum(tf * x) AS x FROM (SELECT doc_id, idx, tf, generate_subscripts(e, 1) AS d, unnest(e) AS x FROM tf1 JOIN book USING (slot)) GROUP BY doc_id, idx, d",
    "vec": "SELECT doc_id, idx, list(x ORDER BY d) AS v, sqrt(sum(x * x)) AS nv FROM dim GROUP BY doc_id, idx",
}


@query("tiling_embedding", T.query("SELECT doc_id, idx, sim, sim < 0.5 AS is_break FROM (SELECT doc_id, idx, round(max(c) + 1e-10, 5) AS sim FROM (SELECT a.doc_id, unnest(range(greatest(a.idx, b.idx - 3), least(b.idx - 1, a.idx + 2) + 1))::INTEGER AS idx, CASE WHEN a.nv > 0 AND b.nv > 0 THEN list_dot_product(a.v, b.v) / (a.nv * b.nv) ELSE 0 END AS c FROM vec a JOIN vec b ON a.doc_id = b.doc_id AND b.idx > a.idx AND b.idx < a.idx + 6) GROUP BY doc_id, idx)", T.comp(), _VEC))
def _(spark, d):
    return B.embedding_tiling(B.sentence_vectors(comp(spark, d), load(spark, d, "embeddings")))


for _name, _f in {"prompted_multi": B.prompted, "prompted_single": lambda s: B.prompted(s, multi=False), "relatedness_graph": B.relatedness_graph, "recurrent_features": B.recurrent, "hierarchical_features": B.hierarchical}.items():

    @query(_name)
    def _(spark, d, f=_f):
        return f(comp(spark, d))


@query("fixed_windows_uniform", T.query("SELECT doc_id, idx, p FROM agg", T.comp(), {"win": "SELECT doc_id, CAST(row_number() OVER (PARTITION BY doc_id ORDER BY start) AS INTEGER) AS win, start, least(start + 7, n) AS stop, n FROM (SELECT doc_id, n, CAST(unnest(range(1, n + 1, 4)) AS INTEGER) AS start FROM (SELECT doc_id, max(idx) AS n FROM sents GROUP BY doc_id)) WHERE start = 1 OR start - 4 + 7 < n", "mem": T.windows(CAP, 4)["mem"]}, T.dots(), T.preds(), T.agg("1.0")))
def _(spark, d):
    s = comp(spark, d)
    return weights.aggregate(cohesion.score(Wn.members(Wn.form_fixed(s, 8, 4)), s), weights.uniform())


@query("every_kth", T.query("SELECT doc_id, idx, idx % 6 = 0 AS is_break FROM sents", T.comp()))
def _(spark, d):
    return B.every_kth(comp(spark, d), 6)


@query("paragraph_breaks", _nested_gold("SELECT doc_id, generate_subscripts(ls, 1) AS line, unnest(ls) AS text FROM (SELECT doc_id, string_split(text, chr(10)) AS ls FROM documents)", "doc_id", "line").replace("AS idx, text, CAST(", "AS idx, (").replace(" AS INTEGER) AS y", ") AS is_break"))
def _(spark, d):
    return B.paragraph_breaks(gold.paragraph_gold(load(spark, d, "documents").select("doc_id", "text")))


@query("literature_numbers")
def _(spark, d):
    return B.literature(spark)


# ---- retrieval -----------------------------------------------------------------------------------


def qa_chunks(spark, d) -> DataFrame:
    """(chunk, doc_id, text) of the documents, by paragraphs of at most eight sentences."""
    s = sentences.split_sentences(load(spark, d, "documents").select("doc_id", "text"))
    part = s.withColumn("part", F.floor((F.col("idx") - 1) / 8))
    rows = part.groupBy("doc_id", "part").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("idx", "text"))), lambda x: x["text"]), " ").alias("text"))
    return rows.select((F.col("doc_id") * (1 << 20) + F.col("part")).cast("long").alias("chunk"), "doc_id", "text")


_QA = {
    "qs": "SELECT item_id AS doc_id, 1 AS idx, array_to_string(w[1:greatest(len(w) // 3, 1)], ' ') AS text FROM (SELECT item_id, string_split(text, ' ') AS w FROM benchmark)",
    "s0": T.split("documents", "doc_id"),
    "ch": "SELECT doc_id * 1048576 + (idx - 1) // 8 AS doc_id, 1 AS idx, string_agg(text, ' ' ORDER BY idx) AS text FROM s0 GROUP BY 1",
}


def _vectors(src: str, tag: str) -> dict[str, str]:
    renamed = {f"{k}{tag}": v.replace("FROM sents", f"FROM {src}").replace("FROM tf0", f"FROM tf0{tag}").replace("FROM tf1", f"FROM tf1{tag}").replace("FROM dim", f"FROM dim{tag}").replace("JOIN book", f"JOIN book{tag}") for k, v in _VEC.items()}
    return renamed | {f"unit{tag}": f"SELECT doc_id, list_transform(v, lambda x: round(x / nv + 1e-10, 6)) AS v FROM vec{tag} WHERE nv > 0"}


def _search(spark, d, k: int = 1) -> DataFrame:
    book = load(spark, d, "embeddings")
    q = rag.text_vectors(rag.benchmark_qa(load(spark, d, "benchmark")).select("qid", F.col("question").alias("text")), "qid", book)
    return rag.top_chunk(q, rag.text_vectors(qa_chunks(spark, d), "chunk", book), k)


@query("chunk_vectors", T.query("SELECT doc_id AS chunk, CAST(generate_subscripts(v, 1) AS INTEGER) AS d, unnest(v) AS x FROM unitc", _QA, _vectors("ch", "c")))
def _(spark, d):
    v = rag.text_vectors(qa_chunks(spark, d), "chunk", load(spark, d, "embeddings"))
    return v.select("chunk", F.posexplode("v").alias("i", "x")).select("chunk", (F.col("i") + 1).alias("d"), "x")


_TOP = {"sims": "SELECT q.doc_id AS qid, c.doc_id AS chunk, round(list_dot_product(q.v, c.v) + 1e-10, 5) AS sim FROM unitq q, unitc c", "top": "SELECT qid, chunk, sim FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY sim DESC, chunk) AS r FROM sims) WHERE r = 1"}


@query("top_chunk_exact", T.query("SELECT qid, chunk, sim FROM top", _QA, _vectors("qs", "q"), _vectors("ch", "c"), _TOP))
def _(spark, d):
    return _search(spark, d).select("qid", "chunk", "sim")


@query("hit_at_1", T.query("SELECT count(*) AS asked, CAST(sum(CASE WHEN contains(ch.text, b.text) THEN 1 ELSE 0 END) AS BIGINT) AS hits FROM top JOIN ch ON ch.doc_id = top.chunk JOIN benchmark b ON b.item_id = top.qid", _QA, _vectors("qs", "q"), _vectors("ch", "c"), _TOP))
def _(spark, d):
    got = _search(spark, d).join(qa_chunks(spark, d), "chunk").join(load(spark, d, "benchmark").select(F.col("item_id").alias("qid"), F.col("text").alias("item")), "qid")
    return got.agg(F.count(F.lit(1)).alias("asked"), F.sum(F.contains("text", F.col("item")).cast("long")).alias("hits"))


@query("prompt_size", T.query("SELECT count(*) AS prompts, round(avg(len(string_split('Answer with words of the context.' || chr(10) || 'Context: ' || ch.text || chr(10) || 'Question: ' || qs.text || chr(10) || 'Answer:', ' '))), 4) AS mean_words FROM top JOIN ch ON ch.doc_id = top.chunk JOIN qs ON qs.doc_id = top.qid", _QA, _vectors("qs", "q"), _vectors("ch", "c"), _TOP))
def _(spark, d):
    got = _search(spark, d).join(qa_chunks(spark, d), "chunk").join(rag.benchmark_qa(load(spark, d, "benchmark")), "qid")
    return got.agg(F.count(F.lit(1)).alias("prompts"), F.round(F.avg(F.size(F.split(rag.build_prompt(F.col("question"), F.col("text")), " "))), 4).alias("mean_words"))


def _stored(spark, d) -> tuple[DataFrame, DataFrame]:
    """Queries: the rows whose id is divisible by 100; searched: all rows."""
    e = load(spark, d, "embeddings").select(F.col("vec_id").alias("chunk"), F.col("embedding").cast("array<double>").alias("v"))
    return e.filter("chunk % 100 = 0").select(F.col("chunk").alias("qid"), "v"), e


_SELF = "SELECT qid, chunk, sim FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY sim DESC, chunk) AS r FROM (SELECT q.vec_id AS qid, c.vec_id AS chunk, round(list_dot_product(CAST(q.embedding AS DOUBLE[]), CAST(c.embedding AS DOUBLE[])) + 1e-10, 5) AS sim FROM embeddings q, embeddings c WHERE q.vec_id % 100 = 0 AND c.vec_id <> q.vec_id)) WHERE r <= 3"


@query("vector_self_topk", _SELF)
def _(spark, d):
    return rag.top_chunk(*_stored(spark, d), k=3, apart=True).select("qid", "chunk", "sim")


@query("top_chunk_ivf")
def _(spark, d):
    return rag.top_chunk_ivf(*_stored(spark, d), lists=8, probes=6, apart=True)


@query("top_chunk_lsh")
def _(spark, d):
    return rag.top_chunk_lsh(*_stored(spark, d), apart=True)


@query("index_recall")
def _(spark, d):
    """(index, asked, found, recall): how often an index gives as near a vector as the exact search."""
    asked, held = _stored(spark, d)
    exact = rag.top_chunk(asked, held, apart=True).select("qid", F.col("sim").alias("best"))
    runs = {"inverted lists": rag.top_chunk_ivf(asked, held, lists=8, probes=6, apart=True).select("qid", "sim"), "random projections": rag.top_chunk_lsh(asked, held, apart=True).select("qid", (1 - F.col("distance") * F.col("distance") / 2).alias("sim"))}
    out = None
    for name, run in runs.items():
        row = exact.join(run, "qid", "left").agg(F.count(F.lit(1)).alias("asked"), F.sum(F.coalesce((F.col("sim") >= F.col("best") - 1e-4).cast("long"), F.lit(0))).alias("found"))
        row = row.select(F.lit(name).alias("index"), "asked", "found", F.round(F.col("found") / F.col("asked"), 4).alias("recall"))
        out = row if out is None else out.unionByName(row)
    return out


@query("conversation_qa", "SELECT conv_id, turn, text AS question, nx AS answer FROM (SELECT *, lead(text) OVER w AS nx, lead(role) OVER w AS rl FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)) WHERE role = 'user' AND rl = 'assistant'")
def _(spark, d):
    return rag.conversation_qa(load(spark, d, "conversations"))


def _answers(spark, d) -> DataFrame:
    got = _search(spark, d).join(qa_chunks(spark, d).withColumnRenamed("text", "context"), "chunk").join(rag.benchmark_qa(load(spark, d, "benchmark")), "qid")
    return rag.answer_spans(got)


@query("answer_spans")
def _(spark, d):
    return _answers(spark, d).select("qid", "chunk", "span")


@query("rouge_l")
def _(spark, d):
    return rag.grade(_answers(spark, d)).select("qid", "rouge_l")


@query("overlap_judge")
def _(spark, d):
    return rag.grade(_answers(spark, d)).select("qid", "overlap_judge")


@query("embed_match")
def _(spark, d):
    return rag.embed_match(_answers(spark, d), load(spark, d, "embeddings")).select("qid", "embed_match")


@query("qa_report")
def _(spark, d):
    """One row: how often the passage was retrieved, and the answers' mean measures."""
    rows = rag.embed_match(rag.grade(_answers(spark, d)), load(spark, d, "embeddings"))
    return rows.agg(F.count(F.lit(1)).alias("asked"), F.round(F.avg(F.contains("context", F.col("answer")).cast("double")), 6).alias("hit_at_1"), *(F.round(F.avg(c), 6).alias(c) for c in ("rouge_l", "overlap_judge", "embed_match")))
