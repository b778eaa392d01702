"""Queries of the surrounding surface: relational operators, functions, streams, SQL functions, sources."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..operators import sentences, weights
from ..operators import windows as Wn
from ..sources.tables import SCHEMAS, load, register_sentence_source, resolved, stream_table
from ..streaming import segmenter
from . import twin as T
from .workloads import CAP, STRIDE, doc_sents, preds_of, weight_of

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


# ---- joins -----------------------------------------------------------------------------------------


@query("rel_join_inner", "SELECT c_mktsegment, count(*) AS orders, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment")
def _(spark, d):
    rows = load(spark, d, "lineitem").join(load(spark, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(load(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    return rows.groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("orders"), F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))


@query("rel_join_left", "SELECT d.doc_id, d.lang, l.quality, l.toxic FROM documents d LEFT JOIN labels l USING (doc_id)")
def _(spark, d):
    return load(spark, d, "documents").select("doc_id", "lang").join(load(spark, d, "labels"), "doc_id", "left").select("doc_id", "lang", F.col("quality"), F.col("toxic"))


@query("rel_join_semi", "SELECT doc_id, source FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)")
def _(spark, d):
    return load(spark, d, "documents").select("doc_id", "source").join(load(spark, d, "labels").filter("quality = 1"), "doc_id", "left_semi")


@query("rel_join_anti", "SELECT doc_id FROM documents d WHERE NOT EXISTS (SELECT 1 FROM benchmark b WHERE contains(d.text, b.text))")
def _(spark, d):
    items = load(spark, d, "benchmark").select(F.col("text").alias("item"))
    return load(spark, d, "documents").join(F.broadcast(items), F.contains("text", F.col("item")), "left_anti").select("doc_id")


@query("rel_join_cross", "SELECT r_name, n.k FROM region, (SELECT unnest([1, 2, 3]) AS k) n")
def _(spark, d):
    return load(spark, d, "region").select("r_name").crossJoin(spark.range(1, 4).select(F.col("id").cast("int").alias("k")))


@query("rel_join_theta", "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def _(spark, d):
    n = load(spark, d, "nation").select("n_name", "n_regionkey", "n_nationkey")
    a, b = n.alias("a"), n.alias("b")
    return a.join(b, (F.col("a.n_regionkey") == F.col("b.n_regionkey")) & (F.col("a.n_nationkey") < F.col("b.n_nationkey"))).select(F.col("a.n_name").alias("a"), F.col("b.n_name").alias("b"))


@query("rel_join_range", T.query("SELECT w.doc_id, w.win, count(*) AS sentences, CAST(sum(s.n_tok) AS BIGINT) AS tokens FROM win w JOIN sents s ON s.doc_id = w.doc_id AND s.idx BETWEEN w.start AND w.stop GROUP BY w.doc_id, w.win", T.sents(), T.windows(CAP, STRIDE)))
def _(spark, d):
    s = doc_sents(spark, d)
    rows = Wn.members(Wn.form_ss(s, CAP, STRIDE)).join(s.select("doc_id", "idx", "n_tok"), ["doc_id", "idx"])
    return rows.groupBy("doc_id", "win").agg(F.count(F.lit(1)).alias("sentences"), F.sum("n_tok").alias("tokens"))


@query("rel_join_asof", "SELECT event_id, user_id, arg_max(pid, pts) FILTER (WHERE pid IS NOT NULL) AS purchase FROM (SELECT e.event_id, e.user_id, p.event_id AS pid, p.ts * 1 AS pts FROM (SELECT event_id, user_id, epoch_us(ts) * 1000000 + event_id AS ts FROM events WHERE event_type <> 'purchase') e LEFT JOIN (SELECT event_id, user_id, epoch_us(ts) * 1000000 + event_id AS ts FROM events WHERE event_type = 'purchase') p ON p.user_id = e.user_id AND p.ts <= e.ts) GROUP BY event_id, user_id".replace("epoch_us(ts) * 1000000 + event_id", "epoch_us(ts)::HUGEINT * 100000000 + event_id"))
def _(spark, d):
    by = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    rows = load(spark, d, "events").withColumn("purchase", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(by))
    return rows.filter("event_type <> 'purchase'").select("event_id", "user_id", "purchase")


@query("rel_join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'click' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE")
def _(spark, d):
    e = load(spark, d, "events").select("event_id", "user_id", "event_type", "ts")
    slot = F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / 600)
    a = e.filter("event_type = 'view'").select(F.col("event_id").alias("a"), "user_id", F.col("ts").alias("ta"), F.explode(F.array(slot, slot + 1)).alias("slot"))
    b = e.filter("event_type = 'click'").select(F.col("event_id").alias("b"), "user_id", F.col("ts").alias("tb"), slot.alias("slot"))
    return a.join(b, ["user_id", "slot"]).filter("tb >= ta and tb <= ta + interval 10 minutes").select("a", "b")


# ---- aggregations, windows, sets ---------------------------------------------------------------------

_SUMS = "count(*) AS n, CAST(sum(l_quantity) AS DOUBLE) AS quantity"
for _name, _group in (("grouping_sets", "GROUPING SETS ((l_returnflag), (l_linestatus), ())"), ("cube", "CUBE (l_returnflag, l_linestatus)"), ("rollup", "ROLLUP (l_returnflag, l_linestatus)")):

    @query(f"rel_{_name}", f"SELECT l_returnflag, l_linestatus, {_SUMS} FROM lineitem GROUP BY {_group}")
    def _(spark, d, name=_name):
        rows = load(spark, d, "lineitem")
        sums = (F.count(F.lit(1)).alias("n"), F.sum("l_quantity").cast("double").alias("quantity"))
        flag, status = F.col("l_returnflag"), F.col("l_linestatus")
        by = rows.groupingSets([[flag], [status], []], flag, status) if name == "grouping_sets" else getattr(rows, name)(flag, status)
        return by.agg(*sums).select("l_returnflag", "l_linestatus", "n", "quantity")


@query("rel_pivot", "SELECT lang, CAST(count(*) FILTER (WHERE bucket = 0) AS BIGINT) AS b0, CAST(count(*) FILTER (WHERE bucket = 1) AS BIGINT) AS b1 FROM (SELECT lang, doc_id % 2 AS bucket FROM documents) GROUP BY lang")
def _(spark, d):
    rows = load(spark, d, "documents").select("lang", (F.col("doc_id") % 2).alias("bucket"))
    got = rows.groupBy("lang").pivot("bucket", [0, 1]).agg(F.count(F.lit(1)))
    return got.select("lang", F.coalesce("0", F.lit(0)).alias("b0"), F.coalesce("1", F.lit(0)).alias("b1"))


@query("rel_distinct", "SELECT lang, count(DISTINCT source) AS sources, count(DISTINCT md5(text)) AS texts FROM documents GROUP BY lang")
def _(spark, d):
    return load(spark, d, "documents").groupBy("lang").agg(F.countDistinct("source").alias("sources"), F.countDistinct(F.md5("text")).alias("texts"))


@query("rel_percentile", "SELECT lang, quantile_cont(n_chars, 0.5) AS p50, quantile_cont(n_chars, 0.9) AS p90 FROM documents GROUP BY lang")
def _(spark, d):
    return load(spark, d, "documents").groupBy("lang").agg(F.expr("percentile(n_chars, 0.5)").alias("p50"), F.expr("percentile(n_chars, 0.9)").alias("p90"))


@query("rel_rank", "SELECT doc_id, rank() OVER w AS r, dense_rank() OVER w AS dr, ntile(4) OVER (PARTITION BY lang ORDER BY n_chars, doc_id) AS q FROM documents WINDOW w AS (PARTITION BY lang ORDER BY n_chars)")
def _(spark, d):
    by = Window.partitionBy("lang").orderBy("n_chars")
    return load(spark, d, "documents").select("doc_id", F.rank().over(by).alias("r"), F.dense_rank().over(by).alias("dr"), F.ntile(4).over(Window.partitionBy("lang").orderBy("n_chars", "doc_id")).alias("q"))


@query("rel_lag_lead", "SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def _(spark, d):
    by = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return load(spark, d, "events").select("event_id", F.lag("event_type").over(by).alias("before"), F.lead("event_type").over(by).alias("after"))


@query("rel_running", "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS total FROM orders")
def _(spark, d):
    by = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return load(spark, d, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(by), 2).alias("total"))


@query("rel_range_frame", "SELECT doc_id, count(*) OVER (PARTITION BY lang ORDER BY n_chars RANGE BETWEEN 100 PRECEDING AND 100 FOLLOWING) AS near FROM documents")
def _(spark, d):
    by = Window.partitionBy("lang").orderBy("n_chars").rangeBetween(-100, 100)
    return load(spark, d, "documents").select("doc_id", F.count(F.lit(1)).over(by).alias("near"))


@query("rel_topk_per_group", "SELECT lang, doc_id, n_chars FROM (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id) AS r FROM documents) WHERE r <= 3")
def _(spark, d):
    by = Window.partitionBy("lang").orderBy(F.desc("n_chars"), "doc_id")
    return load(spark, d, "documents").withColumn("r", F.row_number().over(by)).filter("r <= 3").select("lang", "doc_id", "n_chars")


for _name, _op in (("union", "unionByName"), ("intersect", "intersect"), ("except", "subtract")):

    @query(f"rel_{_name}", f"SELECT doc_id FROM documents WHERE n_chars > 1000 {'UNION ALL' if _name == 'union' else _name.upper()} SELECT doc_id FROM labels WHERE quality = 1")
    def _(spark, d, op=_op):
        return getattr(load(spark, d, "documents").filter("n_chars > 1000").select("doc_id"), op)(load(spark, d, "labels").filter("quality = 1").select("doc_id"))


# ---- functions -------------------------------------------------------------------------------------


@query("fn_string", "SELECT doc_id, lower(substr(text, 1, 5)) AS head, length(trim(text)) AS n, replace(substr(text, 1, 40), 'e', '_') AS r, CAST(instr(text, '.') AS INTEGER) AS dot, md5(text) AS h, reverse(substr(text, 1, 8)) AS back FROM documents")
def _(spark, d):
    text = F.col("text")
    head = lambda n: F.substring(text, 1, n)
    return load(spark, d, "documents").select("doc_id", F.lower(head(5)).alias("head"), F.length(F.trim(text)).cast("long").alias("n"), F.replace(head(40), F.lit("e"), F.lit("_")).alias("r"), F.instr(text, ".").alias("dot"), F.md5(text).alias("h"), F.reverse(head(8)).alias("back"))


@query("fn_date", "SELECT event_id, strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS hour, CAST(year(ts) AS INTEGER) AS y, CAST(month(ts) AS INTEGER) AS m, CAST(dayofyear(ts) AS INTEGER) AS day FROM events")
def _(spark, d):
    ts = F.col("ts")
    return load(spark, d, "events").select("event_id", F.date_format(F.date_trunc("hour", ts), "yyyy-MM-dd HH:mm:ss").alias("hour"), F.year(ts).alias("y"), F.month(ts).alias("m"), F.dayofyear(ts).alias("day"))


@query("fn_math", "SELECT event_id, round(ln(value + 1), 6) AS l, round(pow(value, 2), 4) AS p, round(sqrt(value), 6) AS s, CAST(ceil(value) AS BIGINT) AS c, greatest(value, 10.0) AS g FROM events WHERE value >= 0")
def _(spark, d):
    v = F.col("value")
    return load(spark, d, "events").filter("value >= 0").select("event_id", F.round(F.log(v + 1), 6).alias("l"), F.round(F.pow(v, F.lit(2)), 4).alias("p"), F.round(F.sqrt(v), 6).alias("s"), F.ceil(v).cast("long").alias("c"), F.greatest(v, F.lit(10.0)).alias("g"))


@query("fn_array", "SELECT doc_id, CAST(len(w) AS INTEGER) AS n, array_to_string(w[1:3], '|') AS head, CAST(len(list_distinct(w)) AS INTEGER) AS kinds, CAST(list_sum(list_transform(w, lambda x: length(x))) AS BIGINT) AS chars FROM (SELECT doc_id, list_filter(string_split(text, ' '), lambda x: x <> '') AS w FROM documents)")
def _(spark, d):
    w = load(spark, d, "documents").select("doc_id", sentences.words(F.col("text")).alias("w"))
    return w.select("doc_id", F.size("w").alias("n"), F.array_join(F.slice("w", 1, 3), "|").alias("head"), F.size(F.array_distinct("w")).alias("kinds"), F.aggregate("w", F.lit(0).cast("long"), lambda a, x: a + F.length(x)).alias("chars"))


@query("fn_map", "SELECT source, CAST(count(*) FILTER (WHERE lang = 'en') AS BIGINT) AS en, CAST(count(*) FILTER (WHERE lang = 'fr') AS BIGINT) AS fr FROM documents GROUP BY source")
def _(spark, d):
    per = load(spark, d, "documents").groupBy("source", "lang").agg(F.count(F.lit(1)).alias("n"))
    maps = per.groupBy("source").agg(F.map_from_entries(F.collect_list(F.struct("lang", "n"))).alias("m"))
    return maps.select("source", F.coalesce(F.try_element_at("m", F.lit("en")), F.lit(0)).alias("en"), F.coalesce(F.try_element_at("m", F.lit("fr")), F.lit(0)).alias("fr"))


@query("fn_json", "SELECT event_id, CAST(len(json_keys(props)) AS INTEGER) AS n, list_aggregate(list_sort(json_keys(props)), 'string_agg', ',') AS keys FROM events")
def _(spark, d):
    keys = F.array_sort(F.json_object_keys("props"))
    return load(spark, d, "events").select("event_id", F.size(keys).alias("n"), F.array_join(keys, ",").alias("keys"))


@query("sql_function_weights", f"SELECT m, pos, round(CAST({T.WEIGHTS['linear']} AS DOUBLE), 6) AS linear, round(CAST({T.WEIGHTS['poly']} AS DOUBLE), 6) AS poly FROM (SELECT m, CAST(unnest(range(1, m + 1)) AS INTEGER) AS pos FROM (SELECT CAST(unnest([10, 30]) AS INTEGER) AS m))")
def _(spark, d):
    weights.register_sql(spark)
    return spark.sql("SELECT m, pos, round(linear_weight(pos, m, 3, 0.05D), 6) AS linear, round(polynomial_weight(pos, m, 3, 2D, 0.05D), 6) AS poly FROM (SELECT m, explode(sequence(1, m)) AS pos FROM VALUES (10), (30) AS t(m))")


@query("udtf_sentences", T.query("SELECT doc_id, idx, text FROM sents", T.sents()))
def _(spark, d):
    from pyspark.sql.functions import udtf

    @udtf(returnType="idx int, text string")
    class SplitSentences:
        def eval(self, text: str):
            import re

            parts = re.sub(r"([.!?])[ \t]+", r"\1\n", text or "").split("\n")
            yield from enumerate([p.strip(" ") for p in parts if p.strip(" ")], 1)

    spark.udtf.register("split_sentences", SplitSentences)
    load(spark, d, "documents").createOrReplaceTempView("segspark_documents")
    return spark.sql("SELECT doc_id, s.idx, s.text FROM segspark_documents, LATERAL split_sentences(text) s")


@query("python_source_scan")
def _(spark, d):
    register_sentence_source(spark)
    return spark.read.format("sentences").option("path", resolved(spark, f"{d}/documents.parquet")).load()


# ---- streams ---------------------------------------------------------------------------------------


def _documents(spark, d) -> DataFrame:
    return stream_table(spark, d, "documents", SCHEMAS["documents"])


_STREAMED = (T.sents(), T.windows(CAP, STRIDE), T.dots(), T.preds(), T.agg(T.WEIGHTS["linear"]))


@query("stream_documents", T.query("SELECT doc_id, idx, text FROM sents", T.sents()))
def _(spark, d):
    stream = sentences.split_sentences(_documents(spark, d).select("doc_id", "text"))
    return segmenter.run_to_table(stream, f"documents_{uuid.uuid4().hex}")


@query("stream_sentences", T.query("SELECT doc_id, idx, p FROM agg", *_STREAMED))
def _(spark, d):
    stream = segmenter.segment_sentences(segmenter.sentences_of(_documents(spark, d).select("doc_id", "text")), CAP, STRIDE)
    return segmenter.run_to_table(stream, f"sentences_{uuid.uuid4().hex}")


@query("stream_windowed_breaks", "SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def _(spark, d):
    events = load(spark, d, "events")
    stream = segmenter.windowed_counts(stream_table(spark, d, "events", events.schema))
    got = segmenter.run_to_table(stream, f"events_{uuid.uuid4().hex}", "complete")
    return got.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "n")


@query("session_segments", "SELECT user_id, session, count(*) AS events, min(event_id) AS least FROM (SELECT *, CAST(sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS session FROM (SELECT *, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= 1800000000 THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, session")
def _(spark, d):
    by = Window.partitionBy("user_id").orderBy("ts", "event_id")
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    rows = load(spark, d, "events").withColumn("u", micros).withColumn("new", F.when(F.col("u") - F.lag("u").over(by) <= 1_800_000_000, 0).otherwise(1))
    run = rows.withColumn("session", F.sum("new").over(by.rowsBetween(Window.unboundedPreceding, 0)))
    return run.groupBy("user_id", "session").agg(F.count(F.lit(1)).alias("events"), F.min("event_id").alias("least"))


@query("batch_equals_stream")
def _(spark, d):
    """Sentences whose streamed and batch probabilities differ, or that only one of the two has: none."""
    s = doc_sents(spark, d)
    batch = weights.aggregate(preds_of(s), weight_of("linear"))
    stream = QUERIES["stream_sentences"](spark, d).withColumnRenamed("p", "q")
    return batch.join(stream, ["doc_id", "idx"], "full").filter("not coalesce(abs(p - q) <= 0.000001, false)").select("doc_id", "idx", "p", "q")


@query("stream_sessions", "SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S.%f') AS start, user_id, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT *, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) < 1800000000 THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s")
def _(spark, d):
    events = load(spark, d, "events")
    stream = segmenter.session_counts(stream_table(spark, d, "events", events.schema))
    got = segmenter.run_to_table(stream, f"sessions_{uuid.uuid4().hex}", "complete")
    return got.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss.SSSSSS").alias("start"), "user_id", "n")


@query("stream_deduplicated", "SELECT DISTINCT event_id FROM events")
def _(spark, d):
    events = load(spark, d, "events")
    stream = stream_table(spark, d, "events", events.schema)
    return segmenter.run_to_table(segmenter.deduplicated(stream.union(stream), ["event_id"]).select("event_id"), f"once_{uuid.uuid4().hex}")


@query("stream_static_join", "SELECT event_id, c_mktsegment FROM events LEFT JOIN customer ON user_id = c_custkey")
def _(spark, d):
    events, customer = load(spark, d, "events"), load(spark, d, "customer")
    joined = segmenter.with_static(stream_table(spark, d, "events", events.schema), customer, F.col("user_id") == F.col("c_custkey"))
    return segmenter.run_to_table(joined.select("event_id", "c_mktsegment"), f"joined_{uuid.uuid4().hex}")


@query("stream_late_rows", "SELECT event_id, event_type, false AS late FROM events")
def _(spark, d):
    """All in one batch here, so none is late; the tests send a second one."""
    events = load(spark, d, "events")
    marked = segmenter.late_marked(stream_table(spark, d, "events", events.schema), "event_type")
    return segmenter.run_to_table(marked.select("event_id", "event_type", "late"), f"late_{uuid.uuid4().hex}")
