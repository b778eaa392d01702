"""SQL twins of the operators, for an independent engine: named parts and a way to put them together."""

from __future__ import annotations

from ..operators.cohesion import BIAS, PRIOR, SIZE, SLOPE

TOK = "list_sum(list_transform(list_filter(string_split({0}, ' '), lambda w: w <> ''), lambda w: (length(w) + 3) // 4))"


def split(source: str, keys: str) -> str:
    parts = "list_filter(list_transform(string_split(regexp_replace(text, '([.!?])[ \\t]+', '\\1' || chr(10), 'g'), chr(10)), lambda x: trim(x)), lambda x: x <> '')"
    return f"SELECT {keys}, CAST(generate_subscripts(ss, 1) AS INTEGER) AS idx, unnest(ss) AS text FROM (SELECT {keys}, {parts} AS ss FROM {source})"


def sents(source: str = "documents") -> dict[str, str]:
    return {"s0": split(source, "doc_id"), "sents": f"SELECT *, CAST({TOK.format('text')} AS INTEGER) AS n_tok FROM s0"}


def comp(mix: str = "roundrobin", per: int = 8) -> dict[str, str]:
    order = {"roundrobin": "turn, lang, h", "hash": "h", "english": "h"}[mix]
    where = "WHERE lang = 'en'" if mix == "english" else ""
    return {
        "d0": f"SELECT doc_id, lang, text, md5(CAST(doc_id AS VARCHAR)) AS h FROM documents {where}",
        "d1": "SELECT *, CAST('0x' || substr(h, 1, 1) AS BIGINT) AS bucket FROM d0",
        "d2": "SELECT *, row_number() OVER (PARTITION BY bucket, lang ORDER BY h) AS turn FROM d1",
        "d3": f"SELECT *, row_number() OVER (PARTITION BY bucket ORDER BY {order}) - 1 AS place FROM d2",
        "d4": f"SELECT doc_id, place, bucket * 4294967296 + place // {per} AS bundle, text FROM d3",
        "d5": split("d4", "doc_id, place, bundle"),
        "d7": "SELECT bundle, doc_id AS member, text, place, idx AS i, CAST(idx = max(idx) OVER (PARTITION BY bundle, place) AS INTEGER) AS y FROM d5",
        "sents": f"SELECT bundle AS doc_id, CAST(row_number() OVER (PARTITION BY bundle ORDER BY place, i) AS INTEGER) AS idx, text, y, member, CAST({TOK.format('text')} AS INTEGER) AS n_tok FROM d7",
    }


def limits(T: int, src: str = "sents", tag: str = "") -> dict[str, str]:
    return {
        f"c{tag}": f"SELECT doc_id, idx, least(n_tok, {T} - 3) + 1 AS c FROM {src} UNION ALL SELECT doc_id, max(idx) + 1, 0 FROM {src} GROUP BY doc_id",
        f"b{tag}": f"SELECT *, CAST(coalesce(sum(c) OVER (PARTITION BY doc_id ORDER BY idx ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS bf FROM c{tag}",
        f"l{tag}": f"SELECT doc_id, idx, max(idx) OVER (PARTITION BY doc_id ORDER BY bf RANGE BETWEEN CURRENT ROW AND {T - 2} FOLLOWING) - 1 AS stop, max(idx) OVER (PARTITION BY doc_id) - 1 AS n FROM b{tag}",
        f"lim{tag}": f"SELECT doc_id, CAST(idx AS INTEGER) AS idx, CAST(n AS INTEGER) AS n, CAST(stop AS INTEGER) AS stop FROM l{tag} WHERE idx <= n",
    }


def windows(T: int, stride: int | None, src: str = "sents", tag: str = "") -> dict[str, str]:
    step = f"least(w.start + {stride}, w.stop + 1)" if stride else "CASE WHEN w.stop > w.start THEN w.stop ELSE w.stop + 1 END"
    out = limits(T, src, tag)
    out[f"win{tag}(doc_id, win, start, stop, n)"] = f"SELECT doc_id, 1, 1, stop, n FROM lim{tag} WHERE idx = 1 UNION ALL SELECT w.doc_id, w.win + 1, x.idx, x.stop, w.n FROM win{tag} w JOIN lim{tag} x ON x.doc_id = w.doc_id AND x.idx = {step} WHERE w.stop < w.n"
    out[f"mem{tag}"] = f"SELECT doc_id, win, idx, idx - start + 1 AS pos, stop - start + 1 AS m, n, idx = stop AS is_last FROM (SELECT doc_id, win, start, stop, n, CAST(unnest(range(start, stop + 1)) AS INTEGER) AS idx FROM win{tag})"
    if not stride:
        out[f"mem{tag}all"] = out.pop(f"mem{tag}")
        out[f"mem{tag}"] = f"SELECT * FROM mem{tag}all WHERE NOT is_last OR idx = n OR m = 1"
    return out


def dots(src: str = "sents", context: int = 3) -> dict[str, str]:
    runs = "list_distinct(list_transform(range(1, greatest(length(text) - 2, 1) + 1), lambda i: substr(lower(text), i, 3)))"
    return {
        "own": f"SELECT doc_id, idx, {runs} AS own FROM {src}",
        "dots": f"SELECT a.doc_id, a.idx AS i, b.idx AS j, CAST(len(list_intersect(a.own, b.own)) AS BIGINT) AS dot FROM own a JOIN (SELECT *, unnest(range({2 * context})) AS k FROM own) b ON a.doc_id = b.doc_id AND a.idx = b.idx - b.k",
    }


def cosines(ctx: str, tag: str = "") -> dict[str, str]:
    """cos{tag}: of ctx (doc_id, idx, nl, nr)."""
    return {
        f"cs{tag}": f"""SELECT q.doc_id, q.idx, q.nl, q.nr,
            sum(CASE WHEN d.j <= q.idx AND d.i > q.idx - q.nl THEN d.dot * (CASE WHEN d.i < d.j THEN 2 ELSE 1 END) ELSE 0 END) AS ll,
            sum(CASE WHEN d.i > q.idx AND d.j <= q.idx + q.nr THEN d.dot * (CASE WHEN d.i < d.j THEN 2 ELSE 1 END) ELSE 0 END) AS rr,
            sum(CASE WHEN d.i <= q.idx AND d.i > q.idx - q.nl AND d.j > q.idx AND d.j <= q.idx + q.nr THEN d.dot ELSE 0 END) AS lr
            FROM (SELECT DISTINCT doc_id, idx, nl, nr FROM {ctx}) q LEFT JOIN dots d ON d.doc_id = q.doc_id AND d.i > q.idx - q.nl AND d.j <= q.idx + q.nr AND d.i <= q.idx + q.nr GROUP BY ALL""",
        f"cos{tag}": f"SELECT *, CASE WHEN ll * rr > 0 THEN CAST(lr AS DOUBLE) / sqrt(CAST(ll * rr AS DOUBLE)) ELSE 0.0 END AS cosine FROM cs{tag}",
    }


def preds(tag: str = "") -> dict[str, str]:
    ctx = {f"ctx{tag}": f"SELECT *, least(pos, 3) AS nl, least(m - pos, 3) AS nr FROM mem{tag}"}
    p = f"CASE WHEN nr = 0 THEN {PRIOR} ELSE 1 / (1 + exp(-({BIAS} + {SLOPE} * (1 - cosine) + {SIZE} * ln(least(ll, rr) + 1.0::DOUBLE)))) END"
    return ctx | cosines(f"ctx{tag}", tag) | {f"pred{tag}": f"SELECT x.doc_id, x.win, x.idx, x.pos, x.m, x.n, x.is_last, round({p}, 6) AS p FROM ctx{tag} x JOIN cos{tag} USING (doc_id, idx, nl, nr)"}


WEIGHTS = {
    "uniform": "1.0",
    "linear": "(0.05 + 0.95 * (least(least(pos - 1, m - pos), 3) / 3.0::DOUBLE))",
    "poly": "(0.05 + 0.95 * (1 - pow(1 - least(least(pos - 1, m - pos), 3) / 3.0::DOUBLE, 2.0)))",
}


def agg(weight: str, tag: str = "", src: str | None = None, name: str = "agg", raw: bool = False) -> dict[str, str]:
    below = "" if raw else f" / sum({weight})"
    return {name: f"SELECT doc_id, idx, round(sum({weight} * p){below} + 1e-10, 6) AS p FROM {src or 'pred' + tag} GROUP BY doc_id, idx"}


def gold(src: str = "sents") -> dict[str, str]:
    return {"gold": f"SELECT doc_id, idx, y FROM (SELECT doc_id, idx, y, max(idx) OVER (PARTITION BY doc_id) AS z FROM {src}) WHERE idx < z"}


RATES = "round(CASE WHEN tp + fp > 0 THEN 100.0 * tp / (tp + fp) ELSE 0 END, 2) AS precision, round(CASE WHEN tp + fn > 0 THEN 100.0 * tp / (tp + fn) ELSE 0 END, 2) AS recall, round(CASE WHEN 2 * tp + fp + fn > 0 THEN 200.0 * tp / (2 * tp + fp + fn) ELSE 0 END, 2) AS f1"


def tally(hit: str, by: str = "", src: str = "agg JOIN gold USING (doc_id, idx)", where: str = "") -> str:
    lead = f"{by}, " if by else ""
    group = f"GROUP BY {by}" if by else ""
    return f"SELECT {lead}CAST(coalesce(sum(CASE WHEN y = 1 AND {hit} THEN 1 ELSE 0 END), 0) AS BIGINT) AS tp, CAST(coalesce(sum(CASE WHEN y = 0 AND {hit} THEN 1 ELSE 0 END), 0) AS BIGINT) AS fp, CAST(coalesce(sum(CASE WHEN y = 1 AND NOT ({hit}) THEN 1 ELSE 0 END), 0) AS BIGINT) AS fn FROM {src} {where} {group}"


LOSS = "CASE WHEN y = 1 THEN -ln(greatest(least(p, 1 - 1e-7), 1e-7)) ELSE -ln(1 - greatest(least(p, 1 - 1e-7), 1e-7)) END"
SPLIT = "CASE WHEN CAST('0x' || substr(md5(CAST({0} AS VARCHAR)), 5, 4) AS BIGINT) % 100 < 60 THEN 'train' WHEN CAST('0x' || substr(md5(CAST({0} AS VARCHAR)), 5, 4) AS BIGINT) % 100 < 80 THEN 'val' ELSE 'test' END"


def position_loss(tag: str = "") -> dict[str, str]:
    rows = f"SELECT CASE WHEN pos - 1 <= m - pos THEN 'left' ELSE 'right' END AS side, least(least(pos - 1, m - pos), 15) AS dist, {LOSS} AS loss FROM pred{tag} JOIN gold USING (doc_id, idx) WHERE {SPLIT.format('doc_id')} = 'val'"
    return {
        f"pl{tag}": f"SELECT side, CAST(dist AS INTEGER) AS dist, round(avg(loss), 6) AS avg_loss, count(*) AS n FROM ({rows}) GROUP BY side, dist",
        f"comp{tag}": f"SELECT *, round(CASE WHEN max(avg_loss) OVER () = min(avg_loss) OVER () THEN 1.0 ELSE (max(avg_loss) OVER () - avg_loss) / (max(avg_loss) OVER () - min(avg_loss) OVER ()) END, 6) AS c FROM pl{tag}",
    }


def loss_weights(sizes: str, tag: str = "", ramp: int = 3) -> dict[str, str]:
    return {
        f"lw0{tag}": f"SELECT m, CAST(unnest(range(1, m + 1)) AS INTEGER) AS pos FROM ({sizes})",
        f"lw1{tag}": f"SELECT x.m, x.pos, coalesce(k.c, 1.0) AS c FROM lw0{tag} x LEFT JOIN comp{tag} k ON k.side = CASE WHEN x.pos - 1 <= x.m - x.pos THEN 'left' ELSE 'right' END AND k.dist = least(least(x.pos - 1, x.m - x.pos), 15)",
        f"lw{tag}": f"""SELECT m, pos, round(0.05 + 0.95 * CASE WHEN pos <= {ramp} THEN max(c) OVER (PARTITION BY m ORDER BY pos ROWS UNBOUNDED PRECEDING)
            WHEN pos > m - {ramp} THEN max(c) OVER (PARTITION BY m ORDER BY pos ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)
            ELSE max(CASE WHEN pos > {ramp} AND pos <= m - {ramp} THEN c END) OVER (PARTITION BY m) END + 1e-10, 6) AS w FROM lw1{tag}""",
    }


def query(final: str, *parts: dict[str, str]) -> str:
    ctes: dict[str, str] = {}
    for p in parts:
        ctes |= p
    if not ctes:
        return final
    return "WITH RECURSIVE " + ", ".join(f"{name} AS ({body})" for name, body in ctes.items()) + " " + final
