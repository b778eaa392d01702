"""SQL twins, for an independent engine, of the operators that SQL can express over whole tables."""

from __future__ import annotations

import string

from . import near_dedup, quality

WORDS = r"regexp_extract_all({0}, '[^\x20\x09-\x0D]+')"


def near_documents(size: int = 2) -> str:
    lower = f"translate(coalesce(text, ''), '{string.ascii_uppercase}', '{string.ascii_lowercase}')"
    shingle = " || ' ' || ".join(f"w[i + {k}]" for k in range(size))
    ctes = {
        "words": f"SELECT doc_id, {WORDS.format(lower)} AS w FROM documents",
        "sets": f"SELECT doc_id, list_sort(list_distinct(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < {size} THEN [array_to_string(w, ' ')] ELSE list_transform(range(1, len(w) - {size - 2}), lambda i: {shingle}) END)) AS s FROM words",
        "reps": "SELECT s, min(doc_id) AS rep, len(s) AS n FROM sets WHERE len(s) > 0 GROUP BY s",
        "tokens": "SELECT rep, n, unnest(s) AS token FROM reps",
        "pairs": "SELECT a.rep AS a, b.rep AS b, a.n AS na, b.n AS nb, count(*) AS c FROM tokens a JOIN tokens b ON a.token = b.token AND a.rep < b.rep GROUP BY ALL",
        "links": f"SELECT a, b FROM pairs WHERE 100 * c >= {near_dedup.SHARE} * (na + nb - c)",
        "ways": "SELECT a, b FROM links UNION ALL SELECT b, a FROM links",
        "reach(a, b)": "SELECT rep, rep FROM reps UNION SELECT r.a, w.b FROM reach r JOIN ways w ON r.b = w.a",
        "least": "SELECT a AS rep, min(b) AS component_id FROM reach GROUP BY a",
    }
    out = "SELECT doc_id, CAST(len(s) AS BIGINT) AS n_shingles, coalesce(component_id, doc_id) AS component_id, coalesce(component_id, doc_id) = doc_id AS kept FROM sets LEFT JOIN reps USING (s) LEFT JOIN least USING (rep)"
    return "WITH RECURSIVE " + ", ".join(f"{n} AS ({q})" for n, q in ctes.items()) + " " + out


def quality_rules() -> str:
    groups = ["lang", "source"]
    measure = {"symbol_share": "n_symbols / greatest(word_chars, 1)::DOUBLE", "repeat_share": "n_repeat_words / greatest(n_words, 1)::DOUBLE", "dup_line_share": "n_dup_lines / greatest(n_lines, 1)::DOUBLE", "word_length": "word_chars / greatest(n_words, 1)::DOUBLE"}
    bucket = f"CASE WHEN v < 1e-6 THEN {quality.NOTHING} ELSE CAST(ceil(ln(v) / ln({quality.RATIO}::DOUBLE)) AS INTEGER) END"
    least = "CASE " + " ".join(f"WHEN measure = '{m}' THEN {x}::DOUBLE" for m, (x, _) in quality.MEASURES.items()) + " END"
    both = "measure IN (" + ", ".join(f"'{m}'" for m, (_, two) in quality.MEASURES.items() if two) + ")"
    ctes = {
        "texts": f"SELECT doc_id, lang, source, coalesce(text, '') AS t, {WORDS.format("coalesce(text, '')")} AS w, list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS ls FROM documents",
        "wins": "SELECT doc_id, unnest(range(1, len(w) - 1)) AS i, unnest(list_transform(range(1, len(w) - 1), lambda i: [w[i], w[i + 1], w[i + 2]])) AS x FROM texts WHERE len(w) > 2",
        "twice": "SELECT doc_id, i FROM (SELECT *, count(*) OVER (PARTITION BY doc_id, x) AS c FROM wins) WHERE c > 1",
        "marks": "SELECT doc_id, count(DISTINCT place) AS n FROM (SELECT doc_id, unnest([i, i + 1, i + 2]) AS place FROM twice) GROUP BY doc_id",
        "counts": "SELECT x.doc_id, lang, source, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(list_sum(list_transform(w, lambda y: length(y))), 0) AS BIGINT) AS word_chars, CAST(length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols, CAST(len(ls) - len(list_distinct(ls)) AS BIGINT) AS n_dup_lines, coalesce(n, 0) AS n_repeat_words, CAST(len(ls) AS BIGINT) AS n_lines FROM texts x LEFT JOIN marks USING (doc_id)",
        "vals": " UNION ALL ".join(f"SELECT doc_id, lang, source, '{m}' AS measure, {v} AS v FROM counts WHERE n_words > 0" for m, v in measure.items()),
        "sketch": f"SELECT lang, source, measure, {bucket} AS bucket, count(*) AS n FROM vals GROUP BY ALL",
    }
    for depth in range(len(groups) + 1):
        at = "".join(f"{g}, " for g in groups[:depth])
        ctes[f"m{depth}"] = f"SELECT {at}measure, bucket, sum(n) AS n FROM sketch GROUP BY ALL"
        ctes[f"u{depth}"] = f"SELECT *, CASE WHEN bucket = {quality.NOTHING} THEN 0 ELSE 2 * pow({quality.RATIO}::DOUBLE, bucket) / ({quality.RATIO}::DOUBLE + 1) END AS v, sum(n) OVER (PARTITION BY {at}measure ORDER BY bucket) AS upto, sum(n) OVER (PARTITION BY {at}measure) AS total FROM m{depth}"
        ctes[f"q{depth}"] = f"SELECT {at}measure, max(total)::DOUBLE AS total, min(v) FILTER (WHERE upto >= ceil(total * 0.25)) AS q1, min(v) FILTER (WHERE upto >= ceil(total * 0.75)) AS q3 FROM u{depth} GROUP BY ALL"
        ctes[f"o{depth}"] = f"SELECT {at}measure, total, CASE WHEN {both} THEN q1 - {quality.REACH} * greatest(q3 - q1, {least}) ELSE '-infinity'::DOUBLE END AS low, q3 + {quality.REACH} * greatest(q3 - q1, {least}) AS high FROM q{depth}"
        if depth == 0:
            ctes["l0"] = "SELECT measure, low, high FROM o0"
            continue
        same = "".join(f" AND o.{g} IS NOT DISTINCT FROM l.{g}" for g in groups[: depth - 1])
        drawn = lambda s: f"(o.total * o.{s} + {quality.PRIOR} * l.{s}) / (o.total + {quality.PRIOR})"
        ctes[f"l{depth}"] = f"SELECT {''.join(f'o.{g}, ' for g in groups[:depth])}o.measure, CASE WHEN o.{both} THEN {drawn('low')} ELSE '-infinity'::DOUBLE END AS low, {drawn('high')} AS high FROM o{depth} o JOIN l{depth - 1} l ON o.measure = l.measure{same}"
    ctes["bad"] = f"SELECT DISTINCT v.doc_id FROM vals v JOIN l{len(groups)} l ON v.measure = l.measure AND v.lang IS NOT DISTINCT FROM l.lang AND v.source IS NOT DISTINCT FROM l.source WHERE v.v < l.low OR v.v > l.high"
    failed = f"(n_words < {quality.MIN_WORDS} OR 100 * n_repeat_words > 50 * n_words)"
    out = f"SELECT doc_id, {', '.join(quality.COUNTS)}, {failed} AS base_failed, NOT {failed} AND doc_id NOT IN (SELECT doc_id FROM bad) AS kept, lang, source FROM counts"
    return "WITH " + ", ".join(f"{n} AS ({q})" for n, q in ctes.items()) + " " + out


ORACLES: dict[str, str] = {"op5_near_dedup": near_documents(), "op8_quality_rules": quality_rules()}
