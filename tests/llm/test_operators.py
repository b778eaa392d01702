"""The operators against brute force on small tables, with nulls, empty and long texts, ties and extra columns."""

import hashlib
import re
import zlib
from collections import Counter
from itertools import combinations

import numpy as np
from segspark import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from segspark.llm import boosting, components, decontaminate, line_dedup, near_dedup, personal_data, ppm, quality, queries, repeated_bytes, sharding, token_files, unigram

PROSE = "the quick brown fox jumps over the lazy dog while seven wizards mix quartz potions near the old stone bridge and nobody minds at all because it is late".split()


def prose(n, seed=0):
    r = np.random.RandomState(seed)
    return " ".join(PROSE[i] + str(r.randint(40)) for i in r.randint(0, len(PROSE), n))


LONG = prose(3000, 5)
ODD = [(1, None), (2, ""), (3, " "), (4, "one"), (5, prose(80, 1)), (6, prose(80, 1)), (7, prose(80, 1) + " extra"), (8, LONG), (9, "x" * 5000), (None, prose(60, 9)), (10, "é ñ\n\nß  日本"), (10, "é ñ\n\nß  日本")]


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(i, t, "en" if (i or 0) % 2 else None, "src") for i, t in ODD]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")


# ---- language model -------------------------------------------------------------------------------


@pytest.mark.parametrize("escape", ["C", "D"])
def test_trie_against_the_plain_model(spark, escape):
    texts = ["abracadabra", "abraham", "", "brabant ä"]
    trie = ppm.train(spark.createDataFrame([(t,) for t in texts], "text string"), depth=3, escape=escape)
    plain = ppm.Adaptive(3, escape)
    for t in texts:
        raw = bytes([ppm.PAD] * 3) + t.encode() + bytes([ppm.END])
        for i in range(3, len(raw)):
            plain.learn(raw[i - 3 : i], raw[i])
    for t in [*texts, "abrade", "zzz", "\x00"]:
        raw = np.frombuffer(t.encode(), np.uint8)
        assert trie.score(raw, np.array([0, len(raw)]))[0] == pytest.approx(plain.code(t, learn=False), abs=1e-9)
    for context in (b"abr", b"\xfe\xfe\xfe", b"qqq"):
        assert sum(plain.distribution(context).values()) == pytest.approx(1)


def test_pruned_trie_still_sums_to_one(spark):
    trie = ppm.train(spark.createDataFrame([(prose(300, i),) for i in range(5)], "text string"), depth=4, max_nodes=400)
    assert sum(len(level.nodes) for level in trie.levels) <= 400
    for context in (b"the ", b"zzzz", b"x1 q"):
        grams = np.array([int.from_bytes(context, "big") << 8 | s for s in range(256)], np.uint64)
        assert (10 ** trie.log10(grams)).sum() == pytest.approx(1)


@pytest.mark.parametrize("escape", ["C", "D"])
@pytest.mark.parametrize("most", [0, 400, 4000])
def test_rare_contexts_count_in_full(spark, odd, monkeypatch, escape, most):
    monkeypatch.setattr(ppm, "PART_ROWS", 500)
    learn = spark.createDataFrame([(prose(300, i),) for i in range(5)], "text string")
    whole, cut = (ppm.train(learn, depth=5, max_nodes=n, escape=escape) for n in (10**7, most))
    assert whole.rest is None and sum(len(level.nodes) for level in cut.levels) <= most and cut.rest.count() > 0
    tried = odd.select("doc_id", "text", F.monotonically_increasing_id().alias("n"))
    want, got = (ppm.score(tried, m).orderBy("n").collect() for m in (whole, cut))
    assert got[0].asDict().keys() == want[0].asDict().keys() and len(got) == len(want)
    for a, b in zip(got, want, strict=True):
        assert (a.n, a.text) == (b.n, b.text) and a.score == pytest.approx(b.score, abs=1e-6)


def test_empty_training_and_odd_rows(spark, odd):
    model = ppm.train(odd.limit(0))
    got = ppm.score(odd.select("doc_id", "text"), model).collect()
    assert all(r.score == pytest.approx(-(len((r.text or "").encode()) + 1) * np.log10(256)) for r in got)
    adaptive = ppm.score_adaptive(odd.filter("length(text) < 100"), depth=2).collect()
    assert all(r.score < 0 for r in adaptive)


def test_scoring_takes_little_memory():
    """What a worker needs besides the trie doesn't follow the bytes of a batch."""
    import tracemalloc

    raw = np.random.RandomState(0).randint(97, 105, 6 << 20).astype(np.uint8)
    offsets = np.arange(0, len(raw) + 1, 1 << 14, dtype=np.int64)
    keys = [np.unique(ppm.grams(raw[: 1 << 16], np.array([0, 1 << 16]), 5)[0] & np.uint64((1 << 8 * (k + 1)) - 1)) for k in range(6)]
    trie = ppm.Trie.build(5, keys, [np.ones(len(x)) for x in keys])
    tracemalloc.start()
    try:
        got = trie.score(raw, offsets)
        peak = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert peak < 100 << 20
    assert got[5] == trie.score(raw[offsets[5] : offsets[6]], np.array([0, 1 << 14]))[0]


@pytest.mark.parametrize("hot", [1000, 3])
def test_base_score(spark, odd, hot):
    learn = [t for i, t in ODD if i != 8]
    counts = Counter(w for t in learn for w in (t or "").encode().lower().split())
    counts[None] = len(learn)
    total, distinct = sum(counts.values()), len(counts)
    table = unigram.vocabulary(odd.filter("doc_id is null or doc_id <> 8"))
    rows = unigram.base_scores(odd.select("doc_id", "text", F.monotonically_increasing_id().alias("n")), table, hot).orderBy("n").collect()
    for r, (_, t) in zip(rows, ODD, strict=True):
        words = [*(t or "").encode().lower().split(), None]
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(words), sum(counts[w] > 0 for w in words), total)
        assert r.base_score == pytest.approx(sum(np.log10((counts[w] + 1) / (total + distinct + 1)) for w in words))


# ---- token files ----------------------------------------------------------------------------------


@settings(max_examples=60, deadline=None)
@given(st.lists(st.lists(st.sampled_from([0, 1, 255, 256, 65535, 65536, 1 << 24, (1 << 32) - 1]), max_size=9), max_size=6))
def test_blocks(documents):
    values, sizes = token_files.unpack(token_files.pack([np.array(d, np.uint32) for d in documents]))
    assert sizes.tolist() == [len(d) for d in documents] and values.tolist() == [x for d in documents for x in d]


def test_token_files(spark, odd):
    from tokenizers import Tokenizer

    path = token_files.new_path(spark)
    code = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    token_files.write(odd, "doc_id", _tokenizer_assets.path("byte_bpe_50k.json"), 50_257, path)
    got = token_files.read(spark, path).orderBy("start").collect()
    want = Counter((i, zlib.crc32(np.array([*code.encode(t or "", add_special_tokens=False).ids, 0], "<u4").tobytes())) for i, t in ODD)
    assert Counter((r.doc_id, r.ids_crc32) for r in got) == want
    assert [r.start for r in got] == [0, *np.cumsum([r.n_tokens for r in got])[:-1]]
    assert [r.doc_id for r in got] == sorted([i for i, _ in ODD], key=lambda i: (i is not None, i))
    ids = {(r.doc_id, tuple(r.ids)) for r in token_files.read_ids(spark, path).collect()}
    assert (4, (*code.encode("one").ids, 0)) in ids
    empty = token_files.new_path(spark)
    token_files.write(odd.limit(0), "doc_id", _tokenizer_assets.path("byte_bpe_50k.json"), 50_257, empty)
    assert token_files.read(spark, empty).count() == 0


# ---- sharding --------------------------------------------------------------------------------------


def test_sharding(spark, odd):
    names = [f"s{i}" for i in range(7)]
    owner = sharding.fill(names, 1009)
    share = np.bincount(owner)
    assert share.min() >= 1009 // 7 and share.max() <= 1009 // 7 + 1
    fewer = sharding.fill(names[:-1], 1009)
    assert (owner == fewer)[owner != 6].mean() > 0.6
    rows = sharding.place(odd, "doc_id", names, 1009).collect()
    assert len(rows) == len(ODD)
    for r in rows:
        slot = int(hashlib.md5(str("" if r.doc_id is None else r.doc_id).encode()).hexdigest()[:12], 16) % 1009
        assert (r.slot, r.shard) == (slot, names[owner[slot]])
    for bad in (lambda: sharding.fill([]), lambda: sharding.fill(["a", "a"]), lambda: sharding.fill(["a"], 1000)):
        with pytest.raises(ValueError):
            bad()


# ---- quality --------------------------------------------------------------------------------------


def counted(text):
    text = text or ""
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    windows = Counter(tuple(words[i : i + 3]) for i in range(len(words) - 2))
    twice = {i + k for i in range(len(words) - 2) if windows[tuple(words[i : i + 3])] > 1 for k in range(3)}
    lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(twice)


def test_quality_counts(spark, odd):
    more = [(20, "a b c a b c\nz | z\n\nz | z\n# $ %"), (21, "w " * 100)]
    docs = odd.select("doc_id", "lang", "source", "text").union(spark.createDataFrame([(i, "en", "src", t) for i, t in more], "doc_id long, lang string, source string, text string"))
    rows = Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) for r in quality.judge(docs).collect())
    assert rows == Counter((i, *counted(t)) for i, t in [*ODD, *more])
    assert quality.judge(docs.limit(0)).count() == 0


def test_quality_limits_follow_the_group(spark):
    good = [(i, "en", "a", prose(120, i)) for i in range(80)]
    bad = [(900, "en", "a", " ".join(f"#{w}*|" for w in prose(120, 1).split())), (901, "en", "a", "w " * 200), (902, "en", "a", "short")]
    kept = {r.doc_id for r in quality.judge(spark.createDataFrame(good + bad, "doc_id long, lang string, source string, text string")).filter("kept").collect()}
    assert kept == set(range(80))


# ---- near duplicates --------------------------------------------------------------------------------


def test_components(spark):
    r = np.random.RandomState(0)
    edges = [(int(a), int(b)) for a, b in r.randint(0, 300, (220, 2))] + [(1000 + i, 1001 + i) for i in range(40)]
    label = {x: x for e in edges for x in e if e[0] != e[1]}
    for _ in range(400):
        for a, b in edges:
            if a != b:
                label[a] = label[b] = min(label[a], label[b])
    got = {x.id: x.label for x in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == label
    assert components.components(spark.createDataFrame([], "a long, b long")).count() == 0


def same_set(text, size):
    words = (text or "").encode().lower().split()
    return frozenset(tuple(words[i : i + size]) for i in range(max(len(words) - size, 0) + 1)) if words else frozenset()


def classes_of(rows, size):
    sets = [(i, same_set(t, size)) for i, t in rows if i is not None]
    label = {i: i for i, _ in sets}

    def find(x):
        while label[x] != x:
            x = label[x]
        return x

    for (i, a), (j, b) in combinations(sets, 2):
        if a and b and 100 * len(a & b) >= 80 * len(a | b):
            x, y = find(i), find(j)
            label[max(x, y)] = min(x, y)
    return {i: find(i) for i, _ in sets}


@pytest.mark.parametrize("size", [2, 5])
def test_near_documents(spark, size):
    rows = [(i, t) for i, t in ODD[:9]] + [(100 + i, prose(100, 50 + i % 4) + f" tail{i} " + prose(i % 3, i)) for i in range(24)]
    got = near_dedup.classes(spark.createDataFrame(rows, "doc_id long, text string"), size=size).collect()
    want = classes_of(rows, size)
    assert {r.doc_id: r.component_id for r in got} == want
    assert all(r.kept == (r.doc_id == r.component_id) and r.n_shingles == len(same_set(dict(rows)[r.doc_id], size)) for r in got)
    assert near_dedup.classes(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_near_documents_with_odd_ids(spark, odd):
    got = near_dedup.classes(odd, size=5).collect()
    assert len(got) == len(ODD)


# ---- lines ----------------------------------------------------------------------------------------


def test_lines(spark):
    a, b = prose(30, 1), prose(30, 2)
    rows = [(1, f"{a}\n\nfirst"), (2, f"{a} end\n{b}\nfirst"), (3, f"{b.upper()}\nonly here"), (4, None), (5, ""), (6, "\n \n"), (7, a)]
    docs = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, lang string")
    got = {r.doc_id: r for r in line_dedup.dedup(docs).collect()}
    assert got[1].text == rows[0][1] and got[2].text == b and got[3].text == "only here" and got[7].text == ""
    assert (got[4].text, got[5].text, got[6].text) == (None, "", "\n \n")
    assert [got[i].n_removed for i in range(1, 8)] == [0, 2, 1, 0, 0, 0, 1] and got[2].n_lines == 3
    assert line_dedup.dedup(docs.limit(0)).count() == 0
    assert {r.doc_id: r.n_lines for r in line_dedup.dedup(docs.withColumn("n_lines", F.lit(99))).collect()} == {i: got[i].n_lines for i in got}


def test_long_lines_with_character_edits(spark):
    r = np.random.RandomState(3)
    letters = list("abcdefghijklmnopqrstuvwxyz")
    spans = lambda t: {t[i : i + line_dedup.SHINGLE] for i in range(len(t) - line_dedup.SHINGLE + 1)}
    rows = []
    while len(rows) < 120:
        a = " ".join("".join(r.choice(letters, r.randint(6, 12))) for _ in range(27))
        b = list(a)
        for at in r.choice(len(b), round(len(b) * 0.016), replace=False):
            b[at] = r.choice(letters)
        b = "".join(b)
        if a != b and 100 * len(spans(a) & spans(b)) >= line_dedup.SHARE * len(spans(a) | spans(b)):
            rows += [(2 * len(rows), a), (2 * len(rows) + 1, b)]
    got = line_dedup.dedup(spark.createDataFrame(rows, "doc_id long, text string"))
    found = got.agg(F.sum("n_removed").alias("n")).first().n
    print("found", found, "of", len(rows) // 2)
    assert found >= 0.97 * len(rows) / 2


def test_lines_plan_has_no_python(spark, odd):
    lines = line_dedup.lines_of(odd.select(F.col("doc_id").alias("id"), F.xxhash64("text").alias("mark"), "text"))
    plan = line_dedup.signed(lines)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


# ---- decontamination ------------------------------------------------------------------------------


def test_leaks(spark):
    item, other = prose(40, 77), prose(25, 78)
    words = item.split()
    edited = " ".join([words[0], "changed", *words[2:]])
    docs = [(1, prose(50, 3) + " " + item + " " + prose(20, 4)), (2, edited), (3, prose(200, 6)), (4, None), (5, ""), (6, " ".join(words[:15])), (7, f"{other.upper()}!"), (8, "tiny one")]
    bench = spark.createDataFrame([(10, item), (11, other), (12, None), (13, ""), (14, "tiny one")], "item_id long, text string")
    got = {r.doc_id: [x.item_id for x in r.leaks] for r in decontaminate.matches(spark.createDataFrame(docs, "doc_id long, text string"), bench).collect()}
    assert got == {1: [10], 2: [10], 3: [], 4: [], 5: [], 6: [], 7: [11], 8: [14]}
    none = decontaminate.matches(spark.createDataFrame(docs, "doc_id long, text string"), bench.limit(0))
    assert none.filter("size(leaks) > 0").count() == 0


def test_radius_holds_similar_windows():
    items = decontaminate.Items([(i, prose(40, i)) for i in range(60)])
    words, missed, seen = decontaminate.Words(), 0, 0
    for i in range(60):
        w = prose(40, i).split()
        w[i % 4] = "other"  # four shingles of 36 at most, so 0.8 or more
        h = words.of(" ".join(w))
        print_ = decontaminate.fingerprint(decontaminate.signs(decontaminate.shingles(h, 5)).sum(0))
        seen += 1
        missed += i not in items.near(print_[None], 40)[1]
    assert missed == 0 and seen == 60


# ---- personal data ----------------------------------------------------------------------------------


def base_of(text):
    text, out = text or "", []
    kinds = (("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]"))
    for k, (kind, pattern) in enumerate(kinds):
        for m in re.finditer(pattern, text):
            d = re.sub("[^0-9]", "", m.group())
            luhn = sum(sum(divmod(2 * int(c), 10)) if i % 2 else int(c) for i, c in enumerate(reversed(d))) % 10 == 0
            fine = {"email": True, "ip": all(int(x) <= 255 for x in m.group().split(".")) if kind == "ip" else True, "card": 12 <= len(d) <= 19 and luhn, "phone": 9 <= len(d) <= 15}[kind]
            if fine:
                out.append((m.start(), k, m.end()))
    return ",".join(f"{kinds[k][0]}:{a}:{b}" for a, k, b in sorted(out))


CASES = ["mail a.b@c.example.com now", "x@y z@w.de,q@r.fr_s@t.uk", "1.2.3.4.5 999.1.1.1 010.0.0.255", "4111 1111 1111 1111 and 4111-1111-1111-1112", "5 4111111111111111", "call +1 (988) 555-2485 or +49-30", "é日 +33 1 23 45 67 89", "a@b.c@d.e", "1" * 400, "12  4111111111111111 7", "0" * 13, "+1234567890123456", "a" * 3000 + "@", None, ""]


def test_base_spans(spark):
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(CASES)], "doc_id long, text string")
    got = {r.doc_id: r for r in personal_data.find(docs).select("doc_id", personal_data.listed(F.col("base")).alias("b"), personal_data.listed(F.col("spans")).alias("s")).collect()}
    for i, t in enumerate(CASES):
        assert got[i].b == base_of(t), t
        assert set(filter(None, got[i].b.split(","))) <= set(got[i].s.split(","))


def test_added_spans_and_redaction(spark):
    texts = ["write to jane.doe [at] mailhost [dot] com today", "phone: (415) 555-0134.", "order 1234/567/8901 of 2020", "plain prose without anything", "mail a@b.org now"]
    rows = personal_data.redact(spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")).orderBy("doc_id").collect()
    assert "<email>" in rows[0].text and "jane" not in rows[0].text and "<phone>" in rows[1].text
    assert rows[3].text == texts[3] and rows[4].text == "mail <email> now"


def test_model_on_rows_apart(spark):
    trees, least = personal_data.model(spark)
    rows = spark.createDataFrame(personal_data.examples(800, seed=99), "kind int, what string, before string, after string, label int")
    made = personal_data.features(F.col("kind"), F.col("what"), F.col("before"), F.col("after"))
    limit = F.element_at(F.array(*map(F.lit, least)), F.col("kind") + 1)
    got = rows.select("label", (trees.column(made) >= limit).alias("hit")).collect()
    hits = [r for r in got if r.hit]
    assert sum(r.label for r in hits) >= 0.95 * len(hits) and len(hits) >= 0.8 * sum(r.label for r in got)


def test_trees_as_columns(spark):
    r = np.random.RandomState(1)
    x = r.rand(400, 2)
    trees = boosting.Trees(["a", "b"], rounds=8).fit(x, ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.5)).astype(float))
    df = spark.createDataFrame([(float(a), float(b)) for a, b in x[:50]], "a double, b double")
    got = [row.p for row in df.select(trees.column({"a": F.col("a"), "b": F.col("b")}).alias("p")).collect()]
    assert np.allclose(got, trees.probability(x[:50]))
    with pytest.raises(ValueError):
        boosting.Trees(["a"]).fit(np.zeros((boosting.MOST_ROWS + 1, 1)), np.zeros(boosting.MOST_ROWS + 1))


# ---- repeated bytes ---------------------------------------------------------------------------------


def stripped(rows, depth=200):
    raw = [(t or "").encode() for _, t in rows]
    seen = Counter(b[s : s + depth] for b in raw for s in range(len(b) - depth + 1))
    out = []
    for (i, _), b in zip(rows, raw, strict=True):
        gone = np.zeros(len(b), bool)
        for s in range(len(b) - depth + 1):
            if seen[b[s : s + depth]] > 1:
                gone[s : s + depth] = True
        out.append((i, len(b), int(gone.sum()), int((np.diff(np.r_[0, gone.view(np.int8)]) == 1).sum()), hashlib.sha256(np.frombuffer(b, np.uint8)[~gone].tobytes()).hexdigest()))
    return Counter(out)


@pytest.mark.parametrize("few", [64, 2])
def test_repeated_bytes(spark, monkeypatch, few):
    monkeypatch.setattr(repeated_bytes, "FEW", few)
    shared = prose(60, 31)
    rows = [*ODD, *((40 + i, f"{prose(20 + i, 60 + i)} {shared} {prose(15, 90 + i)}") for i in range(9)), (60, shared + " " + shared), (61, "ab" * 300), (62, prose(30, 200) + "a" * 199)]
    docs = spark.createDataFrame([(i, t) for i, t in rows], "doc_id long, text string")
    got = Counter(tuple(r) for r in repeated_bytes.digest(repeated_bytes.strip(docs)).collect())
    assert got == stripped(rows)
    assert repeated_bytes.digest(repeated_bytes.strip(docs.limit(0))).count() == 0


def test_long_text_in_parts(spark, monkeypatch):
    monkeypatch.setattr(repeated_bytes, "PIECE", 1 << 12)
    rows = [(1, LONG), (2, prose(500, 8) + LONG[3000:9000])]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    blocks = [b for p in repeated_bytes.pieces(np.frombuffer(LONG.encode(), np.uint8), np.array([0, len(LONG)])) for b in [repeated_bytes.Blocks(*p)]]
    assert sum(int(b.n.sum()) for b in blocks) == len(LONG) - 199
    assert Counter(tuple(r) for r in repeated_bytes.digest(repeated_bytes.strip(docs)).collect()) == stripped(rows)


# ---- all together -----------------------------------------------------------------------------------


@pytest.mark.parametrize("name", ["op2_bpe_round_trip", "op6_decontaminate", "op8_quality_rules", "op10_sharding"])
def test_queries_take_whole_tables(spark, sf, name):
    got = queries.QUERIES[name](spark, sf)
    assert got.count() == spark.read.parquet(f"{sf}/documents.parquet").count() and "doc_id" in got.columns


def test_pipeline(spark, sf):
    import corpus_pipeline

    out = corpus_pipeline.run(spark, sf).collect()
    docs = {r.doc_id: r for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    ids = [r.doc_id for r in out]
    assert len(ids) == len(set(ids)) and set(ids) <= set(docs) and 0.5 * len(docs) < len(ids) < len(docs)
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality rules", "line dedup", "near-duplicate documents", "benchmark decontamination", "byte-level BPE"]
