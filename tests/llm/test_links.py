"""Links, lines, limits and leaks against brute force; columns that clash; stages of the pipeline on odd tables."""

from collections import Counter
from itertools import combinations

import corpus_pipeline
import numpy as np
import pytest
from pyspark.sql import functions as F

from segspark.llm import bpe, common, components, decontaminate, line_dedup, near_dedup, personal_data, ppm, quality, sharding, token_files, unigram

from segspark import _tokenizer_assets

LETTERS = list("abcdefghijklmnopqrstuvwxyz")


def spans(line):
    n = line_dedup.SHINGLE
    return frozenset(line[i : i + n] for i in range(len(line) - n + 1)) or frozenset([line])


def linked(a, b):
    return 100 * len(a & b) >= 80 * len(a | b)


def classes_of(sets):
    label = {i: i for i in sets}

    def find(x):
        while label[x] != x:
            x = label[x]
        return x

    for (i, a), (j, b) in combinations(sets.items(), 2):
        if a and b and linked(a, b):
            x, y = find(i), find(j)
            label[max(x, y)] = min(x, y)
    return {i: find(i) for i in sets}


def edited(r, words, n):
    words = list(words)
    for _ in range(n):
        at, kind = r.randint(len(words)), r.randint(3)
        new = "".join(r.choice(LETTERS, r.randint(2, 7)))
        words[at : at + 1] = [[new], [], [words[at], new]][kind]
    return " ".join(words)


@pytest.mark.parametrize("second", [0, 3])
def test_large_groups_of_near_copies(spark, monkeypatch, second):
    """Members around two centres, many of them just apart from either, lose no link and make few pairs."""
    monkeypatch.setattr(components, "SECOND", second or 1)
    made = []
    real = components.deviating_alike

    def counted(*a):
        out = real(*a)
        made.append(out.count())
        return out

    monkeypatch.setattr(components, "deviating_alike", counted)
    r = np.random.RandomState(4)
    base = ["".join(r.choice(LETTERS, r.randint(2, 8))) for _ in range(120)]
    other = edited(r, base, 14).split()
    rows = [(i, edited(r, base if i % 3 else other, r.randint(0, 14))) for i in range(420)]
    got = {x.doc_id: x.component_id for x in near_dedup.classes(spark.createDataFrame(rows, "doc_id long, text string"), size=2).collect()}
    want = classes_of({i: frozenset(zip(t.split(), t.split()[1:])) for i, t in rows})
    assert got == want and len(set(want.values())) > 3
    assert made and made[0] < 420 * 419 / 2 / 4


@pytest.mark.parametrize("length", [12, 50, 220, 400, 2000])
def test_recall_of_lines_near_the_threshold(spark, length):
    r = np.random.RandomState(length)
    rows = []
    while len(rows) < 300:
        a = ""
        while len(a) < length:
            a += "".join(r.choice(LETTERS, r.randint(3, 12))) + " "
        a = a[:length].strip()
        b = list(a)
        for at in r.choice(len(b), max(1, round(len(b) * r.uniform(0.008, 0.022))), replace=False):
            b[at] = r.choice(LETTERS)
        b = "".join(b) if length > 30 else a + r.choice(LETTERS)
        x, y = spans(a), spans(b)
        if a != b and 0.8 <= len(x & y) / len(x | y) <= (0.84 if length > 30 else 1):
            rows += [(len(rows), a), (len(rows) + 1, b)]
    gone = line_dedup.dedup(spark.createDataFrame(rows, "doc_id long, text string")).agg(F.sum("n_removed")).first()[0]
    assert 0.97 * len(rows) / 2 <= gone <= len(rows) / 2


def test_lines_of_a_table_by_brute_force(spark, sf):
    """Which lines stay in all documents: removals only within a component, and nearly all of them."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    got = {x.doc_id: x.text for x in line_dedup.dedup(docs).collect()}
    at = [(x.doc_id, no, line.strip(" \t\r\f\v").lower()) for x in docs.collect() for no, line in enumerate((x.text or "").split("\n"))]
    at = sorted(x for x in at if x[2])
    lines = {}
    for i, (_, _, line) in enumerate(at):
        lines.setdefault(line, i)
    label = classes_of({i: spans(line) for line, i in lines.items()})
    first, want = {}, Counter()
    for i, (doc, _, line) in enumerate(at):
        if first.setdefault(label[lines[line]], i) != i:
            want[doc] += 1
    count = lambda t: sum(1 for x in (t or "").split("\n") if x.strip(" \t\r\f\v"))
    removed = {x.doc_id: count(x.text) - count(got[x.doc_id]) for x in docs.collect()}
    assert sum(removed.values()) >= 0.98 * sum(want.values())
    assert sum(max(n - want[d], 0) for d, n in removed.items()) <= 0.02 * sum(want.values())


def test_bands_are_a_plane():
    bands = line_dedup.bands()
    pairs = Counter(frozenset(p) for b in bands for p in combinations(b, 2))
    assert len(bands) == 20 and set(pairs.values()) == {1} and all(len(set(b)) == 5 for b in bands)


def test_signatures_of_any_characters(spark):
    """Minima over all shingles, whatever the characters and wherever pieces end, from few rows of the aggregation."""
    r = np.random.RandomState(8)
    alphabet = [*"abcdef ", "é", "語", "\U0001f600"]
    rows = [(i, "".join(r.choice(alphabet if i % 2 else LETTERS, n))) for i, n in enumerate([1, 2, 5, 5, 6, 6, 7, 13, 14, 36, 37, 38, 69, 70, 300, 301])]
    lines = spark.createDataFrame(rows, "lid long, line string")
    each = spark.createDataFrame([(i, x) for i, t in rows for x in spans(t)], "lid long, x string")
    want = each.groupBy("lid").agg(*(F.min(F.hash("x").bitwiseXOR(F.lit(line_dedup.constant(i)))).alias(f"m{i}") for i in range(line_dedup.MINIMA)))
    got = line_dedup.signed(lines).drop("copies")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    plan = line_dedup.signed(lines)._jdf.queryExecution().optimizedPlan().toString()
    assert "{6,37}" in plan


def test_lines_of_white_space_are_blank(spark):
    docs = spark.createDataFrame([(1, "\t\nx y z w\n\r"), (2, "\t\nx y z w \r\n\f")], "doc_id long, text string")
    got = {x.doc_id: (x.text, x.n_lines, x.n_removed) for x in line_dedup.dedup(docs).collect()}
    assert got == {1: ("\t\nx y z w\n\r", 1, 0), 2: ("\t\n\f", 1, 1)}


def test_lines_are_split_twice(spark, monkeypatch):
    """Once to sign them, and once for the places and texts of lines that have copies or candidates."""
    split, real = [], common.keep

    def seen(df, label, *a):
        if "split(" in df._jdf.queryExecution().optimizedPlan().toString():
            split.append(label)
        return real(df, label, *a)

    for module in (common, line_dedup):
        monkeypatch.setattr(module, "keep", seen)
    near = "a line of some words that stand in two documents"
    rows = [(1, f"{near}\nsame here"), (2, f"{near}s\nsame here\nonly here"), (3, "same here\nsame here")]
    got = {x.doc_id: (x.text, x.n_removed) for x in line_dedup.dedup(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: (rows[0][1], 0), 2: ("only here", 2), 3: ("", 2)}
    assert split == ["line-signs", "line-places"]


def test_large_sides_are_met_through_a_sieve(spark, sf, monkeypatch):
    """Beyond broadcast, rows that can't meet a row of the other side are not exchanged; the lines that stay are the same."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    whole = {tuple(r) for r in line_dedup.dedup(docs).collect()}
    plans, real = {}, common.keep

    def kept(df, label, options=None):
        plans[label] = df._jdf.queryExecution().optimizedPlan().toString()
        return real(df, label, options)

    for module in (common, line_dedup):
        monkeypatch.setattr(module, "keep", kept)
    monkeypatch.setattr(common, "BROADCAST", 64)
    assert {tuple(r) for r in line_dedup.dedup(docs).collect()} == whole
    assert [x for x in ("line-places", "buckets", "features") if "getbit" not in plans[x]] == []
    lines = spark.range(2000).select((F.col("id") * 7 - 3000).alias("lid"))
    side = spark.range(150).select((F.col("id") * 70 - 3000).alias("lid"), F.lit(1).alias("asked"))
    met = common.met_with(lines, side, "lid", 24)
    assert sorted(map(tuple, met.collect())) == [(i * 70 - 3000, 1) for i in range(150)]


def test_ends_of_lines_are_trimmed(spark):
    """Only lines that end in white space are walked; the others are as they were, whatever bytes they end in."""
    rows = [(a + inner + b,) for a in ("", " ", "\t\v", "\r\f ") for b in ("", " ", "\v", "\f\t") for inner in ("", "x", "x \t y", "é", "\u00a0z\u00a0", "\U0001f600")]
    got = spark.createDataFrame(rows, "line string").select("line", line_dedup.trimmed(F.col("line")).alias("cut"))
    assert all(x.cut == x.line.strip(" \t\r\f\v") for x in got.collect())


def test_members_that_share_no_bucket_are_not_told_apart(spark):
    """One item meets forty unlike others, each in a bucket of two: the forty are compared with it and with nothing else."""
    asked = []
    table = spark.createDataFrame([(1000 + i, i % 3, at) for i in range(40) for at in (i, 99)], "key long, t int, id long")

    def with_sets(pairs):
        asked.append(pairs.count())
        own = lambda c: F.array(*(F.xxhash64(F.lit(i), c) for i in range(20)))
        return pairs.withColumn("x", own("a")).withColumn("y", own("b"))

    features = table.select("id").distinct()
    found = components.link(lambda lot, lots: table.filter(F.col("t") % lots == lot), features, lambda a, b: F.lit(True), with_sets, 80, start=1)
    assert found.isEmpty() and sum(asked) == 40
    common.forget(found)


def test_second_hubs_come_by_one_pass(spark):
    """The least and greatest ids of each group, cut in each task before the exchange, without joins."""
    rows = [(hub, 100 * hub + i) for hub, n in ((1, 40), (2, 6), (3, 5), (4, 1)) for i in range(n)]
    found = components.second_hubs(spark.createDataFrame(rows, "hub long, id long"))
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and "WindowGroupLimit" in plan
    by = {h: sorted(i for g, i in rows if g == h) for h, _ in rows}
    n = components.SECOND
    assert sorted(map(tuple, found.collect())) == sorted((h, i) for h, ids in by.items() for i in {*ids[:n], *ids[-n:]})


def test_elements_of_one_label_rank_no_pairs(spark, monkeypatch):
    """Differences that only members of one label share lead to no candidate rows."""
    ranked = []
    real = common.Scratch.keep

    def kept(self, df, label):
        out = real(self, df, label)
        if label == "ranked":
            ranked.append(out.count())
        return out

    monkeypatch.setattr(common.Scratch, "keep", kept)
    hub, other = list(range(100)), list(range(1000, 1040))
    sets = {0: hub, **{i: [*hub[:70], *other[: 30 + i % 3], 2000 + i] for i in range(1, 9)}}
    table = spark.createDataFrame(list(sets.items()), "id long, set array<long>")

    def with_sets(pairs):
        of = lambda side, to: table.select(F.col("id").alias(side), F.col("set").alias(to))
        return pairs.join(of("a", "x"), "a").join(of("b", "y"), "b")

    members = spark.createDataFrame([(0, i, 1, True) for i in range(1, 9)], "hub long, id long, label long, strange boolean")
    with common.Scratch() as scratch:
        assert components.deviating_alike(members, with_sets, 80, scratch).count() == 0
    assert ranked == [0]


def test_common_differences_make_no_rows(spark, monkeypatch):
    """What a large group's members have in common is placed inside their rows: only rare differences are joined, and ranks stay."""
    joined = []
    real = components.counted

    def kept(rows, met):
        out = real(rows, met)
        joined.append(out.count())
        return out

    monkeypatch.setattr(components, "counted", kept)
    hub, n = list(range(100)), 2 * components.OFTEN
    sets = {0: hub, **{i: [*hub[:60], *range(1000, 1016), *range(2000 + 24 * (i // 2), 2024 + 24 * (i // 2))] for i in range(2, n + 2)}}
    table = spark.createDataFrame(list(sets.items()), "id long, set array<long>")

    def with_sets(pairs):
        of = lambda side, to: table.select(F.col("id").alias(side), F.col("set").alias(to))
        return pairs.join(of("a", "x"), "a").join(of("b", "y"), "b")

    members = spark.createDataFrame([(0, i, i, True) for i in range(2, n + 2)], "hub long, id long, label long, strange boolean")
    for listed in (components.LISTED, 3, 0):
        monkeypatch.setattr(components, "LISTED", listed)
        with common.Scratch() as scratch:
            got = sorted(map(tuple, components.deviating_alike(members, with_sets, 80, scratch).collect()))
        want = [(i, j) for i, j in combinations(range(2, n + 2), 2) if linked(set(sets[i]), set(sets[j]))]
        assert len(want) == n / 2 and set(want) <= set(got) and len(got) < 2 * n
    # Each shares 24 differences with one other and 56 with all.
    assert joined == [n * 24, n * 77, n * 80]


def test_nothing_stays_but_what_is_read(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(common, "shared_dir", lambda _: str(tmp_path))
    rows = [(i, "the same line of some words here\nanother line that is not so rare") for i in range(5)] + [(9, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    line_dedup.dedup(docs).collect()
    assert [p.name.rsplit("-", 1)[0] for p in tmp_path.iterdir()] == ["line-gone"]
    near_dedup.classes(docs).collect()
    assert sorted(p.name.rsplit("-", 1)[0] for p in tmp_path.iterdir()) == ["classes", "line-gone"]


# ---- limits that follow the data ----------------------------------------------------------------------


def words_of(r, n, low, high):
    return " ".join("".join(r.choice(LETTERS, r.randint(low, high))) for _ in range(n))


def test_verdicts_follow_the_group(spark):
    """One text passes in a source of long words and fails in a source of short ones."""
    r = np.random.RandomState(2)
    rows = [(i, "en", "short", words_of(r, 80, 3, 6)) for i in range(300)] + [(1000 + i, "en", "long", words_of(r, 80, 8, 14)) for i in range(300)]
    probe = words_of(r, 80, 8, 14)
    rows += [(5000, "en", "short", probe), (5001, "en", "long", probe)]
    docs = spark.createDataFrame(rows, "doc_id long, lang string, source string, text string")
    got = {x.doc_id: (x.base_failed, x.kept) for x in quality.judge(docs).filter("doc_id >= 5000").collect()}
    assert got == {5000: (False, False), 5001: (False, True)}
    again = {x.doc_id: (x.base_failed, x.kept) for x in quality.judge(docs.repartition(7)).filter("doc_id >= 5000").collect()}
    assert again == got


def test_sketches_give_quartiles(spark):
    r = np.random.RandomState(5)
    values = {("en", "a"): r.gamma(2, 2, 400), ("en", "b"): r.gamma(9, 1, 300), ("fr", "a"): np.zeros(50)}
    rows = [(*g, float(x), 0.0, 0.0, float(x)) for g, v in values.items() for x in v]
    df = spark.createDataFrame(rows, "lang string, source string, symbol_share double, repeat_share double, dup_line_share double, word_length double")
    sketch = quality.sketched(df, ["lang", "source"])
    for at in (["lang", "source"], ["lang"], []):
        for x in quality.quartiles(sketch, at).filter("measure = 'word_length'").collect():
            all_ = np.concatenate([v for g, v in values.items() if all(x[c] == g[i] for i, c in enumerate(at))])
            assert x.total == len(all_)
            for q, have in ((0.25, x.q1), (0.75, x.q3)):
                want = np.sort(all_)[int(np.ceil(q * len(all_))) - 1]
                assert have == pytest.approx(want, rel=0.006)


# ---- leaks ------------------------------------------------------------------------------------------


def leaks_of(words, items):
    """By brute force, the items of which a window of their length has a weighted similarity of 0.8."""
    found = set()
    for key, item in items:
        if not item:
            continue
        size = min(5, len(item))
        cut = lambda w, k=size: Counter(tuple(w[i : i + k]) for i in range(len(w) - k + 1))
        want = cut(item)
        for a in range(max(len(words) - len(item), 0) + 1):
            mine = cut(words[a : a + len(item)])
            low = sum((mine & want).values())
            if low and 100 * low >= 80 * sum((mine | want).values()):
                found.add(key)
    return found


def test_leaks_by_brute_force(spark, sf):
    docs = [x.text for x in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    bench = [(x.item_id, x.text) for x in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    r = np.random.RandomState(6)
    for k, (_, text) in enumerate(bench):  # and with edits around the threshold
        docs.append(edited(r, text.split(), k % 4))
    items, words = decontaminate.Items(bench), decontaminate.Words()
    split = lambda t: decontaminate._WORD.findall((t or "").lower())
    cut = [(k, split(t)) for k, t in bench]
    known = {w for _, t in cut for w in zip(*(t[i:] for i in range(5)))}
    for t in docs:
        w = split(t)
        if len(w) < 5 or known & set(zip(*(w[i:] for i in range(5)))):
            assert {k for k, *_ in items.search(words.of(t))} == leaks_of(w, cut)


def test_candidates_come_from_the_multi_index():
    r = np.random.RandomState(0)
    items = decontaminate.Items([(i, words_of(r, 40, 3, 8)) for i in range(40)])
    prints = items.prints.copy()
    for i in range(len(prints)):  # as far apart as the radius allows, spread over the parts
        for bit in r.choice(decontaminate.BITS, decontaminate.RADIUS, replace=False):
            prints[i, bit // 16] ^= np.uint16(1 << bit % 16)
    at, item = items.near(prints, 40)
    assert set(range(40)) <= {a for a, i in zip(at.tolist(), item.tolist()) if a == i}
    words = decontaminate.Words()
    text = " ".join(["before"] * 30 + words_of(np.random.RandomState(0), 40, 3, 8).split() + ["after"] * 30)
    assert items.search(words.of(text))
    items.table = [(np.zeros_like(first), item[:0]) for first, item in items.table]
    assert not items.search(words.of(text))


# ---- special tokens, columns that clash, odd tables ------------------------------------------------------


def test_text_of_special_tokens_is_encoded_as_the_library_does(spark):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    code = Tokenizer.from_file(path)
    texts = ["a <|endoftext|> b", "<|endoftext|>", "plain words\nand lines", "x<|endoftext|>\n<|endoftext|>y", "<|endoftext |>"]
    got = token_files.encoder(path, "<u2")(texts)
    assert [np.frombuffer(x, "<u2").tolist() for x in got] == [code.encode(t, add_special_tokens=False).ids for t in texts]


def test_words_of_some_files_are_remembered():
    """A worker that meets 1,200,000 words in two batches makes none of them again."""
    made = []
    words = token_files.Words(lambda x: made.append(x) or b"", token_files.Encoder.MEMORY)
    for start in (0, 600_000, 0):
        for i in range(start, start + 600_000):
            words[str(i)]
        words.tidy()
    assert len(made) == 1_200_000


def test_unseen_words_are_merged_once_by_the_model():
    """Latin words go to the library's model alone, once each with and without a blank, also where little is remembered; ids are the library's."""
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    code = Tokenizer.from_file(path)
    r = np.random.RandomState(3)
    words = ["".join(r.choice([*LETTERS, "é", "ß", "Ñ", "ɏ"], r.randint(1, 9))) for _ in range(60)]
    marked = [w + r.choice([*".,;:!?"]) for w in words]
    plain = [" ".join(r.permutation(words + marked)) + "\n" + words[0] for _ in range(4)]
    odd = ["it's 12a x*** #y a\tb", "a  b", " a", "語 テキスト. é²", "x.y? \u00a0z z\u00a0", "\U0002ebf0. a\U0002ebf0!"]
    for memory in (1000, 8):
        own = token_files.Encoder(path, "<u2")
        for w in own.seen:
            w.most = memory // 2
        merged, whole = [], []
        model, rest = own.merge, own.whole
        own.merge = lambda x: merged.append(x) or model(x)  # noqa: B023
        own.whole = lambda x: whole.extend(x) or rest(x)  # noqa: B023
        for texts in (plain, odd):
            got = own(texts)
            assert [np.frombuffer(x, "<u2").tolist() for x in got] == [x.ids for x in code.encode_batch(texts, add_special_tokens=False)]
            if texts is plain:
                assert not whole and len(merged) == len(set(merged)) and len(merged) <= 2 * len(set(words))
        assert memory > 8 or all(len(w) <= 4 for w in own.seen)


@pytest.fixture(scope="module")
def clashing(spark):
    rows = [(1, "some words of a text that is plain\nand another line", "en", "s"), (2, None, None, "s"), (3, "", "en", None), (4, "some words of a text that is plain\nand another line", "en", "s")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    taken = ["n_tokens", "ids", "decoded", "leaks", "n_words", "symbol_share", "kept", "n_lines", "_mark", "_gone", "_gone_id", "slot", "shard", "score", "_row", "_rare", "part", "tail", "more", "spans", "base", "_proposed", "mark", "id", "n_chars"]
    return docs.select("*", *(F.lit(7).cast("long").alias(c) for c in taken))


def test_clashing_columns(spark, clashing):
    vocabulary, pattern = _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN
    bench = spark.createDataFrame([(1, "nothing of it is here at all")], "item_id long, text string")
    counts = unigram.vocabulary(clashing)
    done = {
        "encode": bpe.encode(clashing, vocabulary, pattern),
        "decode": bpe.decode(bpe.encode(clashing, vocabulary, pattern), vocabulary, pattern),
        "round_trip": bpe.round_trip(clashing, vocabulary, pattern),
        "leaks": decontaminate.matches(clashing, bench),
        "judge": quality.judge(clashing),
        "lines": line_dedup.dedup(clashing),
        "place": sharding.place(clashing, "doc_id", ["a", "b"], 101),
        "score": ppm.score(clashing, ppm.train(clashing)),
        "rare": ppm.score(clashing, ppm.train(clashing, max_nodes=20)),
        "adaptive": ppm.score_adaptive(clashing),
        "base": unigram.base_scores(clashing, counts, 3),
        "spans": personal_data.find(clashing),
    }
    for name, df in done.items():
        assert len(df.columns) == len(set(df.columns)), name
        rows = df.collect()
        assert len(rows) == 4 and {r.doc_id for r in rows} == {1, 2, 3, 4}, name
        untouched = {"n_chars", "more", "tail", "_row"}
        assert all(r[c] == 7 for r in rows for c in untouched), name



def test_stages_on_odd_tables(spark, sf, clashing):
    for docs in (clashing, clashing.limit(0)):
        for name, stage in corpus_pipeline.STAGES:
            out = stage(spark, docs, sf)
            rows = out.collect()
            if name != "byte-level BPE":
                assert out.columns == docs.columns, name
            assert all(r._row == 7 and r.kept == 7 for r in rows), name
    left = {name: sorted(r.doc_id for r in stage(spark, clashing, sf).collect()) for name, stage in corpus_pipeline.STAGES}
    assert left["quality rules"] == [] and left["line dedup"] == [1, 2, 3] and left["near-duplicate documents"] == [1, 2, 3] and left["benchmark decontamination"] == [1, 2, 3, 4]


def test_rows_of_equal_ids_are_judged_each(spark, sf):
    good = " ".join(f"word{i % 37}{i}" for i in range(90))
    docs = spark.createDataFrame([(1, good, "en", "a", 1), (1, "short", "en", "a", 1), (1, good, "en", "a", 1)], "doc_id long, text string, lang string, source string, n_chars long")
    assert [r.text for r in corpus_pipeline.quality_rules(spark, docs, sf).collect()] == [good, good]
