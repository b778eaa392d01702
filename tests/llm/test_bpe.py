import base64

from segspark import _tokenizer_assets as P
import pytest
import tiktoken
from hypothesis import given, settings
from hypothesis import strategies as st

from segspark.llm import bpe

PATH = P.path("byte_bpe_50k.tiktoken")
ODD = ["", " ", "a  b", "a \nb", "\n a", "it's  fine \t x ", "é² 12a'll", "x" * 3000, "ab " * 50, " lead", "trail ", "a\n\nb c", "the the", "  x", "a  b", "日本語 テキスト", "\x00 \x1c a"]


@pytest.fixture(scope="module")
def official():
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(PATH, "rb"))}
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


def ids(text):
    return [int(i) for part in bpe.remembered(PATH, P.PATTERN).of(text) for i in part[0].split()]


@pytest.mark.parametrize("text", ODD)
def test_same_ids_as_the_public_library(official, text):
    want = official.encode_ordinary(text)
    ranks = bpe.vocabulary(PATH, P.PATTERN)
    assert ranks.encode(text) == want
    assert ids(text) == want
    assert ranks.decode(want) == text.encode()


@settings(max_examples=150, deadline=None)
@given(st.text(st.characters(blacklist_categories=["Cs"]), max_size=80))
def test_any_text(official, text):
    want = official.encode_ordinary(text)
    assert ids(text) == want and bpe.vocabulary(PATH, P.PATTERN).encode(text) == want


def test_what_is_remembered():
    """A word is merged once whatever marks follow it, a chunk is one string, and forgetting changes no ids."""
    ranks, merged = bpe.vocabulary(PATH, P.PATTERN), []

    def make(match):
        merged.append(match)
        return " ".join(map(str, ranks.merge(match.encode())))

    text = "a " + " ".join(w + mark for mark in ("", ",", ".", "?") for w in ("qzxw", "vbkzq", "jxqw"))
    roomy, tight = bpe.Pieces(ranks.pattern.findall, make, 1000), bpe.Pieces(ranks.pattern.findall, make, 4)
    want = " ".join(map(str, ranks.encode(text)))
    assert roomy.coded(text) == want and sorted(merged) == sorted(["a", " qzxw", " vbkzq", " jxqw", ",", ".", "?"])
    assert tight.coded(text) == want and len(tight) <= 2 and len(tight.before) <= 2
    assert all(isinstance(x, str) for x in roomy.values())


def test_leftmost_pair_first():
    ranks = bpe.Ranks({bytes([b]): b for b in range(256)} | {b"aa": 256, b"aab": 257}, r"(?s:.+)")
    assert ranks.encode("aaab") == [256, 97, 98]


def test_whole_vocabulary_needed():
    with pytest.raises(ValueError):
        bpe.Ranks({b"a": 0}, ".")


def test_frames(spark):
    rows = [(i, t) for i, t in enumerate(ODD)] + [(99, None), (0, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    back = bpe.decode(bpe.encode(df, PATH, P.PATTERN), PATH, P.PATTERN).collect()
    assert all(bytes(r.decoded) == (r.text or "").encode() for r in back)
    out = bpe.round_trip(df, PATH, P.PATTERN)
    assert out.count() == len(rows) and out.columns == ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
    assert bpe.round_trip(df.limit(0), PATH, P.PATTERN).count() == 0
