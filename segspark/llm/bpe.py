"""Byte-level BPE: encoding by merge ranks, and decoding.

Each match of the vocabulary's pattern is merged by itself. A segment tree over the match's byte
positions holds, for every position that still starts a piece with a right neighbour, the rank of
that pair; its root is the least rank, leftmost among equals. A merge changes three leaves: the
merged piece, its left neighbour and the piece that vanished, so a match of n bytes takes
O(n log n) time whatever its text. Matches repeat, so each task remembers those it has merged.

Defined results: a null or empty text has no ids and decodes to no bytes; equal rows get equal
ids; bytes that no rank covers cannot occur, since a vocabulary holds all 256 single bytes (else
``Ranks`` raises).
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Callable
from functools import lru_cache

import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .common import spans_of, text_bytes

NONE = 1 << 40
FREE = NONE << 32
#: Chunks that a worker remembers; when there are more, those that were not met of late are forgotten.
MEMORY = 400_000


class Ranks:
    """A vocabulary: bytes to id, where a lower id merges first."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        if any(bytes([b]) not in ranks for b in range(256)):
            raise ValueError("a byte-level vocabulary needs all 256 single bytes")
        self.ranks, self.pattern = ranks, regex.compile(pattern)
        self.pieces = {i: b for b, i in ranks.items()}
        self.pairs = [ranks.get(bytes((a, b)), NONE) << 32 for a in range(256) for b in range(256)]

    @staticmethod
    def load(path: str, pattern: str) -> Ranks:
        with open(path, "rb") as file:
            return Ranks({base64.b64decode(a): int(b) for a, b in map(bytes.split, file)}, pattern)

    def merge(self, word: bytes) -> list[int]:
        """The ids of one match."""
        whole = self.ranks.get(word)
        if whole is not None:
            return [whole]
        n, pairs = len(word), self.pairs
        size = 1 << (n - 1).bit_length()
        ends, before = list(range(1, n + 1)), list(range(-1, n - 1))
        get = self.ranks.get
        # Node i covers nodes 2i and 2i+1; a leaf holds rank * 2^32 + position, so equal ranks go left first.
        tree = [FREE] * (2 * size)
        for i in range(n - 1):
            tree[size + i] = pairs[word[i] << 8 | word[i + 1]] | i
        for i in range(size - 1, 0, -1):
            a, b = tree[2 * i], tree[2 * i + 1]
            tree[i] = a if a < b else b
        while tree[1] < FREE:
            i = tree[1] & 0xFFFFFFFF
            gone = ends[i]
            stop = ends[i] = ends[gone]
            left = before[i]
            tree[size + gone] = FREE
            if stop < n:
                before[stop] = i
                tree[size + i] = get(word[i : ends[stop]], NONE) << 32 | i
            else:
                tree[size + i] = FREE
            if left >= 0:
                tree[size + left] = get(word[left:stop], NONE) << 32 | left
            for at in (gone, i, left) if left >= 0 else (gone, i):
                at = (size + at) >> 1
                while at:
                    a, b = tree[2 * at], tree[2 * at + 1]
                    if b < a:
                        a = b
                    if tree[at] == a:
                        break
                    tree[at] = a
                    at >>= 1
        out, i = [], 0
        while i < n:
            out.append(self.ranks[word[i : ends[i]]])
            i = ends[i]
        return out

    def encode(self, text: str) -> list[int]:
        return [i for match in self.pattern.findall(text) for i in self.merge(match.encode())]

    def decode(self, ids) -> bytes:
        return b"".join(map(self.pieces.__getitem__, ids))


@lru_cache(maxsize=2)
def vocabulary(path: str, pattern: str) -> Ranks:
    return Ranks.load(path, pattern)


class Pieces(dict):
    """A blank-led chunk to its ids as text; remembered for all tasks of a worker.

    No match of the pattern reaches from a non-blank character into a following blank, so a text
    falls apart before every single blank between two non-blank characters. ``coded`` looks such
    chunks up whole; a text with other white space next to a blank takes the pattern's way. A chunk
    holds nothing but one string, so that many fit into a worker, and one letters-only match is merged
    once whatever marks follow it.
    """

    def __init__(self, find: Callable[[str], list[str]], make: Callable[[str], str], memory: int):
        super().__init__()
        self.find, self.make, self.memory = find, make, memory
        self.matches: dict[str, str] = {}
        self.before: dict[str, str] = {}  # half of the memory; what it holds comes back when it is met again

    def __missing__(self, word: str) -> str:
        if not word or word[0].isspace() or word[-1].isspace():
            raise KeyError(word)
        got = self.before.get(word)
        if got is None:
            found = self.find(" " + word)
            got = self.make(found[0]) if len(found) == 1 else self.joined(found)  # a chunk that is one match is remembered once
        if word.split() == [word]:
            if len(self) >= self.memory // 2:
                self.before = self.copy()
                self.clear()
            self[word] = got
        return got

    def joined(self, found: list[str]) -> str:
        ids = []
        for match in found:
            if match[0] == " " and match[1:].isalpha():
                ids.append(self[match[1:]])  # the same match as in the chunk without what follows it
                continue
            made = self.matches.get(match)
            if made is None:
                if len(self.matches) >= self.memory // 4:
                    self.matches.clear()
                made = self.matches[match] = self.make(match)
            ids.append(made)
        return " ".join(ids)

    def coded(self, text: str) -> str:
        """The ids of a text, joined by one blank."""
        first, *words = text.split(" ")
        try:
            if not first or first[-1].isspace():
                raise KeyError(first)
            return " ".join([self.joined(self.find(first)), *map(self.__getitem__, words)])
        except KeyError:
            return self.joined(self.find(text))

    def of(self, text: str) -> list[tuple[str, int]]:
        """The ids of a text, and their number, as a list of one."""
        ids = self.coded(text)
        return [(ids, len(ids.split()))]


@lru_cache(maxsize=2)
def remembered(path: str, pattern: str, memory: int = MEMORY) -> Pieces:
    ranks = vocabulary(path, pattern)

    def make(match: str) -> str:
        return " ".join(map(str, ranks.merge(match.encode())))

    return Pieces(ranks.pattern.findall, make, memory)


def encode(df: DataFrame, path: str, pattern: str, out: str = "ids") -> DataFrame:
    """df with the ids of column ``text`` (array<int>); a column called like the result is replaced."""
    df = df.drop(out)

    def run(batches):
        ranks = vocabulary(path, pattern)
        memo: dict[str, list[int]] = {}
        for batch in batches:
            made = []
            for text in batch.column(batch.schema.get_field_index("text")).to_pylist():
                ids: list[int] = []
                for match in ranks.pattern.findall(text or ""):
                    got = memo.get(match)
                    if got is None:
                        if len(memo) >= MEMORY:
                            memo.clear()
                        got = memo[match] = ranks.merge(match.encode())
                    ids += got
                made.append(ids)
            yield batch.append_column(out, pa.array(made, pa.list_(pa.int32())))

    return df.mapInArrow(run, T.StructType([*df.schema.fields, T.StructField(out, T.ArrayType(T.IntegerType()))]))


def decode(df: DataFrame, path: str, pattern: str, ids: str = "ids", out: str = "decoded") -> DataFrame:
    """df with the bytes (binary) that column ``ids`` stands for; a null list gives none; a column called like the result is replaced."""
    df = df.drop(out)

    def run(batches):
        pieces = vocabulary(path, pattern).pieces.__getitem__
        for batch in batches:
            made = [b"".join(map(pieces, x or ())) for x in batch.column(batch.schema.get_field_index(ids)).to_pylist()]
            yield batch.append_column(out, pa.array(made, pa.binary()))

    return df.mapInArrow(run, T.StructType([*df.schema.fields, T.StructField(out, T.BinaryType())]))


def round_trip(df: DataFrame, path: str, pattern: str, memory: int = MEMORY) -> DataFrame:
    """df without text, with n_tokens, ids_sha256 and decoded_sha256 (in place of columns called so); ids never leave the task.

    memory: chunks that a worker remembers, at about 230 bytes each; results do not depend on it.
    """
    df = df.drop("n_tokens", "ids_sha256", "decoded_sha256")
    names = [f.name for f in df.schema if f.name != "text"]

    def run(batches):
        ranks = vocabulary(path, pattern)
        code = remembered(path, pattern, memory).coded
        piece = {str(i): b for i, b in ranks.pieces.items()}.__getitem__
        for batch in batches:
            column = batch.column(batch.schema.get_field_index("text"))
            _, offsets = text_bytes(column)
            n_tokens, coded, decoded = [], [], []
            for a, b in spans_of(offsets):
                for text in column[a:b].to_pylist():
                    ids = code(text or "")
                    each = ids.split()
                    n_tokens.append(len(each))
                    coded.append(hashlib.sha256(ids.encode()).hexdigest())
                    decoded.append(hashlib.sha256(b"".join(map(piece, each))).hexdigest())
            kept = [batch.column(batch.schema.get_field_index(x)) for x in names]
            yield pa.RecordBatch.from_arrays([*kept, pa.array(n_tokens, pa.int64()), pa.array(coded, pa.string()), pa.array(decoded, pa.string())], [*names, "n_tokens", "ids_sha256", "decoded_sha256"])

    fields = [f for f in df.schema if f.name != "text"]
    made = [T.StructField("n_tokens", T.LongType()), T.StructField("ids_sha256", T.StringType()), T.StructField("decoded_sha256", T.StringType())]
    return df.mapInArrow(run, T.StructType([*fields, *made]))
