"""Token-id files: frequency-ranked ids in byte-aligned variable-length code.

Ids are replaced by their rank in the corpus (0 is the most frequent), so most take one byte. A
block holds the ids of some consecutive documents as

    magic "SVR1", number of documents, number of ids, length of control and data (little-endian u32)
    ids of each document (u32 each)
    control: two bits for each id, its bytes less one, four ids a byte, lowest bits first
    data: the significant bytes of each rank, little-endian

Controls stand apart from data, so a reader finds all lengths by one table lookup over the control
bytes and gathers the data with numpy, without a loop over ids. Blocks are rows of a Parquet table
(binary payload, document keys, part, ids ahead of it in the part), written by Spark's committer into
``<path>/blocks``; ``<path>/ranks`` holds the id of each rank. Any store that Spark writes will do,
and a lost task only writes its own blocks again.

Defined results: a null or empty text has the end id alone; documents are in ascending id order
with nulls first, and equal ids in order of their text's hash; an empty table gives no blocks.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Callable
from functools import lru_cache, partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import forget, keep, shared_dir, spans_of, text_bytes

MAGIC = b"SVR1"
HEAD = struct.Struct("<4s4I")
#: Ids that a block holds, about; a longer document is a block of its own.
BLOCK_IDS = 1 << 18
END_ID = 0

#: Of each control byte: the lengths of its four ids, and their sum.
LENGTHS = ((np.arange(256, dtype=np.uint8)[:, None] >> np.arange(0, 8, 2, dtype=np.uint8)) & 3) + 1
MASKS = np.array([0xFF, 0xFFFF, 0xFFFFFF, 0xFFFFFFFF], np.uint32)


def pack(documents: list[np.ndarray]) -> bytes:
    """A block of documents, each an array of ranks (u32)."""
    sizes = np.array([len(x) for x in documents], np.uint32)
    values = np.concatenate(documents).astype(np.uint32) if documents else np.zeros(0, np.uint32)
    n = len(values)
    code = (values > 0xFF).astype(np.uint8) + (values > 0xFFFF) + (values > 0xFFFFFF)
    padded = np.zeros(-(-n // 4) * 4, np.uint8)
    padded[:n] = code
    control = (padded.reshape(-1, 4) << np.arange(0, 8, 2, dtype=np.uint8)).sum(1, dtype=np.uint8)
    data = values.astype("<u4").view(np.uint8).reshape(-1, 4)[np.arange(4) <= code[:, None]]
    return HEAD.pack(MAGIC, len(documents), n, len(control), len(data)) + sizes.astype("<u4").tobytes() + control.tobytes() + data.tobytes()


def unpack(block: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(ranks of all documents one after another, ids of each document)."""
    magic, documents, n, n_control, n_data = HEAD.unpack_from(block)
    if magic != MAGIC:
        raise ValueError("not a block of ranked ids")
    at = HEAD.size
    sizes = np.frombuffer(block, "<u4", documents, at)
    control = np.frombuffer(block, np.uint8, n_control, at := at + 4 * documents)
    data = np.frombuffer(block, np.uint8, n_data, at + n_control)
    length = LENGTHS[control].reshape(-1)[:n]
    start = np.cumsum(length, dtype=np.int64) - length
    wide = np.zeros(n_data + 3, np.uint8)
    wide[:n_data] = data
    values = np.zeros(n, np.uint32)
    for byte in range(4):
        values |= wide[start + byte].astype(np.uint32) << np.uint32(8 * byte)
    return values & MASKS[length - 1], sizes


class Words(dict):
    """The ids of words, as bytes, made by ``make`` when a word is asked for first; all but those in use are forgotten in time."""

    def __init__(self, make: Callable[[str], bytes], memory: int):
        self.make, self.most, self.before = make, memory // 2, {}

    def __missing__(self, word: str) -> bytes:
        got = self.before.get(word)
        if got is None:
            got = self.make(word)
        self[word] = got
        return got

    def tidy(self) -> None:
        """Forget what was not asked for since the last time that there were too many; not while words are looked up."""
        if len(self) > self.most:
            self.before = dict(self)
            self.clear()


class Encoder:
    """Texts to ids by the tokenizers library, remembering words for all tasks of a worker.

    The library splits a text by the pattern before it merges. No match of the pattern reaches from a
    non-blank character into a following blank, a lone line break between two such characters is a
    match by itself, and so is a run of letters with the blank before it. So the ids of a text whose
    blanks and line breaks all stand alone are those of its words, with or without a blank before
    them, and of its line breaks. Other texts, and those that hold a special token, are encoded whole.

    A word of Latin letters is one match, so the library's model merges it without the steps before;
    other words are split by the library first.
    """

    #: Words that a worker remembers with a blank before them, and as many without, at about 200 bytes each.
    MEMORY = 2_000_000
    #: Marks that are a match by themselves after letters, at the end of a word.
    MARKS = ".,;:!?"
    #: Fixed value: letters before this one are letters to any version of Unicode.
    LATIN = "\u0250"

    def __init__(self, path: str, kind: str):
        import os

        from tokenizers import Tokenizer
        from tokenizers.pre_tokenizers import ByteLevel

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        self.code = Tokenizer.from_file(path)
        # A special token's own text is that token, as in the library's plain call; it may hold blanks, so no word is taken out of it.
        self.special = [x.content for x in self.code.get_added_tokens_decoder().values()]
        self.raw = [np.array([i], kind).tobytes() for i in range(self.code.get_vocab_size())]
        self.kind = kind
        self.merge, self.split = self.code.model.tokenize, self.code.pre_tokenizer.pre_tokenize_str
        # The model takes the characters that stand for bytes.
        lead = ByteLevel(add_prefix_space=False, use_regex=False).pre_tokenize_str
        self.blank = lead(" ")[0][0]
        self.stand = {i: lead(chr(i))[0][0] for i in range(128, ord(self.LATIN))}
        self.line, *marks = self.whole(["\n", *self.MARKS])
        self.marks = dict(zip(self.MARKS, marks, strict=True))
        # Without and with a blank before the word.
        self.seen = tuple(Words(partial(self.word, blank), self.MEMORY) for blank in (0, 1))

    def whole(self, texts: list[str]) -> list[bytes]:
        return [np.array(x.ids, self.kind).tobytes() for x in self.code.encode_batch_fast(texts, add_special_tokens=False)]

    def word(self, blank: int, word: str) -> bytes:
        """The ids of a word; KeyError if it is none, or has white space at its ends."""
        raw = self.raw
        if word.isascii() or max(word) < self.LATIN:
            if word.isalpha():
                stand = word if word.isascii() else word.translate(self.stand)
                return b"".join([raw[x.id] for x in self.merge(self.blank + stand if blank else stand)])
            if word[-1:] in self.marks and word[:-1].isalpha():
                return self.seen[blank][word[:-1]] + self.marks[word[-1]]
        if not word or word[0].isspace() or word[-1].isspace():
            raise KeyError(word)
        return b"".join([raw[x.id] for part, _ in self.split(" " + word if blank else word) for x in self.merge(part)])

    def __call__(self, texts: list[str]) -> list[bytes]:
        head, tail = (x.__getitem__ for x in self.seen)
        out, rest = [b""] * len(texts), []
        for i, text in enumerate(texts):
            try:
                if any(x in text for x in self.special):
                    raise KeyError
                lines = [line.split(" ") for line in text.split("\n")]
                out[i] = self.line.join([head(words[0]) + b"".join(map(tail, words[1:])) for words in lines])
            except KeyError:
                rest.append(i)
        for words in self.seen:
            words.tidy()
        for i, ids in zip(rest, self.whole([texts[i] for i in rest]), strict=True):
            out[i] = ids
        return out


@lru_cache(maxsize=2)
def encoder(path: str, kind: str) -> Encoder:
    return Encoder(path, kind)


def kind_of(vocabulary: int) -> str:
    return "<u2" if vocabulary <= 1 << 16 else "<u4"


def encode(docs: DataFrame, key: str, tokenizer_path: str, vocabulary: int) -> DataFrame:
    """(key, tie, ids) for each document, with the end id; and a row (counts) for each task's ids."""

    def run(batches):
        kind = kind_of(vocabulary)
        code, end = encoder(tokenizer_path, kind), np.array([END_ID], kind).tobytes()
        total = np.zeros(vocabulary, np.int64)
        for batch in batches:
            texts = batch.column(batch.schema.get_field_index("text"))
            _, offsets = text_bytes(texts)
            keys, ties = (batch.column(batch.schema.get_field_index(x)) for x in (key, "_tie"))
            for a, b in spans_of(offsets):
                ids = [x + end for x in code([t or "" for t in texts[a:b].to_pylist()])]
                total += np.bincount(np.frombuffer(b"".join(ids), kind), minlength=vocabulary)
                yield pa.RecordBatch.from_arrays([keys[a:b], ties[a:b], pa.array(ids, pa.binary()), pa.nulls(b - a, pa.binary())], [key, "_tie", "ids", "counts"])
        yield pa.RecordBatch.from_arrays([pa.nulls(1, pa.int64()), pa.nulls(1, pa.int64()), pa.nulls(1, pa.binary()), pa.array([total.tobytes()], pa.binary())], [key, "_tie", "ids", "counts"])

    rows = docs.select(F.col(key).cast("long").alias(key), F.xxhash64("text").alias("_tie"), "text")
    return rows.mapInArrow(run, f"`{key}` long, _tie long, ids binary, counts binary")


def ranking(encoded: DataFrame, vocabulary: int) -> np.ndarray:
    """The ids in order of falling frequency, lower ids first among equals."""

    def spread(batches):
        for batch in batches:
            for counts in batch.column(0).to_pylist():
                n = np.frombuffer(counts, np.int64)
                at = np.flatnonzero(n)
                yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(n[at])], ["id", "n"])

    rows = encoded.filter("counts is not null").select("counts").mapInArrow(spread, "id long, n long").groupBy("id").agg(F.sum("n").alias("n")).toArrow()
    n = np.zeros(vocabulary, np.int64)
    n[rows.column("id").to_numpy()] = rows.column("n").to_numpy()
    return np.lexsort((np.arange(vocabulary), -n)).astype(np.uint32)


def write(docs: DataFrame, key: str, tokenizer_path: str, vocabulary: int, path: str) -> None:
    """Encode column ``text`` of docs and write blocks and ranks under path."""
    spark = docs.sparkSession
    encoded = keep(encode(docs, key, tokenizer_path, vocabulary), "token-ids")
    ids = ranking(encoded, vocabulary)
    rank = np.empty(vocabulary, np.uint32)
    rank[ids] = np.arange(vocabulary, dtype=np.uint32)
    shared, kind = spark.sparkContext.broadcast(rank), kind_of(vocabulary)
    spark.createDataFrame(pa.table({"rank": np.arange(vocabulary, dtype=np.int64), "id": ids.astype(np.int64)})).coalesce(1).write.parquet(f"{path}/ranks")

    def run(batches):
        keys, held, n, ahead = [], [], 0, 0

        def block():
            return pa.RecordBatch.from_arrays([pa.array([keys], pa.list_(pa.int64())), pa.array([n], pa.int64()), pa.array([ahead], pa.int64()), pa.array([pack(held)], pa.binary())], ["keys", "n", "ahead", "block"])

        for batch in batches:
            for k, x in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                keys.append(k)
                held.append(shared.value[np.frombuffer(x, kind)])
                n += len(held[-1])
                if n >= BLOCK_IDS:
                    yield block()
                    keys, held, n, ahead = [], [], 0, ahead + n
        if keys:
            yield block()

    rows = encoded.filter("ids is not null").select(key, "_tie", "ids")
    dealt = rows.repartitionByRange(F.col(key).asc_nulls_first(), F.col("_tie")).sortWithinPartitions(F.col(key).asc_nulls_first(), "_tie", "ids")
    blocks = dealt.select(key, "ids").mapInArrow(run, "keys array<long>, n long, ahead long, block binary")
    ordered = blocks.select(F.spark_partition_id().alias("part"), "keys", "n", "ahead", "block")
    ordered.write.option("compression", "none").parquet(f"{path}/blocks")
    forget(encoded)


def read(spark: SparkSession, path: str, key: str = "doc_id") -> DataFrame:
    """From the files: (key, start, n_tokens, ids_crc32) of each document; see ``read_ids`` for the ids."""
    ids = spark.read.parquet(f"{path}/ranks").orderBy("rank").toArrow().column("id").to_numpy().astype("<u4")
    shared = spark.sparkContext.broadcast(ids)
    blocks = spark.read.schema("part int, keys array<long>, n long, ahead long, block binary").parquet(f"{path}/blocks")
    # A block knows the ids before it in its part; those of the parts before come from the driver, a number for each part.
    sums = sorted((r.part, r.n) for r in blocks.groupBy("part").agg(F.sum("n").alias("n")).collect())
    before, total = {}, 0
    for part, n in sums:
        before[part], total = total, total + n
    first = spark.sparkContext.broadcast(before)

    def run(batches):
        for batch in batches:
            for part, ahead, keys, block in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
                ranks, sizes = unpack(block)
                ends = np.cumsum(sizes, dtype=np.int64)
                starts = ends - sizes
                plain = shared.value[ranks]
                crc = [zlib.crc32(plain[a:b].tobytes()) for a, b in zip(starts, ends, strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(starts + ahead + first.value[part]), pa.array(sizes.astype(np.int64)), pa.array(crc, pa.int64())], [key, "start", "n_tokens", "ids_crc32"])

    return blocks.select("part", "ahead", "keys", "block").mapInArrow(run, f"`{key}` long, start long, n_tokens long, ids_crc32 long")


def read_ids(spark: SparkSession, path: str, key: str = "doc_id") -> DataFrame:
    """(key, ids) of each document, from the files."""
    ids = spark.read.parquet(f"{path}/ranks").orderBy("rank").toArrow().column("id").to_numpy().astype(np.int64)
    shared = spark.sparkContext.broadcast(ids)

    def run(batches):
        for batch in batches:
            for keys, block in zip(*(batch.column(i).to_pylist() for i in range(2)), strict=True):
                ranks, sizes = unpack(block)
                offsets = np.r_[0, np.cumsum(sizes, dtype=np.int64)].astype(np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.ListArray.from_arrays(pa.array(offsets), pa.array(shared.value[ranks]))], [key, "ids"])

    return spark.read.parquet(f"{path}/blocks").select("keys", "block").mapInArrow(run, f"`{key}` long, ids array<long>")


def new_path(spark: SparkSession) -> str:
    import uuid

    return f"{shared_dir(spark)}/token-files-{uuid.uuid4().hex}"
