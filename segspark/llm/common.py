"""Shared helpers: tables, the shared folder, raw bytes of Arrow text, word rules."""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.ship import ship

#: Fixed value: a word is a run of characters other than ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"

#: Text handled at a time inside one Python worker, in bytes.
CHUNK_BYTES = 4 << 20

#: Bytes up to which a checked side is broadcast; beyond, it is joined by shuffle.
BROADCAST = 32 << 20

_CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_own_folder: list[str] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share; a temporary one only where everything runs in one process (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    if not _own_folder:
        _own_folder.append(tempfile.mkdtemp(prefix="segspark-"))
    return _own_folder[0]


def keep(df: DataFrame, label: str, options: dict[str, str] | None = None) -> DataFrame:
    """Write df to the shared folder (with options of Parquet) and read it back, which cuts its lineage; its shuffle files go at once."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    before = spark.conf.get(_CLEAN, "false")
    spark.conf.set(_CLEAN, "true")
    try:
        df.write.option("compression", "zstd").options(**(options or {})).parquet(path)
    finally:
        spark.conf.set(_CLEAN, before)
    back = spark.read.schema(df.schema).parquet(path)
    back._kept_path = path
    return back


def forget(*frames: DataFrame) -> None:
    """Delete what keep() wrote, once nothing reads it any more."""
    for df in frames:
        path = getattr(df, "_kept_path", None)
        if path:
            spark = df.sparkSession
            at = spark._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


class Scratch:
    """Kept frames that are deleted together: ``with Scratch() as s: s.keep(df, label)``."""

    def __init__(self):
        self.frames: list[DataFrame] = []

    def keep(self, df: DataFrame, label: str, options: dict[str, str] | None = None) -> DataFrame:
        self.frames.append(keep(df, label, options))
        return self.frames[-1]

    def drop(self, *frames: DataFrame) -> None:
        forget(*frames)
        self.frames = [x for x in self.frames if not any(x is y for y in frames)]

    def __enter__(self) -> Scratch:
        return self

    def __exit__(self, *_) -> None:
        forget(*self.frames)


def small(df: DataFrame, width: Column | int) -> DataFrame:
    """df, marked for broadcast if its rows of ``width`` bytes each are few enough; df must be cheap to read twice."""
    size = df.agg(F.sum(F.lit(width) if isinstance(width, int) else width)).first()[0]
    return F.broadcast(df) if (size or 0) <= BROADCAST else df


def sieve(ids: DataFrame, on: str) -> DataFrame:
    """(_slot, _bits): a table of bits, small enough to broadcast, with one bit set for each value of column ``on`` of ids."""
    slot, bit = place(F.xxhash64(on))
    return ids.groupBy(slot.alias("_slot")).agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), bit)).alias("_bits"))


def place(mixed: Column) -> tuple[Column, Column]:
    """Slot and bit of a hash in a sieve."""
    return F.pmod(F.shiftright(mixed, 6), F.lit(max(1, BROADCAST // 32))), mixed.bitwiseAND(F.lit(63)).cast("int")


def met_with(df: DataFrame, side: DataFrame, on: str, width: int) -> DataFrame:
    """df joined with side on column ``on``: by broadcast if side is small, else by an exchange of those rows of df alone that may meet one.

    side must be cheap to read twice.
    """
    told = small(side, width)
    if told is not side:
        return df.join(told, on)
    slot, bit = place(F.xxhash64(on))
    likely = df.withColumn("_slot", slot).join(F.broadcast(sieve(side, on)), "_slot").filter(F.getbit("_bits", bit) == 1)
    return likely.drop("_slot", "_bits").join(side, on)


def with_row_key(docs: DataFrame, *columns: str) -> DataFrame:
    """Only the named columns, and a key that separates rows of equal id but different text."""
    return docs.select(*columns, F.xxhash64("text").alias("_text_hash"))


def fresh(df: DataFrame, *names: str) -> list[str]:
    """The names, with underscores after those that a column of df has."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of an Arrow text column, without copying; a null is an empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    if offsets is None or len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    at = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1]
    at = at.astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


def spans_of(offsets: np.ndarray, most: int = CHUNK_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges of about `most` bytes each; a longer text is a range of its own."""
    n, start = len(offsets) - 1, 0
    while start < n:
        stop = int(np.searchsorted(offsets, offsets[start] + most, side="right")) - 1
        stop = min(n, max(stop, start + 1))
        yield start, stop
        start = stop


def mix64(x: np.ndarray) -> np.ndarray:
    """The finalizer of splitmix64 on unsigned 64-bit integers."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def as_long(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)
