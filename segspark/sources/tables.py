"""Fixed schemas and loaders: Parquet tables, text, JSON lines, and a Python data source of sentences."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

from .ship import ship

SCHEMAS = {
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "pages": "page_id long, url string, html string",
    "conversations": "conv_id long, turn long, role string, text string",
    "benchmark": "item_id long, text string",
    "labels": "doc_id long, quality int, toxic int",
}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def stream_table(spark: SparkSession, sf_dir: str, name: str, schema) -> DataFrame:
    """A table as a stream of files, whether it is one file or a folder of them."""
    at = spark._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/{name}.parquet")
    folder = at.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(at).isDirectory()
    reader = spark.readStream.schema(schema)
    return reader.parquet(f"{sf_dir}/{name}.parquet") if folder else reader.option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)


def save_chunks(chunks: DataFrame, path: str, layout: str = "parquet", buckets: int = 64) -> None:
    """Chunks by bucket of their document (so a failed write restarts by bucket), as Parquet or JSON lines."""
    from pyspark.sql import functions as F

    dealt = chunks.withColumn("bucket", F.pmod(F.xxhash64("doc_id"), F.lit(buckets))).repartition("bucket")
    writer = dealt.write.partitionBy("bucket")
    writer.parquet(path) if layout == "parquet" else writer.json(path)


_own_folder: list[str] = []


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


_CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def keep(df: DataFrame, label: str, options: dict[str, str] | None = None) -> DataFrame:
    """df, written to the shared folder (with options of Parquet) and read back: its lineage is cut, and its shuffle files go at once. See forget."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    before = spark.conf.get(_CLEAN, "false")
    spark.conf.set(_CLEAN, "true")
    try:
        df.write.options(**(options or {})).parquet(path)
    finally:
        spark.conf.set(_CLEAN, before)
    back = spark.read.schema(df.schema).parquet(path)
    back._kept_path = path
    return back


def forget(*frames: DataFrame) -> None:
    """Delete what keep wrote, once nothing reads it any more."""
    for df in frames:
        spark, at = df.sparkSession, df.sparkSession._jvm.org.apache.hadoop.fs.Path(df._kept_path)
        at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def resolved(spark: SparkSession, path: str) -> str:
    """Where a path really is, for readers other than Spark's: what a mount table points to in place of a path through it."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()).resolvePath(at).toUri().toString()


def register_sentence_source(spark: SparkSession) -> None:
    """Make format("sentences") available: option path names Parquet documents (doc_id, text), one file or a folder of them.

    Python reads the files, so path must be in a store that Arrow knows (see resolved for others).
    """
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    def opened(path: str):
        from pyarrow.fs import FileSystem, LocalFileSystem

        if re.match(r"file:|/", path):
            from urllib.parse import unquote, urlparse

            return LocalFileSystem(), unquote(urlparse(path).path) if path.startswith("file:") else path
        return FileSystem.from_uri(re.sub("^s3[an]:", "s3:", path))

    class Groups(DataSourceReader):
        def __init__(self, path: str):
            self.path = path

        def partitions(self):
            import pyarrow.parquet as pq
            from pyarrow.fs import FileSelector, FileType

            store, at = opened(self.path)
            if store.get_file_info(at).type == FileType.Directory:
                inside = [f.path for f in store.get_file_info(FileSelector(at, recursive=True)) if f.type == FileType.File]
                # As Spark does: names that begin with these are no data.
                files = sorted(f for f in inside if not re.search("/[_.]", f[len(at) :]))
            else:
                files = [at]
            return [InputPartition((f, i)) for f in files for i in range(pq.ParquetFile(f, filesystem=store).metadata.num_row_groups)]

        def read(self, partition):
            import pyarrow as pa
            import pyarrow.parquet as pq

            file, group = partition.value
            for batch in pq.ParquetFile(file, filesystem=opened(self.path)[0]).iter_batches(1000, [group], ["doc_id", "text"]):
                docs, places, texts = [], [], []
                for doc, text in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist(), strict=True):
                    parts = re.sub(r"([.!?])[ \t]+", r"\1\n", text or "").split("\n")
                    kept = [p.strip(" ") for p in parts if p.strip(" ")]
                    docs += [doc] * len(kept)
                    places += range(1, len(kept) + 1)
                    texts += kept
                yield pa.RecordBatch.from_arrays([pa.array(docs, pa.int64()), pa.array(places, pa.int32()), pa.array(texts, pa.string())], ["doc_id", "idx", "text"])

    class Sentences(DataSource):
        @classmethod
        def name(cls):
            return "sentences"

        def schema(self):
            return "doc_id long, idx int, text string"

        def reader(self, schema):
            return Groups(self.options["path"])

    spark.dataSource.register(Sentences)
