"""Helpers shared by the corpus operators: shared folder, folds, written tables, Arrow columns."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes that are no part of a word once A-Z is lower-cased, mapped to a blank; A-Z to a-z.
LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
BLANKED = np.array([32 if b in b"\t\n\v\f\r" else b for b in range(256)], np.uint8)
WORDS = bytes(LOWER[b] if 48 <= b <= 57 or 65 <= b <= 90 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


def shared_dir(spark: SparkSession) -> str:
    """Folder that the driver and all executors see: spark.checkpoint.dir, or a fresh one where it is unset (tests)."""
    sc = spark.sparkContext
    place = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not place:
        place = "file://" + tempfile.mkdtemp(prefix="durable_rank_")
        sc.setCheckpointDir(place)
    return place.rstrip("/")


def gone_at_exit(spark: SparkSession, path: str) -> None:
    """Lets the file system remove a written step when the driver ends."""
    jvm = spark.sparkContext._jvm
    place = jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(place)


def written(df: DataFrame, name: str) -> DataFrame:
    """Write df as a zstd Parquet table in the shared folder and read it back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    gone_at_exit(df.sparkSession, path)
    return spark.read.schema(df.schema).parquet(path)


def fold(doc_id: str = "doc_id") -> Column:
    """crc32(doc_id as text) mod 5; null ids count as the empty text."""
    return F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit(""))) % 5


def text_bytes(batch: pa.RecordBatch, name: str = "text") -> list[bytes]:
    """UTF-8 bytes of each row; null: empty."""
    return [x or b"" for x in batch.column(name).cast(pa.binary()).to_pylist()]


def text_strs(batch: pa.RecordBatch, name: str = "text") -> list[str]:
    return [x or "" for x in batch.column(name).to_pylist()]


def small_batches(batches: Iterator[pa.RecordBatch], rows: int = 512) -> Iterator[pa.RecordBatch]:
    """Slices without copying, so that long texts aren't all expanded at once."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def text_buffer(texts: pa.StringArray) -> tuple[np.ndarray, np.ndarray]:
    """Bounds of the texts in their bytes, and the bytes; no text may be null."""
    ends = np.frombuffer(texts.buffers()[1] or bytes(4), np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    return ends - ends[0], np.frombuffer(texts.buffers()[2] or b"", np.uint8)[ends[0] : ends[-1]]


def numbered_words(texts: pa.StringArray, table: np.ndarray) -> tuple[pa.BinaryArray, np.ndarray, np.ndarray]:
    """Distinct words of the texts' bytes (null: empty), the number of each word in them, and each text's bounds in these numbers.

    table maps bytes, white space to a blank. A word is there once for each run of white space that follows it somewhere.
    """
    bounds, data = text_buffer(texts.fill_null(""))
    data = table[data]
    word = data != 32
    begin = word.copy()
    begin[1:] &= ~word[:-1]
    first = bounds[:-1][np.diff(bounds) > 0]
    begin[first] = word[first]
    at = np.flatnonzero(begin)
    ends = np.append(at, len(data)).astype(np.int32)
    coded = pa.Array.from_buffers(pa.binary(), len(at), [None, pa.py_buffer(ends), pa.py_buffer(np.ascontiguousarray(data))]).dictionary_encode()
    words = pc.ascii_rtrim_whitespace(coded.dictionary.view(pa.string())).view(pa.binary())
    return words, coded.indices.to_numpy().astype(np.int64), np.searchsorted(at, bounds)


def byte_batches(batches: Iterator[pa.RecordBatch], name: str = "text", most: int = 8 << 20) -> Iterator[pa.RecordBatch]:
    """Slices without copying whose texts have about `most` bytes; a longer text is a slice of its own."""
    for batch in batches:
        if not batch.num_rows:
            continue
        bounds, at = text_buffer(batch.column(name))[0], 0
        while at < batch.num_rows:
            stop = max(at + 1, int(np.searchsorted(bounds, bounds[at] + most, "right")) - 1)
            yield batch.slice(at, stop - at)
            at = stop


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")
