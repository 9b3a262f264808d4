"""What several text operators share: reading, scratch tables and batch helpers."""

from __future__ import annotations

import gc
import tempfile
import time
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes that split words in the "white space" contracts: space and \x09-\x0D.
UPPER = bytes(range(65, 91))
LOWER = bytes(range(97, 123))
LOWER_TABLE = bytes.maketrans(UPPER, LOWER)


#: Bytes of a batch that a Python worker gets; ten thousand texts are the default, whatever their length.
BATCH_BYTES = 4 << 20


def bounded_batches(spark: SparkSession) -> None:
    """Bound the batches between Spark and its Python workers by bytes, which bounds what both hold beside the heap. A session's setting that may change while it runs."""
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A table of the data set, pruned to the columns that the operator reads."""
    bounded_batches(spark)
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def scratch_root(spark: SparkSession) -> str:
    """The shared folder of the cluster; a temporary one only where none is configured and everything runs in one process (tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise RuntimeError("spark.checkpoint.dir names no shared folder")
        found = "file://" + tempfile.mkdtemp(prefix="scratch-")
        spark.conf.set("spark.checkpoint.dir", found)
    return found.rstrip("/")


def materialize(df: DataFrame, *, partition_by: list[str] | None = None) -> DataFrame:
    """Write df to the shared folder and read it back: cuts lineage, survives lost executors.

    The folder goes when the JVM ends.
    """
    spark = df.sparkSession
    bounded_batches(spark)
    path = f"{scratch_root(spark)}/table-{uuid.uuid4().hex}"
    writer = df.write.partitionBy(*partition_by) if partition_by else df.write
    writer.parquet(path)
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(where)
    out = spark.read.schema(df.schema).parquet(path)
    out.scratch_path = path
    return out


def discard(df: DataFrame) -> None:
    """Delete a table of materialize() that nothing reads any more."""
    spark = df.sparkSession
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(df.scratch_path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def release(spark: SparkSession) -> None:
    """Let Spark's cleaner drop the shuffle files of phases whose results are already written: they go once nothing refers to their plans."""
    for _ in range(2):
        gc.collect()
        spark.sparkContext._jvm.System.gc()
        time.sleep(0.5)  # the cleaner works beside this thread


def text_bytes(column: str = "text") -> F.Column:
    """A text as UTF-8 bytes: workers then need no decoding."""
    return F.col(column).cast("binary")


def fold_of(column: str, modulus: int) -> F.Column:
    """crc32 of the id as text, modulo; null ids are in no fold."""
    return F.crc32(F.col(column).cast("string").cast("binary")) % modulus


def slices(batch: pa.RecordBatch, column: str = "text", most_bytes: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Cut a batch so that no part, but for single long texts, holds over most_bytes of the column."""
    lengths = pa.compute.fill_null(pa.compute.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
    at, held = 0, 0
    for i, n in enumerate(lengths):
        if held and held + n > most_bytes:
            yield batch.slice(at, i - at)
            at, held = i, 0
        held += int(n)
    if at < batch.num_rows:
        yield batch.slice(at)


def input_bytes(df: DataFrame, column: str = "text") -> tuple[int, int]:
    """Rows and bytes of a text column, by one narrow aggregate."""
    row = df.agg(F.count(F.lit(1)).alias("n"), F.sum(F.octet_length(F.col(column))).alias("b")).first()
    return int(row["n"]), int(row["b"] or 0)


def packed(*arrays: np.ndarray) -> bytes:
    """Some arrays as one value; unpacked() needs their types."""
    return np.array([len(a) for a in arrays], np.uint32).tobytes() + b"".join(np.ascontiguousarray(a).tobytes() for a in arrays)


def unpacked(raw: bytes, *kinds) -> list[np.ndarray]:
    sizes = np.frombuffer(raw, np.uint32, len(kinds))
    at, out = 4 * len(kinds), []
    for size, kind in zip(sizes.tolist(), kinds, strict=True):
        out.append(np.frombuffer(raw, kind, size, at))
        at += size * np.dtype(kind).itemsize
    return out
