"""Helpers shared by the training-data operators."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import tempfile
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Maps A-Z to a-z and every other ASCII byte that is not alphanumeric to a space; bytes over 0x7F stay.
WORD_BYTES = bytes(
    b + 32 if 65 <= b <= 90 else b if b >= 128 or 48 <= b <= 57 or 97 <= b <= 122 else 32 for b in range(256)
)

_OWN_DIR: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Only a local master, as in tests, may go
    without; it gets a temporary one."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    if not _OWN_DIR:
        _OWN_DIR.append(tempfile.mkdtemp(prefix="llm-shared-"))
        atexit.register(_forget, _OWN_DIR[0])
    return _OWN_DIR[0]


def _forget(path: str) -> None:
    import shutil

    shutil.rmtree(path, ignore_errors=True)


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex[:12]}"


def written(df: DataFrame, name: str, partition_by: str | None = None) -> DataFrame:
    """Write df to the shared folder and read it back: lineage is cut and lost executors lose nothing."""
    spark = df.sparkSession
    path = fresh_path(spark, name)
    w = df.write.option("parquet.block.size", 32 << 20)  # what a task that writes holds in memory
    (w.partitionBy(partition_by) if partition_by else w).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._shared_path = path
    return out


def discard(*dfs: DataFrame | str) -> None:
    """Delete what written() has stored, once nothing reads it any more."""
    for df in dfs:
        path = df if isinstance(df, str) else getattr(df, "_shared_path", None)
        if path:
            spark = SparkSession.getActiveSession()
            p = spark._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(p, True)


def id_and_text(docs: DataFrame) -> DataFrame:
    """doc_id as long and the whole text, null as empty; other columns, whatever their names, are left behind."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).alias("text"))


def free_name(docs: DataFrame, name: str) -> str:
    """The name, with underscores before it until no column of docs has it (Spark ignores case)."""
    taken = {c.lower() for c in docs.columns}
    while name.lower() in taken:
        name = "_" + name
    return name


def small(batches: Iterator[pa.RecordBatch], rows: int = 500) -> Iterator[pa.RecordBatch]:
    """The same rows in small batches, so that neither side holds copies of many texts at once."""
    for whole in batches:
        for k in range(0, len(whole), rows):
            yield whole.slice(k, rows)
    give_back()


def give_back() -> None:
    """Return to the system what a task has freed: an idle worker keeps it otherwise, beside the next stage's."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # another C library than glibc
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def byte_rows(batches: Iterator[pa.RecordBatch], size: int = 2 << 20) -> Iterator[tuple[list, list[bytes]]]:
    """(ids, texts as UTF-8 bytes) of batches of (doc_id, text), cut so that one cut holds about `size` bytes."""
    for ids, _, texts in keyed_rows(batches, size):
        yield ids, texts


def keyed_rows(batches: Iterator[pa.RecordBatch], size: int = 2 << 20) -> Iterator[tuple[list, list, list[bytes]]]:
    """As byte_rows, with a third column's values between ids and texts (None where there is no third column)."""
    for batch in small(batches):
        others = batch.column(2).to_pylist() if batch.num_columns > 2 else [None] * len(batch)
        ids, keys, texts, held = [], [], [], 0
        for i, k, t in zip(batch.column(0).to_pylist(), others, batch.column(1).cast(pa.binary()).to_pylist()):
            ids.append(i)
            keys.append(k)
            texts.append(t)
            held += len(t)
            if held >= size:
                yield ids, keys, texts
                ids, keys, texts, held = [], [], [], 0
        if ids:
            yield ids, keys, texts


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def buckets_for(spark: SparkSession) -> int:
    """How many tasks an exchange by key gets; the cluster sets spark.sql.shuffle.partitions to fit the input."""
    return max(8, int(spark.conf.get("spark.sql.shuffle.partitions", "200")))
