"""Small helpers that the operators of this subpackage have in common."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``. Unset, a local one, and only in local mode."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    have = spark.sparkContext._jsc.sc().getCheckpointDir()
    if have.isDefined():
        return have.get().rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    made = tempfile.mkdtemp(prefix="suffixlake-")
    spark.sparkContext.setCheckpointDir(made)
    return f"file://{made}"


SHUFFLE_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def materialize(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` once as a table in the shared folder and read it back: lineage ends there, a lost executor loses nothing.

    The shuffle files behind the table go as soon as it is written, not when the driver's memory happens to be collected.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/tables/{spark.sparkContext.applicationId}/{label}-{uuid.uuid4().hex}"
    before = spark.conf.get(SHUFFLE_CLEANUP, None)
    spark.conf.set(SHUFFLE_CLEANUP, "true")
    try:
        df.write.option("compression", "zstd").parquet(path)
    finally:
        spark.conf.unset(SHUFFLE_CLEANUP) if before is None else spark.conf.set(SHUFFLE_CLEANUP, before)
    out = spark.read.schema(df.schema).parquet(path)
    out._table_path = path
    return out


def _delete(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def discard(*tables: DataFrame) -> None:
    """Removes tables of ``materialize`` that no later plan reads."""
    for t in tables:
        _delete(t.sparkSession, t._table_path)


def discard_all(spark: SparkSession) -> None:
    """Removes all tables that this application has made, once its results have been written elsewhere."""
    _delete(spark, f"{shared_dir(spark)}/tables/{spark.sparkContext.applicationId}")


def cut_lineage(df: DataFrame) -> DataFrame:
    """Reliable checkpoint for small iterative state; Spark's cleaner removes it once nothing refers to it."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def n_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


CHUNK_ROWS = 1 << 14


def text_chunks(batches: Iterator[pa.RecordBatch], most_bytes: int) -> Iterator[tuple[int, list, list[bytes]]]:
    """(name, ids, texts as UTF-8) of consecutive rows, bounded in bytes and rows; one text may exceed the bytes alone.

    Batches have an id column and a text column; a null text is empty. The name is a 64-bit digest of the texts.
    """

    def named() -> tuple[int, list, list[bytes]]:
        h = xxhash.xxh3_64()
        for t in texts:
            h.update(len(t).to_bytes(8, "little"))
            h.update(t)
        return int.from_bytes(h.digest(), "big", signed=True), ids, texts

    ids: list = []
    texts: list[bytes] = []
    held = 0
    for batch in batches:
        for i, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            data = (t or "").encode("utf-8", "surrogatepass")
            if texts and (held + len(data) > most_bytes or len(texts) >= CHUNK_ROWS):
                yield named()
                ids, texts, held = [], [], 0
            ids.append(i)
            texts.append(data)
            held += len(data)
    if texts:
        yield named()
