"""Cutting of lineage in iterative plans, and the folder of intermediate tables."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder in ``spark.checkpoint.dir``. Unset, a local one, and only in local mode: executors must share it."""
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


def cut(df: DataFrame) -> DataFrame:
    """A written table: later plans start from its files, and a lost executor takes nothing with it. Columnar, so that they read only
    what they need, and of known size, so that small ones are broadcast by the planner."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/cuts/{spark.sparkContext.applicationId}/{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def drop_cuts(spark: SparkSession) -> None:
    """Removes all tables of ``cut`` of this application, once its results have been written elsewhere."""
    where = spark._jvm.org.apache.hadoop.fs.Path(f"{shared_dir(spark)}/cuts/{spark.sparkContext.applicationId}")
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
