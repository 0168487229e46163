"""Scans of tables, with column and filter pruning at the source; text and sequence files."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession


def load(spark: SparkSession, sf_dir: str, name: str, cols: list[str] | None = None, where: Column | str | None = None, fmt: str = "parquet") -> DataFrame:
    """One table; ``cols`` and ``where`` reach the scan."""
    df = spark.read.format(fmt).load(f"{sf_dir}/{name}.{fmt}")
    df = df if where is None else df.where(where)
    return df if cols is None else df.select(*cols)


def read_text(spark: SparkSession, path: str, whole: bool = False) -> DataFrame:
    """Lines of text files, or whole files as single rows."""
    return spark.read.text(path, wholetext=whole)
