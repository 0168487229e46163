"""Sequences to index, derived from the given tables: ``seq_id, symbols, n``."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .tables import load

#: Hexadecimal digits and the four symbols they are projected to.
HEX_DIGITS = "0123456789ABCDEF"
FOUR_SYMBOLS = "ACGTACGTACGTACGT"
#: Symbol of each (return flag, line status) pair.
LINE_SYMBOLS = {("A", "F"): "A", ("A", "O"): "B", ("N", "F"): "C", ("N", "O"): "D", ("R", "F"): "E", ("R", "O"): "F"}


def sequences(df: DataFrame, id_col: str, text_col: str | Column) -> DataFrame:
    """One sequence per row; rows without a text are left out."""
    text = F.col(text_col) if isinstance(text_col, str) else text_col
    return df.select(F.col(id_col).cast("bigint").alias("seq_id"), text.alias("symbols")).where("symbols is not null").withColumn("n", F.length("symbols").cast("bigint"))


def _ordered(df: DataFrame, keys: list[str], order: list[str], symbol: Column) -> DataFrame:
    rows = df.select(*keys, *order, symbol.alias("_s")).groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct(*order, "_s"))).alias("_r"))
    return rows.select(*keys, F.array_join(F.transform("_r", lambda r: r["_s"]), "").alias("symbols"))


def _one_string(df: DataFrame, order: list[str], symbol: Column) -> DataFrame:
    """One row, ``seq`` 0 and ``symbols``: sorted in ranges, each range joined to one piece of text; no rows give no row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        text = "".join(s for b in batches for s in b.column(0).to_pylist() if s is not None)
        yield pa.RecordBatch.from_arrays([pa.array([TaskContext.get().partitionId()], pa.int32()), pa.array([text])], names=["part", "text"])

    rows = df.select(*order, symbol.alias("_s")).repartitionByRange(*order).sortWithinPartitions(*order)
    pieces = rows.select("_s").mapInArrow(run, "part int, text string")
    whole = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("part", "text"))), lambda r: r["text"]), "")
    return pieces.agg(F.lit(0).alias("seq"), whole.alias("symbols")).crossJoin(df.limit(1).select())  # one row each


def worked_example(spark: SparkSession) -> DataFrame:
    return sequences(spark.createDataFrame([(0, "ABCABC")], "seq_id bigint, text string"), "seq_id", "text")


def events_string(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All events in order, one symbol each: one sequence of near-random text."""
    ev = load(spark, sf_dir, "events", ["ts", "event_id", "event_type"])
    return sequences(_one_string(ev, ["ts", "event_id"], F.substring("event_type", 1, 1)), "seq", "symbols")


def user_strings(spark: SparkSession, sf_dir: str) -> DataFrame:
    ev = load(spark, sf_dir, "events", ["ts", "event_id", "user_id", "event_type"])
    return sequences(_ordered(ev, ["user_id"], ["ts", "event_id"], F.substring("event_type", 1, 1)), "user_id", "symbols")


def lineitem_string(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = load(spark, sf_dir, "lineitem")
    pairs = F.create_map(*[F.lit(x) for k, v in LINE_SYMBOLS.items() for x in ("".join(k), v)])
    order = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_shipdate"]
    return sequences(_one_string(li, order, F.element_at(pairs, F.concat("l_returnflag", "l_linestatus"))), "seq", "symbols")


def benchmark_texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sequences(load(spark, sf_dir, "benchmark", ["item_id", "text"]), "item_id", "text")


def documents(spark: SparkSession, sf_dir: str, where: Column | str | None = None) -> DataFrame:
    return sequences(load(spark, sf_dir, "documents", ["doc_id", "text"], where), "doc_id", "text")


def conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    cv = load(spark, sf_dir, "conversations", ["conv_id", "turn", "text"])
    return sequences(cv.withColumn("seq", F.col("conv_id") * 10_000 + F.col("turn")), "seq", "text")


def page_markup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sequences(load(spark, sf_dir, "pages", ["page_id", "html"]), "page_id", "html")


def four_letter(spark: SparkSession, sf_dir: str, share: float = 1.0) -> DataFrame:
    """Documents over an alphabet of four: two symbols per byte. ``share`` keeps the ids below that part of the id range."""
    docs = load(spark, sf_dir, "documents", ["doc_id", "text"])
    if share < 1.0:
        docs = docs.where(F.col("doc_id") < float(docs.count()) * share)
    return sequences(docs, "doc_id", F.translate(F.hex(F.encode("text", "UTF-8")), HEX_DIGITS, FOUR_SYMBOLS))


def alphabet(seqs: DataFrame) -> DataFrame:
    """``symbol, n, share`` over all sequences."""
    counts = seqs.select(F.explode(F.split("symbols", "")).alias("symbol")).where("symbol <> ''").groupBy("symbol").agg(F.count("*").alias("n"))
    return counts.crossJoin(F.broadcast(counts.agg(F.sum("n").alias("all")))).select("symbol", "n", (F.col("n") / F.col("all")).alias("share"))  # one row
