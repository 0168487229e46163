"""Functions on text: vectorised scalar and aggregate functions, table functions, and packing of small alphabets."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf


def _struct(**kinds: T.DataType) -> T.StructType:
    return T.StructType([T.StructField(k, v) for k, v in kinds.items()])


_LONG, _TEXT = T.LongType(), T.StringType()


@pandas_udf(T.IntegerType())
def lcp_length(a: pd.Series, b: pd.Series) -> pd.Series:
    """Length of the common prefix of two texts; nulls give null."""

    def one(x: str, y: str) -> int | None:
        if x is None or y is None:
            return None
        lo, hi = 0, min(len(x), len(y))
        while lo < hi:
            mid = (lo + hi + 1) // 2
            lo, hi = (mid, hi) if x[:mid] == y[:mid] else (lo, mid - 1)
        return lo

    return pd.Series([one(x, y) for x, y in zip(a, b, strict=True)], dtype="Int32")


@pandas_udf(T.StringType())
def longest_common_prefix(texts: pd.Series) -> str:
    """Common prefix of a group: that of its least and greatest text."""
    t = texts.dropna()
    if t.empty:
        return ""
    a, b = min(t), max(t)
    n = next((i for i, (x, y) in enumerate(zip(a, b, strict=False)) if x != y), min(len(a), len(b)))
    return a[:n]


def symbol_counts(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``id_col, counts``: a map from symbol to its number of occurrences."""
    each = df.select(id_col, F.explode(F.split(text_col, "")).alias("c")).where("c <> ''").groupBy(id_col, "c").agg(F.count("*").alias("n"))
    return each.groupBy(id_col).agg(F.map_from_entries(F.collect_list(F.struct("c", "n"))).alias("counts"))


def pack_codes(df: DataFrame, id_col: str, text_col: str, alphabet: str) -> DataFrame:
    """``id, n, codes``: texts over at most four symbols, two bits a symbol."""
    code = {ord(c): i for i, c in enumerate(alphabet)}
    if len(code) > 4:
        raise ValueError("two bits hold four symbols")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.zeros(256, np.uint8)
        for k, v in code.items():
            table[k] = v
        for b in batches:
            out = []
            for t in b.column(1).to_pylist():
                x = table[np.frombuffer((t or "").encode("latin-1"), np.uint8)]
                x = np.concatenate([x, np.zeros(-len(x) % 4, np.uint8)]).reshape(-1, 4)
                out.append((x << np.array([0, 2, 4, 6], np.uint8)).sum(1, dtype=np.uint8).tobytes())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(t or "") for t in b.column(1).to_pylist()], pa.int64()), pa.array(out, pa.binary())], names=["id", "n", "codes"])

    return df.select(F.col(id_col).cast("bigint").alias("id"), F.col(text_col).alias("t")).mapInArrow(run, "id bigint, n bigint, codes binary")


def unpack_codes(df: DataFrame, alphabet: str) -> DataFrame:
    """``id, text`` from packed rows."""
    letters = np.frombuffer(alphabet.ljust(4).encode("latin-1"), np.uint8)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for n, c in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                x = np.frombuffer(c, np.uint8)[:, None] >> np.array([0, 2, 4, 6], np.uint8) & 3
                out.append(letters[x.ravel()[:n]].tobytes().decode("latin-1"))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.string())], names=["id", "text"])

    return df.select("id", "n", "codes").mapInArrow(run, "id bigint, text string")


def packed_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ..sources.corpus import four_letter

    packed = pack_codes(four_letter(spark, sf_dir), "seq_id", "symbols", "ACGT")
    return unpack_codes(packed, "ACGT").select("id", F.md5("text").alias("digest"))


@udtf(returnType=_struct(pos=_LONG, len=_LONG))
class Suffixes:
    """Every suffix of a text: its position and length."""

    def eval(self, text: str):
        for i in range(len(text or "")):
            yield i, len(text) - i


@udtf(returnType=_struct(kmer=_TEXT))
class Kmers:
    """Every substring of ``k`` symbols."""

    def eval(self, text: str, k: int):
        for i in range(len(text or "") - k + 1):
            yield (text[i : i + k],)


@udtf(returnType=_struct(block_no=_LONG, base=_LONG, payload=_TEXT, halo=_TEXT))
class Blocks:
    """Blocks of a text with halos."""

    def eval(self, text: str, size: int, halo: int):
        for n, i in enumerate(range(0, len(text or ""), size)):
            yield n, i, text[i : i + size], text[i + size : i + size + halo]


@udtf(returnType=_struct(pos=_LONG))
class FindIn:
    """Positions of a pattern in a text, overlapping ones included."""

    def eval(self, text: str, pattern: str):
        at = (text or "").find(pattern) if pattern else -1
        while at >= 0:
            yield (at,)
            at = text.find(pattern, at + 1)


@udtf(returnType=_struct(rep=_LONG, depth=_LONG, parent_depth=_LONG, leaf_count=_LONG, is_leaf=T.BooleanType()))
class TreeOf:
    """The nodes of the tree of one short text."""

    def eval(self, text: str):
        from ..operators.construct.inserters import one_pass
        from ..sources.blocks import BroadcastReader, encode_text

        if not text:
            return
        codes = encode_text([(0, text, 0)])
        n = len(text)
        rows = one_pass(np.arange(n), np.full(n, n), 0, BroadcastReader(codes, 1 << 30, 1), {}).rows(0, 0)
        yield from zip(*(rows[c] for c in ("rep", "depth", "parent_depth", "leaf_count", "is_leaf")), strict=True)


def register_sql(spark: SparkSession, **views: DataFrame) -> None:
    """Table functions under SQL names, and the given tables as views."""
    for name, f in (("suffixes", Suffixes), ("kmers", Kmers), ("blocks", Blocks), ("find_in", FindIn), ("tree_of", TreeOf)):
        spark.udtf.register(name, f)
    for name, df in views.items():
        df.createOrReplaceTempView(name)


def _benchmark_view(spark: SparkSession, sf_dir: str) -> None:
    register_sql(spark, bench_texts=spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def suffixes_lateral(spark: SparkSession, sf_dir: str) -> DataFrame:
    _benchmark_view(spark, sf_dir)
    return spark.sql("SELECT item_id, s.pos, s.len FROM bench_texts, LATERAL suffixes(text) s")


def kmers_lateral(spark: SparkSession, sf_dir: str, k: int) -> DataFrame:
    _benchmark_view(spark, sf_dir)
    return spark.sql(f"SELECT item_id, s.kmer FROM bench_texts, LATERAL kmers(text, {k}) s")
