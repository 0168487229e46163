"""Cleaning, packing and merging of vectors, shared by the exact and the approximate search."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def clean(df: DataFrame, id_col: str, vec_col: str, drop_zero: bool) -> DataFrame:
    """``id`` and ``vec`` (array<double>) of the rows whose id is given and whose vector has only finite components."""
    v = F.transform(F.col(vec_col), lambda x: x.cast("double"))
    ok = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))
    if drop_zero:
        ok = ok & F.exists(v, lambda x: x != 0.0)
    return df.where(F.col(id_col).isNotNull() & F.col(vec_col).isNotNull()).where(F.coalesce(ok, F.lit(False))).select(F.col(id_col).cast("bigint").alias("id"), v.alias("vec"))


def matrix(column: pa.Array, dim: int | None = None) -> np.ndarray:
    """A list column as float64 rows; shorter vectors are padded with zeros."""
    lens = np.diff(column.offsets.to_numpy())
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    width = max(int(lens.max(initial=0)), dim or 0)
    if len(lens) and (lens == width).all():
        return flat.reshape(len(lens), width)
    out = np.zeros((len(lens), width))
    ends = np.cumsum(lens)
    for i, (a, b) in enumerate(zip(ends - lens, ends, strict=True)):
        out[i, : b - a] = flat[a:b]
    return out


def pack(df: DataFrame, key: Column, rows: int, partitions: int | None = None, transform: Callable[[np.ndarray], np.ndarray] | None = None) -> DataFrame:
    """Blocks ``key, ids, dim, vecs``: at most ``rows`` rows of one key each, as little-endian bytes, in id order."""
    dealt = df.select(key.cast("bigint").alias("key"), "id", "vec")
    dealt = (dealt.repartition(partitions, "key") if partitions else dealt.repartition("key")).sortWithinPartitions("key", "id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key_now, ids, vecs, n = None, [], [], 0

        def out() -> pa.RecordBatch:
            dim = max(v.shape[1] for v in vecs)
            x = np.concatenate([np.pad(v, ((0, 0), (0, dim - v.shape[1]))) for v in vecs])
            x = transform(x) if transform else x
            return pa.RecordBatch.from_arrays([pa.array([key_now], pa.int64()), pa.array([np.concatenate(ids).astype("<i8").tobytes()], pa.binary()), pa.array([dim], pa.int32()), pa.array([x.astype("<f8").tobytes()], pa.binary())], names=["key", "ids", "dim", "vecs"])

        for b in batches:
            if not b.num_rows:
                continue
            k, i, x = b.column(0).to_numpy(), b.column(1).to_numpy(), matrix(b.column(2))
            cuts = np.concatenate(([0], np.flatnonzero(np.diff(k)) + 1, [len(k)]))
            for a, e in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
                while a < e:
                    if n and (k[a] != key_now or n == rows):
                        yield out()
                        ids, vecs, n = [], [], 0
                    key_now = int(k[a])
                    take = min(e - a, rows - n)
                    ids.append(i[a : a + take])
                    vecs.append(x[a : a + take])
                    n, a = n + take, a + take
        if n:
            yield out()

    return dealt.mapInArrow(run, "key bigint, ids binary, dim int, vecs binary")


def unpack(ids: bytes, dim: int, vecs: bytes) -> tuple[np.ndarray, np.ndarray]:
    i = np.frombuffer(ids, "<i8")
    return i, np.frombuffer(vecs, "<f8").reshape(len(i), dim)


def best_of(found: DataFrame, k: int, score_type: str) -> DataFrame:
    """The ``k`` best rows of each query over all blocks: ``query_id, rank, vec_id, score``; ties to the smaller id."""
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    ranked = found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)
    return ranked.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", F.col("score").cast(score_type).alias("score"))
