"""Near-duplicates by 64-bit similarity fingerprints, compared exactly in tiles.

Fingerprint: the majority of each bit over the XXH64 values of word shingles. Two fingerprints are linked when
they differ in at most ``radius`` bits; classes are the connected components of the links.

Finding links: equal fingerprints are first collapsed to one row. Cutting 64 bits into ``radius + g`` fields leaves
at least ``g`` fields unchanged between any two linked fingerprints, so every ``g``-subset of fields is a key under
which linked fingerprints must meet: no pair is missed. The fingerprints under one key form tiles, which are
compared with exclusive-or and bit counts; tiles are cut by population count, and a pair of tiles whose counts
differ by more than the radius is never formed. A key with more fingerprints than a tile holds is dealt out as
separate tile pairs, so that no task gets all of it. A tile pair returns a spanning forest of its links (not the links
themselves), which keeps the same components with at most one row per fingerprint.

Empty inputs: no rows. A null or wordless text has the fingerprint zero and is linked like any other. A null id is
kept as a row; it takes part in a class but cannot name it. Repeated rows each get their row.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import connected_components
from .shared import materialize

_LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))
_SEED = 42


def shingle_hashes(text: str | None, width: int) -> np.ndarray:
    """XXH64 values (uint64) of the word shingles of one text, repeats included; a shorter text is one shingle, a wordless one has none."""
    words = (text or "").encode("utf-8", "surrogatepass").translate(_LOWER).split()
    if not words:
        return np.zeros(0, np.uint64)
    if len(words) <= width:
        hashes = [xxhash.xxh64_intdigest(b" ".join(words), _SEED)]
    else:
        line = b" ".join(words)
        ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
        starts = np.concatenate(([0], ends[:-width])).tolist()
        digest = xxhash.xxh64_intdigest
        hashes = [digest(line[s:e], _SEED) for s, e in zip(starts, (ends[width - 1 :] - 1).tolist(), strict=True)]
    return np.array(hashes, np.uint64)


def majority(h: np.ndarray) -> int:
    """A number whose bits are set where more than half of the hashes have theirs set; zero for no hashes."""
    ones = np.zeros(64, np.int64)
    for i in range(0, len(h), 1 << 16):
        part = np.unpackbits(h[i : i + (1 << 16)].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        ones += part.sum(axis=0, dtype=np.int64)
    return int(np.packbits((2 * ones > len(h)).astype(np.uint8), bitorder="little").view("<u8")[0])


def fingerprint(text: str | None, width: int = 4) -> int:
    """Majority fingerprint (signed 64-bit) of one text."""
    bits = majority(shingle_hashes(text, width))
    return bits - (1 << 64) if bits >> 63 else bits


def with_fingerprint(docs: DataFrame, text_col: str = "text", keep: tuple[str, ...] = ("doc_id",), width: int = 4) -> DataFrame:
    """The columns ``keep`` of every row and its ``fp`` (bigint)."""
    source = docs.select(*[F.col(c).alias(f"k{i}") for i, c in enumerate(keep)], F.col(text_col).cast("string").alias("body"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fp = pa.array([fingerprint(t, width) for t in b.column(b.num_columns - 1).to_pylist()], pa.int64())
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], fp], names=[*b.schema.names[:-1], "fp"])

    kinds = ", ".join(f"k{i} {dict(source.dtypes)[f'k{i}']}" for i in range(len(keep)))
    out = source.mapInArrow(run, f"{kinds}, fp bigint")
    return out.select(*[F.col(f"k{i}").alias(c) for i, c in enumerate(keep)], "fp")


def _fields(count: int) -> list[tuple[int, int]]:
    """(shift, width) of ``count`` fields that cut 64 bits as evenly as possible."""
    cuts = [round(64 * i / count) for i in range(count + 1)]
    return [(a, b - a) for a, b in zip(cuts, cuts[1:], strict=False)]


def _keys(radius: int, g: int):
    """One array column of field keys per fingerprint, JVM-side."""
    fields = _fields(radius + g)
    out = []
    for n, combo in enumerate(combinations(range(len(fields)), g)):
        mask = sum(((1 << fields[i][1]) - 1) << fields[i][0] for i in combo)
        signed = mask - (1 << 64) if mask >= 1 << 63 else mask
        out.append(F.struct(F.lit(n).alias("combo"), F.col("fp").bitwiseAND(F.lit(signed)).alias("part")))
    return F.array(*out)


def _forest(left: np.ndarray, right: np.ndarray | None, radius: int) -> tuple[list[int], list[int]]:
    """Edges that span the components of links between ``left`` and ``right`` (or within ``left``)."""
    allv = left if right is None else np.concatenate([left, right])
    n, cut = len(allv), len(left)
    todo = np.ones(n, bool)
    src: list[int] = []
    dst: list[int] = []
    for start in range(n):
        if not todo[start]:
            continue
        todo[start] = False
        stack = [start]
        while stack:
            i = stack.pop()
            lo, hi = (0, n) if right is None else ((cut, n) if i < cut else (0, cut))
            near = np.flatnonzero((np.bitwise_count(allv[lo:hi] ^ allv[i]) <= radius) & todo[lo:hi]) + lo
            if len(near):
                todo[near] = False
                stack.extend(near.tolist())
                src += [int(allv[i])] * len(near)
                dst += allv[near].tolist()
    return src, dst


def _compare_sorted(key: np.ndarray, fp: np.ndarray, small: int, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """All linked neighbours inside runs of equal ``key`` that are no longer than ``small``: shifted comparison."""
    a, b = [], []
    for s in range(1, small):
        same = key[:-s] == key[s:]
        if not same.any():
            break
        hit = np.flatnonzero(same & (np.bitwise_count(fp[:-s] ^ fp[s:]) <= radius))
        a.append(fp[hit])
        b.append(fp[hit + s])
    return (np.concatenate(a), np.concatenate(b)) if a else (fp[:0], fp[:0])


def fingerprint_links(fps: DataFrame, radius: int = 4, tile: int = 4096, g: int | None = None) -> DataFrame:
    """Edges ``(a, b)`` whose components are those of all links between the distinct ``fp`` of ``fps``."""
    if g is None:  # more fields under a key as the corpus grows: about a thousand fingerprints a key, at least
        n = fps.count()
        g = 1 if n < 1 << 22 else 2 if n < 1 << 30 else 3
    keyed = fps.select("fp", F.explode(_keys(radius, g)).alias("k")).select("fp", F.xxhash64("k.combo", "k.part").alias("key"))
    hot = keyed.groupBy("key").count().where(F.col("count") > tile).select("key", F.ceil(F.col("count") / (4 * tile)).cast("int").alias("salts"))
    marked = keyed.join(hot, "key", "left")
    ones = F.bit_count("fp")
    cold = marked.where("salts is null").select("key", F.lit(0).alias("side"), "fp")
    spread = marked.where("salts is not null").withColumn("cls", ones).withColumn("mine", F.col("cls") * F.col("salts") + F.pmod(F.xxhash64("fp"), F.col("salts")).cast("int"))
    span = F.sequence((F.greatest(F.col("cls") - radius, F.lit(0))) * F.col("salts"), (F.least(F.col("cls") + radius, F.lit(64)) + 1) * F.col("salts") - 1)
    spread = spread.select("key", "mine", "fp", F.explode(span).alias("other"))
    lo, hi = F.least("mine", "other"), F.greatest("mine", "other")
    hot_rows = spread.select(F.xxhash64("key", lo, hi).alias("key"), F.when(lo == hi, 3).when(F.col("mine") == lo, 1).otherwise(2).alias("side"), "fp")
    rows = cold.unionByName(hot_rows).repartition("key").sortWithinPartitions("key", "side", ones)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []

        def emit(block: np.ndarray) -> pa.RecordBatch:
            key, side, fp = block[0], block[1], block[2].view(np.uint64)
            edge = np.flatnonzero(np.diff(key)) + 1
            first, last = np.concatenate(([0], edge)), np.concatenate((edge, [len(key)]))
            big = (last - first > 48) | (side[first] > 0)
            keep = np.repeat(~big, last - first)
            a, b = _compare_sorted(key[keep], fp[keep], 48, radius)
            src, dst = [a.view(np.int64)], [b.view(np.int64)]
            for f, e in zip(first[big].tolist(), last[big].tolist(), strict=True):
                part, s = fp[f:e], side[f:e]
                one, two = (part, None) if s[0] in (0, 3) else (part[s == 1], part[s == 2])
                x, y = _forest(one, two, radius)
                src.append(np.array(x, np.uint64).view(np.int64))
                dst.append(np.array(y, np.uint64).view(np.int64))
            return pa.RecordBatch.from_arrays([pa.array(np.concatenate(src)), pa.array(np.concatenate(dst))], names=["a", "b"])

        for batch in batches:
            if batch.num_rows:
                held.append(np.stack([batch.column(0).to_numpy(), batch.column(1).to_numpy().astype(np.int64), batch.column(2).to_numpy()]))
            if sum(x.shape[1] for x in held) > 1 << 18:  # whole keys only
                block = np.concatenate(held, axis=1)
                end = int(np.searchsorted(block[0], block[0][-1]))
                if end:
                    yield emit(block[:, :end])
                held = [block[:, end:]]
        block = np.concatenate(held, axis=1) if held else np.zeros((3, 0), np.int64)
        if block.shape[1]:
            yield emit(block)

    return rows.mapInArrow(run, "a bigint, b bigint").distinct()


def near_duplicate_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", radius: int = 4, width: int = 4) -> DataFrame:
    """Per row: ``id_col``, ``fp`` and ``component_id``, the least id reachable over links (its own included)."""
    marked = materialize(with_fingerprint(docs, text_col, (id_col,), width), "fingerprints")
    each = materialize(marked.groupBy("fp").agg(F.min(id_col).alias("least")), "fingerprint-classes")
    roots = connected_components(fingerprint_links(each.select("fp"), radius), "a", "b")
    tied = each.join(roots, each.fp == roots.vertex, "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    named = tied.groupBy("root").agg(F.min("least").alias("component_id"))
    final = tied.join(named, "root").select("fp", "component_id")
    return marked.join(final, "fp").select(id_col, "fp", "component_id")
