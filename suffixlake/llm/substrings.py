"""Exact removal of long repeated byte strings, by suffix arrays over content-dealt shards.

A byte goes if it is covered by a ``length``-byte string that also starts anywhere else in the input (same document
included). Strings never cross documents; overlaps count; all is judged on the input.

Dealing the work. Each window of ``length`` bytes has an anchor: the ``anchor``-byte string in it with the least hash
(leftmost on ties). Equal windows have equal anchors at equal places, so all starts of one string meet under one
anchor hash. Consecutive windows with the same anchor form one segment (on average about 1.7 windows' bytes).

1. Anchors are counted first, with the least and the greatest digest of their segments: one small row an anchor, combined
   before the shuffle. An anchor that occurs once is done; one whose segments are all equal is decided: they go as a whole.
2. The places of the segments of repeated anchors are kept (two numbers each, no text). Under the other, crowded anchors, equal
   segments are reduced to one; a segment that occurs twice goes as a whole.
3. The bytes of the distinct segments of crowded anchors are fetched and dealt to shards by anchor. A shard builds a suffix array by
   induced sorting and permuted common prefixes; windows whose prefix with a neighbour in suffix order reaches ``length`` are
   repeated. Under an anchor with more than ``hot`` distinct segments (a passage that many documents share, each in its own context)
   segments are cut into classes of neighbouring windows, dealt by the bytes that a class has in common, after equal pieces have become
   one. Where even that key has more than ``hot`` distinct pieces, their windows are dealt by their own digests and counted, so no
   key holds an unbounded group.
4. Repeated windows return to all places by a join on the segment, are merged per document, and cut out.

Texts travel as compressed chunks of consecutive rows, twice: for the bytes of step 3 and for the cut of step 4; all else that is
shuffled are hashes and places. A chunk is named by a digest of its texts. The input is read in each pass and must be
stable (a table); a chunk that changed between two passes is an error, not a wrong result.

A null text is empty. Ids may be null or repeated; equal rows count as different occurrences. Texts shorter than ``length`` have no
such string. An empty input gives no rows. Extra columns are not touched.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .shared import discard, materialize, text_chunks
from .suffix_arrays import permuted_lcp, suffix_array

PIECE = 1 << 19  # windows hashed at once; positions within a piece need 20 bits
SHARD_BYTES = 1 << 20
CHUNK_BYTES = 1 << 21
CORES = 16  # about as many second-key classes has a segment of a hot anchor
SPAN_BITS = 16  # of a place, for the number of windows of a segment: ``length`` is below 65,536

_MULT = 0x9E3779B97F4A7C15
_BYTE = np.random.Generator(np.random.PCG64(400)).integers(0, 1 << 63, 256, np.uint64) * np.uint64(2) + np.uint64(1)
_RANGES = "array<struct<a:int,b:int>>"
_ARROW_RANGES = pa.list_(pa.struct([("a", pa.int32()), ("b", pa.int32())]))


def rolling(data: np.ndarray, width: int) -> np.ndarray:
    """Polynomial hashes (mod 2**64, mixed) of all ``width``-byte strings; ``width`` is a power of two."""
    h, mult, step = _BYTE[data], _MULT, 1
    while step < width:
        h = h[:-step] * np.uint64(mult) + h[step:]
        mult, step = mult * mult % (1 << 64), step * 2
    h = h ^ (h >> np.uint64(29))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(32))


def segments(data: bytes, length: int, anchor: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(anchor hash, first window, last window) of each segment of one text, in order."""
    n = len(data) - length + 1
    out: list[tuple[np.ndarray, ...]] = []
    raw = np.frombuffer(data, np.uint8)
    low = np.uint64((1 << 20) - 1)
    span = length - anchor + 1
    for a in range(0, n, PIECE):
        m = min(PIECE, n - a)
        h = rolling(raw[a : a + m + length - 1], anchor)
        best, step = (h & ~low) | np.arange(len(h), dtype=np.uint64), 1
        while 2 * step <= span:
            best, step = np.minimum(best[:-step], best[step:]), 2 * step
        if step < span:
            best = np.minimum(best[: len(best) - (span - step)], best[span - step :])
        at = (best & low).astype(np.int64)
        first = np.flatnonzero(np.concatenate(([True], at[1:] != at[:-1])))
        last = np.append(first[1:], m) - 1
        out.append((h[at[first]].view(np.int64), first + a, last + a))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True)) if out else tuple(np.zeros(0, np.int64) for _ in range(3))


def _chunk_segments(texts: list[bytes], length: int, anchor: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(anchor hash, digest of the bytes, place) of all segments of a chunk; a place counts bytes from the chunk's start."""
    parts: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    digest, base = xxhash.xxh3_64_intdigest, 0
    for data in texts:
        if len(data) >= length:
            ah, first, last = segments(data, length, anchor)
            named = np.fromiter((digest(data[f : e + length]) for f, e in zip(first.tolist(), last.tolist(), strict=True)), np.uint64, len(ah))
            parts.append((ah, named.view(np.int64), (first + base) << SPAN_BITS | (last - first)))
        base += len(data)
    return tuple(np.concatenate(x) for x in zip(*parts, strict=True)) if parts else tuple(np.zeros(0, np.int64) for _ in range(3))


def _anchor_counts(source: DataFrame, length: int, anchor: int) -> DataFrame:
    """``ah, lo, hi, n``: per chunk and anchor the least and greatest digest of its segments, and their number."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, _, texts in text_chunks(batches, CHUNK_BYTES):
            ah, s, _ = _chunk_segments(texts, length, anchor)
            order = np.lexsort((s, ah))
            ah, s = ah[order], s[order]
            first = np.flatnonzero(np.concatenate(([True], ah[1:] != ah[:-1]))) if len(ah) else order
            last = np.append(first[1:], len(ah)) - 1 if len(ah) else order
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (ah[first], s[first], s[last], last - first + 1)], names=["ah", "lo", "hi", "n"])

    return source.mapInArrow(run, "ah bigint, lo bigint, hi bigint, n bigint")


def _places(source: DataFrame, length: int, anchor: int) -> DataFrame:
    """``ah, s, chunk, place`` of every segment, and one row with the place -1 for each chunk that was seen."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for chunk, _, texts in text_chunks(batches, CHUNK_BYTES):
            ah, s, place = _chunk_segments(texts, length, anchor)
            cols = [np.append(ah, chunk), np.append(s, 0), np.full(len(ah) + 1, chunk), np.append(place, -1)]
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["ah", "s", "chunk", "place"])

    return source.mapInArrow(run, "ah bigint, s bigint, chunk bigint, place bigint")


def _blobs(source: DataFrame, kind: T.DataType, with_ids: bool) -> DataFrame:
    """``chunk, lens, blob`` (and ``ids``): the texts of a chunk, compressed, and their lengths."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: list[pa.DataType] = []

        def watch() -> Iterator[pa.RecordBatch]:
            for b in batches:
                seen[:] = [b.schema.field(0).type]
                yield b

        for chunk, ids, texts in text_chunks(watch(), CHUNK_BYTES):
            cols = [pa.array([chunk], pa.int64()), pa.array([np.fromiter(map(len, texts), "<i8", len(texts)).tobytes()]), pa.array([zstandard.compress(b"".join(texts), 3)])]
            if with_ids:
                cols.append(pa.array([ids], pa.list_(seen[0])))
            yield pa.RecordBatch.from_arrays(cols, names=["chunk", "lens", "blob", "ids"][: len(cols)])

    fields = [T.StructField("chunk", T.LongType()), T.StructField("lens", T.BinaryType()), T.StructField("blob", T.BinaryType())]
    return source.mapInArrow(run, T.StructType(fields + ([T.StructField("ids", T.ArrayType(kind))] if with_ids else [])))


def _signed(text: bytes) -> int:
    return int.from_bytes(xxhash.xxh3_64_digest(text), "little", signed=True)


def _classes(data: bytes, windows: int, length: int, anchor: int, ah: int) -> Iterator[tuple[int, int, bytes]]:
    """(key, first window, piece) of a segment's windows by their distance from the anchor, the same classes for all segments of an anchor.

    The key names the bytes that all windows of the class have in common.
    """
    h = rolling(np.frombuffer(data[:length], np.uint8), anchor)
    at = int(np.argmin(h & ~np.uint64((1 << 20) - 1)))
    width = max(1, length // (2 * CORES))
    lo = 0
    while lo < windows:
        cls = (at - lo) // width
        hi = min(windows - 1, at - cls * width)
        near, far = at - cls * width, at - (cls + 1) * width + 1  # last and first place that a window of the class may have
        core = data[near : far + length]
        yield _signed(core + cls.to_bytes(4, "little", signed=True)) ^ ah, lo, data[lo : hi + length]
        lo = hi + 1


def _fetch(blobs: DataFrame, wanted: DataFrame, length: int, anchor: int) -> DataFrame:
    """Segments with their bytes, under their anchor; those of hot anchors as pieces, under the bytes that the pieces of a class share."""
    names = ["ah", "s", "off", "key", "p", "hot", "piece"]

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        out: list[tuple] = []
        if left.num_rows and right.num_rows:
            data = zstandard.decompress(left.column("blob")[0].as_py())  # chunks of one name are equal
            for ah, s, place, is_hot in zip(*(right.column(c).to_pylist() for c in ("ah", "s", "place", "hot")), strict=True):
                first, span = place >> SPAN_BITS, place & ((1 << SPAN_BITS) - 1)
                whole = data[first : first + span + length]
                if is_hot:
                    out += [(ah, s, lo, key, _signed(piece), True, piece) for key, lo, piece in _classes(whole, span + 1, length, anchor, ah)]
                else:
                    out.append((ah, s, 0, ah, s, False, whole))
        cols = list(zip(*out, strict=True)) if out else [[]] * 7
        kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.bool_(), pa.binary()]
        return pa.table({n: pa.array(list(c), t) for n, c, t in zip(names, cols, kinds, strict=True)})

    met = blobs.groupBy("chunk").cogroup(wanted.groupBy("chunk"))
    return met.applyInArrow(run, "ah bigint, s bigint, off int, key bigint, p bigint, hot boolean, piece binary")


def repeated_windows(pieces: list[bytes], length: int) -> list[np.ndarray]:
    """For each piece the window starts whose ``length`` bytes also start elsewhere in the pieces: suffix array and prefixes."""
    lens = np.fromiter(map(len, pieces), np.int64, len(pieces))
    text = np.frombuffer(b"".join(x for p in pieces for x in (p, b"\0")), np.uint8)
    starts = np.concatenate(([0], np.cumsum(lens + 1)[:-1]))
    s = text.astype(np.int16) + 1
    s[starts + lens] = 0
    sa = suffix_array(s)
    # bytes of UTF-8 never reach 255, so adding one keeps eight bits
    plcp, phi = permuted_lcp(s.astype(np.uint8), sa)
    ok = np.zeros(len(s), bool)
    for a, n in zip(starts.tolist(), lens.tolist(), strict=True):
        ok[a : a + max(0, n - length + 1)] = True
    hit = (plcp >= length) & ok
    hit[phi[hit]] = True
    return [np.flatnonzero(hit[a : a + n]) for a, n in zip(starts.tolist(), lens.tolist(), strict=True)]


def _runs(at: np.ndarray) -> list[dict[str, int]]:
    """The runs of consecutive numbers, by their first and last."""
    if not len(at):
        return []
    cut = np.flatnonzero(np.diff(at) != 1) + 1
    first, last = at[np.concatenate(([0], cut))], at[np.concatenate((cut - 1, [len(at) - 1]))]
    return [{"a": a, "b": b} for a, b in zip(first.tolist(), last.tolist(), strict=True)]


def _shards(pieces: DataFrame, length: int) -> DataFrame:
    """``key, p, ranges``: the repeated windows of the distinct pieces under each key, by suffix arrays."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def solve(rows: list[tuple]) -> pa.RecordBatch:
            found = [(key, p, r) for (key, p, _), at in zip(rows, repeated_windows([r[2] for r in rows], length), strict=True) if (r := _runs(at))]
            c = list(zip(*found, strict=True)) if found else [[]] * 3
            return pa.RecordBatch.from_arrays([pa.array(list(c[0]), pa.int64()), pa.array(list(c[1]), pa.int64()), pa.array(list(c[2]), _ARROW_RANGES)], names=["key", "p", "ranges"])

        held: list[tuple] = []
        size = 0
        for b in batches:
            for row in zip(*(b.column(k).to_pylist() for k in range(3)), strict=True):
                if size > SHARD_BYTES and row[0] != held[-1][0]:  # whole keys only, of a bounded number of pieces each
                    yield solve(held)
                    held, size = [], 0
                held.append(row)
                size += len(row[2])
        if held:
            yield solve(held)

    dealt = pieces.select("key", "p", "piece").repartition("key").sortWithinPartitions("key")
    return dealt.mapInArrow(run, f"key bigint, p bigint, ranges {_RANGES}")


def _counted_windows(pieces: DataFrame, length: int) -> DataFrame:
    """``key, p, ranges``: the windows of pieces under very hot keys that occur twice, counted by their 128-bit digests."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[tuple] = []
            for key, p, piece in zip(*(b.column(k).to_pylist() for k in range(3)), strict=True):
                for k in range(len(piece) - length + 1):
                    d = xxhash.xxh3_128_digest(piece[k : k + length])
                    out.append((key, p, k, int.from_bytes(d[:8], "little", signed=True), int.from_bytes(d[8:], "little", signed=True)))
            c = list(zip(*out, strict=True)) if out else [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(list(x), pa.int32() if i == 2 else pa.int64()) for i, x in enumerate(c)], names=["key", "p", "k", "w1", "w2"])

    windows = pieces.select("key", "p", "piece").mapInArrow(run, "key bigint, p bigint, k int, w1 bigint, w2 bigint")
    twice = windows.groupBy("w1", "w2").agg(F.count("*").alias("n")).where("n > 1").select("w1", "w2")
    hit = windows.join(twice.hint("merge"), ["w1", "w2"]).groupBy("key", "p").agg(F.sort_array(F.collect_list("k")).alias("at"))
    return hit.select("key", "p", F.transform("at", lambda k: F.struct(k.alias("a"), k.alias("b"))).alias("ranges"))


def _crowded_marks(pieces: DataFrame, length: int, hot: int) -> DataFrame:
    """``ah, s, ranges`` of crowded anchors' segments, from the fetched pieces."""
    plain = _shards(pieces.where("not hot"), length).select(F.col("key").alias("ah"), F.col("p").alias("s"), "ranges")
    once = materialize(pieces.where("hot").groupBy("key", "p").agg(F.count("*").alias("n"), F.first("piece").alias("piece")), "distinct-pieces")
    sizes = once.groupBy("key").agg(F.count("*").alias("many")).where("many > 1")
    dealt = once.join(sizes.hint("merge"), "key")
    whole = once.where("n > 1").select("key", "p", F.array(F.struct(F.lit(0).alias("a"), (F.length("piece") - length).alias("b"))).alias("ranges"))
    found = whole.unionByName(_shards(dealt.where(F.col("many") <= hot), length)).unionByName(_counted_windows(dealt.where(F.col("many") > hot), length))
    owned = pieces.where("hot").select("ah", "s", "off", "key", "p").join(found.hint("merge"), ["key", "p"])
    shifted = F.transform("ranges", lambda r: F.struct((r["a"] + F.col("off")).alias("a"), (r["b"] + F.col("off")).alias("b")))
    return plain.unionByName(owned.select("ah", "s", shifted.alias("ranges")))


def repeated_places(source: DataFrame, kind: T.DataType, length: int, anchor: int, hot: int) -> DataFrame:
    """``chunk, place, ranges``: the segments with repeated windows (null ranges: all), and a row with the place -1 a chunk."""
    counted = _anchor_counts(source, length, anchor).groupBy("ah").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.sum("n").alias("n"))
    anchors = materialize(counted.where("n > 1").select("ah", (F.col("lo") != F.col("hi")).alias("crowded")), "repeated-anchors")
    found = _places(source, length, anchor).join(anchors.hint("merge"), "ah", "left").where("crowded is not null or place < 0")
    places = materialize(found, "repeated-segments")
    crowded = places.where("crowded and place >= 0")
    distinct = materialize(crowded.groupBy("ah", "s").agg(F.count("*").alias("n"), F.min(F.struct("chunk", "place")).alias("one")).select("ah", "s", "n", "one.*"), "distinct-segments")
    sizes = distinct.groupBy("ah").agg((F.count("*") > hot).alias("hot"))
    wanted = distinct.join(sizes.hint("merge"), "ah").select("chunk", "place", "ah", "s", "hot")
    pieces = materialize(_fetch(_blobs(source, kind, False), wanted, length, anchor), "segment-bytes")
    span = F.col("place").bitwiseAND((1 << SPAN_BITS) - 1).cast("int")
    whole = distinct.where("n > 1").select("ah", "s", F.array(F.struct(F.lit(0).alias("a"), span.alias("b"))).alias("ranges"))
    marks = materialize(whole.unionByName(_crowded_marks(pieces, length, hot)), "repeated-windows")
    discard(pieces, distinct, anchors)
    placed = crowded.join(marks.hint("merge"), ["ah", "s"]).select("chunk", "place", "ranges")
    rest = places.where("place < 0 or not crowded").select("chunk", "place", F.lit(None).cast(_RANGES).alias("ranges"))
    return placed.unionByName(rest)


def _merged(starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The union of ranges, as ranges; touching ones become one."""
    if not len(starts):
        return starts, ends
    order = np.argsort(starts, kind="stable")
    a, e = starts[order], np.maximum.accumulate(ends[order])
    new = np.concatenate(([True], a[1:] > e[:-1]))
    return a[new], e[np.append(np.flatnonzero(new)[1:] - 1, len(e) - 1)]


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = 400, anchor: int = 128, hot: int = 1000) -> DataFrame:
    """Per row: ``id_col, n_bytes, spans`` (removed byte ranges, end exclusive) and ``kept`` (the remaining bytes)."""
    if not anchor <= length < 1 << SPAN_BITS:
        raise ValueError(f"the length must be at least the anchor's and below {1 << SPAN_BITS}")
    kind = docs.schema[id_col].dataType
    source = docs.select(F.col(id_col).alias("i"), F.col(text_col).cast("string").alias("body"))
    places = repeated_places(source, kind, length, anchor, hot)

    def cut(left: pa.Table, right: pa.Table) -> pa.Table:
        if left.num_rows and not right.num_rows:
            raise ValueError("a chunk was not seen before: the input changed between two reads; write it to a table first")
        begins, ends = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for place, ranges in zip(right.column("place").to_pylist(), right.column("ranges").to_pylist(), strict=True):
            if place < 0:
                continue
            first = place >> SPAN_BITS
            got = np.array([(r["a"], r["b"]) for r in ranges] if ranges is not None else [(0, place & ((1 << SPAN_BITS) - 1))], np.int64)
            begins.append(got[:, 0] + first)
            ends.append(got[:, 1] + first + length)
        begin, end = np.concatenate(begins), np.concatenate(ends)
        ids, size, spans, kept = [], [], [], []
        for r in range(left.num_rows):
            data = zstandard.decompress(left.column("blob")[r].as_py())
            lens = np.frombuffer(left.column("lens")[r].as_py(), "<i8")
            base = np.cumsum(lens) - lens
            row = np.searchsorted(base, begin, side="right") - 1
            # a gap of one keeps rows apart
            a, e = _merged(begin + row, end + row)
            owner = np.searchsorted(base + np.arange(len(base)), a, side="right") - 1
            cuts = np.searchsorted(owner, np.arange(len(lens) + 1))
            ids.append(left.column("ids")[r].values)
            for k, (b, n) in enumerate(zip(base.tolist(), lens.tolist(), strict=True)):
                mine = [(x - k - b, y - k - b) for x, y in zip(a[cuts[k] : cuts[k + 1]].tolist(), e[cuts[k] : cuts[k + 1]].tolist(), strict=True)]
                edge = [0, *(x for m in mine for x in m), n]
                size.append(n)
                spans.append([{"start": x, "end": y} for x, y in mine])
                kept.append(b"".join(data[b + edge[j] : b + edge[j + 1]] for j in range(0, len(edge), 2)))
        kind_ = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
        all_ids = pa.concat_arrays(ids) if ids else pa.array([], left.schema.field("ids").type.value_type)
        return pa.table({"i": all_ids, "n_bytes": pa.array(size, pa.int64()), "spans": pa.array(spans, kind_), "kept": pa.array(kept, pa.binary())})

    span = T.ArrayType(T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType())]))
    schema = T.StructType([T.StructField("i", kind), T.StructField("n_bytes", T.LongType()), T.StructField("spans", span), T.StructField("kept", T.BinaryType())])
    out = _blobs(source, kind, True).groupBy("chunk").cogroup(places.groupBy("chunk")).applyInArrow(cut, schema)
    return out.withColumnRenamed("i", id_col)
