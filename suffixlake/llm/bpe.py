"""Byte-level BPE: every distinct word of the corpus is encoded once, ids return to their positions by joins.

1. Each map task cuts its rows into chunks of bounded text. A chunk deals its distinct pre-tokens to buckets by a hash and
   numbers them in the order of bucket and bytes.
2. Words are shuffled by bucket. All chunks' rows of one word meet in one task, which merges its bytes once and
   answers each chunk. A word occurs at most once per chunk, so " the" weighs no more than any other word of the chunk.
3. A second pass over the rows writes every text as the sequence of its words' numbers (the position is the index). Answers and
   sequences are shuffled by chunk; ids are put back by position.

What is shuffled are compressed blocks of words and numbers: far less than one row per position. The two passes read the same rows, so
nothing is stored between them; a chunk is named by a digest of its texts, and a chunk without answers (an input that changes
between two reads) raises an error instead of giving wrong ids. Inputs that are not tables should be written first.
Decoding looks ids up in the token-byte table, which has as many rows as the vocabulary (about a megabyte: broadcast).

A null text is empty and gives no ids. Ids of documents may be null or repeated: every input row gives one output row.
Other columns of the input are not touched, so their names cannot clash.
"""

from __future__ import annotations

import base64
import re
import zlib
from collections import defaultdict
from collections.abc import Callable, Iterator
from itertools import count

import numpy as np
import pyarrow as pa
import regex
import xxhash
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .shared import n_partitions

CHUNK_CHARS, CHUNK_ROWS = 2_000_000, 1 << 14


def read_ranks(path: str) -> dict[bytes, int]:
    """The vocabulary file: a base64 token and its rank on each line."""
    with open(path, "rb") as f:
        return {base64.b64decode(t): int(r) for t, r in map(bytes.split, f) if t}


def token_bytes(ranks: dict[bytes, int]) -> list[bytes]:
    """The token-byte table: the bytes of each id."""
    by_id = [b""] * (max(ranks.values()) + 1)
    for token, i in ranks.items():
        by_id[i] = token
    return by_id


class MergeTable:
    """Merges the bytes of one pre-token by rank, lowest first."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks

    def encode(self, word: bytes) -> list[int]:
        ranks = self.ranks
        whole = ranks.get(word)
        if whole is not None:
            return [whole]
        return self._long(word) if len(word) > 64 else self._short(word)

    def _short(self, word: bytes) -> list[int]:
        ranks = self.ranks
        parts = [word[i : i + 1] for i in range(len(word))]
        pair = [ranks.get(a + b, 1 << 60) for a, b in zip(parts, parts[1:], strict=False)]
        while pair:
            best = min(pair)
            if best == 1 << 60:
                break
            i = pair.index(best)
            parts[i : i + 2] = [parts[i] + parts[i + 1]]
            del pair[i]
            if i:
                pair[i - 1] = ranks.get(parts[i - 1] + parts[i], 1 << 60)
            if i < len(pair):
                pair[i] = ranks.get(parts[i] + parts[i + 1], 1 << 60)
        return [ranks[p] for p in parts]

    def _long(self, word: bytes) -> list[int]:
        """The same order of merges from a heap over a linked list: long runs stay near-linear."""
        import heapq

        ranks, n = self.ranks, len(word)
        end, prev, alive = list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n
        heap = [(r, i, i + 2) for i in range(n - 1) if (r := ranks.get(word[i : i + 2])) is not None]
        heapq.heapify(heap)
        while heap:
            _, i, stop = heapq.heappop(heap)
            if not alive[i] or end[i] >= n or end[end[i]] != stop:
                continue
            gone = end[i]
            alive[gone] = False
            end[i] = stop
            if stop < n:
                prev[stop] = i
                if (r := ranks.get(word[i : end[stop]])) is not None:
                    heapq.heappush(heap, (r, i, end[stop]))
            if (p := prev[i]) >= 0 and (r := ranks.get(word[p:stop])) is not None:
                heapq.heappush(heap, (r, p, stop))
        out, i = [], 0
        while i < n:
            out.append(ranks[word[i : end[i]]])
            i = end[i]
        return out


_ASCII = {r"\p{L}": "A-Za-z", r"\p{N}": "0-9", r"\s": r"\t-\r "}


def ascii_pattern(pattern: str) -> str | None:
    """The same matches on ASCII texts for the standard library's faster engine; None if the pattern has more than letters, numbers and white space."""
    out, inside = [], False
    for part in re.findall(r"\\[pP]\{[^}]*\}|\\.|\[\^?|\]|[^\\\[\]]+", pattern):
        if part in _ASCII:
            out.append(_ASCII[part] if inside else f"[{_ASCII[part]}]")
        elif part == r"\S" and not inside:
            out.append(f"[^{_ASCII[r'\s']}]")
        elif part.startswith("\\") or (inside and part.startswith("[")) or "(?" in part.replace("(?!", "").replace("(?:", ""):
            return None
        else:
            inside = part.startswith("[") or (inside and part != "]")
            out.append(part)
    return "".join(out)


def finder(pattern: str) -> Callable[[str], list[str]]:
    """All matches of ``pattern`` in a text."""
    any_text, plain = regex.compile(pattern).findall, ascii_pattern(pattern)
    if plain is None:
        return any_text
    ascii_text = re.compile(plain).findall
    return lambda t: ascii_text(t) if t.isascii() else any_text(t)


def _pack(lists: list[bytes]) -> tuple[bytes, bytes]:
    return np.fromiter(map(len, lists), np.uint32, len(lists)).tobytes(), b"".join(lists)


def _squeeze(*parts: bytes) -> bytes:
    head = np.array([len(p) for p in parts], "<i8").tobytes()
    return zstandard.compress(head + b"".join(parts), 3)


def _expand(blob: bytes, n: int) -> list[bytes]:
    raw = zstandard.decompress(blob)
    ends = np.concatenate(([0], np.frombuffer(raw[: 8 * n], "<i8").cumsum())) + 8 * n
    return [raw[a:b] for a, b in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)]


def _planes(numbers: np.ndarray) -> bytes:
    """Bytes of equal weight side by side: they compress far better than interleaved numbers."""
    return numbers.astype("<u4").view(np.uint8).reshape(-1, 4).T.tobytes()


def _from_planes(raw: bytes) -> np.ndarray:
    return np.frombuffer(raw, np.uint8).reshape(4, -1).T.copy().view("<u4").ravel()


def _slices(lens: bytes, body: bytes) -> list[bytes]:
    ends = np.frombuffer(lens, np.uint32).astype(np.int64).cumsum()
    return [body[a:b] for a, b in zip(np.concatenate(([0], ends[:-1])).tolist(), ends.tolist(), strict=True)] if len(ends) else []


def _chunks(batches: Iterator[pa.RecordBatch], chunk_chars: int) -> Iterator[tuple[str, list, list[str]]]:
    """(name, ids, texts) of consecutive rows, bounded in characters and rows; one text may exceed the characters alone."""

    def named() -> tuple[str, list, list[str]]:
        h = xxhash.xxh3_128()
        for t in texts:
            data = t.encode("utf-8", "surrogatepass")
            h.update(len(data).to_bytes(8, "little"))
            h.update(data)
        return h.hexdigest(), ids, texts

    ids: list = []
    texts: list[str] = []
    held = 0
    for batch in batches:
        for i, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            if texts and (held + len(t or "") > chunk_chars or len(texts) >= CHUNK_ROWS):
                yield named()
                ids, texts, held = [], [], 0
            ids.append(i)
            texts.append(t or "")
            held += len(t or "")
    if texts:
        yield named()


def _dealt(words: list[str], buckets: int) -> tuple[list[bytes], np.ndarray, np.ndarray]:
    """The words as bytes, their buckets, and their order by bucket and bytes."""
    data = [w.encode("utf-8", "surrogatepass") for w in words]
    bucket = np.fromiter((zlib.crc32(w) % buckets for w in data), np.int64, len(data))
    by_bytes = np.array(sorted(range(len(data)), key=data.__getitem__), np.int64)
    order = by_bytes[np.argsort(bucket[by_bytes], kind="stable")] if len(data) else by_bytes
    return data, bucket, order


def encode(docs: DataFrame, vocab_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", chunk_chars: int = CHUNK_CHARS, buckets: int | None = None, decoded_col: str | None = None) -> DataFrame:
    """``id_col`` and ``ids``: the token ids of the text as little-endian unsigned 32-bit integers (binary).

    With ``decoded_col`` also the bytes that the ids stand for, looked up in the token-byte table by the same workers.
    """
    spark = docs.sparkSession
    buckets = buckets or max(16, 2 * n_partitions(spark))
    source = docs.select(F.col(id_col).alias("i"), F.col(text_col).cast("string").alias("body"))
    kind = dict(source.dtypes)["i"]

    def collect_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find = finder(pattern)
        for chunk, _, texts in _chunks(batches, chunk_chars):
            seen: set[str] = set()
            for t in texts:
                seen.update(find(t))
            data, bucket, order = _dealt(list(seen), buckets)
            cuts = np.searchsorted(bucket[order], np.arange(buckets + 1))
            used = np.flatnonzero(np.diff(cuts)).tolist()
            blobs = [_squeeze(*_pack([data[k] for k in order[cuts[b] : cuts[b + 1]].tolist()])) for b in used]
            yield pa.RecordBatch.from_arrays([pa.array([chunk] * len(used), pa.string()), pa.array(used, pa.int32()), pa.array(blobs, pa.binary())], names=["chunk", "bucket", "words"])

    def number_texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find = finder(pattern)
        id_type = None

        def watch() -> Iterator[pa.RecordBatch]:
            nonlocal id_type
            for b in batches:
                id_type = b.schema.field(0).type
                yield b

        for chunk, ids, texts in _chunks(watch(), chunk_chars):
            local: defaultdict[str, int] = defaultdict(count().__next__)
            number = local.__getitem__
            rows = [np.fromiter(map(number, found), np.uint32, len(found)) for found in map(find, texts)]
            _, _, order = _dealt(list(local), buckets)
            place = np.empty(len(order), np.uint32)
            place[order] = np.arange(len(order), dtype=np.uint32)
            flat = place[np.concatenate(rows)] if len(order) else np.zeros(0, np.uint32)
            counts = np.fromiter(map(len, rows), np.uint32, len(rows))
            yield pa.RecordBatch.from_arrays(
                [pa.array([chunk]), pa.array([ids], pa.list_(id_type)), pa.array([counts.tobytes()], pa.binary()), pa.array([zstandard.compress(_planes(flat), 3)], pa.binary())], names=["chunk", "ids", "counts", "numbers"]
            )

    vocabulary = read_ranks(vocab_path)
    ranks = spark.sparkContext.broadcast(vocabulary)
    table = spark.sparkContext.broadcast(token_bytes(vocabulary)) if decoded_col else None

    def answer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        merge = MergeTable(ranks.value).encode
        known: dict[bytes, bytes] = {}
        bucket = None
        for batch in batches:
            for chunk, b, blob in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                if b != bucket:
                    known, bucket = {}, b
                out = []
                for w in _slices(*_expand(blob, 2)):
                    ids = known.get(w)
                    if ids is None:
                        ids = known[w] = np.array(merge(w), "<u4").tobytes()
                    out.append(ids)
                n_ids = np.fromiter(map(len, out), np.uint32, len(out)) // 4
                blob = _squeeze(_planes(n_ids), _planes(np.frombuffer(b"".join(out), "<u4")))
                yield pa.RecordBatch.from_arrays([pa.array([chunk]), pa.array([b], pa.int32()), pa.array([blob], pa.binary())], names=["chunk", "bucket", "answers"])

    words = source.mapInArrow(collect_words, "chunk string, bucket int, words binary").repartition("bucket").sortWithinPartitions("bucket")
    answers = words.mapInArrow(answer, "chunk string, bucket int, answers binary")
    texts = source.mapInArrow(number_texts, f"chunk string, ids array<{kind}>, counts binary, numbers binary")

    def put_back(key, left: pa.Table, right: pa.Table) -> pa.Table:
        # equal chunks share a name and have equal answers: one set of them is enough
        blobs = dict(zip(right.column("bucket").to_pylist(), right.column("answers").to_pylist(), strict=True))
        parts = [[_from_planes(x) for x in _expand(blobs[b], 2)] for b in sorted(blobs)]
        lens = np.concatenate([p[0] for p in parts]).astype(np.int64) if parts else np.zeros(0, np.int64)
        flat = np.concatenate([p[1] for p in parts]) if parts else np.zeros(0, np.uint32)
        at = np.cumsum(lens) - lens
        out_ids: list[pa.Array] = []
        done: list[bytes] = []
        back: list[bytes] = []
        for r in range(left.num_rows):
            counts = np.frombuffer(left.column("counts")[r].as_py(), np.uint32).astype(np.int64)
            numbers = _from_planes(zstandard.decompress(left.column("numbers")[r].as_py()))
            if len(numbers) and int(numbers.max()) >= len(lens):
                raise ValueError("a chunk has no answers for its words: the input changed between two reads; write it to a table first")
            out_ids.append(left.column("ids")[r].values)
            start = 0
            for c in counts.tolist():
                mine = numbers[start : start + c]
                start += c
                n = lens[mine]
                ends = n.cumsum()
                index = np.arange(int(ends[-1]) if c else 0) + np.repeat(at[mine] - (ends - n), n)
                mine_ids = flat[index]
                done.append(mine_ids.tobytes())
                if table is not None:
                    back.append(b"".join(map(table.value.__getitem__, mine_ids.tolist())))
        ids = pa.concat_arrays(out_ids) if out_ids else pa.array([], left.schema.field("ids").type.value_type)
        out = {id_col: ids, "ids": pa.array(done, pa.binary())}
        return pa.table(out | ({decoded_col: pa.array(back, pa.binary())} if decoded_col else {}))

    kind = docs.schema[id_col].dataType
    schema = T.StructType([T.StructField(c, k) for c, k in ((id_col, kind), ("ids", T.BinaryType()), (decoded_col, T.BinaryType())) if c])
    return texts.groupBy("chunk").cogroup(answers.groupBy("chunk")).applyInArrow(put_back, schema)


def decode(encoded: DataFrame, vocab_path: str, ids_col: str = "ids", out_col: str = "decoded") -> DataFrame:
    """Adds ``out_col``: the bytes that the ids stand for. Null ids give null."""
    spark: SparkSession = encoded.sparkSession
    table = spark.sparkContext.broadcast(token_bytes(read_ranks(vocab_path)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        get = table.value.__getitem__
        for b in batches:
            col = b.column(b.schema.get_field_index(ids_col)).to_pylist()
            out = [None if x is None else b"".join(map(get, np.frombuffer(x, "<u4").tolist())) for x in col]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(out, pa.binary())], names=[*b.schema.names, out_col])

    schema = T.StructType([*encoded.schema.fields, T.StructField(out_col, T.BinaryType())])
    return encoded.mapInArrow(run, schema)


def unpack_ids(ids: bytes) -> list[int]:
    """The ids of one packed column value."""
    return np.frombuffer(ids, "<u4").tolist()
