"""Global offsets, text blocks with halos, the block store, and readers with counters."""

from __future__ import annotations

from collections import OrderedDict

import numpy as np
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schemas import require

#: Terminals are smaller than any symbol and ordered by sequence.
TERMINAL = -(1 << 50)


def with_offsets(seqs: DataFrame) -> DataFrame:
    """Adds ``seq_base``, the running sum of n + 1 by ``seq_id`` (unique), in two levels: ranges of ids of equal numbers of rows, then rows.

    Only ids and lengths are sorted; texts meet their offset by a join on the id. Sequences are dealt out by id, so that a table
    of one file does not leave all windows of its texts to one task.
    """
    require(seqs, "seq_id", "symbols", "n")
    from pyspark.sql import Window

    from ..plans.lineage import cut

    dealt = cut(seqs.select("seq_id", "n").repartitionByRange("seq_id").withColumn("part", F.spark_partition_id()))
    rows, ids = dealt.agg(F.count("*"), F.count_distinct("seq_id")).first()
    if rows != ids:
        raise ValueError(f"{rows} sequences have {ids} different ids; ids must be given and unique")
    sums = dealt.groupBy("part").agg(F.sum(F.col("n") + 1).alias("size"))  # one row a range
    starts = sums.select("part", F.coalesce(F.sum("size").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("start"))
    inner = Window.partitionBy("part").orderBy("seq_id").rowsBetween(Window.unboundedPreceding, -1)
    base = (F.col("start") + F.coalesce(F.sum(F.col("n") + 1).over(inner), F.lit(0))).cast("bigint")
    offsets = dealt.join(F.broadcast(starts), "part").select("seq_id", base.alias("seq_base"))
    return seqs.select("seq_id", "symbols", "n").join(offsets, "seq_id").select("seq_id", "symbols", "n", "seq_base").repartition("seq_id")


def to_blocks(seqs: DataFrame, block_len: int, halo: int = 0) -> DataFrame:
    """``seq_id, block_no, base, payload, halo`` and the sequence's n and seq_base, if any; cut in two levels so that no long row is walked often."""
    extra = [c for c in ("n", "seq_base") if c in seqs.columns]
    wide = block_len * 64
    n = F.length("symbols")
    big = seqs.select("seq_id", *extra, "symbols", F.explode(F.sequence(F.lit(0), F.greatest(n - 1, F.lit(0)), F.lit(wide))).alias("w"))
    big = big.select("seq_id", *extra, "w", F.expr(f"substring(symbols, w + 1, {wide + halo})").alias("piece"))
    own = F.least(F.length("piece"), F.lit(wide))
    cut = big.select("seq_id", *extra, "w", "piece", own.alias("own"), F.explode(F.sequence(F.lit(0), F.greatest(own - 1, F.lit(0)), F.lit(block_len))).alias("b"))
    return cut.select(
        "seq_id", ((F.col("w") + F.col("b")) / block_len).cast("bigint").alias("block_no"), (F.col("w") + F.col("b")).cast("bigint").alias("base"),
        F.expr(f"substring(piece, b + 1, {block_len})").alias("payload"), F.expr(f"substring(piece, b + {block_len} + 1, {halo})").alias("halo"), *extra,
    )


def spread(blocks: DataFrame, seqs: DataFrame) -> DataFrame:
    """A sequence is one row, so the blocks of fewer sequences than cores are dealt out before more is done with them."""
    cores = seqs.sparkSession.sparkContext.defaultParallelism
    return blocks.repartition(cores) if seqs.limit(cores).count() < cores else blocks


def windows(seqs: DataFrame, length: int, extra: list[str] | None = None) -> DataFrame:
    """``seq_id, pos, win`` for every position; windows at the end of a sequence are shorter than ``length``."""
    blocks = spread(to_blocks(seqs, 128, length).where("payload <> ''"), seqs)
    keep = [c for c in (extra or []) if c in blocks.columns]
    each = blocks.select("seq_id", *keep, "base", F.concat("payload", "halo").alias("t"), F.explode(F.sequence(F.lit(0), F.length("payload") - 1)).alias("i"))
    return each.select("seq_id", *keep, (F.col("base") + F.col("i")).cast("bigint").alias("pos"), F.expr(f"substring(t, i + 1, {length})").alias("win"))


def suffixes(seqs: DataFrame) -> DataFrame:
    """``seq_id, pos, len`` of every suffix."""
    return seqs.where("n > 0").select("seq_id", "n", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("n") - 1)).alias("pos")).select("seq_id", "pos", (F.col("n") - F.col("pos")).alias("len"))


def spelled(spans: DataFrame, placed: DataFrame, size: int = 512) -> DataFrame:
    """``spans`` with ``label``, the ``depth`` symbols from offset ``rep`` of one sequence on; cut out of blocks, longer ones than a block in parts."""
    from ..plans.lineage import cut

    blocks = to_blocks(placed, size, size).where("payload <> ''")
    start = F.col("seq_base") + F.col("base")
    pieces = blocks.select(start.alias("_from"), (start + F.length("payload")).alias("_to"), F.concat("payload", "halo").alias("_text"))
    near = F.array_distinct(F.array(F.floor(F.col("_from") / size), F.floor((F.col("_to") - 1) / size)))  # a piece may reach into a second range of offsets
    pieces = cut(pieces.withColumn("_range", F.explode(near)))

    def cut_out(x: DataFrame) -> DataFrame:
        met = x.withColumn("_range", F.floor(F.col("_at") / size)).join(pieces, "_range").where("_at >= _from and _at < _to")
        return met.withColumn("label", F.expr("substring(_text, cast(_at - _from + 1 as int), cast(_n as int))"))

    short = cut_out(spans.where(F.col("depth") <= size).select("*", F.col("rep").alias("_at"), F.col("depth").alias("_n"))).select(*spans.columns, "label")
    parts = spans.where(F.col("depth") > size).select("*", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("depth") - 1, F.lit(size).cast("bigint"))).alias("_off"))
    parts = cut_out(parts.select("*", (F.col("rep") + F.col("_off")).alias("_at"), F.least(F.lit(size), F.col("depth") - F.col("_off")).alias("_n")))
    whole = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("_off", "label"))), lambda r: r["label"]), "")
    return short.unionByName(parts.groupBy(*spans.columns).agg(whole.alias("label")))


def replication_factor(text_len: int, cache_bytes: int, workers: int) -> int:
    """How often the text fits into the workers' caches, at least once."""
    return max(1, (cache_bytes * workers) // max(1, text_len))


def cache_blocks(blocks: DataFrame, copies: int) -> DataFrame:
    """Keeps the blocks in the executors' memories, ``copies`` times."""
    return blocks.persist(StorageLevel(True, True, False, False, max(1, copies)))


def encode_text(rows) -> np.ndarray:
    """Codes of the whole text from (seq_id, symbols, seq_base) rows: code points, and one terminal per sequence."""
    rows = sorted(rows, key=lambda r: r[2])
    parts = [x for seq_id, s, _ in rows for x in (np.frombuffer(s.encode("utf-32-le"), "<u4").astype(np.int64), np.array([TERMINAL + seq_id]))]
    return np.concatenate(parts) if parts else np.zeros(0, np.int64)


class BlockReader:
    """Text in blocks of ``block_len`` codes with an LRU of ``cache_blocks``; counts accesses, hits and reads."""

    def __init__(self, block_len: int, cache_blocks: int = 2):
        self.block_len, self.capacity = block_len, cache_blocks
        self.cache: OrderedDict[int, np.ndarray] = OrderedDict()
        self.accesses = self.reads = 0

    def fetch(self, block_no: int) -> np.ndarray:
        raise NotImplementedError

    def get(self, block_no: int) -> np.ndarray:
        self.accesses += 1
        have = self.cache.get(block_no)
        if have is None:
            self.reads += 1
            have = self.fetch(block_no)
            if self.capacity:
                self.cache[block_no] = have
                while len(self.cache) > self.capacity:
                    self.cache.popitem(last=False)
        else:
            self.cache.move_to_end(block_no)
        return have

    def at(self, g: int) -> int:
        return int(self.get(g // self.block_len)[g % self.block_len])

    def gather(self, where: np.ndarray) -> np.ndarray:
        """The codes at many places, block by block."""
        out = np.empty(where.shape, np.int64)
        block = where // self.block_len
        for b in np.unique(block).tolist():
            here = block == b
            out[here] = self.get(b)[where[here] % self.block_len]
        return out


class BroadcastReader(BlockReader):
    """The text fits an executor: blocks are views of one broadcast array."""

    def __init__(self, codes, block_len: int, cache_blocks: int = 2):
        super().__init__(block_len, cache_blocks)
        self.codes = codes

    def fetch(self, block_no: int) -> np.ndarray:
        codes = self.codes.value if hasattr(self.codes, "value") else self.codes
        return codes[block_no * self.block_len : (block_no + 1) * self.block_len]


class StoreReader(BlockReader):
    """Blocks from a Parquet store that driver and executors share; ``cache_blocks=0`` reads the store at every access."""

    def __init__(self, path: str, block_len: int, cache_blocks: int = 2):
        super().__init__(block_len, cache_blocks)
        self.path = path

    def fetch(self, block_no: int) -> np.ndarray:
        import pyarrow.dataset as ds

        table = ds.dataset(self.path, format="parquet").to_table(filter=ds.field("gblock") == block_no).sort_by("start")
        return np.concatenate([np.frombuffer(x.as_py(), "<i8") for x in table.column("codes")]) if table.num_rows else np.zeros(0, np.int64)


def write_store(seqs: DataFrame, path: str, block_len: int) -> str:
    """Writes the global text as ``gblock, start, codes``: every block once, sorted by number (collective read and store)."""
    from collections.abc import Iterator

    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[tuple[int, int, bytes]] = []
            for seq_id, s, base in zip(*(b.column(k).to_pylist() for k in range(3)), strict=True):
                codes = encode_text([(seq_id, s, base)])
                at = base
                while at < base + len(codes):
                    end = min(base + len(codes), (at // block_len + 1) * block_len)
                    out.append((at // block_len, at, codes[at - base : end - base].astype("<i8").tobytes()))
                    at = end
            if out:
                c = list(zip(*out, strict=True))
                yield pa.RecordBatch.from_arrays([pa.array(c[0], pa.int64()), pa.array(c[1], pa.int64()), pa.array(c[2], pa.binary())], names=["gblock", "start", "codes"])

    placed = seqs if "seq_base" in seqs.columns else with_offsets(seqs)
    rows = placed.select("seq_id", "symbols", "seq_base").mapInArrow(run, "gblock bigint, start bigint, codes binary")
    rows.repartitionByRange("gblock").sortWithinPartitions("gblock", "start").write.mode("overwrite").parquet(path)
    return path.removeprefix("file://")
