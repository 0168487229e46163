"""Relational construction: groups of suffixes that agree so far are refined by fixed-width chunks of text.

Each round joins the open suffixes with the blocks that hold their next ``width`` symbols, finds the branching points inside
the chunks by grouping, and splits groups by chunk. A suffix alone in its group is a leaf and leaves. Rounds are about
the longest repeat over ``width``; rows fall every round. No task ever holds a sub-tree or reads the text at random.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ...plans.lineage import cut
from ...sources.blocks import to_blocks


def build_refine(placed: DataFrame, width: int = 8, block_len: int = 512, max_rounds: int = 10_000, trace: list[dict] | None = None) -> DataFrame:
    """All nodes of the tree over ``placed`` (sequences with offsets), with ``prefix_id`` 0."""
    blocks = to_blocks(placed, block_len, width).select("seq_id", "block_no", F.col("base").alias("b0"), F.concat("payload", "halo").alias("t"))
    blocks = cut(blocks)
    per_seq = placed.where("n > 0").select("seq_id", "n", "seq_base")
    open_ = per_seq.select("seq_id", "n", "seq_base", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("n") - 1)).alias("pos"))
    zero = F.lit(0).cast("bigint")
    front = open_.select("seq_id", "n", (F.col("seq_base") + F.col("pos")).alias("g"), "pos", zero.alias("grp"), zero.alias("up_rep"), zero.alias("up_depth"))
    out: DataFrame | None = None
    base = 0
    for rnd in range(max_rounds):
        at = F.col("pos") + base
        need = front.withColumn("block_no", F.floor(at / block_len).cast("bigint")).join(blocks, ["seq_id", "block_no"], "left")
        chunk = F.coalesce(F.expr(f"substring(t, cast(pos + {base} - b0 + 1 as int), {width})"), F.lit(""))
        rows = cut(need.select("seq_id", "n", "g", "pos", "grp", "up_rep", "up_depth", chunk.alias("chunk")))
        ended = F.length("chunk") < width
        each = rows.select("seq_id", "g", "grp", "up_rep", "up_depth", "chunk", F.explode(F.sequence(F.lit(0), F.least(F.length("chunk"), F.lit(width - 1)))).alias("l"))
        nxt = F.when(F.col("l") < F.length("chunk"), F.expr("substring(chunk, l + 1, 1)")).otherwise(F.concat(F.lit("\u0000end"), F.col("seq_id").cast("string")))
        points = each.groupBy("grp", "l", F.expr("substring(chunk, 1, l)").alias("head")).agg(
            F.min(nxt).alias("lo"), F.max(nxt).alias("hi"), F.count("*").alias("leaf_count"), F.min("g").alias("rep"), F.first("up_rep").alias("up_rep"), F.first("up_depth").alias("up_depth")
        )
        # the first round starts at the root, which is no row of the table; groups stay apart by the chunk they share
        points = cut(points.where("lo <> hi").where(F.lit(base > 0) | (F.col("l") > 0)))
        ups = points.select("grp", F.col("head").alias("uh"), F.col("l").alias("ul"), F.col("rep").alias("ur"))
        heads = points.select("grp", "head", "l", F.explode(F.sequence(F.lit(0), F.col("l"))).alias("ul")).where("ul < l").withColumn("uh", F.expr("substring(head, 1, ul)"))
        near = heads.join(ups, ["grp", "uh", "ul"]).groupBy("grp", "head").agg(F.max_by(F.struct("ur", "ul"), "ul").alias("p"))
        inner = points.join(near, ["grp", "head"], "left")
        depth = F.col("l") + base
        p_rep, p_depth = F.coalesce("p.ur", "up_rep"), F.coalesce(F.col("p.ul").cast("bigint") + base, F.col("up_depth"))
        nodes = inner.select("rep", depth.cast("bigint").alias("depth"), p_rep.alias("parent_rep"), p_depth.alias("parent_depth"), "leaf_count", F.lit(False).alias("is_leaf"))
        # where each chunk of a group hangs now
        kinds = rows.groupBy("grp", "chunk").agg(F.count("*").alias("members"), F.first("up_rep").alias("o_rep"), F.first("up_depth").alias("o_depth"))
        paths = kinds.select("grp", "chunk", F.explode(F.sequence(F.lit(0), F.least(F.length("chunk"), F.lit(width - 1)))).alias("ul")).withColumn("uh", F.expr("substring(chunk, 1, ul)"))
        deepest = paths.join(ups, ["grp", "uh", "ul"]).groupBy("grp", "chunk").agg(F.max_by(F.struct("ur", "ul"), "ul").alias("q"))
        placed_kinds = kinds.join(deepest, ["grp", "chunk"], "left").select("grp", "chunk", "members", F.coalesce("q.ur", "o_rep").alias("n_rep"), F.coalesce(F.col("q.ul").cast("bigint") + base, F.col("o_depth")).alias("n_depth"))
        moved = rows.drop("up_rep", "up_depth").join(placed_kinds, ["grp", "chunk"])
        moved = cut(moved.withColumn("fin", ended | (F.col("members") == 1)))
        leaves = moved.where("fin").select(F.col("g").alias("rep"), (F.col("n") - F.col("pos") + 1).alias("depth"), F.col("n_rep").alias("parent_rep"), F.col("n_depth").alias("parent_depth"), F.lit(1).cast("bigint").alias("leaf_count"), F.lit(True).alias("is_leaf"))
        both = nodes.unionByName(leaves)
        out = both if out is None else out.unionByName(both)
        front = moved.where(~F.col("fin")).select("seq_id", "n", "g", "pos", F.xxhash64("grp", "chunk").alias("grp"), F.col("n_rep").alias("up_rep"), F.col("n_depth").alias("up_depth"))
        open_rows = front.count()
        if trace is not None:
            trace.append({"round": rnd, "depth": base, "open": open_rows})
        base += width
        if not open_rows:
            break
    else:
        raise RuntimeError(f"suffixes are open after {max_rounds} rounds")
    return out.select(
        F.lit(0).cast("bigint").alias("prefix_id"), "rep", "depth", "parent_rep", "parent_depth", (F.col("rep") + F.col("parent_depth")).alias("edge_start"), (F.col("rep") + F.col("depth")).alias("edge_end"), "leaf_count", "is_leaf"
    )


def doubling_ranks(placed: DataFrame, max_rounds: int = 40) -> tuple[DataFrame, list[DataFrame]]:
    """Ranks of all suffixes by their first 1, 2, 4, ... symbols until all differ: for periodic text the rounds are the
    logarithm of the longest repeat. Returns ``g, rank`` and the table of every round."""
    from ...sources.blocks import windows

    w = windows(placed, 1, ["n", "seq_base"])
    start = w.select((F.col("seq_base") + F.col("pos")).alias("g"), F.col("win").alias("k1"), F.lit("").alias("k2"))
    ends = placed.select((F.col("seq_base") + F.col("n")).alias("g"), F.lit("").alias("k1"), F.lpad(F.col("seq_id").cast("string"), 20, "0").alias("k2"))
    now = _dense_rank(start.unionByName(ends))
    levels = [now]
    step = 1
    for _ in range(max_rounds):
        top, n = now.agg(F.countDistinct("rank"), F.count("*")).first()
        if top == n:
            break
        other = now.select((F.col("g") - step).alias("g"), F.col("rank").alias("r2"))
        pair = now.join(other, "g", "left").select("g", F.lpad(F.col("rank").cast("string"), 20, "0").alias("k1"), F.lpad(F.coalesce("r2", F.lit(-1)).cast("string"), 20, "0").alias("k2"))
        now = _dense_rank(pair)
        levels.append(now)
        step *= 2
    return now, levels


def _dense_rank(df: DataFrame) -> DataFrame:
    """Global dense rank of (k1, k2): distinct keys are range-sorted, numbered per partition, and shifted by the few partition sizes."""
    keys = cut(df.select("k1", "k2").distinct().orderBy("k1", "k2").withColumn("m", F.monotonically_increasing_id()))
    part, within = F.shiftright("m", 33), F.col("m").bitwiseAND(F.lit((1 << 33) - 1))
    sizes = {r.p: r.n for r in keys.groupBy(part.alias("p")).agg(F.count("*").alias("n")).collect()}  # one row per partition
    shift, total = {}, 0
    for p in sorted(sizes):
        shift[p], total = total, total + sizes[p]
    pairs = [x for p, s in shift.items() for x in (F.lit(p).cast("bigint"), F.lit(s).cast("bigint"))]
    ranked = keys.select("k1", "k2", (within + (F.element_at(F.create_map(*pairs), part) if pairs else F.lit(0))).alias("rank"))
    return cut(df.join(ranked, ["k1", "k2"]).select("g", "rank"))


def common_lengths(levels: list[DataFrame]) -> DataFrame:
    """``rank, g, lcp``: the length each suffix shares with the one before it in order, from the rank tables, longest step first."""
    final = levels[-1]
    prev = final.select((F.col("rank") + 1).alias("rank"), F.col("g").alias("h"))
    pairs = final.join(prev, "rank", "left").withColumn("lcp", F.lit(0).cast("bigint"))
    for k in range(len(levels) - 1, -1, -1):
        a = levels[k].select(F.col("g").alias("ga"), F.col("rank").alias("ra"))
        b = levels[k].select(F.col("g").alias("gb"), F.col("rank").alias("rb"))
        j = pairs.join(a, F.col("g") + F.col("lcp") == F.col("ga"), "left").join(b, F.col("h") + F.col("lcp") == F.col("gb"), "left")
        same = F.coalesce(F.col("ra") == F.col("rb"), F.lit(False))
        pairs = cut(j.select("rank", "g", "h", F.when(same, F.col("lcp") + (1 << k)).otherwise(F.col("lcp")).alias("lcp")))
    return pairs.select("rank", "g", "lcp")
