"""Searches over an index: exact and approximate matches, repeats, comparisons of groups.

All work on tables: ``placed`` (sequences with offsets), ``nodes`` (the tree) and, where leaves matter, ``paths``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ...plans.lineage import cut
from ...sources.blocks import spelled, windows
from ..tasks import _checked_broadcast


def windows_at(placed: DataFrame, length: int) -> DataFrame:
    """``seq_id, pos, g, win`` of every suffix."""
    return windows(placed, length, ["seq_base"]).select("seq_id", "pos", (F.col("seq_base") + F.col("pos")).alias("g"), "win")


def leaf_paths(nodes: DataFrame, max_height: int = 4096) -> DataFrame:
    """``leaf, rep, depth``: every inner node above every leaf, by climbing one level per round."""
    up = nodes.where("not is_leaf").select(F.col("rep").alias("nr"), F.col("depth").alias("nd"), F.col("parent_rep").alias("pr"), F.col("parent_depth").alias("pd"))
    at = nodes.where("is_leaf and parent_depth > 0").select(F.col("rep").alias("leaf"), F.col("parent_rep").alias("rep"), F.col("parent_depth").alias("depth"))
    out = at = cut(at)
    for _ in range(max_height):
        at = cut(at.join(up, (F.col("rep") == F.col("nr")) & (F.col("depth") == F.col("nd"))).where("pd > 0").select("leaf", F.col("pr").alias("rep"), F.col("pd").alias("depth")))
        if at.isEmpty():
            break
        out = out.unionByName(at)
    else:
        raise RuntimeError(f"leaves are not at the top after {max_height} levels")
    return out


def labels(nodes: DataFrame, placed: DataFrame) -> DataFrame:
    """Inner nodes with their ``label``; only nodes that are asked for should come in."""
    return spelled(nodes.where("not is_leaf"), placed)


def find(placed: DataFrame, nodes: DataFrame, patterns: DataFrame) -> DataFrame:
    """``pattern_id, pattern, rep, depth, hits``: the place in the tree where each pattern ends; its leaf count is the number of hits.

    Of the edges that span the pattern's length exactly one spells it: an equi-join on the text at the edge's node.
    """
    sizes = sorted(r[0] for r in patterns.select(F.length("pattern")).distinct().collect() if r[0])  # a handful
    if not sizes:
        return patterns.limit(0).select("pattern_id", "pattern", *[F.lit(0).cast("bigint").alias(c) for c in ("rep", "depth", "hits")])
    span = nodes.select("rep", "depth", "leaf_count", F.explode(F.array(*[F.lit(k) for k in sizes])).alias("k"), "parent_depth", "is_leaf")
    span = span.where((F.col("k") > F.col("parent_depth")) & (F.col("k") <= F.col("depth") - F.col("is_leaf").cast("int")))
    w = windows_at(placed, sizes[-1]).select(F.col("g").alias("wg"), "win")
    spelled = span.join(w, F.col("rep") == F.col("wg")).withColumn("pattern", F.expr("substring(win, 1, k)"))
    return spelled.join(_checked_broadcast(patterns.select("pattern_id", "pattern")), "pattern").select("pattern_id", "pattern", "rep", "depth", F.col("leaf_count").alias("hits"))


def locate(placed: DataFrame, nodes: DataFrame, paths: DataFrame, patterns: DataFrame) -> DataFrame:
    """``pattern_id, seq_id, pos`` of every hit: the leaves below the place where the pattern ends."""
    at = find(placed, nodes, patterns)
    below = at.join(paths, ["rep", "depth"]).select("pattern_id", F.col("leaf").alias("g"))
    alone = at.join(nodes.where("is_leaf").select("rep", "depth"), ["rep", "depth"], "left_semi").select("pattern_id", F.col("rep").alias("g"))
    where = windows_at(placed, 1).select("seq_id", "pos", "g")
    return below.unionByName(alone).join(where, "g").select("pattern_id", "seq_id", "pos")


def find_set(seqs: DataFrame, patterns: DataFrame, seed: int = 24) -> DataFrame:
    """``pattern_id, seq_id, pos`` for whole patterns in long texts without a tree: seeds first, then the full comparison."""
    w = windows(seqs, seed)
    p = patterns.where("pattern <> ''").select("pattern_id", "pattern", F.substring("pattern", 1, seed).alias("seed"))
    long_, short = p.where(F.length("pattern") >= seed), p.where(F.length("pattern") < seed)
    cand = w.join(_checked_broadcast(long_), F.col("win") == F.col("seed")).select("pattern_id", "pattern", "seq_id", "pos")
    for k in sorted(r[0] for r in short.select(F.length("pattern")).distinct().collect()):
        part = short.where(F.length("pattern") == k)
        cand = cand.unionByName(w.join(_checked_broadcast(part), F.substring("win", 1, k) == F.col("pattern")).select("pattern_id", "pattern", "seq_id", "pos"))
    whole = cand.join(seqs.select("seq_id", "symbols"), "seq_id")
    return whole.where(F.expr("substring(symbols, cast(pos + 1 as int), length(pattern))") == F.col("pattern")).select("pattern_id", "seq_id", "pos")


def _pieces(patterns: DataFrame, k: int) -> DataFrame:
    """Each pattern cut into k + 1 pieces: one of them is free of any k errors."""
    size = F.floor(F.length("pattern") / (k + 1)).cast("int")
    i = F.explode(F.sequence(F.lit(0), F.lit(k))).alias("i")
    cut_ = patterns.where(F.length("pattern") > k).withColumn("size", size).select("pattern_id", "pattern", "size", i)
    return cut_.select("pattern_id", "pattern", (F.col("i") * F.col("size")).alias("off"), F.expr(f"substring(pattern, i * size + 1, case when i = {k} then length(pattern) else size end)").alias("piece"))


def _seeded(seqs: DataFrame, patterns: DataFrame, k: int) -> DataFrame:
    pieces = _pieces(patterns, k)
    sizes = sorted(r[0] for r in pieces.select(F.length("piece")).distinct().collect())
    w = windows(seqs, max(sizes, default=1))
    out = None
    for s in sizes:
        part = pieces.where(F.length("piece") == s)
        hit = w.join(_checked_broadcast(part), F.substring("win", 1, s) == F.col("piece")).select("pattern_id", "pattern", "seq_id", (F.col("pos") - F.col("off")).alias("pos"))
        out = hit if out is None else out.unionByName(hit)
    return out


def find_hamming(seqs: DataFrame, patterns: DataFrame, k: int) -> DataFrame:
    """``pattern_id, seq_id, pos, mismatches``: windows that differ in at most ``k`` places."""
    cand = _seeded(seqs, patterns, k).where("pos >= 0").distinct().join(seqs.select("seq_id", "symbols"), "seq_id")
    win = cand.withColumn("win", F.expr("substring(symbols, cast(pos + 1 as int), length(pattern))")).where(F.length("win") == F.length("pattern"))
    wrong = F.size(F.filter(F.zip_with(F.split("win", ""), F.split("pattern", ""), lambda a, b: a != b), lambda x: x))
    return win.withColumn("mismatches", wrong).where(F.col("mismatches") <= k).select("pattern_id", "seq_id", "pos", "mismatches")


def find_edit(seqs: DataFrame, patterns: DataFrame, k: int) -> DataFrame:
    """``pattern_id, seq_id, pos, len, edits``: all substrings within ``k`` insertions, deletions and substitutions."""
    shift = _seeded(seqs, patterns, k).select("pattern_id", "pattern", "seq_id", F.explode(F.sequence(F.col("pos") - k, F.col("pos") + k)).alias("pos")).where("pos >= 0").distinct()
    each = shift.join(seqs.select("seq_id", "symbols", "n"), "seq_id").withColumn("len", F.explode(F.sequence(F.length("pattern") - k, F.length("pattern") + k)))
    sub = each.where("len > 0 and pos + len <= n").withColumn("sub", F.expr("substring(symbols, cast(pos + 1 as int), len)"))
    return sub.withColumn("edits", F.levenshtein("sub", "pattern")).where(F.col("edits") <= k).select("pattern_id", "seq_id", "pos", "len", "edits")


def overlaps(seqs: DataFrame, min_len: int, max_len: int | None = None) -> DataFrame:
    """``a, b, overlap``: the longest suffix of one sequence that is a prefix of another, from ``min_len`` up to ``max_len`` if given."""
    longest = F.col("n").cast("int") if max_len is None else F.least(F.lit(max_len), F.col("n").cast("int"))
    k = F.explode(F.sequence(F.lit(min_len), longest)).alias("k")
    base = seqs.where(F.col("n") >= min_len).select("seq_id", "symbols", k)
    tail = base.select(F.col("seq_id").alias("a"), "k", F.expr("right(symbols, k)").alias("s"))
    head = base.select(F.col("seq_id").alias("b"), "k", F.expr("left(symbols, k)").alias("s"))
    return tail.join(head, ["k", "s"]).where("a <> b").groupBy("a", "b").agg(F.max("k").alias("overlap"))


def repeats(nodes: DataFrame, placed: DataFrame, min_len: int, min_count: int = 2, kind: str = "all") -> DataFrame:
    """``label, depth, occurrences`` of repeated substrings: 'all' branching ones, 'maximal' (also left-diverse), 'supermaximal'.

    If one symbol comes before all occurrences of a label, that symbol and the label are a node too, one place before it, with as
    many leaves; if not, no node there has as many. So left diversity is one anti-join of nodes. Supermaximal nodes have leaves only below
    them, and a different symbol before each.
    """
    inner = nodes.where("not is_leaf")
    found = inner.where((F.col("depth") >= min_len) & (F.col("leaf_count") >= min_count))
    if kind == "maximal":
        longer = inner.select((F.col("rep") + 1).alias("rep"), (F.col("depth") - 1).alias("depth"), "leaf_count")
        found = found.join(longer, ["rep", "depth", "leaf_count"], "left_anti")
    if kind == "supermaximal":
        has_inner = inner.select(F.col("parent_rep").alias("rep"), F.col("parent_depth").alias("depth")).distinct()
        found = found.join(has_inner, ["rep", "depth"], "left_anti")
        before = windows_at(placed, 1).select((F.col("g") + 1).alias("leaf"), F.col("win").alias("left_symbol"))
        below = nodes.where("is_leaf").select(F.col("parent_rep").alias("rep"), F.col("parent_depth").alias("depth"), F.col("rep").alias("leaf"))
        seen = below.join(found.select("rep", "depth"), ["rep", "depth"], "left_semi").join(before, "leaf", "left")
        left = F.coalesce(F.col("left_symbol"), F.concat(F.lit("start"), F.col("leaf").cast("string")))
        apart = seen.groupBy("rep", "depth").agg(F.count_distinct(left).alias("lefts"), F.count("*").alias("below")).where("lefts = below")
        found = found.join(apart.select("rep", "depth"), ["rep", "depth"], "left_semi")
    return spelled(found.select("rep", "depth", "leaf_count"), placed).select("label", "depth", F.col("leaf_count").alias("occurrences"))


def tandem(seqs: DataFrame, max_len: int | None = None, min_len: int = 1) -> DataFrame:
    """``seq_id, pos, len`` of substrings that are directly followed by themselves; of any length if ``max_len`` is not given."""
    if max_len is None:
        return _any_tandem(seqs, min_len)
    w = windows(seqs, 2 * max_len).withColumn("len", F.explode(F.sequence(F.lit(min_len), F.lit(max_len)))).where("length(win) >= 2 * len")
    return w.where(F.expr("substring(win, 1, len) = substring(win, len + 1, len)")).select("seq_id", "pos", "len")


def _any_tandem(seqs: DataFrame, min_len: int, size: int = 8) -> DataFrame:
    """Lengths over ``size``: pairs of places that agree in so many symbols, kept while windows of twice the size agree."""
    out = tandem(seqs, max(size, min_len), min_len)
    size = max(size, min_len)
    w = windows(seqs, size).where(F.length("win") == size)
    pairs = w.select("seq_id", "pos", "win").join(w.select("seq_id", F.col("pos").alias("to"), "win"), ["seq_id", "win"])
    pairs = cut(pairs.where(F.col("to") - F.col("pos") > size).select("seq_id", "pos", "to", (F.col("to") - F.col("pos")).cast("int").alias("len")))
    while not pairs.isEmpty():
        size *= 2
        w = windows(seqs, size)
        both = pairs.join(w.select("seq_id", "pos", F.col("win").alias("one")), ["seq_id", "pos"]).join(w.select("seq_id", F.col("pos").alias("to"), F.col("win").alias("two")), ["seq_id", "to"])
        both = cut(both)
        out = out.unionByName(both.where((F.col("len") <= size) & (F.length("two") >= F.col("len"))).where(F.expr("left(one, len) = left(two, len)")).select("seq_id", "pos", "len"))
        pairs = cut(both.where((F.col("len") > size) & (F.length("two") == size) & (F.col("one") == F.col("two"))).select("seq_id", "pos", "to", "len"))
    return out


def longest_repeat(nodes: DataFrame, placed: DataFrame) -> DataFrame:
    top = nodes.where("not is_leaf").agg(F.max("depth").alias("top"))
    return labels(nodes.join(F.broadcast(top), F.col("depth") == F.col("top")), placed).select("label", "depth", F.col("leaf_count").alias("occurrences"))


def by_sequence(paths: DataFrame, placed: DataFrame) -> DataFrame:
    """``rep, depth, seq_id, hits``: how often each inner node's label occurs in each sequence."""
    own = windows_at(placed, 1).select(F.col("g").alias("leaf"), "seq_id")
    return paths.join(own, "leaf").groupBy("rep", "depth", "seq_id").agg(F.count("*").alias("hits"))


def common_substrings(nodes: DataFrame, placed: DataFrame, paths: DataFrame, min_seqs: int, top: int = 20) -> DataFrame:
    """``label, depth, sequences``: the longest labels shared by at least ``min_seqs`` sequences."""
    n = by_sequence(paths, placed).groupBy("rep", "depth").agg(F.count("*").alias("sequences")).where(F.col("sequences") >= min_seqs)
    return labels(nodes.join(n, ["rep", "depth"]), placed).select("label", "depth", "sequences").orderBy(F.desc("depth"), F.desc("sequences"), "label").limit(top)


def contrast(nodes: DataFrame, placed: DataFrame, paths: DataFrame, groups: DataFrame, min_len: int) -> DataFrame:
    """``label, in_a, in_b``: hits of each label in the sequences of group 'a' and of group 'b' (``groups``: seq_id, grp)."""
    hits = by_sequence(paths, placed).join(groups, "seq_id").groupBy("rep", "depth").pivot("grp", ["a", "b"]).agg(F.sum("hits"))
    named = labels(nodes.where(F.col("depth") >= min_len), placed).join(hits, ["rep", "depth"])
    return named.select("label", F.coalesce("a", F.lit(0)).alias("in_a"), F.coalesce("b", F.lit(0)).alias("in_b"))


def distinct_substrings(nodes: DataFrame) -> DataFrame:
    """One row: the number of different substrings, as the sum of edge lengths without terminals."""
    return nodes.agg((F.sum(F.col("edge_end") - F.col("edge_start")) - F.count_if("is_leaf")).cast("bigint").alias("substrings"))


def shortest_unique(nodes: DataFrame) -> DataFrame:
    """``g, len``: the shortest substring at each offset that occurs nowhere else."""
    return nodes.where("is_leaf and parent_depth + 1 < depth").select(F.col("rep").alias("g"), (F.col("parent_depth") + 1).alias("len"))


def matching_statistics(seqs: DataFrame, against: DataFrame, max_len: int | None = None) -> DataFrame:
    """``seq_id, pos, longest``: the longest match of each suffix with any substring of ``against``, up to ``max_len`` if given."""
    if max_len is None:  # no match is cut short once the longest is below the bound
        max_len = 16
        while True:
            out = cut(matching_statistics(seqs, against, max_len))
            if (out.agg(F.max("longest")).first()[0] or 0) < max_len:
                return out
            max_len *= 2
    k = F.explode(F.sequence(F.lit(1), F.length("win"))).alias("k")
    mine = windows(seqs, max_len).select("seq_id", "pos", "win", k).select("seq_id", "pos", "k", F.expr("substring(win, 1, k)").alias("s"))
    theirs = windows(against, max_len).select("win", k).select(F.expr("substring(win, 1, k)").alias("s")).distinct()
    hit = mine.join(theirs, "s", "left_semi").groupBy("seq_id", "pos").agg(F.max("k").alias("longest"))
    return windows(seqs, 1).select("seq_id", "pos").join(hit, ["seq_id", "pos"], "left").select("seq_id", "pos", F.coalesce("longest", F.lit(0)).alias("longest"))


def unique_matches(nodes: DataFrame, placed: DataFrame, paths: DataFrame, a: int, b: int, min_len: int = 1) -> DataFrame:
    """``label, depth, pos_a, pos_b``: maximal matches that occur once in each of two sequences (``placed`` holds just these)."""
    own = windows_at(placed, 1).select(F.col("g").alias("leaf"), "seq_id", "pos")
    before = windows_at(placed, 1).select((F.col("g") + 1).alias("leaf"), F.col("win").alias("left_symbol"))
    two = paths.join(own, "leaf").join(before, "leaf", "left")
    left = F.coalesce(F.nullif(F.col("left_symbol"), F.lit("")), F.concat(F.lit("start"), F.col("seq_id").cast("string")))
    g = two.withColumn("l", F.when(F.col("pos") == 0, F.concat(F.lit("start"), F.col("seq_id").cast("string"))).otherwise(left)).groupBy("rep", "depth").agg(
        F.count("*").alias("n"), F.max(F.when(F.col("seq_id") == a, F.col("pos"))).alias("pos_a"), F.max(F.when(F.col("seq_id") == b, F.col("pos"))).alias("pos_b"), F.count_distinct("l").alias("lefts")
    )
    ok = g.where(F.col("n") == 2).where("pos_a is not null and pos_b is not null and lefts = 2").where(F.col("depth") >= min_len)
    return labels(nodes.join(ok, ["rep", "depth"]), placed).select("label", "depth", "pos_a", "pos_b")


def kmer_counts(seqs: DataFrame, k: int) -> DataFrame:
    return windows(seqs, k).where(F.length("win") == k).groupBy(F.col("win").alias("kmer")).agg(F.count("*").alias("n"))


def duplicate_spans(nodes: DataFrame, placed: DataFrame, paths: DataFrame, min_len: int) -> DataFrame:
    """``seq_id, start, end``: merged ranges of text that occurs elsewhere with at least ``min_len`` symbols."""
    from pyspark.sql import Window

    own = windows_at(placed, 1).select(F.col("g").alias("leaf"), "seq_id", "pos")
    longest = paths.where(F.col("depth") >= min_len).groupBy("leaf").agg(F.max("depth").alias("len"))
    spans = longest.join(own, "leaf").select("seq_id", F.col("pos").alias("start"), (F.col("pos") + F.col("len")).alias("end"))
    w = Window.partitionBy("seq_id").orderBy("start", "end")
    far = F.max("end").over(w.rowsBetween(Window.unboundedPreceding, -1))
    marked = spans.withColumn("new", F.when(F.coalesce(far, F.lit(-1)) < F.col("start"), 1).otherwise(0))
    island = marked.withColumn("island", F.sum("new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return island.groupBy("seq_id", "island").agg(F.min("start").alias("start"), F.max("end").alias("end")).drop("island")


def top_substrings(nodes: DataFrame, placed: DataFrame, min_len: int, top: int) -> DataFrame:
    """``label, depth, occurrences`` of the most frequent labels, ties by label; only nodes as frequent as the last of them are spelled."""
    inner = nodes.where((~F.col("is_leaf")) & (F.col("depth") >= min_len)).select("rep", "depth", "leaf_count", "is_leaf")
    least = inner.orderBy(F.desc("leaf_count")).limit(top).agg(F.min("leaf_count").alias("least"))
    frequent = inner.join(F.broadcast(least), F.col("leaf_count") >= F.col("least")).drop("least")  # one row
    return labels(frequent, placed).select("label", "depth", F.col("leaf_count").alias("occurrences")).orderBy(F.desc("occurrences"), "label").limit(top)
