"""Prefix tasks: which prefixes partition the suffixes into sub-trees that fit the budget.

A suffix that ends inside a window is a task of its own per sequence (``at_end``), so that tasks cover all suffixes.
``prefix_id`` is a hash of the task's key: the same in every run, without numbering rows in one place.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.budget import BudgetPlan
from ..sources.blocks import windows

#: Live or task tables up to this many rows are broadcast; larger ones are joined by shuffles.
BROADCAST_ROWS = 200_000
TASK_COLUMNS = ["prefix", "at_end", "end_seq", "freq"]


def prefix_id(prefix: Column, at_end: Column, end_seq: Column) -> Column:
    return F.xxhash64(prefix, at_end, F.coalesce(end_seq, F.lit(-1)))


def _checked_broadcast(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def count_windows(seqs: DataFrame, length: int, live: DataFrame | None = None) -> DataFrame:
    """Frequencies of all windows of one length: ``prefix, at_end, end_seq, freq``; counted per partition first, then merged.

    ``live`` holds the windows one symbol shorter that are still too frequent; all others are skipped before counting.
    """
    w = windows(seqs, length)
    if live is not None:
        w = w.where(F.length("win") >= length - 1).join(live.select(F.col("prefix").alias("head")), F.substring("win", 1, length - 1) == F.col("head"), "left_semi")
    short = F.length("win") < length
    keyed = w.select(F.col("win").alias("prefix"), short.alias("at_end"), F.when(short, F.col("seq_id")).alias("end_seq"))
    return keyed.groupBy("prefix", "at_end", "end_seq").agg(F.count("*").alias("freq"))


def fixed_prefix_tasks(seqs: DataFrame, length: int) -> DataFrame:
    """Baseline: all prefixes of one length."""
    return count_windows(seqs, length).select(*TASK_COLUMNS)


def variable_prefix_tasks(seqs: DataFrame, tau: int, max_prefix_len: int = 64, trace: list[dict] | None = None) -> DataFrame:
    """One scan per length; a prefix is a task as soon as it occurs fewer than ``tau`` times.

    Prefixes still too frequent at ``max_prefix_len`` become tasks marked ``oversize`` (for constructors that need no bound).
    """
    from ..plans.lineage import cut

    done: DataFrame | None = None
    live: DataFrame | None = None
    for scan in range(1, max_prefix_len + 1):
        counts = cut(count_windows(seqs, scan, None if live is None else _checked_broadcast(live)))
        ready = counts.where((F.col("freq") < tau) | F.col("at_end")).withColumn("scan_no", F.lit(scan))
        live = counts.where((F.col("freq") >= tau) & ~F.col("at_end"))
        done = ready if done is None else done.unionByName(ready)
        size = live.count()
        if trace is not None:
            trace.append({"scan": scan, "tasks": ready.count(), "live": size})
        if not size:
            break
    out = done.withColumn("oversize", F.lit(False))
    if size:
        out = out.unionByName(live.withColumn("scan_no", F.lit(max_prefix_len)).withColumn("oversize", F.lit(True)))
    return out.select(*TASK_COLUMNS, "scan_no", "oversize", prefix_id(F.col("prefix"), F.col("at_end"), F.col("end_seq")).alias("prefix_id"))


def _all_lengths(windows_: DataFrame, shortest: int, longest: int) -> DataFrame:
    """Frequencies of all windows of several lengths, ``k, prefix, at_end, end_seq, freq``, from one count of the longest ones.

    The text is grouped once, by whole windows; shorter ones are summed from those groups, which are far fewer than positions.
    """
    ends = F.when(F.length("win") < longest, F.col("seq_id"))
    whole = windows_.groupBy("win", ends.alias("seq_id")).agg(F.count("*").alias("n"))
    each = whole.select("seq_id", "win", "n", F.explode(F.sequence(F.lit(shortest), F.least(F.length("win") + 1, F.lit(longest)))).alias("k"))
    short = F.length("win") < F.col("k")
    keyed = each.select("k", F.expr("substring(win, 1, k)").alias("prefix"), short.alias("at_end"), F.when(short, F.col("seq_id")).alias("end_seq"), "n")
    return keyed.groupBy("k", "prefix", "at_end", "end_seq").agg(F.sum("n").alias("freq"))


def _parent() -> Column:
    return F.when(F.col("at_end"), F.col("prefix")).otherwise(F.expr("substring(prefix, 1, k - 1)"))


def strided_prefix_tasks(seqs: DataFrame, tau: int, stride: int = 4, max_prefix_len: int = 64) -> DataFrame:
    """The same tasks with ``stride`` lengths counted per pass over the text."""
    from ..plans.lineage import cut

    done: DataFrame | None = None
    live: DataFrame | None = None
    size, at = 1, 0
    while size and at < max_prefix_len:
        to = min(at + stride, max_prefix_len)
        w = windows(seqs, to)
        if live is not None:
            w = w.where(F.length("win") >= at).join(_checked_broadcast(live.select(F.col("prefix").alias("head"))), F.substring("win", 1, at) == F.col("head"), "left_semi")
        counts = cut(_all_lengths(w, at + 1, to))
        heavy = counts.where((F.col("freq") >= tau) & ~F.col("at_end"))
        up = counts.where((F.col("freq") < tau) | F.col("at_end"))
        first = up.where(F.col("k") == at + 1)
        rest = up.where(F.col("k") > at + 1).withColumn("head", _parent()).join(_checked_broadcast(heavy.select(F.col("prefix").alias("head"))), "head", "left_semi").select(*counts.columns)
        ready = first.unionByName(rest).withColumn("scan_no", F.col("k")).drop("k")
        done = ready if done is None else done.unionByName(ready)
        at = to
        live = heavy.where(F.col("k") == at).drop("k")
        size = live.count()
    out = done.withColumn("oversize", F.lit(False))
    if size:
        out = out.unionByName(live.withColumn("scan_no", F.lit(at)).withColumn("oversize", F.lit(True)))
    return out.select(*TASK_COLUMNS, "scan_no", "oversize", prefix_id(F.col("prefix"), F.col("at_end"), F.col("end_seq")).alias("prefix_id"))


def nested_task_counts(seqs: DataFrame, piece: Column, pieces: int, tau: int, stride: int = 4, max_prefix_len: int = 64) -> list[tuple[int, int | None]]:
    """(tasks, largest frequency) of ``strided_prefix_tasks`` for each of several nested texts, from one count of the largest.

    ``piece``, from ``seq_id``, is the first text (from 0) that holds a sequence. A frequency never falls from a text to the next, so the prefixes
    that are too frequent in some text are so in the last, and its scans serve all.
    """
    from ..plans.lineage import cut

    ps = range(pieces)
    f = [F.col(f"f{p}") for p in ps]
    seen: list[tuple[int, int | None]] = [(0, None)] * pieces
    live: DataFrame | None = None
    size, at = 1, 0

    def add(rows: DataFrame, holds: list[Column]) -> None:
        got = rows.agg(*[F.count_if(c) for c in holds], *[F.max(F.when(c, x)) for c, x in zip(holds, f, strict=True)]).first()
        for p in ps:
            n, top = seen[p]
            seen[p] = (n + got[p], max((x for x in (top, got[pieces + p]) if x is not None), default=None))

    while size and at < max_prefix_len:
        to = min(at + stride, max_prefix_len)
        w = windows(seqs, to)
        if live is not None:
            w = w.where(F.length("win") >= at).join(_checked_broadcast(live.select("head")), F.substring("win", 1, at) == F.col("head"), "left_semi")
        whole = w.groupBy("win", F.when(F.length("win") < to, F.col("seq_id")).alias("seq_id"), piece.alias("piece")).agg(F.count("*").alias("n"))
        each = whole.select("piece", "seq_id", "win", "n", F.explode(F.sequence(F.lit(at + 1), F.least(F.length("win") + 1, F.lit(to)))).alias("k"))
        short = F.length("win") < F.col("k")
        keyed = each.select("piece", "k", F.expr("substring(win, 1, k)").alias("prefix"), short.alias("at_end"), F.when(short, F.col("seq_id")).alias("end_seq"), "n")
        counts = cut(keyed.groupBy("k", "prefix", "at_end", "end_seq").agg(*[F.coalesce(F.sum(F.when(F.col("piece") <= p, F.col("n"))), F.lit(0)).alias(f"f{p}") for p in ps]))
        heavy = counts.where((f[-1] >= tau) & ~F.col("at_end")).select("k", F.col("prefix").alias("head"), *[x.alias(f"h{p}") for p, x in enumerate(f)])
        parents = heavy.drop("k") if live is None else heavy.drop("k").unionByName(live)
        task = [(x > 0) & ((x < tau) | F.col("at_end")) for x in f]
        if not at:
            add(counts.where("k = 1"), task)
        add(counts.where("k > 1").withColumn("head", _parent()).join(_checked_broadcast(parents), "head"), [t & (F.col(f"h{p}") >= tau) for p, t in enumerate(task)])
        at = to
        live = heavy.where(F.col("k") == at).drop("k")
        size = live.count()
    if size:  # still too frequent at the longest length
        add(live.select(*[F.col(f"h{p}").alias(f"f{p}") for p in ps]), [x >= tau for x in f])
    return seen


def closed_form_tasks(seqs: DataFrame, tau: int, max_len: int = 16) -> DataFrame:
    """All lengths in one plan, without a loop: the rare windows whose parent is frequent. For short texts.

    Windows that are still frequent at ``max_len`` are returned as ``oversize``, like in the other forms.
    """
    counts = _all_lengths(windows(seqs, max_len), 1, max_len)
    heavy = counts.where((F.col("freq") >= tau) & ~F.col("at_end")).select(F.col("prefix").alias("head"))
    light = counts.where((F.col("freq") < tau) | F.col("at_end")).withColumn("head", _parent())
    tasks = light.where("k = 1").unionByName(light.where("k > 1").join(heavy, "head", "left_semi").select(*light.columns))
    over = counts.where((F.col("k") == max_len) & (F.col("freq") >= tau) & ~F.col("at_end")).withColumn("oversize", F.lit(True))
    tasks = tasks.withColumn("oversize", F.lit(False)).unionByName(over.select(*counts.columns, "oversize"), allowMissingColumns=True)
    return tasks.select(*TASK_COLUMNS, F.col("k").alias("scan_no"), "oversize", prefix_id(F.col("prefix"), F.col("at_end"), F.col("end_seq")).alias("prefix_id"))


def tasks_for_workers(seqs: DataFrame, plan: BudgetPlan, workers: int, max_prefix_len: int = 64, trace: list[dict] | None = None, stride: int | None = None) -> tuple[DataFrame, BudgetPlan]:
    """Halves the sub-tree budget until there are at least as many tasks as workers; ``stride`` lengths are counted per scan, if given."""
    while True:
        tasks = strided_prefix_tasks(seqs, plan.tau, stride, max_prefix_len) if stride else variable_prefix_tasks(seqs, plan.tau, max_prefix_len)
        n = tasks.count()
        if trace is not None:
            trace.append({"tau": plan.tau, "tasks": n})
        if n >= workers or plan.tau <= 2:
            return tasks, plan
        plan = plan.shrunk()


def _in_order(tasks: DataFrame) -> DataFrame:
    """Adds ``_row`` (from 0) and ``_run`` (frequencies before the row) in prefix order, over ranges of prefixes.

    Each range is numbered by itself; only one row per range goes through an undivided window.
    """
    from ..plans.lineage import cut

    order = ["prefix", F.coalesce("end_seq", F.lit(-1))]
    dealt = cut(tasks.repartitionByRange(*order).withColumn("_part", F.spark_partition_id()))
    before = Window.orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)  # one row per range
    sums = dealt.groupBy(F.col("_part").alias("_p")).agg(F.count("*").alias("_n"), F.sum("freq").alias("_f"))
    starts = sums.select("_p", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_n0"), F.coalesce(F.sum("_f").over(before), F.lit(0)).alias("_f0"))
    within = Window.partitionBy("_part").orderBy(*order)
    own = dealt.withColumn("_row", F.row_number().over(within) - 1).withColumn("_run", F.sum("freq").over(within.rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("freq"))
    joined = own.join(F.broadcast(starts), F.col("_part") == F.col("_p"))
    return joined.select(*tasks.columns, (F.col("_row") + F.col("_n0")).alias("_row"), (F.col("_run") + F.col("_f0")).alias("_run"))


def assign_bins(tasks: DataFrame, bins: int, how: str = "round_robin") -> DataFrame:
    """Adds ``bin``: round robin by rank in prefix order, or ``pack``: by running size."""
    ranked = _in_order(tasks)
    if how == "round_robin":
        return ranked.withColumn("bin", (F.col("_row") % bins).cast("int")).drop("_row", "_run")
    total = ranked.agg(F.sum("freq").alias("_all"))
    packed = ranked.crossJoin(F.broadcast(total))  # one row
    return packed.withColumn("bin", F.least(F.floor(F.col("_run") * bins / F.col("_all")), F.lit(bins - 1)).cast("int")).drop("_row", "_run", "_all")


def fill_report(tasks: DataFrame, tau: int) -> DataFrame:
    """One row: tasks, suffixes, largest and mean frequency, and how full a budget of ``tau`` is."""
    return tasks.agg(
        F.count("*").alias("tasks"), F.sum("freq").cast("bigint").alias("suffixes"), F.max("freq").alias("max_freq"), F.round(F.avg("freq"), 6).alias("mean_freq"),
        F.round(F.avg("freq") / tau, 6).alias("fill"), F.round(F.max("freq") / F.avg("freq"), 6).alias("skew"),
    )


def check_cover(tasks: DataFrame, seqs: DataFrame, tau: int, workers: int) -> DataFrame:
    """``rule, violations``: frequencies under tau; every suffix in exactly one task; enough tasks; no task a prefix of another."""
    plain = tasks.where(~F.col("at_end"))
    heads = plain.select("prefix", F.explode(F.sequence(F.lit(1), F.length("prefix") - 1)).alias("k")).where("k < length(prefix)").select(F.expr("substring(prefix, 1, k)").alias("prefix")).distinct()
    rules = [
        tasks.where((F.col("freq") >= tau) & ~F.col("at_end")).agg(F.lit("frequency").alias("rule"), F.count("*").alias("violations")),
        seqs.agg(F.sum("n").alias("n")).crossJoin(tasks.agg(F.sum("freq").alias("f"))).select(F.lit("coverage").alias("rule"), F.abs(F.col("n") - F.col("f")).cast("bigint").alias("violations")),  # one row each
        tasks.agg(F.lit("enough").alias("rule"), F.greatest(F.lit(workers) - F.count("*"), F.lit(0)).cast("bigint").alias("violations")),
        heads.join(plain, "prefix", "left_semi").agg(F.lit("prefix-free").alias("rule"), F.count("*").alias("violations")),
    ]
    out = rules[0]
    for r in rules[1:]:
        out = out.unionByName(r)
    return out


def heavy_windows(seqs: DataFrame, length: int, eps: float = 0.001) -> DataFrame:
    """Approximate numbers for planning only: distinct windows and the bytes of a count-min sketch of them."""
    w = windows(seqs, length)
    return w.agg(F.approx_count_distinct("win").alias("distinct"), F.length(F.count_min_sketch(F.col("win").cast("binary"), F.lit(eps), F.lit(0.99), F.lit(7))).alias("sketch_bytes"), F.count("*").alias("windows"))
