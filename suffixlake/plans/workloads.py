"""Queries over the paper's methods on the given tables, with their SQL twins."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import assemble, links, locate, search, tasks
from ..operators.construct import as_one_group, build_groups, group_metrics, inserters
from ..operators.construct.refine import common_lengths, doubling_ranks
from ..sources import corpus
from ..sources.blocks import suffixes, to_blocks, with_offsets
from . import measures
from .budget import SPLITS, BudgetPlan, split
from .engine import SuffixIndex, SuffixIndexBuilder, make_reader
from .lineage import cut

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
TAU = 64
#: For all documents, whose frequent words and periodic texts would need very long prefixes at a smaller one.
TAU_DOCS = 2_000
#: 64 is the smallest inadmissible frequency of this plan; blocks of 256 symbols.
PLAN = BudgetPlan(memory=16_384, subtree_budget=2 * 32 * TAU, block_len=256, cache_bytes=2_048)
FIXTURES = {
    "fig": lambda s, d: corpus.worked_example(s),
    "evt": corpus.events_string,
    "usr": corpus.user_strings,
    "li": corpus.lineitem_string,
    "ben": corpus.benchmark_texts,
    "doc": corpus.documents,
    "dna": corpus.four_letter,
}
_memo: dict[tuple, SuffixIndex | DataFrame] = {}

_LI = " ".join(f"WHEN '{a}{b}' THEN '{s}'" for (a, b), s in corpus.LINE_SYMBOLS.items())
SEQ_SQL = {
    "fig": "SELECT 0::BIGINT AS seq_id, 'ABCABC' AS symbols",
    "evt": "SELECT 0::BIGINT AS seq_id, string_agg(substr(event_type, 1, 1), '' ORDER BY ts, event_id) AS symbols FROM events",
    "usr": "SELECT user_id AS seq_id, string_agg(substr(event_type, 1, 1), '' ORDER BY ts, event_id) AS symbols FROM events GROUP BY user_id",
    "li": f"SELECT 0::BIGINT AS seq_id, string_agg(CASE l_returnflag || l_linestatus {_LI} END, '' ORDER BY l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_shipdate) AS symbols FROM lineitem",
    "ben": "SELECT item_id AS seq_id, text AS symbols FROM benchmark WHERE text IS NOT NULL",
    "doc": "SELECT doc_id AS seq_id, text AS symbols FROM documents WHERE text IS NOT NULL",
    "dna": f"SELECT doc_id AS seq_id, translate(hex(encode(text)), '{corpus.HEX_DIGITS}', '{corpus.FOUR_SYMBOLS}') AS symbols FROM documents WHERE text IS NOT NULL",
}
#: Half a megabyte a worker, half of it for text: sub-trees of up to 4,096 suffixes, blocks of 64 K symbols.
SCALE_PLAN = BudgetPlan.from_split(1 << 19, SPLITS["50S-50T"])
#: Pieces of the four-letter text, in 24ths of the id range.
PIECES = (1, 2, 4, 8, 16, 24)


def placed_sql(fx: str) -> str:
    return f"seqs AS ({SEQ_SQL[fx]}), placed AS (SELECT *, length(symbols) AS n, coalesce(sum(length(symbols) + 1) OVER (ORDER BY seq_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS seq_base FROM seqs)"


def tasks_sql(fx: str, tau: int, longest: int) -> str:
    return f"""{placed_sql(fx)},
sfx AS (SELECT *, unnest(range(n)) AS pos FROM placed),
w AS (SELECT seq_id, seq_base, pos, k, substr(symbols, pos + 1, k) AS prefix, pos + k > n AS at_end FROM sfx, range(1, {longest + 1}) AS t(k) WHERE pos + k <= n + 1),
counts AS (SELECT prefix, at_end, CASE WHEN at_end THEN seq_id END AS end_seq, k, count(*) AS freq FROM w GROUP BY ALL),
heavy AS (SELECT prefix FROM counts WHERE freq >= {tau} AND NOT at_end),
tasks AS (SELECT * FROM counts WHERE (freq < {tau} OR at_end) AND (k = 1 OR (CASE WHEN at_end THEN prefix ELSE substr(prefix, 1, k - 1) END) IN (SELECT prefix FROM heavy)))"""


def long_tasks_sql(fx: str, tau: int, longest: int) -> str:
    """The same for long texts: windows put together from single symbols, and counted before they are shortened."""
    return f"""{placed_sql(fx)},
symbol AS (SELECT seq_id, n, unnest(range(n)) AS pos, unnest(string_split(symbols, '')) AS c FROM placed WHERE n > 0),
wide AS (SELECT seq_id, n, pos, string_agg(c, '') OVER (PARTITION BY seq_id ORDER BY pos ROWS BETWEEN CURRENT ROW AND {longest - 1} FOLLOWING) AS win FROM symbol),
whole AS MATERIALIZED (SELECT win, CASE WHEN pos + {longest} > n THEN seq_id END AS end_seq, count(*) AS freq FROM wide GROUP BY ALL),
w AS (SELECT substr(win, 1, k) AS prefix, length(win) < k AS at_end, CASE WHEN length(win) < k THEN end_seq END AS end_seq, k, freq FROM whole, range(1, {longest + 1}) AS t(k) WHERE k <= length(win) + 1),
counts AS MATERIALIZED (SELECT prefix, at_end, end_seq, k, sum(freq)::BIGINT AS freq FROM w GROUP BY ALL),
heavy AS (SELECT DISTINCT prefix FROM counts WHERE freq >= {tau} AND NOT at_end),
tasks AS (SELECT * FROM counts WHERE (freq < {tau} OR at_end) AND (k = 1 OR (CASE WHEN at_end THEN prefix ELSE substr(prefix, 1, k - 1) END) IN (SELECT prefix FROM heavy)))"""


def tree_sql(fx: str, bound: int) -> str:
    """All nodes from the definition: substrings followed by two different symbols, and the suffixes."""
    return f"""{placed_sql(fx)},
sfx AS (SELECT *, unnest(range(n)) AS pos FROM placed),
subs AS (SELECT seq_id, seq_base + pos AS g, pos, n, l, substr(symbols, pos + 1, l) AS s, CASE WHEN pos + l < n THEN substr(symbols, pos + l + 1, 1) ELSE 'end' || seq_id END AS nxt, CASE WHEN pos = 0 THEN 'start' || seq_id ELSE substr(symbols, pos, 1) END AS prv FROM sfx, range(1, {bound + 1}) AS t(l) WHERE pos + l <= n),
inn AS (SELECT s, l::BIGINT AS depth, min(g) AS rep, count(*) AS leaf_count, count(DISTINCT prv) AS lefts, count(DISTINCT seq_id) AS sequences FROM subs GROUP BY s, l HAVING count(DISTINCT nxt) >= 2),
heads AS (SELECT s, depth, unnest(range(1, depth)) AS k FROM inn),
ups AS (SELECT h.s, max(p.depth) AS pd FROM heads h JOIN inn p ON p.s = substr(h.s, 1, h.k::INT) AND p.depth = h.k GROUP BY h.s),
inner_nodes AS (SELECT i.*, coalesce(u.pd, 0) AS parent_depth FROM inn i LEFT JOIN ups u USING (s)),
leaf_up AS (SELECT x.g, max(i.depth) AS pd FROM subs x JOIN inn i ON i.s = x.s GROUP BY x.g),
leaves AS (SELECT a.seq_base + a.pos AS g, a.seq_id, a.pos, a.n - a.pos + 1 AS depth, coalesce(u.pd, 0) AS parent_depth FROM sfx a LEFT JOIN leaf_up u ON u.g = a.seq_base + a.pos),
nodes AS (
  SELECT rep, depth, rep + parent_depth AS edge_start, rep + depth AS edge_end, parent_depth, leaf_count, false AS is_leaf FROM inner_nodes
  UNION ALL SELECT g, depth, g + parent_depth, g + depth, parent_depth, 1, true FROM leaves)"""


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return keep


def _remember(spark: SparkSession, key: tuple, make: Callable[[], object]):
    whole = (spark.sparkContext.applicationId, *key)
    if whole not in _memo:
        _memo[whole] = make()
    return _memo[whole]


def fixture(spark: SparkSession, sf_dir: str, fx: str) -> DataFrame:
    def make() -> DataFrame:
        seqs = FIXTURES[fx](spark, sf_dir)
        return cut(with_offsets(cut(seqs) if fx in ("evt", "usr", "li") else seqs))  # strings that are put together are so once, not at every read

    return _remember(spark, (sf_dir, fx, "placed"), make)


def index(spark: SparkSession, sf_dir: str, fx: str, method: str = "tiled", plan: BudgetPlan = PLAN, with_links: bool = False) -> SuffixIndex:
    if fx == "fig":
        plan = replace(plan, subtree_budget=2 * 32 * 2)
    else:  # a bounded number of blocks, as memory grows with the text
        size = _remember(spark, (sf_dir, fx, "size"), lambda: fixture(spark, sf_dir, fx).agg(F.sum(F.col("n") + 1)).first()[0] or 0)
        plan = replace(plan, block_len=max(plan.block_len, size // 32))
    return _remember(spark, (sf_dir, fx, method, plan, with_links), lambda: SuffixIndexBuilder(plan, method, with_links, stride=4).build(fixture(spark, sf_dir, fx)))


def paths_of(spark: SparkSession, sf_dir: str, fx: str) -> DataFrame:
    return _remember(spark, (sf_dir, fx, "paths"), lambda: cut(search.leaf_paths(index(spark, sf_dir, fx).nodes)))


# --- texts -----------------------------------------------------------------------------------------------------------

for _fx, _name in (("evt", "cor_events_string"), ("usr", "cor_user_strings"), ("li", "cor_lineitem_string")):
    query(_name, f"WITH {placed_sql(_fx)} SELECT seq_id, n, md5(symbols) AS digest FROM placed")(lambda s, d, fx=_fx: FIXTURES[fx](s, d).select("seq_id", "n", F.md5("symbols").alias("digest")))


@query("cor_dna", f"WITH seqs AS ({SEQ_SQL['dna']}) SELECT seq_id AS doc_id, length(symbols) AS n, " + ", ".join(f"length(symbols) - length(replace(symbols, '{c}', '')) AS n_{c.lower()}" for c in "ACGT") + " FROM seqs")
def cor_dna(s, d):
    return corpus.four_letter(s, d).select(F.col("seq_id").alias("doc_id"), "n", *[(F.length("symbols") - F.length(F.replace("symbols", F.lit(c), F.lit("")))).cast("bigint").alias(f"n_{c.lower()}") for c in "ACGT"])


@query("cor_alphabet", "WITH c AS (SELECT unnest(string_split(text, '')) AS symbol FROM documents) SELECT symbol, count(*) AS n, round(count(*) / sum(count(*)) OVER (), 9) AS share FROM c WHERE symbol <> '' GROUP BY symbol")
def cor_alphabet(s, d):
    return corpus.alphabet(corpus.documents(s, d)).withColumn("share", F.round("share", 9))


@query("cor_offsets", f"WITH {placed_sql('ben')} SELECT seq_id, n, seq_base FROM placed")
def cor_offsets(s, d):
    return with_offsets(corpus.benchmark_texts(s, d)).select("seq_id", "n", "seq_base")


@query("cor_blocks", f"WITH {placed_sql('ben')} SELECT seq_id, b AS block_no, b * 64 AS base, substr(symbols, (b * 64 + 1)::INT, 64) AS payload, substr(symbols, (b * 64 + 65)::INT, 8) AS halo FROM (SELECT *, unnest(range((n + 63) // 64)) AS b FROM placed)")
def cor_blocks(s, d):
    return to_blocks(corpus.benchmark_texts(s, d), 64, 8).select("seq_id", "block_no", "base", "payload", "halo")


@query("cor_suffixes", f"WITH {placed_sql('ben')} SELECT seq_id AS item_id, pos, n - pos AS len FROM (SELECT *, unnest(range(n)) AS pos FROM placed)")
def cor_suffixes(s, d):
    return suffixes(corpus.benchmark_texts(s, d)).select(F.col("seq_id").alias("item_id"), "pos", "len")


def _plain(t: DataFrame) -> DataFrame:
    """The key columns of tasks, -1 standing for no sequence."""
    return t.select("prefix", "at_end", F.coalesce("end_seq", F.lit(-1)).alias("end_seq"), "freq")


# --- tasks and locations ------------------------------------------------------------------------------------------------

@query("task_fixed", f"WITH {placed_sql('evt')}, sfx AS (SELECT *, unnest(range(n)) AS pos FROM placed) SELECT substr(symbols, pos + 1, 4) AS prefix, pos + 4 > n AS at_end, CASE WHEN pos + 4 > n THEN seq_id ELSE -1 END AS end_seq, count(*) AS freq FROM sfx GROUP BY ALL")
def task_fixed(s, d):
    return _plain(tasks.fixed_prefix_tasks(fixture(s, d, "evt"), 4))


_TASK_SQL = f"WITH {tasks_sql('evt', TAU, 8)} SELECT prefix, at_end, coalesce(end_seq, -1) AS end_seq, freq FROM tasks"


@query("task_variable", _TASK_SQL)
def task_variable(s, d):
    return _plain(tasks.variable_prefix_tasks(fixture(s, d, "evt"), TAU))


@query("task_variable_closed", _TASK_SQL)
def task_variable_closed(s, d):
    return _plain(tasks.closed_form_tasks(fixture(s, d, "evt"), TAU, 8))


@query("task_variable_strided", _TASK_SQL)
def task_variable_strided(s, d):
    return _plain(tasks.strided_prefix_tasks(fixture(s, d, "evt"), TAU, 3))


@query("task_variable_docs", f"WITH {long_tasks_sql('doc', TAU_DOCS, 10)} SELECT prefix, at_end, coalesce(end_seq, -1) AS end_seq, freq FROM tasks")
def task_variable_docs(s, d):
    return _plain(_remember(s, (d, "doc", "tasks"), lambda: cut(tasks.strided_prefix_tasks(fixture(s, d, "doc"), TAU_DOCS, 4))))


@query("task_trace", f"WITH {tasks_sql('evt', TAU, 8)} SELECT k AS scan, count(*) FILTER (WHERE (prefix, at_end, end_seq) IN (SELECT (prefix, at_end, end_seq) FROM tasks)) AS tasks, count(*) FILTER (WHERE freq >= {TAU} AND NOT at_end) AS live FROM counts WHERE k <= (SELECT max(k) FROM tasks) GROUP BY k".replace("(prefix, at_end, end_seq) IN (SELECT (prefix, at_end, end_seq) FROM tasks)", "struct_pack(p := prefix, a := at_end, e := end_seq) IN (SELECT struct_pack(p := prefix, a := at_end, e := end_seq) FROM tasks)"))
def task_trace(s, d):
    trace: list[dict] = []
    tasks.variable_prefix_tasks(fixture(s, d, "evt"), TAU, trace=trace)
    return s.createDataFrame([(t["scan"], t["tasks"], t["live"]) for t in trace], "scan bigint, tasks bigint, live bigint")


@query("task_fill", f"WITH {tasks_sql('evt', TAU, 8)} SELECT count(*) AS tasks, sum(freq)::BIGINT AS suffixes, max(freq) AS max_freq, round(avg(freq), 6) AS mean_freq, round(avg(freq) / {TAU}, 6) AS fill, round(max(freq) / avg(freq), 6) AS skew FROM tasks")
def task_fill(s, d):
    return tasks.fill_report(index(s, d, "evt").tasks, TAU)


def _halving_sql(taus: tuple[int, ...]) -> str:
    return " UNION ALL ".join(f"SELECT * FROM (WITH {tasks_sql('evt', t, 10)} SELECT {t}::BIGINT AS tau, count(*) AS tasks FROM tasks)" for t in taus)


@query("task_halving", f"WITH r AS ({_halving_sql((256, 128, 64, 32))}) SELECT * FROM r WHERE tau >= (SELECT max(tau) FROM r WHERE tasks >= 500)")
def task_halving(s, d):
    trace: list[dict] = []
    tasks.tasks_for_workers(fixture(s, d, "evt"), replace(PLAN, subtree_budget=2 * 32 * 256), 500, trace=trace)
    return s.createDataFrame([(t["tau"], t["tasks"]) for t in trace], "tau bigint, tasks bigint")


_ZERO = "SELECT unnest([{}]) AS rule, 0::BIGINT AS violations"


@query("task_cover", _ZERO.format("'frequency', 'coverage', 'enough', 'prefix-free'"))
def task_cover(s, d):
    return tasks.check_cover(index(s, d, "ben").tasks, fixture(s, d, "ben"), TAU, 16)


@query("task_bins", f"WITH {tasks_sql('evt', TAU, 8)}, r AS (SELECT *, (row_number() OVER (ORDER BY prefix, coalesce(end_seq, -1)) - 1) % 16 AS bin FROM tasks) SELECT bin::INTEGER AS bin, count(*) AS tasks, sum(freq)::BIGINT AS freq FROM r GROUP BY bin")
def task_bins(s, d):
    return tasks.assign_bins(index(s, d, "evt").tasks, 16).groupBy("bin").agg(F.count("*").alias("tasks"), F.sum("freq").alias("freq"))


@query("task_bins_packed", f"WITH {tasks_sql('evt', TAU, 8)}, r AS (SELECT *, least(floor((sum(freq) OVER (ORDER BY prefix, coalesce(end_seq, -1) ROWS UNBOUNDED PRECEDING) - freq) * 16 / sum(freq) OVER ()), 15)::INTEGER AS bin FROM tasks) SELECT bin, count(*) AS tasks, sum(freq)::BIGINT AS freq FROM r GROUP BY bin")
def task_bins_packed(s, d):
    return tasks.assign_bins(index(s, d, "evt").tasks, 16, "pack").groupBy("bin").agg(F.count("*").alias("tasks"), F.sum("freq").alias("freq"))


@query("task_sketch")
def task_sketch(s, d):
    return tasks.heavy_windows(fixture(s, d, "evt"), 6)


_LOC_SQL = "SELECT t.prefix, w.seq_id, w.pos FROM w JOIN tasks t ON w.prefix = t.prefix AND w.at_end = t.at_end AND w.k = t.k AND (NOT t.at_end OR t.end_seq = w.seq_id)"


@query("loc_positions", f"WITH {tasks_sql('evt', TAU, 8)} {_LOC_SQL}")
def loc_positions(s, d):
    ix = index(s, d, "evt")
    return ix.locs.join(ix.tasks.select("prefix_id", "prefix"), "prefix_id").select("prefix", "seq_id", "pos")


@query("loc_rounds", f"WITH {tasks_sql('ben', TAU, 24)} {_LOC_SQL}")
def loc_rounds(s, d):
    ix = index(s, d, "ben")
    parts = list(locate.locate_rounds(ix.placed, ix.tasks, 1 + ix.tasks.count() // 3))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.join(ix.tasks.select("prefix_id", "prefix"), "prefix_id").select("prefix", "seq_id", "pos")


@query("loc_each", f"WITH {tasks_sql('ben', TAU, 24)} {_LOC_SQL}")
def loc_each(s, d):
    ix = index(s, d, "ben")
    return locate.locate_each(ix.placed, ix.tasks).join(ix.tasks.select("prefix_id", "prefix"), "prefix_id").select("prefix", "seq_id", "pos")


@query("loc_cost", f"WITH {tasks_sql('ben', TAU, 24)}, c AS (SELECT (SELECT count(*) FROM tasks) AS p, (SELECT sum(n)::BIGINT FROM placed) AS n) SELECT p AS tasks, n * ((p + 15) // 16) AS collective, n AS single_pass, n * p AS independent FROM c")
def loc_cost(s, d):
    ix = index(s, d, "ben")
    p, n = ix.tasks.count(), ix.placed.agg(F.sum("n")).first()[0]
    c = locate.locate_cost(p, n, 16)
    return s.createDataFrame([(p, c["collective"], c["single_pass"], c["independent"])], "tasks bigint, collective bigint, single_pass bigint, independent bigint")


# --- suffix order and trees -----------------------------------------------------------------------------------------------

_SA = "WITH {placed}, sfx AS (SELECT *, unnest(range(n)) AS pos FROM placed), o AS (SELECT seq_id, pos, substr(symbols, pos + 1) AS s, row_number() OVER (ORDER BY substr(symbols, pos + 1), seq_id) AS rank FROM sfx)"


@query("sa_order", _SA.format(placed=placed_sql("ben")) + " SELECT rank, seq_id, pos FROM o")
def sa_order(s, d):
    placed = fixture(s, d, "ben")
    ranks, _ = _remember(s, (d, "ben", "ranks"), lambda: doubling_ranks(placed))
    ends = placed.count()  # terminals sort before all suffixes
    where = search.windows_at(placed, 1)
    return ranks.join(where, "g").select((F.col("rank") - ends + 1).alias("rank"), "seq_id", "pos")


@query("sa_lcp", _SA.format(placed=placed_sql("ben")) + ", p AS (SELECT *, lag(s) OVER (ORDER BY rank) AS before FROM o) SELECT rank, coalesce(list_max(list_filter(range(1, least(length(s), length(before), 40) + 1), lambda k: substr(s, 1, k) = substr(before, 1, k))), 0)::BIGINT AS lcp FROM p")
def sa_lcp(s, d):
    placed = fixture(s, d, "ben")
    _, levels = _remember(s, (d, "ben", "ranks"), lambda: doubling_ranks(placed))
    ends = placed.count()
    return common_lengths(levels).join(search.windows_at(placed, 1).select("g"), "g").select((F.col("rank") - ends + 1).alias("rank"), "lcp")


_NODES = " SELECT rep, depth, edge_start, edge_end, parent_depth, leaf_count, is_leaf FROM nodes"
for _m in ("one_pass", "tiled_edges", "tiled", "sorted", "refine", "whole"):
    query(f"tree_{_m}", f"WITH {tree_sql('evt', 12)}{_NODES}")(lambda s, d, m=_m: assemble.tree_rows(index(s, d, "evt", m).nodes))
    query(f"tree_{_m}_texts", f"WITH {tree_sql('ben', 16)}{_NODES}")(lambda s, d, m=_m: assemble.tree_rows(index(s, d, "ben", m).nodes))
query("tree_user_strings", f"WITH {tree_sql('usr', 14)}{_NODES}")(lambda s, d: assemble.tree_rows(index(s, d, "usr").nodes))
query("tree_union", f"WITH {tree_sql('evt', 12)}{_NODES}")(lambda s, d: assemble.tree_rows(index(s, d, "evt").nodes))
query("top_nodes", f"WITH {tree_sql('evt', 12)} SELECT rep, depth, parent_depth, leaf_count FROM inner_nodes WHERE leaf_count >= {TAU}")(lambda s, d: index(s, d, "evt").top.select("rep", "depth", "parent_depth", "leaf_count"))
query("w_fig1_tree", "SELECT * FROM (VALUES (0, 3, 0, 3, 0, 2, false), (1, 2, 1, 3, 0, 2, false), (2, 1, 2, 3, 0, 2, false), (0, 7, 3, 7, 3, 1, true), (3, 4, 6, 7, 3, 1, true), (1, 6, 3, 7, 2, 1, true), (4, 3, 6, 7, 2, 1, true), (2, 5, 3, 7, 1, 1, true), (5, 2, 6, 7, 1, 1, true)) AS t(rep, depth, edge_start, edge_end, parent_depth, leaf_count, is_leaf)")(lambda s, d: assemble.tree_rows(index(s, d, "fig").nodes))
query("w_fig1_links", "SELECT * FROM (VALUES (0, 3, 1, 2), (1, 2, 2, 1), (2, 1, 0, 0)) AS t(src_rep, src_depth, dst_rep, dst_depth)")(lambda s, d: index(s, d, "fig", with_links=True).links)


@query("tree_shape", f"WITH {tree_sql('evt', 12)} SELECT is_leaf, count(*) AS nodes, max(depth) AS deepest, sum(leaf_count)::BIGINT AS leaves FROM nodes WHERE NOT is_leaf GROUP BY is_leaf")
def tree_shape(s, d):
    return index(s, d, "evt").nodes.where("not is_leaf").groupBy("is_leaf").agg(F.count("*").alias("nodes"), F.max("depth").alias("deepest"), F.sum("leaf_count").alias("leaves"))


@query("tree_children", f"WITH {tree_sql('evt', 12)}, k AS (SELECT s, count(DISTINCT nxt) AS kids FROM subs WHERE s IN (SELECT s FROM inn) GROUP BY s) SELECT kids, count(*) AS nodes FROM k GROUP BY kids")
def tree_children(s, d):
    n = index(s, d, "evt").nodes
    return n.where("parent_depth > 0").groupBy("parent_rep", "parent_depth").agg(F.count("*").alias("kids")).groupBy("kids").agg(F.count("*").alias("nodes"))


@query("tree_edges_by_block", f"WITH {tree_sql('evt', 12)} SELECT edge_start // 100 AS block_no, count(*) AS edges FROM nodes GROUP BY 1")
def tree_edges_by_block(s, d):
    return index(s, d, "evt").nodes.groupBy(F.floor(F.col("edge_start") / 100).cast("bigint").alias("block_no")).agg(F.count("*").alias("edges"))


@query("tree_size_ratio", f"WITH {tree_sql('evt', 12)} SELECT round(count(*) * 32.0 / (SELECT sum(n) FROM placed), 6) AS ratio FROM nodes")
def tree_size_ratio(s, d):
    ix = index(s, d, "evt")
    return measures.size_ratio(ix.nodes, ix.placed, 32)


@query("tree_valid", _ZERO.format("'a leaf per suffix', 'two children at least', 'leaves below add up', 'edges not empty', 'every parent exists', 'a child''s edge starts after its parent''s', 'names are unique'"))
def tree_valid(s, d):
    ix = index(s, d, "ben")
    return assemble.validate_tree(ix.nodes, ix.placed.agg(F.sum("n")).first()[0])


_LINK_SQL = " SELECT i.rep AS src_rep, i.depth AS src_depth, coalesce(t.rep, 0) AS dst_rep, coalesce(t.depth, 0) AS dst_depth FROM inn i LEFT JOIN inn t ON t.s = substr(i.s, 2)"
for _fx, _b in (("evt", 12), ("ben", 16)):
    query(f"link_all_{_fx}", f"WITH {tree_sql(_fx, _b)}{_LINK_SQL}")(lambda s, d, fx=_fx: index(s, d, fx, with_links=True).links)
    query(f"link_by_rank_{_fx}", f"WITH {tree_sql(_fx, _b)}{_LINK_SQL}")(lambda s, d, fx=_fx: links.links_by_rank(index(s, d, fx).nodes))
    query(f"link_naive_{_fx}", f"WITH {tree_sql(_fx, _b)}{_LINK_SQL}")(lambda s, d, fx=_fx: links.links_naive(index(s, d, fx).nodes, index(s, d, fx).placed))
query("link_top", f"WITH {tree_sql('evt', 12)}{_LINK_SQL} WHERE i.depth = 1 OR t.leaf_count >= {TAU}")(lambda s, d: links.links_top(index(s, d, "evt").nodes, index(s, d, "evt").locs, index(s, d, "evt").tasks, index(s, d, "evt").top))
_INTO = f"""WITH {tree_sql('evt', 12)}, {tasks_sql('evt', TAU, 8).split('sfx AS', 1)[1].split('),', 1)[1].strip()},
loc AS (SELECT w.seq_base + w.pos AS g, t.prefix, length(t.prefix) AS len FROM w JOIN tasks t ON w.prefix = t.prefix AND w.at_end = t.at_end AND w.k = t.k AND (NOT t.at_end OR t.end_seq = w.seq_id)),
x AS (SELECT a.prefix AS src, b.prefix AS dst, i.rep, i.depth, i.leaf_count FROM inner_nodes i JOIN loc a ON a.g = i.rep JOIN loc b ON b.g = i.rep + 1 WHERE i.leaf_count < {TAU} AND i.depth > 1 AND i.depth - 1 >= b.len AND i.parent_depth - 1 < b.len)"""


def _named(s, d, df: DataFrame, ids: dict[str, str]) -> DataFrame:
    t = index(s, d, "evt").tasks
    for col, name in ids.items():
        df = df.join(t.select(F.col("prefix_id").alias(col), F.col("prefix").alias(name)), col).drop(col)
    return df


@query("link_tasks", f"{_INTO} SELECT src, dst, rep, depth, leaf_count AS piece_leaves FROM x")
def link_tasks(s, d):
    ix = index(s, d, "evt")
    return _named(s, d, links.find_link_tasks(ix.nodes, ix.locs), {"src_prefix": "src", "dst_prefix": "dst"})


@query("link_traffic", f"{_INTO} SELECT src, dst, count(*) AS pieces, sum(leaf_count)::BIGINT AS leaves FROM x GROUP BY src, dst")
def link_traffic(s, d):
    ix = index(s, d, "evt")
    return _named(s, d, links.link_traffic(ix.nodes, ix.locs), {"src_prefix": "src", "dst_prefix": "dst"})


@query("link_applied", f"WITH {tree_sql('evt', 12)}, l AS ({_LINK_SQL}) SELECT count(*) AS inner_nodes, count(src_rep) AS linked FROM inn i LEFT JOIN l ON l.src_rep = i.rep AND l.src_depth = i.depth")
def link_applied(s, d):
    ix = index(s, d, "evt", with_links=True)
    return links.apply_links(ix.nodes, ix.links).where("not is_leaf").agg(F.count("*").alias("inner_nodes"), F.count("link").alias("linked"))


# --- budget and cost ----------------------------------------------------------------------------------------------------

def _budget_rows(memory: int) -> str:
    rows = []
    for name, share in SPLITS.items():
        p = split(name, memory)
        text = int(memory * share)
        rows.append(f"('{name}', {memory}::BIGINT - {text}, (({text} - {text} // 2) // 2)::BIGINT, ceil(({memory} - {text}) / 64.0)::BIGINT, (64 * 100 + 2 * (({text} - {text} // 2) // 2) + {text} // 2 + 2400)::BIGINT)")
        del p
    return ", ".join(rows)


@query("budget_plans", f"SELECT * FROM (VALUES {_budget_rows(65536)}) AS t(split, subtree_budget, block_len, tau, charged_100)")
def budget_plans(s, d):
    rows = [(k, p.subtree_budget, p.block_len, p.tau, p.charged_bytes(100)) for k in SPLITS for p in [split(k, 65536)]]
    return s.createDataFrame(rows, "split string, subtree_budget bigint, block_len bigint, tau bigint, charged_100 bigint")


def _skew_sql() -> str:
    fixed = "SELECT 'fixed' AS method, count(*) AS tasks, max(freq) AS max_freq, round(max(freq) / avg(freq), 6) AS skew FROM counts WHERE k = 4"
    rest = "SELECT prefix, at_end, end_seq, k, freq FROM counts WHERE k < 4 AND at_end"  # suffixes shorter than the fixed length
    fixed = fixed.replace("FROM counts WHERE k = 4", f"FROM (SELECT * FROM counts WHERE k = 4 UNION ALL {rest})")
    return f"WITH {long_tasks_sql('doc', TAU_DOCS, 10)} {fixed} UNION ALL SELECT 'variable', count(*), max(freq), round(max(freq) / avg(freq), 6) FROM tasks"


@query("w_skew", _skew_sql())
def w_skew(s, d):
    out = None
    for name, t in (("fixed", tasks.fixed_prefix_tasks(fixture(s, d, "doc"), 4)), ("variable", _remember(s, (d, "doc", "tasks"), lambda: cut(tasks.strided_prefix_tasks(fixture(s, d, "doc"), TAU_DOCS, 4))))):
        row = t.agg(F.lit(name).alias("method"), F.count("*").alias("tasks"), F.max("freq").alias("max_freq"), F.round(F.max("freq") / F.avg("freq"), 6).alias("skew"))
        out = row if out is None else out.unionByName(row)
    return out


@query("w_scale_size_counts")
def w_scale_size_counts(s, d):
    """Tasks over six pieces of the four-letter text, up to all of it, at one threshold: the larger the text, the more tasks."""
    seqs = cut(with_offsets(corpus.four_letter(s, d)))
    docs = s.read.parquet(f"{d}/documents.parquet").count()
    piece = F.lit(len(PIECES) - 1)
    for p in reversed(range(len(PIECES) - 1)):  # the last is the whole text
        piece = F.when(F.col("seq_id") < float(docs) * (PIECES[p] / 24), F.lit(p)).otherwise(piece)
    n = seqs.agg(*[F.sum(F.when(piece <= p, F.col("n"))) for p in range(len(PIECES))]).first()
    found = tasks.nested_task_counts(seqs, piece, len(PIECES), 2000, 12, 24)
    rows = [(k, n[p] or 0, *found[p]) for p, k in enumerate(PIECES)]
    return s.createDataFrame(rows, "size int, suffixes bigint, tasks bigint, max_freq bigint")


@query("w_split")
def w_split(s, d):
    """Tasks, block pairs and seconds of the tiled constructor at each split of the same memory: a smaller text share means more blocks."""
    out = []
    placed = fixture(s, d, "evt")
    cut(build_groups(index(s, d, "evt").locs, make_reader(placed, PLAN.block_len), inserters.tiled))  # starts the workers
    for name in SPLITS:
        plan = split(name, 8192)
        t = cut(tasks.strided_prefix_tasks(placed, plan.tau, 4))
        locs = cut(locate.locate_all(placed, t))
        reader = make_reader(placed, plan.block_len)
        begin = time.time()
        cut(build_groups(locs, reader, inserters.tiled))
        seconds = time.time() - begin
        v = {r.metric: r.v for r in group_metrics(locs, reader, inserters.tiled).groupBy("metric").agg(F.sum("value").alias("v")).collect()}
        n = t.count()
        out.append((name, plan.block_len, plan.tau, n, v["block_pairs"], v["block_pairs"] / max(n, 1), v["block_reads"], seconds))
    return s.createDataFrame(out, "split string, block_len bigint, tau bigint, tasks bigint, block_pairs double, pairs_per_task double, block_reads double, seconds double")


@query("w_block_law")
def w_block_law(s, d):
    """Block pairs against the number of blocks: near quadratic for one undivided group."""
    placed = fixture(s, d, "evt")
    n = placed.agg(F.sum("n")).first()[0] or 0
    rows = []
    for parts in (5, 10, 20, 40):
        b = max(1, n // parts)
        m = group_metrics(as_one_group(placed), make_reader(placed, b), inserters.tiled).where("metric = 'block_pairs'").first()
        blocks = -(-(n + 1) // b)
        rows.append((b, blocks, m.value, blocks * (blocks + 1) / 2))
    return s.createDataFrame(rows, "block_len int, blocks int, pairs double, triangle double")


@query("w_random_model", f"WITH {tree_sql('evt', 12)} SELECT round(avg(parent_depth), 6) AS mean_depth, max(parent_depth) AS max_depth, count(*) AS suffixes FROM leaves")
def w_random_model(s, d):
    return measures.insertion_depth(index(s, d, "evt").nodes)


@query("w_groups", f"WITH {tree_sql('usr', 14)}, l AS (SELECT seq_id, count(*) AS leaves, round(avg(parent_depth), 6) AS mean_depth FROM leaves GROUP BY seq_id) SELECT seq_id AS grp, leaves, mean_depth FROM l")
def w_groups(s, d):
    ix = index(s, d, "usr")
    own = search.windows_at(ix.placed, 1).select(F.col("g").alias("rep"), F.col("seq_id").alias("grp"))
    return ix.nodes.where("is_leaf").join(own, "rep").groupBy("grp").agg(F.count("*").alias("leaves"), F.round(F.avg("parent_depth"), 6).alias("mean_depth"))


@query("w_worst_case", "WITH t AS (SELECT repeat('abcabcab', 40) AS symbols), p AS (SELECT unnest(range(320)) AS a, symbols FROM t) SELECT 320::BIGINT AS n, max(list_max(list_filter(range(0, 321), lambda k: a + p.k2 + k <= 320 AND substr(symbols, (a + 1)::INT, k::INT) = substr(symbols, (a + p.k2 + 1)::INT, k::INT))))::BIGINT AS longest FROM (SELECT a, symbols, 8 AS k2 FROM p WHERE a < 312) p")
def w_worst_case(s, d):
    """Periodic text: ranks double per round, so the longest repeat costs its logarithm."""
    seqs = with_offsets(s.createDataFrame([(0, "abcabcab" * 40, 320)], "seq_id bigint, symbols string, n bigint"))
    _, levels = doubling_ranks(cut(seqs))
    return common_lengths(levels).agg(F.lit(320).cast("bigint").alias("n"), F.max("lcp").alias("longest"))


@query("w_access_counts")
def w_access_counts(s, d):
    """Reference jumps of the one-pass inserter, and block reads of both tilings, over the same tasks."""
    ix = index(s, d, "evt")
    out = None
    for name, b in (("one_pass", inserters.one_pass), ("tiled_edges", inserters.tiled_references), ("tiled", inserters.tiled)):
        m = group_metrics(ix.locs, make_reader(ix.placed, 256), b).groupBy("metric").agg(F.sum("value").alias("value")).withColumn("method", F.lit(name))
        out = m if out is None else out.unionByName(m)
    return out


def _saturation_sql() -> str:
    taus = (1024, 512, 256, 128, 64, 32, 16, 8)
    each = " UNION ALL ".join(f"SELECT * FROM (WITH {tasks_sql('evt', t, 14)} SELECT {t}::BIGINT AS tau, count(*) AS tasks, round(avg(freq), 6) AS mean_freq FROM tasks)" for t in taus)
    return f"WITH r AS ({each}), c AS (SELECT unnest([16, 64, 256, 1024])::INTEGER AS workers) SELECT workers, r.* FROM c JOIN r ON r.tau = (SELECT max(tau) FROM r AS x WHERE x.tasks >= c.workers)"


@query("w_small_saturates", _saturation_sql())
def w_small_saturates(s, d):
    """More workers force smaller sub-trees on a short text: the threshold that is left, and the mean task."""
    rows = []
    for workers in (16, 64, 256, 1024):
        t, plan = tasks.tasks_for_workers(fixture(s, d, "evt"), replace(PLAN, subtree_budget=2 * 32 * 1024), workers)
        r = t.agg(F.count("*"), F.round(F.avg("freq"), 6)).first()
        rows.append((workers, plan.tau, r[0], r[1]))
    return s.createDataFrame(rows, "workers int, tau bigint, tasks bigint, mean_freq double")


@query("w_scale_workers")
def w_scale_workers(s, d):
    """Measured: seconds to build the sub-trees of a short and a longer text with 1, 2 and 4 tasks at a time, speedup and efficiency.

    More workers than tasks of the size that the budget allows would halve the budget first, as ``w_small_saturates`` shows.
    """
    out = None
    for size in (1, 4):
        placed = cut(with_offsets(corpus.four_letter(s, d, size / 24)))
        n = placed.agg(F.sum("n")).first()[0] or 0
        t, plan = tasks.tasks_for_workers(placed, SCALE_PLAN, 4, stride=8)
        locs, reader = cut(locate.locate_all(placed, t)), make_reader(placed, plan.block_len, one_block=True)
        cut(build_groups(locs, reader, inserters.tiled, 4))  # starts the workers
        rows = []
        for workers in (1, 2, 4):
            begin = time.time()
            cut(build_groups(locs, reader, inserters.tiled, workers))
            rows.append((size, n, workers, time.time() - begin))
        one = measures.speedup(s.createDataFrame(rows, "size int, symbols bigint, workers int, seconds double"))
        out = one if out is None else out.unionByName(one)
    return out


def _staged(s, d, size: int) -> list[tuple]:
    """(size, symbols, stage, seconds) of one build of a piece of the four-letter text by the tiled constructor, links last."""

    def build() -> list[tuple]:
        ix = SuffixIndexBuilder(SCALE_PLAN, "tiled", True, workers=s.sparkContext.defaultParallelism, stride=12).build(corpus.four_letter(s, d, size / 24))
        n = ix.placed.agg(F.sum("n")).first()[0] or 0
        return [(size, n, stage, v) for stage, v in ix.seconds.items()]

    return _remember(s, (d, size, "staged"), build)


_STAGES = "size int, symbols bigint, stage string, seconds double"


@query("w_scale_size")
def w_scale_size(s, d):
    """Seconds by stage, links included, for six growing pieces of the four-letter text, up to all of it."""
    return s.createDataFrame([r for k in PIECES for r in _staged(s, d, k)], _STAGES)


@query("w_largest")
def w_largest(s, d):
    """The whole four-letter text: symbols per second and core, without and with links."""
    rows = {stage: (n, v) for _, n, stage, v in _staged(s, d, 24)}
    n, cores = next(iter(rows.values()))[0], s.sparkContext.defaultParallelism
    build = sum(v for stage, (_, v) in rows.items() if stage != "links")
    both = build + rows["links"][1]
    return s.createDataFrame([("construction", n, build, n / build / cores), ("construction and links", n, both, n / both / cores)], "part string, symbols bigint, seconds double, symbols_per_second_core double")


query("w_with_links")(lambda s, d: s.createDataFrame(_staged(s, d, 24), _STAGES))
query("w_without_links")(lambda s, d: s.createDataFrame([r for r in _staged(s, d, 24) if r[2] != "links"], _STAGES))


@query("w_periodic_document")
def w_periodic_document(s, d):
    """The worst case on the given text with the fewest different words for its length: matched symbols per suffix by insertion, whose
    longest is as long as the repeat, and the rounds of rank doubling, which grow with its logarithm. Both find the same longest repeat."""
    docs = s.read.parquet(f"{d}/documents.parquet").where("length(text) >= 1000").select("doc_id", "text")
    words_ = F.split("text", "\\s+")
    least = docs.orderBy(F.size(F.array_distinct(words_)) / F.size(words_), "doc_id").limit(1)
    placed = cut(with_offsets(corpus.sequences(least, "doc_id", "text")))
    tree = build_groups(as_one_group(placed), make_reader(placed, 1 << 14), inserters.tiled)
    insert = cut(tree).where("is_leaf").agg(F.count("*"), F.avg("parent_depth"), F.max("parent_depth")).first()
    _, levels = doubling_ranks(placed)
    longest = common_lengths(levels).agg(F.max("lcp")).first()[0]
    return s.createDataFrame([("insertion", insert[0], insert[1], insert[2]), ("doubling", insert[0], float(len(levels)), longest)], "method string, suffixes bigint, steps double, longest bigint")


# --- searches -------------------------------------------------------------------------------------------------------------

def _words(s, d, k: int = 6) -> DataFrame:
    return fixture(s, d, "ben").select(F.col("seq_id").alias("pattern_id"), F.expr(f"substring(symbols, 11, {k})").alias("pattern")).where(F.length("pattern") == k)


def _words_sql(k: int = 6) -> str:
    return f"pats AS (SELECT item_id AS pattern_id, substr(text, 11, {k}) AS pattern FROM benchmark WHERE length(substr(text, 11, {k})) = {k}), {placed_sql('ben')}, sfx AS (SELECT *, unnest(range(n)) AS pos FROM placed)"


@query("q_count", f"WITH {_words_sql()} SELECT pattern_id, pattern, count(*) AS hits FROM pats JOIN sfx ON substr(symbols, pos + 1, 6) = pattern GROUP BY ALL")
def q_count(s, d):
    ix = index(s, d, "ben")
    return search.find(ix.placed, ix.nodes, _words(s, d)).select("pattern_id", "pattern", "hits")


@query("q_exact", f"WITH {_words_sql()} SELECT DISTINCT pattern_id, pattern FROM pats JOIN sfx ON substr(symbols, pos + 1, 6) = pattern")
def q_exact(s, d):
    ix = index(s, d, "ben")
    return search.find(ix.placed, ix.nodes, _words(s, d)).select("pattern_id", "pattern")


@query("q_locate", f"WITH {_words_sql()} SELECT pattern_id, seq_id, pos FROM pats JOIN sfx ON substr(symbols, pos + 1, 6) = pattern")
def q_locate(s, d):
    ix = index(s, d, "ben")
    return search.locate(ix.placed, ix.nodes, paths_of(s, d, "ben"), _words(s, d))


@query("q_set_match", "SELECT DISTINCT item_id AS pattern_id, doc_id AS seq_id FROM benchmark b JOIN documents d ON contains(d.text, b.text) WHERE b.text <> ''")
def q_set_match(s, d):
    pats = corpus.benchmark_texts(s, d).select(F.col("seq_id").alias("pattern_id"), F.col("symbols").alias("pattern"))
    return search.find_set(corpus.documents(s, d), pats).select("pattern_id", "seq_id").distinct()


@query("q_mismatch", f"WITH {_words_sql(12)}, c AS (SELECT pattern_id, seq_id, pos, len(list_filter(range(1, 13), lambda i: substr(pattern, i::INT, 1) <> substr(symbols, (pos + i)::INT, 1))) AS m FROM pats, sfx WHERE pos + 12 <= n) SELECT pattern_id, seq_id, pos, m::INTEGER AS mismatches FROM c WHERE m <= 2")
def q_mismatch(s, d):
    return search.find_hamming(fixture(s, d, "ben"), _words(s, d, 12), 2)


#: Both engines count edits alike only on ASCII text (one counts bytes), so other symbols become question marks first.
_ASCII_SQL = _words_sql(12).replace(SEQ_SQL["ben"], "SELECT item_id AS seq_id, regexp_replace(text, '[^\\x00-\\x7F]', '?', 'g') AS symbols FROM benchmark WHERE text IS NOT NULL").replace("substr(text, 11, 12)", "substr(regexp_replace(text, '[^\\x00-\\x7F]', '?', 'g'), 11, 12)")


@query("q_edit", f"WITH {_ASCII_SQL}, c AS (SELECT pattern_id, seq_id, pos, l::INTEGER AS len, levenshtein(substr(symbols, (pos + 1)::INT, l::INT), pattern) AS e FROM pats, sfx, range(11, 14) AS t(l) WHERE pos + l <= n) SELECT pattern_id, seq_id, pos, len, e::INTEGER AS edits FROM c WHERE e <= 1")
def q_edit(s, d):
    ascii_only = lambda c: F.regexp_replace(c, "[^\\x00-\\x7F]", "?")
    seqs = fixture(s, d, "ben").withColumn("symbols", ascii_only("symbols"))
    return search.find_edit(seqs, _words(s, d, 12).withColumn("pattern", ascii_only("pattern")), 1)


@query("q_suffix_prefix", f"WITH {placed_sql('usr')}, k AS (SELECT seq_id, symbols, unnest(range(3, least(n, 20) + 1))::INT AS k FROM placed) SELECT a.seq_id AS a, b.seq_id AS b, max(a.k)::INTEGER AS overlap FROM k a JOIN k b ON a.k = b.k AND right(a.symbols, a.k) = left(b.symbols, b.k) AND a.seq_id <> b.seq_id GROUP BY 1, 2")
def q_suffix_prefix(s, d):
    return search.overlaps(corpus.user_strings(s, d), 3)


for _kind, _cond in (("all", ""), ("maximal", " AND lefts > 1")):
    query(f"q_repeats_{_kind}", f"WITH {tree_sql('evt', 12)} SELECT s AS label, depth, leaf_count AS occurrences FROM inner_nodes WHERE depth >= 5{_cond}")(
        lambda s, d, kind=_kind: search.repeats(index(s, d, "evt").nodes, index(s, d, "evt").placed, 5, kind=kind)
    )
query("q_supermaximal", f"WITH {tree_sql('evt', 12)} SELECT s AS label, depth, leaf_count AS occurrences FROM inner_nodes i WHERE depth >= 5 AND lefts = leaf_count AND s NOT IN (SELECT substr(s, 1, parent_depth::INT) FROM inner_nodes)")(
    lambda s, d: search.repeats(index(s, d, "evt").nodes, index(s, d, "evt").placed, 5, kind="supermaximal")
)
query("q_tandem", f"WITH {placed_sql('evt')}, sfx AS (SELECT *, unnest(range(n)) AS pos FROM placed) SELECT seq_id, pos, l::INTEGER AS len FROM sfx, range(2, 6) AS t(l) WHERE pos + 2 * l <= n AND substr(symbols, pos + 1, l) = substr(symbols, pos + l + 1, l)")(lambda s, d: search.tandem(fixture(s, d, "evt"), min_len=2))
query("q_longest_repeat", f"WITH {tree_sql('evt', 12)} SELECT s AS label, depth, leaf_count AS occurrences FROM inner_nodes WHERE depth = (SELECT max(depth) FROM inner_nodes)")(lambda s, d: search.longest_repeat(index(s, d, "evt").nodes, index(s, d, "evt").placed))
query("q_common_substring", f"WITH {tree_sql('usr', 14)} SELECT s AS label, depth, sequences FROM inner_nodes WHERE sequences >= 5 ORDER BY depth DESC, sequences DESC, s LIMIT 20")(
    lambda s, d: search.common_substrings(index(s, d, "usr").nodes, index(s, d, "usr").placed, paths_of(s, d, "usr"), 5)
)


@query("q_compare_groups", f"WITH {tree_sql('usr', 14)} SELECT i.s AS label, count(*) FILTER (WHERE x.seq_id % 2 = 0) AS in_a, count(*) FILTER (WHERE x.seq_id % 2 = 1) AS in_b FROM inner_nodes i JOIN subs x ON x.s = i.s WHERE i.depth >= 3 GROUP BY i.s")
def q_compare_groups(s, d):
    ix = index(s, d, "usr")
    groups = ix.placed.select("seq_id", F.when(F.col("seq_id") % 2 == 0, "a").otherwise("b").alias("grp"))
    return search.contrast(ix.nodes, ix.placed, paths_of(s, d, "usr"), groups, 3)


query("q_distinct_substrings", f"WITH {placed_sql('usr')}, sfx AS (SELECT *, unnest(range(n)) AS pos FROM placed) SELECT count(DISTINCT substr(symbols, pos + 1, l)) AS substrings FROM sfx, range(1, 200) AS t(l) WHERE pos + l <= n")(lambda s, d: search.distinct_substrings(index(s, d, "usr").nodes))
query("q_unique", f"WITH {tree_sql('evt', 12)} SELECT g, parent_depth + 1 AS len FROM leaves WHERE parent_depth + 1 < depth")(lambda s, d: search.shortest_unique(index(s, d, "evt").nodes))
query("q_matching_stats", f"WITH {placed_sql('usr')}, sfx AS (SELECT *, unnest(range(n)) AS pos FROM placed), subs AS (SELECT seq_id, pos, l, substr(symbols, pos + 1, l) AS s FROM sfx, range(1, 13) AS t(l) WHERE pos + l <= n), a AS (SELECT * FROM subs WHERE seq_id % 2 = 0), b AS (SELECT DISTINCT s FROM subs WHERE seq_id % 2 = 1) SELECT a.seq_id, a.pos, coalesce(max(l) FILTER (WHERE b.s IS NOT NULL), 0)::INTEGER AS longest FROM a LEFT JOIN b ON a.s = b.s GROUP BY 1, 2")(
    lambda s, d: search.matching_statistics(fixture(s, d, "usr").where("seq_id % 2 = 0"), fixture(s, d, "usr").where("seq_id % 2 = 1"))
)


@query("q_mums", f"WITH {tree_sql('usr', 14).replace('FROM events GROUP BY user_id', 'FROM events WHERE user_id IN (1, 2) GROUP BY user_id')}, x AS (SELECT i.s, i.depth, i.lefts, count(*) AS n, max(CASE WHEN seq_id = 1 THEN pos END) AS pos_a, max(CASE WHEN seq_id = 2 THEN pos END) AS pos_b FROM inner_nodes i JOIN subs USING (s) GROUP BY ALL) SELECT s AS label, depth, pos_a, pos_b FROM x WHERE n = 2 AND lefts = 2 AND pos_a IS NOT NULL AND pos_b IS NOT NULL")
def q_mums(s, d):
    two = corpus.user_strings(s, d).where("seq_id in (1, 2)")
    ix = _remember(s, (d, "mums"), lambda: SuffixIndexBuilder(PLAN, "tiled").build(two))
    return search.unique_matches(ix.nodes, ix.placed, search.leaf_paths(ix.nodes), 1, 2)


_KMERS = f"""WITH {placed_sql('dna')},
blk AS MATERIALIZED (SELECT substr(symbols, (b * 512 + 1)::INT, 517) AS t FROM (SELECT symbols, unnest(range((n + 511) // 512)) AS b FROM placed)),
sfx AS (SELECT t, unnest(range(least(512, length(t) - 5))) AS p FROM blk WHERE length(t) >= 6) SELECT substr(t, (p + 1)::INT, 6) AS kmer, count(*) AS n FROM sfx GROUP BY 1"""
query("q_kmers", _KMERS)(lambda s, d: search.kmer_counts(corpus.four_letter(s, d), 6))
query("q_subtree_frequency", f"WITH {tree_sql('evt', 12)} SELECT s AS label, depth, leaf_count AS occurrences FROM inner_nodes WHERE depth >= 3 ORDER BY occurrences DESC, s LIMIT 25")(lambda s, d: search.top_substrings(index(s, d, "evt").nodes, index(s, d, "evt").placed, 3, 25))
query("q_dup_docs", "SELECT md5(text) AS digest, count(*) AS copies, min(doc_id) AS first_id FROM documents GROUP BY text HAVING count(*) > 1")(
    lambda s, d: s.read.parquet(f"{d}/documents.parquet").groupBy(F.md5("text").alias("digest")).agg(F.count("*").alias("copies"), F.min("doc_id").alias("first_id")).where("copies > 1")
)
query("q_dup_lines", "WITH l AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) SELECT md5(line) AS digest, count(*) AS copies, count(DISTINCT doc_id) AS docs FROM l WHERE length(line) >= 20 GROUP BY line HAVING count(*) > 1")(
    lambda s, d: s.read.parquet(f"{d}/documents.parquet").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where("length(line) >= 20").groupBy(F.md5("line").alias("digest")).agg(F.count("*").alias("copies"), F.count_distinct("doc_id").alias("docs")).where("copies > 1")
)
query("q_dup_spans", f"""WITH {tree_sql('evt', 12)}, x AS (SELECT seq_id, pos AS a, pos + parent_depth AS b FROM leaves WHERE parent_depth >= 7),
m AS (SELECT *, CASE WHEN coalesce(max(b) OVER (PARTITION BY seq_id ORDER BY a, b ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), -1) < a THEN 1 ELSE 0 END AS new FROM x),
i AS (SELECT *, sum(new) OVER (PARTITION BY seq_id ORDER BY a, b ROWS UNBOUNDED PRECEDING) AS island FROM m) SELECT seq_id, min(a) AS start, max(b) AS "end" FROM i GROUP BY seq_id, island""")(
    lambda s, d: search.duplicate_spans(index(s, d, "evt").nodes, index(s, d, "evt").placed, paths_of(s, d, "evt"), 7)
)
