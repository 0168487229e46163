"""The paper's methods against brute force and against each other."""

from __future__ import annotations

import random
from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from suffixlake.operators import assemble, links, locate, search, tasks
from suffixlake.operators.construct import group_metrics, inserters
from suffixlake.operators.construct.refine import build_refine, common_lengths, doubling_ranks
from suffixlake.operators.construct.spines import Spines
from suffixlake.plans import measures, workloads
from suffixlake.plans.budget import SPLITS, BudgetPlan, estimate_cost, split
from suffixlake.plans.engine import SuffixIndexBuilder, make_reader
from suffixlake.plans.lineage import cut
from suffixlake.plans.planner import choose_method, explain_build
from suffixlake.sources import blocks, corpus
from suffixlake.sources.blocks import BroadcastReader, StoreReader, encode_text, replication_factor, windows, with_offsets, write_store

PLAN = BudgetPlan(16_384, 2 * 32 * 8, 16, 512)
COLS = ("rep", "depth", "parent_depth", "leaf_count", "is_leaf")


def brute(texts: list[str]) -> set[tuple]:
    """Nodes of the generalized tree from the definition."""
    suffixes, base = [], 0
    for k, t in enumerate(texts):
        suffixes += [(base + i, [ord(c) for c in t[i:]] + [-(10**6) + k]) for i in range(len(t))]
        base += len(t) + 1
    seen: dict[tuple, list] = {}
    for g, s in suffixes:
        for d in range(1, len(s)):
            seen.setdefault(tuple(s[:d]), []).append((g, s[d]))
    inner = {p: (min(g for g, _ in v), len(v)) for p, v in seen.items() if len({x for _, x in v}) > 1}
    up = lambda s, top: max((d for d in range(1, top) if tuple(s[:d]) in inner), default=0)
    out = {(r, len(p), up(p, len(p)), n, False) for p, (r, n) in inner.items()}
    return out | {(g, len(s), up(s, len(s)), 1, True) for g, s in suffixes}


def python_tree(texts: list[str], builder, block_len: int) -> set[tuple]:
    rows, base = [], 0
    for k, t in enumerate(texts):
        rows.append((k, t, base))
        base += len(t) + 1
    codes = encode_text(rows)
    g = np.array([b + i for _, t, b in rows for i in range(len(t))])
    stop = np.array([b + len(t) for _, t, b in rows for i in range(len(t))])
    if not len(g):
        return set()
    r = builder(g, stop, 0, BroadcastReader(codes, block_len), {}).rows(0, 0)
    return set(zip(*(r[c] for c in COLS)))


@pytest.mark.parametrize("builder", [inserters.one_pass, inserters.tiled, inserters.tiled_references, inserters.from_order])
def test_constructors_random(builder):
    rng = random.Random(8)
    for t in range(150):
        a = rng.choice([1, 2, 4])
        texts = ["".join(rng.choice("ABCD"[:a]) for _ in range(rng.randint(0, 14))) for _ in range(rng.choice([1, 1, 2, 3]))]
        if t % 4 == 0:
            texts = [x[:3] * 5 for x in texts]
        assert python_tree(texts, builder, rng.choice([2, 3, 5, 64])) == brute(texts), texts


def seqs(spark, texts):
    return spark.createDataFrame([(i, t, len(t)) for i, t in enumerate(texts)], "seq_id bigint, symbols string, n bigint")


TEXTS = ["ABRACADABRA", "ABABABABAB", "", "CADAB", "A", "été $ été"]


@pytest.mark.parametrize("method", ["one_pass", "tiled", "tiled_edges", "sorted", "refine", "whole"])
def test_builder(spark, method):
    ix = SuffixIndexBuilder(replace(PLAN, subtree_budget=2 * 32 * 4), method, with_links=True).build(seqs(spark, TEXTS))
    assert {tuple(r[c] for c in COLS) for r in ix.nodes.collect()} == brute(TEXTS)
    n = sum(map(len, TEXTS))
    assert all(r.violations == 0 for r in assemble.validate_tree(ix.nodes, n).collect())
    want = sorted(map(tuple, links.links_naive(ix.nodes, ix.placed).collect()))
    assert sorted(map(tuple, ix.links.collect())) == want
    assert len(want) == ix.nodes.where("not is_leaf").count()


def test_worked_example(spark):
    ix = SuffixIndexBuilder(replace(PLAN, subtree_budget=128), "tiled", with_links=True).build(corpus.worked_example(spark))
    inner = {(r.rep, r.depth, r.edge_start, r.edge_end) for r in ix.nodes.where("not is_leaf").collect()}
    assert inner == {(0, 3, 0, 3), (1, 2, 1, 3), (2, 1, 2, 3)}
    assert sorted(map(tuple, ix.links.collect())) == [(0, 3, 1, 2), (1, 2, 2, 1), (2, 1, 0, 0)]
    assert search.distinct_substrings(ix.nodes).first()[0] == len({"ABCABC"[i:j] for i in range(6) for j in range(i + 1, 7)})


def test_task_variants_agree(spark):
    placed = with_offsets(seqs(spark, TEXTS * 3))
    key = lambda df: sorted((r.prefix, r.at_end, r.end_seq if r.at_end else -1, r.freq) for r in df.collect())
    base = tasks.variable_prefix_tasks(placed, 6, 16)
    for other in (tasks.closed_form_tasks(placed, 6, 20), tasks.strided_prefix_tasks(placed, 6, 1, 16), tasks.strided_prefix_tasks(placed, 6, 3, 18)):
        assert key(other) == key(base)
    assert all(r.violations == 0 for r in tasks.check_cover(base, placed, 6, 4).collect())
    more, plan = tasks.tasks_for_workers(placed, replace(PLAN, subtree_budget=2 * 32 * 64), 20)
    assert more.count() >= 20 and plan.tau < 64
    rows = lambda df: sorted(map(tuple, df.collect()))
    one = rows(locate.locate_all(placed, base))
    assert one == rows(locate.locate_each(placed, base))
    assert one == sorted(x for part in locate.locate_rounds(placed, base, 5) for x in rows(part))
    assert len(one) == 3 * sum(map(len, TEXTS))
    bins = tasks.assign_bins(base, 4)
    assert locate.hand_over(locate.locate_all(placed, base), bins, 4).count() == len(one)
    assert {r.bin for r in tasks.assign_bins(base, 4, "pack").collect()} <= set(range(4))


def test_oversize_prefixes_go_to_refinement(spark):
    placed = with_offsets(seqs(spark, ["AB" * 60]))
    t = tasks.variable_prefix_tasks(placed, 6, 4)
    assert t.where("oversize").count() > 0 and choose_method(PLAN, placed, t) == "refine"
    got = {tuple(r[c] for c in COLS) for r in build_refine(placed, width=16).collect()}
    assert got == brute(["AB" * 60])


def test_rank_doubling(spark):
    texts = ["abcabc" * 6, "bca"]
    placed = with_offsets(seqs(spark, texts))
    ranks, levels = doubling_ranks(placed)
    assert len(levels) <= 8
    lcp = {r.g: r.lcp for r in common_lengths(levels).collect()}
    order = [r.g for r in ranks.orderBy("rank").collect()]
    s = [c for k, t in enumerate(texts) for c in [*map(ord, t), -100 + k]]
    assert order == sorted(range(len(s)), key=lambda i: s[i:])
    for a, b in zip(order, order[1:]):
        n = 0
        while max(a, b) + n < len(s) and s[a + n] == s[b + n]:
            n += 1
        assert lcp[b] == n


def test_block_reads_and_laws(spark):
    rng = random.Random(1)
    placed = with_offsets(seqs(spark, ["".join(rng.choice("ACGT") for _ in range(1500))])).cache()
    t = tasks.variable_prefix_tasks(placed, 10_000)
    locs = locate.locate_all(placed, t).cache()
    value = lambda b, size, m: sum(r.value for r in group_metrics(locs, make_reader(placed, size), b).where(F.col("metric") == m).collect())
    pairs = []
    for size in (300, 100, 50):
        n = -(-1501 // size)
        got = value(inserters.tiled, size, "block_pairs")
        assert got <= t.count() * n * (n + 1) / 2
        pairs.append((n, got))
    run = spark.createDataFrame([(float(a), float(b)) for a, b in pairs], "n double, reads double")
    assert 1.2 < measures.fit_power(run, "n", "reads").first()[0] < 2.4
    assert value(inserters.one_pass, 50, "reference_jumps") > 0


def test_store_reader(spark, tmp_path):
    placed = with_offsets(seqs(spark, TEXTS))
    path = write_store(placed, str(tmp_path / "blocks"), 4)
    codes = encode_text([tuple(r) for r in placed.select("seq_id", "symbols", "seq_base").collect()])
    store, cached = StoreReader(path, 4, 0), BroadcastReader(codes, 4, 2)
    assert [store.at(i) for i in range(len(codes))] == [cached.at(i) for i in range(len(codes))] == codes.tolist()
    assert store.reads == store.accesses and cached.reads < cached.accesses


def test_budget():
    for name, share in SPLITS.items():
        p = split(name, 1 << 20)
        assert p.subtree_budget + 2 * p.block_len < p.memory and 2 * (p.tau - 1) * p.node_bytes < p.subtree_budget <= 2 * p.tau * p.node_bytes
        assert abs(p.subtree_budget - (1 - share) * (1 << 20)) <= 1 and p.charged_bytes(10) > p.max_nodes(10)
    assert estimate_cost(split("30S-70T", 1 << 20), 1 << 24, 16)["pairs"] > estimate_cost(split("50S-50T", 1 << 20), 1 << 24, 16)["pairs"]
    assert replication_factor(100, 60, 4) == 2 and replication_factor(10**9, 1, 4) == 1
    assert "constructor" in explain_build(PLAN, 1000, 4)
    with pytest.raises(ValueError):
        BudgetPlan.from_split(64, 0.5)


def test_searches(spark):
    ix = SuffixIndexBuilder(PLAN, "tiled").build(seqs(spark, TEXTS))
    paths = search.leaf_paths(ix.nodes)
    pats = spark.createDataFrame([(1, "ABRA"), (2, "AB"), (3, "zz"), (4, "CADABRA"), (5, "ABRACADABRA")], "pattern_id bigint, pattern string")
    every = lambda p: [(k, i) for k, t in enumerate(TEXTS) for i in range(len(t)) if t.startswith(p, i)]
    got = {(r.pattern_id, r.seq_id, r.pos) for r in search.locate(ix.placed, ix.nodes, paths, pats).collect()}
    want = {(q, k, i) for q, p in ((1, "ABRA"), (2, "AB"), (4, "CADABRA"), (5, "ABRACADABRA")) for k, i in every(p)}
    assert got == want
    assert {(r.pattern_id, r.seq_id, r.pos) for r in search.find_set(ix.placed, pats, 3).collect()} == want
    near = {(r.seq_id, r.pos) for r in search.find_hamming(ix.placed, pats.where("pattern_id = 4"), 2).collect()}
    assert near == {(k, i) for k, t in enumerate(TEXTS) for i in range(len(t) - 6) if sum(a != b for a, b in zip(t[i : i + 7], "CADABRA")) <= 2}


def test_index_store(spark, tmp_path):
    ix = SuffixIndexBuilder(PLAN, "tiled").build(seqs(spark, TEXTS))
    for _ in range(2):
        assemble.write_index(ix.nodes, str(tmp_path / "index"), 4)
    back = assemble.read_index(spark, str(tmp_path / "index"))
    assert {tuple(r[c] for c in COLS) for r in back.collect()} == brute(TEXTS)
    assert "rep" in assemble.export_tree(ix.nodes).first()[0]


def test_table_functions(spark):
    from suffixlake.functions import text as tx

    tx.register_sql(spark)
    assert spark.sql("SELECT count(*) FROM tree_of('ABCABC')").first()[0] == 9
    assert [r.pos for r in spark.sql("SELECT * FROM find_in('AAAA', 'AA')").collect()] == [0, 1, 2]
    assert spark.sql("SELECT payload, halo FROM blocks('ABCDE', 2, 1)").count() == 3


def test_sequence_files(spark, tmp_path):
    from suffixlake.sources.sequence_format import register_sequence_source

    rng = random.Random(3)
    want = {f"s{i}": "".join(rng.choice("ACGT") for _ in range(rng.randint(0, 90))) for i in range(40)}
    with open(tmp_path / "x.fa", "w") as f:
        for k, s in want.items():
            f.write(f">{k}\n" + "".join(s[i : i + 17] + "\n" for i in range(0, len(s), 17)))
    register_sequence_source(spark)
    for size in (1 << 20, 64, 31):
        df = spark.read.format("sequence").option("rangebytes", size).load(str(tmp_path / "x.fa"))
        assert {r.name: r.symbols for r in df.collect()} == want and df.count() == len(want)


def test_streaming(spark, tmp_path, sf):
    from suffixlake.sources.tables import load
    from suffixlake.streaming import events as ev

    folder = str(tmp_path / "in")
    load(spark, sf, "events").repartition(3).write.parquet(folder)
    batch = load(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    got = ev.run_to_memory(ev.windowed_counts(ev.read_events(spark, folder, 10), "tumbling"), "counts", str(tmp_path / "c1"), "complete")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, ev.windowed_counts(batch, "tumbling").collect()))
    nxt = ev.run_to_memory(ev.next_symbol_counts(ev.read_events(spark, folder, 10)), "nxt", str(tmp_path / "c2"))
    per_user = batch.groupBy("user_id").count().collect()
    assert nxt.count() == sum(max(0, r["count"] - 2) for r in per_user)
    dd = ev.run_to_memory(ev.deduplicated(ev.read_events(spark, folder, 10)), "dd", str(tmp_path / "c3"))
    assert dd.count() == batch.count()


def test_speedup(spark):
    runs = spark.createDataFrame([(1, 8.0), (2, 5.0), (4, 4.0)], "workers int, seconds double")
    got = {r.workers: (r.speedup, r.efficiency) for r in measures.speedup(runs).collect()}
    assert got[4] == (2.0, 0.5) and got[1] == (1.0, 1.0)


def test_closed_form_keeps_suffixes_of_long_frequent_prefixes(spark):
    placed = with_offsets(spark.createDataFrame([(0, "a" * 40 + "bcb", 43)], "seq_id bigint, symbols string, n bigint"))
    rows = tasks.closed_form_tasks(placed, 6, 8).collect()
    assert sum(r.freq for r in rows) == 43
    assert [(r.prefix, r.freq, r.scan_no) for r in rows if r.oversize] == [("a" * 8, 33, 8)]
    loop = tasks.variable_prefix_tasks(placed, 6, 8)
    key = lambda r: (r.prefix, r.at_end, r.end_seq, r.freq, r.oversize, r.prefix_id)
    assert sorted(map(key, rows), key=str) == sorted(map(key, loop.collect()), key=str)


def test_size_ladder_reaches_the_whole_text(spark, tmp_path, monkeypatch):
    texts = ["w" * 60 + chr(97 + i) * 3 for i in range(24)]
    spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string").coalesce(1).write.parquet(f"{tmp_path}/documents.parquet")
    got = [(r.size, r.suffixes) for r in workloads.w_scale_size_counts(spark, str(tmp_path)).collect()]
    assert got == [(k, k * 126) for k in (1, 2, 4, 8, 16, 24)]
    monkeypatch.setattr(workloads, "PIECES", (4, 24))  # builds take longer than counts
    assert sorted({(r["size"], r.symbols) for r in workloads.w_scale_size(spark, str(tmp_path)).collect()}) == [got[2], got[5]]
    assert workloads.w_largest(spark, str(tmp_path)).first().symbols == got[5][1]


def test_searches_have_no_longest_length(spark):
    rng = random.Random(8)
    core, unit = ("".join(rng.choice("abcd") for _ in range(k)) for k in (37, 21))
    texts = ["ab" + core, core + "cd", "c" + unit + unit + "d"]
    seqs = with_offsets(spark.createDataFrame([(i, t, len(t)) for i, t in enumerate(texts)], "seq_id bigint, symbols string, n bigint"))
    assert (0, 1, 37) in [tuple(r) for r in search.overlaps(seqs, 3).collect()]
    want = {(i, p, k) for i, t in enumerate(texts) for k in range(2, len(t) // 2 + 1) for p in range(len(t) - 2 * k + 1) if t[p : p + k] == t[p + k : p + 2 * k]}
    got = [tuple(r) for r in search.tandem(seqs, min_len=2).collect()]
    assert sorted(got) == sorted(want) and (2, 1, 21) in want
    stats = {r.pos: r.longest for r in search.matching_statistics(seqs.where("seq_id = 0"), seqs.where("seq_id = 1")).collect()}
    assert stats[2] == 37


def test_block_law_reads_the_whole_text(spark, monkeypatch):
    text = "".join(random.Random(4).choice("abcde") for _ in range(2400))
    placed = with_offsets(spark.createDataFrame([(0, text, 2400)], "seq_id bigint, symbols string, n bigint"))
    monkeypatch.setattr(workloads, "fixture", lambda s, d, fx: placed)
    rows = workloads.w_block_law(spark, "").collect()
    assert [(r.block_len, r.blocks) for r in rows] == [(480, 6), (240, 11), (120, 21), (60, 41)]
    assert all(0.5 < r.pairs / r.triangle <= 1 for r in rows)


def test_bounds_on_rounds_raise(spark):
    placed = with_offsets(spark.createDataFrame([(0, "a" * 20, 20)], "seq_id bigint, symbols string, n bigint"))
    rows = [(0, d, 0, d - 1, 21 - d, False) for d in range(1, 6)] + [(g, 20 - g + 1, 0, 5, 1, True) for g in range(10)]
    nodes = spark.createDataFrame(rows, "rep bigint, depth bigint, parent_rep bigint, parent_depth bigint, leaf_count bigint, is_leaf boolean")
    for call in (lambda: search.leaf_paths(nodes, 2), lambda: links.links_by_rank(nodes, 1), lambda: build_refine(placed, max_rounds=1)):
        with pytest.raises(RuntimeError):
            call()
    assert search.leaf_paths(nodes).count() == 50


def test_sub_trees_of_one_task_are_those_built_alone():
    rng = random.Random(9)
    text = "".join(rng.choice("AB") for _ in range(300)) + "AB" * 40
    codes = encode_text([(0, text, 0)])
    groups = sorted({text[i : i + 3] for i in range(len(text) - 3)})
    at = {p: np.array([i for i in range(len(text) - 3) if text.startswith(p, i)]) for p in groups}
    pid = np.concatenate([np.full(len(at[p]), k) for k, p in enumerate(groups)])
    g = np.concatenate([at[p] for p in groups])
    for size in (7, 64):
        for tiles in (True, False):
            one = Spines(pid, g, np.full(len(g), len(text)), np.full(len(g), 3)).build(BroadcastReader(codes, size), {}, tiles).columns()
            got = set(zip(*(one[c].tolist() for c in ("prefix_id", *COLS))))
            want = set()
            for k, p in enumerate(groups):
                r = inserters.one_pass(at[p], np.full(len(at[p]), len(text)), 3, BroadcastReader(codes, size), {}).rows(k, 3)
                want |= set(zip(*(r[c] for c in ("prefix_id", *COLS))))
            assert got == want


def test_links_in_small_loads(spark):
    ix = SuffixIndexBuilder(PLAN, "tiled", with_links=True, stride=3, workers=4).build(seqs(spark, TEXTS * 2))
    loads = links.piece_loads(links.find_link_tasks(ix.nodes, ix.locs), 2)
    assert loads.agg(F.max("load")).first()[0] > 0
    small = links.resolve_links(ix.nodes, ix.locs, ix.tasks, ix.top, load_leaves=2)
    assert sorted(map(tuple, small.collect())) == sorted(map(tuple, ix.links.collect())) == sorted(map(tuple, links.links_naive(ix.nodes, ix.placed).collect()))


def test_strided_builds_have_a_task_for_each_worker(spark):
    ix = SuffixIndexBuilder(replace(PLAN, subtree_budget=2 * 32 * 64), "tiled", stride=3, workers=25).build(seqs(spark, TEXTS * 3))
    assert ix.tasks.count() >= 25


def test_limits_of_baselines_and_tasks_raise(spark, monkeypatch):
    from suffixlake.operators import construct

    ix = SuffixIndexBuilder(PLAN, "tiled").build(seqs(spark, TEXTS))
    monkeypatch.setattr(construct, "MOST_ROWS", 3)
    monkeypatch.setattr(locate, "MOST_LOOKS", 3)
    for call in (lambda: construct.build_groups(ix.locs, make_reader(ix.placed, 16), inserters.tiled), lambda: links.links_naive(ix.nodes, ix.placed, 3), lambda: locate.locate_each(ix.placed, ix.tasks)):
        with pytest.raises(ValueError):
            call()


def test_offsets_of_clustered_ids(spark):
    ids = [10**12 + i for i in range(30)] + [3, -7]
    rows = [(i, "x" * (i % 5), i % 5) for i in ids]
    got = {r.seq_id: r.seq_base for r in with_offsets(spark.createDataFrame(rows, "seq_id bigint, symbols string, n bigint")).collect()}
    want, base = {}, 0
    for i, _, n in sorted(rows):
        want[i], base = base, base + n + 1
    assert got == want
    with pytest.raises(ValueError):
        with_offsets(spark.createDataFrame([(1, "a", 1), (1, "b", 1)], "seq_id bigint, symbols string, n bigint"))


def test_periodic_document(spark, tmp_path):
    text = "one two three " * 90
    spark.createDataFrame([(0, " ".join(f"w{i}" for i in range(300))), (1, text)], "doc_id bigint, text string").write.parquet(f"{tmp_path}/documents.parquet")
    rows = {r.method: r for r in workloads.w_periodic_document(spark, str(tmp_path)).collect()}
    assert rows["insertion"].longest == rows["doubling"].longest == len(text) - 14
    assert rows["insertion"].suffixes == len(text) and rows["insertion"].steps > 500 and rows["doubling"].steps <= 13


def test_repeats_and_labels_of_any_length(spark, monkeypatch):
    rng = random.Random(23)
    core = "".join(rng.choice("ab") for _ in range(70))
    texts = ["", core + "c" + core[:40], "b" + core, "aé€a" * 9, "x", core[5:60] * 2]
    ix = SuffixIndexBuilder(PLAN, "tiled").build(seqs(spark, texts))
    subs: dict[str, list[tuple[int, int]]] = {}
    for k, t in enumerate(texts):
        for i in range(len(t)):
            for j in range(i + 1, len(t) + 1):
                subs.setdefault(t[i:j], []).append((k, i))
    nxt = lambda s: {texts[k][i + len(s) : i + len(s) + 1] or ("end", k) for k, i in subs[s]}
    prv = lambda s: {texts[k][i - 1] if i else ("start", k, i) for k, i in subs[s]}
    nodes = {s for s in subs if len(nxt(s)) > 1}
    monkeypatch.setattr(search, "leaf_paths", None)  # a row per leaf and height is not needed
    monkeypatch.setattr(search, "spelled", lambda spans, placed: blocks.spelled(spans, placed, 16))  # labels longer than a block
    want = {"all": nodes, "maximal": {s for s in nodes if len(prv(s)) > 1}}
    heads = {s[:k] for s in nodes for k in range(1, len(s))}
    want["supermaximal"] = {s for s in nodes if s not in heads and len(prv(s)) == len(subs[s])}
    for kind, labels in want.items():
        got = sorted(map(tuple, search.repeats(ix.nodes, ix.placed, 3, kind=kind).collect()))
        assert got == sorted((s, len(s), len(subs[s])) for s in labels if len(s) >= 3), kind
    got = [tuple(r) for r in search.top_substrings(ix.nodes, ix.placed, 3, 7).collect()]
    assert got == sorted(((s, len(s), len(subs[s])) for s in nodes if len(s) >= 3), key=lambda r: (-r[2], r[0]))[:7]


def test_naive_links_cut_labels_out_of_blocks(spark, monkeypatch):
    rng = random.Random(5)
    core = "".join(rng.choice("abc") for _ in range(60))
    ix = SuffixIndexBuilder(PLAN, "tiled", with_links=True).build(seqs(spark, [core + "b" + core, core[3:50], "c"]))
    monkeypatch.setattr(links, "spelled", lambda spans, placed: blocks.spelled(spans, placed, 16))  # labels longer than a block
    got = sorted(map(tuple, links.links_naive(ix.nodes, ix.placed).collect()))
    assert got == sorted(map(tuple, ix.links.collect())) and max(r[1] for r in got) == 60


def test_strings_of_events_are_in_order(spark, tmp_path):
    rng = random.Random(2)
    rows = [(rng.randrange(40), i, rng.choice(["view", "click", None])) for i in rng.sample(range(500), 300)]
    spark.createDataFrame(rows, "ts bigint, event_id bigint, event_type string").repartition(5).write.parquet(f"{tmp_path}/events.parquet")
    got = corpus.events_string(spark, str(tmp_path)).collect()
    assert [r.symbols for r in got] == ["".join(t[0] for _, _, t in sorted(rows, key=lambda r: r[:2]) if t)]
    spark.read.parquet(f"{tmp_path}/events.parquet").limit(0).write.parquet(f"{tmp_path}/none/events.parquet")
    assert corpus.events_string(spark, f"{tmp_path}/none").count() == 0


def test_texts_of_one_file_are_dealt_out(spark):
    """Windows of texts that were read by one task are cut by several."""
    seqs = spark.range(64).select(F.col("id").alias("seq_id"), F.expr("concat_ws('', transform(sequence(1, 2000), x -> sha2(cast(id * 2000 + x as string), 256)))").alias("symbols"), F.lit(128_000).cast("bigint").alias("n")).coalesce(1)
    placed = cut(with_offsets(seqs))
    tasks_ = windows(placed, 4).groupBy(F.spark_partition_id()).agg(F.count("*").alias("n")).agg(F.count("*"), F.sum("n"), F.max("n")).first()
    assert tasks_[0] >= 3 and tasks_[1] == 64 * 128_000 and tasks_[2] < tasks_[1] / 2


def test_locations_by_walks_equal_locations_by_joins(spark, monkeypatch):
    texts = ["abcabcab", "", "a", "aaaaaaaaaaaa", "\U0001f600b\U0001f600ba", "été中文été", "xyz" * 50, "ab" * 30]
    placed = with_offsets(seqs(spark, texts)).cache()
    rows = lambda df: sorted(map(tuple, df.collect()))
    t = cut(tasks.strided_prefix_tasks(placed, 4, 20, 40))
    whole = rows(locate.locate_joined(placed, t))
    assert len(whole) == sum(map(len, texts))
    monkeypatch.setattr(locate, "BLOCK", 7)  # texts of many blocks
    assert rows(locate.locate_all(placed, t)) == whole
    monkeypatch.setattr(locate.PrefixTree, "CELLS", 0)  # moves looked up in order
    assert rows(locate.locate_all(placed, t)) == whole
    monkeypatch.setattr(locate, "BROADCAST_ROWS", 1)  # too many tasks to hold
    assert rows(locate.locate_all(placed, t)) == whole


def test_long_common_stretches_take_few_slices(spark):
    from suffixlake.operators.construct.spines import tiled, tiled_references
    from suffixlake.sources.blocks import BroadcastReader, encode_text

    rng = np.random.default_rng(5)
    body = "".join("ACGT"[k] for k in rng.integers(0, 4, 20_000))
    codes = encode_text([(0, body + "A", 0), (1, body + "C", 20_002)])
    g, stop = np.array([0, 20_002]), np.array([20_001, 40_003])

    class Counting(BroadcastReader):
        gathered = 0

        def gather(self, where):
            self.gathered += 1
            return super().gather(where)

    reader = Counting(codes, len(codes))
    built = tiled_references(g, stop, 0, reader, {})
    assert built.left.tolist() == [-1, 20_000]
    assert reader.gathered < 100  # slices of 16 symbols alone would be 1,251
    for block in (100, 4096, len(codes)):
        assert tiled(g, stop, 0, BroadcastReader(codes, block), {}).left.tolist() == [-1, 20_000]


def test_builder_reads_a_broadcast_text_as_one_block(spark, monkeypatch):
    from suffixlake.plans import engine

    made = []
    real = engine.build_groups
    monkeypatch.setattr(engine, "build_groups", lambda locs, reader, builder: made.append(reader()) or real(locs, reader, builder))
    ix = SuffixIndexBuilder(replace(PLAN, block_len=8), "tiled", stride=6).build(seqs(spark, ["abracadabra", "banana"]))
    assert made[0].block_len >= 19 and len(made[0].get(0)) == 19
    assert {(r.rep, r.depth, r.parent_depth, r.leaf_count, r.is_leaf) for r in ix.nodes.collect()} == brute(["abracadabra", "banana"])


def test_nested_texts_are_counted_in_one_pass(spark, monkeypatch):
    placed = cut(with_offsets(seqs(spark, ["abcabcab", "", "a", "aaaaaaaa", "bananabanana", "zz", "abcabc"])))
    bounds = (0, 2, 4, 7)  # an empty text first
    piece = F.when(F.col("seq_id") < 0, 0).when(F.col("seq_id") < 2, 1).when(F.col("seq_id") < 4, 2).otherwise(3)
    alone = [tuple(tasks.strided_prefix_tasks(placed.where(F.col("seq_id") < b), 3, 3, 6).agg(F.count("*"), F.max("freq")).first()) for b in bounds]
    passes, real = [], tasks.windows
    monkeypatch.setattr(tasks, "windows", lambda *a: passes.append(a[1]) or real(*a))
    assert tasks.nested_task_counts(placed, piece, 4, 3, 3, 6) == alone
    assert passes == [3, 6]  # not once more for every text
