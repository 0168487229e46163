"""Operators of ``suffixlake.llm`` against brute force, with nulls, empties, ties, repeats and clashing names."""

import hashlib
import random
import time
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

pytest.importorskip("suffixlake.llm")
from suffixlake.llm import boosting, bpe, components, html_text, learned_partitions, licenses, lines, mixing, mtree, quality, resemblance, shared, simhash, substrings  # noqa: E402
from suffixlake.llm.components import connected_components  # noqa: E402
from suffixlake.llm.suffix_arrays import permuted_lcp, suffix_array  # noqa: E402

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint, _text string, rate double"


def docs(spark, texts, ids=None, sources=None):
    rows = [(ids[i] if ids else i, t, "en", sources[i] if sources else "s", len(t or ""), "clash", 0.5) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS)


def words(rng, n):
    return " ".join("".join(rng.choice("abcdeé") for _ in range(rng.randint(1, 6))) for _ in range(n))


# --- suffix arrays and repeated substrings ------------------------------------------------------------------------------

def test_suffix_array_and_lcp():
    rng = np.random.default_rng(3)
    for t in range(400):
        n, k = int(rng.integers(0, 70)), int(rng.integers(1, 5))
        s = rng.integers(0, k, n).astype(np.uint8)
        if t % 3 == 0 and n:
            s = np.tile(s[: max(1, n // 6)], 7)
        b = s.tobytes()
        ref = sorted(range(len(b)), key=lambda i: b[i:])
        sa = suffix_array(s)
        assert sa.tolist() == ref
        if not len(b):
            continue
        plcp, phi = permuted_lcp(s, sa)
        for a, c in zip(ref, ref[1:]):
            m = 0
            while max(a, c) + m < len(b) and b[a + m] == b[c + m]:
                m += 1
            assert (plcp[c], phi[c]) == (m, a)


def test_suffix_array_of_large_alphabet():
    rng = np.random.default_rng(4)
    for n in (1, 2, 50, 500):
        s = np.tile(rng.integers(0, 5000, n), 3)
        x = s.tolist()
        assert suffix_array(s).tolist() == sorted(range(len(x)), key=lambda i: x[i:])


def brute_repeats(texts, length):
    seen = Counter(t.encode()[i : i + length] for t in texts for i in range(len(t.encode()) - length + 1))
    out = []
    for t in texts:
        b = t.encode()
        gone = bytearray(len(b))
        for i in range(len(b) - length + 1):
            if seen[b[i : i + length]] > 1:
                gone[i : i + length] = b"\1" * length
        out.append((len(b), bytes(x for x, g in zip(b, gone) if not g)))
    return out


@pytest.mark.parametrize("hot", [1000, 1])
def test_repeated_substrings(spark, hot):
    rng = random.Random(5)
    passage = words(rng, 60)
    texts = [words(rng, rng.randint(0, 60)) for _ in range(30)]
    texts += [words(rng, 5) + passage[i : i + 150] + words(rng, 5) for i in range(0, 60, 7)]
    texts += ["x" * 300, "ab" * 100, passage, passage, "", None, words(rng, 2000)]
    want = brute_repeats([t or "" for t in texts], 48)
    got = substrings.remove_repeats(docs(spark, texts), length=48, anchor=16, hot=hot).collect()
    assert len(got) == len(texts)
    for r in got:
        assert (r.n_bytes, bytes(r.kept)) == want[r.doc_id]
        assert r.n_bytes - sum(s.end - s.start for s in r.spans) == len(r.kept)


def test_repeated_rows_and_null_ids(spark):
    t = words(random.Random(1), 80)
    got = substrings.remove_repeats(docs(spark, [t, t, None, "short"], ids=[1, 1, None, None]), length=48, anchor=16).collect()
    assert sorted(len(r.kept) for r in got) == [0, 0, 0, 5]
    assert substrings.remove_repeats(docs(spark, []), length=48, anchor=16).count() == 0


def test_long_text_and_shared_core(spark):
    """A text over the size that is hashed at once, and one passage in thousands of contexts of its own."""
    rng = random.Random(6)
    long = "".join(rng.choice("abcdefgh") for _ in range(substrings.PIECE + 3000))
    cut = substrings.PIECE - 150
    passage = "".join(rng.choice("xyzuvw ") for _ in range(90))
    own = ["".join(rng.choice("klmnop") for _ in range(60)) for _ in range(3000)]
    texts = [long, "head " + long[cut : cut + 400] + " tail", *(f"{i:05d}{w}{passage}{w[::-1]}{i:05d}" for i, w in enumerate(own))]
    want = brute_repeats(texts, 64)
    got = substrings.remove_repeats(docs(spark, texts), length=64, anchor=16, hot=500).collect()
    assert [(r.n_bytes, bytes(r.kept)) for r in sorted(got, key=lambda r: r.doc_id)] == want


def test_changed_input_is_an_error(spark):
    t = [words(random.Random(i), 80) for i in range(4)]
    one, two = docs(spark, t), docs(spark, [x + "!" for x in t])
    kind = one.schema["doc_id"].dataType
    places = substrings.repeated_places(one.select(F.col("doc_id").alias("i"), F.col("text").alias("body")), kind, 48, 16, 1000)
    assert places.where("place < 0").count() >= 1
    assert set(r.chunk for r in substrings._blobs(two.select("doc_id", "text"), kind, True).collect()).isdisjoint(r.chunk for r in places.collect())


# --- fingerprints ---------------------------------------------------------------------------------------------------------

def brute_fingerprint(text, width):
    lower = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    w = [x for x in __import__("re").split("[\x20\x09-\x0d]+", lower) if x]
    if not w:
        return 0
    sh = [" ".join(w[i : i + width]) for i in range(len(w) - width + 1)] or [" ".join(w)]
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in sh]
    out = sum(1 << b for b in range(64) if sum(x >> b & 1 for x in h) * 2 > len(h))
    return out - (1 << 64) if out >> 63 else out


@pytest.mark.parametrize("tile", [4096, 4])
def test_fingerprint_links(spark, tile):
    rng = random.Random(2)
    base = [rng.getrandbits(64) for _ in range(12)]
    fps = set(base)
    for b in base[:6]:
        for _ in range(20):
            x = b
            for k in rng.sample(range(64), rng.randint(1, 5)):
                x ^= 1 << k
            fps.add(x)
    fps = sorted(x - (1 << 64) if x >> 63 else x for x in fps)
    df = spark.createDataFrame([(x,) for x in fps], "fp bigint")
    parent = {x: x for x in fps}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in enumerate(fps):
        for b in fps[:i]:
            if bin((a ^ b) & (1 << 64) - 1).count("1") <= 4:
                parent[find(a)] = find(b)
    want = {frozenset(x for x in fps if find(x) == r) for r in {find(x) for x in fps}}
    for g in (1, 2):
        roots = connected_components(simhash.fingerprint_links(df, 4, tile=tile, g=g), "a", "b").collect()
        own = defaultdict(set)
        for r in roots:
            own[r.root].add(r.vertex)
        alone = {frozenset([x]) for x in fps} - {frozenset([v]) for s in own.values() for v in s}
        assert {frozenset(s) for s in own.values()} | alone == want


def test_near_duplicates(spark):
    rng = random.Random(7)
    long = words(rng, 300)
    texts = [long, long.replace("a", "A"), long + " end", words(rng, 200), "", None, " \t", "one two", "ONE  two", words(rng, 100)]
    got = {r.doc_id: r for r in simhash.near_duplicate_components(docs(spark, texts)).collect()}
    assert [got[i].fp for i in range(len(texts))] == [brute_fingerprint(t, 4) for t in texts]
    assert [got[i].component_id for i in (0, 1, 3, 4, 5, 6, 7, 8)] == [0, 0, 3, 4, 4, 4, 7, 7]
    assert simhash.near_duplicate_components(docs(spark, [])).count() == 0


# --- byte-level BPE ----------------------------------------------------------------------------------------------------

def test_bpe_equals_library(spark):
    tiktoken, public = pytest.importorskip("tiktoken"), pytest.importorskip("suffixlake._tokenizer_assets")
    path = public.path("byte_bpe_50k.tiktoken")
    enc = tiktoken.Encoding("own", pat_str=public.PATTERN, mergeable_ranks=bpe.read_ranks(path), special_tokens={})
    rng = random.Random(3)
    texts = ["Hello  world's\n\n  12345 été!!", "", None, "a" * 700, "<|endoftext|>", " ", "\U0001f600 ünï " * 30, words(rng, 500), words(rng, 500), "x\r\n\ty"]
    df = docs(spark, texts, ids=[0, 1, 2, 3, 4, 5, 6, 7, 7, None]).withColumn("n", F.lit(1))
    got = bpe.decode(bpe.encode(df.repartition(3), path, public.PATTERN, chunk_chars=1500), path).collect()
    assert sorted(map(str, got)) == sorted(map(str, bpe.encode(df.repartition(3), path, public.PATTERN, chunk_chars=1500, decoded_col="decoded").collect()))
    assert len(got) == len(texts)
    assert sorted((r.doc_id if r.doc_id is not None else -1, bpe.unpack_ids(r.ids)) for r in got) == sorted((i if i is not None else -1, enc.encode_ordinary(t or "")) for i, t in zip([0, 1, 2, 3, 4, 5, 6, 7, 7, None], texts))
    assert Counter(bytes(r.decoded) for r in got) == Counter((t or "").encode() for t in texts)
    assert bpe.encode(docs(spark, []), path, public.PATTERN).count() == 0


def test_ascii_texts_have_the_same_pre_tokens():
    import regex

    public = pytest.importorskip("suffixlake._tokenizer_assets")
    plain, find, rng = bpe.ascii_pattern(public.PATTERN), bpe.finder(public.PATTERN), random.Random(61)
    assert plain and "p{" not in plain
    every, some = [chr(c) for c in range(128)], list("ab '  \t\n\x0b\x1c\x1f7!sdmtlvre")
    texts = ["", *every, "it's we'll 'S", "trailing  \n ", "é'll  ok", "x\u00a0 y \x85z"]
    texts += ["".join(rng.choices(chars, k=rng.randint(1, 40))) for chars in (every, some) for _ in range(3000)]
    want = regex.compile(public.PATTERN)
    assert all(find(t) == want.findall(t) for t in texts)
    assert [bpe.ascii_pattern(p) for p in (r"\p{Lu}+", r"\w+", r"[^\S\n]", r"(?i:a)", r"[[a]b]")] == [None] * 5
    assert bpe.finder(r"\p{Lu}+")("aBÉ c") == ["BÉ"]


def test_merges_of_long_words():
    tiktoken, public = pytest.importorskip("tiktoken"), pytest.importorskip("suffixlake._tokenizer_assets")
    ranks = bpe.read_ranks(public.path("byte_bpe_50k.tiktoken"))
    enc = tiktoken.Encoding("own", pat_str=public.PATTERN, mergeable_ranks=ranks, special_tokens={})
    rng, merge = random.Random(1), bpe.MergeTable(ranks)
    for w in ["a" * 500, "ab" * 300, "the" * 100, "é" * 200, "".join(rng.choice("etaoins") for _ in range(2000))]:
        assert merge.encode(w.encode()) == enc._encode_single_piece(w)


# --- mixing and lines -------------------------------------------------------------------------------------------------

def test_mixing_rates(spark):
    rows = [f"t{i}" for i in range(3000)]
    src = ["big" if i % 3 else "small" for i in range(3000)]
    out = mixing.mix_to_weights(docs(spark, rows, sources=src), shares={"big": 1.0, "small": 3.0, "none": 9.0}, copy_col="copy")
    n = {r.source: r["count"] for r in out.groupBy("source").count().collect()}
    total = 3000 * 4 / 13 + 0
    assert abs(n["big"] - 3000 * 1 / 4) < 120 and abs(n["small"] - 3000 * 3 / 4) < 200, (n, total)
    again = mixing.mix_to_weights(docs(spark, rows, sources=src).repartition(7), shares={"big": 1.0, "small": 3.0, "none": 9.0}, copy_col="copy")
    assert sorted((r.doc_id, r["copy"]) for r in out.collect()) == sorted((r.doc_id, r["copy"]) for r in again.collect())
    assert mixing.mix_to_weights(docs(spark, [])).count() == 0
    assert mixing.mix_to_weights(docs(spark, ["a", None], ids=[None, None], sources=[None, None])).columns == docs(spark, []).columns


def test_mixing_large_rates(spark):
    """A source of two rows with half of all weight: thousands of copies of each, none cut off."""
    rows = ["t"] * 8000 + ["rare"] * 2
    src = ["big"] * 8000 + ["tiny"] * 2
    out = mixing.mix_to_weights(docs(spark, rows, sources=src), shares={"big": 1.0, "tiny": 1.0}, copy_col="copy")
    got = {r.doc_id: (r.n, r.top) for r in out.where("source = 'tiny'").groupBy("doc_id").agg(F.count("*").alias("n"), F.max("copy").alias("top")).collect()}
    assert len(got) == 2 and all(n == top and abs(n - 8002 / 4) < 5 * (8002 / 4) ** 0.5 for n, top in got.values())


def test_clashing_names(spark):
    d = docs(spark, ["menu\na", "menu\nb", "menu\nc", "d"]).withColumn("copy_no", F.lit("x")).withColumn("N_Lines", F.lit("y"))
    out = mixing.mix_to_weights(d, copy_col="copy_no")
    assert sorted(out.columns) == sorted(d.columns) and dict(out.dtypes)["copy_no"] == "int"
    got = lines.drop_boilerplate(d, ratio=0.4, counts=True)
    assert [c for c in got.columns if c.lower() == "n_lines"] == ["n_lines"]
    assert sorted(r.n_lines for r in got.select("n_lines").collect()) == [1, 2, 2, 2]


def test_poisson_inverse(spark):
    rates = [0.3, 1.0, 2.5]
    df = spark.range(20000).withColumn("u", mixing.hashed_uniform(F.col("id"), F.lit(1)))
    for r in rates:
        got = df.select(mixing.poisson_inverse(F.col("u"), F.lit(r), 64).alias("k")).agg(F.avg("k"), F.variance("k")).first()
        assert abs(got[0] - r) < 0.05 and abs(got[1] - r) < 0.12


def test_line_dedup(spark):
    texts = ["menu\nfirst\nmenu", "menu \nsecond", " menu\nthird\n\nfoot", "fourth", None, "", "menu"]
    src = ["a", "a", "a", "a", "a", "a", "b"]
    got = {r.doc_id: r for r in lines.drop_boilerplate(docs(spark, texts, sources=src), ratio=0.4, counts=True).collect()}
    assert [got[i].text for i in range(7)] == ["first", "second", "third\n\nfoot", "fourth", None, "", "menu"]
    assert got[0].n_dropped == 2 and got[4].n_lines == 0
    assert lines.drop_boilerplate(docs(spark, [])).count() == 0
    assert lines.drop_boilerplate(docs(spark, texts, sources=[None] * 7)).count() == 7


# --- licences -------------------------------------------------------------------------------------------------------------

def test_license_scan(spark):
    t = licenses.TEMPLATES
    files = [
        ("/p/LICENSE", t["MIT"]), ("/p/a.txt", "some words\nand more"), ("/p/sub/b.txt", "nothing here"), ("/p/sub/c.txt", " ".join(f"word{i}" for i in range(40)) + "\n" + t["Apache-2.0"]),
        ("/p/sub/deep/COPYING", t["GPL-3.0"]), ("/p/sub/deep/d.txt", None), ("/q/e.txt", "the of and"), (None, t["MIT"]), ("/p/a.txt", "some words\nand more"), ("noslash", ""),
    ]
    df = spark.createDataFrame([(p, x, "clash") for p, x in files], "path string, text string, license string").withColumnRenamed("license", "_dir2")
    got = [(r.path, r.own_license, r.license, r.license_from) for r in licenses.scan_licenses(df).collect()]
    want = [
        ("/p/LICENSE", "MIT", "MIT", "own"), ("/p/a.txt", None, "MIT", "/p"), ("/p/sub/b.txt", None, "MIT", "/p"), ("/p/sub/c.txt", "Apache-2.0", "Apache-2.0", "own"),
        ("/p/sub/deep/COPYING", "GPL-3.0", "GPL-3.0", "own"), ("/p/sub/deep/d.txt", None, "GPL-3.0", "/p/sub/deep"), ("/q/e.txt", None, None, None), (None, "MIT", "MIT", "own"), ("/p/a.txt", None, "MIT", "/p"), ("noslash", None, None, None),
    ]
    assert Counter(got) == Counter(want)
    assert licenses.scan_licenses(df.limit(0)).count() == 0


def test_license_headers_in_context(spark):
    """Notices among other sentences and wrapped over lines are found; the words of a notice in other company are not."""
    prose = " ".join(f"word{i} of the" for i in range(30))
    files = [
        ("/a/one.py", "Copyright (c) 2021 Jane Doe. Released under the MIT License.\n" + prose), ("/a/two.py", "This work is licensed under the\nGNU General Public License,\nversion 3.\n\n" + prose),
        ("/a/three.py", prose + " the license of the public version " + prose), ("/a/b/c/LICENSE", "Licensed under the\nApache License,\nVersion 2.0."), ("/a/b/c/d/e.py", prose), ("/a/b/f.py", prose),
    ]
    files += [(f"/more/{i}.txt", f"{prose} own{i}") for i in range(200)]
    got = {r.path: (r.own_license, r.license, r.license_from) for r in licenses.scan_licenses(spark.createDataFrame(files, "path string, text string")).collect()}
    assert got["/a/one.py"] == ("MIT", "MIT", "own") and got["/a/two.py"] == ("GPL-3.0", "GPL-3.0", "own")
    assert got["/a/three.py"] == (None, None, None) and got["/a/b/f.py"] == (None, None, None)
    assert got["/a/b/c/LICENSE"][0] == "Apache-2.0" and got["/a/b/c/d/e.py"] == (None, "Apache-2.0", "/a/b/c")


def test_license_scores_are_tf_idf(spark):
    """Cosines of a unit equal a direct computation with counts of terms and of files over all files."""
    import math
    import re

    texts = ["License license MIT released", "the MIT License", "released under water", "other words the the"]
    got = licenses.scan_licenses(spark.createDataFrame([(f"/{i}", t) for i, t in enumerate(texts)], "path string, text string"), templates={"T": "Released under the MIT License license."}, threshold=0.3)
    bags = [Counter(re.findall("[a-z0-9]+", t.lower())) for t in texts]
    idf = lambda w: math.log((1 + len(texts)) / (1 + sum(w in b for b in bags))) + 1
    t = {w: n * idf(w) for w, n in Counter("released under the mit license license".split()).items()}
    norm = lambda v: math.sqrt(sum(x * x for x in v.values()))
    want = {}
    for i, b in enumerate(bags):
        v = {w: n * idf(w) for w, n in b.items()}
        want[f"/{i}"] = sum(v[w] * t[w] for w in v if w in t) / norm(v) / norm(t)
    for r in got.collect():
        if want[r.path] >= 0.3:
            assert r.own_license == "T" and abs(r.own_cosine - want[r.path]) < 1e-9
        else:
            assert r.own_license is None



# --- quality --------------------------------------------------------------------------------------------------------------

def test_quality(spark, sf):
    d, lab = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    odd = docs(spark, [None, "", "x"], ids=[None, 9_000_001, 9_000_001]).select(*d.columns)
    s = quality.score_quality(d.unionByName(odd), lab)
    assert s.count() == d.count() + 3
    assert s.where("score is null or score < 0 or score > 1").count() == 0
    both = s.join(lab, "doc_id").where("held_out").toPandas()
    assert ((both.score >= 0.3) == (both.quality == 1)).mean() > 0.8
    assert s.where("doc_id is not null and held_out <> (crc32(cast(doc_id as string)) % 5 = 0)").count() == 0
    kept = quality.keep_good(d, lab)
    assert kept.columns == d.columns and kept.count() <= d.count()
    assert quality.score_quality(d.limit(0), lab).count() == 0


def plain_tokens(text):
    import re
    import zlib

    bucket = lambda t: zlib.crc32(t.encode()) % (quality.BUCKETS - 8) + 8
    out, before = [], ""
    for w in (text or "").split():
        for m in re.finditer(r"[^\W\d_]+|\d+|([^\w\s])\1*|_+", w):
            t = m.group()
            if t[0].isalpha():
                out += [bucket(t.lower())] + ([1] if len(t) > 1 and t.isupper() else [2] if t[0].isupper() else [])
            else:
                out.append(bucket(f"0{min(len(t), 6)}" if t[0].isdigit() else f"{t[0]}{min(len(t), 4)}"))
        out += [3] if w == before else []
        before = w
    return out


def test_quality_is_the_plain_model(spark):
    """Word vectors, pooling and scores against loops over tokens and a forward pass written out."""
    rng = random.Random(21)
    texts = [words(rng, rng.randint(1, 40)) + rng.choice([" End.", " END!!! 12 12", " a_b x,y"]) for _ in range(60)] + [None, "", "same same Same", "same same Same"]
    d = docs(spark, texts, ids=[*range(62), 62, 62])
    lab = spark.createDataFrame([(i, i % 2) for i in range(0, 63)], "doc_id bigint, quality int")
    index, total = quality.index_vectors().astype(float), np.zeros((quality.BUCKETS, quality.DIM))
    for t in map(plain_tokens, texts):
        for i, x in enumerate(t):
            for j in (i - 2, i - 1, i + 1, i + 2):
                if 0 <= j < len(t):
                    total[x] += index[t[j]]
    total /= np.maximum(np.linalg.norm(total, axis=1, keepdims=True), 1e-9)
    matrix = np.concatenate([total, index / 2], axis=1)
    got = quality.word_matrix(d)
    assert np.allclose(got, matrix, atol=1e-6)
    for t in texts:
        toks, want = plain_tokens(t), np.zeros(matrix.shape[1] + 5)
        if toks:
            want[:-5] = np.mean([matrix[x] for x in toks], axis=0)
            want[-5:] = [*(toks.count(k) / len(toks) for k in (1, 2, 3)), np.log1p(len(toks)) / 5, len(set(toks)) / len(toks)]
        assert np.allclose(quality.pooled(t, got, {}), want, atol=1e-5)
    rows = [(quality.pooled(texts[i], got, {}).tobytes(), float(i % 2)) for i in [*range(62), 62] if __import__("zlib").crc32(str(i).encode()) % 5]
    if __import__("zlib").crc32(b"62") % 5:
        rows.append(rows[-1])  # two rows of one id
    rows.sort()
    net = quality.fit_network(np.array([np.frombuffer(a, np.float32) for a, _ in rows]), np.array([b for _, b in rows]))
    for r in quality.score_quality(d, lab, keep=("text",)).collect():
        x = (quality.pooled(r.text, got, {}) - net.mean) / net.scale
        z = sum(np.tanh(x @ net.w1[:, k] + net.b1[k]) * net.w2[k] for k in range(len(net.b1))) + net.b2
        assert abs(r.score - 1 / (1 + np.exp(-z / net.temperature))) < 1e-6 and r.predicted == int(r.score >= 0.3)


# --- vectors --------------------------------------------------------------------------------------------------------------

def vectors(spark, n, dim, seed, extra=()):
    rng = np.random.default_rng(seed)
    x = rng.normal(size=(n, dim)).astype(np.float32)
    x[n // 2 : n // 2 + n // 4] = x[0]
    rows = [(i, [float(v) for v in x[i]], 0) for i in range(n)] + list(extra)
    return spark.createDataFrame(rows, "vec_id bigint, embedding array<float>, label int")


BAD = [(100_000, None, 1), (100_020, [1.0, None], 1), (100_040, [float("nan")] * 6, 1), (None, [1.0] * 6, 1), (100_060, [float("inf")] * 6, 1)]


def top(x, ids, q, own, k):
    s = [(-(q @ v), i) for v, i in zip(x, ids) if i != own]
    return [(i, -a) for a, i in sorted(s)[:k]]


def test_exact_top_k(spark):
    df = vectors(spark, 400, 6, 1, BAD)
    got = defaultdict(list)
    for r in mtree.exact_top_k(df, F.col("vec_id") % 20 == 0, k=7, shard_rows=64, query_rows=8).orderBy("query_id", "rank").collect():
        got[r.query_id].append((r.vec_id, r.score))
    rows = [(r.vec_id, np.floor(64 * np.array(r.embedding, float))) for r in df.where("vec_id < 400").collect()]
    x, ids = [v for _, v in rows], [i for i, _ in rows]
    assert set(got) == {i for i in ids if i % 20 == 0}
    for i, v in rows:
        if i % 20 == 0:
            assert got[i] == [(a, int(b)) for a, b in top(x, ids, v, i, 7)]
    assert mtree.exact_top_k(df.limit(0), F.col("vec_id") % 20 == 0).count() == 0


def test_tree_pages():
    rng = np.random.default_rng(5)
    old = mtree.LEAF
    mtree.LEAF = 8
    try:
        for big in (1, 1 << 30):
            x = rng.integers(-9, 9, (300, 5)).astype(float) * big
            x[100:180] = x[0]
            ids = rng.permutation(300)
            tree = mtree.MTree.load(mtree.MTree(ids, mtree._exact(x)).dump())
            for i in range(0, 300, 17):
                q = [int(v) for v in x[i]]
                want = sorted((-sum(a * int(b) for a, b in zip(q, v)), int(j)) for v, j in zip(x, ids) if j != ids[i])[:9]
                assert tree.search(mtree._exact(x)[i], int(ids[i]), 9) == [(-s, j) for s, j in want]
    finally:
        mtree.LEAF = old


def test_learned_partitions(spark):
    df = vectors(spark, 600, 6, 2, [*BAD, (100_080, [0.0] * 6, 1)])
    got = defaultdict(list)
    for r in learned_partitions.approximate_top_k(df, F.col("vec_id") % 20 == 0, k=10, part_rows=50, sample=300, block_rows=50, query_rows=8).orderBy("query_id", "rank").collect():
        got[r.query_id].append((r.vec_id, r.score))
    rows = [(r.vec_id, np.array(r.embedding, float)) for r in df.where("vec_id < 600").collect()]
    x, ids = [v for _, v in rows], [i for i, _ in rows]
    hits = all_ = 0
    for i, v in rows:
        if i % 20 == 0:
            want = [a for a, _ in top(x, ids, v, i, 10)]
            hits += len({a for a, _ in got[i]} & set(want))
            all_ += 10
            assert all(abs(s - float(v @ dict(rows)[a])) < 1e-9 for a, s in got[i])
    assert hits / all_ >= 0.9 and set(got) == {i for i in ids if i % 20 == 0}
    assert learned_partitions.approximate_top_k(df.limit(0), F.col("vec_id") % 20 == 0).count() == 0


@pytest.mark.parametrize("n", [5, 21, 33, 35, 130])
def test_learned_partitions_are_never_short(spark, n):
    """Few rows, many of them equal, and repeated ids: each query gets its ``k`` rows, or all there are; ties by id."""
    rng = np.random.default_rng(n)
    x = rng.normal(size=(n, 6))
    x[n // 2 :] = x[0]
    rows = [(i, [float(v) for v in x[i]], 0) for i in range(n)] + [(20, [float(v) for v in x[1]], 0)] * 3
    got = defaultdict(list)
    for r in learned_partitions.approximate_top_k(spark.createDataFrame(rows, "vec_id bigint, embedding array<float>, label int"), F.col("vec_id") % 20 == 0, part_rows=4).collect():
        got[r.query_id].append((r.rank, -r.score, r.vec_id))
    ids = [i for i, _, _ in rows]
    for q in {i for i in ids if i % 20 == 0}:
        times = ids.count(q)  # a repeated query is asked once for each of its rows, and ranked together
        assert len(got[q]) == min(20, (len(rows) - times) * times)
        assert sorted(got[q]) == sorted(got[q], key=lambda t: (t[1], t[2], t[0]))


def test_recall_on_the_table(spark, sf):
    df = spark.read.parquet(f"{sf}/embeddings.parquet")
    got = defaultdict(set)
    for r in learned_partitions.approximate_top_k(df, F.col("vec_id") % 20 == 0).collect():
        got[r.query_id].add(r.vec_id)
    rows = [(r.vec_id, np.array(r.embedding, float)) for r in df.collect()]
    x, ids = [v for _, v in rows], [i for i, _ in rows]
    recall = [len(got[i] & {a for a, _ in top(x, ids, v, i, 20)}) / 20 for i, v in rows if i % 20 == 0]
    assert sum(recall) / len(recall) >= 0.9


def test_balanced_partition():
    x = np.random.default_rng(1).normal(size=(500, 8))
    label = learned_partitions.balanced_partition(x, learned_partitions.neighbour_graph(x, 10), 10)
    assert np.bincount(label, minlength=10).max() <= 55


# --- HTML -----------------------------------------------------------------------------------------------------------------

def test_boosting():
    x = np.random.default_rng(2).normal(size=(800, 4))
    y = ((x[:, 0] > 0) + (x[:, 1] * x[:, 2] > 0)).astype(int)
    m = boosting.BoostedTrees(3, rounds=15).fit(x, y)
    assert (m.log_probability(x).argmax(1) == y).mean() > 0.9


def test_html_generator_pages():
    rng, model, good = random.Random(99), html_text.fitted(), 0
    for _ in range(100):
        page = html_text.sample_page(rng)
        dom = html_text.Dom(page)
        truth = html_text._truth(dom)
        want = html_text.joined_text(dom, lambda i: truth[i] == html_text.MAIN)
        good += next(html_text.main_texts([page.replace(" data-main", "").replace(" data-out", "")], model)) == want
    assert good >= 95


def test_html_table(spark, sf):
    import html
    import re

    pages = spark.read.parquet(f"{sf}/pages.parquet")
    got = {r.page_id: r.text for r in html_text.extract_main_text(pages.withColumn("text", F.lit("clash"))).collect()}
    for r in pages.collect():
        body = re.search(r"<article>(.*?)(</article>|\Z)", r.html, re.S).group(1)
        body = re.sub(r"<[^>]*(>|\Z)", lambda k: " " if re.match(r"</?(p|h1|br)\b", k.group()) else "", body)
        assert got[r.page_id] == " ".join(html.unescape(body).split())
    odd = spark.createDataFrame([(1, "u", None), (1, "u", ""), (None, None, "<"), (3, "u", "</div><p")], "page_id bigint, url string, html string")
    assert Counter(r.text for r in html_text.extract_main_text(odd).collect())[""] >= 3


def test_html_quotes_in_tags():
    model = html_text.fitted()
    page = "<body><nav><a href=x>menu</a></nav><article><h2>Heading</h2><p class=it's>First text.</p><p title='a > b'>... it's <b data-x=1\">long</b>.</p></article></body>"
    assert next(html_text.main_texts([page], model)) == "Heading First text. ... it's long."
    assert html_text.Dom('<div class=a/>in</div>').flow == [(1, "in")]
    assert html_text.Dom("<p>a<i b='never closed>rest").flow == [(1, "a")]


def test_html_long_pages():
    """Pages of many thousand elements: the text is whole, and memory follows the elements seen together."""
    import tracemalloc

    model = html_text.fitted()
    want = [" ".join(f"Sentence {i} of page {k}, with some words in it." for i in range(6000)) for k in range(3)]
    pages = ["<body><article>" + "".join(f"<p>Sentence {i} of page {k}, with some words in it.</p>" for i in range(6000)) + "</article></body>" for k in range(3)]
    tracemalloc.start()
    assert list(html_text.main_texts([*pages, None, *["<p>x"] * 3], model))[:4] == [*want, ""]
    assert tracemalloc.get_traced_memory()[1] < 250 << 20
    tracemalloc.stop()


def test_decoding_never_contradicts():
    rng = random.Random(4)
    for _ in range(30):
        dom = html_text.Dom(html_text.sample_page(rng))
        logp = np.log(np.random.default_rng(rng.randrange(9)).dirichlet([1, 1, 1], len(dom.tag)))
        state = html_text.decode(dom, logp)
        for i in range(1, len(dom.tag)):
            assert state[i] in html_text._ALLOWED[state[dom.parent[i]]]


# --- resemblance --------------------------------------------------------------------------------------------------------------

def jaccard_classes(texts, ids):
    sets = [set(resemblance.shingle_set(t).tolist()) for t in texts]
    root = list(range(len(texts)))

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(sets)):
        for j in range(i):
            if 9 * len(sets[i] & sets[j]) >= 4 * (len(sets[i]) + len(sets[j])):
                root[top(i)] = top(j)
    least = {}
    for i, x in enumerate(ids):
        least[top(i)] = min(x, least.get(top(i), x))
    return set(least.values())


def made_sets(rng, n):
    """Shingle hashes of made sets, in groups of near and of distant ones."""
    out = [np.zeros(0, np.uint64)]
    for k in range(n):
        base = [rng.getrandbits(64) for _ in range(rng.choice([1, 4, 5, 9, 40, 333]))]
        for j in range(4):
            own = [rng.getrandbits(64) if rng.random() < 0.06 * j else x for x in base]
            out.append(np.unique(np.array(own, np.uint64)))
    return out


def test_wide_prints_are_majorities():
    sets = made_sets(random.Random(51), 30)
    wide = resemblance.wide_prints(sets, 24)
    assert [int(x) for x in wide[:, 0]] == [simhash.majority(s) for s in sets]
    for s, row in zip(sets, wide, strict=True):
        for w in (1, 23):
            mixed = [(x ^ x >> 32) * int(resemblance._MIX[w]) % 2**64 for x in s.tolist()]
            bits = [2 * sum((x ^ x >> 32) >> b & 1 for x in mixed) > len(mixed) for b in range(64)]
            assert int(row[w]) == sum(1 << b for b in range(64) if bits[b])


@pytest.mark.parametrize("tile", [1 << 14, 3])
def test_candidates_are_all_near_fingerprints(spark, tile):
    """Pairs with an equal field and prints within the radius, and no others, are what connects a pool."""
    rng = random.Random(52)
    wide = resemblance.wide_prints(made_sets(rng, 40)[1:], 24)
    wide[:, 23] = wide[0, 23]  # the last fields are equal everywhere: keys of all rows
    wide[:40, 23] ^= np.random.default_rng(5).integers(0, 1 << 62, 40, np.uint64)
    fields, prints = resemblance.fields_of(wide, 12), wide[:, :3].T
    names = resemblance._names(prints).tolist()
    root = {v: v for v in names}

    def top(v):
        while root[v] != v:
            v = root[v]
        return v

    for i in range(len(wide)):
        for j in range(i):
            if (fields[i] == fields[j]).any() and sum((int(a) ^ int(b)).bit_count() for a, b in zip(wide[i, :3], wide[j, :3], strict=True)) <= resemblance.RADIUS:
                root[top(names[i])] = top(names[j])
    each = spark.createDataFrame([(bytearray(x.tobytes()),) for x in wide] + [(None,)], "wide binary")
    got = {v: v for v in names}

    def got_top(v):
        while got[v] != v:
            v = got[v]
        return v

    links = resemblance.print_links(each, 12, tile).collect()
    for r in links:
        got[got_top(r.a)] = got_top(r.b)
    want = defaultdict(set)
    have = defaultdict(set)
    for v in names:
        want[top(v)].add(v)
        have[got_top(v)].add(v)
    assert sorted(map(sorted, want.values())) == sorted(map(sorted, have.values())) and links


def roots_of(edges, n):
    root = list(range(n))

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, j in edges:
        i, j = sorted((top(int(i)), top(int(j))))
        root[j] = i
    return [top(i) for i in range(n)]


def test_edges_of_a_task_leave_as_stars():
    rng = np.random.default_rng(61)
    for n, m in ((40, 0), (40, 25), (500, 450), (300, 9000)):
        a, b = rng.integers(0, n, (2, m))
        want = roots_of(zip(a, b, strict=True), n)
        x, y = components.spanning_stars(a, b)
        assert [want[j] for j in y] == x.tolist() and len(y) == n - len(set(want))
        held, out = components.StarEdges(most=64), []
        for k in range(0, m, 7):
            out += held.add(a[k : k + 7], b[k : k + 7])
        out += held.rest()
        assert held.rest() == [] and all(len(x) <= 72 for x, _ in out)
        assert roots_of([e for x, y in out for e in zip(x, y, strict=True)], n) == want


def test_tile_pairs_return_what_tiles_do_not_join():
    sets = made_sets(random.Random(62), 40)[1:]
    random.Random(63).shuffle(sets)
    w = np.ascontiguousarray(resemblance.wide_prints(sets, resemblance.PRINT).T)
    n = len(sets)
    for cut in (0, 1, n // 2, n):
        shift = lambda edges: [(i + cut, j + cut) for i, j in edges]
        tiles = [*(resemblance.forest(sets[:cut]) if cut else []), *(shift(resemblance.forest(sets[cut:])) if cut < n else [])]
        more = resemblance.forest(sets, cut)
        whole = roots_of(resemblance.forest(sets), n)
        assert roots_of([*tiles, *more], n) == whole and len(more) == len(set(roots_of(tiles, n))) - len(set(whole))
        pairs = lambda found: list(zip(*found, strict=True))
        tiles = [*pairs(resemblance.print_forest(w[:, :cut])), *shift(pairs(resemblance.print_forest(w[:, cut:])))]
        more = pairs(resemblance.print_forest(w, cut))
        whole = roots_of(pairs(resemblance.print_forest(w)), n)
        assert roots_of([*tiles, *more], n) == whole and len(more) == len(set(roots_of(tiles, n))) - len(set(whole))


def test_edges_follow_the_size_of_a_group(spark):
    """Near copies meet under most of their 128 keys, and in all pairs of tiles; still a copy adds about one edge."""
    rng = np.random.default_rng(64)
    base = rng.integers(0, 1 << 62, 24, np.uint64)
    for m in (150, 600):
        flips = np.packbits(rng.random((m, 24, 64)) < 0.04, axis=2).view(np.uint64)[:, :, 0]
        each = spark.createDataFrame([(bytearray(x.tobytes()),) for x in base ^ flips], "wide binary")
        for tile in (1 << 14, 32):
            assert m - 1 <= resemblance.print_links(each, 12, tile).count() <= 2 * m


def test_stars_of_many_tasks_are_combined(spark):
    rng = np.random.default_rng(65)
    flips = np.packbits(rng.random((600, 24, 64)) < 0.04, axis=2).view(np.uint64)[:, :, 0]
    wide = rng.integers(0, 1 << 62, 24, np.uint64) ^ flips
    least = len(set(resemblance._names(wide[:, : resemblance.PRINT].T).tolist())) - 1  # equal prints have one name
    each = spark.createDataFrame([(bytearray(x.tobytes()),) for x in wide], "wide binary")
    conf = {"spark.sql.shuffle.partitions": "48", "spark.sql.adaptive.coalescePartitions.enabled": "false"}
    old = {k: spark.conf.get(k) for k in conf}
    try:
        for k, v in conf.items():
            spark.conf.set(k, v)
        assert least <= resemblance.print_links(each, 12).count() <= 700
    finally:
        for k, v in old.items():
            spark.conf.set(k, v)


def test_links_that_prints_miss_are_found(spark):
    """Similar texts whose prints differ in more bits than are compared; searched for among 240,000 made pairs, of which 10 were such."""
    names = ["w23x3944", "w28x904", "w34x243", "w34x1563", "w35x1603", "w40x3798", "w47x2580"]
    words = [[f"{c}y{k}" for k in range(9)] for c in names]
    texts = [" ".join(t) for w in words for t in (w[:8], w)]
    prints = resemblance.wide_prints([resemblance.shingle_set(t) for t in texts], resemblance.PRINT)
    assert (resemblance.apart(prints[::2].T, prints[1::2].T) > resemblance.RADIUS).all()
    kept = {r.doc_id for r in resemblance.keep_one_each(docs(spark, texts)).collect()}
    assert kept == jaccard_classes(texts, list(range(len(texts)))) and len(kept) == len(names)


@pytest.mark.parametrize("tile", [3, 1 << 14])
def test_missed_links_are_all_links(spark, tile):
    """Without any link known before: the same components as brute force, none of them between sets that are one already."""
    rng = np.random.default_rng(5)
    base = [f"w{k}" for k in range(40)]
    texts = ["", "one", "one two"]
    for i in range(60):
        t = list(base[: 8 + i // 2])
        t[(0, 1, -1, -2)[rng.integers(4)]] = f"n{rng.integers(6)}"
        texts.append(" ".join(t))
    texts = list({resemblance.shingle_set(t).tobytes(): t for t in texts}.values())
    sets = [resemblance.shingle_set(t) for t in texts]
    rows = [(i, t, i, i) for i, t in enumerate(texts)]
    marked = spark.createDataFrame(rows, "rid bigint, text string, sig bigint, one bigint").repartition(3)
    want = {(i, j) for i in range(len(sets)) for j in range(i + 1, len(sets)) if resemblance.alike(len(sets[i]), len(sets[j]), len(np.intersect1d(sets[i], sets[j]))) and len(sets[i])}
    assert len(want) > 50

    def found(root):
        near = marked.select("sig", "one", root.cast("bigint").alias("root"))
        return np.array([(r.a, r.b) for r in resemblance.missed_links(marked, near, "text", 5, tile).collect()], np.int64).reshape(-1, 2).T

    for a, b in zip(components.spanning_stars(*found(F.col("sig"))), components.spanning_stars(*np.array(sorted(want)).T), strict=True):
        assert a.tolist() == b.tolist()
    assert not found(F.lit(0)).size


def test_sketches_exclude_no_link():
    """Sets of all sizes, with and without links: never is one excluded, and sets that share little are."""
    rng = np.random.default_rng(8)
    excluded = 0
    for n in [1, 2, 5, 9, 63, 64, 65, 100, 128, 129, 500, 1024, 1030, 5000]:
        a = rng.integers(0, 1 << 64, n, np.uint64)
        for gone, new in ((0, 0), (0, n // 4), (n // 5, 0), (n // 9, n // 9), (n // 2, n // 2), (n, n)):
            b = np.unique(np.concatenate([a[gone:], rng.integers(0, 1 << 64, new, np.uint64)]))
            common = len(np.intersect1d(a, b))
            for x, y in ((a, b), (b, a)):
                may = resemblance.may_be_alike(len(x), resemblance.sketch(x), len(y), resemblance.sketch(y))
                assert may or not resemblance.alike(len(x), len(y), common)
                excluded += not may
    assert excluded > 40
    none = np.zeros(0, np.uint64)
    assert resemblance.may_be_alike(0, resemblance.sketch(none), 0, resemblance.sketch(none))


def test_texts_without_a_link_do_not_meet(spark):
    """Texts put together from two forms of each of 15 passages are candidates pair by pair, few of them linked: the others' texts are not shuffled pair by pair."""
    rng = random.Random(21)
    forms = [[" ".join(f"{rng.getrandbits(60):x}" for _ in range(20)) for _ in range(2)] for _ in range(15)]
    texts = [" ".join(rng.choice(f) for f in forms) for _ in range(60)]
    marked = spark.createDataFrame([(i, t, i, i) for i, t in enumerate(texts)], "rid bigint, text string, sig bigint, one bigint")
    near = marked.select("sig", "one", F.col("sig").alias("root"))
    store = spark.sparkContext._jsc.sc().statusStore()

    def written() -> int:
        spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
        stages = store.stageList(None, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), None)
        return sum(stages.apply(k).shuffleWriteBytes() for k in range(stages.size()))

    before = written()
    resemblance.missed_links(marked, near, "text", 5).collect()
    assert written() - before < 2 * sum(map(len, texts))


def test_written_tables_leave_no_shuffle_files(spark):
    def held() -> set[str]:
        return set(spark._jvm.org.apache.spark.SparkEnv.get().mapOutputTracker().shuffleStatuses().keySet().mkString(",").split(","))

    before = held()
    table = shared.materialize(spark.range(1000).repartition("id"), "left-over")
    for _ in range(50):  # they go in the background
        if held() <= before:
            break
        time.sleep(0.1)
    assert held() <= before
    assert spark.conf.get(shared.SHUFFLE_CLEANUP) == "false" and table.count() == 1000


@pytest.mark.parametrize("tile", [256, 3])
def test_resemblance_is_brute_force(spark, sf, tile):
    rng = random.Random(11)
    texts = []
    for _ in range(25):
        base = [words(rng, 1) + str(rng.randint(0, 9999)) for _ in range(rng.randint(40, 300))]
        for k in range(4):
            now = list(base)
            for at in rng.sample(range(len(now)), k * len(now) // 60):
                now[at] = "changed" + str(rng.randint(0, 10**6))
            texts.append(" ".join(now))
    texts += [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()] + [None, "", "one two", "One TWO", " ".join(["same"] * 50)]
    ids = [(i * 7919) % 100_003 for i in range(len(texts))]
    kept = {r.doc_id for r in resemblance.keep_one_each(docs(spark, texts, ids=ids), tile=tile).collect()}
    assert kept == jaccard_classes(texts, ids)


def test_one_row_of_each_class(spark):
    rng = random.Random(12)
    a, b = words(rng, 200), words(rng, 200)
    texts = [a, b, a, a + " more", None, "", b, "own words here"]
    d = docs(spark, texts, ids=[1, 1, 1, 0, None, None, None, None]).withColumn("sig", F.lit("clash")).withColumn("rid", F.lit(5))
    got = resemblance.keep_one_each(d)
    assert got.columns == d.columns
    assert Counter((r.doc_id, r.text) for r in got.collect()) in (Counter([(0, a + " more"), (1, b), (None, x), (None, "own words here")]) for x in (None, ""))


def test_pipeline_near_dedup_reaches_four_fifths(spark, sf):
    pipeline = pytest.importorskip("corpus_pipeline")
    base = [f"word{i}" for i in range(200)]
    near = [w if i not in (40, 90, 140) else "other" for i, w in enumerate(base)]  # 15 of 196 shingles differ
    far = [w if i % 20 else "other" for i, w in enumerate(base)]
    d = docs(spark, [" ".join(base), " ".join(near), " ".join(far)])
    assert {r.doc_id for r in dict(pipeline.STAGES)["SimHash near-dedup"](spark, d, sf).collect()} == {0, 2}
    assert (simhash.fingerprint(" ".join(base), 5) ^ simhash.fingerprint(" ".join(near), 5)).bit_count() > 4
    assert resemblance.keep_one_each(d.limit(0)).count() == 0


# --- the pipeline ---------------------------------------------------------------------------------------------------------

def test_pipeline(spark, sf):
    pipeline = pytest.importorskip("corpus_pipeline")
    d = spark.read.parquet(f"{sf}/documents.parquet")
    now = d
    for k, (_, stage) in enumerate(pipeline.STAGES):
        now = stage(spark, now, sf)
        if k < len(pipeline.STAGES) - 1:
            assert now.columns == d.columns
            now = now.cache()
    assert now.count() > 0
    ids = {r.doc_id: hashlib.sha256(r.text.encode()).hexdigest() for r in d.collect()}
    assert all(r.doc_id in ids for r in now.collect())
    assert pipeline.run(spark, sf).count() == now.count()


def test_pipeline_stages_are_brute_force(spark, sf):
    """Each stage on its own input, with nulls, empties, repeated ids and rows, against plain Python."""
    import math

    tiktoken, public = pytest.importorskip("tiktoken"), pytest.importorskip("suffixlake._tokenizer_assets")
    pipeline = pytest.importorskip("corpus_pipeline")
    rng = random.Random(31)
    table = spark.read.parquet(f"{sf}/documents.parquet")
    a, b = words(rng, 120), words(rng, 120)
    odd = [(1, a, "s"), (1, b, "s"), (1, a, "s"), (7, a + " x", None), (None, b + " menu", None), (None, None, "t"), (8, None, None), (9, "", "t"), (9, "", "t"), (3, "menu\nsome own line\nmenu", None), (4, " menu\n\nother", None)]
    rows = spark.createDataFrame([(i, t, "en", s, len(t or "")) for i, t, s in odd], table.schema)
    stages, now = [f for _, f in pipeline.STAGES], table.unionByName(rows)
    key = lambda r: (r.doc_id is None, r.doc_id or 0, r.text is None, r.text or "", r.source or "")

    scored = quality.score_quality(now, spark.read.parquet(f"{sf}/labels.parquet"), keep=("text", "source")).collect()
    out = stages[0](spark, now, sf).collect()
    assert sorted(map(key, out)) == sorted(key(r) for r in scored if r.score >= 0.3)

    now = spark.createDataFrame([*out, *rows.collect()], table.schema)  # the odd rows again, whatever the classifier says
    seen, pages = Counter(), Counter()
    for r in now.collect():
        pages[r.source] += 1
        seen.update((r.source, x) for x in {x.strip(" ") for x in (r.text or "").split("\n")} - {""})
    bad = {k for k, n in seen.items() if n >= 3 and n > pages[k[0]] * 0.1}
    want = sorted((*key(r)[:2], r.text is None, "\n".join(x for x in (r.text or "").split("\n") if (r.source, x.strip(" ")) not in bad), r.source or "") for r in now.collect())
    out = stages[1](spark, now, sf).collect()
    assert sorted(map(key, out)) == want and all(r.n_chars == (None if r.text is None else len(r.text)) for r in out) and bad

    sets = [set(resemblance.shingle_set(r.text).tolist()) for r in out]
    root = list(range(len(out)))

    def top_of(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(sets)):
        for j in range(i):
            if 9 * len(sets[i] & sets[j]) >= 4 * (len(sets[i]) + len(sets[j])):
                root[top_of(i)] = top_of(j)
    classes = defaultdict(list)
    for i, r in enumerate(out):
        classes[top_of(i)].append(r)
    now = spark.createDataFrame(out, table.schema)
    out = stages[2](spark, now, sf).collect()
    assert sorted(key(r)[:2] for r in out) == sorted(min(key(r)[:2] for r in c) for c in classes.values())
    assert all(any(key(r) == key(x) for c in classes.values() for x in c) for r in out)

    now, n = spark.createDataFrame(out, table.schema), Counter(r.source for r in out)
    weight = sum(math.sqrt(k) for k in n.values())
    want = []
    for r in out:
        rate = math.sqrt(n[r.source]) / weight * len(out) / n[r.source]
        parts, copies = max(math.ceil(rate / 16), 1), 0
        for p in range(1, parts + 1):
            u = (int(hashlib.md5(f"{'null' if r.doc_id is None else r.doc_id}|17|{p}".encode()).hexdigest()[:12], 16) + 0.5) / (1 << 48)
            term = below = math.exp(-rate / parts)
            k = 0
            while below < u:
                k += 1
                term *= rate / parts / k
                below += term
            copies += k
        want += [key(r)] * copies
    out = stages[3](spark, now, sf).collect()
    assert sorted(map(key, out)) == sorted(want)

    enc = tiktoken.Encoding("own", pat_str=public.PATTERN, mergeable_ranks=bpe.read_ranks(public.path("byte_bpe_50k.tiktoken")), special_tokens={})
    got = stages[4](spark, spark.createDataFrame(out, table.schema), sf).collect()
    want = sorted((key(r)[:2], enc.encode_ordinary(r.text or ""), hashlib.sha256((r.text or "").encode()).hexdigest()) for r in out)
    assert sorted((key_, bpe.unpack_ids(r.ids), r.decoded_sha256) for r in got for key_ in [(r.doc_id is None, r.doc_id or 0)]) == want
    assert all(r.n_tokens == len(r.ids) // 4 for r in got)
