"""Quality classifier: random-indexing word vectors, pooled per document, into a two-layer network.

1. Every token type falls into one of ``BUCKETS`` hash buckets; a bucket has a fixed sparse ternary index vector. One pass over
   all documents adds, for each token, the index vectors of its neighbours within two places to the token's
   bucket. Map tasks return one compressed matrix slab per slab number; slabs are summed by number. The matrix is
   bounded (buckets x dimensions), whatever the corpus.
2. A document is the mean of its tokens' vectors (context part and own index part) with two length terms.
3. A two-layer network is fitted on the driver to at most ``sample`` labelled rows, taken in the order of a hash of the id
   (the documented bound); a fifth of them is kept out of the fit to calibrate a temperature.
4. Scoring is one map over all documents with the matrix and the weights broadcast (about 2 MB, fixed).

Tokens: lower-cased letter runs, digit shapes, runs of one mark, the case shape of a word and a mark for a word that
repeats its predecessor. Labels, language, source and id are never inputs. Null and empty texts get the score of a
document without tokens. Rows with a null id are scored and count as not held out; repeated rows are scored each.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import n_partitions

BUCKETS, DIM, NONZERO, SLABS = 1 << 13, 48, 4, 32
HELD_OUT_MOD = 5
_TOKEN = re.compile(r"[^\W\d_]+|\d+|([^\w\s])\1*|_+")


def index_vectors() -> np.ndarray:
    """Sparse ternary vectors, the same on every machine."""
    rng = np.random.Generator(np.random.PCG64(20240229))
    out = np.zeros((BUCKETS, DIM), np.int8)
    for k in range(NONZERO):
        out[np.arange(BUCKETS), rng.integers(0, DIM, BUCKETS)] = 1 if k % 2 else -1
    return out


MEMO_WORDS, FLUSH_TOKENS = 1 << 17, 1 << 18


def _bucket(core: str) -> int:
    return zlib.crc32(core.encode("utf-8", "surrogatepass")) % (BUCKETS - 8) + 8


def _letters(t: str) -> list[int]:
    """Bucket of a run of letters, and its case shape."""
    shape = 1 if len(t) > 1 and t.isupper() else 2 if t[0].isupper() else 0
    return [_bucket(t.lower()), shape] if shape else [_bucket(t.lower())]


def _word(w: str) -> list[int]:
    """Bucket numbers of one word's tokens: letter runs (and their case shape), digit shapes, runs of one mark."""
    if w.isalpha():
        return _letters(w)
    if w[-1] in ".,;:!?" and w[:-1].isalpha():
        return [*_letters(w[:-1]), _bucket(f"{w[-1]}1")]
    out: list[int] = []
    for m in _TOKEN.finditer(w):
        t = m.group()
        c = t[0]
        if c.isalpha():
            out += _letters(t)
        else:
            out.append(_bucket(f"0{min(len(t), 6)}" if c.isdigit() else f"{c}{min(len(t), 4)}"))
    return out


def tokens(text: str | None, memo: dict[str, list[int]]) -> np.ndarray:
    """Bucket numbers of the tokens of a text, in order; ``memo`` keeps recent words, a bounded number of them."""
    out: list[int] = []
    before, get = "", memo.get
    for w in (text or "").split():
        t = get(w)
        if t is None:
            if len(memo) >= MEMO_WORDS:
                memo.clear()
            t = memo[w] = _word(w)
        out += t
        if w == before:
            out.append(3)
        before = w
    return np.array(out, np.int64)


def _context(docs: list[np.ndarray], index: np.ndarray, total: np.ndarray) -> None:
    """Adds the neighbours' index vectors to ``total`` (a gap of two keeps documents apart)."""
    gap = np.full(2, -1, np.int64)
    line = np.concatenate([x for d in docs for x in (d, gap)]) if docs else np.zeros(0, np.int64)
    where = [np.nonzero(index == s) for s in (1, -1)]
    dims = np.full((BUCKETS, 2, NONZERO), -1, np.int64)
    for s, (r, c) in enumerate(where):
        at = np.arange(len(r)) - np.searchsorted(r, r)
        dims[r, s, at] = c
    flat = total.ravel()
    for step in (1, 2):
        a, b = line[:-step], line[step:]
        ok = (a >= 0) & (b >= 0)
        a, b = a[ok], b[ok]
        for x, y in ((a, b), (b, a)):
            for s in range(2):
                for k in range(NONZERO):
                    d = dims[y, s, k]
                    use = d >= 0
                    if use.any():
                        flat += np.bincount(x[use] * DIM + d[use], minlength=BUCKETS * DIM) * (1 if s == 0 else -1)


def word_matrix(docs: DataFrame, text_col: str = "text") -> np.ndarray:
    """Context vectors of all buckets, from all rows, as float32 with unit rows (own index vector appended)."""
    index = index_vectors()

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, memo, held, size = np.zeros((BUCKETS, DIM), np.int64), {}, [], 0
        for b in batches:
            for t in b.column(0).to_pylist():
                held.append(tokens(t, memo))
                size += len(held[-1])
                if size > FLUSH_TOKENS:
                    _context(held, index, total)
                    held, size = [], 0
        _context(held, index, total)
        step = BUCKETS // SLABS
        blobs = [zlib.compress(total[s * step : (s + 1) * step].astype("<i8").tobytes(), 1) for s in range(SLABS)]
        yield pa.RecordBatch.from_arrays([pa.array(range(SLABS), pa.int32()), pa.array(blobs, pa.binary())], names=["slab", "sums"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for b in batches:
            for s, blob in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                part = np.frombuffer(zlib.decompress(blob), "<i8")
                sums[s] = sums[s] + part if s in sums else part.copy()
        keys = sorted(sums)
        yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int32()), pa.array([zlib.compress(sums[k].tobytes(), 1) for k in keys], pa.binary())], names=["slab", "sums"])

    parts = docs.select(F.col(text_col).cast("string").alias("t")).mapInArrow(count, "slab int, sums binary")
    rows = parts.repartition(min(SLABS, n_partitions(docs.sparkSession)), "slab").mapInArrow(add, "slab int, sums binary").collect()  # SLABS rows
    total = np.zeros((BUCKETS, DIM))
    step = BUCKETS // SLABS
    for r in rows:
        total[r.slab * step : (r.slab + 1) * step] = np.frombuffer(zlib.decompress(r.sums), "<i8").reshape(step, DIM)
    total /= np.maximum(np.linalg.norm(total, axis=1, keepdims=True), 1e-9)
    return np.concatenate([total, index / np.sqrt(NONZERO)], axis=1).astype(np.float32)


def pooled(text: str | None, matrix: np.ndarray, memo: dict[str, list[int]]) -> np.ndarray:
    """Mean word vector, log lengths and the shares of the marked tokens' buckets."""
    t = tokens(text, memo)
    out = np.zeros(matrix.shape[1] + 5, np.float32)
    if len(t):
        counts = np.bincount(t, minlength=BUCKETS)
        used = np.flatnonzero(counts)
        out[:-5] = counts[used].astype(np.float32) @ matrix[used] / len(t)
        out[-5:-2] = counts[1:4] / len(t)
        out[-2] = np.log1p(len(t)) / 5
        out[-1] = len(used) / len(t)
    return out


@dataclass
class Network:
    """Two layers, standardised inputs, a temperature for the logit."""

    mean: np.ndarray
    scale: np.ndarray
    w1: np.ndarray
    b1: np.ndarray
    w2: np.ndarray
    b2: float
    temperature: float = 1.0

    def logit(self, x: np.ndarray) -> np.ndarray:
        h = np.tanh(((x - self.mean) / self.scale) @ self.w1 + self.b1)
        return h @ self.w2 + self.b2

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logit(x) / self.temperature, -40, 40)))


def fit_network(x: np.ndarray, y: np.ndarray, hidden: int = 24, epochs: int = 120, seed: int = 5) -> Network:
    """Adam on the log loss; the temperature minimises the log loss of the fifth that is kept out of the fit."""
    rng = np.random.Generator(np.random.PCG64(seed))
    if len(x) == 0:
        d = x.shape[1] if x.ndim == 2 else 1
        return Network(np.zeros(d), np.ones(d), np.zeros((d, hidden)), np.zeros(hidden), np.zeros(hidden), 0.0)
    x, order = x.astype(np.float64), rng.permutation(len(x))
    hold, fit = order[: len(x) // 5], order[len(x) // 5 :]
    mean, scale = x[fit].mean(0), x[fit].std(0) + 1e-3
    z = (x - mean) / scale
    p = {"w1": rng.normal(0, x.shape[1] ** -0.5, (x.shape[1], hidden)), "b1": np.zeros(hidden), "w2": rng.normal(0, hidden**-0.5, hidden), "b2": np.zeros(1)}
    m, v, step = {k: np.zeros_like(a) for k, a in p.items()}, {k: np.zeros_like(a) for k, a in p.items()}, 0
    for _ in range(epochs):
        for at in np.array_split(rng.permutation(fit), max(1, len(fit) // 256)):
            step += 1
            a, t = z[at], y[at]
            h = np.tanh(a @ p["w1"] + p["b1"])
            e = (1 / (1 + np.exp(-np.clip(h @ p["w2"] + p["b2"], -40, 40))) - t) / len(at)
            back = np.outer(e, p["w2"]) * (1 - h * h)
            grad = {"w1": a.T @ back + 1e-4 * p["w1"], "b1": back.sum(0), "w2": h.T @ e + 1e-4 * p["w2"], "b2": np.array([e.sum()])}
            for k, g in grad.items():
                m[k] = 0.9 * m[k] + 0.1 * g
                v[k] = 0.999 * v[k] + 0.001 * g * g
                p[k] -= 0.003 * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8)
    net = Network(mean, scale, p["w1"], p["b1"], p["w2"], float(p["b2"][0]))
    if len(hold):
        logit, t = net.logit(x[hold]), y[hold]
        tries = np.geomspace(0.25, 8, 41)
        loss = [np.mean(np.logaddexp(0, np.where(t > 0.5, -logit, logit) / k)) for k in tries]
        net.temperature = float(tries[int(np.argmin(loss))])
    return net


def held_out(id_col: str = "doc_id") -> Column:
    """True for rows whose label is never used."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % HELD_OUT_MOD == 0, F.lit(False))


def score_quality(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", sample: int = 8_000, threshold: float = 0.3, keep: tuple[str, ...] = ()) -> DataFrame:
    """``id_col``, ``held_out``, ``score``, ``predicted`` (and the columns ``keep``) of every row."""
    spark = docs.sparkSession
    matrix = spark.sparkContext.broadcast(word_matrix(docs, text_col))
    known = labels.where(F.col(label_col).isNotNull() & ~held_out(id_col)).groupBy(F.col(id_col).alias("_i")).agg(F.max(label_col).alias("_y"))
    known = known.orderBy(F.xxhash64("_i"), "_i").limit(sample)  # the documented bound of the fit
    rows = docs.select(F.col(id_col).alias("_i"), F.col(text_col).cast("string").alias("_t")).join(known, "_i").select("_t", "_y")

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo: dict[str, list[int]] = {}
        for b in batches:
            x = [pooled(t, matrix.value, memo).tobytes() for t in b.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.binary()), b.column(1).cast(pa.float64())], names=["x", "y"])

    got = sorted((bytes(r.x), r.y) for r in rows.mapInArrow(features, "x binary, y double").collect())
    x = np.array([np.frombuffer(a, np.float32) for a, _ in got]).reshape(len(got), matrix.value.shape[1] + 5)
    net = spark.sparkContext.broadcast(fit_network(x, np.array([b for _, b in got])))
    names = [f"k{i}" for i in range(len(keep))]
    source = docs.select(F.col(id_col).alias("i"), held_out(id_col).alias("held"), F.col(text_col).cast("string").alias("body"), *[F.col(c).alias(n) for c, n in zip(keep, names, strict=True)])
    kinds = dict(source.dtypes)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo: dict[str, list[int]] = {}
        for b in batches:
            f = np.array([pooled(t, matrix.value, memo) for t in b.column(2).to_pylist()]).reshape(b.num_rows, -1)
            p = net.value.probability(f) if b.num_rows else np.zeros(0)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(p), pa.array((p >= threshold).astype(np.int32)), *b.columns[3:]], names=["i", "held", "score", "predicted", *names])

    out = source.mapInArrow(score, ", ".join([f"i {kinds['i']}, held boolean, score double, predicted int", *[f"{n} {kinds[n]}" for n in names]]))
    return out.select(F.col("i").alias(id_col), F.col("held").alias("held_out"), "score", "predicted", *[F.col(n).alias(c) for c, n in zip(keep, names, strict=True)])


def keep_good(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", **more) -> DataFrame:
    """The rows of ``docs``, all columns, that the classifier does not reject."""
    place_of = {c: f"c{i}" for i, c in enumerate(docs.columns)}
    base = docs.toDF(*place_of.values())  # own names, so that no column of the input can clash
    whole = base.select(*base.columns, F.col(place_of[text_col]).alias("_body"), F.col(place_of[id_col]).alias("_id"))
    named = labels.withColumnRenamed(id_col, "_id")
    scored = score_quality(whole, named, "_id", "_body", keep=tuple(base.columns), **more)
    return scored.where("predicted = 1").select(*[F.col(k).alias(c) for c, k in place_of.items()])
