"""The thin queries over the given tables: each applies one operator to a whole table with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, html_text, learned_partitions, licenses, lines, mixing, mtree, quality, simhash, substrings


def _read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def vocabulary() -> tuple[str, str]:
    """Path and pre-token pattern of the public vocabulary that the queries use."""
    from suffixlake import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN


def op1_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = html_text.extract_main_text(_read(spark, sf_dir, "pages"), "html", "text", ("page_id", "url"))
    return out.select("page_id", "url", "text", F.length("text").cast("bigint").alias("n_chars"))


def document_files(docs: DataFrame) -> DataFrame:
    """Documents as files of a tree: source, then language; nine of ten lie in one of ten folders below that, by their id."""
    lost = lambda c: F.coalesce(F.col(c).cast("string"), F.lit("unknown"))
    folder = F.when(F.col("doc_id") % 10 != 0, (F.floor(F.col("doc_id") / 10) % 10).cast("string"))  # null: no folder
    return docs.select("doc_id", F.concat_ws("/", F.lit(""), lost("source"), lost("lang"), folder, lost("doc_id")).alias("path"), "text")


def op2_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = licenses.scan_licenses(document_files(_read(spark, sf_dir, "documents")), "path", "text", carry=("doc_id",))
    near = [F.round(c, 6).alias(c) for c in ("own_cosine", "file_cosine")]
    return out.select("doc_id", "path", "own_license", *near, "declares", "license", "license_from")


def op3_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.score_quality(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "labels"))


def op4_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = substrings.remove_repeats(_read(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_bytes", (F.col("n_bytes") - F.length("kept")).alias("n_removed"), F.size("spans").cast("bigint").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))


def op5_poisson_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_to_weights(_read(spark, sf_dir, "documents"), copy_col="copy_no")


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lines.drop_boilerplate(_read(spark, sf_dir, "documents"), "source", "text", counts=True).select("doc_id", "source", "text", "n_lines", "n_dropped")


def op7_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mtree.exact_top_k(_read(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0)


def op8_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = simhash.near_duplicate_components(_read(spark, sf_dir, "documents"))
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op9_learned_partitions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return learned_partitions.approximate_top_k(_read(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0)


def op10_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    path, pattern = vocabulary()
    out = bpe.encode(_read(spark, sf_dir, "documents"), path, pattern, decoded_col="decoded")
    return out.select("doc_id", (F.length("ids") / 4).cast("bigint").alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (op1_html_extraction, op2_license_scan, op3_quality_classifier, op4_suffix_array_dedup, op5_poisson_mixing, op6_line_dedup, op7_exact_top_k, op8_simhash_near_dedup, op9_learned_partitions, op10_byte_bpe)
}

_OP5_SQL = """
WITH RECURSIVE counts AS (SELECT source AS g, count(*) AS n, sqrt(count(*)::DOUBLE) AS w FROM documents GROUP BY source),
tot AS (SELECT sum(n) AS all_n, sum(w) AS all_w FROM counts),
pieces AS (
  SELECT g, greatest(ceil(rate / 16), 1)::INTEGER AS m, rate / greatest(ceil(rate / 16), 1)::INTEGER AS rate
  FROM (SELECT g, w / all_w * all_n / n AS rate FROM counts, tot)),
d AS (SELECT *, row_number() OVER () AS rid FROM documents),
u AS (
  SELECT rid, source, (CAST('0x' || substr(md5(coalesce(doc_id::VARCHAR, 'null') || '|17|' || p), 1, 12) AS BIGINT) + 0.5) / 281474976710656.0 AS u
  FROM (SELECT d.rid, d.doc_id, d.source, unnest(range(1, r.m + 1)) AS p FROM d JOIN pieces r ON d.source IS NOT DISTINCT FROM r.g)),
cdf AS (
  SELECT g, 0 AS k, exp(-rate) AS term, exp(-rate) AS c, rate FROM pieces
  UNION ALL SELECT g, k + 1, term * rate / (k + 1), c + term * rate / (k + 1), rate FROM cdf WHERE k < 63),
draws AS (SELECT rid, (SELECT count(*) FROM cdf WHERE cdf.g IS NOT DISTINCT FROM u.source AND cdf.c < u.u) AS k FROM u),
drawn AS (SELECT rid, sum(k)::INTEGER AS k FROM draws GROUP BY rid)
SELECT doc_id, text, lang, source, n_chars, unnest(range(1, k + 1))::INTEGER AS copy_no FROM d JOIN drawn USING (rid) WHERE k > 0
"""

_OP6_SQL = """
WITH lines AS (
  SELECT doc_id, source, text, i, string_split(text, chr(10))[i] AS line
  FROM (SELECT *, unnest(range(1, len(string_split(text, chr(10))) + 1)) AS i FROM documents)),
totals AS (SELECT source, count(*) AS total FROM documents GROUP BY source),
seen AS (
  SELECT source, trim(line, ' ') AS line, count(DISTINCT doc_id) AS n FROM lines WHERE trim(line, ' ') <> '' GROUP BY 1, 2),
bad AS (
  SELECT s.source, s.line FROM seen s JOIN totals t ON s.source IS NOT DISTINCT FROM t.source WHERE n >= 3 AND n > total * CAST(0.1 AS DOUBLE)),
kept AS (
  SELECT l.doc_id, l.i, l.line, b.line IS NOT NULL AS gone
  FROM lines l LEFT JOIN bad b ON l.source IS NOT DISTINCT FROM b.source AND trim(l.line, ' ') = b.line)
SELECT d.doc_id, any_value(d.source) AS source,
  coalesce(string_agg(k.line, chr(10) ORDER BY k.i) FILTER (WHERE NOT k.gone), CASE WHEN any_value(d.text) IS NULL THEN NULL ELSE '' END) AS text,
  count(k.i)::INTEGER AS n_lines, (count(*) FILTER (WHERE k.gone))::INTEGER AS n_dropped
FROM documents d LEFT JOIN kept k ON k.doc_id = d.doc_id GROUP BY d.doc_id
"""

_OP7_SQL = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(64 * x::DOUBLE)) AS x FROM embeddings WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_dot_product(q.x, c.x)::BIGINT AS score FROM v q JOIN v c ON q.vec_id % 20 = 0 AND c.vec_id <> q.vec_id),
r AS (SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank, vec_id, score FROM s)
SELECT * FROM r WHERE rank <= 20
"""


def _op2_sql() -> str:
    tw = licenses.template_words(licenses.TEMPLATES)
    rows = ", ".join(f"('{k}', '{w}', {tf})" for k, ws in tw.items() for w, tf in ws.items())
    runs = " UNION ALL ".join(f"SELECT doc_id, false AS whole, array_to_string(list_slice(p, i, i + {k}), ' ') AS t FROM pieces, range(1, len(p) + 1) AS r(i)" for k in range(licenses.RUN))
    return f"""
WITH tpl(name, w, tf) AS (VALUES {rows}),
files AS (
  SELECT doc_id, text, dir, dir || '/' || coalesce(doc_id::VARCHAR, 'unknown') AS path
  FROM (SELECT *, '/' || coalesce(source, 'unknown') || '/' || coalesce(lang, 'unknown') || CASE WHEN doc_id % 10 <> 0 THEN '/' || ((doc_id // 10) % 10) ELSE '' END AS dir FROM documents)),
tot AS (SELECT count(*) AS n FROM files),
dfs AS MATERIALIZED (SELECT w, count(*) AS c FROM (SELECT DISTINCT doc_id, unnest(regexp_split_to_array(lower(text), '[^a-z0-9]+')) AS w FROM files) WHERE w <> '' GROUP BY w),
idf AS MATERIALIZED (SELECT w, ln((1.0 + n) / (1.0 + coalesce(c, 0))) + 1 AS idf FROM (SELECT w FROM dfs UNION SELECT w FROM tpl) LEFT JOIN dfs USING (w), tot),
tvec AS (SELECT name, w, tf * idf AS x FROM tpl JOIN idf USING (w)),
tnorm AS (SELECT name, sqrt(sum(x * x)) AS tn FROM tvec GROUP BY name),
pieces AS (SELECT doc_id, string_split(regexp_replace(text, '([.!?;])[ \t]+', '\1' || chr(10), 'g'), chr(10)) AS p FROM files WHERE text IS NOT NULL),
units AS MATERIALIZED (SELECT *, row_number() OVER () AS u FROM ({runs} UNION ALL SELECT doc_id, true, text FROM files WHERE text IS NOT NULL)),
uw AS MATERIALIZED (SELECT u, w, count(*) AS tf FROM (SELECT u, unnest(regexp_split_to_array(lower(t), '[^a-z0-9]+')) AS w FROM units) WHERE w <> '' GROUP BY u, w),
un AS (SELECT u, sqrt(sum(tf * idf * tf * idf)) AS n FROM uw JOIN idf USING (w) GROUP BY u),
dots AS (SELECT u, name, sum(uw.tf * idf * x) AS dot FROM uw JOIN idf USING (w) JOIN tvec USING (w) GROUP BY u, name),
cos AS MATERIALIZED (SELECT doc_id, whole, name, dot / (n * tn) AS c FROM dots JOIN un USING (u) JOIN tnorm USING (name) JOIN units USING (u)),
own AS (SELECT doc_id, c, name FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY c DESC, name) AS r FROM cos) WHERE r = 1 AND c >= 0.6),
file AS (SELECT doc_id, max(c) AS c FROM cos WHERE whole GROUP BY doc_id),
decl AS (
  SELECT f.doc_id, f.path, f.dir, o.name AS own_license, o.c AS own_cosine, CASE WHEN o.name IS NOT NULL THEN w.c END AS file_cosine,
    CASE WHEN o.name IS NOT NULL AND w.c >= 0.5 THEN o.name END AS declares
  FROM files f LEFT JOIN own o USING (doc_id) LEFT JOIN file w USING (doc_id)),
at_dir AS (SELECT dir, declares FROM (SELECT dir, declares, row_number() OVER (PARTITION BY dir ORDER BY file_cosine DESC, declares DESC) AS r FROM decl WHERE declares IS NOT NULL) WHERE r = 1),
near AS (
  SELECT d, dir AS from_dir, declares FROM (
    SELECT x.d, a.dir, a.declares, row_number() OVER (PARTITION BY x.d ORDER BY length(a.dir) DESC) AS r
    FROM (SELECT DISTINCT dir AS d FROM decl) x JOIN at_dir a ON x.d = a.dir OR starts_with(x.d, a.dir || '/')) WHERE r = 1)
SELECT doc_id, path, own_license, round(own_cosine, 6) AS own_cosine, round(file_cosine, 6) AS file_cosine, decl.declares,
  coalesce(own_license, near.declares) AS license, CASE WHEN own_license IS NOT NULL THEN 'own' ELSE near.from_dir END AS license_from
FROM decl LEFT JOIN near ON decl.dir = near.d
"""


ORACLES: dict[str, str] = {"op2_license_scan": _op2_sql(), "op5_poisson_mixing": _OP5_SQL, "op6_line_dedup": _OP6_SQL, "op7_exact_top_k": _OP7_SQL}
