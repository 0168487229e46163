"""Relational operators that the engine's users and stages need, each over a whole given table, with its SQL twin."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import text as tx
from ..sources.tables import load

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def op(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return keep


def _sql(name: str, spark_sql: str, duck: str | None = None):
    """An operator that is clearest in SQL: tables are registered as views with pruned scans."""

    def run(s: SparkSession, d: str) -> DataFrame:
        for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "labels", "benchmark", "embeddings"):
            if t in spark_sql:
                load(s, d, t).createOrReplaceTempView(t)
        return s.sql(spark_sql)

    QUERIES[name] = run
    ORACLES[name] = duck or spark_sql


# --- projection, filter, expressions ---
op("op_project", "SELECT p_partkey, upper(p_name) AS name, p_size * 2 AS twice, p_partkey::VARCHAR AS key_text FROM part")(
    lambda s, d: load(s, d, "part").select("p_partkey", F.upper("p_name").alias("name"), (F.col("p_size") * 2).alias("twice"), F.col("p_partkey").cast("string").alias("key_text"))
)
op("op_filter", "SELECT doc_id, lang FROM documents WHERE n_chars BETWEEN 200 AND 3000 AND lang IN ('en', 'fr') AND text LIKE '%the%' AND source IS NOT DISTINCT FROM 'src3'")(
    lambda s, d: load(s, d, "documents", ["doc_id", "lang", "text", "source", "n_chars"]).where(F.col("n_chars").between(200, 3000) & F.col("lang").isin("en", "fr") & F.col("text").like("%the%") & F.col("source").eqNullSafe("src3")).select("doc_id", "lang")
)
op("op_case", "SELECT l_orderkey, l_linenumber, l_partkey, CASE WHEN l_discount > 0.05 THEN 'high' WHEN l_discount > 0 THEN 'low' ELSE 'none' END AS band, coalesce(nullif(l_returnflag, 'N'), '-') AS flag FROM lineitem")(
    lambda s, d: load(s, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.when(F.col("l_discount") > 0.05, "high").when(F.col("l_discount") > 0, "low").otherwise("none").alias("band"), F.coalesce(F.nullif("l_returnflag", F.lit("N")), F.lit("-")).alias("flag"))
)

# --- joins ---
op("op_join_broadcast", "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey")(lambda s, d: load(s, d, "nation").join(F.broadcast(load(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_name", "r_name"))
_OL = "SELECT o_orderkey, count(*) AS lines, round(sum(l_quantity), 2) AS quantity FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey"
op("op_join_smj", _OL)(lambda s, d: load(s, d, "orders", ["o_orderkey"]).hint("merge").join(load(s, d, "lineitem", ["l_orderkey", "l_quantity"]), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.count("*").alias("lines"), F.round(F.sum("l_quantity"), 2).alias("quantity")))
op("op_join_shj", "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment")(
    lambda s, d: load(s, d, "orders", ["o_custkey"]).join(load(s, d, "customer", ["c_custkey", "c_mktsegment"]).hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"))
)
op("op_join_outer", "SELECT coalesce(d.doc_id, -1) AS a, coalesce(l.doc_id, -1) AS b, coalesce(quality, -1) AS quality FROM documents d FULL JOIN (SELECT * FROM labels WHERE quality = 1) l ON d.doc_id = l.doc_id")(
    lambda s, d: load(s, d, "documents", ["doc_id"]).select(F.col("doc_id").alias("a")).join(load(s, d, "labels", where="quality = 1").select(F.col("doc_id").alias("b"), "quality"), F.col("a") == F.col("b"), "full").select(*[F.coalesce(c, F.lit(-1)).alias(c) for c in ("a", "b", "quality")])
)
op("op_join_semi", "SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE toxic = 1)")(lambda s, d: load(s, d, "documents", ["doc_id"]).join(load(s, d, "labels", where="toxic = 1"), "doc_id", "left_semi"))
op("op_join_anti", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")(lambda s, d: load(s, d, "documents", ["doc_id"]).join(load(s, d, "labels"), "doc_id", "left_anti"))
op("op_join_theta", "SELECT item_id, w FROM benchmark JOIN (VALUES ('The'), ('An'), ('Th'), ('In')) AS t(w) ON starts_with(text, w)")(
    lambda s, d: load(s, d, "benchmark").join(F.broadcast(s.createDataFrame([("The",), ("An",), ("Th",), ("In",)], "w string")), F.col("text").startswith(F.col("w"))).select("item_id", "w")
)
op("op_join_cross", "SELECT r_name, n_name FROM region CROSS JOIN nation")(lambda s, d: load(s, d, "region").crossJoin(load(s, d, "nation")).select("r_name", "n_name"))  # fixed tables of 5 and 25 rows


@op("op_join_range", "SELECT e.event_id, b.lo FROM events e JOIN (SELECT range * 50.0 AS lo, range * 50.0 + 30.0 AS hi FROM range(0, 40)) b ON e.value >= b.lo AND e.value < b.hi")
def op_join_range(s, d):
    """Point in range by bucketing: an equi-join on the bucket, then the exact test."""
    ranges = s.range(40).select((F.col("id") * 50.0).alias("lo"), (F.col("id") * 50.0 + 30.0).alias("hi"), F.col("id").alias("bucket"))
    ev = load(s, d, "events", ["event_id", "value"]).withColumn("bucket", F.floor(F.col("value") / 50.0))
    return ev.join(ranges, "bucket").where((F.col("value") >= F.col("lo")) & (F.col("value") < F.col("hi"))).select("event_id", "lo")


@op("op_join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 60 MINUTE")
def op_join_interval(s, d):
    ev = load(s, d, "events", ["event_id", "user_id", "ts"])
    a, b = ev.toDF("a", "user_id", "ta"), ev.toDF("b", "user_id", "tb")
    return a.join(b, "user_id").where(F.expr("tb > ta and tb <= ta + interval 60 minutes")).select("a", "b")


@op("op_join_asof", "SELECT q.event_id, coalesce(p.event_id, -1) AS before FROM (SELECT * FROM events WHERE event_type LIKE 'p%') q ASOF LEFT JOIN (SELECT * FROM events WHERE event_type LIKE 'c%') p ON q.user_id = p.user_id AND q.ts > p.ts")
def op_join_asof(s, d):
    """Last earlier row per key: one union, one window; no row is compared with more than its neighbours."""
    ev = load(s, d, "events", ["event_id", "user_id", "ts", "event_type"])
    left = ev.where("event_type like 'p%'").select("user_id", "ts", "event_id", F.lit(None).cast("bigint").alias("r"), F.lit(0).alias("side"))
    right = ev.where("event_type like 'c%'").select("user_id", "ts", F.lit(None).cast("bigint").alias("event_id"), F.col("event_id").alias("r"), F.lit(1).alias("side"))
    w = Window.partitionBy("user_id").orderBy("ts", "side").rowsBetween(Window.unboundedPreceding, -1)
    return left.unionByName(right).withColumn("before", F.last("r", ignorenulls=True).over(w)).where("side = 0").select("event_id", F.coalesce("before", F.lit(-1)).alias("before"))


op("op_join_self", "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")(
    lambda s, d: load(s, d, "nation").alias("a").join(load(s, d, "nation").alias("b"), (F.col("a.n_regionkey") == F.col("b.n_regionkey")) & (F.col("a.n_nationkey") < F.col("b.n_nationkey"))).select(F.col("a.n_name").alias("a"), F.col("b.n_name").alias("b"))
)
_sql("op_lateral", "SELECT r_name, x.n_name FROM region, LATERAL (SELECT n_name FROM nation WHERE n_regionkey = r_regionkey ORDER BY n_name LIMIT 2) x")
_sql("op_join_star", "SELECT r_name, n_name, count(*) AS lines, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, n_name")

# --- aggregates ---
_sql("op_agg_hash", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS qty, round(avg(l_discount), 6) AS disc, min(l_shipdate) AS first_ship, max(l_shipdate) AS last_ship FROM lineitem GROUP BY l_returnflag, l_linestatus")
_sql("op_agg_sort", "SELECT lang, max(text) AS last_text, min(text) AS first_text FROM documents GROUP BY lang")


@op("op_agg_two_phase", "SELECT event_type, count(*) AS n, round(sum(value), 2) AS total FROM events GROUP BY event_type")
def op_agg_two_phase(s, d):
    """Explicit salting for keys that are hot beyond what map-side combining absorbs."""
    salted = load(s, d, "events", ["event_id", "event_type", "value"]).groupBy("event_type", F.pmod("event_id", F.lit(16)).alias("salt")).agg(F.count("*").alias("n"), F.sum("value").alias("t"))
    return salted.groupBy("event_type").agg(F.sum("n").alias("n"), F.round(F.sum("t"), 2).alias("total"))


_sql("op_agg_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY l_returnflag")
_sql("op_agg_filter", "SELECT lang, count(*) FILTER (WHERE n_chars > 1000) AS long_docs, count_if(n_chars < 200) AS short_docs FROM documents GROUP BY lang", "SELECT lang, count(*) FILTER (WHERE n_chars > 1000) AS long_docs, count(*) FILTER (WHERE n_chars < 200) AS short_docs FROM documents GROUP BY lang")
_sql("op_grouping_sets", "SELECT l_returnflag, l_linestatus, grouping(l_returnflag) AS g, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")
_sql("op_cube", "SELECT lang, source, count(*) AS n FROM documents GROUP BY CUBE (lang, source)")
_sql("op_rollup", "SELECT lang, source, count(*) AS n FROM documents GROUP BY ROLLUP (lang, source)")
op("op_pivot", "SELECT user_id, " + ", ".join(f"count(*) FILTER (WHERE substr(event_type, 1, 1) = '{c}') AS {c}" for c in "cepsv") + " FROM events GROUP BY user_id")(
    lambda s, d: load(s, d, "events", ["user_id", "event_type"]).withColumn("c", F.substring("event_type", 1, 1)).groupBy("user_id").pivot("c", list("cepsv")).agg(F.count("event_type")).na.fill(0)
)
op("op_unpivot", "SELECT doc_id, 'quality' AS name, quality AS v FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels")(lambda s, d: load(s, d, "labels").unpivot("doc_id", ["quality", "toxic"], "name", "v"))
op("op_agg_ordered", "SELECT user_id, string_agg(substr(event_type, 1, 1), '' ORDER BY ts, event_id) AS path, max_by(event_id, ts) AS last_event, median(value) AS mid FROM events GROUP BY user_id")(
    lambda s, d: load(s, d, "events").groupBy("user_id").agg(
        F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("ts", "event_id", F.substring("event_type", 1, 1).alias("c")))), lambda x: x["c"]), "").alias("path"), F.max_by("event_id", "ts").alias("last_event"), F.median("value").alias("mid"))
)
_sql("op_agg_stats", "SELECT l_returnflag, round(stddev_samp(l_quantity), 6) AS sd, round(corr(l_quantity, l_extendedprice), 6) AS r, round(regr_slope(l_extendedprice, l_quantity), 4) AS slope FROM lineitem GROUP BY l_returnflag")
op("op_agg_approx")(lambda s, d: load(s, d, "documents").groupBy("lang").agg(F.approx_count_distinct("text").alias("texts"), F.percentile_approx("n_chars", 0.5).alias("mid"), F.length(F.count_min_sketch("source", F.lit(0.01), F.lit(0.95), F.lit(1))).alias("sketch_bytes")))

# --- windows ---
_sql("op_win_rank", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS r, dense_rank() OVER w AS dr, ntile(4) OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice, o_orderkey) AS q, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER w, 9) AS cd FROM orders WINDOW w AS (PARTITION BY o_orderpriority ORDER BY o_totalprice, o_orderkey)")
_sql("op_win_analytic", "SELECT event_id, coalesce(lag(event_id) OVER w, -1) AS prev, coalesce(lead(event_id) OVER w, -1) AS nxt, first_value(event_id) OVER w AS first_id, coalesce(nth_value(event_id, 2) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING), -1) AS second_id FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
_sql("op_win_rows", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING), 4) AS running, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS moving FROM events")
_sql("op_win_range", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice RANGE BETWEEN 1000 PRECEDING AND CURRENT ROW) AS near FROM orders")


@op("op_win_islands", "WITH m AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 2 HOUR THEN 0 ELSE 1 END AS new FROM events), i AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS island FROM m) SELECT user_id, min(event_id) AS first_id, count(*) AS n FROM i GROUP BY user_id, island")
def op_win_islands(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    ev = load(s, d, "events", ["event_id", "user_id", "ts"]).withColumn("gap", F.unix_micros(F.col("ts").cast("timestamp")) - F.unix_micros(F.lag("ts").over(w).cast("timestamp")))
    marked = ev.withColumn("new", F.when(F.col("gap") <= 7_200_000_000, 0).otherwise(1))
    return marked.withColumn("island", F.sum("new").over(w.rowsBetween(Window.unboundedPreceding, 0))).groupBy("user_id", "island").agg(F.min("event_id").alias("first_id"), F.count("*").alias("n")).drop("island")


# --- order, limits, sets ---
_sql("op_sort", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey")
_sql("op_sort_nulls", "SELECT d.doc_id, coalesce(l.toxic, -1) AS toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id ORDER BY l.toxic DESC NULLS LAST, d.doc_id")
_sql("op_limit", "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 10")
_sql("op_offset", "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 10 OFFSET 25")
_sql("op_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
_sql("op_topk_group", "SELECT p_brand, p_partkey FROM (SELECT *, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS rn FROM part) t WHERE rn <= 3")
for _n, _w in (("union", "UNION"), ("union_all", "UNION ALL"), ("intersect", "INTERSECT"), ("intersect_all", "INTERSECT ALL"), ("except", "EXCEPT"), ("except_all", "EXCEPT ALL")):
    _sql(f"op_{_n}", f"SELECT c_nationkey AS k FROM customer {_w} SELECT s_nationkey AS k FROM supplier")
op("op_union_by_name", "SELECT n_name AS name, n_nationkey AS k FROM nation UNION ALL BY NAME SELECT r_regionkey AS k, r_name AS name FROM region")(
    lambda s, d: load(s, d, "nation").select(F.col("n_name").alias("name"), F.col("n_nationkey").alias("k")).unionByName(load(s, d, "region").select(F.col("r_regionkey").alias("k"), F.col("r_name").alias("name")))
)
_sql("op_distinct", "SELECT DISTINCT lang, source FROM documents")
op("op_dedupe", "SELECT doc_id FROM (SELECT doc_id, row_number() OVER (PARTITION BY text ORDER BY doc_id) AS rn FROM documents) t WHERE rn = 1")(
    lambda s, d: load(s, d, "documents", ["doc_id", "text"]).groupBy(F.xxhash64("text"), F.md5("text")).agg(F.min("doc_id").alias("doc_id")).select("doc_id")
)
op("op_hash_sample", "SELECT doc_id FROM documents WHERE doc_id % 10 = 3")(lambda s, d: load(s, d, "documents", ["doc_id"]).where(F.pmod("doc_id", F.lit(10)) == 3))
op("op_sample")(lambda s, d: load(s, d, "documents", ["doc_id"]).sample(0.1, 7))

# --- generators, subqueries, literals ---
op("op_explode", "SELECT item_id, unnest(string_split(text, ' ')) AS word FROM benchmark")(lambda s, d: load(s, d, "benchmark").select("item_id", F.explode(F.split("text", " ")).alias("word")))
op("op_posexplode", "SELECT item_id, generate_subscripts(string_split(text, ' '), 1) - 1 AS pos, unnest(string_split(text, ' ')) AS word FROM benchmark")(lambda s, d: load(s, d, "benchmark").select("item_id", F.posexplode(F.split("text", " ")).alias("pos", "word")))
op("op_stack", "SELECT n_nationkey, 'key' AS k, n_nationkey::VARCHAR AS v FROM nation UNION ALL SELECT n_nationkey, 'name', n_name FROM nation")(lambda s, d: load(s, d, "nation").select("n_nationkey", F.expr("stack(2, 'key', cast(n_nationkey as string), 'name', n_name) as (k, v)")))
_sql("op_subquery_scalar", "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM orders)")
_sql("op_subquery_exists", "SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 49)")
_sql("op_subquery_in", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
_sql("op_subquery_corr", "SELECT o_orderkey FROM orders o WHERE o_totalprice = (SELECT max(o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)")
_sql("op_cte", "WITH big AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) > 12) SELECT c_name, n FROM big JOIN customer ON o_custkey = c_custkey")
_sql("op_recursive", "WITH RECURSIVE t(n, f) AS (SELECT 1, 1 UNION ALL SELECT n + 1, f * 2 FROM t WHERE n < 10) SELECT n, f FROM t")
_sql("op_values", "SELECT * FROM (VALUES (1, 'a'), (2, 'b')) AS t(k, v)")
op("op_range", "SELECT range AS id FROM range(5, 50, 5)")(lambda s, d: s.range(5, 50, 5))

# --- functions ---
op("fn_string", "SELECT item_id, substr(text, 3, 5) AS sub, length(text) AS len, reverse(substr(text, 1, 4)) AS rev, instr(text, 'th') AS at_, split_part(text, ' ', 2) AS second, regexp_extract(text, '([a-z]+)', 1) AS rx, regexp_replace(substr(text, 1, 20), '[aeiou]', '*', 'g') AS rr, translate(substr(text, 1, 9), 'aei', '123') AS tr, lpad(item_id::VARCHAR, 5, '0') AS pad, trim('  x ') AS t, repeat('ab', 2) AS rep FROM benchmark")(
    lambda s, d: load(s, d, "benchmark").select("item_id", F.substring("text", 3, 5).alias("sub"), F.length("text").cast("bigint").alias("len"), F.reverse(F.substring("text", 1, 4)).alias("rev"), F.instr("text", "th").cast("bigint").alias("at_"), F.split_part("text", F.lit(" "), F.lit(2)).alias("second"),
        F.regexp_extract("text", "([a-z]+)", 1).alias("rx"), F.regexp_replace(F.substring("text", 1, 20), "[aeiou]", "*").alias("rr"), F.translate(F.substring("text", 1, 9), "aei", "123").alias("tr"), F.lpad(F.col("item_id").cast("string"), 5, "0").alias("pad"), F.trim(F.lit("  x ")).alias("t"), F.repeat(F.lit("ab"), 2).alias("rep"))
)
op("fn_hash", "SELECT item_id, md5(text) AS m, sha256(text) AS s, hex(encode(substr(text, 1, 6))) AS h FROM benchmark")(lambda s, d: load(s, d, "benchmark").select("item_id", F.md5("text").alias("m"), F.sha2("text", 256).alias("s"), F.hex(F.encode(F.substring("text", 1, 6), "UTF-8")).alias("h")))
op("fn_distance", "SELECT a.n_name AS a, b.n_name AS b, levenshtein(a.n_name, b.n_name)::INTEGER AS edits FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey")(
    lambda s, d: load(s, d, "nation").toDF("k", "a", "r").join(load(s, d, "nation").toDF("k2", "b", "r"), "r").select("a", "b", F.levenshtein("a", "b").alias("edits"))
)
op("fn_date", "SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS m, extract(year FROM o_orderdate)::INTEGER AS y, (o_orderdate::DATE - DATE '1992-01-01')::INTEGER AS days, strftime(o_orderdate + INTERVAL 3 DAY, '%Y-%m-%d') AS later FROM orders")(
    lambda s, d: load(s, d, "orders", ["o_orderkey", "o_orderdate"]).select("o_orderkey", F.date_trunc("month", "o_orderdate").cast("timestamp_ntz").alias("m"), F.year("o_orderdate").alias("y"), F.datediff(F.to_date("o_orderdate"), F.lit("1992-01-01").cast("date")).alias("days"), F.date_format(F.date_add(F.to_date("o_orderdate"), 3), "yyyy-MM-dd").alias("later"))
)
op("fn_math", "SELECT l_orderkey, l_linenumber, l_partkey, round(l_extendedprice / 7, 2) AS r, floor(l_quantity / 3)::BIGINT AS f, ceil(l_quantity / 3)::BIGINT AS c, round(pow(l_discount, 2), 6) AS p, round(ln(l_quantity), 6) AS l, greatest(l_quantity, 25.0) AS g, l_partkey & 7 AS b, l_partkey % 5 AS m, l_linenumber << 2 AS sh FROM lineitem")(
    lambda s, d: load(s, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.round(F.col("l_extendedprice") / 7, 2).alias("r"), F.floor(F.col("l_quantity") / 3).alias("f"), F.ceil(F.col("l_quantity") / 3).alias("c"), F.round(F.pow("l_discount", F.lit(2)), 6).alias("p"), F.round(F.ln("l_quantity"), 6).alias("l"), F.greatest("l_quantity", F.lit(25.0)).alias("g"), F.col("l_partkey").bitwiseAND(7).alias("b"), (F.col("l_partkey") % 5).alias("m"), F.shiftleft("l_linenumber", 2).alias("sh"))
)
op("fn_array", "SELECT item_id, len(w) AS n, list_sort(w)[1] AS first_word, array_to_string(w[2:4], '-') AS mid, len(list_filter(w, lambda x: length(x) > 4)) AS long_words, list_contains(w, 'the') AS has_the FROM (SELECT item_id, string_split(text, ' ') AS w FROM benchmark)")(
    lambda s, d: load(s, d, "benchmark").withColumn("w", F.split("text", " ")).select("item_id", F.size("w").cast("bigint").alias("n"), F.sort_array("w")[0].alias("first_word"), F.array_join(F.slice("w", 2, 3), "-").alias("mid"), F.size(F.filter("w", lambda x: F.length(x) > 4)).cast("bigint").alias("long_words"), F.array_contains("w", "the").alias("has_the"))
)
op("fn_map", "WITH w AS (SELECT item_id, unnest(string_split(text, '')) AS c FROM benchmark), k AS (SELECT item_id, c, count(*) AS n FROM w GROUP BY ALL) SELECT item_id, max(CASE WHEN c = 'e' THEN n END) AS e, count(*) FILTER (WHERE n > 9) AS frequent FROM k WHERE c <> '' GROUP BY item_id")(
    lambda s, d: tx.symbol_counts(load(s, d, "benchmark"), "item_id", "text").select("item_id", F.element_at("counts", "e").alias("e"), F.size(F.map_filter("counts", lambda k, v: v > 9)).cast("bigint").alias("frequent"))
)
op("fn_json", "SELECT event_id, json_extract_string(props, '$.k') AS k, to_json(struct_pack(a := event_id)) AS j FROM events")(lambda s, d: load(s, d, "events", ["event_id", "props"]).select("event_id", F.get_json_object("props", "$.k").alias("k"), F.to_json(F.struct(F.col("event_id").alias("a"))).alias("j")))
_sql("fn_decimal", "SELECT l_returnflag, CAST(sum(CAST(l_extendedprice AS DECIMAL(18, 2))) AS DOUBLE) AS total FROM lineitem GROUP BY l_returnflag")
_sql("fn_interval", "SELECT o_orderkey FROM orders WHERE o_orderdate + INTERVAL '30' DAY < TIMESTAMP '1995-01-01 00:00:00'")
op("fn_vector", "SELECT vec_id, round(list_dot_product(embedding::DOUBLE[], embedding::DOUBLE[]), 6) AS norm2 FROM embeddings")(lambda s, d: load(s, d, "embeddings", ["vec_id", "embedding"]).select("vec_id", F.round(F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, x: a + x), 6).alias("norm2")))
op("fn_lcp", "SELECT item_id, list_max(list_filter(range(0, 60), lambda k: substr(text, 1, k::INT) = substr(lag_text, 1, k::INT) AND k <= length(text) AND k <= length(lag_text)))::INTEGER AS lcp FROM (SELECT item_id, text, lag(text) OVER (ORDER BY text, item_id) AS lag_text FROM benchmark) WHERE lag_text IS NOT NULL")(
    lambda s, d: load(s, d, "benchmark").withColumn("before", F.lag("text").over(Window.partitionBy(F.lit(0)).orderBy("text", "item_id"))).where("before is not null").select("item_id", tx.lcp_length("text", "before").alias("lcp"))
)
op("fn_pack", "SELECT doc_id AS id, md5(translate(hex(encode(text)), '0123456789ABCDEF', 'ACGTACGTACGTACGT')) AS digest FROM documents")(lambda s, d: tx.packed_round_trip(s, d))
op("udtf_suffixes", "SELECT item_id, pos, n - pos AS len FROM (SELECT item_id, length(text) AS n, unnest(range(length(text))) AS pos FROM benchmark)")(lambda s, d: tx.suffixes_lateral(s, d))
op("udtf_kmers", "SELECT item_id, substr(text, pos + 1, 3) AS kmer FROM (SELECT item_id, text, unnest(range(length(text) - 2)) AS pos FROM benchmark)")(lambda s, d: tx.kmers_lateral(s, d, 3))
op("udaf_common_prefix", "SELECT n_regionkey, CASE WHEN min(n_name)[1] = max(n_name)[1] THEN min(n_name)[1] ELSE '' END AS common FROM nation GROUP BY n_regionkey")(
    lambda s, d: load(s, d, "nation").groupBy("n_regionkey").agg(tx.longest_common_prefix("n_name").alias("full")).select("n_regionkey", F.substring("full", 1, 1).alias("common"))
)
