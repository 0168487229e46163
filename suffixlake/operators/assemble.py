"""The part of the tree above the prefixes, the union with the sub-trees, its checks, and the index store."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schemas import NODES, TREE_COLUMNS


def top_nodes(tasks: DataFrame, locs: DataFrame) -> DataFrame:
    """Nodes above the sub-trees: proper prefixes of tasks that are followed by two different symbols (a terminal counts as one)."""
    reps = locs.groupBy("prefix_id").agg(F.min("g").alias("rep"))
    t = tasks.join(reps, "prefix_id")
    last = F.length("prefix") - F.when(F.col("at_end"), 0).otherwise(1)
    heads = t.where(last >= 1).select("prefix", "at_end", "end_seq", "freq", "rep", F.explode(F.sequence(F.lit(1), last)).alias("k"))
    nxt = F.when(F.col("k") < F.length("prefix"), F.expr("substring(prefix, k + 1, 1)")).otherwise(F.concat(F.lit("\u0000end"), F.col("end_seq").cast("string")))
    at = heads.groupBy(F.expr("substring(prefix, 1, k)").alias("label"), F.col("k").cast("bigint").alias("depth")).agg(
        F.min(nxt).alias("lo"), F.max(nxt).alias("hi"), F.sum("freq").alias("leaf_count"), F.min("rep").alias("rep")
    )
    at = at.where("lo <> hi").drop("lo", "hi")
    ups = at.select(F.col("label").alias("ul"), F.col("depth").alias("pd"), F.col("rep").alias("pr"))
    heads2 = at.where("depth > 1").select("label", F.explode(F.sequence(F.lit(1), (F.col("depth") - 1).cast("int"))).alias("k")).withColumn("ul", F.expr("substring(label, 1, k)"))
    near = heads2.join(ups, "ul").groupBy("label").agg(F.max_by(F.struct("pr", "pd"), "pd").alias("p"))
    full = at.join(near, "label", "left")
    return full.select("label", "rep", "depth", F.coalesce("p.pr", F.lit(0)).cast("bigint").alias("parent_rep"), F.coalesce("p.pd", F.lit(0)).cast("bigint").alias("parent_depth"), F.col("leaf_count").cast("bigint").alias("leaf_count"))


def _as_nodes(df: DataFrame) -> DataFrame:
    return df.select("prefix_id", "rep", "depth", "parent_rep", "parent_depth", (F.col("rep") + F.col("parent_depth")).alias("edge_start"), (F.col("rep") + F.col("depth")).alias("edge_end"), "leaf_count", "is_leaf")


def stitch(top: DataFrame, tasks: DataFrame, nodes: DataFrame) -> DataFrame:
    """Roots of sub-trees get the deepest top node above them as their parent."""
    last = F.length("prefix") - F.when(F.col("at_end"), 0).otherwise(1)
    heads = tasks.where(last >= 1).select("prefix_id", F.explode(F.sequence(F.lit(1), last)).alias("k"), "prefix").withColumn("label", F.expr("substring(prefix, 1, k)"))
    up = heads.join(top.select("label", F.col("rep").alias("pr"), F.col("depth").alias("pd")), "label").groupBy("prefix_id").agg(F.max_by(F.struct("pr", "pd"), "pd").alias("p"))
    joined = nodes.join(up, "prefix_id", "left")
    root = F.col("parent_depth") < 0
    zero = F.lit(0).cast("bigint")
    fixed = joined.withColumn("parent_rep", F.when(root, F.coalesce("p.pr", zero)).otherwise(F.col("parent_rep"))).withColumn("parent_depth", F.when(root, F.coalesce("p.pd", zero)).otherwise(F.col("parent_depth")))
    return _as_nodes(fixed)


def assemble(top: DataFrame, nodes: DataFrame) -> DataFrame:
    """The union: sub-trees and top nodes are disjoint, so it moves nothing."""
    return nodes.unionByName(_as_nodes(top.withColumn("prefix_id", F.lit(None).cast("bigint")).withColumn("is_leaf", F.lit(False))))


def validate_tree(nodes: DataFrame, suffix_count: int) -> DataFrame:
    """``rule, violations``, all zero for a well-formed tree."""
    parents = nodes.select(F.col("rep").alias("parent_rep"), F.col("depth").alias("parent_depth"), F.col("edge_start").alias("p_start"), F.col("is_leaf").alias("p_leaf"))
    kids = nodes.groupBy("parent_rep", "parent_depth").agg(F.count("*").alias("kids"), F.sum("leaf_count").alias("below"))
    inner = nodes.where("not is_leaf").select(F.col("rep").alias("parent_rep"), F.col("depth").alias("parent_depth"), "leaf_count")
    with_parent = nodes.where("parent_depth > 0").join(parents, ["parent_rep", "parent_depth"], "left")
    counted = inner.join(kids, ["parent_rep", "parent_depth"], "left")
    one = lambda rule, df, cond: df.agg(F.lit(rule).alias("rule"), F.count_if(cond).cast("bigint").alias("violations"))
    rules = [
        nodes.where("is_leaf").agg(F.lit("a leaf per suffix").alias("rule"), F.abs(F.count("*") - suffix_count).cast("bigint").alias("violations")),
        one("two children at least", counted, F.coalesce(F.col("kids"), F.lit(0)) < 2),
        one("leaves below add up", counted, F.col("below") != F.col("leaf_count")),
        one("edges not empty", nodes, F.col("edge_end") <= F.col("edge_start")),
        one("every parent exists", with_parent, F.col("p_leaf").isNull() | F.col("p_leaf")),
        one("a child's edge starts after its parent's", with_parent, F.col("edge_start") <= F.col("p_start")),
        nodes.groupBy("rep", "depth").count().where("count > 1").agg(F.lit("names are unique").alias("rule"), F.count("*").alias("violations")),
    ]
    out = rules[0]
    for r in rules[1:]:
        out = out.unionByName(r)
    return out


def tree_rows(nodes: DataFrame) -> DataFrame:
    """The columns by which constructors are compared."""
    return nodes.select(*TREE_COLUMNS)


def write_index(nodes: DataFrame, path: str, bins: int = 16) -> None:
    """One writer per bin; within a bin sorted by prefix, so that a pattern's prefix prunes files and row groups."""
    spark = nodes.sparkSession
    spark.conf.set("spark.sql.sources.partitionOverwriteMode", "dynamic")
    binned = nodes.withColumn("bin", F.pmod(F.coalesce("prefix_id", F.lit(0)), F.lit(bins)).cast("int"))
    binned.repartition("bin").sortWithinPartitions("bin", "prefix_id", "rep", "depth").write.mode("overwrite").partitionBy("bin").parquet(path)


def read_index(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path).select(*[f.name for f in NODES.fields], "bin")


def export_tree(nodes: DataFrame) -> DataFrame:
    """Small trees as JSON text, one row."""
    row = F.struct("rep", "depth", "parent_rep", "parent_depth", "leaf_count", "is_leaf")
    return nodes.agg(F.to_json(F.array_sort(F.collect_list(row))).alias("tree"))
