"""Schemas of the tables that the engine exchanges."""

from pyspark.sql import types as T

SEQUENCES = T.StructType([T.StructField("seq_id", T.LongType()), T.StructField("symbols", T.StringType()), T.StructField("n", T.LongType())])
LOCATIONS = T.StructType([T.StructField("prefix_id", T.LongType()), T.StructField("prefix_len", T.IntegerType()), T.StructField("seq_id", T.LongType()), T.StructField("pos", T.LongType()), T.StructField("g", T.LongType()), T.StructField("stop", T.LongType())])
#: A node is named by its least leaf offset and its depth; edges are half-open ranges of global offsets.
NODES = T.StructType(
    [
        T.StructField("prefix_id", T.LongType()),
        T.StructField("rep", T.LongType()),
        T.StructField("depth", T.LongType()),
        T.StructField("parent_rep", T.LongType()),
        T.StructField("parent_depth", T.LongType()),
        T.StructField("edge_start", T.LongType()),
        T.StructField("edge_end", T.LongType()),
        T.StructField("leaf_count", T.LongType()),
        T.StructField("is_leaf", T.BooleanType()),
    ]
)
METRICS = T.StructType([T.StructField("prefix_id", T.LongType()), T.StructField("step", T.IntegerType()), T.StructField("metric", T.StringType()), T.StructField("value", T.DoubleType())])
TREE_COLUMNS = ["rep", "depth", "edge_start", "edge_end", "parent_depth", "leaf_count", "is_leaf"]


def require(df, *columns: str):
    """Raises unless ``df`` has the columns."""
    missing = [c for c in columns if c not in df.columns]
    if missing:
        raise ValueError(f"missing columns {missing}; have {df.columns}")
    return df
