"""Declared schemas of the datasets that methods exchange, and their checks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

EDGES = T.StructType(
    [T.StructField("src", T.LongType()), T.StructField("dst", T.LongType()), T.StructField("freq", T.DoubleType()), T.StructField("weight", T.DoubleType()), T.StructField("w_int", T.LongType())]
)
SCORES = T.StructType([T.StructField("src", T.LongType()), T.StructField("node", T.LongType()), T.StructField("visits", T.LongType()), T.StructField("score", T.DoubleType())])
ROUNDED = T.StructType([T.StructField("src", T.LongType()), T.StructField("node", T.LongType()), T.StructField("z", T.LongType())])


class SchemaError(ValueError):
    pass


def require(df: DataFrame, columns: set[str], what: str) -> DataFrame:
    missing = columns - set(df.columns)
    if missing:
        raise SchemaError(f"{what} lacks {sorted(missing)}")
    return df


def checked_edges(df: DataFrame) -> DataFrame:
    """Edges whose keys are not null and whose weights are positive; a bad row fails the query."""
    require(df, {"src", "dst", "weight"}, "edge table")
    bad = F.col("src").isNull() | F.col("dst").isNull() | F.col("weight").isNull() | (F.col("weight") <= 0)
    return df.withColumn("weight", F.when(bad, F.raise_error(F.lit("edge with a null key or a weight that is not positive"))).otherwise(F.col("weight")))
