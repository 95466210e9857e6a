"""Fixed schemas of the relations (D1-D25) and their validation."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

PAIRS = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType())])
NODES = T.StructType([T.StructField("id", T.LongType()), T.StructField("domain", T.IntegerType()), T.StructField("kind", T.IntegerType())])
PRIVILEGES = T.StructType([T.StructField("role", T.LongType()), T.StructField("mask", T.LongType())])
DELTA = T.StructType([*PAIRS.fields, T.StructField("change", T.StringType())])


class CyclicGraphError(ValueError):
    """The arcs hold a cycle; every method here needs an acyclic graph."""


def pairs(df: DataFrame, src: str = "src", dst: str = "dst") -> DataFrame:
    """A relation of pairs in the fixed types."""
    return df.select(F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst"))


def validate_arcs(arcs: DataFrame, closure: DataFrame | None = None) -> DataFrame:
    """Rows (``rule``, ``src``, ``dst``) of what is wrong: nulls, self-arcs, repeated arcs, cycles."""
    rule = F.when(F.col("src").isNull() | F.col("dst").isNull(), "null").when(F.col("src") == F.col("dst"), "self")
    bad = arcs.withColumn("rule", rule).filter("rule IS NOT NULL").select("rule", "src", "dst")
    bad = bad.unionByName(arcs.groupBy("src", "dst").count().filter("count > 1").select(F.lit("repeated").alias("rule"), "src", "dst"))
    if closure is not None:
        back = closure.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
        bad = bad.unionByName(arcs.join(back, ["src", "dst"], "left_semi").select(F.lit("cycle").alias("rule"), "src", "dst"))
    return bad
