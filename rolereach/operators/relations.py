"""Relations of pairs as DataFrames (M3, M4, D2-D4, F1-F5). Self-pairs are never stored."""

from __future__ import annotations

from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolereach.schemas import PAIRS


def empty(like: DataFrame) -> DataFrame:
    out = like.select("src", "dst").filter(F.lit(False))
    out._rows, out._local = 0, []
    return out


def pairs_of(spark, rows) -> DataFrame:
    """A relation of a few known pairs; they stay on the driver as well, so that no job fetches them."""
    rows = [tuple(map(int, r)) for r in rows]
    out = spark.createDataFrame(rows, PAIRS)
    out._rows, out._local = len(rows), rows
    return out


def pairs_from(spark, found) -> DataFrame:
    """A relation of the rows of an array of two columns, as an Arrow table."""
    table = pa.table({"src": pa.array(found[:, 0], pa.int64()), "dst": pa.array(found[:, 1], pa.int64())})
    out = spark.createDataFrame(table) if len(found) else spark.createDataFrame([], PAIRS)
    out._rows, out._local = len(found), found
    return out


def proper(df: DataFrame) -> DataFrame:
    return df.filter(F.col("src") != F.col("dst"))


def flipped(df: DataFrame) -> DataFrame:
    return df.select(F.col("dst").alias("src"), F.col("src").alias("dst"))


def union(*parts: DataFrame) -> DataFrame:
    """Set union."""
    return reduce(DataFrame.unionByName, [p.select("src", "dst") for p in parts]).distinct()


def minus(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.join(b.select("src", "dst"), ["src", "dst"], "left_anti")


def meet(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.join(b.select("src", "dst"), ["src", "dst"], "left_semi")


def chain(s: DataFrame, t: DataFrame) -> DataFrame:
    """Pairs (x, z) with (x, y) in s and (y, z) in t, repeats and self-pairs included."""
    left = s.select("src", F.col("dst").alias("_mid"))
    right = t.select(F.col("src").alias("_mid"), "dst")
    return left.join(right, "_mid").select("src", "dst")


def onward(s: DataFrame, t: DataFrame) -> DataFrame:
    """The pairs of s and those that a pair of t carries further, repeats included: one join, and s is planned once."""
    left = s.select("src", F.col("dst").alias("_mid"))
    right = t.select(F.col("src").alias("_mid"), F.col("dst").alias("_to"))
    return left.join(right, "_mid", "left").select("src", F.explode(F.array_compact(F.array("_mid", "_to"))).alias("dst"))


def compose(s: DataFrame, t: DataFrame) -> DataFrame:
    """M4: relation product without self-pairs."""
    return proper(chain(s, t)).distinct()


def nodes_of(*parts: DataFrame) -> DataFrame:
    """The ends of all pairs as ``id``."""
    ends = [p.select(F.col(c).alias("id")) for p in parts for c in ("src", "dst")]
    return reduce(DataFrame.unionByName, ends).distinct()


def with_self_pairs(rel: DataFrame, nodes: DataFrame) -> DataFrame:
    """M3: the relation plus one self-pair for each node."""
    return rel.select("src", "dst").unionByName(nodes.select(F.col("id").alias("src"), F.col("id").alias("dst"))).distinct()


def self_pairs(ids: DataFrame, column: str) -> DataFrame:
    return ids.select(F.col(column).alias("src"), F.col(column).alias("dst")).distinct()


def below(closure: DataFrame, roots: DataFrame) -> DataFrame:
    """``id`` of the roots and all they reach."""
    reached = closure.join(roots.select(F.col("id").alias("src")), "src", "left_semi").select(F.col("dst").alias("id"))
    return roots.select("id").unionByName(reached).distinct()


def above(closure: DataFrame, leaves: DataFrame) -> DataFrame:
    """``id`` of the leaves and all that reach them."""
    return below(flipped(closure), leaves)


def differences(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows (src, dst, side) that only one of two relations holds; none if they are equal."""
    left, right = a.select("src", "dst").withColumn("_a", F.lit(1)), b.select("src", "dst").withColumn("_b", F.lit(1))
    both = left.join(right, ["src", "dst"], "full_outer")
    return both.filter("_a IS NULL OR _b IS NULL").select("src", "dst", F.when(F.col("_b").isNull(), "left").otherwise("right").alias("side"))


def fingerprint(rel: DataFrame) -> DataFrame:
    """One row (pairs, print): an order-free fingerprint of a relation."""
    return rel.agg(F.count("*").alias("pairs"), F.bit_xor(F.xxhash64("src", "dst")).alias("print"))
