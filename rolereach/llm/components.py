"""Connected components of an edge table, all of it in joins and minimum aggregates."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolereach.llm.common import dropped, written


def _mark(edges: DataFrame) -> tuple:
    row = edges.agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("hi", "lo")).alias("x")).first()
    return row["n"], row["x"]


def connected_components(edges: DataFrame, a: str, b: str) -> DataFrame:
    """Rows ``(node, root)``: each node that has an edge, and the least node it reaches.

    Alternates the two star operations (every neighbour above a node is hung on
    the node's least neighbour; every neighbour below on the same). Each is a
    minimum aggregate with map-side combine and one equi-join, so a hub of any
    degree is pre-aggregated, and a skewed join partition can be split. Every
    round is written to the shared folder. Ends when the edges no longer change.
    Null ids and self-edges carry nothing; an empty table gives no rows.
    """
    e = (
        edges.filter(F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col(a) != F.col(b)))
        .select(F.greatest(a, b).alias("hi"), F.least(a, b).alias("lo"))
        .distinct()
    )
    e = written(e, "edges")
    mark = _mark(e)
    while mark[0]:
        both = e.select(F.col("lo").alias("u"), F.col("hi").alias("w")).unionByName(e.select(F.col("hi").alias("u"), F.col("lo").alias("w")))
        least = both.groupBy("u").agg(F.min("w").alias("m")).select(F.col("u").alias("lo"), F.least("u", "m").alias("m"))
        large = e.join(least, "lo").select("hi", F.col("m").alias("lo")).distinct()
        floor = large.groupBy("hi").agg(F.min("lo").alias("m"))
        hung = large.join(floor, "hi").filter(F.col("lo") != F.col("m")).select(F.col("lo").alias("hi"), F.col("m").alias("lo"))
        after = written(hung.unionByName(floor.select("hi", F.col("m").alias("lo"))).distinct(), "edges")
        new = _mark(after)
        dropped(e)
        e = after
        if new == mark:
            break
        mark = new
    roots = e.select(F.col("lo").alias("node")).distinct()
    return e.select(F.col("hi").alias("node"), F.col("lo").alias("root")).unionByName(roots.select("node", F.col("node").alias("root")))
