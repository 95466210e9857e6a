"""Bounded samples of labelled rows for the operators that learn."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rolereach.llm.common import fold


def share_below(id_col: Column, share: float, seed: int) -> Column:
    """Whether the id's seeded hash lies in the lowest ``share`` of all hashes."""
    return F.pmod(F.xxhash64(F.lit(seed), id_col), F.lit(1 << 40)) < F.lit(int(share * (1 << 40)))


def sampled(classes: dict, most_per_class: int) -> dict:
    """The share of each class that keeps about ``most_per_class`` rows."""
    return {k: min(1.0, most_per_class / n) for k, n in classes.items() if n}


def label_sample(labels: DataFrame, value: str, modulus: int, held: int, most_per_class: int, seed: int = 11, id_col: str = "doc_id") -> DataFrame:
    """Rows (id, y) of labelled ids outside the held-out fold: all of a class, or about ``most_per_class`` by hash.

    Labels are 0 or 1; other values and null ids teach nothing. An id with both labels teaches both.
    """
    own = labels.select(F.col(id_col).alias("id"), F.col(value).cast("int").alias("y")).filter(F.col("id").isNotNull() & F.col("y").isin(0, 1)).distinct()
    own = own.filter(fold(F.col("id"), modulus) != held)
    shares = sampled({r["y"]: r["n"] for r in own.groupBy("y").agg(F.count("*").alias("n")).collect()}, most_per_class)
    keep = F.lit(False)
    for y, share in shares.items():
        keep = keep | ((F.col("y") == y) & share_below(F.col("id"), share, seed))
    return own.filter(keep)
