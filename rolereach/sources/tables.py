"""The given tables and role lists in other formats, always with the columns asked for."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from rolereach.schemas import PAIRS


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A given table; only the named columns reach the scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_pairs(spark: SparkSession, path: str, kind: str = "parquet") -> DataFrame:
    """A relation of pairs from parquet, orc, csv (with header) or json, never with inferred types."""
    reader = spark.read.schema(PAIRS)
    if kind == "csv":
        reader = reader.option("header", "true")
    return reader.format(kind).load(path)


def write_pairs(rel: DataFrame, path: str, kind: str = "parquet") -> None:
    writer = rel.select("src", "dst").write.mode("overwrite")
    if kind == "csv":
        writer = writer.option("header", "true")
    writer.format(kind).save(path)
