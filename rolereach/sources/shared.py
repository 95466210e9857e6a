"""Intermediate relations that outlive the executors that made them."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

#: While a list, the plans that are written; see ``plans.cost.joins_of``.
RECORD: list | None = None

#: Rows up to which a relation of pairs is broadcast (16 bytes each: 32 MB).
BROADCAST_ROWS = 2_000_000


def shared_dir(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``; where none is set, a temporary one on a local master and an error on a cluster."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    known = sc._jsc.sc().getCheckpointDir()
    if not known.isDefined():
        if not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="shared-"))
        known = sc._jsc.sc().getCheckpointDir()
    return known.get().rstrip("/")


def settled(df: DataFrame) -> DataFrame:
    """The relation computed once, written to the shared folder and read back; its rows are counted on the way.

    Later plans start from files with known sizes, and a lost executor loses nothing.
    """
    spark = df.sparkSession
    if RECORD is not None:
        RECORD.append(df)
    path = f"{shared_dir(spark)}/settled-{uuid.uuid4().hex}"
    seen = Observation()
    df.observe(seen, F.count(F.lit(1)).alias("rows")).write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._rows, out._path = seen.get["rows"], path
    return out


def resettled(df: DataFrame, base: DataFrame, most: int) -> DataFrame:
    """Written again if the stored relation behind it is known to have at most ``most`` rows; otherwise left as a plan over it."""
    n = getattr(base, "_rows", None)
    return settled(df) if n is not None and n <= most else df


def forgotten(df: DataFrame) -> None:
    """Delete the files of a settled relation that no plan reads any more."""
    path = getattr(df, "_path", None)
    if path:
        at = df.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def rows_of(df: DataFrame) -> int:
    """The number of rows; known for relations that were settled."""
    n = getattr(df, "_rows", None)
    return df.count() if n is None else n


def small(df: DataFrame, rows: int | None = None) -> DataFrame:
    """Marked for broadcast if its rows are known to be few; otherwise left to a shuffled join.

    ``rows`` is a known count; without it the check reads at most the limit's rows.
    """
    n = getattr(df, "_rows", None) if rows is None else rows
    n = df.limit(BROADCAST_ROWS + 1).count() if n is None else n
    return F.broadcast(df) if n <= BROADCAST_ROWS else df
