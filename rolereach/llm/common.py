"""Helpers shared by the corpus operators: shared tables, batches, hot groups."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows per Arrow batch for operators that read whole texts; keeps a batch of
#: long documents within a worker's memory.
TEXT_BATCH_ROWS = 512


def shared_dir(spark: SparkSession) -> str:
    """Folder that the driver and all executors see.

    The cluster names it in ``spark.checkpoint.dir``; only where that is unset
    (tests, a single machine) a temporary folder is made.
    """
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    known = sc._jsc.sc().getCheckpointDir()
    if known.isDefined():
        return known.get().rstrip("/")
    sc.setCheckpointDir(tempfile.mkdtemp(prefix="shared-"))
    return sc._jsc.sc().getCheckpointDir().get().rstrip("/")


def written(df: DataFrame, label: str = "table") -> DataFrame:
    """Write ``df`` as Parquet into the shared folder and read it back.

    Cuts the lineage and survives lost executors, since the files are no
    executor's own.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._written_path = path
    return out


def dropped(df: DataFrame) -> None:
    """Delete the files of a table made by :func:`written`."""
    path = getattr(df, "_written_path", None)
    if path:
        sc = df.sparkSession.sparkContext
        at = sc._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(sc._jsc.hadoopConfiguration()).delete(at, True)


def text_batches(spark: SparkSession) -> None:
    """Bound the Arrow batches of operators over whole texts."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if int(spark.conf.get(key)) > TEXT_BATCH_ROWS or int(spark.conf.get(key)) <= 0:
        spark.conf.set(key, str(TEXT_BATCH_ROWS))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fold(id_col: Column, modulus: int) -> Column:
    """crc32 of the id as text, modulo ``modulus``: the train / held-out split."""
    return F.crc32(id_col.cast("string").cast("binary")) % modulus


def chunk_pairs(rows: DataFrame, group: list[str], side: str, salt: Column, most: int) -> DataFrame:
    """Split the all-pairs work of large groups into bounded pair blocks.

    ``rows`` hold the columns ``group`` and a ``side``: 0 / 1 in a group whose
    pairs lie across the sides, 2 in a group whose pairs lie within it. Each
    (group, side) is cut into ``ceil(n / most)`` chunks by ``salt``; each pair of
    chunks becomes one block. Adds ``block_i`` and ``block_j`` (the block) and
    ``part`` (0: first chunk, 1: second chunk, 2: both are the same chunk).
    No pair of rows is lost and no task holds more than about ``2 * most`` rows.
    """
    counts = rows.groupBy(*group, side).agg(F.count("*").alias("_n"))
    per = counts.groupBy(*group).agg(
        F.max(F.when(F.col(side) != 1, F.ceil(F.col("_n") / most))).cast("int").alias("_c0"),
        F.max(F.when(F.col(side) == 1, F.ceil(F.col("_n") / most))).cast("int").alias("_c1"),
        F.sum("_n").alias("_n"),
    )
    # A group of one row within itself has no pair.
    within = F.col(side) == 2
    keyed = rows.join(per.filter(F.col("_n") > 1).drop("_n"), group)
    own = F.pmod(salt, F.when(F.col(side) == 1, F.col("_c1")).otherwise(F.col("_c0"))).cast("int")
    keyed = keyed.withColumn("_own", own)
    others = F.sequence(
        F.lit(0),
        F.when(within, F.col("_c0")).when(F.col(side) == 1, F.col("_c0")).otherwise(F.col("_c1")) - 1,
    )
    # A side that has no partner makes no block.
    keyed = keyed.filter(within | (F.col("_c0").isNotNull() & F.col("_c1").isNotNull()))
    keyed = keyed.withColumn("_other", F.explode(others))
    return keyed.select(
        *rows.columns,
        F.when(within, F.least("_own", "_other")).when(F.col(side) == 1, F.col("_other")).otherwise(F.col("_own")).alias("block_i"),
        F.when(within, F.greatest("_own", "_other")).when(F.col(side) == 1, F.col("_own")).otherwise(F.col("_other")).alias("block_j"),
        F.when(~within, F.col(side))
        .when(F.col("_own") == F.col("_other"), 2)
        .when(F.col("_own") < F.col("_other"), 0)
        .otherwise(1)
        .cast("int")
        .alias("part"),
    )


def anti_rows(rows: DataFrame, gone: DataFrame, column: str, most: int = 2_000_000) -> DataFrame:
    """The rows whose ``column`` is not among ``gone`` (one column, same name; nulls match nulls).

    ``gone`` is broadcast if its counted rows are at most ``most`` (16 bytes each); otherwise both sides are shuffled.
    """
    other = gone.select(F.col(column).alias("_gone")).distinct()
    if gone.count() <= most:
        other = F.broadcast(other)
    return rows.join(other, F.col(column).eqNullSafe(F.col("_gone")), "left_anti")


def semi_rows(rows: DataFrame, some: DataFrame, column: str, most: int = 2_000_000) -> DataFrame:
    """Each row with the matching rows of ``some`` (joined on ``column``, renamed ``_key``), broadcast under the same check."""
    other = some.withColumnRenamed(column, "_key")
    if some.count() <= most:
        other = F.broadcast(other)
    return rows.join(other, F.col(column).eqNullSafe(F.col("_key")))
