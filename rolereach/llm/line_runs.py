"""Line deduplication over levelled sorted runs of line hashes.

A run holds one row per line key: a 128-bit hash in two halves and the number of
documents with that key, sorted by hash. A new batch is counted and merge-anti-joined
with the runs: keys that no run has become a run of level 0 of their own, and for keys
that are known only the further documents are kept, as increments. So a key lies in
exactly one run. When a level has ``fanout`` runs they are compacted into one run of the next
level, and ``fanout`` increment tables into one; what was compacted is deleted. A lookup reads a
number of runs that grows with the logarithm of the number of batches.

Defined results: null and empty texts are one empty line; a key shorter than
``min_chars`` is never dropped; a document is an id (rows that repeat an id count
once, and all rows with a null id count as one document); repeated rows are kept.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rolereach.llm.common import dropped, text_batches, written

_LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
_BLANK = b" \t\n\x0b\x0c\r"
_SIGN = 1 << 63


def line_hashes(text: str | None, min_chars: int) -> list[tuple[int, int] | None]:
    """The hash of each line's key; None for a key that is too short to drop."""
    out = []
    for line in (text or "").encode().translate(_LOWER).split(b"\n"):
        key = line.strip(_BLANK)
        if len(key) < min_chars or min_chars > 1 and len(key.decode()) < min_chars:
            out.append(None)
        else:
            h = xxhash.xxh3_128_intdigest(key)
            out.append(((h >> 64) - _SIGN, (h & (1 << 64) - 1) - _SIGN))
    return out


def hashed_lines(docs: DataFrame, batches: int, min_chars: int = 1, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows (``id``, ``hi``, ``lo``, ``batch``): the distinct line keys of each text."""
    text_batches(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in parts:
            at, hi, lo = [], [], []
            for i, text in enumerate(b.column(1).to_pylist()):
                own = set(line_hashes(text, min_chars)) - {None}
                at += [i] * len(own)
                hi += [x for x, _ in own]
                lo += [y for _, y in own]
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(at, pa.int64())), pa.array(hi, pa.int64()), pa.array(lo, pa.int64())], names=["id", "hi", "lo"])

    lines = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(run, f"id {kind}, hi long, lo long")
    return lines.withColumn("batch", F.pmod(F.xxhash64("id"), F.lit(batches)).cast("int"))


class LineRuns:
    """The runs of one corpus. All tables lie in the shared folder."""

    def __init__(self, spark: SparkSession, fanout: int = 3):
        self.spark, self.fanout = spark, fanout
        self.levels: list[list[DataFrame]] = []
        self.increments: list[DataFrame] = []

    def runs(self) -> list[DataFrame]:
        return [r for level in self.levels for r in level]

    def _sorted(self, keys: DataFrame) -> DataFrame:
        return written(keys.select("hi", "lo", "docs").sortWithinPartitions("hi", "lo"), "run")

    def _all(self, runs: list[DataFrame]) -> DataFrame:
        out = runs[0]
        for r in runs[1:]:
            out = out.unionByName(r)
        return out

    def add(self, lines: DataFrame) -> None:
        """Add a batch of (id, hi, lo) rows: its new keys as a run, its known keys as increments.

        A batch holds documents that no earlier batch held.
        """
        counted = lines.select("id", "hi", "lo").distinct().groupBy("hi", "lo").agg(F.count("*").alias("docs"))
        if self.runs():
            # One merge join tells both: keys without a match are new, the others are increments.
            seen = self._all(self.runs()).select("hi", "lo", F.lit(True).alias("known")).hint("merge")
            marked = written(counted.join(seen, ["hi", "lo"], "left"), "batch")
            run = self._sorted(marked.filter("known IS NULL"))
            self.increments.append(written(marked.filter("known").select("hi", "lo", "docs"), "increments"))
            dropped(marked)
        else:
            run = self._sorted(counted)
        if not self.levels:
            self.levels.append([])
        self.levels[0].append(run)
        self._compact()

    def _further(self) -> DataFrame:
        return self._all(self.increments).groupBy("hi", "lo").agg(F.sum("docs").cast("long").alias("docs"))

    def _compact(self) -> None:
        if len(self.increments) >= self.fanout:
            merged = written(self._further(), "increments")
            for old in self.increments:
                dropped(old)
            self.increments = [merged]
        for k in range(99):
            if k == len(self.levels) or len(self.levels[k]) < self.fanout:
                return
            # No key is in two runs, so a compaction only merges their order.
            merged = self._sorted(self._all(self.levels[k]).repartition("hi", "lo"))
            for old in self.levels[k]:
                dropped(old)
            if k + 1 == len(self.levels):
                self.levels.append([])
            self.levels[k + 1].append(merged)
            self.levels[k] = []

    def common(self, least: int) -> DataFrame:
        """Keys (hi, lo) found in at least ``least`` documents: a key's own run and its increments together."""
        if not self.runs():
            return self.spark.createDataFrame([], "hi long, lo long")
        total = self._all(self.runs())
        if self.increments:
            more = self._further().withColumnRenamed("docs", "more")
            total = total.join(more, ["hi", "lo"], "left").withColumn("docs", F.col("docs") + F.coalesce("more", F.lit(0)))
        return total.filter(F.col("docs") >= least).select("hi", "lo")


def drop_common_lines(
    docs: DataFrame, least_docs: int = 10, min_chars: int = 1, batches: int = 4, fanout: int = 3, id_col: str = "doc_id", text_col: str = "text", carry: tuple[str, ...] = ()
) -> DataFrame:
    """One row per row of ``docs``: its id, the columns of ``carry``, ``n_lines``, ``n_dropped`` and ``kept_text``.

    A line whose key is found in at least ``least_docs`` documents is dropped wherever it stands.
    """
    spark = docs.sparkSession
    lines = written(hashed_lines(docs, batches, min_chars, id_col, text_col), "lines")
    runs = LineRuns(spark, fanout)
    for k in range(batches):
        runs.add(lines.filter(F.col("batch") == k))
    common = written(runs.common(least_docs), "common")
    drops = lines.join(common, ["hi", "lo"], "left_semi").groupBy("id").agg(F.collect_set(F.struct("hi", "lo")).alias("drops"))
    through = [id_col, *(c for c in carry if c != id_col)]
    own = docs.select(F.col(text_col).alias("_text"), *(F.col(c).alias(f"_c{k}") for k, c in enumerate(through)))
    joined = own.join(drops, F.col("_c0").eqNullSafe(F.col("id")), "left").drop("id")
    spec = ", ".join(f"_c{k} {docs.schema[c].dataType.simpleString()}" for k, c in enumerate(through))

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in parts:
            n, gone, kept = [], [], []
            for text, drop in zip(b.column(0).to_pylist(), b.column(b.num_columns - 1).to_pylist(), strict=True):
                own = (text or "").split("\n")
                n.append(len(own))
                if not drop:
                    gone.append(0)
                    kept.append(text or "")
                    continue
                off = {(x["hi"], x["lo"]) for x in drop}
                stay = [line for line, h in zip(own, line_hashes(text, min_chars), strict=True) if h not in off]
                gone.append(len(own) - len(stay))
                kept.append("\n".join(stay))
            through = b.columns[1:-1]
            names = [*(f"_c{k}" for k in range(len(through))), "n_lines", "n_dropped", "kept_text"]
            yield pa.RecordBatch.from_arrays([*through, pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(kept, pa.string())], names=names)

    out = joined.mapInArrow(run, f"{spec}, n_lines long, n_dropped long, kept_text string")
    return out.select(*(F.col(f"_c{k}").alias(c) for k, c in enumerate(through)), "n_lines", "n_dropped", "kept_text")
