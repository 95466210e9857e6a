"""What service roles reach through cross arcs, as bits over the exposed domain roles.

The join plans of S9 make a row for each way from a service role to a domain role; here a task
holds, for each role with cross arcs of its own, the domain roles that these arcs reach as one row of bits, and joins the
rows of all roles that a service role reaches. Bounds on pairs and cells are checked before; beyond
them, or where a role is on both sides, there is no such form and the join plans run.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolereach.sources.shared import rows_of

#: Pairs that the driver reads of the cross arcs and of the domains' closure, and cells of a table of bits.
PAIRS_SENT, CELLS = 8_000_000, 1 << 28
#: Service pairs that a task gets on average, and cells or bytes of bits worked on at a time.
TASK_PAIRS, CHUNK = 200_000, 1 << 23


def _read(rel: DataFrame) -> np.ndarray:
    t = rel.select("src", "dst").toArrow()
    return np.stack([t.column(c).to_numpy() for c in ("src", "dst")]).astype(np.int64)


def _joined(rows: np.ndarray, bits: np.ndarray, groups: np.ndarray, n: int) -> np.ndarray:
    """For each of ``n`` groups, of which none is empty and whose numbers are sorted, the union of ``bits[rows]``."""
    out = np.zeros((n, bits.shape[1]), np.uint8)
    step = max(1, CHUNK // bits.shape[1])
    for at in range(0, len(rows), step):
        own = groups[at : at + step]
        first = np.flatnonzero(np.r_[True, own[1:] != own[:-1]])
        out[own[first]] |= np.bitwise_or.reduceat(bits[rows[at : at + step]], first, axis=0)
    return out


def _bits(x: np.ndarray, y: np.ndarray, rows: int, columns: int) -> np.ndarray:
    out = np.zeros((rows, -(-columns // 8)), np.uint8)
    np.bitwise_or.at(out, (x, y >> 3), (128 >> (y & 7)).astype(np.uint8))
    return out


class CrossBits:
    """Of each role with cross arcs, what it reaches through these (``reach``), and the heads that no other of its heads reaches (``own``)."""

    def __init__(self, service_closure: DataFrame, cross: np.ndarray, inner: np.ndarray):
        self.closure = service_closure
        self.sources, x = np.unique(cross[0], return_inverse=True)
        self.targets = np.unique(np.concatenate([cross[1], *inner]))
        n = len(self.targets)
        order = np.argsort(x, kind="stable")
        x, y = x[order], np.searchsorted(self.targets, cross[1])[order]
        below = _bits(*np.searchsorted(self.targets, inner), n, n)
        heads = _bits(x, y, len(self.sources), n)
        covered = _joined(y, below, x, len(self.sources))
        self.reach, self.own = heads | covered, heads & ~covered

    def pairs(self) -> DataFrame:
        """Pairs (src, dst) of service roles and the domain roles that they reach, each once."""
        return self._run(False)

    def needed(self) -> DataFrame:
        """Cross arcs (src, dst) that no other arc leads around."""
        return self._run(True)

    def _run(self, arcs: bool) -> DataFrame:
        spark = self.closure.sparkSession
        some = F.broadcast(spark.createDataFrame(pa.table({"via": self.sources})))
        ways = self.closure.select("src", F.col("dst").alias("via")).join(some, "via", "left_semi").select("src", "via")
        ways = ways.join(some.withColumnRenamed("via", "src"), "src", "left_semi") if arcs else ways
        ways = ways.unionByName(some.select(F.col("via").alias("src"), "via"))
        sent = spark.sparkContext.broadcast((self.sources, self.targets, self.reach, self.own))

        def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            sources, targets, reach, own = sent.value
            read = [np.stack([b.column(k).to_numpy(zero_copy_only=False) for k in range(2)]) for b in batches if b.num_rows]
            src, via = np.concatenate(read, axis=1) if read else np.zeros((2, 0), np.int64)
            order = np.argsort(src, kind="stable")
            src, via = src[order], via[order]
            row = np.searchsorted(sources, via)
            if arcs:  # a role's own row comes from ``own``, and stands here for nothing
                reach = np.concatenate([reach, np.zeros((1, reach.shape[1]), np.uint8)])
                row[src == via] = len(sources)
            ids, group = np.unique(src, return_inverse=True)
            step = max(1, CHUNK // len(targets))
            for at in range(0, len(ids), step):
                here = ids[at : at + step]
                lo, hi = np.searchsorted(group, [at, at + len(here)])
                found = _joined(row[lo:hi], reach, group[lo:hi] - at, len(here))
                if arcs:
                    found = own[np.searchsorted(sources, here)] & ~found
                x, y = np.nonzero(np.unpackbits(found, axis=1)[:, : len(targets)])
                for k in range(0, len(x), 65_536):
                    yield pa.RecordBatch.from_arrays([pa.array(here[x[k : k + 65_536]]), pa.array(targets[y[k : k + 65_536]])], names=["src", "dst"])

        return ways.repartition(max(1, -(-rows_of(self.closure) // TASK_PAIRS)), "src").mapInArrow(work, "src long, dst long")


def cross_bits(service_closure: DataFrame, cross: DataFrame, inner: DataFrame) -> CrossBits | None:
    """``inner``: the closure pairs of exposed domain roles. None where the join plans have to run."""
    if not 0 < rows_of(cross) <= PAIRS_SENT:
        return None
    n = cross.agg(F.countDistinct("src").alias("a"), F.countDistinct("dst").alias("b"), F.count_if(F.isnull("src") | F.isnull("dst")).alias("null")).first()
    if n["null"] or max(n["a"], n["b"]) * n["b"] > CELLS or inner.limit(PAIRS_SENT + 1).count() > PAIRS_SENT:
        return None
    made_of = _read(cross), _read(inner)
    targets = np.unique(np.concatenate([made_of[0][1], *made_of[1]]))
    if max(n["a"], len(targets)) * len(targets) > CELLS or len(np.intersect1d(made_of[0][0], targets)):
        return None
    both = F.broadcast(service_closure.sparkSession.createDataFrame(pa.table({"id": targets})))
    if service_closure.select(F.explode(F.array("src", "dst")).alias("id")).join(both, "id", "left_semi").limit(1).count():
        return None
    return CrossBits(service_closure, *made_of)
