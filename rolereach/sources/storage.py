"""Stored closures: versions, delta files, compaction, buckets (section 4's storage decisions)."""

from __future__ import annotations

import json
import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rolereach.functions.ids import role_domain
from rolereach.operators.incremental import ClosureDelta
from rolereach.operators.relations import minus
from rolereach.schemas import PAIRS
from rolereach.sources.shared import small


class VersionedRelation:
    """A relation of pairs as a base and deltas, in any store that Spark reads.

    A commit writes its delta under a new version and then the manifest of that version;
    a reader takes the newest manifest, so a half-written version is never seen. Nothing is
    overwritten. A batch id that was committed before is not applied again.
    """

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def _fs(self, path: str):
        at = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return at, at.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())

    def _versions(self) -> list[int]:
        at, fs = self._fs(f"{self.path}/manifests")
        if not fs.exists(at):
            return []
        return sorted(int(s.getPath().getName().split(".")[0]) for s in fs.listStatus(at) if s.getPath().getName().endswith(".json"))

    def manifest(self, version: int | None = None) -> dict:
        versions = self._versions()
        if not versions:
            return {"version": 0, "base": None, "deltas": [], "batches": [], "rows": 0, "changed": 0}
        v = versions[-1] if version is None else version
        at, fs = self._fs(f"{self.path}/manifests/{v:012d}.json")
        stream = fs.open(at)
        try:
            text = self.spark._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")
        finally:
            stream.close()
        return json.loads(text)

    def _publish(self, manifest: dict) -> None:
        at, fs = self._fs(f"{self.path}/manifests/{manifest['version']:012d}.json")
        tmp, _ = self._fs(f"{self.path}/manifests/_{uuid.uuid4().hex}")
        out = fs.create(tmp)
        out.write(bytearray(json.dumps(manifest).encode()))
        out.close()
        if not fs.rename(tmp, at):
            raise RuntimeError(f"version {manifest['version']} was published by someone else")

    def _put(self, rel: DataFrame, name: str) -> str:
        path = f"{self.path}/{name}-{uuid.uuid4().hex}"
        rel.select("src", "dst", role_domain("dst").alias("domain")).repartition("domain", "src").sortWithinPartitions("src", "dst").write.partitionBy("domain").parquet(path)
        return path

    def _get(self, path: str) -> DataFrame:
        return self.spark.read.schema(PAIRS.simpleString()[7:-1].replace(":", " ") + ", domain int").parquet(path)

    def create(self, rel: DataFrame) -> int:
        return self._next(base=self._put(rel, "base"), deltas=[], rows=rel.count(), changed=0)

    def _next(self, **changes) -> int:
        m = self.manifest() | changes
        m["version"] = self.manifest()["version"] + 1
        self._publish(m)
        return m["version"]

    def commit(self, delta: ClosureDelta, batch: str | None = None, compact_at: float = 0.1, most_deltas: int = 64) -> int:
        """Publish a delta; compacts when the deltas come to ``compact_at`` of the base or are more than ``most_deltas``."""
        m = self.manifest()
        if batch is not None and batch in m["batches"]:
            return m["version"]
        entry = {"added": self._put(delta.added, "added"), "removed": self._put(delta.removed, "removed")}
        n = sum(self._get(p).count() for p in entry.values())
        v = self._next(deltas=[*m["deltas"], entry], batches=[*m["batches"], *([batch] if batch is not None else [])], changed=m["changed"] + n)
        if m["changed"] + n > compact_at * max(1, m["rows"]) or len(m["deltas"]) + 1 > most_deltas:
            v = self.compact()
        return v

    def read(self, version: int | None = None, domain: int | None = None) -> DataFrame:
        """The relation at a version, by one anti-join of the base with all deltas' net change; ``domain`` prunes to the files of one target domain."""
        m = self.manifest(version)
        if m["base"] is None:
            return self.spark.createDataFrame([], PAIRS)
        pick = lambda p: self._get(p) if domain is None else self._get(p).filter(F.col("domain") == domain)
        base = pick(m["base"]).select("src", "dst")
        if not m["deltas"]:
            return base
        steps = [pick(d[side]).select("src", "dst", F.lit(2 * k + (side == "added")).alias("_step")) for k, d in enumerate(m["deltas"]) for side in ("removed", "added")]
        # The last step that names a pair decides on it; an even one is a removal.
        net = reduce(DataFrame.unionByName, steps).groupBy("src", "dst").agg(F.max("_step").alias("_step"))
        return minus(base, small(net, m["changed"])).unionByName(net.filter("_step % 2 = 1").select("src", "dst"))

    def compact(self) -> int:
        rel = self.read()
        return self._next(base=self._put(rel, "base"), deltas=[], rows=rel.count(), changed=0)


def save_bucketed(closure: DataFrame, name: str, buckets: int) -> None:
    """Both copies of a closure, bucketed and sorted by source and by target, for joins without a shuffle of it."""
    for key in ("src", "dst"):
        closure.select("src", "dst").write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(f"{name}_by_{key}")


def adjacency(closure: DataFrame) -> DataFrame:
    """The packed form (src, domain, dsts array)."""
    return closure.groupBy("src", role_domain("dst").alias("domain")).agg(F.sort_array(F.collect_set("dst")).alias("dsts"))


def from_adjacency(packed: DataFrame) -> DataFrame:
    return packed.select("src", F.explode("dsts").alias("dst"))
