"""Closure from scratch (S1-S9): the loaders and the measured baseline."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolereach.operators.crossbits import cross_bits
from rolereach.operators.relations import below, chain, compose, minus, nodes_of, proper, union
from rolereach.schemas import CyclicGraphError
from rolereach.sources.shared import rows_of, settled

METHODS = ("doubling", "seminaive", "sql", "levels")


def static_closure(arcs: DataFrame, method: str = "doubling") -> DataFrame:
    """All pairs joined by a path of an acyclic graph."""
    return {"doubling": _doubling, "seminaive": _seminaive, "sql": _sql, "levels": _levels}[method](arcs.select("src", "dst"))


def _doubling(arcs: DataFrame) -> DataFrame:
    """S3: compose the closure so far with itself; rounds grow with the logarithm of the depth."""
    known = settled(proper(arcs).distinct())
    n = rows_of(known)
    while n:
        wider = settled(union(known, proper(chain(known, known))))
        m = rows_of(wider)
        known = wider
        if m == n:
            break
        n = m
    return known


def _seminaive(arcs: DataFrame) -> DataFrame:
    """Extend only the last round's new pairs by one arc."""
    arcs = settled(proper(arcs).distinct())
    known = fresh = arcs
    while rows_of(fresh):
        fresh = settled(minus(compose(fresh, arcs), known))
        known = settled(known.unionByName(fresh))
    return known


def _sql(arcs: DataFrame) -> DataFrame:
    """A recursive SQL query. It follows paths, not pairs: for tree-like graphs of at most 100 levels."""
    spark = arcs.sparkSession
    arcs.createOrReplaceTempView("_recursive_arcs")
    return spark.sql(
        """
        WITH RECURSIVE reach(src, dst) AS (
          SELECT src, dst FROM _recursive_arcs
          UNION ALL
          SELECT r.src, a.dst FROM reach r JOIN _recursive_arcs a ON r.dst = a.src)
        SELECT DISTINCT src, dst FROM reach"""
    )


def _levels(arcs: DataFrame) -> DataFrame:
    """Nodes by level from the sinks up, each taking over its children's descendants."""
    arcs = settled(proper(arcs).distinct())
    left, done = arcs, None
    while rows_of(left):
        ready = left.select("src").distinct().join(left.groupBy("src").agg(F.count("*").alias("n")), "src")
        inner = left.select(F.col("src").alias("dst")).distinct()
        ready = ready.join(left.join(inner, "dst", "left_semi").select("src").distinct(), "src", "left_anti").select("src")
        level = left.join(ready, "src", "left_semi").select("src", "dst")
        if not level.limit(1).count():
            raise CyclicGraphError("no node is free of unfinished children")
        # Children that are sources themselves are finished, so their own sets are whole.
        own = arcs.join(ready, "src", "left_semi").select("src", "dst")
        wide = own if done is None else union(own, chain(own, done))
        done = settled(wide if done is None else done.unionByName(wide))
        left = settled(left.join(ready, "src", "left_anti"))
    return done if done is not None else arcs


#: Arcs of one part up to which a task works out its closure by itself, and arcs that a task gets on average.
PART_ARCS, TASK_ARCS = 20_000, 200_000


def closure_by_parts(arcs: DataFrame, part: str) -> DataFrame:
    """S1 for arcs (src, dst, part) of which no path leaves its part: no pair is shuffled or stored.

    The result is a plan, worked out where it is read; it holds each pair once.
    """
    return by_parts(arcs.withColumn("mark", F.lit(False)), part, _closed, static_closure)


def by_parts(arcs: DataFrame, part: str, work: Callable, joins: Callable, task_arcs: int = TASK_ARCS) -> DataFrame:
    """Pairs made of arcs (src, dst, part, mark) by ``work`` in tasks that hold whole parts.

    That no path leaves its part is checked: a role with arcs of two parts sends all to ``joins``, which takes (src, dst, mark).
    So does a null part, and a part of more than ``PART_ARCS`` arcs goes there alone.
    """
    arcs = settled(proper(arcs.select("src", "dst", F.col(part).alias("part"), "mark")).distinct())
    ends = arcs.select(F.col("src").alias("id"), "part").unionByName(arcs.select(F.col("dst").alias("id"), "part"))
    split = ends.groupBy("id").agg(F.min("part").alias("a"), F.max("part").alias("b")).filter("a IS NULL OR a <> b")
    if split.limit(1).count() or arcs.filter("part IS NULL").limit(1).count():
        return joins(arcs.drop("part"))
    sizes = arcs.groupBy("part").agg(F.count("*").alias("n"))
    large = settled(sizes.filter(F.col("n") > PART_ARCS).select("part"))
    some = arcs.join(large, "part", "left_anti") if rows_of(large) else arcs
    # Tasks are dealt by hash, so a part lies in one task; its closure is larger than its arcs, so tasks get few arcs.
    some = some.select("src", "dst", F.xxhash64("part").alias("part"), F.col("mark").cast("long").alias("mark")).repartition(max(1, -(-rows_of(arcs) // task_arcs)), "part")
    out = some.mapInArrow(work, "src long, dst long")
    return out.unionByName(joins(arcs.join(large, "part", "left_semi").drop("part"))) if rows_of(large) else out


def read_parts(batches: Iterator[pa.RecordBatch]):
    """A task's ids; its arcs as positions among them, with marks; and which of them lie in parts where a role has several arcs out or reaches itself."""
    read = [np.stack([b.column(k).to_numpy(zero_copy_only=False) for k in range(4)]) for b in batches if b.num_rows]
    src, dst, part, mark = np.concatenate(read, axis=1) if read else np.zeros((4, 0), np.int64)
    ids, ends = np.unique(np.concatenate([src, dst]), return_inverse=True)
    x, y = ends.reshape(2, -1)
    to = np.full(len(ids) + 1, len(ids))
    to[x] = y
    for _ in range(len(ids).bit_length()):
        to = to[to]
    odd = (np.bincount(x, minlength=len(ids)) > 1) | (to[:-1] < len(ids))
    return ids, x, y, mark > 0, np.isin(part, part[odd[x]])


def pair_batches(ids: np.ndarray, x: np.ndarray, y: np.ndarray) -> Iterator[pa.RecordBatch]:
    for at in range(0, len(x), 65_536):
        yield pa.RecordBatch.from_arrays([pa.array(ids[v[at : at + 65_536]]) for v in (x, y)], names=["src", "dst"])


def _closed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The closure of a task's arcs."""
    ids, x, y, _, apart = read_parts(batches)
    for some, tree in ((~apart, True), (apart, False)):
        for a, b in steps_of(x[some], y[some], len(ids), tree):
            yield from pair_batches(ids, a, b)


def steps_of(src: np.ndarray, dst: np.ndarray, n: int, tree: bool) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """New pairs by the length of path. Where each role has one arc out at most and none reaches itself (``tree``) all are new."""
    order = np.argsort(src, kind="stable")
    src, dst = src[order], dst[order]
    first = np.searchsorted(src, np.arange(n + 1))
    count, known = np.diff(first), src * n + dst
    x, y = src, dst
    while len(x):
        yield x, y
        more = count[y]
        at = np.repeat(first[y] - np.cumsum(more) + more, more) + np.arange(more.sum())
        x, y = np.repeat(x, more), dst[at]
        if not tree:
            fresh = np.setdiff1d((x * n + y)[x != y], known)
            known = np.union1d(known, fresh)
            x, y = fresh // n, fresh % n


def reachable_by_search(arcs: DataFrame, src: int, dst: int, most_rounds: int = 10_000) -> bool:
    """Decide one request by searching, one frontier join per step."""
    spark = arcs.sparkSession
    frontier = spark.createDataFrame([(int(src),)], "id long")
    seen = frontier
    for _ in range(most_rounds):
        frontier = settled(arcs.join(frontier, arcs.src == frontier.id).select(F.col("dst").alias("id")).distinct().join(seen, "id", "left_anti"))
        if frontier.filter(F.col("id") == dst).limit(1).count():
            return True
        if not frontier.limit(1).count():
            return False
        seen = settled(seen.unionByName(frontier))
    return False


def enumerate_paths(arcs: DataFrame, longest: int, limit: int) -> DataFrame:
    """Paths of at most ``longest`` arcs as arrays, at most ``limit`` of them: their number is exponential."""
    level = arcs.select(F.array("src", "dst").alias("path"))
    every = level
    for _ in range(longest - 1):
        level = level.join(arcs, F.element_at("path", -1) == F.col("src")).select(F.concat("path", F.array("dst")).alias("path"))
        every = every.unionByName(level)
    return every.orderBy(F.size("path"), "path").limit(limit)


def witness_path(arcs: DataFrame, closure: DataFrame, src: int, dst: int) -> list[int]:
    """One path from src to dst, by least next node; searches only the interval between them."""
    inside = below(closure.filter(F.col("src") == src), nodes_of(closure.filter("false")).unionByName(arcs.sparkSession.createDataFrame([(src,)], "id long")))
    to = closure.filter(F.col("dst") == dst).select(F.col("src").alias("id")).unionByName(arcs.sparkSession.createDataFrame([(dst,)], "id long"))
    between = inside.join(to, "id", "left_semi")
    some = settled(arcs.join(between.select(F.col("id").alias("src")), "src", "left_semi").join(between.select(F.col("id").alias("dst")), "dst", "left_semi").select("src", "dst"))
    path = [src]
    while path[-1] != dst:
        step = some.filter(F.col("src") == path[-1]).agg(F.min("dst")).first()[0]
        if step is None:
            return []
        path.append(step)
    return path


def compose_exposed_closure(service_closure: DataFrame, cross: DataFrame, domain_closure: DataFrame) -> DataFrame:
    """The closure of the exposed graph in two joins, since cross arcs only leave the service graph; by bits within their bounds."""
    inner = exposed_inner(cross, domain_closure)
    bits = cross_bits(service_closure, cross, inner)
    if bits is not None:
        return union(service_closure, inner).unionByName(bits.pairs())
    up = chain(service_closure, cross).unionByName(cross.select("src", "dst")).distinct()
    return union(service_closure, inner, up, chain(up, inner))


def exposed_inner(cross: DataFrame, domain_closure: DataFrame) -> DataFrame:
    """The closure pairs that leave exposed domain roles."""
    exposed = below(domain_closure, cross.select(F.col("dst").alias("id")).distinct())
    return domain_closure.join(exposed.select(F.col("id").alias("src")), "src", "left_semi")


def assert_acyclic(arcs: DataFrame, closure: DataFrame) -> None:
    """Raise on a cycle. ``closure`` may hold self-pairs only if built from a cyclic graph."""
    if closure.join(closure.select(F.col("dst").alias("src"), F.col("src").alias("dst")), ["src", "dst"], "left_semi").limit(1).count():
        raise CyclicGraphError("two roles reach each other")
