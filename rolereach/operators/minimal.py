"""Redundant arcs, reducible roles and conflicts."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolereach.functions.ids import role_domain
from rolereach.operators.incremental import known_of
from rolereach.operators.located import PAIRS_READ
from rolereach.operators.relations import above, below, flipped, meet, minus, self_pairs, union
from rolereach.operators.static import reachable_by_search
from rolereach.sources.shared import rows_of, settled, small


def _is_small(closure: DataFrame) -> bool:
    n = getattr(closure, "_rows", None)
    return n is not None and n <= PAIRS_READ


def _held(closure: DataFrame, asked: DataFrame) -> DataFrame:
    """The rows of ``asked`` whose pair (a, b) the closure holds; the closure is filtered in place while the pairs are few."""
    if _is_small(closure):
        return asked.join(closure.select(F.col("src").alias("a"), F.col("dst").alias("b")), ["a", "b"], "left_semi")
    pairs = settled(asked.select(F.col("a").alias("src"), F.col("b").alias("dst")).distinct())
    known = known_of(closure, pairs).select(F.col("src").alias("a"), F.col("dst").alias("b"))
    return asked.join(known, ["a", "b"], "left_semi")


def _beside(arcs: DataFrame, own: DataFrame, rows: int | None) -> DataFrame:
    """The arcs that share their tail or their head with one of ``own``: all that R1 looks at, read off the graph by two scans."""
    tails, heads = (small(own.select(c).distinct(), rows) for c in ("src", "dst"))
    return settled(union(arcs.join(tails, "src", "left_semi"), arcs.join(heads, "dst", "left_semi")))


def redundant_arcs(arcs: DataFrame, closure: DataFrame, candidates: DataFrame | None = None) -> DataFrame:
    """Arcs (x, y) of which another arc leads on: x reaches the tail of another arc into y.

    Each candidate is compared with the arcs into its head or, if those are fewer, with the arcs out of
    its tail; so a hub with many leaves costs its leaves, not their number times its reach.
    """
    every = arcs.select("src", "dst")
    own = every if candidates is None else candidates.select("src", "dst")
    if candidates is not None:
        every = _beside(every, own, getattr(candidates, "_rows", None))
    into = every.groupBy("dst").agg(F.count("*").alias("_in"))
    out = every.groupBy("src").agg(F.count("*").alias("_out"))
    own = own.join(into, "dst", "left").join(out, "src", "left").fillna(0, ["_in", "_out"])
    own = own.filter("_in > 0 AND _out > 0").withColumn("_by_head", F.col("_in") <= F.col("_out")).select("src", "dst", "_by_head")
    heads = every.select(F.col("src").alias("p"), "dst")
    tails = every.select("src", F.col("dst").alias("q"))
    asked = own.filter("_by_head").join(heads, "dst").filter("p <> src").select("src", "dst", F.col("src").alias("a"), F.col("p").alias("b"))
    asked = asked.unionByName(own.filter("NOT _by_head").join(tails, "src").filter("q <> dst").select("src", "dst", F.col("q").alias("a"), F.col("dst").alias("b")))
    return _held(closure, asked).select("src", "dst").distinct()


def redundant_after_insert(arcs: DataFrame, closure: DataFrame, inserted: DataFrame, exclude_self: bool = True) -> DataFrame:
    """R2: arcs (x, y) with x at or above the tail and y at or below the head of an inserted pair other than itself.

    The closure is scanned against the broadcast ends; arcs are narrowed to those sources and targets before they meet.
    """
    inserted = inserted if getattr(inserted, "_rows", None) is not None else settled(inserted.select("src", "dst").distinct())
    n = rows_of(inserted)
    c = small(inserted.select(F.col("src").alias("p"), F.col("dst").alias("q")), n)
    up = closure.select("src", F.col("dst").alias("p")).join(small(inserted.select(F.col("src").alias("p")).distinct(), n), "p", "left_semi")
    up = settled(up.select("src", "p").unionByName(self_pairs(inserted, "src").select("src", F.col("dst").alias("p"))))
    down = closure.select(F.col("src").alias("q"), "dst").join(small(inserted.select(F.col("dst").alias("q")).distinct(), n), "q", "left_semi")
    down = settled(down.select("q", "dst").unionByName(self_pairs(inserted, "dst").select(F.col("src").alias("q"), "dst")))
    some = arcs.select("src", "dst").join(small(up.select("src").distinct(), rows_of(up)), "src", "left_semi").join(small(down.select("dst").distinct(), rows_of(down)), "dst", "left_semi")
    hit = some.join(small(up), "src").join(c, "p").join(small(down), ["q", "dst"], "left_semi")
    if exclude_self:
        hit = hit.filter((F.col("src") != F.col("p")) | (F.col("dst") != F.col("q")))
    return hit.select("src", "dst").distinct()


def redundant_after(arcs: DataFrame, closure: DataFrame, inserted: DataFrame) -> DataFrame:
    """Arcs of a graph, minimal before, that are redundant once arcs came in: R1 for the new ones, R2 for the others.

    On a closure of few known rows one plan of R1 for all arcs costs less than the scans that R2 saves.
    """
    if _is_small(closure):
        return redundant_arcs(arcs, closure)
    inserted = inserted if getattr(inserted, "_rows", None) is not None else settled(inserted.select("src", "dst").distinct())
    return union(redundant_arcs(arcs, closure, inserted), redundant_after_insert(arcs, closure, inserted))


def reduce_graph(arcs: DataFrame, closure: DataFrame, method: str = "closure") -> DataFrame:
    """The transitive reduction. ``recursive`` (B4) removes one arc at a time by search, for small graphs."""
    if method == "closure":
        return minus(arcs.select("src", "dst"), redundant_arcs(arcs, closure))
    left = arcs.select("src", "dst")
    for r in arcs.orderBy("src", "dst").collect():
        rest = left.filter(~((F.col("src") == r["src"]) & (F.col("dst") == r["dst"])))
        if reachable_by_search(rest, r["src"], r["dst"]):
            left = rest
    return left


def reducible_pairs(masks: DataFrame) -> DataFrame:
    """Rows (a, b), a < b: the least role of each group of roles of one domain with equal sets, and another of it."""
    own = masks.withColumn("domain", role_domain("role"))
    least = own.groupBy("domain", "mask").agg(F.min("role").alias("a"), F.count("*").alias("n")).filter("n > 1")
    return own.join(least, ["domain", "mask"]).filter("role > a").select("a", F.col("role").alias("b"))


def null_roles(masks: DataFrame) -> DataFrame:
    """Roles without privileges."""
    return masks.filter("mask = 0").select(F.col("role").alias("id"))


def is_minimal(arcs: DataFrame, closure: DataFrame, masks: DataFrame | None = None) -> bool:
    """Neither a redundant arc nor a reducible pair."""
    if redundant_arcs(arcs, closure).limit(1).count():
        return False
    return masks is None or not reducible_pairs(masks).limit(1).count()


def conflict_violations(closure: DataFrame, restricted: DataFrame) -> DataFrame:
    """Forbidden pairs that the closure holds."""
    return meet(restricted.select("src", "dst"), closure).distinct()


def mutual_conflict_violations(closure: DataFrame, unordered: DataFrame) -> DataFrame:
    """Rows (a, b) of which one reaches the other."""
    both = unordered.select(F.col("a").alias("src"), F.col("b").alias("dst"))
    hit = conflict_violations(closure, both.unionByName(flipped(both)))
    return hit.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()


def co_access_violations(closure: DataFrame, unordered: DataFrame) -> DataFrame:
    """Rows (role, a, b): a role that reaches both roles of a pair that none may hold together."""
    to = closure.select(F.col("src").alias("role"), "dst")
    return to.join(unordered, F.col("dst") == F.col("a")).select("role", "a", "b").join(to.withColumnRenamed("dst", "b"), ["role", "b"], "left_semi").select("role", "a", "b").distinct()


def recheck_domains(added: DataFrame, restricted: DataFrame, domains: list[int]) -> DataFrame:
    """Violations among new pairs that end in the given domains only."""
    some = restricted.filter(role_domain("dst").isin(domains))
    return conflict_violations(added.filter(role_domain("dst").isin(domains)), some)


def guarded(update: Callable, closure: DataFrame, restricted: DataFrame):
    """Run an update that returns a delta; give (closure, legal, violations), the old closure if it is illegal."""
    delta = update(closure)
    violations = conflict_violations(delta.added, restricted)
    legal = not violations.limit(1).count()
    return (delta.apply(closure) if legal else closure), legal, violations


def interval(closure: DataFrame, src: DataFrame, dst: DataFrame) -> DataFrame:
    """Roles at or below ``src`` and at or above ``dst``."""
    return below(closure, src).join(above(closure, dst), "id", "left_semi")


