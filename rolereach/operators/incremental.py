"""The core methods: insertion and deletion of a closed set into and from a stored closure (M1, M2).

Both are fixed join plans without iteration. Where the closure pairs around the update are
few, the same joins run on those pairs alone (``located``); otherwise the update set is
broadcast when its counted rows allow. The closure is read in place and never rewritten:
what is returned is a delta.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolereach.operators import located
from rolereach.operators.relations import chain, empty, flipped, meet, minus, nodes_of, onward, pairs_from, proper, self_pairs, union, with_self_pairs
from rolereach.operators.static import by_parts, pair_batches, read_parts, static_closure, steps_of
from rolereach.sources.shared import rows_of, settled, small

#: Arcs that a task gets on average where it deletes: it holds their closure, suspects and trusted pairs.
CUT_ARCS = 50_000

#: ``auto``: the located form where its bounds hold, else join plans; ``joins``: join plans always.
STRATEGIES = ("auto", "joins")


@dataclass
class ClosureDelta:
    """What an update adds to and removes from a closure (A5: its impact)."""

    added: DataFrame
    removed: DataFrame

    def settle(self) -> ClosureDelta:
        """The same with both sides computed once and counted."""
        for side in ("added", "removed"):
            if getattr(getattr(self, side), "_rows", None) is None:
                setattr(self, side, settled(getattr(self, side)))
        return self

    def apply(self, closure: DataFrame) -> DataFrame:
        """The closure with the delta: scanned once, the removed pairs broadcast while they are few. Copies and counts go along."""
        self.settle()
        gone, new = rows_of(self.removed), rows_of(self.added)
        out = self._applied(closure, gone, new)
        if hasattr(closure, "_by_dst"):
            out._by_dst = self._applied(closure._by_dst, gone, new)
        if getattr(closure, "_rows", None) is not None:
            out._rows = closure._rows - gone + new
        return out

    def _applied(self, rel: DataFrame, gone: int, new: int) -> DataFrame:
        out = rel.select("src", "dst")
        if gone:
            out = minus(out, small(self.removed)).select("src", "dst")
        return out.unionByName(self.added.select("src", "dst")) if new else out

    def rows(self) -> DataFrame:
        """Rows (src, dst, change)."""
        return self.added.select("src", "dst", F.lit("added").alias("change")).unionByName(self.removed.select("src", "dst", F.lit("removed").alias("change")))


def through(closure: DataFrame, update: DataFrame, rows: int | None = None) -> DataFrame:
    """Pairs whose ends are joined by a pair of ``update`` with closure or nothing on either side.

    Ends of the update count as reaching themselves, so nodes new to the graph need no stored self-pair (M3).
    """
    e = small(update.select("src", "dst"), rows)
    left = settled(chain(closure, e).unionByName(update.select("src", "dst")).distinct())
    return proper(chain(small(left), closure).unionByName(left)).distinct()


def known_of(closure: DataFrame, rel: DataFrame) -> DataFrame:
    """The pairs of a small relation that the closure holds: the closure is filtered in place, never shuffled."""
    return meet(closure.select("src", "dst"), small(rel))


def insert_closed_set(closure: DataFrame, update: DataFrame, rows: int | None = None, strategy: str = "auto") -> ClosureDelta:
    """M1: two equi-joins, then the difference from what the closure holds.

    As a join plan it scans the closure three times against broadcast sides; the closure is never
    shuffled while the sets around the update stay within the checked size.
    """
    if strategy == "auto":
        found = located.insertion(closure, update, bridge=False)
        if found is not None:
            return ClosureDelta(pairs_from(closure.sparkSession, found), empty(closure))
    pairs = settled(through(closure, update, rows))
    return ClosureDelta(minus(pairs, known_of(closure, pairs)), empty(closure))


def delete_closed_set(arcs: DataFrame, closure: DataFrame, update: DataFrame, localise: bool = True, rows: int | None = None, strategy: str = "auto") -> ClosureDelta:
    """M2: over-delete, then repair what trusted pairs and surviving arcs still join.

    ``localise`` (M2a) keeps only trusted pairs that can take part in a repair: those that
    leave a suspect's source or enter a suspect's target. Without it (M2b) all are kept.
    """
    if strategy == "auto" and localise:
        found = located.deletion(arcs, closure, update)
        if found is not None:
            return ClosureDelta(empty(closure), pairs_from(closure.sparkSession, found))
    suspects, trusted, repaired = deletion_parts(arcs, closure, update, localise, rows)
    return ClosureDelta(empty(closure), minus(known_of(closure, suspects), repaired))


def cut_by_parts(arcs: DataFrame, update: DataFrame, part: str) -> DataFrame:
    """M2 for arcs (src, dst, part) of which no path leaves its part: each task closes its parts and deletes a closed set from them.

    Returns the closure without what the deletion removes, as a plan; no pair is shuffled or stored. Parts that
    ``by_parts`` does not deal to tasks are closed and cut by join plans.
    """
    gone = small(update.select("src", "dst", F.lit(True).alias("mark")).distinct())
    marked = arcs.select("src", "dst", part).join(gone, ["src", "dst"], "left").fillna(False, ["mark"])

    def joins(some: DataFrame) -> DataFrame:
        own = settled(some.select("src", "dst").distinct())
        closure = static_closure(own)
        return delete_closed_set(own, closure, settled(some.filter("mark").select("src", "dst").distinct())).apply(closure)

    return by_parts(marked, part, _cut, joins, CUT_ARCS)


def _expanded(left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Pairs (x, z) with (x, y) in left and (y, z) in right, as two rows, repeats included."""
    right = right[:, np.argsort(right[0], kind="stable")]
    first, last = (np.searchsorted(right[0], left[1], side) for side in ("left", "right"))
    more = last - first
    at = np.repeat(first - np.cumsum(more) + more, more) + np.arange(more.sum())
    return np.stack([np.repeat(left[0], more), right[1][at]])


def _cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """M2 on a task's closure, step by step as in ``deletion_parts``."""
    ids, x, y, mark, apart = read_parts(batches)
    n = max(1, len(ids))
    made = [np.stack(p) for some, tree in ((~apart, True), (apart, False)) for p in steps_of(x[some], y[some], n, tree)]
    closure = np.concatenate(made, axis=1) if made else np.zeros((2, 0), np.int64)
    gone, kept = np.stack([x[mark], y[mark]]), np.stack([x[~mark], y[~mark]])
    itself = lambda v: np.stack([np.unique(v)] * 2)
    among = lambda v, some: np.bincount(some, minlength=n)[v] > 0
    up = np.concatenate([closure[:, among(closure[1], gone[0])], itself(gone[0])], axis=1)
    down = np.concatenate([closure[:, among(closure[0], gone[1])], itself(gone[1])], axis=1)
    s = _expanded(_expanded(up, gone), down)
    suspects = np.unique(s[0][s[0] != s[1]] * n + s[1][s[0] != s[1]])
    suspect = np.isin(closure[0] * n + closure[1], suspects)
    trusted = closure[:, ~suspect]
    a, b = suspects // n, suspects % n
    heads = np.concatenate([trusted[:, among(trusted[0], a)], itself(a)], axis=1)
    tails = np.concatenate([trusted[:, among(trusted[1], b)], itself(b)], axis=1)
    second = np.concatenate([heads, _expanded(heads, kept)], axis=1)
    second = np.unique(second[0] * n + second[1])
    found = _expanded(np.stack([second // n, second % n]), tails)
    yield from pair_batches(ids, *trusted)
    back = closure[:, suspect]
    yield from pair_batches(ids, *back[:, np.isin(back[0] * n + back[1], found[0] * n + found[1])])


def deletion_parts(arcs: DataFrame, closure: DataFrame, update: DataFrame, localise: bool = True, rows: int | None = None):
    """Suspects, trusted and repaired pairs of a deletion."""
    suspects = settled(through(closure, update, rows))  # read five times
    trusted = minus(closure.select("src", "dst"), small(suspects))
    surviving = minus(arcs.select("src", "dst"), small(update, rows))
    if not localise:
        return suspects, trusted, _repair(suspects, trusted, surviving, False)
    # Start from the side with fewer closure pairs: a hub reaches nearly all, but few reach its leaves, or the other way.
    if _from_sources(closure, suspects):
        return suspects, trusted, _repair(suspects, trusted, surviving, True)
    return suspects, trusted, flipped(_repair(flipped(suspects), flipped(trusted), flipped(surviving), True))


def _from_sources(closure: DataFrame, suspects: DataFrame) -> bool:
    """Whether no more closure pairs leave suspects' sources than enter their targets; one scan counts both."""
    n = rows_of(suspects)
    side = lambda end: small(suspects.select(end).distinct().withColumn(f"_{end}", F.lit(1)), n)
    both = closure.select("src", "dst").join(side("src"), "src", "left").join(side("dst"), "dst", "left").agg(F.sum("_src").alias("a"), F.sum("_dst").alias("b")).first()
    return (both["a"] or 0) <= (both["b"] or 0)


def _leaving(trusted: DataFrame, suspects: DataFrame) -> DataFrame:
    """Trusted pairs that leave a suspect's source."""
    return trusted.join(small(suspects.select("src").distinct(), rows_of(suspects)), "src", "left_semi").select("src", "dst")


def _entering(trusted: DataFrame, suspects: DataFrame) -> DataFrame:
    """Trusted pairs that enter a suspect's target."""
    return trusted.join(small(suspects.select("dst").distinct(), rows_of(suspects)), "dst", "left_semi").select("src", "dst")


def _repair(suspects: DataFrame, trusted: DataFrame, surviving: DataFrame, localise: bool) -> DataFrame:
    """Suspects (x, y) with x to p trusted or x = p; p to q a surviving arc or p = q; q to y trusted or q = y."""
    heads, tails = (_leaving(trusted, suspects), _entering(trusted, suspects)) if localise else (trusted, trusted)
    second = onward(heads.unionByName(self_pairs(suspects, "src")), surviving).distinct()
    return meet(suspects, onward(second, tails).distinct())


def delete_any_set(arcs: DataFrame, closure: DataFrame, update: DataFrame, rows: int | None = None, strategy: str = "auto") -> tuple[ClosureDelta, int]:
    """Delete arcs that need not form a closed set [design]; also the number of repair rounds.

    The located form needs one round at any set. As join plans: over-deletion as in M2; then suspects are
    proven from trusted pairs, surviving arcs and suspects proven before, whose joined lengths double
    each round. A closed set is repaired by the first round; the last round finds nothing.
    """
    if strategy == "auto":
        found = located.deletion(arcs, closure, update)
        if found is not None:
            return ClosureDelta(empty(closure), pairs_from(closure.sparkSession, found)), 1
    suspects, trusted, repaired = deletion_parts(arcs, closure, update, True, rows)
    proven = settled(repaired)
    n, rounds, near = rows_of(proven), 1, None
    while n:
        if near is None:  # trusted pairs that can extend a proof
            near = settled(_leaving(trusted, suspects).withColumn("is_head", F.lit(1)).unionByName(_entering(trusted, suspects).withColumn("is_head", F.lit(0))))
        first, last = (near.filter(F.col("is_head") == k).select("src", "dst").unionByName(proven) for k in (1, 0))
        fresh = settled(minus(meet(suspects, chain(first, last)), proven))
        rounds += 1
        more = rows_of(fresh)
        if not more:
            break
        proven = settled(proven.unionByName(fresh))
        n += more
    return ClosureDelta(empty(closure), minus(known_of(closure, suspects), proven)), rounds


def replace_arcs(arcs: DataFrame, closure: DataFrame, old: DataFrame, new: DataFrame) -> tuple[DataFrame, DataFrame]:
    """M5: an update is a deletion and an insertion, each of a closed set. Returns new arcs and closure."""
    less = delete_closed_set(arcs, closure, old).apply(closure)
    return union(minus(arcs, old), new), insert_closed_set(less, new).apply(less)


def reflexive(rel: DataFrame, *more: DataFrame) -> DataFrame:
    """M3: a relation with the self-pairs of its nodes and of those of ``more`` stored, as the literal forms take it."""
    return with_self_pairs(rel, nodes_of(rel, *more))


def insert_literal(closure: DataFrame, update: DataFrame) -> DataFrame:
    """M1 on a stored reflexive closure: the new reflexive closure by two joins and a set union."""
    return union(closure, chain(chain(closure, update), closure))


def delete_literal(arcs: DataFrame, closure: DataFrame, update: DataFrame) -> DataFrame:
    """M2b on stored reflexive arcs and closure: the new reflexive closure by four joins, two anti-joins and a semi-join."""
    suspects = settled(chain(chain(closure, update), closure).distinct())
    trusted = settled(minus(closure.select("src", "dst"), suspects))
    return union(trusted, meet(chain(chain(trusted, minus(arcs.select("src", "dst"), update)), trusted), suspects))
