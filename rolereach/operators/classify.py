"""What an update set is (C1-C12): antichain, closed set, product blocks, layers."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolereach.operators import located
from rolereach.operators.incremental import ClosureDelta, insert_closed_set, through
from rolereach.operators.relations import chain, compose, empty, meet, minus, pairs_from, proper, self_pairs, union
from rolereach.operators.static import static_closure
from rolereach.sources.shared import rows_of, settled, small


def closure_with(closure: DataFrame, update: DataFrame) -> DataFrame:
    """The closure of the graph together with the update set, whatever the set's form.

    Bridges the set's pairs through the closure first, so that one insertion is exact.
    """
    return union(closure, through(closure, bridged(closure, update)))


def meets(closure: DataFrame, update: DataFrame) -> DataFrame:
    """Which pair of the set can follow which: rows (src, dst, to_src, to_dst), the head of one reaching or being the tail of the other."""
    d = update.select("src", "dst").distinct()
    ends = small(d)
    reach = closure.select(F.col("src").alias("dst"), F.col("dst").alias("to_src")).unionByName(self_pairs(d, "dst").select("dst", F.col("src").alias("to_src")))
    return ends.join(reach, "dst").join(small(d.select(F.col("src").alias("to_src"), F.col("dst").alias("to_dst"))), "to_src").select("src", "dst", "to_src", "to_dst")


def is_antichain(closure: DataFrame, update: DataFrame, wide: DataFrame | None = None) -> bool:
    """No head of the set reaches or is a tail of it, in the graph with the set."""
    wide = closure_with(closure, update) if wide is None else wide
    return not meets(wide, update).limit(1).count()


def closed_set_violations(arcs: DataFrame, closure: DataFrame, update: DataFrame, wide: DataFrame | None = None) -> DataFrame:
    """Rows (rule, src, dst, to_src, to_dst) that keep a set from being closed; none if it is.

    Rule 1: an arc outside the set enters a head of the set, and a pair of the set lies below that head.
    Rule 2: between two pairs of the set lies an arc that the set lacks. Rule 3: the set is not its own closure.
    """
    d = update.select("src", "dst").distinct()
    wide = closure_with(closure, d) if wide is None else wide
    follow = settled(meets(wide, d))
    outside = minus(arcs.select("src", "dst"), d)
    one = follow.join(outside.select("dst").distinct(), "dst", "left_semi").select(F.lit(1).alias("rule"), "src", "dst", "to_src", "to_dst")
    gap = follow.filter(F.col("dst") != F.col("to_src")).select("dst", "to_src").distinct()
    down = wide.unionByName(self_pairs(d, "dst"))
    up = wide.unionByName(self_pairs(d, "src"))
    inside = gap.join(down.select(F.col("src").alias("dst"), F.col("dst").alias("p")), "dst")
    inside = inside.join(outside.select(F.col("src").alias("p"), F.col("dst").alias("q")), "p")
    inside = inside.join(up.select(F.col("src").alias("q"), F.col("dst").alias("to_src")), ["q", "to_src"], "left_semi")
    two = inside.select(F.lit(2).alias("rule"), F.col("dst").alias("src"), F.col("p").alias("dst"), F.col("q").alias("to_src"), F.col("to_src").alias("to_dst")).distinct()
    three = minus(compose(d, d), d).select(F.lit(3).alias("rule"), "src", "dst", F.lit(None).cast("long").alias("to_src"), F.lit(None).cast("long").alias("to_dst"))
    return one.unionByName(two).unionByName(three)


def is_closed_set(arcs: DataFrame, closure: DataFrame, update: DataFrame) -> bool:
    """C1-C5. A single pair always is."""
    if update.limit(2).count() <= 1:
        return True
    return not closed_set_violations(arcs, closure, update).limit(1).count()


def close_set(update: DataFrame) -> DataFrame:
    """C11: the closure of the set by itself; to be tested before use."""
    return static_closure(update)


def cartesian_blocks(update: DataFrame) -> DataFrame:
    """Rows (src, dst, block): pairs whose sources have the same targets form one complete block."""
    sets = update.groupBy("src").agg(F.sort_array(F.collect_set("dst")).alias("to"))
    return update.select("src", "dst").distinct().join(sets, "src").select("src", "dst", F.sha2(F.to_json("to"), 256).alias("block"))


def _follows(closure: DataFrame, rows: np.ndarray) -> np.ndarray | None:
    """The matrix of which pair can follow which, from one filtered scan; None beyond the bounds of ``located``."""
    found = located.Nearby(closure).pairs(np.unique(rows[:, 1]), np.unique(rows[:, 0]))
    if found is None or len(rows) ** 2 > located.CELLS:
        return None
    heads, tails = np.unique(rows[:, 1]), np.unique(rows[:, 0])
    reach = located._flags(found, heads, tails) > 0
    return reach[np.searchsorted(heads, rows[:, 1])][:, np.searchsorted(tails, rows[:, 0])]


def layer_numbers(m: np.ndarray) -> np.ndarray:
    """The longest chain that ends at each pair, over an acyclic matrix of followers."""
    rank, left = np.zeros(len(m), int), m.copy()
    open_ = np.ones(len(m), bool)
    k = 0
    while open_.any():
        free = open_ & ~(left & open_[:, None]).any(axis=0)
        if not free.any():
            raise ValueError("the set makes a cycle")
        rank[free] = k
        open_ &= ~free
        k += 1
    return rank


def antichain_layers(closure: DataFrame, update: DataFrame, strategy: str = "auto") -> DataFrame:
    """Rows (src, dst, layer); pairs of a layer form an antichain before and after the update.

    Small sets are layered from one matrix; any others by peeling: each round takes the pairs that no
    open pair comes before, by two joins.
    """
    rows = located.local_rows(update) if strategy == "auto" else None
    m = None if rows is None else _follows(closure, rows)
    if m is not None:
        made = [(int(a), int(b), int(k)) for (a, b), k in zip(rows, layer_numbers(m), strict=True)]
        return update.sparkSession.createDataFrame(made, "src long, dst long, layer int")
    left = settled(update.select("src", "dst").distinct())
    follow = settled(meets(closure, left))
    done, k = None, 0
    while rows_of(left):
        later = settled(follow.join(left, ["src", "dst"], "left_semi").select(F.col("to_src").alias("src"), F.col("to_dst").alias("dst")).distinct())
        free = settled(minus(left, later).withColumn("layer", F.lit(k)))
        if not rows_of(free):
            raise ValueError("the set makes a cycle")
        done = free if done is None else done.unionByName(free)
        left, k = settled(meet(left, later)), k + 1
    return update.sparkSession.createDataFrame([], "src long, dst long, layer int") if done is None else done


def bridged(closure: DataFrame, update: DataFrame) -> DataFrame:
    """The pairs (tail of one, head of another) of the set's pairs that follow each other through the graph [design].

    Any insertion is exact with this set in place of the given one, so a batch that is
    not closed needs one call as well. Each round doubles the number of pairs of the set that a chain holds.
    """
    known = settled(update.select("src", "dst").distinct())
    n = rows_of(known)
    middle = settled(meets(closure, known).select("dst", "to_src").distinct())
    hop = middle.select(F.col("dst").alias("src"), F.col("to_src").alias("dst"))
    while n and rows_of(middle):
        known = settled(union(known, chain(chain(known, hop), known)))
        if rows_of(known) == n:
            break
        n = rows_of(known)
    return proper(known)


def insert_any_set(closure: DataFrame, update: DataFrame, strategy: str = "auto") -> ClosureDelta:
    """Insert arcs that need not form a closed set, in one call: the located form, or M1 on the bridged set."""
    if strategy == "auto":
        found = located.insertion(closure, update)
        if found is not None:
            return ClosureDelta(pairs_from(closure.sparkSession, found), empty(closure))
    return insert_closed_set(closure, settled(bridged(closure, update)), strategy="joins")
