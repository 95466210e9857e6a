"""Batches of arcs turned into core calls."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolereach.operators.classify import antichain_layers, cartesian_blocks, insert_any_set, is_closed_set
from rolereach.operators.incremental import delete_any_set, delete_closed_set, insert_closed_set
from rolereach.operators.relations import minus, union
from rolereach.operators.stores import CallLog
from rolereach.sources.shared import settled

POLICIES = ("auto", "closed", "single", "antichain", "cartesian")


@dataclass
class GlobalState:
    """One graph and its closure; with one domain and no cross arcs this is all there is."""

    arcs: DataFrame
    closure: DataFrame


def _portions(state: GlobalState, update: DataFrame, policy: str) -> list[DataFrame]:
    """Update sets to be applied one after another."""
    if policy == "single":
        return [update.filter((F.col("src") == r["src"]) & (F.col("dst") == r["dst"])) for r in update.orderBy("src", "dst").collect()]
    if policy == "cartesian":
        blocks = settled(cartesian_blocks(update))
        names = [r["block"] for r in blocks.select("block").distinct().orderBy("block").collect()]
        return [p for b in names for p in _layers(state.closure, blocks.filter(F.col("block") == b).select("src", "dst"))]
    return _layers(state.closure, update)


def _layers(closure: DataFrame, update: DataFrame) -> list[DataFrame]:
    layers = settled(antichain_layers(closure, update))
    ranks = [r["layer"] for r in layers.select("layer").distinct().orderBy("layer").collect()]
    return [layers.filter(F.col("layer") == k).select("src", "dst") for k in ranks]


def insert_batch(state: GlobalState, inserts: DataFrame, policy: str = "auto", log: CallLog | None = None) -> GlobalState:
    """Insert any acyclic batch.

    ``auto``: one call, with the pairs that the batch bridges through the graph in place of the batch.
    ``closed``: one call with the batch as it is; refused if it is not a closed set. The other
    policies make the calls of the comparators B1-B3.
    """
    log = log or CallLog()
    if policy == "auto":
        log.inserts += 1
        return GlobalState(union(state.arcs, inserts), insert_any_set(state.closure, inserts).apply(state.closure))
    fresh = settled(minus(inserts.select("src", "dst").distinct(), state.arcs))
    arcs = union(state.arcs, fresh)
    if policy == "closed":
        if not is_closed_set(state.arcs, state.closure, fresh):
            raise ValueError("the batch is not a closed set")
        log.inserts += 1
        return GlobalState(arcs, insert_closed_set(state.closure, fresh).apply(state.closure))
    closure = state.closure
    for part in _portions(state, fresh, policy):
        closure = settled(insert_closed_set(closure, part).apply(closure))
        log.inserts += 1
    return GlobalState(arcs, closure)


def delete_batch(state: GlobalState, deletes: DataFrame, policy: str = "auto", log: CallLog | None = None, localise: bool = True) -> GlobalState:
    """Delete any batch.

    ``auto``: one over-deletion, repaired in as many rounds as the batch needs (one if it is closed or small).
    ``closed``: one call; refused if the batch is not a closed set. The others as B1-B3.
    """
    log = log or CallLog()
    if policy == "auto":
        # A pair that is no arc loses nothing: its suspects are all repaired.
        delta, rounds = delete_any_set(state.arcs, state.closure, deletes)
        log.deletes += 1
        log.notes.append(f"{rounds} repair rounds")
        return GlobalState(minus(state.arcs, deletes), delta.apply(state.closure))
    gone = settled(deletes.select("src", "dst").distinct().join(state.arcs.select("src", "dst"), ["src", "dst"], "left_semi"))
    if policy == "closed":
        if not is_closed_set(state.arcs, state.closure, gone):
            raise ValueError("the batch is not a closed set")
        log.deletes += 1
        return GlobalState(minus(state.arcs, gone), delete_closed_set(state.arcs, state.closure, gone, localise).apply(state.closure))
    arcs, closure = state.arcs, state.closure
    for part in _portions(state, gone, policy):
        closure = settled(delete_closed_set(arcs, closure, part, localise).apply(closure))
        arcs = minus(arcs, part)
        log.deletes += 1
    return GlobalState(settled(arcs), closure)


def apply_batch(state: GlobalState, inserts: DataFrame | None = None, deletes: DataFrame | None = None, policy: str = "auto", log: CallLog | None = None) -> GlobalState:
    """M6: deletions first, then insertions (M5)."""
    if deletes is not None:
        state = delete_batch(state, deletes, policy, log)
    return insert_batch(state, inserts, policy, log) if inserts is not None else state


def delete_nodes(state: GlobalState, roles: DataFrame, log: CallLog | None = None) -> GlobalState:
    """Roles leave with all arcs at them.

    The incident arcs are rarely a closed set, so the policy of any batch applies.
    """
    hit = roles.select(F.col("id"))
    touch = union(state.arcs.join(hit, state.arcs.src == hit.id, "left_semi"), state.arcs.join(hit, state.arcs.dst == hit.id, "left_semi"))
    return delete_batch(state, touch, log=log)


def insert_nodes(state: GlobalState, arcs: DataFrame, log: CallLog | None = None) -> GlobalState:
    """Roles arrive with their arcs."""
    return insert_batch(state, arcs, log=log)


