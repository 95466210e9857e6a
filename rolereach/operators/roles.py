"""Roles and domains inserted, deleted and replaced."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolereach.functions.ids import role_domain
from rolereach.operators.crossarc import apply_cross_batch, delete_cross_set, delete_service_set
from rolereach.operators.incremental import ClosureDelta, delete_closed_set, insert_closed_set
from rolereach.operators.minimal import recheck_domains, redundant_after
from rolereach.operators.privileges import Lattice, inclusion_pairs
from rolereach.operators.relations import chain, empty, minus, pairs_of, proper, union
from rolereach.operators.static import static_closure
from rolereach.operators.stores import CallLog, DomainStore, ProviderStore
from rolereach.sources.shared import rows_of, settled


def insert_role(state: Lattice, role: int, mask: int, parents: list[int] | None = None, children: list[int] | None = None, log: CallLog | None = None) -> Lattice:
    """A role with a privilege set; its neighbours are the least supersets and the greatest subsets.

    U1b: with ``parents`` and ``children`` given, those are its neighbours. A role of the same
    domain with an equal set, or an empty set, is refused.
    """
    log = log or CallLog()
    spark = state.masks.sparkSession
    one = spark.createDataFrame([(role, mask)], "role long, mask long")
    domain = state.masks.filter(role_domain("role") == role_domain(F.lit(role)))
    if not mask or domain.filter((F.col("mask") == mask) | (F.col("role") == role)).limit(1).count():
        raise ValueError("the role exists, or is reducible with one that does, or has no privilege")
    if parents is None:
        over = settled(inclusion_pairs(domain, one))
        under = settled(inclusion_pairs(one, domain))
        up = minus(over, chain(state.closure, over).unionByName(empty(over)))
        down = minus(under, chain(under, state.closure).unionByName(empty(under)))
    else:
        up, down = pairs_of(spark, [(p, role) for p in parents]), pairs_of(spark, [(role, c) for c in children or []])
    up, down = settled(up), settled(down)
    first = insert_closed_set(state.closure, up).apply(state.closure)
    closure = insert_closed_set(first, down).apply(first)
    log.inserts += 2
    every, new = union(state.arcs, up, down), settled(union(up, down))
    return replace(state, arcs=settled(minus(every, redundant_after(every, closure, new))), closure=closure, masks=settled(state.masks.select("role", "mask").unionByName(one)))


def delete_role(state: Lattice, role: int, bridge: bool = True, inherit_cross: bool = False, log: CallLog | None = None) -> Lattice:
    """The role's in-arcs, then its out-arcs, then bridges from its parents to its children that lost their path.

    Cross arcs at the role go; ``inherit_cross`` gives those that leave it to its parents.
    """
    log = log or CallLog()
    into = settled(state.arcs.filter(F.col("dst") == role).select("src", "dst"))
    out = settled(state.arcs.filter(F.col("src") == role).select("src", "dst"))
    closure = delete_closed_set(state.arcs, state.closure, into).apply(state.closure)
    arcs = minus(state.arcs, into)
    closure = delete_closed_set(arcs, closure, out).apply(closure)
    log.deletes += 2
    arcs = minus(arcs, out)
    if bridge:
        lost = settled(minus(proper(chain(into, out)).distinct(), closure))
        if lost.limit(1).count():
            closure = insert_closed_set(closure, lost).apply(closure)
            log.inserts += 1
            arcs = union(arcs, lost)
            arcs = minus(arcs, redundant_after(arcs, closure, lost))
    cross = state.cross
    if cross is not None:
        kept = cross.filter((F.col("src") != role) & (F.col("dst") != role))
        if inherit_cross:
            own = cross.filter(F.col("src") == role).select(F.col("src").alias("dst"), F.col("dst").alias("to"))
            kept = union(kept, into.join(own, "dst").select("src", F.col("to").alias("dst")))
        cross = kept
    return Lattice(settled(arcs), closure, settled(state.masks.filter(F.col("role") != role)), cross)


def replace_role(state: Lattice, role: int, mask: int, log: CallLog | None = None) -> Lattice:
    """An update is a deletion and an insertion."""
    return insert_role(delete_role(state, role, log=log), role, mask, log=log)


def insert_domain(domain: DomainStore, arcs: DataFrame) -> DomainStore:
    """Register a domain's arcs with their static closure. The provider hears nothing until a cross arc comes."""
    own = static_closure(arcs)
    return replace(domain, arcs=union(domain.arcs, arcs), closure=union(domain.closure, own))


def delete_domain(provider: ProviderStore, domain: int, via: str = "filter", log: CallLog | None = None) -> tuple[ProviderStore, ClosureDelta]:
    """U4: all pairs that end in the domain leave, by one filter or, ``via='core'``, by one deletion of that closed set."""
    log = log or CallLog()
    gone = provider.closure.filter(role_domain("dst") == domain).select("src", "dst")
    arcs = provider.arcs.filter(role_domain("dst") != domain)
    if via == "core":
        sent = settled(gone)
        delta = delete_closed_set(provider.arcs, provider.closure, sent)
        log.deletes += 1
        return replace(provider, arcs=arcs, closure=delta.apply(provider.closure)), delta
    return replace(provider, arcs=arcs, closure=provider.closure.filter(role_domain("dst") != domain)), ClosureDelta(empty(gone), gone)


def replace_domain(provider: ProviderStore, domain: DomainStore, number: int, arcs: DataFrame, cross: DataFrame, restricted: DataFrame | None = None, log: CallLog | None = None):
    """Swap a domain's graph: delete it, register the new one, attach its cross arcs; only its own constraints are checked again."""
    less, _ = delete_domain(provider, number, log=log)
    less = replace(less, arcs=settled(less.arcs), closure=settled(less.closure))
    out = lambda rel: rel.filter((role_domain("src") != number) & (role_domain("dst") != number))
    bare = DomainStore(out(domain.arcs), out(domain.closure), out(domain.shipped), out(domain.shipped_pairs))
    fresh, mirror, delta = apply_cross_batch(less, insert_domain(bare, arcs), cross, log)
    bad = None
    if restricted is not None:
        bad = recheck_domains(delta.added, restricted, [number])
    return fresh, mirror, bad


def delete_service_role(provider: ProviderStore, role: int, log: CallLog | None = None) -> ProviderStore:
    """U2 for a service role, in at most four core calls however many arcs it has.

    Its cross arcs by K2 as one set, its hierarchy arcs as one set, then one insertion of what led from its parents to its children only.
    """
    log = log or CallLog()
    out = settled(provider.graph().filter(F.col("src") == role).select("src", "dst"))
    cross = out.filter(~provider.is_service("dst"))
    fresh, _ = delete_cross_set(provider, settled(cross), log)
    into = settled(provider.graph().filter(F.col("dst") == role).select("src", "dst"))
    inner = out.filter(provider.is_service("dst"))
    fresh, _ = delete_service_set(fresh, settled(union(into, inner)), log)
    lost = settled(minus(proper(chain(into, inner)).distinct(), fresh.closure))
    if rows_of(lost):
        delta = insert_closed_set(fresh.closure, lost).settle()
        log.inserts += 1
        closure, every = delta.apply(fresh.closure), union(fresh.arcs, lost)
        service = None if fresh.service is None else union(fresh.service, lost)
        fresh = replace(fresh, arcs=minus(every, settled(redundant_after(every, closure, lost))), closure=closure, service=service)
    return replace(fresh, service_nodes=provider.service_nodes.filter(F.col("id") != role))
