"""Cross arcs and domain arcs, inserted and deleted."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolereach.functions.ids import DOMAIN
from rolereach.operators import located
from rolereach.operators.incremental import ClosureDelta, delete_any_set, delete_closed_set, insert_closed_set
from rolereach.operators.minimal import redundant_after_insert, redundant_arcs
from rolereach.operators.relations import below, chain, empty, minus, pairs_from, pairs_of, proper, union
from rolereach.operators.stores import CallLog, DomainStore, ProviderStore, lacking
from rolereach.sources.shared import rows_of, settled, small


def rejected(src: int, dst: int, closure: DataFrame | None = None, providers: tuple[int, ...] = (0,), nodes: DataFrame | None = None) -> str | None:
    """K3: why an arc may not be inserted, or None.

    A cross arc leaves the service graph; domains do not join each other. With a ``closure`` an arc
    within the service (of one provider or between providers) or a domain must not close a cycle; with
    ``nodes`` (id) both ends must exist.
    """
    a, b = src // DOMAIN, dst // DOMAIN
    if src == dst:
        return "self"
    if a not in providers and a != b:
        return "domain to service" if b in providers else "domain to domain"
    if nodes is not None and nodes.filter(F.col("id").isin(src, dst)).select("id").distinct().count() < 2:
        return "unknown role"
    if closure is not None and (a == b or b in providers) and closure.filter((F.col("src") == dst) & (F.col("dst") == src)).limit(1).count():
        return "cycle"
    return None


def _has(rel: DataFrame, src: int, dst: int) -> bool:
    return bool(rel.filter((F.col("src") == src) & (F.col("dst") == dst)).limit(1).count())


def _nothing(like: DataFrame) -> ClosureDelta:
    return ClosureDelta(empty(like), empty(like))


def insert_cross_arc(provider: ProviderStore, domain: DomainStore, src: int, dst: int, log: CallLog | None = None) -> tuple[ProviderStore, DomainStore, ClosureDelta]:
    """K1: one insertion. Stops without change if ``src`` already reaches ``dst`` (K1s)."""
    log = log or CallLog()
    why = rejected(src, dst, providers=provider.providers)
    if why:
        raise ValueError(why)
    asked = pairs_of(provider.arcs.sparkSession, [(src, dst)])
    declared = union(provider.declared, asked) if provider.declared is not None else asked
    if _has(provider.closure, src, dst):
        return replace(provider, declared=declared), domain, _nothing(asked)
    note = domain.message_below(src, dst)
    arcs, sent = settled(note.arcs), settled(note.pairs)
    log.rows_sent += rows_of(sent) + rows_of(arcs)
    delta = insert_closed_set(provider.closure, sent).settle()
    log.inserts += 1
    closure = delta.apply(provider.closure)
    drop = redundant_after_insert(provider.arcs, closure, sent, exclude_self=False)
    fresh = replace(provider, arcs=union(minus(provider.arcs, drop), arcs), closure=closure, declared=declared)
    mirror = replace(domain, shipped=union(domain.shipped, arcs.filter(~provider.is_service("src"))), shipped_pairs=union(domain.shipped_pairs, sent.filter(~provider.is_service("src"))))
    return fresh, mirror, delta


def orphan_arcs(provider: ProviderStore, arcs: DataFrame, closure: DataFrame, heads: DataFrame) -> DataFrame:
    """Arcs at or below ``heads`` whose source no service role reaches any more.

    Only the pairs into those sources are looked at: two scans of the closure against broadcast ids.
    """
    own = settled(below(closure, heads))
    up = settled(closure.join(small(own.select(F.col("id").alias("dst"))), "dst", "left_semi").select("src", "dst"))
    served = provider.service_nodes.select(F.col("id").alias("src")).join(small(up.select("src").distinct(), rows_of(up)), "src", "left_semi")
    reached = up.join(served, "src", "left_semi").select(F.col("dst").alias("id"))
    itself = provider.service_nodes.select("id").join(small(own), "id", "left_semi")
    lost = settled(own.join(reached.unionByName(itself), "id", "left_anti"))
    return arcs.join(small(lost.select(F.col("id").alias("src"))), "src", "left_semi").select("src", "dst")


def delete_cross_set(provider: ProviderStore, gone: DataFrame, log: CallLog | None = None, remember: DomainStore | None = None) -> tuple[ProviderStore, ClosureDelta]:
    """K2 for any number of cross arcs: one deletion of the arcs, one of what they alone exposed.

    Arcs that the provider does not hold are only undeclared. ``remember`` (N3): declared cross arcs that had been dropped as
    redundant and no longer are come back by one insertion.
    """
    log = log or CallLog()
    spark = provider.arcs.sparkSession
    found = located.held(provider.arcs, gone)
    held = settled(known_pairs(provider.arcs, gone)) if found is None else pairs_from(spark, found)
    declared = minus(provider.declared, gone) if provider.declared is not None else None
    fresh, delta = replace(provider, declared=declared), _nothing(gone)
    if rows_of(held):
        # The delta is settled, never the closure: the cut closure is read as closure less delta.
        delta = delete_any_set(provider.graph(), provider.closure, held)[0].settle()
        log.deletes += 1
        cut, arcs = delta.apply(provider.closure), minus(provider.arcs, small(held))
        below_them = None if found is None else located.orphans(arcs, cut, provider.service_nodes, np.unique(found[:, 1]))
        lost = settled(orphan_arcs(provider, arcs, cut, held.select(F.col("dst").alias("id")).distinct())) if below_them is None else pairs_from(spark, below_them)
        fresh = replace(fresh, arcs=arcs, closure=cut)
        if rows_of(lost):
            second = _delete_orphans(arcs, cut, lost).settle()
            log.deletes += 1
            fresh = replace(fresh, arcs=minus(arcs, small(lost)), closure=second.apply(cut))
            delta = ClosureDelta(empty(gone), delta.removed.unionByName(second.removed))
    if remember is not None and declared is not None:
        # Declared arcs are in the closure, held or led around, so what it lacks now is among the pairs just removed.
        back = settled(known_pairs(declared, delta.settle().removed))
        if rows_of(back):
            fresh, _, again = apply_cross_batch(fresh, remember, back, log)
            delta = ClosureDelta(again.added, delta.removed)
    return fresh, delta


def _delete_orphans(arcs: DataFrame, closure: DataFrame, lost: DataFrame) -> ClosureDelta:
    """The second deletion of K2; as join plans, of the set closed by one composition through the cut closure."""
    found = located.deletion(arcs, closure, lost)
    if found is not None:
        return ClosureDelta(empty(closure), pairs_from(arcs.sparkSession, found))
    middle = chain(lost, closure).unionByName(lost).distinct()
    return delete_closed_set(arcs, closure, settled(union(lost, proper(chain(middle, lost)))), strategy="joins")


def delete_cross_arc(provider: ProviderStore, src: int, dst: int, log: CallLog | None = None, remember: DomainStore | None = None) -> tuple[ProviderStore, ClosureDelta]:
    """K2: two deletions. An arc that the provider does not hold is a no-op."""
    return delete_cross_set(provider, pairs_of(provider.arcs.sparkSession, [(src, dst)]), log, remember)


def _with(stored: DataFrame, some: DataFrame) -> DataFrame:
    """Set union of a stored relation and a settled one: the stored one is filtered in place, not shuffled, while the other is small."""
    fresh = lacking(some, stored)
    return stored.select("src", "dst").unionByName(fresh) if rows_of(fresh) else stored.select("src", "dst")


def apply_cross_batch(provider: ProviderStore, domain: DomainStore, inserts: DataFrame, log: CallLog | None = None) -> tuple[ProviderStore, DomainStore, ClosureDelta]:
    """K4: many cross arcs in one insertion.

    The pair set of all of them together: each tail with all at or below its heads, and all
    domain pairs below any head. It holds every segment that the batch adds to a path, so
    one call is exact.
    """
    log = log or CallLog()
    inserts = inserts if getattr(inserts, "_rows", None) is not None else settled(inserts.select("src", "dst").distinct())
    asked = settled(minus(inserts.select("src", "dst").distinct(), known_pairs(provider.closure, inserts)))
    heads = settled(asked.select(F.col("dst").alias("id")).distinct())
    at = small(settled(below(domain.closure, heads)).select(F.col("id").alias("src")))
    arcs = domain.arcs.join(at, "src", "left_semi").select("src", "dst")
    arcs = settled(union(asked, lacking(arcs, domain.shipped)))
    inner = domain.closure.join(at, "src", "left_semi").select("src", "dst")
    inner = settled(inner)
    sent = settled(union(asked, chain(small(asked), domain.closure), lacking(inner, domain.shipped_pairs)))
    log.rows_sent += rows_of(sent) + rows_of(arcs)
    delta = insert_closed_set(provider.closure, sent).settle()
    log.inserts += 1
    closure = delta.apply(provider.closure)
    # Old arcs can become redundant only through a sent pair; new ones through anything.
    every = _with(provider.arcs, arcs)
    drop = settled(union(redundant_after_insert(provider.arcs, closure, sent, exclude_self=False), redundant_arcs(every, closure, arcs)))
    left = minus(every, small(drop)) if rows_of(drop) else every
    fresh = replace(provider, arcs=left, closure=closure, declared=_with(provider.declared, inserts) if provider.declared is not None else inserts)
    mirror = replace(domain, shipped=union(domain.shipped, arcs.filter(~provider.is_service("src"))), shipped_pairs=union(domain.shipped_pairs, inner))
    return fresh, mirror, delta


def known_pairs(closure: DataFrame, asked: DataFrame) -> DataFrame:
    """The asked pairs that the closure holds, the closure filtered in place."""
    return closure.select("src", "dst").join(small(asked.select("src", "dst")), ["src", "dst"], "left_semi")


def insert_domain_arc(provider: ProviderStore, domain: DomainStore, src: int, dst: int, log: CallLog | None = None) -> tuple[ProviderStore, DomainStore, ClosureDelta]:
    """K5: an arc inside a domain. The provider hears of it only if its source is exposed; an arc that is redundant changes nothing."""
    log = log or CallLog()
    why = rejected(src, dst, domain.closure, provider.providers)
    if why:
        raise ValueError(why)
    one = pairs_of(domain.arcs.sparkSession, [(src, dst)])
    if _has(domain.closure, src, dst):
        return provider, domain, _nothing(one)
    own = insert_closed_set(domain.closure, one, 1)
    log.inserts += 1
    wide = own.apply(domain.closure)
    arcs = union(domain.arcs, one)
    arcs = minus(arcs, settled(redundant_after_insert(arcs, wide, one)))
    fresh_domain = replace(domain, arcs=arcs, closure=wide)
    exposed = provider.closure.filter((F.col("dst") == src) & provider.is_service("src")).limit(1).count()
    if not exposed:
        return provider, fresh_domain, _nothing(one)
    note = fresh_domain.message_below(src, dst)
    sent, new = settled(note.pairs), settled(note.arcs)
    log.rows_sent += rows_of(sent) + rows_of(new)
    delta = insert_closed_set(provider.closure, sent).settle()
    log.inserts += 1
    closure = delta.apply(provider.closure)
    drop = settled(redundant_after_insert(provider.arcs, closure, sent, exclude_self=False))
    mirror = replace(fresh_domain, shipped=union(domain.shipped, new), shipped_pairs=union(domain.shipped_pairs, sent))
    return replace(provider, arcs=union(minus(provider.arcs, drop), new), closure=closure), mirror, delta


def delete_domain_arc(provider: ProviderStore, domain: DomainStore, src: int, dst: int, log: CallLog | None = None) -> tuple[ProviderStore, DomainStore, ClosureDelta]:
    """K5: the domain deletes an arc; the provider drops it and what it alone exposed."""
    log = log or CallLog()
    one = pairs_of(domain.arcs.sparkSession, [(src, dst)])
    own = delete_closed_set(domain.arcs, domain.closure, one, rows=1)
    log.deletes += 1
    less = replace(domain, arcs=minus(domain.arcs, one), closure=own.apply(domain.closure), shipped=minus(domain.shipped, one))
    if not _has(provider.arcs, src, dst):
        return provider, less, _nothing(one)
    fresh, delta = delete_cross_arc(provider, src, dst, log)
    # What the cut hid is no longer shipped.
    gone = settled(minus(provider.arcs, fresh.arcs))
    return fresh, replace(less, shipped=minus(less.shipped, gone), shipped_pairs=minus(less.shipped_pairs, delta.removed)), delta


def insert_service_arc(provider: ProviderStore, src: int, dst: int, log: CallLog | None = None) -> tuple[ProviderStore, ClosureDelta]:
    """A single hierarchy arc of the service graph, of one provider or from one provider to another. A redundant arc is only declared."""
    log = log or CallLog()
    why = rejected(src, dst, provider.closure, provider.providers)
    if why:
        raise ValueError(why)
    one = pairs_of(provider.arcs.sparkSession, [(src, dst)])
    declared = one if provider.service is None else union(provider.service, one)
    if _has(provider.closure, src, dst):
        return replace(provider, service=declared), _nothing(one)
    delta = insert_closed_set(provider.closure, one, 1).settle()
    log.inserts += 1
    closure = delta.apply(provider.closure)
    every = union(provider.arcs, one)
    return replace(provider, arcs=minus(every, settled(redundant_after_insert(every, closure, one))), closure=closure, service=declared), delta


def delete_service_arc(provider: ProviderStore, src: int, dst: int, log: CallLog | None = None) -> tuple[ProviderStore, ClosureDelta]:
    """Service roles stay in the graph. Declared arcs that were redundant hold what they join, and come back to the minimal graph."""
    return delete_service_set(provider, pairs_of(provider.arcs.sparkSession, [(src, dst)]), log)


def delete_service_set(provider: ProviderStore, gone: DataFrame, log: CallLog | None = None) -> tuple[ProviderStore, ClosureDelta]:
    """U7 for any set of hierarchy arcs of the service: one deletion."""
    log = log or CallLog()
    service = None if provider.service is None else minus(provider.service, gone)
    delta = delete_any_set(provider.graph(), provider.closure, gone)[0].settle()
    log.deletes += 1
    closure, arcs = delta.apply(provider.closure), minus(provider.arcs, gone)
    if service is not None:
        spare = settled(minus(service, arcs))
        if rows_of(spare):
            every = union(arcs, spare)
            arcs = minus(every, settled(redundant_arcs(every, closure, spare)))
    return replace(provider, arcs=arcs, closure=closure, service=service), delta
