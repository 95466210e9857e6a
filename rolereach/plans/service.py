"""One guarded commit for every operation (R8), and the update log played through it.

An operation makes new stores and a delta; the delta's new pairs are held against the
restricted pairs, and only a legal one is published: to the stored versions first, then
as the service's state. An illegal one leaves both as they were.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rolereach.operators import crossarc, privileges, roles
from rolereach.operators.incremental import ClosureDelta
from rolereach.operators.minimal import conflict_violations
from rolereach.operators.relations import empty, minus, union
from rolereach.operators.stores import CallLog, DomainStore, ProviderStore
from rolereach.sources.shared import rows_of, settled
from rolereach.sources.storage import VersionedRelation


@dataclass
class Outcome:
    """Whether an operation was legal, the forbidden pairs it would have made, and what it changes."""

    legal: bool
    violations: DataFrame
    delta: ClosureDelta
    log: CallLog


def change_between(old: DataFrame, new: DataFrame) -> ClosureDelta:
    """The delta of an operation that returns a new closure only."""
    return ClosureDelta(settled(minus(new.select("src", "dst"), old)), settled(minus(old.select("src", "dst"), new)))


@dataclass
class Service:
    """A provider, its domains, their privilege hierarchies by domain number, and the pairs that no operation may make."""

    provider: ProviderStore
    domain: DomainStore
    restricted: DataFrame | None = None
    store: VersionedRelation | None = None
    lattices: dict[int, privileges.Lattice] = field(default_factory=dict)

    #: Operations on the provider and its domains; each takes (provider, domain, log, arguments).
    OPERATIONS = {
        "insert_cross": lambda p, d, log, src, dst: crossarc.insert_cross_arc(p, d, src, dst, log),
        "delete_cross": lambda p, d, log, src, dst: _beside(d, crossarc.delete_cross_arc(p, src, dst, log, d)),
        "insert_cross_batch": lambda p, d, log, arcs: crossarc.apply_cross_batch(p, d, arcs, log),
        "delete_cross_batch": lambda p, d, log, arcs: _beside(d, crossarc.delete_cross_set(p, arcs, log, d)),
        "insert_domain_arc": lambda p, d, log, src, dst: crossarc.insert_domain_arc(p, d, src, dst, log),
        "delete_domain_arc": lambda p, d, log, src, dst: crossarc.delete_domain_arc(p, d, src, dst, log),
        "insert_service_arc": lambda p, d, log, src, dst: _beside(d, crossarc.insert_service_arc(p, src, dst, log)),
        "delete_service_arc": lambda p, d, log, src, dst: _beside(d, crossarc.delete_service_arc(p, src, dst, log)),
        "delete_service_role": lambda p, d, log, role: (roles.delete_service_role(p, role, log), d, None),
        "delete_domain": lambda p, d, log, number: _beside(d, roles.delete_domain(p, number, log=log)),
        "replace_domain": lambda p, d, log, number, arcs, cross: (*roles.replace_domain(p, d, number, arcs, cross, log=log)[:2], None),
    }

    def execute(self, operation: str, *args, batch: str | None = None) -> Outcome:
        """Run a named operation and publish it if it is legal."""
        return self.guard(lambda p, d, log: self.OPERATIONS[operation](p, d, log, *args), batch)

    def guard(self, update: Callable, batch: str | None = None) -> Outcome:
        """``update`` makes (provider, domain, delta or None) of (provider, domain, log)."""
        log = CallLog()
        provider, domain, delta = update(self.provider, self.domain, log)
        delta = (change_between(self.provider.closure, provider.closure) if delta is None else delta).settle()
        bad = self.violations(delta)
        if rows_of(bad):
            return Outcome(False, bad, delta, log)
        if self.store is not None:
            self.store.commit(delta, batch)
        self.provider, self.domain = provider, domain
        return Outcome(True, bad, delta, log)

    def violations(self, delta: ClosureDelta) -> DataFrame:
        return empty(delta.added) if self.restricted is None else settled(conflict_violations(delta.added, self.restricted))

    def update_privilege(self, number: int, role: int, privilege: int, grant: bool) -> Outcome:
        """P13 under the guard: a domain's hierarchy follows a grant or a revoke only if its new closure is legal."""
        log, old = CallLog(), self.lattices[number]
        new = privileges.update_privilege(old, role, privilege, grant, log)
        delta = change_between(old.closure, new.closure)
        bad = self.violations(delta)
        if not rows_of(bad):
            self.lattices[number] = new
        return Outcome(not rows_of(bad), bad, delta, log)

    def apply_log(self, ops: DataFrame, batch: str | None = None) -> Outcome:
        """One micro-batch of the update log as one commit: rows (event_id, ts, op, src, dst), cross arcs in and out.

        Of a pair's operations the last counts; so the batch is one set of arcs out and one set in,
        at most three core calls however many rows it has.
        """
        last = Window.partitionBy("src", "dst").orderBy(F.col("ts").desc(), F.col("event_id").desc())
        net = settled(ops.filter(F.col("op").isin("insert_cross", "delete_cross")).withColumn("k", F.row_number().over(last)).filter("k = 1").select("src", "dst", "op"))
        gone, new = (settled(net.filter(F.col("op") == op).select("src", "dst")) for op in ("delete_cross", "insert_cross"))

        def both(provider: ProviderStore, domain: DomainStore, log: CallLog):
            less, mirror, first = _beside(domain, crossarc.delete_cross_set(provider, gone, log, domain))
            fresh, mirror, second = crossarc.apply_cross_batch(less, mirror, new, log)
            return fresh, mirror, _joined(first.settle(), second.settle())

        return self.guard(both, batch)


def _beside(domain: DomainStore, made: tuple) -> tuple:
    """What a deletion at the provider hid is no longer shipped by the domain."""
    provider, delta = made
    delta.settle()
    if rows_of(delta.removed):
        domain = DomainStore(domain.arcs, domain.closure, minus(domain.shipped, delta.removed), minus(domain.shipped_pairs, delta.removed))
    return provider, domain, delta


def _joined(first: ClosureDelta, second: ClosureDelta) -> ClosureDelta:
    """The delta of one update after another."""
    added = union(minus(first.added, second.removed), minus(second.added, first.removed))
    removed = union(minus(first.removed, second.added), minus(second.removed, first.added))
    return ClosureDelta(settled(added), settled(removed))
