"""Privilege updates on hierarchies whose arcs are set inclusion."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolereach.functions.ids import role_domain
from rolereach.functions.privsets import bit, holds, includes, unpack
from rolereach.operators.incremental import delete_closed_set, insert_closed_set
from rolereach.operators.located import PAIRS_READ
from rolereach.operators.minimal import redundant_after, redundant_after_insert, redundant_arcs
from rolereach.operators.relations import below, meet, minus, proper, self_pairs, union
from rolereach.operators.static import compose_exposed_closure
from rolereach.operators.stores import CallLog, ProviderStore
from rolereach.sources.shared import resettled, settled, small


@dataclass
class Lattice:
    """A hierarchy with privilege masks: rows (role, mask) besides arcs and closure; optional cross arcs into it."""

    arcs: DataFrame
    closure: DataFrame
    masks: DataFrame
    cross: DataFrame | None = None


def inclusion_pairs(upper: DataFrame, lower: DataFrame | None = None) -> DataFrame:
    """pairs (src, dst) of one domain whose first mask strictly includes the second.

    Each lower role is looked up under its rarest privilege only, so candidates come from
    an equi-join on (domain, privilege) and no nested loop runs. Empty sets are no one's part.
    """
    return _inclusions(upper, upper if lower is None else lower).select("src", "dst")


def _inclusions(upper: DataFrame, lower: DataFrame) -> DataFrame:
    """Inclusion pairs with the lower mask ``lm``."""
    up = upper.filter("mask <> 0").select(F.col("role").alias("src"), F.col("mask").alias("um"), role_domain("role").alias("d"), F.explode(unpack("mask")).alias("p"))
    often = up.groupBy("d", "p").agg(F.count("*").alias("n"))
    low = lower.filter("mask <> 0").select(F.col("role").alias("dst"), F.col("mask").alias("lm"), role_domain("role").alias("d"), F.explode(unpack("mask")).alias("p"))
    rare = low.join(often, ["d", "p"], "left").groupBy("dst", "lm", "d").agg(F.min(F.struct(F.coalesce("n", F.lit(0)).alias("n"), "p")).alias("r"))
    rare = rare.select("dst", "lm", "d", F.col("r.p").alias("p"))
    return rare.join(up, ["d", "p"]).filter(includes("um", "lm")).select("src", "dst", "lm")


def _largest(every: DataFrame) -> DataFrame:
    """Of inclusion pairs (src, dst, lm) those without an inclusion between them.

    A role's parts are taken from the largest set down, and one stays if no part kept before includes it. So a role
    costs its parts times its arcs, while R1 on the pairs as arcs asks for each two parts of a role.
    """
    part = F.struct((-F.bit_count("lm")).alias("n"), "lm", "dst")
    own = every.groupBy("src").agg(F.sort_array(F.collect_list(part)).alias("parts"))
    inside = lambda m: lambda k: (k["lm"].bitwiseAND(m["lm"]) == m["lm"]) & (k["lm"] != m["lm"])
    kept = F.aggregate("parts", F.slice("parts", 1, 0), lambda acc, m: F.when(F.exists(acc, inside(m)), acc).otherwise(F.concat(acc, F.array(m))))
    return own.select("src", F.explode(kept).alias("m")).select("src", "m.dst")


def hasse_arcs(masks: DataFrame) -> DataFrame:
    """Inclusion pairs without an inclusion between them: the minimal hierarchy of distinct sets."""
    return _largest(_inclusions(masks, masks))


def lattice_of(masks: DataFrame, cross: DataFrame | None = None) -> Lattice:
    """Build a hierarchy from distinct masks."""
    masks = settled(masks.select("role", "mask"))
    every = settled(_inclusions(masks, masks))
    closure = every.select("src", "dst")
    closure._rows = every._rows
    return Lattice(settled(_largest(every)), closure, masks, cross)


def _mask_of(state: Lattice, role: int) -> int:
    row = state.masks.filter(F.col("role") == role).first()
    if row is None:
        raise ValueError(f"no role {role}")
    return row["mask"]


def affected_by_grant(state: Lattice, role: int, privilege: int) -> DataFrame:
    """Ids of the role and of all that reach it, of those that lack the privilege; none if the role holds it."""
    if _mask_of(state, role) >> privilege & 1:
        return state.masks.filter("false").select(F.col("role").alias("id"))
    above = state.closure.filter(F.col("dst") == role).select("src")
    own = state.masks.filter(F.col("role") == role).select(F.col("role").alias("src"))
    return state.masks.filter(~holds("mask", privilege)).join(above.unionByName(own), F.col("role") == F.col("src"), "left_semi").select(F.col("role").alias("id"))


def affected_by_revoke(state: Lattice, role: int, privilege: int) -> DataFrame:
    """Ids of the role and of all below it, of those that hold the privilege; none if the role lacks it."""
    if not _mask_of(state, role) >> privilege & 1:
        return state.masks.filter("false").select(F.col("role").alias("id"))
    below = state.closure.filter(F.col("src") == role).select("dst")
    own = state.masks.filter(F.col("role") == role).select(F.col("role").alias("dst"))
    return state.masks.filter(holds("mask", privilege)).join(below.unionByName(own), F.col("role") == F.col("dst"), "left_semi").select(F.col("role").alias("id"))


def apply_privileges(masks: DataFrame, affected: DataFrame, privilege: int, grant: bool) -> DataFrame:
    """The masks with one privilege set or cleared on the affected roles."""
    hit = masks.join(affected.select(F.col("id").alias("role"), F.lit(True).alias("_hit")), "role", "left")
    new = F.col("mask").bitwiseOR(bit(privilege)) if grant else F.col("mask").bitwiseAND(F.bitwise_not(bit(privilege)))
    return hit.select("role", F.when(F.col("_hit"), new).otherwise(F.col("mask")).alias("mask"))


def remove_null_roles(state: Lattice, log: CallLog) -> Lattice:
    """P5: delete the arcs into roles without privileges, an antichain, and the roles."""
    null = state.masks.filter("mask = 0").select(F.col("role").alias("dst"))
    if not null.limit(1).count():
        return state
    lam = settled(state.arcs.join(null, "dst", "left_semi").select("src", "dst"))
    closure = delete_closed_set(state.arcs, state.closure, lam).apply(state.closure)
    log.deletes += 1
    cross = None if state.cross is None else state.cross.join(null, "dst", "left_anti").select("src", "dst")
    return Lattice(minus(state.arcs, lam), closure, settled(state.masks.filter("mask <> 0")), cross)


def merge_pairs(state: Lattice, affected: DataFrame, grant: bool) -> DataFrame:
    """Rows (kept, dropped): an arc whose ends came to hold equal sets, one of them affected."""
    m, a = state.masks, affected.select("id").withColumn("_a", F.lit(True))
    e = state.arcs.join(m.select(F.col("role").alias("src"), F.col("mask").alias("ms")), "src").join(m.select(F.col("role").alias("dst"), F.col("mask").alias("md")), "dst")
    e = e.filter("ms = md").join(a.select(F.col("id").alias("src"), F.col("_a").alias("sa")), "src", "left").join(a.select(F.col("id").alias("dst"), F.col("_a").alias("da")), "dst", "left")
    one = F.col("da").isNotNull() & F.col("sa").isNull() if grant else F.col("sa").isNotNull() & F.col("da").isNull()
    return e.filter(one).select(F.col("src").alias("kept"), F.col("dst").alias("dropped"))


def renamed(rel: DataFrame, merges: DataFrame) -> DataFrame:
    """The relation with dropped roles replaced by kept ones on both sides; no self-pairs, no repeats."""
    m = small(merges)
    out = rel.join(m.select(F.col("dropped").alias("src"), F.col("kept").alias("_s")), "src", "left").join(m.select(F.col("dropped").alias("dst"), F.col("kept").alias("_d")), "dst", "left")
    return proper(out.select(F.coalesce("_s", "src").alias("src"), F.coalesce("_d", "dst").alias("dst"))).distinct()


def merge_roles(state: Lattice, merges: DataFrame, log: CallLog, prune: str = "direct", helper: str = "full") -> Lattice:
    """Join each dropped role to its kept one by one insertion, then forget the dropped roles.

    ``prune='direct'`` tests all arcs against the known closure. ``prune='stepwise'`` takes the
    redirected arcs out and puts back what is needed; it is exact when one pair is merged, and
    ``helper='premerge'`` (P9b) uses the graph before the merge instead of the helper graph.
    """
    back = merges.select(F.col("dropped").alias("src"), F.col("kept").alias("dst"))
    delta = insert_closed_set(state.closure, back)
    log.inserts += 1
    gone = small(merges.select("dropped"))
    closure = resettled(_without(delta.apply(state.closure), gone), state.closure, PAIRS_READ)
    arcs = settled(renamed(state.arcs, merges))
    masks = settled(state.masks.join(gone, state.masks.role == gone.dropped, "left_anti"))
    cross = None if state.cross is None else renamed(state.cross, merges)
    fresh = Lattice(arcs, closure, masks, cross)
    if prune == "direct":
        into, out = _redirected(fresh, state, merges)
        return replace(fresh, arcs=settled(minus(arcs, redundant_after(arcs, closure, settled(union(into, out))))))
    return prune_after_merge(fresh, state, merges, log, helper)


def _without(rel: DataFrame, gone: DataFrame) -> DataFrame:
    return rel.join(gone, rel.src == gone.dropped, "left_anti").join(gone, rel.dst == gone.dropped, "left_anti").select("src", "dst")


def _redirected(fresh: Lattice, before: Lattice, merges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The arcs that the merge turned: into kept roles, and out of them."""
    into = before.arcs.join(merges, before.arcs.dst == merges.dropped).select("src", F.col("kept").alias("dst"))
    out = before.arcs.join(merges, before.arcs.src == merges.dropped).select(F.col("kept").alias("src"), "dst")
    return settled(meet(proper(renamed(into, merges)), fresh.arcs)), settled(meet(proper(renamed(out, merges)), fresh.arcs))


def prune_after_merge(fresh: Lattice, before: Lattice, merges: DataFrame, log: CallLog, helper: str = "full") -> Lattice:
    """The stepwise removal of redundancy after a merge (two deletions, one insertion)."""
    into, out = _redirected(fresh, before, merges)
    less = minus(fresh.arcs, into)
    bare = minus(less, out)
    if helper == "premerge":
        cut = settled(before.arcs.join(merges, before.arcs.src == merges.dropped).select("src", "dst"))
        th = delete_closed_set(before.arcs, before.closure, cut).apply(before.closure)
        log.deletes += 1
    else:
        th = delete_closed_set(fresh.arcs, fresh.closure, into).apply(fresh.closure)
        th = delete_closed_set(less, th, out).apply(th)
        log.deletes += 2
    good = settled(minus(out, th))
    log.inserts += 1
    h2 = union(bare, good, into)
    drop = redundant_after_insert(h2, fresh.closure, into)
    return replace(fresh, arcs=settled(minus(h2, drop)))


def new_subsumption_arcs(state: Lattice, affected: DataFrame, grant: bool) -> DataFrame:
    """Pairs that inclusion newly orders, less those that follow from another of them."""
    hit = state.masks.join(affected.select(F.col("id").alias("role")), "role", "left_semi")
    rest = state.masks.join(affected.select(F.col("id").alias("role")), "role", "left_anti")
    cand = settled(minus(inclusion_pairs(hit, rest) if grant else inclusion_pairs(rest, hit), state.closure))
    # A candidate follows if another candidate's tail is at or below its tail and that one's head at or above its head.
    down = state.closure.unionByName(self_pairs(cand, "src")).select(F.col("src").alias("x"), F.col("dst").alias("src"))
    up = state.closure.unionByName(self_pairs(cand, "dst")).select(F.col("src").alias("dst"), F.col("dst").alias("y"))
    via = cand.join(down, "src").join(up, "dst").filter((F.col("x") != F.col("src")) | (F.col("y") != F.col("dst")))
    return minus(cand, via.select(F.col("x").alias("src"), F.col("y").alias("dst")))


def finish_privilege_update(state: Lattice, inserted: DataFrame, log: CallLog) -> Lattice:
    """Insert the new arcs and drop what became redundant."""
    inserted = settled(inserted)
    if not inserted.limit(1).count():
        return state
    closure = insert_closed_set(state.closure, inserted).apply(state.closure)
    log.inserts += 1
    every = union(state.arcs, inserted)
    return replace(state, arcs=settled(minus(every, redundant_after(every, closure, inserted))), closure=closure)


def update_privilege(state: Lattice, role: int, privilege: int, grant: bool, log: CallLog | None = None, prune: str = "direct") -> Lattice:
    """A propagating grant or revoke, at most six core calls. Stays in the role's domain."""
    log = log or CallLog()
    affected = settled((affected_by_grant if grant else affected_by_revoke)(state, role, privilege))
    if not affected.limit(1).count():
        return state
    changed = replace(state, masks=settled(apply_privileges(state.masks, affected, privilege, grant)))
    if not grant:
        changed = remove_null_roles(changed, log)
    merges = settled(merge_pairs(changed, affected, grant))
    log.merges = merges
    if merges.limit(1).count():
        changed = merge_roles(changed, merges, log, prune)
    return finish_privilege_update(changed, new_subsumption_arcs(changed, affected, grant), log)


def grant_privilege(state: Lattice, role: int, privilege: int, log: CallLog | None = None) -> Lattice:
    return update_privilege(state, role, privilege, True, log)


def revoke_privilege(state: Lattice, role: int, privilege: int, log: CallLog | None = None) -> Lattice:
    return update_privilege(state, role, privilege, False, log)


def set_privilege_local(state: Lattice, role: int, privilege: int, grant: bool, log: CallLog | None = None) -> Lattice:
    """An un-propagating change: the role is deleted and inserted again with its new set."""
    from rolereach.operators.roles import delete_role, insert_role

    mask = _mask_of(state, role)
    mask = mask | 1 << privilege if grant else mask & ~(1 << privilege)
    return insert_role(delete_role(state, role, log=log), role, mask, log=log)


def sync_exposed(provider_closure: DataFrame, service_closure: DataFrame, state: Lattice, domain: int) -> DataFrame:
    """The provider's closure with the slice of one changed domain put in anew by two joins."""
    other = provider_closure.filter(role_domain("dst") != domain).select("src", "dst")
    own = state.cross.filter(role_domain("dst") == domain)
    inner = state.closure.filter(role_domain("src") == domain)
    slice_ = compose_exposed_closure(service_closure, own, inner).filter(role_domain("dst") == domain)
    return other.unionByName(slice_).distinct()




def sync_exposed_stepwise(provider: ProviderStore, before: Lattice, after: Lattice, merges: DataFrame, log: CallLog | None = None) -> ProviderStore:
    """P14, the sequence of core calls: null roles out, merged roles joined and renamed, then what the domain newly shows.

    ``before`` and ``after`` are the domain's hierarchy around one update, with the cross arcs into it. A
    merge may put cross arcs on a role that was hidden, so arcs below it are shipped too.
    """
    log = log or CallLog()
    closure, arcs = provider.closure, provider.arcs
    dropped = merges.select(F.col("dropped").alias("dst"))
    null = before.masks.select(F.col("role").alias("dst")).join(after.masks.select(F.col("role").alias("dst")), "dst", "left_anti").join(dropped, "dst", "left_anti")
    lam = settled(arcs.join(null, "dst", "left_semi").select("src", "dst"))
    if lam.limit(1).count():
        closure = delete_closed_set(arcs, closure, lam).apply(closure)
        log.deletes += 1
        arcs = minus(arcs, lam)
    if merges.limit(1).count():
        back = merges.select(F.col("dropped").alias("src"), F.col("kept").alias("dst"))
        wide = insert_closed_set(closure, back).apply(closure)
        log.inserts += 1
        closure = resettled(_without(wide, small(merges.select("dropped"))), provider.closure, PAIRS_READ)
        arcs = renamed(arcs, merges)
    seen = below(after.closure, after.cross.select(F.col("dst").alias("id")).distinct()).select(F.col("id").alias("src"))
    # A merged role that was hidden and has no cross arc is no role of the provider's.
    inner = after.closure.join(seen, "src", "left_semi").select("src", "dst")
    sent = settled(minus(inner, closure))
    if sent.limit(1).count():
        closure = insert_closed_set(closure, sent).apply(closure)
        log.inserts += 1
    every = union(arcs, after.arcs.join(seen, "src", "left_semi"))
    return replace(provider, arcs=settled(minus(every, redundant_arcs(every, closure))), closure=closure)
