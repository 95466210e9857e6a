"""Privilege and role updates against a hierarchy rebuilt from the changed masks."""

import random

import pytest
from oracle import closure, lattice, reduction

from rolereach.functions.ids import DOMAIN
from rolereach.operators import privileges, roles
from rolereach.operators.stores import CallLog


def got(df):
    return {(r[0], r[1]) for r in df.select("src", "dst").collect()}


def masks_of(state):
    return {r.role: r.mask for r in state.masks.collect()}


def many(rng, graphs=25):
    """Independent lattices side by side, one domain each, with distinct non-empty masks of five privileges."""
    out = {}
    for g in range(1, graphs + 1):
        for k, m in enumerate(rng.sample(range(1, 32), rng.randint(3, 9))):
            out[g * DOMAIN + k] = m
    return out


def by_domain(masks):
    t, a = set(), set()
    for d in {r // DOMAIN for r in masks}:
        x, y = lattice({r: m for r, m in masks.items() if r // DOMAIN == d})
        t |= x
        a |= y
    return t, a


def state_of(spark, masks):
    return privileges.lattice_of(spark.createDataFrame(sorted(masks.items()), "role long, mask long"))


def after(masks, t, role, p, grant):
    b = 1 << p
    if grant:
        hit = {r for r in masks if (r == role or (r, role) in t) and not masks[r] & b} if not masks[role] & b else set()
    else:
        hit = {r for r in masks if (r == role or (role, r) in t) and masks[r] & b} if masks[role] & b else set()
    new = {r: (m | b if grant else m & ~b) if r in hit else m for r, m in masks.items()}
    new = {r: m for r, m in new.items() if m}
    twins = {}
    for r, m in new.items():
        twins.setdefault((r // DOMAIN, m), []).append(r)
    gone = {r for rs in twins.values() if len(rs) > 1 for r in rs if (r in hit) == grant}
    return {r: m for r, m in new.items() if r not in gone}


def test_lattice_of_masks(spark):
    masks = many(random.Random(1))
    state = state_of(spark, masks)
    t, a = by_domain(masks)
    assert got(state.closure) == t and got(state.arcs) == a


@pytest.mark.parametrize("grant", [True, False])
def test_privilege_updates(spark, grant):
    rng = random.Random(20 + grant)
    for _ in range(6):
        masks = many(rng, 1)
        state = state_of(spark, masks)
        t, _ = by_domain(masks)
        role = rng.choice(sorted(masks))
        p = rng.choice([k for k in range(5) if bool(masks[role] >> k & 1) != grant] or [0])
        log = CallLog()
        new = privileges.update_privilege(state, role, p, grant, log)
        want = after(masks, t, role, p, grant)
        assert masks_of(new) == want
        t2, a2 = by_domain(want)
        assert got(new.closure) == t2 and got(new.arcs) == a2 and log.calls <= 6


def test_stepwise_prune_keeps_the_closure(spark):
    d = DOMAIN
    masks = {d + 1: 0b1111, d + 2: 0b0111, d + 3: 0b0011, d + 4: 0b0001, d + 5: 0b0110}
    state = state_of(spark, masks)
    t, _ = by_domain(masks)
    for prune, helper in (("stepwise", "full"), ("stepwise", "premerge"), ("direct", "full")):
        affected = privileges.affected_by_grant(state, d + 3, 2)
        changed = privileges.Lattice(state.arcs, state.closure, privileges.apply_privileges(state.masks, affected, 2, True))
        merges = privileges.merge_pairs(changed, affected, True)
        new = privileges.merge_roles(changed, merges, CallLog(), prune, helper)
        rest = after(masks, t, d + 3, 2, True)
        assert masks_of(new) == rest
        assert got(new.closure) == closure(got(new.arcs)) and got(new.arcs) == reduction(got(new.arcs)), (prune, helper)


def test_roles_come_and_go(spark):
    rng = random.Random(9)
    for _ in range(4):
        masks = many(rng, 1)
        free = [m for m in range(1, 32) if m not in masks.values()]
        state, role = state_of(spark, masks), DOMAIN + 77
        m = rng.choice(free)
        wide = roles.insert_role(state, role, m)
        t, a = by_domain(masks | {role: m})
        assert got(wide.closure) == t and got(wide.arcs) == a
        gone = rng.choice(sorted(masks))
        less = roles.delete_role(wide, gone)
        rest = {r: k for r, k in (masks | {role: m}).items() if r != gone}
        t, a = by_domain(rest)
        assert got(less.closure) == t and got(less.arcs) == a
    with pytest.raises(ValueError):
        roles.insert_role(state, DOMAIN + 78, next(iter(masks.values())))


def test_unpropagated_change(spark):
    d = DOMAIN
    masks = {d + 1: 0b111, d + 2: 0b011, d + 3: 0b001}
    new = privileges.set_privilege_local(state_of(spark, masks), d + 2, 3, True)
    want = masks | {d + 2: 0b1011}
    t, a = by_domain(want)
    assert masks_of(new) == want and got(new.closure) == t and got(new.arcs) == a


def test_the_provider_follows_a_domain(spark):
    from dataclasses import replace

    from rolereach.operators import relations
    from rolereach.operators.stores import build_stores

    rng = random.Random(31)
    for k in range(5):
        grant = k % 2 == 0
        masks = many(rng, 1)
        state = state_of(spark, masks)
        service = {(1, 2), (1, 3), (3, 4)}
        cross = {(rng.randint(1, 4), r) for r in rng.sample(sorted(masks), 2)}
        provider, _ = build_stores(relations.pairs_of(spark, service), state.arcs, relations.pairs_of(spark, cross))
        before = replace(state, cross=relations.pairs_of(spark, cross))
        role = rng.choice(sorted(masks))
        p = rng.choice([b for b in range(5) if bool(masks[role] >> b & 1) != grant] or [0])
        log = CallLog()
        after_ = privileges.update_privilege(before, role, p, grant, log)
        merges = log.merges if log.merges is not None else spark.createDataFrame([], "kept long, dropped long")
        moved = {r.dropped: r.kept for r in merges.collect()}
        alive = masks_of(after_)
        cross2 = {(u, moved.get(v, v)) for u, v in cross if moved.get(v, v) in alive}
        t, a = by_domain(alive)
        heads = {v for _, v in cross2}
        seen = heads | {y for x, y in t if x in heads}
        every = service | cross2 | {e for e in a if e[0] in seen}
        assert got(after_.cross) == cross2
        step = privileges.sync_exposed_stepwise(provider, before, after_, merges)
        assert got(step.closure) == closure(every) and got(step.arcs) == reduction(every)
        slice_ = privileges.sync_exposed(provider.closure, relations.pairs_of(spark, closure(service)), after_, 1)
        assert got(slice_) == closure(every)


def test_the_whole_service_lattice_takes_every_customer(spark):
    from rolereach.sources import fixtures

    sf = "/root/testdata/sf0.01"
    every = spark.read.parquet(f"{sf}/orders.parquet").select("o_custkey").distinct().count()
    assert fixtures.service_masks(spark, sf).count() == every


def test_a_lattice_finds_its_arcs_without_asking_for_pairs_of_parts(spark):
    """The arcs of all sets of nine privileges, with a twin and an empty set beside them; one join finds the inclusions, none the arcs."""
    d = DOMAIN
    masks = {d + m: m for m in range(512)} | {d + 1000: 0b111, 2 * d + 1: 0b1, 2 * d + 3: 0b11}
    rows = spark.createDataFrame(sorted(masks.items()), "role long, mask long")
    arcs = privileges.hasse_arcs(rows)
    every = privileges.inclusion_pairs(rows)
    assert got(arcs) == reduction(got(every))
    joins = [str(df._jdf.queryExecution().optimizedPlan()).count("Join ") for df in (arcs, every)]
    assert joins[0] == joins[1]


@pytest.mark.parametrize("form", ["bits", "chunks", "joins"])
def test_the_exposed_graph_by_bits(spark, monkeypatch, form):
    """Closure and minimal graph of a service with cross arcs into lattices: by bits, in chunks of a few cells, and by the join plans."""
    from rolereach.operators import crossbits, relations, static
    from rolereach.operators.stores import build_stores

    if form != "bits":
        monkeypatch.setattr(crossbits, *(("CHUNK", 20) if form == "chunks" else ("CELLS", 0)))
    rng = random.Random(77)
    masks = many(rng, 6)
    t, a = by_domain(masks)
    service = reduction({(x, y) for x in range(1, 15) for y in range(x + 1, 15) if rng.random() < 0.2})
    cross = {(rng.randint(1, 17), rng.choice(sorted(masks))) for _ in range(40)}
    provider, _ = build_stores(*(relations.pairs_of(spark, p) for p in (service, a, cross)))
    heads = {v for _, v in cross}
    seen = heads | {y for x, y in t if x in heads}
    every = service | cross | {e for e in a if e[0] in seen}
    rows = sorted((r[0], r[1]) for r in provider.closure.select("src", "dst").collect())
    assert rows == sorted(closure(every)) and got(provider.arcs) == reduction(every)
    assert provider.arcs.count() == len(reduction(every))
    pairs = [relations.pairs_of(spark, p) for p in (closure(service), cross, t)]
    assert (crossbits.cross_bits(*pairs[:2], static.exposed_inner(pairs[1], pairs[2])) is None) == (form == "joins")


def test_a_role_on_both_sides_goes_by_joins(spark):
    """Bits take the service and its targets for apart; where they are not, the join plans give the closure, each pair once."""
    from rolereach.operators import crossbits, relations, static

    service, cross, domain = {(1, 2), (2, 3), (1, 3)}, {(1, 3), (2, DOMAIN + 1)}, {(DOMAIN + 1, DOMAIN + 2)}
    t0, c, ti = (relations.pairs_of(spark, p) for p in (service, cross, domain))
    assert crossbits.cross_bits(t0, c, ti) is None
    rows = sorted((r[0], r[1]) for r in static.compose_exposed_closure(t0, c, ti).collect())
    assert rows == sorted(closure(service | cross | domain))
