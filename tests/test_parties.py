"""Worked examples, cross arcs, domains, conflicts: against brute force and the statements of the examples."""

import random


import pytest
from oracle import closure, random_dag, reduction

from rolereach.functions.ids import DOMAIN
from rolereach.operators import classify, crossarc, exposed, located, minimal, relations, roles, static
from rolereach.operators.stores import CallLog, build_stores
from rolereach.sources import fixtures


def got(df):
    rows = [(r[0], r[1]) for r in df.select("src", "dst").collect()]
    assert len(rows) == len(set(rows))
    return set(rows)


def names(text):
    return {tuple(map(fixtures.named, p.split(">"))) for p in text.split()}


@pytest.fixture(scope="module")
def figure(spark):
    g = fixtures.figure(spark)
    return build_stores(g.service, g.domain, g.cross), g


def test_exposed_and_minimal_graph(figure):
    (provider, domain), g = figure
    seen = got(exposed.exposed_graph(g.service, g.cross, domain.arcs, domain.closure))
    assert {p for p in seen if p[0] >= DOMAIN} == names(fixtures.FIGURE_EXPOSED)
    assert seen - got(provider.arcs) == names("a5>c5")
    # hiding: nothing the provider holds touches a hidden role
    hidden = {r.id for r in exposed.hidden_roles(domain.arcs, g.cross, domain.closure).collect()}
    held = {x for p in got(provider.arcs) | got(provider.closure) for x in p}
    assert hidden and not hidden & held


def test_closed_or_not(spark, figure):
    (provider, domain), _ = figure
    five = classify.close_set(fixtures.figure_pairs(spark, "c4>c7 c4>c8 c7>c9 c7>c10 c8>c10"))
    assert got(five) == names("c4>c7 c4>c8 c7>c9 c7>c10 c8>c10 c4>c9 c4>c10")
    assert classify.is_closed_set(provider.arcs, provider.closure, five)
    assert not classify.is_closed_set(domain.arcs, domain.closure, five)
    less = relations.minus(domain.arcs, fixtures.figure_pairs(spark, "c3>c7"))
    assert classify.is_closed_set(less, static.static_closure(less), five)


def test_insertion_and_deletion_of_a_cross_arc(figure):
    (provider, domain), _ = figure
    log = CallLog()
    fresh, mirror, _ = crossarc.insert_cross_arc(provider, domain, fixtures.named("a6"), fixtures.named("b3"), log)
    assert got(fresh.arcs) - got(provider.arcs) == names("a6>b3 b3>b7 b3>b8 b8>b11")
    assert got(provider.arcs) - got(fresh.arcs) == names("a6>b7") and log.calls == 1
    assert got(fresh.closure) == closure(got(fresh.arcs))
    log = CallLog()
    less, _ = crossarc.delete_cross_arc(provider, fixtures.named("a10"), fixtures.named("c4"), log)
    assert got(provider.arcs) - got(less.arcs) == names("a10>c4 c4>c7 c4>c8 c7>c9 c7>c10 c8>c10") and log.calls == 2
    assert got(less.closure) == closure(got(less.arcs))


def make(rng):
    """A random provider with two domains, and cross arcs."""
    shift = lambda g, d: {(d * DOMAIN + a, d * DOMAIN + b) for a, b in g}
    service = reduction(shift(random_dag(rng, 5, 0.5), 0)) or {(0, 1)}
    inner = reduction(shift(random_dag(rng, 6, 0.4), 1)) | reduction(shift(random_dag(rng, 6, 0.4), 2)) | {(DOMAIN, DOMAIN + 9), (2 * DOMAIN, 2 * DOMAIN + 9)}
    inner = reduction(inner)
    heads = sorted({x for p in inner for x in p})
    top = sorted({x for p in service for x in p})
    cross = {(rng.choice(top), rng.choice(heads)) for _ in range(4)}
    return service, inner, cross, top, heads


def rebuilt(service, inner, cross):
    t = closure(inner)
    seen = {b for _, b in cross} | {y for x, y in t if x in {b for _, b in cross}}
    every = service | cross | {p for p in inner if p[0] in seen}
    return closure(every), reduction(every)


def test_cross_arcs_equal_a_rebuild(spark):
    rng = random.Random(11)
    of = lambda rows: relations.pairs_of(spark, sorted(rows))
    for _ in range(4):
        service, inner, cross, top, heads = make(rng)
        nodes = spark.createDataFrame([(x,) for x in top], "id long")
        provider, domain = build_stores(of(service), of(inner), of(cross), nodes)
        t, a = rebuilt(service, inner, cross)
        assert got(provider.closure) == t and got(provider.arcs) == a
        new = next((u, v) for u in top for v in heads if (u, v) not in t)
        fresh, mirror, _ = crossarc.insert_cross_arc(provider, domain, *new)
        t, a = rebuilt(service, inner, cross | {new})
        assert got(fresh.closure) == t and got(fresh.arcs) == a
        gone = rng.choice(sorted(got(provider.arcs) & cross))
        less, _ = crossarc.delete_cross_arc(provider, *gone)
        kept = {c for c in cross if c in got(provider.arcs)} - {gone}
        t, a = rebuilt(service, inner, kept)
        assert got(less.closure) == t and got(less.arcs) == a
        batch = {(rng.choice(top), rng.choice(heads)) for _ in range(3)}
        many, _, _ = crossarc.apply_cross_batch(provider, domain, of(batch))
        assert (got(many.closure), got(many.arcs)) == rebuilt(service, inner, cross | batch)
        out = {via: roles.delete_domain(provider, 1, via)[0] for via in ("filter", "core")}
        assert got(out["filter"].closure) == got(out["core"].closure) == {p for p in got(provider.closure) if p[1] // DOMAIN != 1}
        back, _, _ = roles.replace_domain(provider, domain, 1, of({p for p in inner if p[0] // DOMAIN == 1}), of({c for c in cross if c[1] // DOMAIN == 1}))
        assert got(back.closure) == got(provider.closure)


def test_domain_and_service_arcs(spark):
    of = lambda rows: relations.pairs_of(spark, sorted(rows))
    d = DOMAIN
    service, inner, cross = {(1, 2), (1, 3)}, {(d + 1, d + 2), (d + 3, d + 4)}, {(2, d + 1)}
    nodes = spark.createDataFrame([(1,), (2,), (3,)], "id long")
    provider, domain = build_stores(of(service), of(inner), of(cross), nodes)
    wide, own, _ = crossarc.insert_domain_arc(provider, domain, d + 2, d + 3)
    assert (got(wide.closure), got(wide.arcs)) == rebuilt(service, inner | {(d + 2, d + 3)}, cross)
    same, own2, _ = crossarc.insert_domain_arc(provider, domain, d + 4, d + 5)
    assert got(same.closure) == got(provider.closure) and (d + 3, d + 5) in got(own2.closure)
    back, _, _ = crossarc.delete_domain_arc(wide, own, d + 2, d + 3)
    assert (got(back.closure), got(back.arcs)) == rebuilt(service, inner, cross)
    up, _ = crossarc.insert_service_arc(provider, 3, 2)
    assert got(up.arcs) == reduction(got(provider.arcs) | {(3, 2)}) and got(up.closure) == closure(got(provider.arcs) | {(3, 2)})
    down, _ = crossarc.delete_service_arc(provider, 1, 2)
    assert got(down.closure) == closure(got(provider.arcs) - {(1, 2)})
    gone = roles.delete_service_role(provider, 2)
    assert got(gone.closure) == {(1, 3)}
    for bad in ((d + 1, 2), (d + 1, 2 * d + 1), (5, 5)):
        assert crossarc.rejected(*bad)
    with pytest.raises(ValueError):
        crossarc.insert_service_arc(provider, 2, 1)


def test_located_and_joined_deletions_are_one(spark, monkeypatch):
    rng = random.Random(23)
    of = lambda rows: relations.pairs_of(spark, sorted(rows))
    service, inner, cross, top, _ = make(rng)
    provider, _ = build_stores(of(service), of(inner), of(cross), spark.createDataFrame([(x,) for x in top], "id long"))
    gone = set(rng.sample(sorted(got(provider.arcs) & cross), 2))
    want = rebuilt(service, inner, {c for c in cross if c in got(provider.arcs)} - gone)
    less, delta = crossarc.delete_cross_set(provider, of(gone | {(-1, -2)}))
    assert (got(less.closure), got(less.arcs)) == want
    for name in ("held", "orphans", "deletion"):
        monkeypatch.setattr(located, name, lambda *_: None)
    joined, again = crossarc.delete_cross_set(provider, of(gone | {(-1, -2)}))
    assert (got(joined.closure), got(joined.arcs)) == want and got(delta.removed) == got(again.removed)


def test_a_remembered_cross_arc_comes_back(spark, figure):
    (provider, domain), g = figure
    # a5>c5 was dropped as redundant through a9>c2>c5; when a9>c2 leaves, it is needed again
    less, _ = crossarc.delete_cross_arc(provider, fixtures.named("a9"), fixtures.named("c2"))
    assert names("a5>c5").isdisjoint(got(less.closure))
    kept, _ = crossarc.delete_cross_arc(provider, fixtures.named("a9"), fixtures.named("c2"), remember=domain)
    assert names("a5>c5") <= got(kept.closure) and got(kept.closure) == closure(got(kept.arcs))


def test_conflicts(spark):
    t = relations.pairs_of(spark, closure({(1, 2), (2, 3), (1, 4)}))
    assert got(minimal.conflict_violations(t, relations.pairs_of(spark, [(1, 3), (3, 1)]))) == {(1, 3)}
    two = spark.createDataFrame([(3, 4), (2, 3)], "a long, b long")
    assert [tuple(r) for r in minimal.co_access_violations(t, two).orderBy("a").collect()] == [(1, 2, 3), (1, 3, 4)]
    assert [tuple(r) for r in minimal.mutual_conflict_violations(t, two).collect()] == [(2, 3)]
    from rolereach.operators.incremental import insert_closed_set

    one, bad = relations.pairs_of(spark, [(4, 5)]), relations.pairs_of(spark, [(1, 5)])
    same, legal, rows = minimal.guarded(lambda c: insert_closed_set(c, one), t, bad)
    assert not legal and got(same) == got(t) and got(rows) == {(1, 5)}
    wide, legal, _ = minimal.guarded(lambda c: insert_closed_set(c, one), t, relations.pairs_of(spark, [(5, 1)]))
    assert legal and (1, 5) in got(wide)


def test_batches_leave_the_stored_arcs_in_place(spark, monkeypatch):
    """Cross arcs in, all but one out, and what was redundant back: as a rebuild, by whole join plans too, and no plan groups the stored arcs."""
    rng = random.Random(5)
    of = lambda rows: relations.pairs_of(spark, sorted(rows))
    for located_too in (True, False):
        if not located_too:
            for name in ("insertion", "deletion", "held", "orphans"):
                monkeypatch.setattr(located, name, lambda *a, **k: None)
            monkeypatch.setattr(minimal, "_is_small", lambda closure: False)
        service, inner, cross, top, heads = make(rng)
        provider, domain = build_stores(of(service), of(inner), of(cross), spark.createDataFrame([(x,) for x in top], "id long"))
        batch = {(rng.choice(top), rng.choice(heads)) for _ in range(4)}
        many, mirror, _ = crossarc.apply_cross_batch(provider, domain, of(batch))
        assert (got(many.closure), got(many.arcs)) == rebuilt(service, inner, cross | batch)
        for rel in (many.arcs, many.declared):
            assert "Aggregate" not in str(rel._jdf.queryExecution().optimizedPlan())
        gone = set(sorted(cross | batch)[1:])
        less, _ = crossarc.delete_cross_set(many, of(gone), None, mirror)
        assert (got(less.closure), got(less.arcs)) == rebuilt(service, inner, (cross | batch) - gone)
