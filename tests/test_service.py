"""Guarded operations, large sets, several providers, and properties of closed sets."""

import random

import oracle
import pytest
from pyspark.sql import functions as F

from rolereach.functions import privsets
from rolereach.operators import classify, crossarc, incremental, located, minimal, privileges, roles, stores
from rolereach.operators.relations import pairs_of
from rolereach.plans import cost
from rolereach.plans.planner import GlobalState, delete_batch, insert_batch
from rolereach.plans.service import Service
from rolereach.sources.shared import settled

D = 10**13


def got(df):
    return {(r["src"], r["dst"]) for r in df.select("src", "dst").collect()}


def test_closed_sets_stay_closed_in_subgraphs_and_paths_use_them_once():
    rng, seen = random.Random(12), 0
    for _ in range(400):
        g = oracle.random_dag(rng, 6, 0.4)
        if not g:
            continue
        d = oracle.closure(set(rng.sample(sorted(g), min(len(g), rng.randint(1, 3)))))
        if not oracle.is_closed(g | d, d):
            continue
        seen += 1
        less = {a for a in g if rng.random() < 0.7}
        assert oracle.is_closed(less | d, d)
        # A path of the graph with the set is a path, at most one pair of the set, and a path again.
        base = oracle.closure(g - d)
        at_most = lambda x, y: (x, y) in base or x == y
        for x, y in oracle.closure(g | d):
            assert (x, y) in base or any(at_most(x, u) and at_most(v, y) for u, v in d)
    assert seen > 50


def test_located_forms_equal_brute_force_on_scanned_relations(spark, monkeypatch):
    monkeypatch.setattr(located, "_few", lambda rel, most: False)  # nothing is read whole, ids are pushed down
    rng = random.Random(5)
    for _ in range(2):
        g = oracle.random_dag(rng, 9, 0.3)
        some = set(rng.sample(sorted(g), 3))
        t = oracle.closure(g)
        state = GlobalState(settled(pairs_of(spark, sorted(g))), settled(pairs_of(spark, sorted(t))))
        assert got(delete_batch(state, pairs_of(spark, sorted(some))).closure) == oracle.closure(g - some)
        less = GlobalState(settled(pairs_of(spark, sorted(g - some))), settled(pairs_of(spark, sorted(oracle.closure(g - some)))))
        assert got(insert_batch(less, pairs_of(spark, sorted(some))).closure) == t


def test_hubs_and_batches_of_twenty_thousand_arcs(spark):
    n = 20_000
    star = settled(spark.range(2, n + 2).select(F.lit(1).cast("long").alias("src"), F.col("id").alias("dst")))
    above = pairs_of(spark, [(0, 1)])
    arcs = settled(star.unionByName(above))
    closure = settled(arcs.unionByName(star.select(F.lit(0).cast("long").alias("src"), "dst")))
    state = GlobalState(arcs, closure)
    assert got(delete_batch(state, star).closure) == {(0, 1)}
    assert insert_batch(GlobalState(above, above), star).closure.count() == 2 * n + 1
    assert minimal.redundant_arcs(arcs, closure).count() == 0
    wide = settled(arcs.unionByName(pairs_of(spark, [(0, 2)])))
    assert got(minimal.redundant_arcs(wide, closure)) == {(0, 2)}
    assert classify.antichain_layers(closure, star).filter("layer <> 0").count() == 0
    assert classify.is_antichain(closure, star) and not classify.is_antichain(closure, settled(arcs.filter("dst < 3")))


def service(spark, providers=(0,)):
    own = [(1, 2), (2, 3), (1, 4)] + ([(4, 6 * D + 1), (6 * D + 1, 6 * D + 2)] if 6 in providers else [])
    inner = [(D + 1, D + 2), (D + 2, D + 3), (D + 4, D + 3)]
    cross = [(3, D + 2)]
    frames = [pairs_of(spark, x) for x in (own, inner, cross)]
    return (set(own), set(inner), set(cross)), Service(*stores.build_stores(*frames, providers=providers))


def seen_by_provider(own, inner, cross):
    return {(a, b) for a, b in oracle.closure(own | inner | cross) if a // D in (0, 6) or any(h == a or (h, a) in oracle.closure(inner) for _, h in cross)}


def test_a_refused_operation_leaves_everything(spark):
    (own, inner, cross), live = service(spark)
    before = got(live.provider.closure)
    assert before == seen_by_provider(own, inner, cross)
    live.restricted = pairs_of(spark, [(1, D + 4), (2, D + 1)])
    made = live.execute("insert_cross", 4, D + 4)
    assert not made.legal and got(made.violations) == {(1, D + 4)} and got(live.provider.closure) == before
    made = live.execute("insert_service_arc", 4, 3)
    assert made.legal and got(live.provider.closure) == seen_by_provider(own | {(4, 3)}, inner, cross)
    # Arc 1 to 3 is redundant and only declared; once 2 and 4 lose theirs it holds the pair.
    live.execute("insert_service_arc", 1, 3)
    assert (1, 3) not in got(live.provider.arcs)
    live.execute("delete_service_arc", 2, 3)
    live.execute("delete_service_arc", 4, 3)
    assert got(live.provider.closure) == seen_by_provider({(1, 2), (1, 4), (1, 3)}, inner, cross) and (1, 3) in got(live.provider.arcs)
    assert cost.legality(live.provider.closure, live.restricted) == 0 and cost.minimality(live.provider.arcs, live.provider.closure) == (0, 0)


def test_two_providers_make_one_service(spark):
    (own, inner, cross), live = service(spark, (0, 6))
    live.execute("insert_cross", 6 * D + 2, D + 4)
    assert got(live.provider.closure) == seen_by_provider(own, inner, cross | {(6 * D + 2, D + 4)})
    assert crossarc.rejected(6 * D + 2, 1, live.provider.closure, (0, 6)) == "cycle" and crossarc.rejected(D + 1, 6 * D + 1, providers=(0, 6)) == "domain to service"
    log = live.execute("delete_service_role", 6 * D + 1).log
    assert log.calls <= 4 and got(live.provider.closure) == seen_by_provider((own - {(4, 6 * D + 1), (6 * D + 1, 6 * D + 2)}) | {(4, 6 * D + 2)}, inner, cross | {(6 * D + 2, D + 4)})


def test_roles_with_named_neighbours_and_replaced_roles(spark):
    masks = spark.createDataFrame([(D + k, m) for k, m in enumerate([0b1111, 0b0011, 0b1100, 0b0001])], "role long, mask long")
    state = privileges.lattice_of(masks)
    wide = roles.insert_role(state, D + 9, 0b0111, parents=[D], children=[D + 1])
    assert got(wide.arcs) == (got(state.arcs) - {(D, D + 1)}) | {(D, D + 9), (D + 9, D + 1)}
    swapped = roles.replace_role(state, D + 1, 0b0101)
    t, arcs = oracle.lattice({D: 0b1111, D + 1: 0b0101, D + 2: 0b1100, D + 3: 0b0001})
    assert got(swapped.closure) == t and got(swapped.arcs) == arcs


def test_literal_forms_and_wide_privileges(spark):
    g = {(1, 2), (2, 3), (1, 4), (4, 3), (3, 5)}
    t = incremental.reflexive(pairs_of(spark, sorted(oracle.closure(g))))
    arcs, one = incremental.reflexive(pairs_of(spark, sorted(g))), pairs_of(spark, [(2, 3)])
    loops = {(v, v) for v in range(1, 6)}
    assert got(incremental.delete_literal(arcs, t, one)) == oracle.closure(g - {(2, 3)}) | loops
    less = incremental.reflexive(pairs_of(spark, sorted(oracle.closure(g - {(2, 3)}))))
    assert got(incremental.insert_literal(less, one)) == oracle.closure(g) | loops
    with pytest.raises(Exception, match="0 to 62"):
        spark.range(1).select(privsets.bit(F.lit(64))).collect()
