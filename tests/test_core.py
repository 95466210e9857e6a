"""The core methods against brute force, many small graphs at once (each graph's ids are shifted apart)."""

import random

import pytest
from oracle import closure, is_closed, random_dag, reduction

from rolereach.operators import classify, incremental, minimal, relations, static
from rolereach.plans import planner
from rolereach.operators.stores import CallLog

STEP = 1000


def spread(graphs):
    return [(k * STEP + a, k * STEP + b) for k, g in enumerate(graphs) for a, b in g]


def pairs(spark, rows):
    return relations.pairs_of(spark, rows)


def got(df):
    rows = [(r[0], r[1]) for r in df.select("src", "dst").collect()]
    assert len(rows) == len(set(rows))
    return set(rows)


@pytest.fixture(scope="module")
def closed_cases():
    rng, out = random.Random(5), []
    while len(out) < 120:
        g = random_dag(rng, rng.randint(4, 8), 0.35)
        t = closure(g)
        if not t:
            continue
        d = closure(set(rng.sample(sorted(t), min(len(t), rng.randint(1, 3)))))
        if is_closed(g, d):
            out.append((g, d))
    return out


def test_static_methods_agree(spark):
    rng = random.Random(1)
    graphs = [random_dag(rng, 9, 0.25) for _ in range(20)]
    arcs = pairs(spark, spread(graphs))
    want = set(spread([closure(g) for g in graphs]))
    for method in static.METHODS:
        assert got(static.static_closure(arcs, method)) == want, method
    assert got(static.static_closure(arcs.limit(0))) == set()


def test_insert_and_delete_closed_sets(spark, closed_cases):
    g = [g for g, _ in closed_cases]
    d = [d for _, d in closed_cases]
    arcs, update = pairs(spark, spread(g)), pairs(spark, spread(d))
    t = pairs(spark, spread(map(closure, g)))
    for localise in (True, False):
        less = incremental.delete_closed_set(arcs, t, update, localise).apply(t)
        # pairs of a closed set that are no arcs go together with the arcs
        assert got(less) == set(spread([closure(a - b) for a, b in closed_cases]))
    bare = [a - b for a, b in closed_cases]
    t0 = pairs(spark, spread(map(closure, bare)))
    wide = incremental.insert_closed_set(t0, update).apply(t0)
    assert got(wide) == set(spread([closure(a | b) for a, b in zip(bare, d)]))


def test_violations_agree_with_the_definition(spark):
    rng = random.Random(8)
    for _ in range(12):
        g = random_dag(rng, 6, 0.4)
        t = closure(g)
        if not t:
            continue
        d = set(rng.sample(sorted(t), min(len(t), rng.randint(1, 4))))
        assert classify.is_closed_set(pairs(spark, g), pairs(spark, t), pairs(spark, d)) == is_closed(g, d), (g, d)


def test_batches_of_any_form(spark):
    rng = random.Random(3)
    for policy in ("auto", "single", "antichain", "cartesian"):
        g = random_dag(rng, 12, 0.3)
        more = {p for p in random_dag(rng, 12, 0.0)} | {(a, b) for a, b in closure(g) if rng.random() < 0.3}
        order = sorted({x for p in g for x in p}, key=lambda v: -len([1 for a, b in closure(g) if a == v]))
        more |= {(a, b) for i, a in enumerate(order) for b in order[i + 1 :] if rng.random() < 0.15 and (b, a) not in closure(g)}
        more = {p for p in more if len(closure(g | {p})) and not any(a == b for a, b in closure(g | {p}))}
        whole = closure(g | more)
        if any(a == b for a, b in whole):
            continue
        gone = set(rng.sample(sorted(g), max(1, len(g) // 3)))
        state = planner.GlobalState(pairs(spark, g), pairs(spark, closure(g)))
        log = CallLog()
        assert got(planner.insert_batch(state, pairs(spark, more), policy, log).closure) == whole, policy
        assert got(planner.delete_batch(state, pairs(spark, gone), policy, log).closure) == closure(g - gone), policy
        assert log.calls >= 2


def test_nodes_leave(spark):
    g = random_dag(random.Random(2), 12, 0.35)
    state = planner.GlobalState(pairs(spark, g), pairs(spark, closure(g)))
    left = planner.delete_nodes(state, spark.createDataFrame([(1,), (5,)], "id long"))
    rest = {p for p in g if not {1, 5} & set(p)}
    assert got(left.closure) == closure(rest) and got(left.arcs) == rest


def test_redundancy(spark):
    rng = random.Random(4)
    graphs = [random_dag(rng, 8, 0.4) for _ in range(25)]
    arcs, t = pairs(spark, spread(graphs)), pairs(spark, spread(map(closure, graphs)))
    assert got(minimal.reduce_graph(arcs, t)) == set(spread(map(reduction, graphs)))
    one = pairs(spark, graphs[0])
    assert got(minimal.reduce_graph(one, pairs(spark, closure(graphs[0])), "recursive")) == reduction(graphs[0])


def test_an_open_set_can_be_wrong(spark):
    # Inserting a chain's two arcs with their middle missing from the set loses nothing, but two arcs joined by the graph do.
    t = pairs(spark, {(2, 3)})
    open_ = pairs(spark, {(1, 2), (3, 4)})
    wide = got(incremental.insert_closed_set(t, open_).apply(t))
    assert (1, 4) not in wide and not classify.is_closed_set(t, t, open_)
    assert (1, 4) in got(planner.insert_batch(planner.GlobalState(t, t), open_).closure)


def test_cycles_are_found(spark):
    from rolereach.schemas import CyclicGraphError, validate_arcs

    arcs = pairs(spark, [(1, 2), (2, 3), (3, 1)])
    t = static.static_closure(arcs)
    with pytest.raises(CyclicGraphError):
        static.assert_acyclic(arcs, t)
    odd = spark.createDataFrame([(1, 1), (None, 2), (3, 4), (3, 4)], "src long, dst long")
    assert sorted(r.rule for r in validate_arcs(odd).collect()) == ["null", "repeated", "self"]


def test_search_paths_and_witnesses(spark):
    g = {(1, 2), (2, 3), (1, 4), (4, 3), (3, 5)}
    arcs, t = pairs(spark, g), pairs(spark, closure(g))
    assert static.reachable_by_search(arcs, 1, 5) and not static.reachable_by_search(arcs, 5, 1)
    assert static.witness_path(arcs, t, 1, 5) == [1, 2, 3, 5] and static.witness_path(arcs, t, 2, 4) == []
    assert static.enumerate_paths(arcs, 3, 100).count() == 5 + 5 + 2 - 1


def test_closure_by_parts(spark, monkeypatch):
    """Parts of every kind against brute force, with no pair shuffled; a part that is large, null or not apart from another goes by joins."""
    rng = random.Random(8)
    graphs = [random_dag(rng, rng.randint(3, 9), 0.4) for _ in range(20)] + [{(i, i + 1) for i in range(k)} for k in range(1, 21)] + [{(0, 1), (1, 2), (2, 0), (2, 3)}]
    want = {p for p in spread([closure(g) for g in graphs]) if p[0] != p[1]}
    rows = [(k * STEP + a, k * STEP + b, k) for k, g in enumerate(graphs) for a, b in g]
    parted = lambda rows: spark.createDataFrame(rows, "src long, dst long, user long")
    out = static.closure_by_parts(parted(rows + rows[:5]), "user")
    assert got(out) == want
    counted = out.groupBy("src").count()
    counted.count()
    # One shuffle deals the arcs, one takes the counts; before, every round of doubling shuffled all pairs.
    assert counted._jdf.queryExecution().sparkPlan().toString().count("Exchange") <= 2
    for odd in ([(a, b, None if k == 3 else k) for a, b, k in rows], [(a, b, 4 if (a, b) == rows[9][:2] else k) for a, b, k in rows]):
        assert got(static.closure_by_parts(parted(odd), "user")) == want
    monkeypatch.setattr(static, "PART_ARCS", 12)
    assert got(static.closure_by_parts(parted(rows), "user")) == want
    assert got(static.closure_by_parts(parted([]), "user")) == set()


def test_deletion_by_parts(spark, closed_cases, monkeypatch):
    """M2 inside the tasks against brute force on closed sets; parts beyond the limit are cut by joins."""
    rows = [(k * STEP + a, k * STEP + b, k) for k, (g, d) in enumerate(closed_cases) for a, b in g | d]
    gone = pairs(spark, spread([d for _, d in closed_cases]))
    arcs = settled_rows(spark, rows)
    want = set(spread([closure(g - d) for g, d in closed_cases]))
    out = incremental.cut_by_parts(arcs, gone, "user")
    assert got(out) == want
    assert "BatchEvalPython" not in out._jdf.queryExecution().toString() and "MapInArrow" in out._jdf.queryExecution().toString()
    monkeypatch.setattr(static, "PART_ARCS", 8)
    assert got(incremental.cut_by_parts(arcs, gone, "user")) == want


def settled_rows(spark, rows):
    return spark.createDataFrame(rows, "src long, dst long, user long")
