"""SQL forms, stored versions, access decisions, streams, cost measures."""

import datetime as dt
import random

import pytest
from oracle import closure, random_dag

from rolereach.functions import ids
from rolereach.operators import access, incremental, relations
from rolereach.plans import cost, sql_surface
from rolereach.sources import storage, tables
from rolereach.sources.shared import settled
from rolereach.streaming import events


def got(df):
    return {(r[0], r[1]) for r in df.select("src", "dst").collect()}


@pytest.fixture(scope="module")
def graph(spark):
    g = random_dag(random.Random(3), 12, 0.3)
    return relations.pairs_of(spark, g), relations.pairs_of(spark, closure(g)), g


def test_sql_equals_dataframes(spark, graph):
    arcs, t, g = graph
    d = relations.pairs_of(spark, [sorted(g)[0]])
    arcs.createOrReplaceTempView("g_arcs")
    t.createOrReplaceTempView("g_tc")
    d.createOrReplaceTempView("g_d")
    assert got(sql_surface.delete_by_sql(spark, "g_arcs", "g_tc", "g_d")) == got(incremental.delete_closed_set(arcs, t, d).removed)
    new = relations.pairs_of(spark, [(50, sorted(g)[0][0])])
    new.createOrReplaceTempView("g_n")
    assert got(sql_surface.insert_by_sql(spark, "g_tc", "g_n")) == got(incremental.insert_closed_set(t, new).added)
    ids.register(spark)
    assert spark.sql("SELECT role_domain(role_id(3, 4, 5))").first()[0] == 3
    sql_surface.register_witness(spark, arcs)
    a, b = next(p for p in sorted(closure(g)) if p not in g)
    path = [r.role for r in spark.sql(f"SELECT * FROM witness_path({a}, {b}) ORDER BY step").collect()]
    assert path[0] == a and path[-1] == b and all(p in g for p in zip(path, path[1:]))


def test_versions(spark, graph, tmp_path):
    _, t, _ = graph
    store = storage.VersionedRelation(spark, str(tmp_path / "state"))
    assert store.read().count() == 0
    store.create(t)
    one = relations.pairs_of(spark, [(90, 91)])
    some = t.limit(1)
    first = got(some)
    delta = incremental.ClosureDelta(one, some)
    v = store.commit(delta, "b1", compact_at=9.0)
    assert store.commit(delta, "b1") == v  # a replayed batch changes nothing
    assert got(store.read()) == got(t) - first | {(90, 91)} and got(store.read(1)) == got(t)
    assert got(store.read(domain=0)) == got(store.read())
    v2 = store.commit(incremental.ClosureDelta(relations.pairs_of(spark, [(1000, 1001)]), one), compact_at=0.0)
    assert store.manifest(v2)["deltas"] == [] and got(store.read()) == got(t) - first | {(1000, 1001)}
    packed = storage.adjacency(t)
    assert got(storage.from_adjacency(packed)) == got(t)
    storage.save_bucketed(t, "tc_copy", 4)
    plan = spark.table("tc_copy_by_src").join(spark.table("tc_copy_by_dst").withColumnRenamed("src", "s2"), spark.table("tc_copy_by_src").src == spark.table("tc_copy_by_dst").dst)
    assert plan.count() > 0


def test_the_last_delta_that_names_a_pair_decides(spark, tmp_path):
    of = lambda *rows: relations.pairs_of(spark, rows)
    store = storage.VersionedRelation(spark, str(tmp_path / "net"))
    store.create(of((1, 2), (2, 3)))
    store.commit(incremental.ClosureDelta(of((3, 4)), of((1, 2))), compact_at=9.0)
    store.commit(incremental.ClosureDelta(of((1, 2), (5, 6)), of((3, 4))), compact_at=9.0)
    v = store.commit(incremental.ClosureDelta(of((3, 4), (5, 6)), of((5, 6), (2, 3))), compact_at=9.0)
    assert got(store.read()) == {(1, 2), (3, 4), (5, 6)} and len(store.manifest()["deltas"]) == 3
    plan = store.read()._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join LeftAnti") == 1
    assert got(store.read(v - 1)) == {(1, 2), (2, 3), (5, 6)}
    store.commit(incremental.ClosureDelta(of((7, 8)), of((9, 9))), compact_at=9.0, most_deltas=3)
    assert store.manifest()["deltas"] == [] and got(store.read()) == {(1, 2), (3, 4), (5, 6), (7, 8)}


def test_formats(spark, graph, tmp_path):
    arcs, _, g = graph
    for kind in ("parquet", "orc", "csv", "json"):
        tables.write_pairs(arcs, str(tmp_path / kind), kind)
        assert got(tables.read_pairs(spark, str(tmp_path / kind), kind)) == g


def test_decisions(spark, graph):
    _, t, g = graph
    a, b = sorted(g)[0]
    asked = spark.createDataFrame([(1, a, b), (2, b, a), (3, a, a), (4, None, b)], "n long, src long, dst long")
    assert {r.n: r.allowed for r in access.authorise(asked, t).collect()} == {1: True, 2: False, 3: True, 4: False}
    day = lambda k, h=0: dt.datetime(2024, 1, k, h)
    versions = spark.createDataFrame([(day(2), 1), (day(2, 5), 2), (day(4), 3)], "valid_from timestamp, version int")
    asked = spark.createDataFrame([(1, day(1)), (2, day(2)), (3, day(2, 4)), (4, day(3, 9)), (5, day(9))], "n long, ts timestamp")
    assert {r.n: r.version for r in access.version_at(asked, versions).collect()} == {1: None, 2: 1, 3: 1, 4: 2, 5: 3}
    validity = spark.createDataFrame([(1, 2, day(2), day(3))], "src long, dst long, valid_from timestamp, valid_to timestamp")
    asked = spark.createDataFrame([(1, 1, 2, day(2, 3)), (2, 1, 2, day(3))], "n long, src long, dst long, ts timestamp")
    assert [r.n for r in access.valid_requests(asked, validity).collect()] == [1]


def test_streams(spark, tmp_path):
    rows = [(i, dt.datetime(2024, 1, 1, i % 24), i % 4, "click" if i % 2 else "view", 1.0, '{"k": %d}' % (i % 7)) for i in range(40)]
    rows += rows[:5]
    folder = tmp_path / "log"
    spark.createDataFrame(rows, events.EVENTS).coalesce(1).write.parquet(str(folder))
    stream = events.unique_on_time(events.stream_of(spark, str(folder), "*.parquet"), "2 days")
    reach = spark.createDataFrame([(0, 1), (1, 2)], "src long, dst long")
    asked = events.parsed(stream).select("event_id", "ts", events.F.col("user_id").alias("src"), events.F.col("k").alias("dst"))
    out = {}

    def keep(df, number):
        for r in df.collect():
            out[r.event_id] = r.allowed

    events.decide(asked, lambda: reach, keep, str(tmp_path / "cp1")).awaitTermination(120)
    want = {i: (i % 4, i % 7) in {(0, 1), (1, 2)} or i % 4 == i % 7 for i in range(40)}
    assert out == want
    seen = []
    events.apply_updates(events.parsed(stream), lambda df, b: seen.append((b, [r.event_id for r in df.collect()])), str(tmp_path / "cp2")).awaitTermination(120)
    got_ids = [i for _, x in seen for i in x]
    assert sorted(got_ids) == list(range(40))
    batch = access.authorise(spark.createDataFrame(rows[:40], events.EVENTS).selectExpr("event_id", "ts", "user_id AS src", "CAST(get_json_object(props, '$.k') AS BIGINT) AS dst"), reach)
    assert sum(r.allowed + r.denied for r in events.window_counts(batch).collect()) == 40
    assert sum(r.requests for r in events.session_counts(batch).collect()) == 40
    (tmp_path / "decided").mkdir()
    batch.coalesce(1).write.mode("overwrite").parquet(str(tmp_path / "decided"))
    decided = spark.readStream.schema(batch.schema).parquet(str(tmp_path / "decided"))
    q = events.denial_streaks(decided).writeStream.format("memory").queryName("streaks").option("checkpointLocation", str(tmp_path / "cp3")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert spark.table("streaks").count() == 40 and spark.table("streaks").agg({"streak": "max"}).first()[0] >= 2


def test_measures(spark, graph):
    arcs, t, g = graph
    d = relations.pairs_of(spark, [sorted(g)[0]])
    one, two = settled(t), settled(t.unionByName(relations.pairs_of(spark, [(700, 701)])))
    joins = [cost.joins_of(lambda c=c: incremental.insert_closed_set(c, d, 1).added) for c in (one, two)]
    assert joins == [4, 4]
    assert cost.shuffle_count(relations.compose(one, two)) > 0 and cost.slope([1, 2, 3], [2.0, 4.0, 6.0]) == 2.0 and cost.speed_up(4.0, 2.0) == 2.0
    assert cost.exactness(t, t) == 0 and cost.exactness(t, t.limit(1)) == t.count() - 1
    row = cost.over_deletion(arcs, t, d).first()
    left = closure(g - {sorted(g)[0]})
    assert row.suspects - row.repaired == len(closure(g) - left)
