"""Every registered query of the core against its SQL on the smallest tables."""

import decimal

import duckdb
import pytest

from rolereach.plans import oracles, workloads

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    con.execute("SET timezone = 'UTC'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def plain(v):
    if isinstance(v, (float, decimal.Decimal)):
        return round(float(v), 6)
    return v


def rows_of(rows, names):
    return sorted(str([plain(r[n]) for n in sorted(names)]) for r in rows)


def test_every_query_has_its_sql():
    assert set(workloads.queries()) == set(oracles.oracle_sql())


@pytest.mark.parametrize("name", sorted(workloads.queries()))
def test_query(spark, duck, name):
    df = workloads.queries()[name](spark, SF)
    cur = duck.execute(oracles.oracle_sql()[name])
    names = [c[0] for c in cur.description]
    assert sorted(df.columns) == sorted(names)
    want = [dict(zip(names, r)) for r in cur.fetchall()]
    assert rows_of([r.asDict() for r in df.collect()], names) == rows_of(want, names)


READERS = [*(f"rnd_insert_{b}" for b in workloads.BATCHES), "rnd_mutual_conflict", "rnd_node_batch", "rnd_nodes_out_30", "rnd_nodes_out_50", "rnd_reduction", "rnd_redundant_arcs"]


def test_random_graphs_are_read_by_each_query(spark, duck, tmp_path):
    """A query after another one in the session reads the table itself, as it is then."""
    folder = str(tmp_path)
    duck.execute(f"COPY lineitem TO '{folder}/lineitem.parquet'")
    queries = workloads.queries()
    queries["rnd_insert_250"](spark, folder).count()
    duck.execute(f"COPY (SELECT * REPLACE (l_partkey * 7 + 3 AS l_partkey) FROM lineitem) TO '{folder}/lineitem.parquet'")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{folder}/lineitem.parquet'")
    for name in READERS:
        cur = con.execute(oracles.oracle_sql()[name])
        names = [c[0] for c in cur.description]
        want = [dict(zip(names, r)) for r in cur.fetchall()]
        assert rows_of([r.asDict() for r in queries[name](spark, folder).collect()], names) == rows_of(want, names), name
