"""The core methods as SQL over named views, and a table function for witness paths (2.15)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

#: Pairs whose ends a pair of the update joins; ends count as reaching themselves.
_THROUGH = """
  lft AS (SELECT c.src, u.dst FROM {update} u JOIN {closure} c ON c.dst = u.src UNION SELECT src, dst FROM {update}),
  thru AS (SELECT src, dst FROM (
    SELECT l.src, c.dst FROM lft l JOIN {closure} c ON c.src = l.dst UNION SELECT src, dst FROM lft) WHERE src <> dst)"""


def insertion_sql(closure: str, update: str) -> str:
    """M1: the new pairs."""
    return f"WITH {_THROUGH} SELECT src, dst FROM thru EXCEPT SELECT src, dst FROM {{closure}}".format(closure=closure, update=update)


def deletion_sql(arcs: str, closure: str, update: str) -> str:
    """M2: the pairs that go."""
    return f"""WITH {_THROUGH},
  trusted AS (SELECT c.src, c.dst FROM {{closure}} c WHERE NOT EXISTS (SELECT 1 FROM thru t WHERE t.src = c.src AND t.dst = c.dst)),
  alive AS (SELECT a.src, a.dst FROM {{arcs}} a WHERE NOT EXISTS (SELECT 1 FROM {{update}} u WHERE u.src = a.src AND u.dst = a.dst)),
  heads AS (SELECT k.src, k.dst FROM trusted k WHERE k.src IN (SELECT src FROM thru)),
  tails AS (SELECT k.src, k.dst FROM trusted k WHERE k.dst IN (SELECT dst FROM thru)),
  one AS (SELECT h.src, a.dst FROM (SELECT src, dst FROM heads UNION SELECT src, src FROM thru) h JOIN alive a ON a.src = h.dst UNION SELECT src, dst FROM heads),
  two AS (SELECT o.src, k.dst FROM one o JOIN tails k ON k.src = o.dst UNION SELECT src, dst FROM one),
  old AS (SELECT t.src, t.dst FROM thru t WHERE EXISTS (SELECT 1 FROM {{closure}} c WHERE c.src = t.src AND c.dst = t.dst))
SELECT src, dst FROM old EXCEPT SELECT src, dst FROM two""".format(arcs=arcs, closure=closure, update=update)


def insert_by_sql(spark: SparkSession, closure: str, update: str) -> DataFrame:
    return spark.sql(insertion_sql(closure, update))


def delete_by_sql(spark: SparkSession, arcs: str, closure: str, update: str) -> DataFrame:
    return spark.sql(deletion_sql(arcs, closure, update))


def register_witness(spark: SparkSession, arcs: DataFrame, name: str = "witness_path", most: int = 100_000) -> None:
    """A table function ``witness_path(src, dst)`` with rows (step, role), over a small arc set only (checked)."""
    rows = arcs.select("src", "dst").limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError("too many arcs for a table function; use witness_path of the static module")
    out: dict[int, list[int]] = {}
    for a, b in rows:
        out.setdefault(a, []).append(b)
    for v in out.values():
        v.sort()

    class Witness:
        def eval(self, src: int, dst: int):
            came, todo = {src: None}, [src]
            for x in todo:
                for y in out.get(x, []):
                    if y not in came:
                        came[y] = x
                        todo.append(y)
            if dst in came:
                path, at = [], dst
                while at is not None:
                    path.append(at)
                    at = came[at]
                for k, role in enumerate(reversed(path)):
                    yield k, role

    spark.udtf.register(name, udtf(Witness, returnType="step: int, role: bigint"))
