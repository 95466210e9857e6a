"""Exact top-k inner products over norm-sorted blocks in a rotated basis.

Vectors become whole numbers, floor(scale x component), so scores are exact. All
vectors are rotated into the eigenvectors of their second-moment matrix (the right
singular vectors of the table), which puts most of a product into the first few
coordinates. Candidates lie in blocks by descending length. A query first meets the
longest candidates of all (a pool of fixed size), which gives it a threshold; it
is then sent only to blocks whose longest vector can still reach the threshold by
the Cauchy-Schwarz inequality. Within a block the partial sum over the first coordinates
plus the product of the residual lengths bounds the rest; what passes goes on to more coordinates,
in steps of an eighth of them, and what passes all steps is scored in whole numbers. How much a step
prunes depends on the vectors: little until late where all directions are alike, nearly all at once
where few directions hold most of the lengths (``pruning`` counts it).

Bounds hold a margin above rounding, so no candidate is lost. Scores are exact while
``dim x max(component)^2`` stays below 2^63.

Defined results: vectors that are null, empty, or hold null or non-finite components,
and rows with a null id, take no part; a query meets vectors of its own length only; a
row with the query's id is no candidate of it; ties go to the smaller id.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from rolereach.llm.common import chunk_pairs, text_batches, written
from rolereach.llm.vectors import matrix, rows_by_length, sound

#: Longest vectors that give each query its first threshold; rows of a block of
#: candidates; rows of a chunk; most blocks by length (larger ones are cut by chunks).
POOL, BLOCK, CHUNK, BLOCKS = 1_024, 8_192, 8_192, 4_096
#: Share of the squared lengths that the first step's coordinates should hold, and steps over all coordinates.
LEAD, STEPS = 0.5, 8


def _moments(vectors: DataFrame) -> dict[int, np.ndarray]:
    """The second-moment matrix of the vectors of each length: dim squared sums, whatever the number of rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for b in batches:
            for at in rows_by_length(b.column(0)):
                x = matrix(b.column(0).take(pa.array(at)))
                sums[x.shape[1]] = sums.get(x.shape[1], 0) + x.T @ x
        for d, s in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array(np.full(d * d, d, np.int32)), pa.array(np.arange(d * d, dtype=np.int32)), pa.array(s.reshape(-1))], names=["dim", "at", "s"])

    rows = vectors.select("v").mapInArrow(run, "dim int, at int, s double").groupBy("dim", "at").agg(F.sum("s").alias("s")).collect()
    out: dict[int, np.ndarray] = {}
    for r in rows:
        out.setdefault(r["dim"], np.zeros(r["dim"] ** 2))[r["at"]] = r["s"]
    return {d: s.reshape(d, d) for d, s in out.items()}


def _basis(moments: np.ndarray) -> tuple[np.ndarray, int]:
    """The rotation, strongest direction first, and the number of leading coordinates."""
    values, vectors = np.linalg.eigh(moments)
    values, vectors = np.maximum(values[::-1], 0), vectors[:, ::-1]
    share = np.cumsum(values) / max(values.sum(), 1e-300)
    return np.ascontiguousarray(vectors), max(1, min(len(values), int(np.searchsorted(share, LEAD)) + 1))


def _best(scores: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Positions of the k best by (score down, id up)."""
    return np.lexsort((ids, -scores))[:k]


def steps_of(dim: int, lead: int) -> list[int]:
    """The numbers of coordinates after which a pair is judged."""
    return sorted({lead, *(n for n in (dim * s // STEPS for s in range(1, STEPS)) if n > lead)})


def search_block(q_ids, q, q_floor, c_ids, c, rotation, lead: int, k: int, step: int = 1024, seen: dict | None = None):
    """The k best of one block's candidates for each query, of those at or above its floor.

    ``seen`` counts pairs: all, those left after the lengths, after each step, and scored.
    """
    order = np.lexsort((c_ids, -(c.astype(np.float64) ** 2).sum(axis=1)))
    c_ids, c = c_ids[order], c[order]
    rc, rq = c @ rotation, q @ rotation
    c_len, q_len = np.sqrt((rc**2).sum(axis=1)), np.sqrt((rq**2).sum(axis=1))
    stops = steps_of(c.shape[1], lead)
    c_rest, q_rest = ([np.sqrt((r[:, n:] ** 2).sum(axis=1)) for n in stops] for r in (rc, rq))
    seen = {} if seen is None else seen
    seen["pairs"] = seen.get("pairs", 0) + len(q) * len(c)
    best: list[tuple[np.ndarray, np.ndarray]] = [(np.zeros(0, np.int64), np.zeros(0, np.int64))] * len(q)
    floor = q_floor.astype(np.float64).copy()
    exact = q.astype(np.int64)
    for at in range(0, len(c), step):
        margin = 1e-9 * (1 + q_len * c_len[at])
        live = np.flatnonzero(q_len * c_len[at] + margin >= floor)
        if not len(live):
            break
        some = slice(at, at + step)
        partial = rq[live, :lead] @ rc[some, :lead].T
        passed = partial + q_rest[0][live, None] * c_rest[0][None, some] + margin[live, None] >= floor[live, None]
        seen["met"] = seen.get("met", 0) + passed.size
        whole, near_all = c[some].astype(np.int64), rc[some]
        for row, i in enumerate(live):
            near = np.flatnonzero(passed[row])
            near = near[c_ids[some][near] != q_ids[i]]
            part = partial[row, near]
            seen[lead] = seen.get(lead, 0) + len(near)
            for at_step in range(1, len(stops)):
                a, b = stops[at_step - 1], stops[at_step]
                part = part + near_all[near, a:b] @ rq[i, a:b]
                stay = part + q_rest[at_step][i] * c_rest[at_step][some][near] + margin[i] >= floor[i]
                near, part = near[stay], part[stay]
                seen[b] = seen.get(b, 0) + len(near)
                if not len(near):
                    break
            seen["scored"] = seen.get("scored", 0) + len(near)
            if len(near):
                s, ids = np.concatenate([best[i][0], whole[near] @ exact[i]]), np.concatenate([best[i][1], c_ids[some][near]])
                top = _best(s, ids, k)
                best[i] = s[top], ids[top]
                if len(top) == k:
                    floor[i] = max(floor[i], float(s[top[-1]]))
    return best


def top_products(
    vectors: DataFrame, is_query: Column | str = "vec_id % 50 = 0", k: int = 5, scale: int = 256, id_col: str = "vec_id", vec_col: str = "embedding"
) -> DataFrame:
    """Rows (``query_id``, ``rank`` from 1, the id, ``score``): each query's k best candidates."""
    spark = vectors.sparkSession
    text_batches(spark)
    query = F.expr(is_query) if isinstance(is_query, str) else is_query
    v = F.col(vec_col)
    whole = F.transform(v, lambda x: F.floor(x.cast("double") * scale).cast("double"))
    rows = vectors.select(F.col(id_col).alias("id"), F.when(sound(v), whole).alias("v"), F.coalesce(query, F.lit(False)).alias("is_query")).filter(F.col("v").isNotNull() & F.col("id").isNotNull())
    rows = rows.withColumns({"dim": F.size("v"), "len": F.sqrt(F.aggregate("v", F.lit(0.0), lambda s, x: s + x * x))})
    rows = written(rows, "whole")
    bases = {d: _basis(m) for d, m in _moments(rows).items()}
    n = rows.count()
    pool = rows.orderBy(F.col("len").desc(), "id").limit(POOL).select("id", "v", "dim").toPandas()
    pool = {d: (g["id"].to_numpy(np.int64), np.stack(g["v"].to_numpy())) for d, g in pool.groupby("dim")}
    cuts = min(BLOCKS, -(-n // BLOCK))
    edges = rows.agg(F.percentile_approx("len", [i / cuts for i in range(1, cuts)], 20_000).alias("e")).first()["e"] if cuts > 1 else []
    edges = np.unique(np.array(edges or [], dtype=np.float64))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            block = np.searchsorted(edges, b.column(3).to_numpy(zero_copy_only=False), side="left").astype(np.int32)
            yield pa.RecordBatch.from_arrays([*b.columns[:3], pa.array(block), b.column(3), pa.array(np.zeros(len(block)))], names=["id", "v", "dim", "block", "len", "floor"])

    spec = "id long, v array<double>, dim int, block int, len double, floor double"
    placed = rows.select("id", "v", "dim", "len").mapInArrow(place, spec)
    placed = written(placed.withColumn("side", F.lit(0)), "candidates")
    longest = {(r["dim"], r["block"]): r["m"] for r in placed.groupBy("dim", "block").agg(F.max("len").alias("m")).collect()}

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in rows_by_length(b.column(1)):
                some = b.take(pa.array(at))
                ids, q = some.column(0).to_numpy(zero_copy_only=False), matrix(some.column(1))
                d = q.shape[1]
                floor = np.full(len(q), -np.inf)
                if d in pool:
                    p_ids, p = pool[d]
                    scores = q.astype(np.int64) @ p.astype(np.int64).T
                    for i in range(len(q)):
                        own = scores[i][p_ids != ids[i]]
                        if len(own) >= k:
                            floor[i] = np.partition(own, len(own) - k)[len(own) - k]
                size = np.sqrt((q**2).sum(axis=1))
                for (dim, block), most in longest.items():
                    if dim == d:
                        go = np.flatnonzero(size * most * (1 + 1e-9) + 1e-9 >= floor)
                        if len(go):
                            g = some.take(pa.array(go))
                            yield pa.RecordBatch.from_arrays([g.column(0), g.column(1), g.column(2), pa.array(np.full(len(go), block, np.int32)), g.column(3), pa.array(floor[go])], names=["id", "v", "dim", "block", "len", "floor"])

    asked = rows.filter("is_query").select("id", "v", "dim", "len").mapInArrow(ask, spec).withColumn("side", F.lit(1))
    asked = written(asked, "asked")
    blocks = chunk_pairs(placed.unionByName(asked), ["dim", "block"], "side", F.xxhash64("id"), CHUNK)

    def search(pdf: pd.DataFrame) -> pd.DataFrame:
        rotation, lead = bases[int(pdf["dim"].iloc[0])]
        of_q = (pdf["part"] == 1).to_numpy()
        q, c = pdf[of_q], pdf[~of_q]
        out = {"query_id": [], "id": [], "score": []}
        if len(q) and len(c):
            q_ids = q["id"].to_numpy(np.int64)
            found = search_block(q_ids, np.stack(q["v"].to_numpy()), q["floor"].to_numpy(), c["id"].to_numpy(np.int64), np.stack(c["v"].to_numpy()), rotation, lead, k)
            for i, (s, ids) in zip(q_ids, found, strict=True):
                out["query_id"] += [i] * len(s)
                out["id"] += ids.tolist()
                out["score"] += s.tolist()
        return pd.DataFrame(out)

    found = blocks.groupBy("dim", "block", "block_i", "block_j").applyInPandas(search, "query_id long, id long, score long")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.col("score").desc(), "id"))
    return found.withColumn("rank", rank).filter(F.col("rank") <= k).select("query_id", "rank", F.col("id").alias(id_col), "score")
