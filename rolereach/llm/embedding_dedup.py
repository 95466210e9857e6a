"""Near-duplicate vectors by random-hyperplane signs, exact cosine and connected components.

Equal vectors of a label are one class. A class's signs against the hyperplanes of
each of several tables give a bucket per table; the pairs of a bucket are compared
by their exact cosine in double precision. A pair is counted in the first table in which
both lie in one bucket, so link counts are summed without making rows of pairs, and
a bucket gives the components a spanning forest only. Large buckets are cut into
pairs of chunks.

The number of signs follows from the classes of the largest label, so that a bucket of unrelated vectors holds
about ``LOAD`` of them at any size; the number of tables follows from the signs, so that a pair at the least cosine is met with
probability ``recall`` (0.997) and pairs above it with more.

Defined results: a vector that is null, empty, zero or not finite throughout, or whose
label or id is null, links with nothing and is its own component; vectors of different
length link with nothing; rows that repeat an id count as rows.
"""

from __future__ import annotations

import functools
import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolereach.llm.common import chunk_pairs, text_batches, written
from rolereach.llm.components import connected_components
from rolereach.llm.vectors import matrix, rows_by_length, sound

#: Rows of a bucket's chunk, rows that one shard of buckets should hold, and unrelated vectors in a bucket.
CHUNK, SHARD, LOAD = 2_048, 16_384, 32


def signs_and_tables(classes: int, least: float, recall: float) -> tuple[int, int]:
    """How many signs a bucket of one label's ``classes`` vectors needs, and how many tables then reach the recall."""
    bits = min(30, max(1, math.ceil(math.log2(max(2, classes) / LOAD))))
    met = (1 - math.acos(least) / math.pi) ** bits
    return bits, max(1, math.ceil(math.log(1 - recall) / math.log(1 - met)))


@functools.lru_cache(maxsize=8)
def hyperplanes(dim: int, bits: int, tables: int, seed: int) -> np.ndarray:
    return np.random.default_rng([seed, dim]).standard_normal((dim, bits * tables))


def bucket_keys(vectors: np.ndarray, bits: int, tables: int, seed: int) -> np.ndarray:
    """The bucket of each vector in each table (rows x tables)."""
    signs = (vectors @ hyperplanes(vectors.shape[1], bits, tables, seed)) > 0
    return signs.reshape(len(vectors), tables, bits) @ (1 << np.arange(bits, dtype=np.int64))


def least_reached(adjacent: np.ndarray) -> np.ndarray:
    """The least position that each position reaches over a symmetric boolean matrix."""
    n = len(adjacent)
    name = np.full(n, -1)
    for i in np.flatnonzero(adjacent.any(axis=1)):
        if name[i] < 0:
            name[i], edge = i, np.array([i])
            while len(edge):
                edge = np.flatnonzero(adjacent[edge].any(axis=0) & (name < 0))
                name[edge] = i
    return np.where(name < 0, np.arange(n), name)


def link_block(ids, many, vectors, keys, part, table: int, least: float):
    """Links of one block: per row the linked vectors, and the least row it reaches in the block."""
    unit = vectors / np.linalg.norm(vectors, axis=1)[:, None]
    first = np.flatnonzero(part != 1)
    second = np.flatnonzero(part != 0)
    near = unit[first] @ unit[second].T >= least
    if len(first) == len(second) and (first == second).all():
        np.fill_diagonal(near, False)
    i, j = np.nonzero(near)
    i, j = first[i], second[j]
    if table and len(i):
        met = np.zeros(len(i), bool)
        for t in range(table):
            met |= keys[i, t] == keys[j, t]
        i, j = i[~met], j[~met]
    n = len(ids)
    adjacent = np.zeros((n, n), bool)
    adjacent[i, j] = adjacent[j, i] = True
    return adjacent @ many, least_reached(adjacent)


def embedding_classes(vectors: DataFrame, id_col: str, vec_col: str, label_col: str) -> DataFrame:
    v, label = F.col(vec_col), F.col(label_col)
    part = sound(v) & label.isNotNull() & F.col(id_col).isNotNull() & F.exists(v, lambda x: x != 0)
    keys = {"h1": F.xxhash64("label", "vec"), "h2": F.xxhash64(F.lit("second"), "vec", "label")}
    return vectors.select(F.col(id_col).alias("id"), v.alias("vec"), label.alias("label"), part.alias("sound")).withColumns(keys)


def near_vectors(
    vectors: DataFrame, least: float = 0.93, recall: float = 0.997, seed: int = 5, id_col: str = "vec_id", vec_col: str = "embedding", label_col: str = "label"
) -> DataFrame:
    """One row per vector: the id, ``n_links``, ``component_id`` and ``kept``."""
    text_batches(vectors.sparkSession)
    rows = embedding_classes(vectors, id_col, vec_col, label_col)
    classes = rows.filter("sound").groupBy("h1", "h2").agg(F.min("id").alias("rep"), F.count("*").alias("many"), F.min_by("vec", "id").alias("vec"), F.first("label").alias("label"))
    classes = written(classes, "classes")
    kind = classes.schema["label"].dataType.simpleString()
    many = classes.groupBy("label").agg(F.count("*").alias("n")).agg(F.max("n"), F.sum("n")).first()
    bits, tables = signs_and_tables(many[0] or 0, least, recall)
    shards = max(1, -(-(many[1] or 0) * tables // SHARD))

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in rows_by_length(b.column(2)):
                for lo in range(0, len(at), 256):
                    some = pa.array(np.repeat(at[lo : lo + 256], tables))
                    keys = bucket_keys(matrix(b.column(2).take(pa.array(at[lo : lo + 256]))), bits, tables, seed).astype(np.int32)
                    packed = [k.tobytes() for k in keys for _ in range(tables)]
                    n = len(keys)
                    yield pa.RecordBatch.from_arrays(
                        [b.column(3).take(some), pa.array(np.tile(np.arange(tables, dtype=np.int32), n)), pa.array(keys.reshape(-1)), b.column(0).take(some), b.column(1).take(some), b.column(2).take(some), pa.array(packed, pa.binary())],
                        names=["label", "tab", "bucket", "rep", "many", "vec", "keys"],
                    )

    vec = classes.schema["vec"].dataType.simpleString()
    dealt = classes.select("rep", "many", "vec", "label").mapInArrow(deal, f"label {kind}, tab int, bucket int, rep long, many long, vec {vec}, keys binary")
    group = ["label", "dim", "tab", "bucket"]
    dealt = dealt.withColumn("dim", F.size("vec")).withColumn("side", F.lit(2))
    blocks = chunk_pairs(dealt, group, "side", F.xxhash64("rep"), CHUNK)
    blocks = blocks.withColumn("shard", F.pmod(F.xxhash64(*group, "block_i", "block_j"), F.lit(shards)))

    def link(pdf: pd.DataFrame) -> pd.DataFrame:
        out = []
        for (tab, *_), g in pdf.groupby(["tab", *[c for c in group if c != "tab"], "block_i", "block_j"], sort=False):
            if len(g) < 2:
                continue
            ids, many = g["rep"].to_numpy(), g["many"].to_numpy()
            keys = np.stack([np.frombuffer(k, np.int32) for k in g["keys"]])
            links, name = link_block(ids, many, np.stack(g["vec"].to_numpy()).astype(np.float64), keys, g["part"].to_numpy(), int(tab), least)
            some = np.flatnonzero(links > 0)
            if len(some):
                out.append(pd.DataFrame({"rep": ids[some], "links": links[some], "root": ids[name[some]]}))
        return pd.concat(out) if out else pd.DataFrame({"rep": np.zeros(0, np.int64), "links": np.zeros(0, np.int64), "root": np.zeros(0, np.int64)})

    found = written(blocks.groupBy("shard").applyInPandas(link, "rep long, links long, root long"), "links")
    roots = connected_components(found, "rep", "root")
    counts = found.groupBy("rep").agg(F.sum("links").alias("links"))
    info = (
        classes.select("h1", "h2", "rep", "many")
        .join(counts, "rep", "left")
        .join(roots.withColumnRenamed("node", "rep"), "rep", "left")
        .select("h1", "h2", (F.coalesce("links", F.lit(0)) + F.col("many") - 1).alias("n_links"), F.coalesce("root", "rep").alias("root"))
    )
    joined = rows.select("id", F.when(F.col("sound"), F.col("h1")).alias("h1"), "h2").join(info, ["h1", "h2"], "left")
    component = F.coalesce("root", "id")
    return joined.select(
        F.col("id").alias(id_col),
        F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"),
        component.alias("component_id"),
        F.coalesce(F.col("id") == component, F.lit(True)).alias("kept"),
    )
