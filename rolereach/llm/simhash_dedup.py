"""Near-duplicate groups by 64-bit word-shingle fingerprints and vantage-point trees.

Fingerprints that differ in few bits are joined exactly. A node of the tree has a
vantage fingerprint and a radius; a fingerprint goes to the inner or the outer
child by its Hamming distance from the vantage. By the triangle inequality two
fingerprints within ``bits`` of each other can fall on different sides only if
both lie within ``bits`` of the radius. So the pairs of a node are those of its
two children and those across the boundary windows, which are split again by
further vantages. Each pair that links falls into exactly one leaf.

The tree is fitted on a bounded sample of distinct fingerprints (it steers balance
only, never the result); every distinct fingerprint is routed. A leaf that is
larger than planned is cut into pairs of chunks, so no task holds a large group.
Within a leaf the same split goes on in memory. A leaf emits a spanning forest of
its links, not all pairs. Equal fingerprints are one vertex.

Cost: with radius 3 in 64 random bits a boundary window holds about 0.29 of a
node, so a level copies each row 1.58 times and the work grows as about n^1.5.

Defined results: null, empty and wordless texts have fingerprint zero and link like
any other; repeated rows and ids are kept; a null id never names a component
unless all ids of the component are null.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolereach.llm.common import chunk_pairs, text_batches, written
from rolereach.llm.components import connected_components

#: A-Z to a-z in bytes; every other byte stays.
_LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
SEED = 42
#: Sampled fingerprints that place the vantages.
SAMPLE = 32_768
#: Fingerprints a leaf is planned to hold, and the most that a chunk of it holds.
LEAF, CHUNK = 4_096, 8_192


def shingle_hashes(text: str | None, words_per_shingle: int) -> np.ndarray:
    words = (text or "").encode().translate(_LOWER).split()
    n = words_per_shingle
    if not words:
        return np.zeros(0, np.uint64)
    if len(words) < n:
        shingles = [b" ".join(words)]
    else:
        shingles = map(b" ".join, zip(*(words[k:] for k in range(n)), strict=False))
    h = xxhash.xxh64_intdigest
    return np.array([h(s, SEED) for s in shingles], dtype=np.uint64)


def fingerprint(text: str | None, words_per_shingle: int = 3) -> int:
    """Bit k is set if it is set in over half of the shingles' hashes; as a signed 64-bit number."""
    return majority(shingle_hashes(text, words_per_shingle))


def majority(h: np.ndarray) -> int:
    if not len(h):
        return 0
    bits = np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    ones = np.zeros(64, np.int64)
    for at in range(0, len(bits), 255):  # sums of 255 bits fit a byte
        ones += np.add.reduce(bits[at : at + 255], axis=0, dtype=np.uint8)
    return int(np.packbits(ones * 2 > len(h), bitorder="little").view(np.int64)[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words_per_shingle: int = 3) -> DataFrame:
    """Rows (id, ``fp long``); one pass, no shuffle."""
    text_batches(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            made = [fingerprint(t, words_per_shingle) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(made, pa.int64())], names=[id_col, "fp"])

    return docs.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {kind}, fp long")


# --- the tree -------------------------------------------------------------


def _distance(x: np.ndarray, v: int) -> np.ndarray:
    return np.bitwise_count(x ^ np.uint64(v)).astype(np.int16)


def _vantage(x: np.ndarray) -> tuple[int, int]:
    """The one of some candidates whose distances spread most, and the median distance from it."""
    best = (-1.0, 0, 0)
    for v in x[:: max(1, len(x) // 6)][:6]:
        d = _distance(x, int(v))
        spread = float(d.std())
        if spread > best[0]:
            best = (spread, int(v), int(np.median(d)))
    return best[1], best[2]


def _parts(a, b, v, mu, bits):
    """Child problems of a problem: (rows a, rows b or None) by index arrays."""
    da = _distance(a, v)
    if b is None:
        inner, outer = da <= mu, da > mu
        return [(inner, None), (outer, None), (inner & (da > mu - bits), outer & (da <= mu + bits))]
    db = _distance(b, v)
    ai, bi = da <= mu, db <= mu
    near_in, near_out = lambda d: (d <= mu) & (d > mu - bits), lambda d: (d > mu) & (d <= mu + bits)
    return [(ai, bi), (~ai, ~bi), (near_in(da), near_out(db)), (near_out(da), near_in(db))]


def plan_tree(sample: np.ndarray, total: int, bits: int, leaf: int) -> list[tuple]:
    """Nodes ``(vantage, radius, children)`` or ``(None, leaf number, 2: within, 0: across)``.

    A node is split while the rows it should get exceed ``leaf`` and the split helps.
    The size is bounded by that of the sample.
    """
    nodes: list[tuple] = []
    scale = total / max(1, len(sample))
    leaves = 0

    def grow(a, b, depth) -> int:
        nonlocal leaves
        me, n = len(nodes), len(a) + (0 if b is None else len(b))
        nodes.append(())
        if n * scale > leaf and n > 32 and depth < 24:
            v, mu = _vantage(a if b is None else np.concatenate([a, b]))
            parts = _parts(a, b, v, mu, bits)
            if max(_work(p) for p in parts) < 0.8 * _work((np.ones(len(a), bool), None if b is None else np.ones(len(b), bool))):
                kids = tuple(grow(a[x], None if y is None else (a if b is None else b)[y], depth + 1) for x, y in parts)
                nodes[me] = (v, mu, kids)
                return me
        nodes[me] = (None, leaves, 2 if b is None else 0)
        leaves += 1
        return me

    grow(sample, None, 0)
    return nodes


def _work(part) -> float:
    x, y = part
    return float(x.sum()) ** 2 / 2 if y is None else float(x.sum()) * float(y.sum())


def _route(nodes, bits, fps: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    leaf, side, rows = [], [], []

    def go(me, a, b):
        if not (len(a) or b is not None and len(b)):
            return
        v, mu, kids = nodes[me]
        if v is None:
            for part, s in ((a, kids), (b, 1)):
                if part is not None and len(part):
                    leaf.append(np.full(len(part), mu, np.int32))
                    side.append(np.full(len(part), s, np.int32))
                    rows.append(part)
            return
        for kid, (x, y) in zip(kids, _parts(a, b, v, mu, bits), strict=True):
            go(kid, a[x], None if y is None else (a if b is None else b)[y])

    go(0, fps, None)
    cat = lambda x, kind: np.concatenate(x) if x else np.zeros(0, kind)
    return cat(leaf, np.int32), cat(side, np.int32), cat(rows, np.uint64)


def link_leaf(a: np.ndarray, b: np.ndarray | None, bits: int, block: int = 256) -> tuple[np.ndarray, np.ndarray]:
    """A spanning forest of the links within ``a``, or across ``a`` and ``b``."""
    every = a if b is None else np.concatenate([a, b])
    name = np.arange(len(every))  # the least position that each one is known to reach
    todo = [(np.arange(len(a)), None if b is None else np.arange(len(a), len(every)), 0)]
    while todo:
        x, y, depth = todo.pop()
        if not len(x) or y is not None and not len(y):
            continue
        n = len(x) + (0 if y is None else len(y))
        if n > 2 * block and depth < 40:
            v, mu = _vantage(every[x if y is None else np.concatenate([x, y])])
            parts = _parts(every[x], None if y is None else every[y], v, mu, bits)
            whole = len(x) ** 2 / 2 if y is None else len(x) * len(y)
            if max(_work(p) for p in parts) < 0.8 * whole:
                todo += [(x[p], None if q is None else (x if y is None else y)[q], depth + 1) for p, q in parts]
                continue
        other = x if y is None else y
        for at in range(0, len(x), block):
            near = np.bitwise_count(every[x[at : at + block], None] ^ every[None, other]) <= bits
            if y is None:
                near &= np.arange(at, at + len(near))[:, None] < np.arange(len(other))[None, :]
            for i in np.flatnonzero(near.any(axis=1)):
                own, found = name[x[at + i]], name[other[near[i]]]
                if (found != own).any():
                    joined = np.unique(np.append(found, own))
                    name[np.isin(name, joined)] = joined[0]
    moved = np.flatnonzero(name != np.arange(len(every)))
    return every[moved].view(np.int64), every[name[moved]].view(np.int64)


def fingerprint_links(distinct: DataFrame, bits: int = 3, leaf: int = LEAF, chunk: int = CHUNK) -> DataFrame:
    """Edges ``(a, b)`` that join the same distinct fingerprints as all pairs within ``bits`` would."""
    total = distinct.count()
    sample = distinct.orderBy(F.xxhash64("fp"), "fp").limit(SAMPLE).toPandas()["fp"].to_numpy(np.int64).view(np.uint64)
    nodes = plan_tree(sample, total, bits, leaf)

    def route(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            at, side, fps = _route(nodes, bits, b.column(0).to_numpy(zero_copy_only=False).view(np.uint64))
            yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(side), pa.array(fps.view(np.int64))], names=["leaf", "side", "fp"])

    def link(pdf: pd.DataFrame) -> pd.DataFrame:
        fps, part = pdf["fp"].to_numpy(np.int64).view(np.uint64), pdf["part"].to_numpy()
        within = fps[part == 2]
        a, b = link_leaf(within, None, bits) if len(within) else link_leaf(fps[part == 0], fps[part == 1], bits)
        return pd.DataFrame({"a": a, "b": b})

    routed = distinct.select("fp").mapInArrow(route, "leaf int, side int, fp long")
    routed = written(routed, "routed")
    blocks = chunk_pairs(routed, ["leaf"], "side", F.xxhash64("fp"), chunk)
    return blocks.groupBy("leaf", "block_i", "block_j").applyInPandas(link, "a long, b long")


def near_duplicates(docs: DataFrame, bits: int = 3, words_per_shingle: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: the id, ``fingerprint`` (16 hex digits) and ``component_id`` (least id reachable)."""
    fps = written(fingerprints(docs, id_col, text_col, words_per_shingle), "fingerprints")
    distinct = written(fps.groupBy("fp").agg(F.min(id_col).alias("least")), "distinct")
    roots = connected_components(fingerprint_links(distinct, bits), "a", "b")
    rooted = distinct.join(roots, distinct.fp == roots.node, "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    rooted = written(rooted, "rooted")
    names = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    named = rooted.join(names, "root").select("fp", "component_id")
    return fps.join(named, "fp").select(id_col, F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
