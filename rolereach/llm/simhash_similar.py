"""Groups of documents whose word-shingle sets have a Jaccard similarity of at least 0.8, found by wide SimHash.

Candidates come from two searches. The first is the vantage-point tree of ``simhash_dedup`` over the 64-bit
fingerprints of the sets: classes within 3 bits of each other, in chains of such steps. But at a similarity of 0.8 about
15 of 100 fingerprint bits differ, while distances of unrelated texts lie within a few
bits of a half: a vantage point's triangle bound then separates nothing. So what lies beyond the tree's radius comes from bands
of a 384-bit fingerprint: texts that agree in all bits of one band are compared by
their whole fingerprints. The bits of a band follow from the number of texts, so that a bucket of unrelated ones stays within
a chunk at any size (32 bands of 12 bits up to 8 million texts; beyond, bands draw their bits from all 384); the number of
bands follows from the bits. A pair at similarity 0.8 meets with probability 0.99, at 0.9 with more than 0.9999. Short texts,
whose bits are few votes, meet by prefix filtering in place of bands: they share one of their least shingles, which
loses no pair.

Candidates only make clusters. Within a cluster all pairs are compared by their exact shingle sets, in chunks, and a
block gives a spanning forest of its links. Texts with equal shingle sets are one class.

Defined results: texts without words have the empty set and form one class; a text with fewer words than a shingle has its
whole word sequence as its one shingle; rows that repeat an id are kept and named alike; nulls count as empty.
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
from pyspark.sql import types as T

from rolereach.llm.common import anti_rows, chunk_pairs, semi_rows, text_batches, written
from rolereach.llm.components import connected_components
from rolereach.llm.embedding_dedup import least_reached as _forest
from rolereach.llm.simhash_dedup import fingerprint_links, majority, shingle_hashes

BANDS, BITS = 32, 12
WORDS64 = BANDS * BITS // 64
#: Texts of up to this many shingles meet by prefix; from how many they meet by bands. A pair's sizes differ by a quarter at most.
SHORT, LONG = 50, 40
#: Differing bits up to which texts are candidates: long ones, and pairs with a short one.
FAR_LONG, FAR_SHORT = 96, 150
#: Differing bits of 64 up to which the tree links.
TREE_BITS = 3
#: Rows of a bucket's chunk, of a cluster's chunk, and of a shard.
CHUNK, CLUSTER_CHUNK, SHARD = 2_048, 256, 16_384
#: Unrelated texts a bucket holds on average, at most, where bits follow from the number of texts.
LOAD = 2_048
#: The share of equal bits at similarity 0.8 (an angle whose cosine is 2 * 0.8 / 1.8), and the probability with which such a pair meets.
EQUAL, RECALL = 1 - math.acos(1.6 / 1.8) / math.pi, 0.99
#: The bits that a tie takes: a fixed pattern.
_TIES = np.random.default_rng(9).random(BANDS * BITS) < 0.5
_STEP = np.uint64(0x9E3779B97F4A7C15)


def _mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finalizer of public hash functions."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


@functools.lru_cache(maxsize=8)
def _positions(bits: int) -> np.ndarray:
    """The places of each band's bits in the fingerprint (bands x bits).

    Bands of ``BITS`` bits share none; longer ones are drawn by a fixed seed, as many as a pair needs whose
    number of differing bits varies as that of independent ones does.
    """
    size = BANDS * BITS
    if bits == BITS:
        return np.arange(size).reshape(BANDS, BITS)
    logs = [math.lgamma(k + 1) for k in range(size + 1)]
    choose = lambda n, k: logs[n] - logs[k] - logs[n - k]
    differ = range(size - bits + 1)
    share = np.exp([choose(size, d) + d * math.log(1 - EQUAL) + (size - d) * math.log(EQUAL) for d in differ])
    meets = np.exp([choose(size - d, bits) - choose(size, bits) for d in differ])
    bands = BANDS
    while (share * (1 - meets) ** bands).sum() > 1 - RECALL:
        bands += max(1, bands // 32)
    rng = np.random.default_rng([5, bits])
    return np.array([rng.choice(size, bits, replace=False) for _ in range(bands)])


def band_bits(classes: int) -> int:
    return max(BITS, math.ceil(math.log2(max(1, classes) / LOAD)))


def band_keys(fingerprints: np.ndarray, bits: int) -> np.ndarray:
    """The bucket of each fingerprint (rows of booleans or 0 and 1) in each band."""
    places = _positions(bits)
    keys = np.zeros((len(fingerprints), len(places)), np.int64)
    for k in range(bits):
        keys |= fingerprints[:, places[:, k]].astype(np.int64) << k
    return keys


def shingle_set(text: str | None, words: int) -> np.ndarray:
    return np.unique(shingle_hashes(text, words))


def set_name(h: np.ndarray) -> tuple[int, int]:
    """128 bits that name a shingle set."""
    hi, lo = int(_mix(h).sum(dtype=np.uint64)) if len(h) else 0, int(np.bitwise_xor.reduce(_mix(h + _STEP))) if len(h) else 0
    return hi - (1 << 63), lo - (1 << 63)


def wide_fingerprint(h: np.ndarray) -> np.ndarray:
    """384 majority bits of a shingle set, as booleans."""
    if not len(h):
        return _TIES.copy()
    ones = np.zeros(BANDS * BITS, np.int64)
    for j in range(WORDS64):
        bits = np.unpackbits(_mix(h + _STEP * np.uint64(j + 1)).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        for at in range(0, len(bits), 255):
            ones[64 * j : 64 * j + 64] += np.add.reduce(bits[at : at + 255], axis=0, dtype=np.uint8)
    return np.where(ones * 2 == len(h), _TIES, ones * 2 > len(h))


def sketches(docs: DataFrame, words: int, id_col: str, text_col: str) -> DataFrame:
    """Rows (id, hi, lo, n, fp, prefix, fp64): the set's name, its size, its wide fingerprint, its least shingles if it is short, and the tree's fingerprint; one pass, no shuffle."""
    text_batches(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            hi, lo, n, fp, tree = [], [], [], [], []
            for t in b.column(1).to_pylist():
                h = shingle_set(t, words)
                x, y = set_name(h)
                hi.append(x)
                lo.append(y)
                n.append(len(h))
                fp.append(np.packbits(wide_fingerprint(h)).tobytes())
                tree.append(majority(h))
            made = [pa.array(hi, pa.int64()), pa.array(lo, pa.int64()), pa.array(n, pa.int32()), pa.array(fp, pa.binary()), _prefixes(b.column(1), n, words), pa.array(tree, pa.int64())]
            yield pa.RecordBatch.from_arrays([b.column(0), *made], names=["id", "hi", "lo", "n", "fp", "prefix", "fp64"])

    return docs.select(id_col, text_col).mapInArrow(run, f"id {kind}, hi long, lo long, n int, fp binary, prefix array<long>, fp64 long")


#: The share of a set, from its least hashes on, of which a similar set must share one.
SIMILARITY = 0.8


def _prefixes(texts, sizes: list[int], words: int) -> pa.Array:
    out = []
    for t, n in zip(texts.to_pylist(), sizes, strict=True):
        if 0 < n <= SHORT:
            out.append(shingle_set(t, words)[: n - int(np.ceil(SIMILARITY * n - 1e-9)) + 1].view(np.int64).tolist())
        else:
            out.append([])
    return pa.array(out, pa.list_(pa.int64()))


def _bit_matrix(fps) -> np.ndarray:
    return np.frombuffer(b"".join(fps), np.uint8).reshape(len(fps), -1).view(np.uint64)


def candidate_edges(classes: DataFrame) -> DataFrame:
    """Edges (a, b) between classes that may be similar: those of the tree, and those of the bands and prefixes."""
    return tree_edges(classes).unionByName(band_edges(classes))


def tree_edges(classes: DataFrame) -> DataFrame:
    """Edges (a, b) that join the same classes as all pairs within ``TREE_BITS`` of 64 would: each class to the least
    of its fingerprint, and the links that the vantage-point tree finds between distinct fingerprints."""
    own = classes.select("fp64", "cls")
    distinct = written(own.groupBy("fp64").agg(F.min("cls").alias("first")), "distinct")
    links = fingerprint_links(distinct.select(F.col("fp64").alias("fp")), TREE_BITS)
    ends = [distinct.select(F.col("fp64").alias(f"fp_{x}"), F.col("first").alias(x)) for x in "ab"]
    across = links.toDF("fp_a", "fp_b").join(ends[0], "fp_a").join(ends[1], "fp_b").select("a", "b")
    return own.join(distinct, "fp64").filter("cls <> first").select(F.col("cls").alias("a"), F.col("first").alias("b")).unionByName(across)


def band_edges(classes: DataFrame) -> DataFrame:
    """Edges (a, b) between classes that meet in a band or share a prefix: spanning forests of the buckets."""
    many = classes.count()
    width = band_bits(many)
    bands = len(_positions(width))
    shards = max(1, -(-many * bands // SHARD))

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 256):
                some = b.slice(lo, 256)
                n = some.column(1).to_numpy(zero_copy_only=False)
                bits = np.unpackbits(np.frombuffer(b"".join(some.column(2).to_pylist()), np.uint8).reshape(len(n), -1), axis=1)
                keys = band_keys(bits, width)
                by_band = np.flatnonzero(n >= LONG)
                at, band, key = [np.repeat(by_band, bands)], [np.tile(np.arange(bands), len(by_band))], [keys[by_band].reshape(-1)]
                for i, p in enumerate(some.column(3).to_pylist()):
                    at.append(np.full(len(p), i))
                    band.append(np.full(len(p), -1))
                    key.append(np.array(p, np.int64))
                at = pa.array(np.concatenate(at).astype(np.int64))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.concatenate(band).astype(np.int32)), pa.array(np.concatenate(key).astype(np.int64)), some.column(0).take(at), some.column(1).take(at), some.column(2).take(at)], names=["band", "key", "cls", "n", "fp"]
                )

    dealt = classes.select("cls", "n", "fp", "prefix").mapInArrow(deal, "band int, key long, cls long, n int, fp binary").withColumn("side", F.lit(2))
    dealt = written(dealt, "dealt")
    blocks = chunk_pairs(dealt, ["band", "key"], "side", F.xxhash64("cls"), CHUNK)
    blocks = blocks.withColumn("shard", F.pmod(F.xxhash64("band", "key", "block_i", "block_j"), F.lit(shards)))

    def link(pdf: pd.DataFrame) -> pd.DataFrame:
        a, b = [], []
        for (band, *_), g in pdf.groupby(["band", "key", "block_i", "block_j"], sort=False):
            fps, n, cls, part = _bit_matrix(g["fp"].tolist()), g["n"].to_numpy(), g["cls"].to_numpy(), g["part"].to_numpy()
            first, second = np.flatnonzero(part != 1), np.flatnonzero(part != 0)
            near = np.zeros((len(g), len(g)), bool)
            far = FAR_SHORT if band < 0 else FAR_LONG
            for lo in range(0, len(first), 256):
                i = first[lo : lo + 256]
                d = np.zeros((len(i), len(second)), np.int32)
                for k in range(fps.shape[1]):
                    d += np.bitwise_count(fps[i, k][:, None] ^ fps[second, k][None, :])
                x, y = np.nonzero(d <= far)
                x, y = i[x], second[y]
                ok = (np.minimum(n[x], n[y]) >= SIMILARITY * np.maximum(n[x], n[y]) - 1e-9) & (x != y)
                near[x[ok], y[ok]] = near[y[ok], x[ok]] = True
            name = _forest(near)
            moved = np.flatnonzero(name != np.arange(len(g)))
            a.append(cls[moved])
            b.append(cls[name[moved]])
        cat = lambda v: np.concatenate(v) if v else np.zeros(0, np.int64)
        return pd.DataFrame({"a": cat(a), "b": cat(b)})

    return blocks.groupBy("shard").applyInPandas(link, "a long, b long")


def exact_links(sets: list[np.ndarray], part: np.ndarray, similarity: float) -> np.ndarray:
    """Which pairs of a block have at least the similarity: an exact count of shared shingles."""
    size = np.array([len(s) for s in sets])
    every, place = np.unique(np.concatenate(sets), return_inverse=True) if size.sum() else (np.zeros(0), np.zeros(0, np.int64))
    starts = np.concatenate([[0], np.cumsum(size)])
    owner = np.repeat(np.arange(len(sets)), size)
    near = np.zeros((len(sets), len(sets)), bool)
    here = np.zeros(len(every), bool)
    for i in np.flatnonzero(part != 1):
        own = place[starts[i] : starts[i + 1]]
        here[own] = True
        shared = np.bincount(owner[here[place]], minlength=len(sets))
        here[own] = False
        ok = (shared >= similarity * (size[i] + size - shared) - 1e-9) & (part != 0) & (shared > 0)
        ok[i] = False
        near[i] |= ok
    return near | near.T


def named_rows(rows: DataFrame, words: int) -> DataFrame:
    """``rows``, which have a ``text``, with the name (hi, lo) of each text's shingle set."""
    text_batches(rows.sparkSession)
    at = rows.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            names = [set_name(shingle_set(t, words)) for t in b.column(at).to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array([x for x, _ in names], pa.int64()), pa.array([y for _, y in names], pa.int64())], names=[*b.schema.names, "hi", "lo"])

    return rows.mapInArrow(run, T.StructType([*rows.schema.fields, T.StructField("hi", T.LongType()), T.StructField("lo", T.LongType())]))


def similar_classes(docs: DataFrame, words: int = 5, similarity: float = SIMILARITY, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame]:
    """Rows (id, hi, lo), one per row of ``docs``, and classes (hi, lo, least, root): texts of one set, their least id, their group."""
    if similarity < SIMILARITY:
        raise ValueError(f"the candidate search is laid out for similarities of {SIMILARITY} or more")
    rows = written(sketches(docs, words, id_col, text_col), "sketches")
    classes = rows.groupBy("hi", "lo").agg(F.min("id").alias("least"), F.first("n").alias("n"), F.first("fp").alias("fp"), F.first("prefix").alias("prefix"), F.first("fp64").alias("fp64"))
    classes = written(classes.withColumn("cls", F.monotonically_increasing_id()), "classes")
    clusters = connected_components(written(candidate_edges(classes), "candidates"), "a", "b")
    members = written(clusters.join(classes, F.col("node") == F.col("cls")).select("cls", "root", "least", "hi", "lo"), "members")

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keep, sets = [], []
            for i, (t, hi, lo) in enumerate(zip(b.column(0).to_pylist(), b.column(3).to_pylist(), b.column(4).to_pylist(), strict=True)):
                h = shingle_set(t, words)
                if set_name(h) == (hi, lo):  # a row that repeats the id may hold another text
                    keep.append(i)
                    sets.append(h.view(np.int64))
            at = pa.array(keep, pa.int64())
            yield pa.RecordBatch.from_arrays([b.column(1).take(at), b.column(2).take(at), pa.array(sets, pa.list_(pa.int64()))], names=["cls", "root", "h"])

    own = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    near = semi_rows(own, members.withColumnRenamed("least", "id"), "id").select("text", "cls", "root", "hi", "lo")
    sets = near.mapInArrow(read, "cls long, root long, h array<long>").withColumn("side", F.lit(2))
    sets = written(sets.dropDuplicates(["cls"]), "sets")
    shards = max(1, -(-sets.count() // 512))
    blocks = chunk_pairs(sets, ["root"], "side", F.xxhash64("cls"), CLUSTER_CHUNK)
    blocks = blocks.withColumn("shard", F.pmod(F.xxhash64("root", "block_i", "block_j"), F.lit(shards)))

    def compare(pdf: pd.DataFrame) -> pd.DataFrame:
        a, b = [], []
        for _, g in pdf.groupby(["root", "block_i", "block_j"], sort=False):
            cls = g["cls"].to_numpy()
            name = _forest(exact_links([np.asarray(h, np.int64) for h in g["h"]], g["part"].to_numpy(), similarity))
            moved = np.flatnonzero(name != np.arange(len(g)))
            a.append(cls[moved])
            b.append(cls[name[moved]])
        cat = lambda v: np.concatenate(v) if v else np.zeros(0, np.int64)
        return pd.DataFrame({"a": cat(a), "b": cat(b)})

    links = written(blocks.groupBy("shard").applyInPandas(compare, "a long, b long"), "links")
    roots = connected_components(links, "a", "b")
    named = classes.join(roots, F.col("cls") == F.col("node"), "left").select("hi", "lo", "least", F.coalesce("root", "cls").alias("root"))
    return rows.select("id", "hi", "lo"), written(named, "named")


def similar_documents(docs: DataFrame, words: int = 5, similarity: float = SIMILARITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of ``docs``: the id and ``component_id``, the least id reachable by links of the similarity or more.

    ``similarity`` must be 0.8 or more; the bands and prefixes are laid out for 0.8.
    """
    rows, named = similar_classes(docs, words, similarity, id_col, text_col)
    names = named.groupBy("root").agg(F.min("least").alias("component_id"))
    out = rows.join(named.join(names, "root").select("hi", "lo", "component_id"), ["hi", "lo"])
    return out.select(F.col("id").alias(id_col), "component_id")


def one_of_each_group(docs: DataFrame, words: int = 5, similarity: float = SIMILARITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row of each group of similar texts: of the row's own text, whatever other rows share its id.

    It is a row with the group's least id, null only if the group has no other; among its texts the least named.
    """
    rows, named = similar_classes(docs, words, similarity, id_col, text_col)
    first = named.groupBy("root").agg(F.min(F.struct(F.col("least").isNull().alias("null"), "least", "hi", "lo")).alias("f"))
    first = first.select("f.hi", "f.lo", F.col("f.least").alias("first"), F.lit(True).alias("named"))
    marked = rows.join(first, ["hi", "lo"], "left").select("id", (F.coalesce("named", F.lit(False)) & F.col("id").eqNullSafe(F.col("first"))).alias("stays"))
    ids = written(marked.groupBy("id").agg(F.count("*").alias("n"), F.count_if("stays").alias("k")), "ids")
    kept = anti_rows(docs, ids.filter("k = 0 OR n > 1").select(F.col("id").alias(id_col)), id_col)
    mixed = ids.filter("k > 0 AND n > 1").select(F.col("id").alias(id_col))
    if not mixed.limit(1).count():
        return kept
    # Rows that share an id are told apart by the names of their texts.
    some = semi_rows(docs, mixed, id_col).select(*docs.columns)
    row = F.struct(*(F.col(c) for c in some.columns))
    some = some.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), row.alias("row"))
    some = named_rows(some, words).join(first, ["hi", "lo"]).filter(F.col("id").eqNullSafe(F.col("first")))
    some = some.groupBy("hi", "lo").agg(F.min_by("row", F.struct(F.xxhash64("text"), "text")).alias("row"))
    return kept.unionByName(some.select("row.*"))
