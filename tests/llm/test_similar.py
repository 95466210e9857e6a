import random

import numpy as np
import pytest

from rolereach.llm import simhash_similar as S


def plain(rows, words=5, least=0.8):
    def shingles(t):
        w = [x.lower() for x in (t or "").split()]
        return frozenset(" ".join(w[i : i + words]) for i in range(len(w) - words + 1)) or frozenset([" ".join(w)] if w else [])

    sets = [shingles(t) for _, t in rows]
    up = list(range(len(rows)))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] | sets[j])
            if sets[i] == sets[j] or both and len(sets[i] & sets[j]) / both >= least:
                a, b = root(i), root(j)
                up[max(a, b)] = min(a, b)
    names = {}
    for i, (k, _) in enumerate(rows):
        if k is not None:
            names[root(i)] = min(names.get(root(i), k), k)
    return sorted((str(k), str(names.get(root(i)))) for i, (k, _) in enumerate(rows))


def corpus(seed=1):
    rng = random.Random(seed)
    words = ["w%d" % i for i in range(400)]
    rows = []
    for i in range(70):
        base = [rng.choice(words) for _ in range(rng.choice([3, 8, 14, 30, 48, 60, 150, 400]))]
        rows.append((10 * i, " ".join(base)))
        for k in range(1, 5):
            copy = list(base)
            for _ in range(max(1, len(base) * k // 100)):
                copy[rng.randrange(len(copy))] = rng.choice(words)
            rows.append((10 * i + k, " ".join(copy).upper() if k == 1 else " ".join(copy)))
    common = " ".join(words[:12])
    rows += [(2000 + i, common + " " + " ".join(rng.choice(words) for _ in range(5))) for i in range(40)]
    return rows + [(5000, None), (5001, ""), (5002, " \n"), (5003, "one"), (5004, "one"), (5004, "one"), (5005, "one two"), (None, common), (5006, common)]


def test_groups_equal_brute_force(spark, monkeypatch):
    rows = corpus()
    docs = spark.createDataFrame([(i, t, 1, "s") for i, t in rows], "doc_id long, text string, n int, fp string")
    want = plain(rows)
    for chunks in ((2048, 256), (16, 8)):
        monkeypatch.setattr(S, "CHUNK", chunks[0])
        monkeypatch.setattr(S, "CLUSTER_CHUNK", chunks[1])
        got = S.similar_documents(docs).collect()
        assert sorted((str(r.doc_id), str(r.component_id)) for r in got) == want
    assert S.similar_documents(docs.limit(0)).count() == 0


def test_groups_are_the_same_with_longer_bands(spark, monkeypatch):
    rows = corpus(seed=2)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    monkeypatch.setattr(S, "LOAD", 0.05)  # as if the table were large: buckets of 2**13 and more
    assert S.band_bits(400) == 13
    assert sorted((str(r.doc_id), str(r.component_id)) for r in S.similar_documents(docs).collect()) == plain(rows)


def test_bits_follow_from_the_number_of_texts():
    assert [S.band_bits(n) for n in (0, 1, 10**6, 2**23, 2**23 + 1, 10**9)] == [12, 12, 12, 12, 13, 19]
    for n in (10**7, 10**9, 10**11):
        assert n / 2 ** S.band_bits(n) <= S.LOAD
    assert len(S._positions(12)) == S.BANDS < len(S._positions(13)) < len(S._positions(19))


@pytest.mark.parametrize("bits", [12, 13, 19])
def test_long_texts_meet_by_bands(bits):
    rng = np.random.default_rng(2)
    met, pairs = 0, 600
    for _ in range(pairs):
        a = rng.integers(0, 2**63, 300, dtype=np.uint64)
        b = np.concatenate([a[:267], rng.integers(0, 2**63, 33, dtype=np.uint64)])  # similarity 0.802
        x, y = (S.wide_fingerprint(np.unique(v)) for v in (a, b))
        keys = S.band_keys(np.array([x, y]), bits)
        met += bool((keys[0] == keys[1]).any()) and (x != y).sum() <= S.FAR_LONG
    assert met >= 0.975 * pairs


def test_keys_are_the_bits_of_the_band():
    fp = np.random.default_rng(3).random((4, S.BANDS * S.BITS)) < 0.5
    for bits in (12, 17):
        for row, keys in zip(fp, S.band_keys(fp, bits), strict=True):
            assert [sum(int(row[p]) << k for k, p in enumerate(places)) for places in S._positions(bits)] == keys.tolist()


def test_the_tree_gives_candidates_of_its_own(spark):
    rng = np.random.default_rng(4)
    fp64 = rng.integers(0, 2**64, 300, dtype=np.uint64)
    for k in range(0, 200, 2):  # pairs at 0 to 4 bits
        fp64[k + 1] = fp64[k]
        for bit in rng.choice(64, k // 2 % 5, replace=False):
            fp64[k + 1] ^= np.uint64(1) << np.uint64(bit)
    # Their wide fingerprints have nothing in common, so that no band meets.
    rows = [(k, 100, rng.bytes(48), [], int(v)) for k, v in enumerate(fp64.view(np.int64).tolist())]
    classes = spark.createDataFrame(rows, "cls long, n int, fp binary, prefix array<long>, fp64 long")
    found = S.connected_components(S.candidate_edges(classes), "a", "b").collect()
    root = {r.node: r.root for r in found}
    near = [(i, j) for i in range(300) for j in range(i) if int(fp64[i] ^ fp64[j]).bit_count() <= S.TREE_BITS]
    assert len(near) >= 60 and all(root[i] == root[j] for i, j in near)
