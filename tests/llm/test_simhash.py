import random

import numpy as np
import pytest
import xxhash

from rolereach.llm import simhash_dedup as S
from rolereach.llm.components import connected_components


def plain_fingerprint(text):
    import re

    words = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    if not words:
        return 0
    shingles = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or [" ".join(words)]
    hashes = [xxhash.xxh64(s.encode(), seed=42).intdigest() for s in shingles]
    return sum((sum(h >> k & 1 for h in hashes) * 2 > len(hashes)) << k for k in range(64))


def plain_components(fps):
    up = list(range(len(fps)))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= 3:
                a, b = root(i), root(j)
                up[max(a, b)] = min(a, b)
    return [root(i) for i in range(len(fps))]


def test_fingerprints():
    for text in [None, "", "  \n", "One", "one TWO", "Éa b C d e f g", "a b c " * 400, "x\x0by\x0cz\x1cw q r"]:
        assert S.fingerprint(text) % 2**64 == plain_fingerprint(text), text


def test_leaf_links_equal_brute_force():
    rng = np.random.default_rng(4)
    base = rng.integers(0, 2**63, 700, dtype=np.uint64)
    near = base[:300] ^ (np.uint64(1) << rng.integers(0, 64, 300, dtype=np.uint64)) ^ (np.uint64(1) << rng.integers(0, 64, 300, dtype=np.uint64))
    fps = np.unique(np.concatenate([base, near, base[0] ^ (np.uint64(1) << np.arange(64, dtype=np.uint64))]))
    want = plain_components([int(x) for x in fps])
    a, b = S.link_leaf(fps, None, 3, block=16)
    at = {int(x): i for i, x in enumerate(fps)}
    up = list(range(len(fps)))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for x, y in zip(a.view(np.uint64), b.view(np.uint64)):
        i, j = root(at[int(x)]), root(at[int(y)])
        up[max(i, j)] = min(i, j)
    assert [root(i) for i in range(len(fps))] == want


@pytest.mark.parametrize("leaf,chunk", [(4096, 8192), (60, 40)])
def test_routed_links_equal_brute_force(spark, leaf, chunk):
    rng = np.random.default_rng(7)
    base = rng.integers(-(2**63), 2**63, 900)
    near = base[:400] ^ (1 << rng.integers(0, 62, 400)) ^ (1 << rng.integers(0, 62, 400))
    hot = base[5] ^ (1 << rng.integers(0, 62, 300)) ^ (1 << rng.integers(0, 62, 300))
    fps = np.unique(np.concatenate([base, near, hot, [0]]))
    df = spark.createDataFrame([(int(x),) for x in fps], "fp long")
    got = connected_components(S.fingerprint_links(df, 3, leaf, chunk), "a", "b").collect()
    roots = {r.node: r.root for r in got}
    ours = [roots.get(int(x), int(x)) for x in fps]
    want = plain_components([int(x) % 2**64 for x in fps])
    assert ours == [int(fps[i]) for i in want]


def test_documents(spark):
    rng = random.Random(2)
    words = ["w%d" % i for i in range(60)]
    rows = []
    for i in range(60):
        t = " ".join(rng.choice(words) for _ in range(120))
        rows += [(3 * i, t), (3 * i + 1, t), (3 * i + 2, t.replace("w7", "w8", 1).upper())]
    rows += [(1000, None), (1001, ""), (1002, " \t"), (None, "alone in the text here"), (1003, "a"), (1003, "a")]
    docs = spark.createDataFrame([(i, t, "z") for i, t in rows], "doc_id long, text string, fp string")
    got = S.near_duplicates(docs).collect()
    assert len(got) == len(rows)
    fps = [plain_fingerprint(t) for _, t in rows]
    comp = plain_components(fps)
    least = {}
    for c, (i, _) in zip(comp, rows):
        if i is not None:
            least[c] = min(least.get(c, i), i)
    want = sorted((str(i), f"{f:016x}", str(least.get(c))) for (i, _), f, c in zip(rows, fps, comp))
    assert sorted((str(r.doc_id), r.fingerprint, str(r.component_id)) for r in got) == want
    assert S.near_duplicates(docs.limit(0)).count() == 0


def test_components_of_paths_and_hubs(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, 200 + i) for i in range(50)] + [(7, 7), (None, 3)]
    got = {r.node: r.root for r in connected_components(spark.createDataFrame(edges, "a long, b long"), "a", "b").collect()}
    assert got == {i: 0 for i in range(41)} | {200 + i: 100 for i in range(50)} | {100: 100}
