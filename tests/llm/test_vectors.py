import numpy as np

from rolereach.llm import embedding_dedup, inner_product_topk

SCHEMA = "vec_id long, embedding array<float>, label int, id int"


def table(spark, n=300, d=16, seed=1):
    rng = np.random.default_rng(seed)
    x = rng.standard_normal((n, d)).astype(np.float32)
    x[100:140] = x[0] + rng.standard_normal((40, d)).astype(np.float32) * 0.1
    x[150:170] = x[7]
    rows = [(i, [float(v) for v in x[i]], i % 3 if i < 100 else 0, 0) for i in range(n)]
    rows += [(900, None, 0, 0), (901, [], 0, 0), (902, [0.0] * d, 0, 0), (903, [float("nan")] * d, 0, 0), (904, [None] + [1.0] * (d - 1), 0, 0), (905, rows[0][1], None, 0), (906, [1.0, 2.0], 0, 0), (None, rows[0][1], 0, 0), (910, [1.0] * d, 1, 0)]
    return rows


def vec(r):
    v = r[1]
    return None if not v or any(c is None or not np.isfinite(c) for c in v) else np.array(v, np.float64)


def test_near_vectors_equal_brute_force(spark):
    rows = table(spark)
    got = {r.vec_id: r for r in embedding_dedup.near_vectors(spark.createDataFrame(rows, SCHEMA)).collect()}
    assert len(got) == len(rows)
    fine = [r for r in rows if r[0] is not None and r[2] is not None and vec(r) is not None and vec(r).any()]
    links = {r[0]: set() for r in rows}
    for a in fine:
        for b in fine:
            if a[0] != b[0] and a[2] == b[2] and len(a[1]) == len(b[1]):
                x, y = vec(a), vec(b)
                if x @ y / np.sqrt((x @ x) * (y @ y)) >= 0.93:
                    links[a[0]].add(b[0])
    comp = {}
    for i in sorted(links, key=lambda i: (i is None, i)):
        if i not in comp:
            todo = [i]
            while todo:
                j = todo.pop()
                if j not in comp:
                    comp[j] = i
                    todo += links[j]
    for i, r in got.items():
        assert (r.n_links, r.component_id, r.kept) == (len(links[i]), comp[i], comp[i] == i), i
    assert embedding_dedup.near_vectors(spark.createDataFrame([], SCHEMA)).count() == 0


def test_signs_and_tables_follow_the_size():
    met = [embedding_dedup.signs_and_tables(n, 0.93, 0.997) for n in (0, 1_000, 10**6, 10**9)]
    assert [b for b, _ in met] == [1, 5, 15, 25] and [t for _, t in met] == sorted(t for _, t in met)
    for bits, tables in met:
        assert 1 - (1 - (1 - np.arccos(0.93) / np.pi) ** bits) ** tables >= 0.997


def test_pairs_just_above_the_least_cosine_are_met(spark, monkeypatch):
    monkeypatch.setattr(embedding_dedup, "LOAD", 1)  # as many signs as thirty times the vectors would get
    rng = np.random.default_rng(4)
    rows, n, d = [], 600, 32
    for k in range(n):
        x, r = rng.standard_normal((2, d))
        x /= np.linalg.norm(x)
        r -= (r @ x) * x
        c = rng.uniform(0.9305, 0.95)
        rows += [(2 * k, x.tolist(), 0), (2 * k + 1, (c * x + np.sqrt(1 - c * c) * r / np.linalg.norm(r)).tolist(), 0)]
    got = {r.vec_id: r.n_links for r in embedding_dedup.near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")).collect()}
    assert sum(got[2 * k] > 0 for k in range(n)) >= 0.985 * n


def test_large_buckets_are_cut_without_loss(spark, monkeypatch):
    monkeypatch.setattr(embedding_dedup, "CHUNK", 16)
    monkeypatch.setattr(embedding_dedup, "SHARD", 100)
    test_near_vectors_equal_brute_force(spark)


def test_bounds_prune_step_by_step():
    rng = np.random.default_rng(5)
    for spread, most in ((np.ones(32), 0.9), (0.6 ** np.arange(32), 0.05)):
        x = np.floor(256 * rng.standard_normal((2_000, 32)) * spread)
        rotation, lead = inner_product_topk._basis(x.T @ x)
        seen: dict = {}
        ids = np.arange(2_000)
        found = inner_product_topk.search_block(ids[:40], x[:40], np.full(40, -np.inf), ids, x, rotation, lead, 5, step=64, seen=seen)
        for i in range(40):
            scores = (x.astype(np.int64) @ x[i].astype(np.int64)).copy()
            scores[i] = -(1 << 62)
            assert found[i][1].tolist() == np.lexsort((ids, -scores))[:5].tolist()
        steps = [seen[n] for n in inner_product_topk.steps_of(32, lead)]
        assert steps == sorted(steps, reverse=True) and seen["scored"] <= most * seen["pairs"] and seen["scored"] < seen["met"]


def test_top_products_equal_brute_force(spark, monkeypatch):
    for block, chunk, pool in ((2048, 4096, 1024), (40, 32, 8)):
        monkeypatch.setattr(inner_product_topk, "BLOCK", block)
        monkeypatch.setattr(inner_product_topk, "CHUNK", chunk)
        monkeypatch.setattr(inner_product_topk, "POOL", pool)
        rows = table(spark, seed=2)
        df = spark.createDataFrame(rows, SCHEMA)
        got = sorted((r.query_id, r["rank"], r.vec_id, r.score) for r in inner_product_topk.top_products(df, "vec_id % 10 = 0").collect())
        whole = {r[0]: [int(np.floor(256 * c)) for c in vec(r)] for r in rows if r[0] is not None and vec(r) is not None}
        want = []
        for q in whole:
            if q % 10 == 0:
                scored = sorted((-sum(a * b for a, b in zip(whole[q], whole[c])), c) for c in whole if c != q and len(whole[c]) == len(whole[q]))
                want += [(q, k + 1, c, -s) for k, (s, c) in enumerate(scored[:5])]
        assert got == sorted(want)
    assert inner_product_topk.top_products(spark.createDataFrame([], SCHEMA)).count() == 0
