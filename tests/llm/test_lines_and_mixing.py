import random
import re

import numpy as np

from rolereach.llm import line_runs, mixing


def plain_lines(rows, least):
    lower = lambda s: "".join(c.lower() if "A" <= c <= "Z" else c for c in s)
    key = lambda line: re.sub(r"^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$", "", lower(line))
    docs = {}
    for i, t in rows:
        for line in (t or "").split("\n"):
            docs.setdefault(key(line), set()).add(i)
    out = []
    for i, t in rows:
        own = (t or "").split("\n")
        stay = [x for x in own if not (len(key(x)) >= 1 and len(docs[key(x)]) >= least)]
        out.append((str(i), len(own), len(own) - len(stay), "\n".join(stay)))
    return sorted(out)


def test_lines_equal_brute_force(spark):
    rng = random.Random(1)
    pool = ["Common line", " common LINE\t", "É é", "x", "", "   ", "a\x1fb", "tail\r"] + ["line %d" % i for i in range(40)]
    rows = [(i, "\n".join(rng.choice(pool) for _ in range(rng.randint(0, 9)))) for i in range(80)] + [(100, None), (101, ""), (None, "x\ncommon line"), (5, "x"), (5, "x"), (102, "\n" * 500)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 AS drops", "2 AS id")
    for batches in (1, 5):
        got = line_runs.drop_common_lines(docs, 10, batches=batches, fanout=2).collect()
        assert sorted((str(r.doc_id), r.n_lines, r.n_dropped, r.kept_text) for r in got) == plain_lines(rows, 10)
    assert line_runs.drop_common_lines(docs.limit(0)).count() == 0


def test_runs_mark_fresh_keys_and_compact(spark):
    runs = line_runs.LineRuns(spark, fanout=2)
    for k in range(5):
        batch = spark.createDataFrame([(10 * k + j, j + k, 0) for j in range(4)], "id long, hi long, lo long")
        runs.add(batch)
        every = runs._all(runs.runs())
        assert every.count() == every.select("hi", "lo").distinct().count() == k + 4  # each key in one run
    assert [len(level) for level in runs.levels] == [1, 0, 1]
    assert {r.hi for r in runs.common(4).collect()} == {3, 4}


def test_fit_budget_finds_the_best_remainder():
    rng = np.random.default_rng(3)
    for _ in range(300):
        lengths = np.unique(rng.integers(0, 30, rng.integers(1, 6)))
        counts = rng.integers(1, 5, len(lengths))
        budget = int(rng.integers(0, (lengths * counts).sum() + 3))
        take = mixing.fit_budget(lengths, counts, budget)
        assert (take >= 0).all() and (take <= counts).all()
        got = int((take * lengths).sum())
        assert got <= budget
        if budget >= (lengths * counts).sum():
            assert (take == counts).all()
            continue
        # Of all choices on top of the shares that come first, none comes nearer.
        first, rest = mixing.shares(lengths.astype(np.int64), counts.astype(np.int64), budget)
        sums = {0}
        for size, left in zip(lengths, counts - first, strict=True):
            sums = {s + k * int(size) for s in sums for k in range(int(left) + 1) if s + k * int(size) <= rest}
        assert budget - got == rest - max(sums)


def test_fit_budget_of_long_documents():
    # Far more words than any window; the gap is that of a full search all the same.
    lengths, counts = np.array([3, 7, 40_000, 90_001]), np.array([2, 1, 50, 400])
    for budget in (1_000_000, 7_654_321, 20_000_003):
        assert 0 <= budget - int((mixing.fit_budget(lengths, counts, budget) * lengths).sum()) < 40_000


def plain_targets(sizes):
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    w = {s: 1 + i % 3 for i, s in enumerate(names)}
    total, capped = sum(sizes.values()), set()
    while True:
        rest = total - sum(3 * sizes[s] for s in capped)
        weight = sum(w[s] for s in names if s not in capped)
        t = {s: 3.0 * sizes[s] if s in capped else rest * w[s] / weight for s in names}
        over = {s for s in names if t[s] > 3 * sizes[s] + 1e-9}
        if not over:
            return t
        capped |= over


def test_mixing(spark):
    rng = random.Random(9)
    rows = []
    for i in range(600):
        s = rng.choices(["hot", "b", "a", None, "tiny"], [60, 20, 10, 9, 1])[0]
        rows.append((i, " ".join(["w"] * rng.randint(0, 60)) if i % 50 else None, s))
    rows += [(1000, " \t\n", "empty"), (1001, "one two", "solo"), (1001, "one two", "solo")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string").selectExpr("*", "7 AS size", "'q' AS src")
    got = mixing.mix(docs).collect()
    assert len(got) == len(rows)
    again = mixing.mix(docs.repartition(7)).collect()
    key = lambda r: (r.doc_id, r.taken)
    assert sorted(map(key, got)) == sorted(map(key, again))
    sizes, taken, source = {}, {}, {i: s for i, _, s in rows}
    for r in got:
        s = source[r.doc_id]
        assert r.size == len((dict((i, t) for i, t, _ in rows)[r.doc_id] or "").split()) and r.taken <= 3 * r.size
        sizes[s] = sizes.get(s, 0) + r.size
        taken[s] = taken.get(s, 0) + r.taken
    want = plain_targets(sizes)
    for r in got:
        assert abs(r.target - want[source[r.doc_id]]) < 1e-6 and r.source_size == sizes[source[r.doc_id]]
    for s, t in want.items():
        assert abs(taken[s] - t) <= 2, (s, taken[s], t)
    assert mixing.mix(docs.limit(0)).count() == 0
