import math
import random
from collections import Counter

import numpy as np
import pytest

from rolereach.llm import language_id, quality, toxicity
from rolereach.llm.common import fold

SOUNDS = {"aa": ["lo", "mi", "ta", "ren"], "bb": ["sch", "ung", "ver", "ich"], "cc": ["eux", "oi", "que", "tre"]}


def crc(i):
    import zlib

    return zlib.crc32(str(i).encode())


def corpus(n=240, seed=1):
    rng = random.Random(seed)
    rows = []
    for i in range(n):
        lang = rng.choice(list(SOUNDS))
        words = ["".join(rng.choice(SOUNDS[lang]) for _ in range(rng.randint(1, 3))) for _ in range(rng.randint(20, 60))]
        bad, toxic = rng.random() < 0.3, rng.random() < 0.3
        if toxic:
            words.insert(rng.randrange(len(words)), rng.choice(["grumble", "snarlix"]))
        if bad:
            words = [w + "%%%" for w in words]
        rows.append((i, " ".join(words), lang, int(not bad), int(toxic)))
    return rows


@pytest.fixture(scope="module")
def tables(spark):
    rows = corpus()
    odd = [(5000, None, "aa", None, None), (5001, "", None, None, None), (5002, "12 34 !!", "bb", None, None), (None, "lomita", "aa", None, None), (5003, "ta ren " * 20_000, "aa", None, None)]
    docs = spark.createDataFrame([(i, t, g, 1.0, "s") for i, t, g, *_ in rows + odd], "doc_id long, text string, lang string, score double, id string")
    labels = spark.createDataFrame([(i, q, t) for i, _, _, q, t in rows] + [(9999, 1, 1), (None, 1, 1), (3, None, None)], "doc_id long, quality int, toxic int")
    return rows, docs, labels


def test_fold_is_crc32_of_the_id_as_text(spark):
    df = spark.range(50)
    assert [r[0] for r in df.select(fold(df.id, 4)).collect()] == [crc(i) % 4 for i in range(50)]


def plain_distance(text, ranks, most):
    grams = Counter()
    for w in language_id.WORD.findall(text.lower()):
        p = f" {w} "
        for n in (1, 2, 3):
            for k in range(len(p) - n + 1):
                if n > 1 or p[k] != " ":
                    code = 0
                    for c in p[k : k + n]:
                        code = code << 21 | ord(c)
                    grams[code] += 1
    own = [g for g, _ in sorted(grams.items(), key=lambda x: (-x[1], x[0]))[:most]]
    return {k: sum(abs(r.index(g) - i) if g in r else most for i, g in enumerate(own)) for k, r in ranks.items()}


def test_language(spark, tables):
    rows, docs, _ = tables
    got = {r.doc_id: r for r in language_id.predict_languages(docs).collect()}
    assert len(got) == docs.count()
    held = [r for r in rows if crc(r[0]) % 4 == 2]
    assert all(got[r[0]].held_out for r in held) and not got[None].held_out
    assert sum(got[r[0]].lang_pred == r[2] for r in held) >= 0.95 * len(held)
    assert [got[k].lang_pred for k in (5000, 5001, 5002)] == ["und"] * 3
    assert all(0 <= r.score <= 1 for r in got.values())
    ranks = language_id.learn_profiles(docs, most=40)
    best = language_id.Profiles(ranks, 40)
    for i, text, *_ in rows[:40]:
        far = plain_distance(text, ranks, 40)
        assert best.best(language_id.ranked(*language_id.Grams().counts(text), 40))[0] == min(sorted(far), key=far.get)
    assert language_id.predict_languages(docs.limit(0)).count() == 0


def test_quality(spark, tables):
    rows, docs, labels = tables
    got = {r.doc_id: r for r in quality.score_quality(docs, labels).collect()}
    assert len(got) == docs.count() and all(0 <= r.score <= 1 for r in got.values())
    held = [r for r in rows if crc(r[0]) % 4 == 2]
    assert sum(got[r[0]].predicted == r[3] for r in held) >= 0.95 * len(held)
    assert quality.score_quality(docs.limit(0), labels).count() == 0
    assert {r.score for r in quality.score_quality(docs, labels.limit(0)).collect()} == {0.5}
    model = quality.learn_quality(docs, labels)
    kept = quality.drop_low_quality(docs, model)
    assert kept.columns == docs.columns
    ids = {r.doc_id for r in kept.collect()}
    assert sum((r[0] in ids) == bool(r[3]) for r in rows) >= 0.95 * len(rows)


def test_isotonic_equals_brute_force():
    rng = np.random.default_rng(0)
    for _ in range(50):
        v, w = rng.random(7), rng.integers(1, 5, 7).astype(float)
        got = quality.isotonic(v, w)
        # The minimax formula of isotonic regression.
        mean = lambda a, b: (v[a : b + 1] * w[a : b + 1]).sum() / w[a : b + 1].sum()
        want = [max(min(mean(a, b) for b in range(k, 7)) for a in range(k + 1)) for k in range(7)]
        assert np.allclose(got, want)


def test_toxicity(spark, tables):
    rows, docs, labels = tables
    got = {r.doc_id: r for r in toxicity.score_toxicity(docs, labels).collect()}
    assert len(got) == docs.count() and all(0 <= r.score <= 1 for r in got.values())
    held = [r for r in rows if crc(r[0]) % 5 == 0]
    assert all(got[r[0]].held_out for r in held)
    assert sum(got[r[0]].predicted == r[4] for r in held) >= 0.95 * len(held)
    assert got[5000].predicted == got[5001].predicted == 0
    hidden = spark.createDataFrame([(70000 + k, f"lo mi {w} ta ren") for k, w in enumerate(["gr0mble", "grumb1e", "sn4rlix", "g.r.u.m.b.l.e", "g r u m b l e", "grrrumble", "$narlix", "lomita", "re3n"])], "doc_id long, text string")
    both = docs.select("doc_id", "text").unionByName(hidden)
    found = {r.doc_id - 70000: r.predicted for r in toxicity.score_toxicity(both, labels).collect() if (r.doc_id or 0) >= 70000}
    assert [found[k] for k in range(1, 9)] == [1, 1, 1, 1, 1, 1, 0, 0]
    assert toxicity.score_toxicity(docs.limit(0), labels).count() == 0
    assert {r.predicted for r in toxicity.score_toxicity(docs, labels.limit(0)).collect()} == {0}


def plain_restore(token, model):
    """All paths of the lattice, tried one by one."""
    best = (float("inf"), "")

    def go(i, context, cost, text):
        nonlocal best
        if i == len(token):
            best = min(best, (cost + model.cost(context, "^"), text))
            return
        c, last = token[i], context[-1]
        if c.isalpha():
            go(i + 1, last + c, cost + model.cost(context, c), text + c)
            if c == last:
                go(i + 1, context, cost + toxicity.REPEAT, text)
        elif c.isdigit():
            go(i + 1, last + c, cost + toxicity.SELF_MARK, text + c)
        else:
            go(i + 1, context, cost + toxicity.SKIP_MARK, text)
        for x in toxicity.LOOKS.get(c, ""):
            go(i + 1, last + x, cost + toxicity.LOOK + model.cost(context, x), text + x)
            if x == last:
                go(i + 1, context, cost + toxicity.REPEAT, text)

    go(0, "^^", 0.0, "")
    return best


def test_viterbi_equals_all_paths():
    counts = Counter(g for w in ["solid", "least", "toast", "still", "gala"] for g in toxicity.grams_of(w))
    model = toxicity.CharacterModel(counts)
    rng = random.Random(6)
    for _ in range(200):
        token = "".join(rng.choice("solidteag0134$!|*a") for _ in range(rng.randint(1, 7)))
        cost, text = plain_restore(token, model)
        assert toxicity.restore(token, model) == text, token


def test_every_hidden_spelling_reaches_the_lattice():
    words = ["stupid", "idiot", "asshole", "ass", "sex", "a", "you", "are", "the", "still", "solid", "student", "ideal", "pidgin", "lasting"]
    reader = toxicity.Reader(toxicity.CharacterModel(Counter(g for w in words for g in toxicity.grams_of(w))))
    ends = {"@$$hole": "asshole", "4$$": "ass", "a$$": "ass", "a55": "ass", "57upid": "stupid", "53x": "sex", "stuupiid": "stupid", "sttuuppiidd": "stupid", '("$tupid!")': "stupid", "s—t—u—p—i—d": "stupid"}
    runs = ["a s t u p i d", "s t u p i d a", "x s t u p i d", '"s t u p i d"', "s\tt\tu\tp\ti\td", "s, t, u, p, i, d", "s t u p ! d", "$ t u p i d", "s / t / u / p / i / d", "s t u p i d fool", "y o u a r e s t u p i d"]
    for text, word in (ends | {r: "stupid" for r in runs} | {"a i d i o t": "idiot", '"i d i o t"': "idiot"}).items():
        assert word in reader.words(f"the {text} still"), text
    assert reader.words("the student 22") == {"the", "student"}


def test_the_character_model_counts_every_document(spark, tables, monkeypatch):
    _, docs, labels = tables
    seen = {}
    own = toxicity.learn

    def learn(*args, **more):
        rules = own(*args, **more)
        seen.update(rules.grams)
        return rules

    monkeypatch.setattr(toxicity, "learn", learn)
    monkeypatch.setattr(toxicity, "_MEMO", 10)  # so that tables go out between texts
    unlabelled = spark.createDataFrame([(90000, "жук яма"), (90001, "жук")], "doc_id long, text string")
    both = docs.select("doc_id", "text").unionByName(unlabelled)
    toxicity.score_toxicity(both, labels)
    want = Counter(g for r in both.collect() for w in toxicity.WORD.findall((r.text or "").lower()) for g in toxicity.grams_of(w))
    assert seen["^^ж"] == 2 and seen == want


def test_copied_rare_words_do_not_push_out_a_rule(spark, monkeypatch):
    seen = []
    own = toxicity.cover
    monkeypatch.setattr(toxicity, "cover", lambda toxic, *more: seen.extend(toxic) or own(toxic, *more))
    copied = " ".join("rare" + "".join("abcdefghij"[int(c)] for c in f"{k:03d}") for k in range(300))
    rows = [(copied, 1)] * 40 + [(f"lomi snarlix ta{'abcdefghij'[k % 10]}", 1) for k in range(20)] + [(f"lomi ta{'abcdefghij'[k % 10]}", 0) for k in range(60)]
    train = spark.createDataFrame([(*r, k % 4) for k, r in enumerate(rows)], "text string, y int, part int")
    rules = toxicity.learn(train, train.select("text")).weights
    assert "snarlix" in rules
    assert len(set().union(*seen)) < 10  # one feature stands for all those of the copies


def plain_score(model, text):
    """The score with every token through its whole lattice, no gate and no memory."""
    chars = toxicity.CharacterModel(model.grams)
    low, tokens = (text or "").lower(), []
    for token in set((text or "").lower().split()):
        words = set(toxicity.WORD.findall(token))
        for about in toxicity._ABOUT:
            words |= set(toxicity.WORD.findall(plain_restore(token.strip(about), chars)[1]))
        tokens.append(words)
    counts = Counter()
    for words in [*tokens, *toxicity.Reader(chars).spaced(low)]:
        own = [f for f in model.weights if any(w == f or f.endswith("*") and w.startswith(f[:-1]) for w in words)]
        counts.update([max(own, key=lambda f: (model.weights[f], f))] if own else [])
    lean, letter = [], lambda c: 0 if c == "^" else int(model.odds.place[ord(c)])
    for word in toxicity.WORD.findall(low):
        padded = "^^" + word + "^"
        for i in range(len(word) + 1):
            a, b, c = map(letter, padded[i : i + 3])
            lean.append(float(model.odds.table[(a * 64 + b) * 64 + c]))
    slope, shift = model.curve
    z = sum(model.weights[f] * math.log2(1 + n) for f, n in counts.items()) if counts else sum(lean) / len(lean) if lean else 0.0
    return 1 / (1 + math.exp(-slope * z - shift))


def test_scores_equal_a_plain_reading(spark):
    rng = random.Random(8)
    insults, plain = ["stupid", "idiot", "scum"], ["the", "still", "solid", "student", "ideal", "lasting", "apple", "ballot"]
    rows = []
    for k in range(240):
        words = [rng.choice(plain) for _ in range(8)] + ([rng.choice(insults)] if k % 4 == 0 else [])
        rng.shuffle(words)
        rows.append((" ".join(words), int(k % 4 == 0), k % 3))
    train = spark.createDataFrame(rows, "text string, y int, part int")
    model = toxicity.learn(train, train.select("text"))
    assert set(insults) <= set(model.weights)
    hidden = ["stup1d", "$tupid", "st-upid", "1d10t", "s c u m", "scuum", "(idi0t)", "sscum!", "bal1ot", "app1e", "4pple"]
    for _ in range(60):
        text = " ".join(rng.choice(plain + insults + hidden) for _ in range(rng.randint(0, 6)))
        assert abs(model.score(text) - plain_score(model, text)) < 1e-9, text
    assert all(model.score(f"the {w} still solid") >= 0.5 for w in hidden[:8])
    assert all(model.score(f"the {w} still solid") < 0.5 for w in [*plain, *hidden[8:]])


def test_calibration_reaches_the_optimum():
    rng = np.random.default_rng(3)
    z = rng.normal(size=500)
    y = (rng.random(500) < 1 / (1 + np.exp(-(2 * z - 1)))).astype(float)
    a, b = toxicity.calibrated(z, y)
    p = 1 / (1 + np.exp(-(a * z + b)))
    assert abs(((p - y) * z).sum() + a - 1) < 1e-6 and abs((p - y).sum() + b) < 1e-6
    a, b = toxicity.calibrated(np.array([-2.0, -1, 1, 2] * 50), np.array([0.0, 0, 1, 1] * 50))
    assert a > 1 and abs(b) < 1e-6


@pytest.mark.parametrize("longest", [1, 2, 3])
def test_new_words_are_taken_apart_many_at_once(monkeypatch, longest):
    """The grams of texts equal those found word by word; words of letters only never go one by one."""
    rng = random.Random(longest)
    letters = "abcdeéßжяあ漢𝔸"
    word = lambda: "".join(rng.choice(letters) for _ in range(rng.choice([1, 2, 3, 7, 60])))
    texts = [" ".join(word() for _ in range(rng.randint(0, 30))) for _ in range(30)] + ["x²y ½ Ⅻ a²", "", "7 8"]
    monkeypatch.setattr(language_id, "_AT_ONCE", 4)
    real = language_id.Grams.codes_of

    def odd_only(self, w):
        assert not w.isalpha()
        return real(self, w)

    grams = language_id.Grams(longest)
    for text in texts:
        want = Counter(c for w in language_id.WORD.findall(text.lower()) for c in real(grams, w).tolist())
        with monkeypatch.context() as m:
            m.setattr(language_id.Grams, "codes_of", odd_only)
            codes, many = grams.counts(text)
        assert dict(zip(codes.tolist(), many.tolist(), strict=True)) == want
