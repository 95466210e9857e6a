"""The token automaton, its prefix counts and its round trip against the public library."""

import itertools
import random

from rolereach import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from rolereach.llm import bpe_codec, token_counts
from rolereach.llm.bpe_model import MergeAutomaton, automaton

PATH = _tokenizer_assets.path("byte_bpe_50k.json")
ALPHABET = "aaaaaabcdeéñ ß  \n\t'sreveldtm0123日本　\x85\x1c!!--==\U0001f600"


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_file(PATH)


def texts(n, seed=3):
    rng = random.Random(seed)
    for i in range(n):
        s = "".join(rng.choice(ALPHABET) for _ in range(rng.randint(0, 25)))
        yield s + "<|endoftext|>" + s[:4] if i % 7 == 0 else s


def test_ids_and_decoding_equal_the_library(library):
    c = bpe_codec.codec(PATH)
    for s in [*texts(3000), "", "<|endoftext|>", "<|endoftext|><|endoftext|> a", " <|endof", "a" * 500, "= " * 50]:
        ids = library.encode(s, add_special_tokens=False).ids
        assert c.encode(s) == ids, s
        assert c.decode(ids) == library.decode(ids, skip_special_tokens=False), s
    assert c.encode(None) == []


def small_vocabulary(rng):
    """A random vocabulary over three letters, and its merges; as in a trained one, a merge joins what earlier merges leave."""
    names = list("abc")
    merges = []
    while len(names) < 14:
        a, b = rng.choice(names), rng.choice(names)
        if a + b not in names and len(a + b) <= 5 and merged(a + b, merges) == [a, b]:
            names.append(a + b)
            merges.append((a, b))
    return names, merges


def gadgets(names, merges):
    """The arcs of each state after all gadgets, each carried out on the whole automaton."""
    arcs = {s: {"a", "b", "c"} for s in ("", "a", "b", "c")}
    for a, b in merges:
        arcs[a + b] = set(arcs[b])
        arcs[a].discard(b)
        for own in arcs.values():
            if a in own:
                own.add(a + b)
    return arcs


def merged(word, merges):
    out = list(word)
    for a, b in merges:
        k = 0
        while k + 1 < len(out):
            if out[k : k + 2] == [a, b]:
                out[k : k + 2] = [a + b]
            k += 1
    return out


def tokenizations(word, names):
    if not word:
        yield []
    for t in names:
        if word.startswith(t):
            for rest in tokenizations(word[len(t) :], names):
                yield [t, *rest]


def test_transitions_equal_gadgets_and_accept_one_tokenization():
    rng = random.Random(11)
    for _ in range(12):
        names, merges = small_vocabulary(rng)
        spec = {"model": {"vocab": {t: i for i, t in enumerate(names)}, "merges": [list(m) for m in merges]}, "added_tokens": []}
        model, arcs = MergeAutomaton(spec), gadgets(names, merges)
        for i, x in enumerate(names):
            assert {y for j, y in enumerate(names) if model.leads(i, j)} == arcs[x]
        for n in range(1, 7):
            for letters in itertools.product("abc", repeat=n):
                word = "".join(letters)
                accepted = [w for w in tokenizations(word, names) if all(y in arcs[x] for x, y in zip(["", *w], w))]
                assert accepted == [merged(word, merges)] == [[names[t] for t in model.path(word.encode())]]


def test_broken_sequences_decode_like_the_library(library):
    rng, c = random.Random(5), bpe_codec.codec(PATH)
    for _ in range(500):
        ids = [rng.randrange(50257) for _ in range(rng.randint(1, 6))]
        assert c.decode(ids) == library.decode(ids, skip_special_tokens=False)


def test_counts_of_every_prefix(library):
    counter = token_counts.PrefixCounter(automaton(PATH))
    for s in [*texts(400, seed=8), "I'll we've they're 're !'re", "a  b", "a 　 b<|endoftext|>  c"]:
        got = counter.prefix_counts(s)
        want = [len(library.encode(s[:k], add_special_tokens=False).ids) for k in range(len(s) + 1)]
        assert got.tolist() == want, s
        for budget in (0, 1, 3, 8):
            assert counter.fit(s, budget) == max(k for k, n in enumerate(want) if n <= budget), (s, budget)


def test_tables(spark, library):
    rows = [(1, None, "x"), (2, "", "x"), (None, "a b", "x"), (4, "word " * 3000, "x"), (4, "word " * 3000, "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, n_tokens string")
    got = {r.doc_id: r for r in token_counts.token_counts(docs, PATH).collect()}
    assert (got[1].n_tokens, got[2].n_tokens, got[None].n_tokens, got[4].over_limit) == (0, 0, 2, True)
    assert len(library.encode(("word " * 3000)[: got[4].fit_chars]).ids) == 1024
    assert token_counts.token_counts(docs, PATH).count() == 5
    back = bpe_codec.decode(bpe_codec.encode(docs, PATH), PATH).collect()
    assert sorted(r.text for r in back) == sorted(r[1] or "" for r in rows)
    assert bpe_codec.digests(docs.limit(0), PATH).count() == 0
