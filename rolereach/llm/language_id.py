"""Language identification by rank-order profiles of character n-grams.

A profile is the list of a language's most frequent n-grams of letters (words are
padded, so that starts and ends count). A document's own most frequent n-grams are
compared with each profile: the out-of-place distance adds up how far each n-gram's
rank is from its rank in the profile, at most the profile's length for one that the
profile lacks.

Learning reads documents outside the held-out fold with a text and a language: all
of a language, or about ``most_per_language`` of them by hash of the id.

Defined results: ``und`` with score 0 for a null text or one without a letter, and for
every text if nothing can be learned; ties go to the language first in code-point order.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rolereach.llm.common import fold, text_batches
from rolereach.llm.labelled import sampled, share_below

WORD = re.compile(r"[^\W\d_]+")
#: Words and grams that a worker remembers before it starts anew.
_MEMO, _MOST_PLACES = 300_000, 200_000
#: Words that are taken apart at once.
_AT_ONCE = 2_048


class _Places(dict):
    """A place for each code, given when it is first asked for."""

    def __missing__(self, code: int) -> int:
        self[code] = at = len(self)
        return at


class Grams:
    """N-grams of words as whole numbers: up to three code points of 21 bits each.

    Within a worker each gram met has a place, so a text's counts are one dense sum over
    the places of its words' grams; places never show in a result.
    """

    def __init__(self, longest: int = 3):
        self.longest = longest
        self._reset()

    def _reset(self) -> None:
        self.known, self.place, self.codes = {}, _Places(), np.zeros(0, np.int64)

    def codes_of(self, word: str) -> np.ndarray:
        letters = word.split() if word.isalpha() else "".join(c if c.isalpha() else " " for c in word).split()
        parts = []
        for w in letters:
            c = np.frombuffer(f" {w} ".encode("utf-32-le"), np.uint32).astype(np.int64)
            parts.append(c[1:-1])
            g = c
            for n in range(2, self.longest + 1):
                g = g[:-1] << 21 | c[n - 1 :]
                parts.append(g)
        return np.concatenate(parts) if parts else np.zeros(0, np.int64)

    def _place_of(self, codes: np.ndarray) -> np.ndarray:
        return np.fromiter(map(self.place.__getitem__, codes.tolist()), np.int32, len(codes))

    def _places(self, words: list[str]) -> list[np.ndarray]:
        """The places of each word's grams; words of letters only are taken apart many at once."""
        made = {w: self._place_of(self.codes_of(w)) for w in words if not w.isalpha()}
        plain = [w for w in words if w.isalpha()]
        for at in range(0, len(plain), _AT_ONCE):
            some = plain[at : at + _AT_ONCE]
            places, ends = self._apart(some)
            made.update(zip(some, map(places.__getitem__, map(slice, [0, *ends[:-1]], ends)), strict=True))
        self.known.update((w, p) for w, p in made.items() if len(w) < 48)
        return [made[w] for w in words]

    def _apart(self, words: list[str]) -> tuple[np.ndarray, list[int]]:
        """The places of all words' grams, word by word, and where each word's end."""
        c = np.frombuffer(f" {'  '.join(words)} ".encode("utf-32-le"), np.uint32).astype(np.int64)
        # A row for each position: the grams that start there, as far as they lie within one padded word.
        codes, inside = np.zeros((len(c), self.longest), np.int64), np.zeros((len(c), self.longest), bool)
        blank = c == 32
        codes[:, 0], inside[:, 0] = c, ~blank
        g, one = c, ~(blank[:-1] & blank[1:])
        within = np.ones(len(c), bool)
        for n in range(2, self.longest + 1):
            g = g[:-1] << 21 | c[n - 1 :]
            within = within[:-1] & one[n - 2 :]
            codes[: len(g), n - 1], inside[: len(g), n - 1] = g, within
        size = np.fromiter(map(len, words), np.int64, len(words))
        ends = np.cumsum(size + sum(np.maximum(size + 3 - n, 0) for n in range(2, self.longest + 1)))
        return self._place_of(codes[inside]), ends.tolist()

    def counts(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        """The distinct grams of a text, in no order, and how often each stands in it."""
        if len(self.known) > _MEMO or len(self.place) > _MOST_PLACES:
            self._reset()
        words = Counter(WORD.findall(text.lower()))
        if not words:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        known = self.known.get
        parts = [known(w) for w in words]
        if any(p is None for p in parts):
            fresh = iter(self._places([w for w, p in zip(words, parts, strict=True) if p is None]))
            parts = [next(fresh) if p is None else p for p in parts]
        places = np.concatenate(parts)
        many = np.repeat(np.fromiter(words.values(), np.int64, len(words)), np.fromiter(map(len, parts), np.int64, len(parts)))
        sums = np.bincount(places, weights=many)
        if len(self.codes) < len(self.place):
            self.codes = np.fromiter(self.place, np.int64, len(self.place))
        own = np.flatnonzero(sums)
        return self.codes[own], sums[own].astype(np.int64)


def ranked(codes: np.ndarray, many: np.ndarray, most: int) -> np.ndarray:
    """The most frequent codes, ties by code."""
    if len(codes) > 4 * most:
        floor = np.partition(many, len(many) - most)[len(many) - most]
        keep = many >= floor
        codes, many = codes[keep], many[keep]
    return codes[np.lexsort((codes, -many))[:most]]


class Profiles:
    def __init__(self, ranks: dict[str, list[int]], most: int):
        self.most, self.names = most, sorted(ranks)
        self.codes = np.unique(np.concatenate([np.array(v, np.int64) for v in ranks.values()])) if ranks else np.zeros(0, np.int64)
        self.place = np.full((len(self.codes) + 1, len(self.names)), -1, np.int64)
        for k, name in enumerate(self.names):
            self.place[np.searchsorted(self.codes, ranks[name]), k] = np.arange(len(ranks[name]))

    def best(self, codes: np.ndarray) -> tuple[str, float]:
        """The nearest profile, and how far it is from the worst possible distance (0 to 1)."""
        if not len(codes) or not self.names:
            return "und", 0.0
        at = np.searchsorted(self.codes, codes)
        at[at == len(self.codes)] = 0
        at = np.where(self.codes[at] == codes, at, len(self.codes))
        there = self.place[at]
        far = np.where(there < 0, self.most, np.abs(there - np.arange(len(codes))[:, None])).sum(axis=0)
        k = int(np.argmin(far))
        return self.names[k], float(1 - far[k] / (self.most * len(codes)))


def learn_profiles(docs: DataFrame, most: int = 300, longest: int = 3, most_per_language: int = 5_000, seed: int = 23, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> dict[str, list[int]]:
    """The ranked n-grams of each language of ``docs``; its size is languages x ``most``."""
    text_batches(docs.sparkSession)
    own = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.col(lang_col).alias("lang")).filter(F.col("text").isNotNull() & F.col("lang").isNotNull())
    sizes = {r["lang"]: r["n"] for r in own.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    keep = F.lit(False)
    for lang, share in sampled(sizes, most_per_language).items():
        keep = keep | ((F.col("lang") == lang) & (share_below(F.col("id"), share, seed) if share < 1 else F.lit(True)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grams, sums = Grams(longest), {}
        for b in batches:
            for lang, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                codes, many = grams.counts(text)
                own = sums.setdefault(lang, Counter())
                own.update(dict(zip(codes.tolist(), many.tolist(), strict=True)))
        for lang, own in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(own), pa.string()), pa.array(list(own), pa.int64()), pa.array(list(own.values()), pa.int64())], names=["lang", "gram", "n"])

    counts = own.filter(keep).select("lang", "text").mapInArrow(run, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    order = Window.partitionBy("lang").orderBy(F.col("n").desc(), "gram")
    top = counts.withColumn("r", F.row_number().over(order)).filter(F.col("r") <= most).orderBy("lang", "r").collect()
    out: dict[str, list[int]] = {}
    for r in top:
        out.setdefault(r["lang"], []).append(r["gram"])
    return out


def identify(docs: DataFrame, ranks: dict[str, list[int]], most: int = 300, longest: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows (id, ``lang_pred``, ``score``); one pass, no shuffle."""
    text_batches(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grams, profiles = Grams(longest), Profiles(ranks, most)
        for b in batches:
            made = [profiles.best(ranked(*grams.counts(t or ""), most)) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([m[0] for m in made], pa.string()), pa.array([m[1] for m in made], pa.float64())], names=[id_col, "lang_pred", "score"])

    return docs.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {kind}, lang_pred string, score double")


def predict_languages(docs: DataFrame, modulus: int = 4, held: int = 2, id_col: str = "doc_id", **learning) -> DataFrame:
    """One row per document: id, ``held_out``, ``lang_pred`` and ``score``. A null id is not held out."""
    out = F.coalesce(fold(F.col(id_col), modulus) == held, F.lit(False))
    ranks = learn_profiles(docs.filter(~out), id_col=id_col, **learning)
    return identify(docs, ranks, id_col=id_col).select(id_col, out.alias("held_out"), "lang_pred", "score")
