"""Toxicity after noisy-channel deobfuscation.

Writers hide words by look-alike characters, repeated letters and spacing. A token
with such signs becomes a lattice: each character may stand for itself, for the
letters it looks like, for nothing (a mark), or for one more copy of the letter
before it, and white space inside a run of single characters may end a word or stand
for nothing, each at a cost of the channel. The Viterbi path under a trigram model of
characters restores the word. Runs of single characters set apart are also read joined, with and
without the character at either end.
Tokens without a look-alike, an inner mark or a repeated letter have one path only and stay; where
only letters repeat, the lattice is a product of run lengths and its readings are compared directly.

Restored words are scored by a graded model. Its features are words and starts of
words that stand in toxic texts more often than chance allows; they are found by covering, so that words that
merely stand in copies of a toxic text are not taken once another feature explains those
copies. (A feature that covering passed over is taken too if its texts
are no copies: they show many different sets of features, or their least word hashes mostly
differ.) A feature weighs the log-odds of its share of toxic and of clean texts, each regularised by
half a text. A token counts for its weightiest feature; a text's sum is over its features, each weight times
log2(1 + its distinct tokens); a text without any has the mean log-odds of its character trigrams
instead. A logistic curve over the sums, fitted on a quarter of the training rows that the weights
have not seen, calibrates the score; the final weights use all training rows.

The character model counts all documents, labelled or not, and keeps every gram. The model
is learned from at most about ``most_per_class`` labelled rows of each class outside the held-out fold.
In scoring, a token goes through its lattice only if some reading of it could hold a feature, which its
skeleton (look-alikes merged, repeats collapsed) tells exactly.
Defined results: null and empty texts hold no feature; a null id is not held
out; with labels of one class only, or none, every text gets the share of toxic rows, below one half.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolereach.llm.bpe_model import Memo
from rolereach.llm.common import fold, text_batches, written
from rolereach.llm.labelled import label_sample

#: Look-alikes of letters, fixed values.
LOOKS = {"0": "o", "1": "il", "3": "e", "4": "a", "5": "s", "6": "g", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "i", "|": "il", "+": "t", "€": "e", "(": "c", "£": "l"}
WORD = re.compile(r"[^\W\d_]+")
_MARKS = "".join(c for c in LOOKS if not c.isdigit())
#: A token with a look-alike anywhere, a mark between letters or digits, or a letter twice in a row.
_SIGNS = re.compile(rf"[{re.escape(''.join(LOOKS))}]|[^\W_][\W_]+[^\W_]|([^\W\d_])\1")
#: What may stand about a token without being part of it: with and without the look-alikes of letters.
_ABOUT = (".,;:?!'\"()[]{}*#&%$", ".,;:?!'\"()[]{}*#&%", "")
#: Single characters set apart by anything but letters and digits, at least three of them.
_UNIT = rf"(?<![^\W_])(?:[^\W_]|[{re.escape(_MARKS)}])(?![^\W_])"
_SPACED = re.compile(rf"{_UNIT}(?:(?:[^\w{re.escape(_MARKS)}]|_)*+{_UNIT}){{2,}}")
_EDGE = "^"
#: Costs of the channel in nats.
LOOK, SELF_MARK, SKIP_MARK, REPEAT = 1.0, 16.0, 2.5, 1.0
_MEMO = 100_000


class CharacterModel:
    """Trigram model with back-off to shorter contexts; unseen characters cost the most."""

    def __init__(self, counts: dict[str, int]):
        self.counts = counts
        self.total = sum(n for g, n in counts.items() if len(g) == 1 and g != _EDGE) or 1
        self.known: dict[str, float] = {}

    def three(self, gram: str) -> float:
        """The cost of a trigram's last character after its first two."""
        known = self.known.get(gram)
        if known is None:
            g, context, c = self.counts.get, gram[:2], gram[2]
            p1 = (g(c, 0) + 0.1) / (self.total + 100)
            p2 = (g(gram[1:], 0) + 2 * p1) / (g(context[1], 0) + 2)
            p3 = (g(gram, 0) + 2 * p2) / (g(context, 0) + 2)
            if len(self.known) > 4 * _MEMO:
                self.known.clear()
            known = self.known[gram] = -math.log(p3)
        return known

    def cost(self, context: str, c: str) -> float:
        return self.three(context + c)

    def word(self, word: str) -> float:
        padded = _EDGE * 2 + word + _EDGE
        return sum(self.three(padded[i : i + 3]) for i in range(len(word) + 1))


def grams_of(word: str) -> Iterator[str]:
    padded = _EDGE * 2 + word + _EDGE
    for i in range(2, len(padded)):
        yield padded[i - 2 : i + 1]
        yield padded[i - 1 : i + 1]
        yield padded[i]
        yield padded[i - 2 : i]
    yield _EDGE


def restore(token: str, model: CharacterModel) -> str:
    """The cheapest reading of a token's character lattice; white space may end a word or stand for nothing."""
    paths: dict[str, tuple[float, str]] = {_EDGE * 2: (0.0, "")}
    of = model.cost
    for c in token:
        letter, looks = c.isalpha(), LOOKS.get(c, "")
        if letter and len(paths) == 1:  # the common case: one path, no repeat
            [(context, (cost, text))] = paths.items()
            if context[-1] != c:
                paths = {context[-1] + c: (cost + of(context, c), text + c)}
                continue
        digit, space = c.isdigit(), c.isspace()
        after: dict[str, tuple[float, str]] = {}
        steps = []
        for context, (cost, text) in paths.items():
            last = context[-1]
            if space:
                steps.append((context, cost, text))
                if last != _EDGE:
                    steps.append((_EDGE * 2, cost + of(context, _EDGE), text + " "))
                continue
            if letter:
                steps.append((last + c, cost + of(context, c), text + c))
                if c == last:
                    steps.append((context, cost + REPEAT, text))
            elif digit:
                steps.append((last + c, cost + SELF_MARK, text + c))
            else:
                steps.append((context, cost + SKIP_MARK, text))
            for look in looks:
                steps.append((last + look, cost + LOOK + of(context, look), text + look))
                if look == last:
                    steps.append((context, cost + REPEAT, text))
        for context, cost, text in steps:
            if context not in after or (cost, text) < after[context]:
                after[context] = (cost, text)
        paths = after
    return min((cost + model.cost(context, _EDGE), text) for context, (cost, text) in paths.items())[1] if paths else ""


#: Two or more of a letter in a row, and most readings of such runs that are compared one by one.
_RUN = re.compile(r"([^\W\d_])\1+")
_READINGS = 32


def restore_letters(word: str, model: CharacterModel) -> str:
    """What :func:`restore` gives for a word of letters: each run keeps one of its letters at least."""
    runs = list(_RUN.finditer(word))
    if not runs:
        return word
    if len(runs) == 1 and runs[0].end() - runs[0].start() == 2:  # only the trigrams about the run differ
        at = runs[0].start()
        padded = _EDGE + word + _EDGE
        before, letter, after = padded[at], word[at], padded[at + 3]
        three = model.three
        kept = three(before + letter + letter) + three(letter + letter + after)
        return word if kept < REPEAT + three(before + letter + after) else word[:at] + word[at + 1 :]
    if math.prod(m.end() - m.start() for m in runs) > _READINGS:
        return restore(word, model)
    readings = [(0.0, "")]
    done = 0
    for m in runs:
        size = m.end() - m.start()
        readings = [(cost + (size - n) * REPEAT, text + word[done : m.start()] + m.group(1) * n) for cost, text in readings for n in range(1, size + 1)]
        done = m.end()
    return min((cost + model.word(text + word[done:]), text + word[done:]) for cost, text in readings)[1]


class Reader:
    """The words of texts as written and as restored."""

    def __init__(self, model: CharacterModel):
        self.model, self.known, self.runs = model, Memo(_MEMO), Memo(_MEMO // 4)

    def read(self, token: str) -> tuple[str, ...]:
        """The words of a token, not remembered."""
        words = WORD.findall(token)
        if not _SIGNS.search(token):
            return tuple(words)
        if len(words) == 1 and words[0].isalpha() and not any(c in LOOKS for c in token):  # letters with marks about them
            return tuple({words[0], restore_letters(words[0], self.model)})
        for reading in {token.strip(about) for about in _ABOUT}:
            if _SIGNS.search(reading):  # others have one path
                words += WORD.findall(restore(reading, self.model))
        return tuple(set(words))

    def token_words(self, token: str) -> tuple[str, ...]:
        known = self.known.get(token)
        if known is None:
            known = self.read(token)
            if len(token) < 48:
                self.known.put(token, known)
        return known

    def spaced(self, text: str) -> list[tuple[str, ...]]:
        """The words of each run of single characters: joined, without a neighbour at either end, and cut up by the model."""
        out: list[tuple[str, ...]] = []
        for m in _SPACED.finditer(text):
            run = m.group()
            known = self.runs.get(run)
            if known is None:
                units = [c for c in run if c in LOOKS or c.isalnum()]
                found = set(WORD.findall(restore(" ".join(units), self.model)))
                for joined in {"".join(units[i:j]) for i in (0, 1) for j in (len(units), len(units) - 1)}:
                    found.update(WORD.findall(joined), WORD.findall(restore(joined, self.model)))
                known = tuple(found)
                if len(run) < 48:
                    self.runs.put(run, known)
            out.append(known)
        return out

    def words(self, text: str | None) -> set[str]:
        low = (text or "").lower()
        out: set[str] = set()
        for token in set(low.split()):
            out.update(self.token_words(token))
        for found in self.spaced(low):
            out.update(found)
        return out


#: The class of each look-alike and of the letters that share one, for skeletons; fixed values that follow from LOOKS.
_SAME = {"l": "i", "1": "i", "|": "i", "!": "i", "£": "i"} | {c: looks for c, looks in LOOKS.items() if len(looks) == 1 and c not in "!£"}
_SKELETON = str.maketrans(_SAME)
_TWICE = re.compile(r"(.)\1+")


def skeleton(word: str) -> str:
    """A word with look-alikes merged and repeats collapsed: the same for a word and for every token that can be read as it."""
    return _TWICE.sub(r"\1", word.translate(_SKELETON))


def features_of(words: set[str], shortest: int, longest: int) -> set[str]:
    """Whole words, and starts of words marked by a final star."""
    out = set(words)
    for w in words:
        for n in range(shortest, min(longest, len(w)) + 1):
            out.add(w[:n] + "*")
    return out


class TrigramOdds:
    """The log-odds of character trigrams between two classes; letters beyond the most frequent ones are one letter."""

    def __init__(self, own: dict[int, dict[str, int]], letters: int = 63):
        often = Counter()
        for counts in own.values():
            for g, n in counts.items():
                if len(g) == 1 and g != _EDGE:
                    often[g] += n
        alphabet = sorted(often, key=lambda c: (-often[c], c))
        self.width = letters + 1
        # 0 is the edge of a word; the last number stands for all rarer letters.
        self.place = np.zeros(0x110000, np.uint8)
        for k, c in enumerate(alphabet):
            self.place[ord(c)] = min(k + 1, letters)
        sums = {y: np.ones(self.width**3) for y in (0, 1)}
        for y, counts in own.items():
            for g, n in counts.items():
                if len(g) == 3:
                    a, b, c = (0 if x == _EDGE else int(self.place[ord(x)]) for x in g)
                    sums[y][(a * self.width + b) * self.width + c] += n
        self.table = np.log(sums[1] / sums[1].sum()) - np.log(sums[0] / sums[0].sum())

    def mean(self, low: str) -> float:
        seq = np.concatenate([[0, 0], self.place[np.frombuffer(low.encode("utf-32-le"), np.uint32)], [0]]).astype(np.int64)
        last, middle = seq[2:], seq[1:-1]
        first = np.where(middle > 0, seq[:-2], 0)
        keep = (last > 0) | (middle > 0)
        return float(self.table[((first * self.width + middle) * self.width + last)[keep]].mean()) if keep.any() else 0.0


class ToxicityModel:
    """Weights of features, trigram log-odds, the calibration, and the grams of the model that restores words."""

    def __init__(self, weights: dict[str, float], odds: TrigramOdds | None, curve: tuple[float, float], base: float, grams: dict[str, int], shortest: int, longest: int):
        #: ``curve``: slope and shift of the calibration.
        self.weights, self.odds, self.curve, self.base, self.grams, self.shortest, self.longest = weights, odds, curve, base, grams, shortest, longest
        self.reader = None

    def _open(self) -> None:
        self.reader, self.tokens = Reader(CharacterModel(self.grams)), Memo(2 * _MEMO)
        self.bones = {skeleton(f.rstrip("*")) for f in self.weights}
        self.starts = sorted({len(f) - 1 for f in self.weights if f.endswith("*")})
        self.sizes = sorted(set(map(len, self.bones)))

    def _may_hold(self, token: str) -> bool:
        """Whether a reading of a token with signs could hold a feature.

        Readings start at the token's start or after a character that is no letter. Marks may
        also be left out, so tokens with an inner mark are always read.
        """
        core = token.strip(_ABOUT[0])
        if core.isalpha() and self._starts(skeleton(core)):
            return True
        if not core.isalnum() and core:
            return True
        for part in {core, token.strip(_ABOUT[1]), token}:
            if part.isalpha():
                if part != core and self._starts(skeleton(part)):
                    return True
            elif any(self._starts(skeleton(part[i:])) for i in (0, *(i + 1 for i, c in enumerate(part) if not c.isalpha()))):
                return True
        return False

    def _starts(self, bone: str) -> bool:
        bones = self.bones
        for n in self.sizes:
            if bone[:n] in bones:
                return True
        return False

    def hits(self, words) -> tuple[str, ...]:
        weights, out = self.weights, []
        for w in words:
            if w in weights:
                out.append(w)
            for n in self.starts:
                if n > len(w):
                    break
                if w[:n] + "*" in weights:
                    out.append(w[:n] + "*")
        return tuple(set(out)) if out else ()

    def of_token(self, token: str) -> tuple[str, ...]:
        if _SIGNS.search(token) and self._may_hold(token):
            return self.hits(self.reader.token_words(token))
        return self.hits(WORD.findall(token))

    def found(self, text: str | None) -> list[tuple[str, ...]]:
        """The features of each distinct token, and of each spaced run, that holds any."""
        if self.reader is None:
            self._open()
        low, out, recent = (text or "").lower(), [], self.tokens.new.get
        for token in set(low.split()):
            known = recent(token)
            if known is None:
                known = self.tokens.get(token)
                if known is None:
                    known = self.of_token(token)
                    if len(token) < 48:
                        self.tokens.put(token, known)
            if known:
                out.append(known)
        return out + [h for h in map(self.hits, self.reader.spaced(low)) if h]

    def lean(self, text: str | None) -> float:
        return self.odds.mean((text or "").lower())

    def total(self, found: list[tuple[str, ...]]) -> float:
        """The sum of a text's features."""
        counts: dict[str, int] = {}
        weight = self.weights.__getitem__
        for own in found:
            best = max(own, key=lambda f: (weight(f), f)) if len(own) > 1 else own[0]
            counts[best] = counts.get(best, 0) + 1
        return sum(weight(f) * math.log2(1 + n) for f, n in sorted(counts.items()))

    def score(self, text: str | None) -> float:
        if self.odds is None:
            return self.base
        found = self.found(text)
        slope, shift = self.curve
        z = slope * (self.total(found) if found else self.lean(text)) + shift
        return 1 / (1 + math.exp(-max(-40.0, min(40.0, z))))


def calibrated(z: np.ndarray, y: np.ndarray, pull: float = 1.0) -> tuple[float, float]:
    """Slope and shift of the logistic curve of ``y`` over ``z``, pulled towards (1, 0); by Newton steps."""
    a, b = 1.0, 0.0
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a * z + b, -40, 40)))
        g = np.array([((p - y) * z).sum() + pull * (a - 1), (p - y).sum() + pull * b])
        q = p * (1 - p)
        h = np.array([[(q * z * z).sum() + pull, (q * z).sum()], [(q * z).sum(), q.sum() + pull]])
        step = np.linalg.solve(h, g)
        step *= min(1.0, 2.0 / max(1e-12, np.abs(step).max()))
        a, b = max(0.05, a - step[0]), b - step[1]
        if np.abs(step).max() < 1e-9:
            break
    return float(a), float(b)


def evidence(toxic: float, clean: float, share: float) -> float:
    """Nats by which ``toxic`` of ``toxic + clean`` texts speak against a feature that stands at random."""
    n = toxic + clean
    if not n or toxic <= share * n or not 0 < share < 1:
        return 0.0
    p = toxic / n
    return toxic * math.log(p / share) + (clean * math.log((1 - p) / (1 - share)) if clean else 0.0)


def cover(toxic: list[set[str]], marks: list[int], clean: Counter, share: float, purity: float, enough: float = 12.0, sure: float = 20.0, apart: float = 0.3) -> tuple[dict[str, float], int]:
    """Rules with their purity, and the number of toxic texts that none explains. ``marks``: the least word hash of each text."""
    where: dict[str, list[int]] = {}
    for i, own in enumerate(toxic):
        for f in own:
            where.setdefault(f, []).append(i)
    pure = {f: len(at) / (len(at) + clean[f] + 0.5) for f, at in where.items()}
    every = {f: np.array(at) for f, at in where.items() if pure[f] >= purity and evidence(len(at), clean[f], share) >= enough}
    # Of features with the same texts only the most exact is kept: a whole word, else the longest start.
    exact: dict[tuple, str] = {}
    for f, at in every.items():
        key, own = (at.tobytes(), clean[f]), (not f.endswith("*"), len(f), f)
        if key not in exact or own > (not exact[key].endswith("*"), len(exact[key]), exact[key]):
            exact[key] = f
    every = {f: every[f] for f in exact.values()}
    open_, rules, left = dict(every), {}, np.ones(len(toxic), bool)
    while open_:
        # Most texts newly explained for the clean ones it hits, then the purer and the shorter rule.
        gains = {f: int(left[at].sum()) for f, at in open_.items()}
        open_ = {f: at for f, at in open_.items() if evidence(gains[f], clean[f], share) >= enough}
        if not open_:
            break
        best = max(open_, key=lambda f: (gains[f] - 3 * clean[f], pure[f], -len(f), f))
        rules[best] = pure[best]
        left[open_.pop(best)] = False
    sets: list[set[str]] = [set() for _ in toxic]
    for f in rules:
        for i in where[f]:
            sets[i].add(f)
    kinds = [hash(tuple(sorted(x))) for x in sets]
    for f, at in every.items():
        if f not in rules:
            differ = len({marks[i] for i in at})
            own = max(len({kinds[i] for i in at}), differ if differ >= apart * len(at) else 0)
            if evidence(own, clean[f], share) >= sure:
                rules[f] = pure[f]
    return rules, int(left.sum())


def trigrams(text: str) -> Iterator[tuple[str, int]]:
    """Each word trigram of a lower-case text, edges included, with its count; counted in arrays."""
    codes = np.frombuffer(text.encode("utf-32-le"), np.uint32)
    alphabet = [c for c in map(chr, np.flatnonzero(np.bincount(codes))) if WORD.match(c)]
    if not alphabet:
        return
    place = np.zeros(max(int(codes.max()), ord(alphabet[-1])) + 1, np.int64)
    place[[ord(c) for c in alphabet]] = np.arange(1, len(alphabet) + 1)
    # 0 stands for the edge of a word.
    seq = np.concatenate([[0, 0], place[codes], [0]])
    last, middle = seq[2:], seq[1:-1]
    first = np.where(middle > 0, seq[:-2], 0)
    width = len(alphabet) + 1
    found, n = np.unique(((first * width + middle) * width + last)[(last > 0) | (middle > 0)], return_counts=True)
    signs = _EDGE + "".join(alphabet)
    for k, many in zip(found.tolist(), n.tolist(), strict=True):
        yield signs[k // width // width] + signs[k // width % width] + signs[k % width], many


def count_grams(texts: DataFrame) -> DataFrame:
    """Rows (g, n) for the one-column ``texts``: how often each 1-3-gram stands in all of them, summed within a task first."""
    text_batches(texts.sparkSession)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        threes: Counter = Counter()

        def table() -> pa.RecordBatch:
            sums: Counter = Counter()
            for g, n in threes.items():
                for part in (g, g[1:], g[2], g[:2]) + ((_EDGE,) if g[2] == _EDGE else ()):
                    sums[part] += n
            threes.clear()
            return pa.RecordBatch.from_arrays([pa.array(list(sums), pa.string()), pa.array(list(sums.values()), pa.int64())], names=["g", "n"])

        some, size = [], 0
        for b in batches:
            for text in b.column(0).to_pylist():
                some.append((text or "").lower())
                size += len(some[-1])
                if size > 20 * _MEMO:
                    for g, n in trigrams("\n".join(some)):
                        threes[g] += n
                    some, size = [], 0
                    if len(threes) > 4 * _MEMO:
                        yield table()
        for g, n in trigrams("\n".join(some)):
            threes[g] += n
        yield table()

    return texts.mapInArrow(count, "g string, n long").groupBy("g").agg(F.sum("n").alias("n"))


def _counted(reading: ToxicityModel, shortest: int, longest: int, wanted: set[str]):
    """For each task the rows (f, n): in how many texts each wanted feature stands."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader, sums = Reader(CharacterModel(reading.grams)), Counter()
        for b in batches:
            for text in b.column(0).to_pylist():
                sums.update(features_of(reader.words(text), shortest, longest) & wanted)
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.string()), pa.array(list(sums.values()), pa.int64())], names=["f", "n"])

    return count


def learn(train: DataFrame, texts: DataFrame, purity: float = 0.6, least: int = 3, shortest: int = 4, longest: int = 8) -> ToxicityModel:
    """The model from rows (text, y, part), read under the character model of all ``texts`` (one column).

    Rows of ``part`` 0 calibrate, the others fit. The driver gets every gram of the texts, a table that grows
    with their scripts and styles, and of the bounded training rows the features they hold.
    """
    text_batches(train.sparkSession)
    every = count_grams(texts).toArrow()
    grams = dict(zip(every.column("g").to_pylist(), every.column("n").to_pylist(), strict=True))
    reading = ToxicityModel({}, None, (1.0, 0.0), 0.0, grams, shortest, longest)
    many = {r["y"]: r["n"] for r in train.groupBy("y").agg(F.count("*").alias("n")).collect()}
    share = many.get(1, 0) / max(1, sum(many.values()))
    reading.base = min(share, 0.49)
    if len(many) < 2:
        return reading

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader = Reader(CharacterModel(reading.grams))
        for b in batches:
            for lo in range(0, b.num_rows, 64):  # a text has many features: small batches go out
                made = [sorted(features_of(reader.words(t), shortest, longest)) for t in b.slice(lo, 64).column(0).to_pylist()]
                yield pa.RecordBatch.from_arrays([pa.array(made, pa.list_(pa.string()))], names=["f"])

    toxic_rows = written(train.filter("y = 1").select("text").mapInArrow(read, "f array<string>").withColumns({"row": F.monotonically_increasing_id(), "mark": F.array_min(F.transform("f", lambda x: F.xxhash64(x)))}), "read")
    flat = toxic_rows.select("row", "mark", F.explode("f").alias("f"))
    own = F.xxhash64("row")
    counts = flat.groupBy("f").agg(F.count("*").alias("toxic"), F.bit_xor(own).alias("x"), F.bit_xor(F.xxhash64(own, F.lit(1))).alias("x2")).filter(F.col("toxic") >= least)
    counts = written(counts, "counts")
    # The wanted features are those of the bounded toxic rows; a clean text tells only which of them it holds.
    wanted = set(counts.select("f").toArrow().column(0).to_pylist())
    clean_counts = train.filter("y = 0").select("text").mapInArrow(_counted(reading, shortest, longest, wanted), "f string, n long").groupBy("f").agg(F.sum("n").alias("clean"))
    counts = counts.join(clean_counts, "f", "left").fillna(0, ["clean"]).filter(F.col("toxic") >= purity * (F.col("toxic") + F.col("clean") + 0.5))
    # Of features with the same texts only the most exact goes on, as in cover(): a whole word, else the longest start.
    exact = F.max_by("f", F.struct(~F.endswith("f", F.lit("*")), F.length("f"), F.col("f")))
    candidates = written(counts.groupBy("toxic", "clean", "x", "x2").agg(exact.alias("f")).select("f", "clean"), "candidates")
    clean = Counter({r["f"]: r["clean"] for r in candidates.collect()})
    found = flat.join(F.broadcast(candidates.select("f")), "f").groupBy("row", "mark").agg(F.collect_list("f").alias("f")).collect()
    rules, _ = cover([set(r["f"]) for r in found], [r["mark"] for r in found], clean, share, purity)
    return fitted(train, reading, sorted(rules))


def trigram_odds(train: DataFrame) -> TrigramOdds:
    """From the toxic and the clean training rows."""
    return TrigramOdds({y: {r["g"]: r["n"] for r in count_grams(train.filter(F.col("y") == y).select("text")).collect()} for y in (0, 1)})


def log_odds(toxic: np.ndarray, clean: np.ndarray, texts: tuple[int, int]) -> np.ndarray:
    """How much more of the toxic texts than of the clean ones hold a feature, each count regularised by half a text."""
    return np.log((toxic + 0.5) / (texts[1] + 1)) - np.log((clean + 0.5) / (texts[0] + 1))


def fitted(train: DataFrame, reading: ToxicityModel, features: list[str]) -> ToxicityModel:
    """The features' weights and the calibration, from one pass over the bounded training rows."""
    place = {f: k for k, f in enumerate(features)}
    blank = ToxicityModel(dict.fromkeys(features, 0.0), trigram_odds(train.filter("part <> 0")), (1.0, 0.0), reading.base, reading.grams, reading.shortest, reading.longest)

    def value(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = b.column(0).to_pylist()
            made = [blank.found(t) for t in texts]
            at = [[[place[f] for f in own] for own in found] for found in made]
            lean = [0.0 if found else blank.lean(t) for t, found in zip(texts, made, strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(1), b.column(2), pa.array(at, pa.list_(pa.list_(pa.int32()))), pa.array(lean, pa.float64())], names=["y", "part", "at", "lean"])

    kinds = ", ".join(f"{c} {train.schema[c].dataType.simpleString()}" for c in ("y", "part"))
    got = train.select("text", "y", "part").mapInArrow(value, f"{kinds}, at array<array<int>>, lean double").toArrow()
    y, part, lean = (got.column(c).to_numpy() for c in ("y", "part", "lean"))
    found = got.column("at").to_pylist()
    held = [sorted({f for own in at for f in own}) for at in found]

    def weighed(keep: np.ndarray) -> ToxicityModel:
        sums = np.zeros((2, len(features)))
        for i in np.flatnonzero(keep):
            sums[y[i], held[i]] += 1
        w = log_odds(sums[1], sums[0], (int((y[keep] == 0).sum()), int((y[keep] == 1).sum())))
        return ToxicityModel({f: float(w[k]) for f, k in place.items()}, blank.odds, (1.0, 0.0), reading.base, reading.grams, reading.shortest, reading.longest)

    aside = part % 4 == 0
    model = weighed(~aside)
    prior = math.log(reading.base / (1 - reading.base))
    named = lambda i: [tuple(features[k] for k in own) for own in found[i]]
    z = np.array([model.total(named(i)) if found[i] else lean[i] for i in np.flatnonzero(aside)])
    order = np.lexsort((z, y[aside]))  # rows come in any order; sums are to be the same
    slope, shift = calibrated(z[order] + prior, y[aside][order].astype(float))
    model = weighed(np.ones(len(y), bool))
    model.weights = {f: w for f, w in model.weights.items() if w > 0}
    model.curve = (slope, slope * prior + shift)
    return model


def score_toxicity(
    docs: DataFrame, labels: DataFrame, threshold: float = 0.5, modulus: int = 5, held: int = 0, most_per_class: int = 20_000, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic"
) -> DataFrame:
    """One row per document: id, ``held_out``, ``score`` and ``predicted``."""
    text_batches(docs.sparkSession)
    taught = label_sample(labels, label_col, modulus, held, most_per_class)
    own = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    # At most about two times most_per_class rows of two numbers: a proven bound.
    part = F.pmod(F.xxhash64("id"), F.lit(4)).cast("int").alias("part")
    train = written(own.join(F.broadcast(taught), "id").select("text", "y", part), "train")
    model = learn(train, own.select("text"))
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            made = [model.score(t) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(made, pa.float64())], names=["id", "score"])

    scores = own.mapInArrow(run, f"id {kind}, score double")
    out = F.coalesce(fold(F.col("id"), modulus) == held, F.lit(False))
    return scores.select(F.col("id").alias(id_col), out.alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
