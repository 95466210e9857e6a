"""Exact token counts at every prefix of a text, by dynamic programming.

For one pre-token the count of prefix j is one more than the count of the prefix
that ends where j's last token starts; the last token is the only one whose arc
leads on from there (``bpe_model``). A text's counts are those of its pieces (a
run of white space and what follows it) on top of each other. One pass gives all
prefixes, so a cut or a budget needs no second encoding.

Defined results: null counts as the empty text (0 tokens); repeated rows and null
ids are counted like any other row; texts of any length are read whole.
"""

from __future__ import annotations

import bisect
from collections.abc import Iterator
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolereach.llm.bpe_model import LONG, MEMO, PIECE, PRETOKEN, SPACE, Memo, MergeAutomaton, automaton
from rolereach.llm.common import text_batches


def piece_table(model: MergeAutomaton, piece: str) -> tuple[int, ...]:
    """Token counts of the prefixes of one piece, by number of characters."""
    lead = len(piece) - len(piece.lstrip(SPACE))
    out = [0]
    if lead:  # a cut inside the white space leaves one pre-token of white space
        # Each character may be several bytes long.
        _, count = model.sweep(piece[:lead].encode())
        at = 0
        for ch in piece[:lead]:
            at += len(ch.encode())
            out.append(count[at])
    done, start = 0, 0
    for word in PRETOKEN.findall(piece):
        data = word.encode()
        _, count = model.sweep(data)
        at = 0
        for k, ch in enumerate(word):
            at += len(ch.encode())
            if start + k + 1 <= lead and start + len(word) > lead or start + len(word) <= lead:
                continue  # counted above
            if len(word) == 3 and word[0] == "'" and word[1:] in ("re", "ve", "ll") and k == 1:
                out.append(done + len(model.path(b"'")) + len(model.path(word[1].encode())))
            else:
                out.append(done + count[at])
        done += count[-1]
        start += len(word)
    return tuple(out)


class PrefixCounter:
    """Prefix tables of the pieces met so far, and of texts on top of them."""

    def __init__(self, model: MergeAutomaton):
        self.model = model
        self.tables, self.totals, self.words = Memo(MEMO // 8), Memo(), Memo(MEMO // 4)

    def table(self, piece: str) -> tuple[int, ...]:
        known = self.tables.get(piece)
        if known is None:
            known = piece_table(self.model, piece)
            if len(piece) < LONG:
                self.tables.put(piece, known)
        return known

    def total(self, piece: str) -> int:
        """The last entry of the piece's table; only that is kept for long."""
        known = self.totals.get(piece)
        if known is None:
            words = PRETOKEN.findall(piece)
            if len(words) == 1:
                known = self.model.sweep(piece.encode())[1][-1]
            else:
                known = 0
                for word in words:
                    n = self.words.get(word)
                    if n is None:
                        n = self.model.sweep(word.encode())[1][-1]
                        if len(word) < LONG:
                            self.words.put(word, n)
                    known += n
            if len(piece) < LONG:
                self.totals.put(piece, known)
        return known

    def steps(self, text: str) -> tuple[list[str], list[int]]:
        """The pieces of a text and the count at the end of each."""
        if not self.model.split or not any(s in text for s in self.model.special):
            pieces = PIECE.findall(text)
            known = self.totals.new.get
            own = [known(p) for p in pieces]
            if None in own:
                own = [self.total(p) if n is None else n for p, n in zip(pieces, own, strict=True)]
            return pieces, list(accumulate(own))
        pieces, counts = [], []
        for k, part in enumerate(self.model.parts(text)):
            for p in [part] if k % 2 else PIECE.findall(part):
                pieces.append(p)
                counts.append(1 if k % 2 else self.total(p))
        return pieces, list(accumulate(counts))

    def count(self, text: str | None) -> int:
        steps = self.steps(text or "")[1]
        return steps[-1] if steps else 0

    def prefix_counts(self, text: str | None) -> np.ndarray:
        """Token count of every prefix ``text[:k]``, k from 0 to its length."""
        text = text or ""
        out, base, ended = [0], 0, ""
        for k, part in enumerate(self.model.parts(text)):
            if k % 2:  # cut inside, a special string is ordinary text that goes on from the part before
                tail = self._ordinary(ended + part[:-1])
                out += [base - self._ordinary(ended)[-1] + n for n in tail[len(ended) + 1 :]]
                base += 1
                out.append(base)
                ended = ""
            else:
                own = self._ordinary(part)
                out += [base + n for n in own[1:]]
                base += own[-1]
                ended = part
        return np.array(out, dtype=np.int64)

    def _ordinary(self, part: str) -> list[int]:
        out, base = [0], 0
        for p in PIECE.findall(part):
            t = self.table(p)
            out += [base + n for n in t[1:]]
            base += t[-1]
        return out

    def fit(self, text: str | None, budget: int) -> int:
        """Characters of the longest prefix of at most ``budget`` tokens."""
        text = text or ""
        pieces, ends = self.steps(text)
        k = bisect.bisect_right(ends, budget)
        if k == len(pieces):
            return len(text)
        head = sum(map(len, pieces[:k]))
        if pieces[k] in self.model.special:
            counts = self.prefix_counts(text)[head : head + len(pieces[k])]
            return head + int(np.flatnonzero(counts <= budget)[-1])
        room = budget - (ends[k - 1] if k else 0)
        return head + max(i for i, n in enumerate(self.table(pieces[k])) if n <= room)


_COUNTERS: dict[str, PrefixCounter] = {}


def _counter(path: str) -> PrefixCounter:
    if path not in _COUNTERS:
        _COUNTERS[path] = PrefixCounter(automaton(path))
    return _COUNTERS[path]


def token_counts(docs: DataFrame, vocabulary: str, budget: int = 1024, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: its bytes, exact tokens, whether they exceed ``budget``, and where to cut.

    Columns: the id, ``n_bytes``, ``n_tokens``, ``over_limit`` and ``fit_chars``
    (characters of the longest prefix within the budget). One pass, no shuffle.
    """
    text_batches(docs.sparkSession)
    kind = docs.schema[id_col].dataType

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = _counter(vocabulary)
        for b in batches:
            tokens, cut = [], []
            for text in b.column(1).to_pylist():
                n = counter.count(text)
                tokens.append(n)
                cut.append(counter.fit(text, budget) if n > budget else len(text or ""))
            yield pa.RecordBatch.from_arrays(
                [b.column(0), b.column(2), pa.array(tokens, pa.int64()), pa.array([n > budget for n in tokens]), pa.array(cut, pa.int64())],
                names=["id", "n_bytes", "n_tokens", "over_limit", "fit_chars"],
            )

    size = F.coalesce(F.octet_length(F.col(text_col)), F.lit(0)).cast("long")
    out = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), size.alias("n_bytes")).mapInArrow(
        run, f"id {kind.simpleString()}, n_bytes long, n_tokens long, over_limit boolean, fit_chars long"
    )
    return out.withColumnRenamed("id", id_col)
