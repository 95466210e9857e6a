"""A byte-level merge vocabulary compiled into a deterministic token automaton.

The merges are taken in order. Merge number k joins the tokens a and b to a new
token w = ab. Its gadget changes the automaton over token labels so that it
accepts the tokenizations of the merges so far and no others:

* the state reached by a loses its arc b;
* each state that has an arc a gets an arc w;
* w leads to a copy of the state that b leads to.

A state is therefore named by the token that leads to it and is a copy, made at
time k, of another token's state, less the arcs that later merges took away.
Arc w exists where arc a existed at time k. So the compiled gadgets are four
tables (left part, right part, birth time, time at which a state lost an arc), and
one entry of the transition table is settled by following the copies back; it is
kept once settled. Every prefix of a word has exactly one accepted path, so a
sweep over the word never backtracks: it holds the one state of each prefix, and
the path is read back from the states.
"""

from __future__ import annotations

import functools
import json
import re

import regex

#: Unicode white space, fixed values.
SPACE = "\t\n\x0b\x0c\r \x85\xa0\u1680\u2000\u2001\u2002\u2003\u2004\u2005\u2006\u2007\u2008\u2009\u200a\u2028\u2029\u202f\u205f\u3000"
#: A run of white space and the run of other characters after it. White space
#: after another character always starts a new pre-token, so each piece is split alone.
PIECE = re.compile(f"[{SPACE}]*[^{SPACE}]+|[{SPACE}]+")
#: The pre-token pattern of the vocabulary (a fixed value), white space spelled out.
PRETOKEN = regex.compile(rf"'s|'t|'re|'ve|'m|'ll|'d| ?\p{{L}}+| ?\p{{N}}+| ?[^{SPACE}\p{{L}}\p{{N}}]+|[{SPACE}]+(?![^{SPACE}])|[{SPACE}]+")

#: Entries of a worker's memo before its older half is forgotten.
MEMO = 300_000
#: Longer pieces are not remembered.
LONG = 64


class Memo:
    """What was found for recent texts: two generations, the older one dropped when the newer is full."""

    def __init__(self, most: int = MEMO):
        self.most, self.new, self.old = most, {}, {}

    def get(self, key):
        found = self.new.get(key)
        if found is None:
            found = self.old.get(key)
            if found is not None:
                self.put(key, found)
        return found

    def put(self, key, value) -> None:
        if len(self.new) >= self.most:
            self.old, self.new = self.new, {}
        self.new[key] = value


def _byte_alphabet() -> dict[str, int]:
    """The printable stand-in of each byte: itself if printable, else 256 onwards in order."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class MergeAutomaton:
    """See the module's text. ``labels[t]`` are the bytes that arc t emits."""

    def __init__(self, spec: dict):
        back = _byte_alphabet()
        model = spec["model"]
        raw = {t: bytes(back[c] for c in t) for t in model["vocab"]}
        size = max([*model["vocab"].values(), *(t["id"] for t in spec["added_tokens"])]) + 1
        self.labels: list[bytes] = [b""] * size
        self.arc: dict[bytes, int] = {}
        for t, i in model["vocab"].items():
            self.labels[i] = raw[t]
        self.left, self.right, self.born = [-1] * size, [-1] * size, [-1] * size
        self.lost: dict[int, int] = {}
        self.size = size
        for t, i in model["vocab"].items():
            if len(raw[t]) == 1:
                self.arc[raw[t]] = i
        for k, merge in enumerate(model["merges"]):
            a, b = merge if isinstance(merge, list) else merge.split(" ")
            self._gadget(k, model["vocab"][a], model["vocab"][b], model["vocab"][a + b])
        # Byte-by-byte walk of the labels: -1 marks a proper prefix of a label.
        self.walk: dict[bytes, int] = {}
        for label, t in self.arc.items():
            for n in range(1, len(label)):
                self.walk.setdefault(label[:n], -1)
            self.walk[label] = t
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        for s, i in self.special.items():
            self.labels[i] = s.encode()
        self.split = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self.delta: dict[int, bool] = {}
        self.paths = Memo(MEMO // 4)

    def _gadget(self, k: int, a: int, b: int, w: int) -> None:
        self.lost[a * self.size + b] = k
        self.left[w], self.right[w], self.born[w] = a, b, k
        self.arc[self.labels[w]] = w

    def leads(self, x: int, y: int) -> bool:
        """Whether the state that token x leads to has an arc y."""
        key = x * self.size + y
        known = self.delta.get(key)
        if known is None:
            if len(self.delta) > 2 * MEMO:
                self.delta.clear()
            known = self.delta[key] = self._settle(x, y)
        return known

    def _settle(self, x: int, y: int) -> bool:
        until, closed = len(self.left) + 1_000_000, False
        born, lost, size = self.born, self.lost, self.size
        while True:
            k = lost.get(x * size + y)
            if k is not None and (k < until or closed and k == until):
                return False
            bx, by = born[x], born[y]
            if bx < 0 and by < 0:
                return True
            if bx >= by:  # state x is a copy of its right part's state, made before its own merge took an arc
                until, closed = bx, False
                if bx == by:
                    y = self.left[y]
                x = self.right[x]
            else:  # arc y came where its left part was an arc, after its own merge took one
                until, closed = by, True
                y = self.left[y]

    def sweep(self, word: bytes) -> tuple[list[int], list[int]]:
        """The last token and the token count of every prefix of one pre-token."""
        n = len(word)
        last, count = [-1] * (n + 1), [0] * (n + 1)
        walk, settled, size = self.walk.get, self.delta.get, self.size
        for i in range(n):
            x, c = last[i], count[i] + 1
            row = x * size
            for j in range(i + 1, n + 1):
                t = walk(word[i:j])
                if t is None:
                    break
                if t >= 0 and last[j] < 0:
                    if x >= 0:
                        ok = settled(row + t)
                        if ok is None:
                            ok = self.leads(x, t)
                        if not ok:
                            continue
                    last[j], count[j] = t, c
        return last, count

    def path(self, word: bytes) -> tuple[int, ...]:
        """The arcs of the accepted path of one pre-token, read back from the sweep's last tokens.

        The start state has every arc, so a word that is a label is one arc.
        """
        whole = self.walk.get(word, -1)
        if whole >= 0:
            return (whole,)
        last, _ = self.sweep(word)
        out, at = [], len(word)
        while at:
            out.append(last[at])
            at -= len(self.labels[last[at]])
        return tuple(reversed(out))

    def piece(self, text: str) -> tuple[int, ...]:
        words = PRETOKEN.findall(text)
        if len(words) == 1:
            return self.path(text.encode())
        out: tuple[int, ...] = ()
        for word in words:
            known = self.paths.get(word)
            if known is None:
                known = self.path(word.encode())
                if len(word) < LONG:
                    self.paths.put(word, known)
            out += known
        return out

    def parts(self, text: str) -> list[str]:
        """Ordinary text and special strings in turn, the former at even places."""
        return self.split.split(text) if self.split and any(s in text for s in self.special) else [text]


@functools.lru_cache(maxsize=2)
def automaton(path: str) -> MergeAutomaton:
    with open(path, encoding="utf-8") as f:
        return MergeAutomaton(json.load(f))
