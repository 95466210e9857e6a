"""Brute force on small graphs, in plain Python sets."""

import random


def closure(arcs):
    out = set(arcs)
    while True:
        more = {(a, d) for a, b in out for c, d in out if b == c} - out
        if not more:
            return out
        out |= more


def reduction(arcs):
    t = closure(arcs)
    return {(a, b) for a, b in arcs if not any((a, x) in t and (x, b) in t for x in {y for p in t for y in p})}


def random_dag(rng: random.Random, n: int, p: float):
    order = list(range(n))
    rng.shuffle(order)
    return {(order[i], order[j]) for i in range(n) for j in range(i + 1, n) if rng.random() < p}


def is_closed(arcs, d):
    wide = closure(arcs | d)
    down = lambda v: {v} | {b for a, b in wide if a == v}
    for u, v in d:
        if any(b == v for a, b in arcs - d) and any(a in down(v) for a, _ in d):
            return False
    for u, v in d:
        for x, y in d:
            if (v, x) in wide and any(p in down(v) and (q == x or (q, x) in wide) for p, q in (arcs | d) - d):
                return False
    return closure(d) == d


def lattice(masks):
    """Closure and minimal arcs of strict inclusion."""
    t = {(a, b) for a, m in masks.items() for b, k in masks.items() if m != k and m & k == k and k}
    return t, reduction(t)
