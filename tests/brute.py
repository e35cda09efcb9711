"""The question itself, in plain Python: pairs of walks of one length."""

import random


def answers(dp, ep, ip, s):
    """Least set of pairs that holds EP and is closed under one step on both sides; second parts of those that start at s."""
    pairs = set(ep)
    new = set(pairs)
    while new:
        new = {(a, d) for x, y in new for a, b in dp if b == x for c, d in ip if c == y} - pairs
        pairs |= new
    return {y for x, y in pairs if x == s}


def levels(dp, s, h):
    front, out = {s}, []
    for _ in range(h + 1):
        out.append(front)
        front = {b for a, b in dp if a in front}
    return out


def graph(r: random.Random, n: int, m: int, cyclic: bool):
    edges = set()
    for _ in range(m):
        a, b = r.randrange(n), r.randrange(n)
        if not cyclic and a >= b:
            a, b = min(a, b), max(a, b)
            if a == b:
                continue
        edges.add((a, b))
    return sorted(edges)


def cases(seed: int, count: int):
    """(dp, ep, ip) over all four kinds of cyclicity."""
    r = random.Random(seed)
    for k in range(count):
        n = r.randint(2, 9)
        yield graph(r, n, r.randint(0, 14), bool(k & 1)), graph(r, n, r.randint(0, 5), True), graph(r, n, r.randint(0, 14), bool(k & 2))
