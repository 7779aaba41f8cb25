"""Maximal cliques of a small undirected graph, and groups made of them."""

from __future__ import annotations


def maximal_cliques(edges, min_size: int = 2) -> list[tuple]:
    """Sorted tuples of vertices; branches with a pivot leave out what the pivot's neighbours cover."""
    near: dict = {}
    for a, b in edges:
        if a != b:
            near.setdefault(a, set()).add(b)
            near.setdefault(b, set()).add(a)
    out = []
    work = [(frozenset(), frozenset(near), frozenset())]
    while work:
        r, p, x = work.pop()
        if not p and not x:
            if len(r) >= min_size:
                out.append(tuple(sorted(r)))
            continue
        pivot = max(sorted(p | x), key=lambda v: len(near[v] & p))
        for v in sorted(p - near[pivot]):
            work.append((r | {v}, p & near[v], x & near[v]))
            p, x = p - {v}, x | {v}
    return sorted(out)


def groups(cliques: list[tuple], score: dict, overlap: str = "greedy") -> list[tuple]:
    """Cliques as they are ('keep'), or such that no vertex is in two: larger first, then by mean score, then by ids."""
    if overlap == "keep":
        return cliques

    def mean(c):
        s = [score.get((a, b), score.get((b, a), 0.0)) for i, a in enumerate(c) for b in c[i + 1 :]]
        return sum(s) / len(s) if s else 0.0

    used, out = set(), []
    for c in sorted(cliques, key=lambda c: (-len(c), -round(mean(c), 9), c)):
        left = tuple(v for v in c if v not in used)
        if len(left) == len(c):
            out.append(c)
            used |= set(c)
        elif len(left) >= 2:
            out.append(left)
            used |= set(left)
    return sorted(out)
