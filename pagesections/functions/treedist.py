"""Edit distances of tag trees and forests; a tree is (tag, (tree, ...))."""

from __future__ import annotations

from collections import Counter
from functools import lru_cache


def tree_size(t: tuple) -> int:
    return 1 + sum(map(tree_size, t[1]))


def preorder(t: tuple) -> list[str]:
    return [t[0], *(x for k in t[1] for x in preorder(k))]


def _flat(t: tuple) -> tuple[list[str], list[int]]:
    """Postorder tags and, of each node, the index of its leftmost leaf."""
    tags, left = [], []

    def walk(n):
        first = None
        for k in n[1]:
            f = walk(k)
            first = f if first is None else first
        tags.append(n[0])
        left.append(len(tags) - 1 if first is None else first)
        return left[-1]

    walk(t)
    return tags, left


@lru_cache(maxsize=200_000)
def ordered_edits(a: tuple, b: tuple) -> int:
    """Fewest insertions, deletions and renamings of nodes that turn ordered tree a into b."""
    if a == b:
        return 0
    ta, la = _flat(a)
    tb, lb = _flat(b)
    keys = lambda left: sorted({v: i for i, v in enumerate(left)}.values())
    cost = [[0] * len(tb) for _ in ta]
    for i in keys(la):
        for j in keys(lb):
            oi, oj = la[i], lb[j]
            grid = [[0] * (j - oj + 2) for _ in range(i - oi + 2)]
            for x in range(1, i - oi + 2):
                grid[x][0] = x
            for y in range(1, j - oj + 2):
                grid[0][y] = y
            for x in range(1, i - oi + 2):
                p = oi + x - 1
                for y in range(1, j - oj + 2):
                    q = oj + y - 1
                    edge = min(grid[x - 1][y], grid[x][y - 1]) + 1
                    if la[p] == oi and lb[q] == oj:
                        grid[x][y] = cost[p][q] = min(edge, grid[x - 1][y - 1] + (ta[p] != tb[q]))
                    else:
                        grid[x][y] = min(edge, grid[la[p] - oi][lb[q] - oj] + cost[p][q])
    return cost[-1][-1]


@lru_cache(maxsize=200_000)
def topdown_edits(a: tuple, b: tuple) -> int:
    """As ordered_edits, where only whole subtrees come and go."""
    row = [0]
    for k in b[1]:
        row.append(row[-1] + tree_size(k))
    for x in a[1]:
        new = [row[0] + tree_size(x)]
        for j, y in enumerate(b[1], 1):
            new.append(min(row[j] + tree_size(x), new[j - 1] + tree_size(y), row[j - 1] + topdown_edits(x, y)))
        row = new
    return row[-1] + (a[0] != b[0])


def edit_distance(a, b, substitute=None) -> float:
    """Of two sequences; substitution costs 0 or 1 unless given."""
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            sub = (x != y) if substitute is None else substitute(x, y)
            new.append(min(row[j] + 1, new[j - 1] + 1, row[j - 1] + sub))
        row = new
    return row[-1]


@lru_cache(maxsize=200_000)
def tree_lower_bound(a: tuple, b: tuple) -> float:
    """Never above the tree distance of either variant: the edit distance of the preorder tags."""
    return min(1.0, edit_distance(preorder(a), preorder(b)) / max(tree_size(a), tree_size(b)))


def tree_distance(a: tuple, b: tuple, variant: str = "ordered") -> float:
    edits = ordered_edits(a, b) if variant == "ordered" else topdown_edits(a, b)
    return min(1.0, edits / max(tree_size(a), tree_size(b)))


#: What this process has done: forests compared, and pairs of trees in them whose distance was computed or spared.
COST: Counter = Counter()


def reset_cost() -> None:
    """Forgets counts and remembered distances, so that what is counted next doesn't depend on what came before."""
    COST.clear()
    for f in (ordered_edits, topdown_edits, tree_lower_bound, forest_distance):
        f.cache_clear()


@lru_cache(maxsize=200_000)
def forest_distance(f: tuple, g: tuple, variant: str = "ordered") -> float:
    """Edit distance of two lists of trees over the longer one.  A pair of trees is not compared where its lower bound
    says that it cannot be on a cheapest way."""
    if f == g:
        return 0.0
    COST["forests"] += 1
    row = list(range(len(g) + 1))
    for i, x in enumerate(f, 1):
        new = [i]
        for j, y in enumerate(g, 1):
            edge = min(row[j], new[j - 1]) + 1
            if row[j - 1] + (0.0 if x == y else tree_lower_bound(x, y)) < edge:
                COST["trees"] += x != y
                edge = min(edge, row[j - 1] + tree_distance(x, y, variant))
            else:
                COST["spared"] += 1
            new.append(edge)
        row = new
    return row[-1] / max(len(f), len(g))
