"""Instances of one section on different pages: scores, stable matching, and the same by fixpoint over DataFrames."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame, Window as W, functions as F

from ..config import Config
from ..functions.paths import path_distance
from ..functions.treedist import forest_distance
from .page import Page, Section


def path_similarity(a, b) -> float:
    d = path_distance(a, b)
    if d is not None:
        return 1 - min(1.0, d)
    same = 0
    for (x, _), (y, _) in zip(a, b):
        if x != y:
            break
        same += 1
    return 0.5 * same / max(len(a), len(b))


def _marker_similarity(p: Page, n: int | None, q: Page, m: int | None) -> float:
    if n is None or m is None:
        return 1.0 if n is m else 0.0
    return 1.0 if p.clean[n] == q.clean[m] else 0.25 if p.lines[n].attrs == q.lines[m].attrs and p.lines[n].type == q.lines[m].type else 0.0


def _forests(page: Page, s: Section) -> set:
    """The different forests of a section's records."""
    return {page.features(r)[0] for r in s.records}


def score(p: Page, s: Section, q: Page, t: Section, c: Config = Config()) -> float:
    """Likeness of two sections on two pages, 0 to 1: paths, markers and forests."""
    path = path_similarity(p.tree.path(p.subtree(s.lo, s.hi)), q.tree.path(q.subtree(t.lo, t.hi)))
    left, right = _marker_similarity(p, s.left, q, t.left), _marker_similarity(p, s.right, q, t.right)
    forest = 1 - min(forest_distance(a, b, c.tree) for a in _forests(p, s) for b in _forests(q, t))
    # the left marker names a section; the one on the right is often missing
    return c.match_weights[0] * path + c.match_weights[1] * (0.75 * left + 0.25 * right) + c.match_weights[2] * forest


def stable_match(scores: dict, threshold: float) -> list[tuple]:
    """Pairs (a, b) of a stable matching of {(a, b): score}; pairs under the threshold are out of the question.

    The first side proposes.  Equal scores: the smaller id."""
    wish: dict = {}
    for (a, b), s in scores.items():
        if s >= threshold:
            wish.setdefault(a, []).append((-s, b))
    for w in wish.values():
        w.sort(reverse=True)  # the best is last
    free, held = sorted(wish, reverse=True), {}
    while free:
        a = free.pop()
        while wish[a]:
            s, b = wish[a].pop()
            rival = held.get(b)
            if rival is None or (s, a) < rival:
                held[b] = (s, a)
                if rival is not None:
                    free.append(rival[1])
                break
    return sorted((a, b) for b, (_, a) in held.items())


def mutual_best(scores: DataFrame, threshold: float, keys: list[str]) -> DataFrame:
    """The stable matching of symmetric scores by rounds of mutual best pairs: keys, a, b, score.

    Each round's rest is checkpointed; rounds are as many as the longest chain of broken wishes, and each takes at
    least the best pair that is left, so they end.  Rows with a null key, a or b match nothing."""
    rest = scores.where(F.col("score") >= threshold).groupBy(*keys, "a", "b").agg(F.max("score").alias("score")).dropna()
    out = None
    while True:
        wa = W.partitionBy(*keys, "a").orderBy(F.desc("score"), "b")
        wb = W.partitionBy(*keys, "b").orderBy(F.desc("score"), "a")
        best = rest.withColumn("_a", F.row_number().over(wa)).withColumn("_b", F.row_number().over(wb)).where("_a = 1 and _b = 1").drop("_a", "_b").checkpoint()
        out = best if out is None else out.unionByName(best)
        rest = rest.join(best.select(*keys, "a"), [*keys, "a"], "left_anti").join(best.select(*keys, "b"), [*keys, "b"], "left_anti").checkpoint()
        if rest.isEmpty():
            break
    return out


def instance_graph(pages: list[Page], sections: dict, c: Config = Config()) -> dict:
    """{((page, section), (page, section)): score} of all matches of page pairs."""
    edges = {}
    for p, q in combinations(sorted(pages, key=lambda x: x.id), 2):
        scores = {(i, j): score(p, s, q, t, c) for i, s in enumerate(sections[p.id]) for j, t in enumerate(sections[q.id])}
        for i, j in stable_match(scores, c.match_threshold):
            edges[((p.id, i), (q.id, j))] = scores[(i, j)]
    return edges
