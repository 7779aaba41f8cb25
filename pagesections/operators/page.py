"""One page of an engine as the kernels see it: lines, tree, and cached features of line intervals."""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from ..config import Config
from ..functions import distances as D
from ..sources.html import Line, Tree, lines_of, parse

_digits = re.compile(r"\d+")
_blank = re.compile(r"\s+")


def clean_text(text: str, terms=()) -> str:
    """Without numbers and query terms (whole words, any case)."""
    for t in terms:
        if t:
            text = re.sub(rf"(?<!\w){re.escape(t)}(?!\w)", " ", text, flags=re.I)
    return _blank.sub(" ", _digits.sub("", text)).strip()


@dataclass
class Section:
    """Lines lo to hi, both included; records are such intervals, in order; markers are line numbers or None."""

    lo: int
    hi: int
    records: list
    origin: str = ""
    left: int | None = None
    right: int | None = None
    seps: frozenset = frozenset()

    def lines(self) -> set:
        return set(range(self.lo, self.hi + 1))


class Page:
    def __init__(self, page_id, html: str | None, terms=(), config: Config = Config()):
        self.id, self.terms, self.config = page_id, tuple(terms or ()), config
        self.tree: Tree = parse(html)
        self.lines: list[Line] = lines_of(self.tree, config.unit)
        self.clean = [clean_text(x.text, self.terms) for x in self.lines]
        self.key = [(x.type, x.x, x.attrs) for x in self.lines]
        self.line_of = {leaf: x.no for x in self.lines for leaf in x.leaves}
        self._features: dict = {}
        self._near: dict = {}
        self._inter: dict = {}
        self._looks: dict = {}
        self._diversity: dict = {}

    def leaves(self, lo: int, hi: int) -> list[int]:
        return [leaf for x in self.lines[lo : hi + 1] for leaf in x.leaves]

    def subtree(self, lo: int, hi: int) -> int:
        """The lowest node over the lines that is not itself a leaf."""
        t = self.tree.common(self.leaves(lo, hi))
        return self.tree.parent[t] if self.tree.tag[t] == "#text" else t

    def forest(self, lo: int, hi: int) -> tuple:
        """Trees of tags right under the minimum subtree, with the lines' own leaves only."""
        tree, leaves = self.tree, self.leaves(lo, hi)
        top = self.subtree(lo, hi)
        depth = tree.depth[top]
        kids: dict[int, list] = {}
        for leaf in leaves:
            n = leaf
            while tree.depth[n] > depth:
                p = tree.parent[n]
                got = kids.setdefault(p, [])
                if n in got:
                    break
                got.append(n)
                n = p
            if leaf == top:
                return ((tree.tag[top], ()),)

        def build(n):
            return tree.tag[n], tuple(build(k) for k in kids.get(n, ()))

        return tuple(build(k) for k in kids.get(top, ()))

    def features(self, block: tuple) -> tuple:
        """(forest, block features, diversity) of an interval."""
        if block not in self._features:
            lines = self.key[block[0] : block[1] + 1]
            self._features[block] = self.forest(*block), D.block_features(lines), D.diversity(lines, self.config)
        return self._features[block]

    def mean_diversity(self, records) -> float:
        """What the cohesion of the records is at most."""
        known = self._diversity
        for a, b in records:
            if (a, b) not in known:
                known[a, b] = D.diversity(self.key[a : b + 1], self.config)
        return sum(known[r] for r in records) / len(records)

    def distance(self, a: tuple, b: tuple) -> float:
        key = (a, b) if a <= b else (b, a)
        if key not in self._near:
            self._near[key] = D.record_distance(self.features(a), self.features(b), self.config)
        return self._near[key]

    def inter(self, records) -> float:
        key = tuple(records)
        if key not in self._inter:
            self._inter[key] = D.inter_record(key, self.distance)
        return self._inter[key]

    def alike(self, records) -> bool:
        """Whether no two records differ; one that differs from the first is enough to tell."""
        return all(self.distance(records[0], r) <= 1e-9 for r in records[1:])

    def average(self, block: tuple, group) -> float:
        return sum(self.distance(block, g) for g in group) / len(group) if group else 0.0

    def cohesion(self, records) -> float:
        return D.cohesion([self.features(r)[2] for r in records], self.inter(records))

    def limit(self, records) -> float:
        """How far a record of the section may be from the others."""
        c = self.config
        return c.w * max(self.inter(records), c.dinr_floor)

    def starts_record(self, line: int, top: int) -> int | None:
        """The child of ``top`` that begins with this line, if one does."""
        first = self.lines[line].leaves[0]
        if self.tree.depth[first] <= self.tree.depth[top]:
            return None
        child = self.tree.up(first, self.tree.depth[top] + 1)
        if self.tree.parent[child] != top:
            return None
        if line and any(self.tree.depth[x] > self.tree.depth[top] and self.tree.up(x, self.tree.depth[top] + 1) == child for x in self.lines[line - 1].leaves):
            return None
        return child

    def sep_of(self, node: int) -> str:
        """A separator's name: the tag, with its class if it has one."""
        cls = self.tree.attrs[node].get("class", "")
        return f"{self.tree.tag[node]}.{cls}" if cls else self.tree.tag[node]
