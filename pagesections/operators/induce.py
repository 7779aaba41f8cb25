"""Rule induction for one engine: its few sample pages in, rules and families out."""

from __future__ import annotations

from collections import Counter

from ..config import Config
from . import granularity, matching, patterns, reconcile, rules as R
from .cliques import groups, maximal_cliques
from .markers import marker_lines, marker_sections, without_repeats
from .page import Page, Section
from .partition import choose


def page_sections(pages: list[Page], c: Config = Config()) -> tuple[dict, dict]:
    """page id -> sections with records, and page id -> marker lines."""
    found = {p.id: patterns.mine(p) if c.use_patterns else [] for p in pages}
    if not c.use_markers:
        for p in pages:
            for s in found[p.id]:
                s.left, s.right = s.lo - 1 if s.lo else None, s.hi + 1 if s.hi + 1 < len(p.lines) else None
        return found, {p.id: set() for p in pages}
    marks = marker_lines(pages, c)
    out = {}
    for p in pages:
        markers = without_repeats(p, marks[p.id], found[p.id])
        if c.use_reconcile:
            sections, markers = reconcile.run(p, found[p.id], markers)
        else:
            sections = list(found[p.id])
            sections += [m for m in marker_sections(p, markers) if all(m.hi < s.lo or s.hi < m.lo for s in sections)]
            for s in sections:
                s.left = s.lo - 1 if s.left is None and s.lo else s.left
                s.right = s.hi + 1 if s.right is None and s.hi + 1 < len(p.lines) else s.right
        for s in sections:
            if not s.records:
                s.records, sep = choose(p, s.lo, s.hi)
                s.seps = frozenset({sep})
        if c.use_granularity:
            sections = granularity.run(p, sorted(sections, key=lambda s: s.lo), markers)
        out[p.id] = [s for s in sorted(sections, key=lambda s: s.lo) if len(s.records) >= c.min_records]
        marks[p.id] = markers
    return out, marks


def induce_pages(pages: list[Page], c: Config = Config()) -> dict:
    """The engine's model: rules, families, and texts that end a section wherever they are."""
    sections, marks = page_sections(pages, c)
    by = {p.id: p for p in pages}
    edges = matching.instance_graph(pages, sections, c)
    cliques = maximal_cliques(edges, c.min_clique)
    made = groups(cliques, edges, c.clique_overlap)
    inner = {by[p].clean[n] for p in sections for s in sections[p] if len(s.records) > 1 for n in range(s.lo, s.hi + 1)}
    rules = [r for g in made if (r := R.build([(by[p], sections[p][i]) for p, i in g], inner))]
    families, rest = R.build_families(rules, c) if c.use_families else ([], rules)
    texts = Counter(t for p in pages for t in {p.clean[n] for n in marks[p.id]} if t)
    stops = sorted(t for t, n in texts.items() if n >= 2 and t not in inner)
    return {"rules": rest, "families": families, "stops": stops, "edges": len(edges), "cliques": len(cliques)}


def as_rows(page: Page, sections: list[Section]) -> list[tuple]:
    """(section no, label, record no, lo, hi, title, href, snippet) of each record."""
    out = []
    for i, s in enumerate(sections):
        label = page.lines[s.left].text if s.left is not None else ""
        for k, (a, b) in enumerate(s.records):
            lines = page.lines[a : b + 1]
            link = next((x for x in lines if x.href), None)
            out.append((i, label, k, a, b, link.text if link else lines[0].text, link.href if link else "", " ".join(x.text for x in lines if x is not link)))
    return out
