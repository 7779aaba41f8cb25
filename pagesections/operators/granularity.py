"""Sections taken for records, records taken for sections, and records cut in pieces."""

from __future__ import annotations

from .page import Page, Section
from .partition import choose, merged


def is_section_boundary(page: Page, r1: list, r2: list) -> bool:
    """Whether what lies between two broken-up records separates sections: the small record next to it is unlike the
    other side's."""
    return page.average(r2[0], r1) > page.limit(r1) or page.average(r1[-1], r2) > page.limit(r2)


def check_oversized(page: Page, s: Section) -> list[Section]:
    """The section with large records broken up, or the sections its records turn out to be."""
    if len(s.records) < 2:
        return [s]
    order = sorted(s.records, key=lambda r: (-(r[1] - r[0]), r[0]))
    small, names = {}, {}
    for r in order:
        if r[1] == r[0] or (r[1] - r[0] + 1) * page.config.large_ratio < order[0][1] - order[0][0] + 1:
            break
        parts, sep = choose(page, *r)
        if len(parts) == 1:
            if r == order[0]:
                return [s]
            continue
        small[r], names[r] = parts, sep
    promoted, broken = set(), set()
    for a, b in zip(s.records, s.records[1:]):
        if a in small and b in small:
            if is_section_boundary(page, small[a], small[b]):
                promoted |= {a, b}
            else:
                broken |= {a, b}
    broken -= promoted
    if not promoted and not broken:
        return [s]
    out, run = [], []
    # records that are broken up are found again by the separator of the large ones and then their own
    inner = max(sorted({names[r] for r in broken}), key=lambda n: sum(names[r] == n for r in broken), default="whole")
    nested = s.seps if "*" in inner or inner == "whole" else frozenset(x if "*" in x or x == "whole" else f"{x}/{inner}" for x in s.seps)

    def close(seps):
        if run:
            out.append(Section(run[0][0], run[-1][1], list(run), s.origin, run[0][0] - 1 if run[0][0] else None, run[-1][1] + 1 if run[-1][1] + 1 < len(page.lines) else None, seps))
            run.clear()

    for r in s.records:
        if r in promoted:
            close(nested)
            run.extend(small[r])
            close(frozenset({names[r]}))
        else:
            run.extend(small[r] if r in broken else [r])
    close(nested)
    out[0].left, out[-1].right = s.left, s.right
    return out


def best_merge(page: Page, s: Section) -> Section:
    """Every k records as one, for the k that makes the section most cohesive."""
    n = len(s.records)
    if n < 2:
        return s
    best, score = 1, page.cohesion(s.records)
    for k in range(2, n + 1):
        records = merged(s.records, k)
        if page.mean_diversity(records) <= score + 1e-9:
            continue  # cohesion is at most that
        got = page.cohesion(records)
        if len(records) == 1 and not _one_record(page, s):
            continue
        if got > score + 1e-9:
            best, score = k, got
    if best > 1:
        s.records = merged(s.records, best)
        s.seps = frozenset(f"{x.split('*')[0]}*{best * int((x.split('*') + [1])[1])}" for x in s.seps)
    return s


def _one_record(page: Page, s: Section) -> bool:
    """All pieces in one only where they differ; pieces that are alike are records."""
    return page.inter(s.records) > page.config.tau_floor


def join_single_sections(page: Page, sections: list[Section], markers: set) -> list[Section]:
    """Runs of consecutive one-record sections under one subtree as one section.  Lines between them part them, but for
    markers where ``join_across_markers`` says so: a header over each may as well mean true sections of one record."""
    out: list[Section] = []
    for s in sections:
        last = out[-1] if out else None
        between = set(range(last.hi + 1, s.lo)) if last else set()
        if last and len(s.records) == 1 and (not between or page.config.join_across_markers and between <= markers) and (len(last.records) == 1 or last.origin == "joined") and _parent(page, last.records[-1]) == _parent(page, s.records[0]):
            out[-1] = Section(last.lo, s.hi, last.records + s.records, "joined", last.left, s.right, last.seps | s.seps)
        else:
            out.append(s)
    return out


def _parent(page: Page, r: tuple) -> int:
    """The node right above the largest subtree that holds the record's lines and no others."""
    tree = page.tree
    beside = [page.lines[n].leaves[k] for n, k in ((r[0] - 1, -1), (r[1] + 1, 0)) if 0 <= n < len(page.lines)]
    up = tree.parent[page.subtree(*r)]
    while up > 0 and not any(tree.depth[x] >= tree.depth[up] and tree.up(x, tree.depth[up]) == up for x in beside):
        up = tree.parent[up]
    return up


def run(page: Page, sections: list[Section], markers: set) -> list[Section]:
    out = [t for s in sections for t in check_oversized(page, s)]
    return join_single_sections(page, [best_merge(page, s) for s in out], markers)
