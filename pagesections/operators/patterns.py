"""Repeated line patterns within a page, and the sections of several records they give."""

from __future__ import annotations

from collections import defaultdict

from pyspark.sql import DataFrame, Window as W, functions as F

from ..functions import distances as D
from .page import Page, Section
from .partition import split


def repeated_patterns(page: Page) -> dict[tuple, list[int]]:
    """Pattern of line types and positions -> lines where it ends, of patterns met often enough, however long.

    A pattern of k lines goes by the number of its first k - 1 and its last line, so a page costs its lines for each
    length up to the longest that repeats."""
    c = page.config
    code = [(x.type, x.x) if c.pattern_key == "type_pos" else x.type for x in page.lines]
    out = {}
    prefix = [0] * len(code)
    for k in range(1, len(code) + 1):
        ids: dict = {}
        prefix = [ids.setdefault((prefix[i], code[i + k - 1]), len(ids)) for i in range(len(code) - k + 1)]
        at = defaultdict(list)
        for i, p in enumerate(prefix):
            got = at[p]
            if not got or i + k - 1 >= got[-1] + k:
                got.append(i + k - 1)
        more = {tuple(code[ends[0] - k + 1 : ends[0] + 1]): ends for ends in at.values() if len(ends) >= c.min_repeats}
        if not more:
            break
        out |= more
    return out


def pattern_counts(lines: DataFrame, keys: list[str], order: str, code: str, min_repeats: int = 3, max_len: int = 8) -> DataFrame:
    """keys, len, pattern, n: repeated sequences of codes (short strings) over DataFrames; occurrences may overlap.

    Each length is a window over a page's lines and one count, pre-aggregated before its shuffle."""
    w = W.partitionBy(*keys).orderBy(order)
    out = None
    for k in range(1, max_len + 1):
        runs = lines.select(*keys, F.collect_list(code).over(w.rowsBetween(0, k - 1)).alias("p")).where(F.size("p") == k)
        n = runs.groupBy(*keys, F.lit(k).alias("len"), F.array_join("p", ",").alias("pattern")).agg(F.count("*").alias("n")).where(F.col("n") >= min_repeats)
        out = n if out is None else out.unionByName(n)
    return out


def partition_by(page: Page, pattern: tuple, ends: list[int]) -> list[tuple]:
    """Blocks with the pattern at their end; the first is as long as the second if it can be."""
    blocks = [(a + 1, b) for a, b in zip(ends, ends[1:])]
    first = max(0, ends[0] - (blocks[0][1] - blocks[0][0])) if blocks else ends[0]
    return [(first, ends[0]), *blocks]


def visual_distance(page: Page, a: tuple, b: tuple) -> float:
    if (a, b) not in page._looks:
        page._looks[a, b] = sum(D.block_distances(page.features(a)[1], page.features(b)[1], page.config)) / 4
    return page._looks[a, b]


def _longer(a: tuple, b: tuple) -> float:
    """What visual_distance is at least: three of its parts are edits over the longer block's lines."""
    m, n = a[1] - a[0] + 1, b[1] - b[0] + 1
    return 0.75 * abs(m - n) / max(m, n) - 1e-9


def group_blocks(page: Page, blocks: list[tuple]) -> list[list[tuple]]:
    """Runs of consecutive blocks that look alike, long enough to be sections.

    The first block of a run also holds what comes before the section, so it is cut to the length of the next one if
    that makes the two alike."""
    tau = page.config.group_tau
    out, run = [], [blocks[0]]
    for b in blocks[1:]:
        a = run[-1]
        if len(run) == 1 and a[1] - a[0] > b[1] - b[0]:
            short = (a[1] - (b[1] - b[0]), a[1])
            if visual_distance(page, short, b) < visual_distance(page, a, b):
                run[0] = a = short
        if _longer(a, b) <= tau and visual_distance(page, a, b) <= tau:
            run.append(b)
        else:
            out.append(run)
            run = [b]
    out.append(run)
    return [r for r in out if len(r) >= page.config.min_repeats]


def first_lines(page: Page, blocks: list[tuple]) -> list[int] | None:
    """Of each block the leftmost line whose type is the most frequent there; one for each block, or None."""
    left = min(page.lines[n].x for a, b in blocks for n in range(a, b + 1))
    count: dict = defaultdict(int)
    for a, b in blocks:
        for kind in {page.lines[n].type for n in range(a, b + 1) if page.lines[n].x == left}:
            count[kind] += 1
    if not count:
        return None
    kind = max(sorted(count), key=lambda k: (count[k], k in (2, 3)))
    out = []
    for a, b in blocks:
        n = next((n for n in range(a, b + 1) if page.lines[n].x == left and page.lines[n].type == kind), None)
        if n is None:
            return None
        out.append(n)
    return out


def tentative(page: Page, starts: list[int]) -> list[Section]:
    """Sections that the first lines of three consecutive candidate records give: siblings under one subtree."""
    tree, out = page.tree, {}
    for i in range(len(starts) - 2):
        three = starts[i : i + 3]
        leaves = [page.lines[n].leaves[0] for n in three]
        top = tree.common(leaves)
        depth = tree.depth[top] + 1
        if any(tree.depth[x] < depth for x in leaves):
            continue
        kids = [tree.up(x, depth) for x in leaves]
        if len(set(kids)) < 3 or len({page.sep_of(k) for k in kids}) > 1:
            continue
        sep = page.sep_of(kids[0])
        siblings = [n for n in tree.kids[top]]
        spans = _spans(page, top, siblings)
        run, k = _run(page, spans, sep, kids, three)
        if run:
            records = refine_edges(page, run)
            if len(records) >= page.config.min_repeats:
                out[tuple(records)] = Section(records[0][0], records[-1][1], records, "pattern", seps=frozenset({sep if k < 2 else f"{sep}*{k}"}))
    return list(out.values())


def _spans(page: Page, top: int, kids: list[int]) -> list[tuple]:
    """(child, first line, last line) of children that have lines."""
    depth = page.tree.depth[top] + 1
    seen: dict[int, list[int]] = {}
    for x in page.lines:
        for leaf in x.leaves:
            if page.tree.depth[leaf] >= depth:
                n = page.tree.up(leaf, depth)
                if page.tree.parent[n] == top:
                    seen.setdefault(n, []).append(x.no)
    return [(k, min(seen[k]), max(seen[k])) for k in kids if k in seen]


def _run(page: Page, spans: list[tuple], sep: str, kids: list[int], firsts: list[int]) -> tuple[list[tuple], int]:
    """Records around the three seeds, from one child that begins a record to the next; and how many children with the
    separator's name a record has."""
    at = {k: i for i, (k, _, _) in enumerate(spans)}
    if any(k not in at for k in kids):
        return [], 1
    gaps = {at[b] - at[a] for a, b in zip(kids, kids[1:])}
    step = gaps.pop() if len(gaps) == 1 else 0
    if step:
        i = at[kids[0]] % step
        heads = [j for j in range(i, len(spans), step)]
    else:
        heads = [j for j, (k, _, _) in enumerate(spans) if page.sep_of(k) == sep]
    records, shapes = [], []
    for n, j in enumerate(heads):
        stop = heads[n + 1] if n + 1 < len(heads) else min(len(spans), j + (heads[1] - heads[0] if len(heads) > 1 else 1))
        if spans[j][1] <= spans[stop - 1][2]:
            records.append((spans[j][1], spans[stop - 1][2]))
            shapes.append([page.sep_of(k) for k, _, _ in spans[j:stop]] if step > 1 else [])
    # the longest run around the seeds whose neighbours look alike and, if a record has several children, have the same ones
    seed = next((i for i, r in enumerate(records) if r[0] <= firsts[0] <= r[1]), None)
    if seed is None:
        return [], 1
    tau = page.config.group_tau
    a = b = seed
    while b + 1 < len(records) and shapes[b + 1] == shapes[seed] and records[b + 1][0] == records[b][1] + 1 and visual_distance(page, records[b], records[b + 1]) <= tau:
        b += 1
    while a and shapes[a - 1] == shapes[seed] and records[a - 1][1] == records[a][0] - 1 and visual_distance(page, records[a], records[a - 1]) <= tau:
        a -= 1
    k = sum(page.sep_of(c) == sep for c, _, _ in spans[heads[seed] : heads[seed + 1]]) if seed + 1 < len(heads) else 1
    return records[a : b + 1], k


def refine_edges(page: Page, records: list[tuple]) -> list[tuple]:
    """Drops records at either end that are far from the rest."""
    r = list(records)
    floor = page.config.tau_floor
    while len(r) > 3 and page.average(r[0], r[1:]) > max(page.config.w * page.inter(r[1:]), floor):
        r = r[1:]
    while len(r) > 3 and page.average(r[-1], r[:-1]) > max(page.config.w * page.inter(r[:-1]), floor):
        r = r[:-1]
    return r


def verified(page: Page, s: Section) -> bool:
    """Sibling records enough, and alike."""
    return len(s.records) >= page.config.min_repeats and page.inter(s.records) <= max(page.config.group_tau, page.config.tau_floor)


def best_per_area(page: Page, found: list[Section]) -> list[Section]:
    """Of sections that overlap considerably (by more than ``overlap`` of the shorter one), the best; in reading order.
    One that overlaps a better section less keeps the records outside it, if they are enough for a section.  Better:
    more cohesion, more lines, more records."""

    def worth(s: Section):
        return (-round(page.cohesion(s.records), 9), -(s.hi - s.lo), -len(s.records), s.lo)

    found = sorted(found, key=worth)
    if page.config.single_section:
        found = sorted(found, key=lambda s: (-(s.hi - s.lo + 1) * (0.2 + page.cohesion(s.records)), s.lo))[:1]
    out: list[Section] = []
    for s in found:
        shared = [(o, min(s.hi, o.hi) - max(s.lo, o.lo) + 1) for o in out]
        if any(n > page.config.overlap * min(s.hi - s.lo + 1, o.hi - o.lo + 1) for o, n in shared):
            continue
        free = [r for r in s.records if all(r[1] < o.lo or o.hi < r[0] for o, n in shared if n > 0)]
        if len(free) == len(s.records):
            out.append(s)
        elif len(free) >= page.config.min_repeats:
            out.append(Section(free[0][0], free[-1][1], free, s.origin, s.left, s.right, s.seps))
    return sorted(out, key=lambda s: s.lo)


def mine(page: Page) -> list[Section]:
    """Sections of three or more records, by repetition within the page alone."""
    found: dict[tuple, Section] = {}
    seen = set()
    for pattern, ends in repeated_patterns(page).items():
        for group in group_blocks(page, partition_by(page, pattern, ends)):
            starts = first_lines(page, group)
            if not starts or tuple(starts) in seen:
                continue
            seen.add(tuple(starts))
            for s in tentative(page, starts):
                if verified(page, s):
                    found.setdefault(tuple(s.records), s)
    return best_per_area(page, list(found.values()))


__all__ = ["best_per_area", "first_lines", "group_blocks", "mine", "partition_by", "refine_edges", "repeated_patterns", "split", "tentative", "verified"]
