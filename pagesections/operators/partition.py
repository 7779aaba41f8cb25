"""Records of a section that has none yet: the best partition by a tag separator."""

from __future__ import annotations

from .page import Page


def split(page: Page, lo: int, hi: int, sep: str, top: int | None = None) -> list[tuple]:
    """Intervals that begin where a child named ``sep`` of the minimum subtree begins; what comes before the first
    belongs to it."""
    top = page.subtree(lo, hi) if top is None else top
    cuts = []
    for n in range(lo, hi + 1):
        child = page.starts_record(n, top)
        if child is not None and page.sep_of(child) == sep:
            cuts.append(n)
    cuts = sorted({lo, *cuts[1:]}) if cuts else [lo]
    return [(a, b - 1) for a, b in zip(cuts, [*cuts[1:], hi + 1])]


def separators(page: Page, lo: int, hi: int) -> dict[str, list[tuple]]:
    """Each candidate separator with the records it makes; 'whole' keeps the section in one piece."""
    top = page.subtree(lo, hi)
    out: dict[str, list[tuple]] = {"whole": [(lo, hi)]}
    for n in range(lo, hi + 1):
        child = page.starts_record(n, top)
        if child is not None:
            out.setdefault(page.sep_of(child), [])
    out = {s: r or split(page, lo, hi, s, top) for s, r in out.items()}
    # where each subtree is a line or two, a record may be several of them
    for s, r in list(out.items()):
        if len(r) >= 4 and hi - lo + 1 <= 2 * len(r):
            out |= {f"{s}*{k}": merged(r, k) for k in range(2, len(r) // 2 + 1)}
    return out


def merged(records, k: int) -> list[tuple]:
    """Every k consecutive records as one; the last keeps what remains."""
    parts = [records[i : i + k] for i in range(0, len(records), k)]
    if len(parts) > 1 and len(parts[-1]) < k:
        parts[-2:] = [parts[-2] + parts[-1]]
    return [(p[0][0], p[-1][1]) for p in parts]


def choose(page: Page, lo: int, hi: int) -> tuple[list[tuple], str]:
    """(records, separator) of the partition with the greatest cohesion.

    Ties: one-line records score nothing whatever they are like, so with equal scores more records win if they are all
    alike, then the separator's name."""
    found = separators(page, lo, hi)
    if page.config.partition_rule == "frequency":
        best = max(found, key=lambda s: (len(found[s]), s))
        return found[best], best
    best, key = None, None
    for sep, records in sorted(found.items(), key=lambda x: _name(x[0])):
        top = page.mean_diversity(records)
        if key is not None and top < key[0] - 1e-9:
            continue  # the score is at most the mean diversity
        score = page.cohesion(records)
        alike = page.inter(records) == 0
        new = (round(score, 9), len(records) if alike else 0)
        if key is None or new > key:
            best, key = sep, new
    records, sep = found[best], best
    alike = _alike_lines(page, found)
    if alike is not None and key[0] <= page.config.singleton_diversity + 1e-9 and len(found[alike]) > len(records):
        return found[alike], alike
    return records, sep


def _name(sep: str) -> tuple:
    """Order of separators: by name, then by how many subtrees make a record."""
    name, _, k = sep.partition("*")
    return name, int(k or 1)


def _alike_lines(page: Page, found: dict) -> str | None:
    """A separator whose records are all alike."""
    good = [s for s, r in found.items() if len(r) > 1 and page.alike(r)]
    return max(good, key=lambda s: (len(found[s]), _name(s))) if good else None


def exhaustive(page: Page, lo: int, hi: int, most: int = 10) -> tuple[list[tuple], float] | None:
    """The most cohesive of all partitions of a short section into runs of lines; none for longer sections."""
    n = hi - lo + 1
    if n > most:
        return None
    best, score = [(lo, hi)], page.cohesion([(lo, hi)])
    for cuts in range(1, 1 << (n - 1)):
        edges = [lo, *[lo + i + 1 for i in range(n - 1) if cuts >> i & 1], hi + 1]
        records = [(a, b - 1) for a, b in zip(edges, edges[1:])]
        got = page.cohesion(records)
        if got > score + 1e-12:
            best, score = records, got
    return best, score
