"""Sections by repetition against sections between markers."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from .markers import marker_sections
from .page import Page, Section

CASES = ("EXACT", "PS_COVERS", "MS_COVERS", "CROSSING", "DISJOINT")


def case_of(p: tuple, m: tuple) -> str:
    """How pattern section p and marker section m lie to each other, as intervals of lines."""
    if p == m:
        return "EXACT"
    if p[1] < m[0] or m[1] < p[0]:
        return "DISJOINT"
    if p[0] <= m[0] and m[1] <= p[1]:
        return "PS_COVERS"
    if m[0] <= p[0] and p[1] <= m[1]:
        return "MS_COVERS"
    return "CROSSING"


def classify(ps: DataFrame, ms: DataFrame, keys: list[str]) -> DataFrame:
    """Every pattern section and every marker section of a page with its relation: overlapping pairs, and each section
    that overlaps none as DISJOINT with the other side null.  Both have the keys, an id (ps_id, ms_id), lo and hi."""
    a = ps.select(*keys, "ps_id", F.col("lo").alias("p_lo"), F.col("hi").alias("p_hi"))
    b = ms.select(*keys, "ms_id", F.col("lo").alias("m_lo"), F.col("hi").alias("m_hi"))
    met = a.join(b, keys).where((F.col("p_lo") <= F.col("m_hi")) & (F.col("m_lo") <= F.col("p_hi")))
    case = (
        F.when((F.col("p_lo") == F.col("m_lo")) & (F.col("p_hi") == F.col("m_hi")), CASES[0])
        .when((F.col("p_lo") <= F.col("m_lo")) & (F.col("p_hi") >= F.col("m_hi")), CASES[1])
        .when((F.col("m_lo") <= F.col("p_lo")) & (F.col("m_hi") >= F.col("p_hi")), CASES[2])
        .otherwise(CASES[3])
    )
    met = met.withColumn("case", case)
    lone_p = a.join(met, [*keys, "ps_id"], "left_anti")
    lone_m = b.join(met, [*keys, "ms_id"], "left_anti")
    both = met.unionByName(lone_p.withColumn("case", F.lit(CASES[4])), allowMissingColumns=True)
    return both.unionByName(lone_m.withColumn("case", F.lit(CASES[4])), allowMissingColumns=True)


def trim_excess(page: Page, ps: Section, markers: set) -> set:
    """Markers that stay: going outward from the records between two markers, a marker inside the pattern section is
    false if the record that holds it is like those records; the first that isn't confirms its marker and all beyond."""
    inside = sorted(n for n in markers if ps.lo <= n <= ps.hi)
    if not inside:
        return markers
    stays = set(markers)
    core = max(
        (s for s in marker_sections(page, markers) if s.hi >= ps.lo and s.lo <= ps.hi),
        key=lambda s: (sum(s.lo <= a and b <= s.hi for a, b in ps.records), -s.lo), default=None,
    )
    if core is None:
        return markers
    lo, hi = core.lo, core.hi
    for side in (-1, 1):
        while True:
            overlap = [r for r in ps.records if lo <= r[0] and r[1] <= hi]
            edge = lo - 1 if side < 0 else hi + 1
            if not overlap or not ps.lo <= edge <= ps.hi or edge not in stays:
                break
            test = next((r for r in ps.records if r[0] <= edge <= r[1]), None)
            if test is None or page.average(test, overlap) > page.limit(overlap):
                break
            stays.discard(edge)
            while ps.lo <= edge <= ps.hi and (edge not in stays):
                lo, hi = min(lo, edge), max(hi, edge)
                edge += side
    return stays


def absorb_leftover(page: Page, lo: int, hi: int, overlap: list, side: int) -> tuple[list, tuple | None]:
    """Records that the lines lo to hi add to the overlap, taken from the end next to it; and what is left."""
    added, limit = [], page.limit(overlap)
    while lo <= hi:
        tries = [(lo, e) for e in range(lo, hi + 1)] if side > 0 else [(s, hi) for s in range(hi, lo - 1, -1)]
        best = min(tries, key=lambda r: (page.average(r, overlap), r[1] - r[0]))
        if page.average(best, overlap) > limit + 1e-12:
            return added, (lo, hi)
        added.append(best)
        lo, hi = (best[1] + 1, hi) if side > 0 else (lo, best[0] - 1)
    return added, None


def run(page: Page, patterns: list[Section], markers: set) -> tuple[list[Section], set]:
    """Sections of the page, some without records yet, and the markers that held."""
    for p in patterns:
        markers = trim_excess(page, p, markers)
    out: list[Section] = []
    for m in marker_sections(page, markers):
        met = [p for p in patterns if p.lo <= m.hi and m.lo <= p.hi]
        at = m.lo
        for p in met:
            inner = [r for r in p.records if m.lo <= r[0] and r[1] <= m.hi]
            inner = [r for r in inner if r[0] >= at]
            if not inner:
                continue
            records = list(inner)
            if records[0][0] > at:
                more, rest = absorb_leftover(page, at, records[0][0] - 1, inner, -1)
                records = sorted(more) + records
                if rest:
                    out.append(Section(*rest, [], "marker", m.left if rest[0] == m.lo else None, records[0][0]))
            nxt = min((q.records[0][0] for q in met if q.lo > p.hi and q.records[0][0] <= m.hi), default=m.hi + 1)
            if records[-1][1] < nxt - 1:
                more, rest = absorb_leftover(page, records[-1][1] + 1, nxt - 1, inner, 1)
                records += more
                if rest:
                    out.append(Section(*rest, [], "marker", records[-1][1], m.right if rest[1] == m.hi else None))
            out.append(Section(records[0][0], records[-1][1], records, "both", m.left if records[0][0] == m.lo else None, m.right if records[-1][1] == m.hi else None, p.seps))
            at = nxt
        if at == m.lo and not any(m.lo <= s.lo <= m.hi for s in out):
            out.append(m)  # kept whether or not a pattern lies across it
    for s in out:
        s.left = s.lo - 1 if s.left is None and s.lo else s.left
        s.right = s.hi + 1 if s.right is None and s.hi + 1 < len(page.lines) else s.right
    return sorted(out, key=lambda s: s.lo), markers
