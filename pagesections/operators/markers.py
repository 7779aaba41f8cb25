"""Boundary markers by agreement of an engine's pages: over DataFrames of lines, and for the few pages of a kernel."""

from __future__ import annotations

from bisect import bisect_left
from itertools import combinations

from pyspark.sql import Column, DataFrame, Window as W, functions as F

from ..config import Config
from ..functions.paths import path_distance, skip_distance
from ..sources.scratch import kept
from .page import Page, Section

# -- over DataFrames --------------------------------------------------------------------------------------------------


def clean_col(text: Column, terms: Column | None = None) -> Column:
    """Text without numbers and query terms (an array of words), blanks joined."""
    if terms is not None:
        words = F.transform(terms, lambda t: F.regexp_replace(t, r"([\\.\[\]{}()*+?^$|])", r"\\$1"))
        pattern = F.concat(F.lit(r"(?i)(?<!\w)(?:"), F.array_join(words, "|"), F.lit(r")(?!\w)"))
        text = F.when(F.size(terms) > 0, F.regexp_replace(text, pattern, F.lit(" "))).otherwise(text)
    return F.trim(F.regexp_replace(F.regexp_replace(text, r"\d+", ""), r"\s+", " "))


def page_pairs(pages: DataFrame, pairing: str = "all") -> DataFrame:
    """engine, page_id, other for pairs with page_id < other; pages has engine, page_id."""
    w = W.partitionBy("engine").orderBy("page_id")
    p = pages.select("engine", "page_id").distinct().withColumn("n", F.row_number().over(w))
    a, b = p, p.select("engine", F.col("page_id").alias("other"), F.col("n").alias("m"))
    rule = {"all": F.col("n") < F.col("m"), "ring": F.col("m") == F.col("n") + 1, "anchor": (F.col("n") == 1) & (F.col("m") > 1)}[pairing]
    return a.join(b, "engine").where(rule).select("engine", "page_id", "other")


def match_pairs(lines: DataFrame, c: Config = Config()) -> DataFrame:
    """engine, page_id, line_no, other, other_line, distance: lines of two pages with equal cleaned text and compatible
    paths; lines has engine, page_id, line_no, clean, c_sig, skips.

    Lines of a page that are alike in text and path meet another page's as one entry; of the pairs that two entries
    make, each line's nearest partner is given, which is all that the best match can be.  So a text on n lines of both
    pages gives 2 n pairs, not n times n."""
    key = ["engine", "clean", "c_sig"]
    few = lines.where("clean <> ''").groupBy(*key, "page_id", "skips").agg(F.sort_array(F.collect_list("line_no")).alias("nos"))  # lines of a page
    other = few.select(*key, F.col("page_id").alias("other"), F.col("skips").alias("_s"), F.col("nos").alias("_nos"))
    met = few.join(other, key).where(F.col("page_id") < F.col("other"))
    if c.exact_path:
        met = met.where(F.col("skips") == F.col("_s"))
    if c.pairing != "all":
        met = met.join(page_pairs(lines, c.pairing), ["engine", "page_id", "other"], "left_semi")
    nearest = lambda n, ms: F.array_min(F.transform(ms, lambda m: F.struct(F.abs(n - m).alias("off"), m.alias("no"))))["no"]
    there = F.transform("nos", lambda n: F.struct(n.alias("line_no"), nearest(n, F.col("_nos")).alias("other_line")))
    here = F.transform("_nos", lambda m: F.struct(nearest(m, F.col("nos")).alias("line_no"), m.alias("other_line")))
    pairs = met.select("engine", "page_id", "other", skip_distance(F.col("skips"), F.col("_s")).alias("distance"), F.explode(F.array_union(there, here)).alias("p"))
    return pairs.select("engine", "page_id", "p.line_no", "other", "p.other_line", "distance")


def tentative_markers(pairs: DataFrame, c: Config = Config()) -> DataFrame:
    """engine, page_id, line_no, votes: lines that are each other's best match on at least min_pairs pages."""
    off = F.abs(F.col("line_no") - F.col("other_line"))
    here = W.partitionBy("engine", "page_id", "other", "line_no").orderBy("distance", off, "other_line")
    there = W.partitionBy("engine", "page_id", "other", "other_line").orderBy("distance", off, "line_no")
    best = pairs.withColumn("_a", F.row_number().over(here)).withColumn("_b", F.row_number().over(there))
    best = best.where(F.col("_a") == 1) if c.one_way else best.where((F.col("_a") == 1) & (F.col("_b") == 1))
    ends = best.select("engine", F.explode(F.array(F.struct("page_id", "line_no"), F.struct(F.col("other").alias("page_id"), F.col("other_line").alias("line_no")))).alias("e"))
    return ends.groupBy("engine", F.col("e.page_id").alias("page_id"), F.col("e.line_no").alias("line_no")).agg(F.count("*").alias("votes")).where(F.col("votes") >= c.min_pairs)


def marker_votes(lines: DataFrame, c: Config = Config()) -> DataFrame:
    """What tentative_markers gives for match_pairs of all page pairs in both directions, without making the pairs.

    What two pages give each other depends only on where the lines of a text and path stand on them.  Pages alike in
    that count as one that many times; places are compared with other places, and two pages with one such line each
    are always each other's best.  So the work follows the different places of texts that a page has twice or more."""
    names = ["engine", "clean", "c_sig", *(["skips"] if c.exact_path else [])]
    text = F.concat_ws(" ", F.length("engine"), F.length("clean"), "engine", "clean", "c_sig", *([F.to_json("skips")] if c.exact_path else []))
    key = ["_key"]  # texts are long and most of them unique, so their digests are shuffled
    spot = F.struct("line_no", F.col("skips").alias("s"))
    each = lines.where("clean <> ''").dropna(subset=names).withColumn("_key", F.unhex(F.sha2(text, 256))).groupBy("engine", *key, "page_id").agg(F.array_sort(F.collect_list(spot)).alias("at"))  # lines of a page
    each = kept(each, "lines")
    one = F.size("at") == 1
    places = kept(each.groupBy(*key, "at").agg(F.count("*").alias("m")), "places")
    ones = places.where(one).groupBy(*key).agg(F.sum("m").alias("_ones"))
    alike = places.join(ones, key, "left").select(*key, "at", F.explode("at.line_no").alias("line_no"), (F.when(one, F.col("_ones")).otherwise(F.col("m")) - 1).alias("votes"))
    other = places.select(*key, F.col("at").alias("_at"), F.col("m").alias("_m"))
    met = places.select(*key, "at").join(other, key).where((F.col("at") != F.col("_at")) & ((F.size("at") > 1) | (F.size("_at") > 1)))
    rank = lambda p, q: F.struct(skip_distance(p["s"], q["s"]).alias("d"), F.abs(p["line_no"] - q["line_no"]).alias("off"), q["line_no"].alias("no"))
    best = lambda ps, qs: F.transform(ps, lambda p: F.array_min(F.transform(qs, lambda q: rank(p, q)))["no"])
    met = met.select(*key, "at", "_m", best(F.col("at"), F.col("_at")).alias("_to"), F.map_from_arrays(F.col("_at.line_no"), best(F.col("_at"), F.col("at"))).alias("_back"))
    agreed = F.filter(F.arrays_zip(F.col("at.line_no").alias("a"), F.col("_to").alias("b")), lambda x: F.element_at("_back", x["b"]) == x["a"])
    found = met.select(*key, "at", F.explode(agreed).alias("x"), "_m").select(*key, "at", F.col("x.a").alias("line_no"), F.col("_m").alias("votes"))
    votes = alike.unionByName(found).groupBy(*key, "at", "line_no").agg(F.sum("votes").alias("votes")).where(F.col("votes") >= max(1, c.min_pairs))
    return each.join(votes, [*key, "at"]).select("engine", "page_id", "line_no", "votes")


def drop_record_repeats(markers: DataFrame, lines: DataFrame, records: DataFrame) -> DataFrame:
    """Without markers whose text is in every record of a pattern section of their page; records has engine, page_id,
    section_id, record_no, lo, hi."""
    inside = lines.select("engine", "page_id", "line_no", "clean").join(records, ["engine", "page_id"]).where(F.col("line_no").between(F.col("lo"), F.col("hi")))
    size = records.groupBy("engine", "page_id", "section_id").agg(F.countDistinct("record_no").alias("_of"))
    often = inside.groupBy("engine", "page_id", "section_id", "clean").agg(F.countDistinct("record_no").alias("_in"))
    false = often.join(size, ["engine", "page_id", "section_id"]).where("_in = _of").select("engine", "page_id", "clean").distinct()
    named = markers.join(lines.select("engine", "page_id", "line_no", "clean"), ["engine", "page_id", "line_no"])
    return named.join(false, ["engine", "page_id", "clean"], "left_anti").drop("clean")


def segments(lines: DataFrame, markers: DataFrame) -> DataFrame:
    """engine, page_id, is_marker, lo, hi, lbm, rbm: maximal runs of marker and of other lines, which tile the page."""
    m = markers.select("engine", "page_id", "line_no", F.lit(True).alias("is_marker"))
    w = W.partitionBy("engine", "page_id").orderBy("line_no")
    rows = lines.select("engine", "page_id", "line_no").join(m, ["engine", "page_id", "line_no"], "left").withColumn("is_marker", F.coalesce("is_marker", F.lit(False)))
    turn = F.coalesce((F.col("is_marker") != F.lag("is_marker").over(w)).cast("int"), F.lit(1))
    rows = rows.withColumn("_turn", turn).withColumn("segment", F.sum("_turn").over(w.rowsBetween(W.unboundedPreceding, 0)))
    runs = rows.groupBy("engine", "page_id", "segment", "is_marker").agg(F.min("line_no").alias("lo"), F.max("line_no").alias("hi"), F.count("*").alias("n_lines"))
    w = W.partitionBy("engine", "page_id").orderBy("segment")
    return runs.withColumn("lbm", F.lag("hi").over(w)).withColumn("rbm", F.lead("lo").over(w)).drop("segment")


# -- the few pages of one engine ---------------------------------------------------------------------------------------


def _pairs(pages: list[Page], pairing: str):
    if pairing == "ring":
        return list(zip(pages, pages[1:]))
    return [(pages[0], p) for p in pages[1:]] if pairing == "anchor" else list(combinations(pages, 2))


def _best(a: Page, xs: list[int], b: Page, ys: list[int]) -> dict[int, int]:
    """Line of a -> its most compatible line of b: nearest by path, then by line number, then the first."""
    by: dict = {}
    for m in ys:
        by.setdefault(tuple(b.lines[m].path), []).append(m)
    order: dict = {}  # path of a -> lines of b at the least path distance
    out = {}
    for n in xs:
        path = tuple(a.lines[n].path)
        if path not in order:
            far = {p: path_distance(path, p) for p in by}
            least = min(far.values())
            order[path] = sorted(m for p, ms in by.items() if far[p] == least for m in ms)
        ms = order[path]
        i = bisect_left(ms, n)
        out[n] = min(ms[max(0, i - 1) : i + 1], key=lambda m: (abs(n - m), m))
    return out


def marker_lines(pages: list[Page], c: Config = Config()) -> dict:
    """page id -> set of tentative marker lines."""
    votes: dict = {p.id: {} for p in pages}
    index = {}
    for p in pages:
        by: dict = {}
        for x, text in zip(p.lines, p.clean):
            if text:
                by.setdefault((text, x.path if c.exact_path else x.signature), []).append(x.no)
        index[p.id] = by
    for a, b in _pairs(pages, c.pairing):
        for key, xs in index[a.id].items():
            ys = index[b.id].get(key)
            if not ys:
                continue
            to, back = _best(a, xs, b, ys), _best(b, ys, a, xs)
            for n, m in to.items():
                if c.one_way or back[m] == n:
                    votes[a.id][n] = votes[a.id].get(n, 0) + 1
                    votes[b.id][m] = votes[b.id].get(m, 0) + 1
    return {p.id: {n for n, v in votes[p.id].items() if v >= c.min_pairs} for p in pages}


def without_repeats(page: Page, markers: set, sections: list[Section]) -> set:
    """Without lines whose cleaned text is in every record of one of the page's pattern sections."""
    false: set = set()
    for s in sections:
        each = [{page.clean[n] for n in range(a, b + 1)} for a, b in s.records]
        false |= set.intersection(*each) if each else set()
    return {n for n in markers if page.clean[n] not in false}


def marker_sections(page: Page, markers: set) -> list[Section]:
    """Maximal runs of lines that are no markers, with the markers beside them."""
    out, n, total = [], 0, len(page.lines)
    while n < total:
        if n in markers:
            n += 1
            continue
        lo = n
        while n < total and n not in markers:
            n += 1
        out.append(Section(lo, n - 1, [], "marker", lo - 1 if lo else None, n if n < total else None))
    return out
