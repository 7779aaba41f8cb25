"""Extraction rules from groups of section instances, families of rules, and their use on a page."""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable

from ..config import Config
from .page import Page, Section
from .partition import choose, merged, split


def merge_paths(paths: list) -> list:
    """[[tag, least skip, most skip], ...] of the paths whose tags are the most frequent."""
    tags = Counter(tuple(t for t, _ in p) for p in paths)
    best = max(tags, key=lambda t: (tags[t], -len(t), t))
    same = [p for p in paths if tuple(t for t, _ in p) == best]
    return [[t, min(p[i][1] for p in same), max(p[i][1] for p in same)] for i, t in enumerate(best)]


def majority(texts: list) -> tuple[list, bool]:
    """(those in more than half, False), or (the most frequent one, True)."""
    count = Counter(t for t in texts if t)
    if not count:
        return [], False
    most = sorted(t for t, n in count.items() if 2 * n > len(texts))
    return (most, False) if most else ([max(sorted(count), key=count.get)], True)


def top_of(page: Page, s: Section) -> int:
    return page.subtree(s.lo, s.hi)


def build(group: list[tuple[Page, Section]], inner_texts=frozenset()) -> dict | None:
    """One rule of the instances of one section; none where the only left marker is a text that records have too."""
    many = [(p, s) for p, s in group if len(s.records) > 1] or group
    pref = merge_paths([p.tree.path(top_of(p, s)) for p, s in many])
    seps = Counter(x for p, s in many for x in s.seps)
    lefts = [p.clean[s.left] if s.left is not None else "" for p, s in group]
    rights = [p.clean[s.right] if s.right is not None else "" for p, s in group]
    left, weak_left = majority(lefts)
    left = [t for t in left if t not in inner_texts]
    if not left and any(lefts):
        return None
    right, weak_right = majority(rights)
    right = [t for t in right if t not in inner_texts]
    attrs = lambda side: sorted({p.lines[n].attrs for p, s in group if (n := getattr(s, side)) is not None})
    inner = sorted({x.attrs for p, s in group for x in p.lines[s.lo : s.hi + 1]})
    return {
        "pref": pref, "seps": [x for x, _ in sorted(seps.items(), key=lambda x: (-x[1], x[0]))], "left": left, "right": sorted({r for r in rights if r and r not in inner_texts}) if weak_right else right,
        "weak": weak_left or weak_right, "left_attrs": [list(a) for a in attrs("left")], "right_attrs": [list(a) for a in attrs("right")],
        "record_attrs": [list(a) for a in inner], "order": min(s.lo for _, s in group), "instances": len(group),
    }


# -- families ---------------------------------------------------------------------------------------------------------


def _marks(rules: list[dict], shared_rights: bool = False) -> tuple[list, list] | None:
    """Attributes that all left markers share and no record line has, and those of right markers that no record has; by
    ``shared_rights`` right markers, where there are any, must share theirs as well."""
    lefts = {tuple(a) for r in rules for a in r["left_attrs"]}
    inner = {tuple(a) for r in rules for a in r["record_attrs"]}
    rights = {tuple(a) for r in rules for a in r["right_attrs"]}
    if len(lefts) != 1 or lefts & inner or not next(iter(lefts)):
        return None
    if shared_rights and rights and (len(rights) != 1 or rights & inner):
        return None
    return list(next(iter(lefts))), [list(a) for a in sorted(rights - inner)]


def _tags(r: dict) -> tuple:
    return tuple(t for t, _, _ in r["pref"])


def build_type1(rules: list[dict], c: Config = Config()) -> tuple[list[dict], list[dict]]:
    """Families of rules with one prefix path and one separator set; and the rules that are in none."""
    return _gather(rules, c, lambda r: (repr(r["pref"]), tuple(sorted(r["seps"]))), lambda rs: {"kind": 1, "pref": rs[0]["pref"], "spref": None})


def build_type2(rules: list[dict], c: Config = Config()) -> tuple[list[dict], list[dict]]:
    """Families of rules whose prefix paths begin alike and end alike, with one separator set; between the two the
    paths differ, in the numbers of skipped siblings or in their tags."""

    def make(rs):
        paths = [[tuple(x) for x in r["pref"]] for r in rs]
        n = min(map(len, paths))
        a = next((i for i in range(n) if len({p[i] for p in paths}) > 1), n)
        z = next((i for i in range(n - a) if len({p[-1 - i] for p in paths}) > 1), n - a)
        if not a:
            return None
        return {"kind": 2, "pref": [list(x) for x in paths[0][:a]], "spref": [list(x) for x in paths[0][len(paths[0]) - z :]] if z else []}

    families, rest = _gather(rules, c, lambda r: (_tags(r), tuple(sorted(r["seps"]))), make)
    # what is left differs in its tags: members must begin alike beyond the body and end alike
    ends = lambda r: (tuple(map(tuple, r["pref"][:3])), tuple(map(tuple, r["pref"][-1:])))
    more, rest = _gather(rest, c, lambda r: (ends(r) if len(r["pref"]) > 3 else repr(r), tuple(sorted(r["seps"]))), lambda rs: make(rs) if len({_tags(r) for r in rs}) > 1 else None)
    return families + more, rest


def _gather(rules, c: Config, key: Callable, make: Callable) -> tuple[list[dict], list[dict]]:
    by: dict = {}
    for r in rules:
        by.setdefault(key(r), []).append(r)
    families, rest = [], []
    for _, rs in sorted(by.items(), key=lambda x: repr(x[0])):
        marks = _marks(rs, c.family_rights == "shared") if len(rs) > 1 else None
        made = make(rs) if marks else None
        if not made:
            rest += rs
            continue
        families.append(made | {"tags": [list(t) for t in sorted({_tags(r) for r in rs})], "seps": rs[0]["seps"], "left_attrs": marks[0], "right_attrs": marks[1], "members": [r["left"] for r in rs], "rights": sorted({t for r in rs for t in r["right"]}), "order": min(r["order"] for r in rs)})
    return families, rest


BUILDERS: dict[str, Callable] = {"type1": build_type1, "type2": build_type2}


def register(name: str, builder: Callable) -> None:
    """Adds a family builder: (rules, config) -> (families, rules that are left)."""
    BUILDERS[name] = builder


def build_families(rules: list[dict], c: Config = Config()) -> tuple[list[dict], list[dict]]:
    families, rest = [], rules
    for builder in BUILDERS.values():
        made, rest = builder(rest, c)
        families += made
    return families, rest


# -- use --------------------------------------------------------------------------------------------------------------


def nested(page: Page, r: tuple, sep: str) -> list[tuple]:
    """What a record is cut into by the children ``sep`` of its own subtree; the record where it doesn't begin with one."""
    top = page.subtree(*r)
    child = page.starts_record(r[0], top)
    return split(page, *r, sep, top) if child is not None and page.sep_of(child) == sep else [r]


def cut(page: Page, lo: int, hi: int, top: int, seps: list[str]) -> list[tuple]:
    """Records of a span by the first separator that is there; ``tr/td`` cuts by tr, and these by td, and ``p*2`` makes
    one record of two."""
    for sep in seps:
        path, _, k = sep.partition("*")
        name, *inner = path.split("/")
        if name == "whole":
            continue
        starts = [n for n in range(lo, hi + 1) if (c := page.starts_record(n, top)) is not None and page.sep_of(c) == name]
        if starts and starts[0] == lo:
            records = split(page, lo, hi, name, top)
            for n in inner:
                records = [x for r in records for x in nested(page, r, n)]
            return merged(records, int(k or 1))
    if "whole" in seps and len(seps) == 1:
        return [(lo, hi)]
    return choose(page, lo, hi)[0]


def _under(page: Page, lo: int, hi: int, pref: list, tags: list | None = None) -> tuple[int, int, int] | None:
    """(first line, last line, node): the part of the span under a node the prefix path leads to; a family may have
    several paths, of which the one that leads somewhere first counts."""
    found = [_at(page, lo, hi, t) for t in tags or [[t for t, _, _ in pref]]]
    return min((x for x in found if x), key=lambda x: (x[0], -x[1]), default=None)


def _at(page: Page, lo: int, hi: int, tags: list) -> tuple[int, int, int] | None:
    depth = len(tags) - 1
    for n in range(lo, hi + 1):
        leaf = page.lines[n].leaves[0]
        if page.tree.depth[leaf] <= depth:
            continue
        node = page.tree.up(leaf, depth)
        if [t for t, _ in page.tree.path(node)] != tags:
            continue
        last = n
        while last < hi and page.tree.depth[page.lines[last + 1].leaves[0]] > depth and page.tree.up(page.lines[last + 1].leaves[0], depth) == node:
            last += 1
        return n, last, node
    return None


def extract(page: Page, model: dict) -> list[Section]:
    """Sections of a page by an engine's rules and families, in page order."""
    rules, families, stops = model["rules"], model["families"], set(model["stops"])
    heads = {t for r in rules for t in r["left"]} | {t for f in families for m in f["members"] for t in m}
    ends = stops | heads | {t for r in rules for t in r["right"]} | {t for f in families for t in f.get("rights", ())}
    family_marks = [(tuple(f["left_attrs"]), {tuple(a) for a in f["right_attrs"]}) for f in families]
    total, taken = len(page.lines), set()
    out: list[Section] = []

    def is_end(n: int) -> bool:
        attrs = page.lines[n].attrs
        return page.clean[n] in ends or any(attrs == a for a, _ in family_marks)

    def add(lo: int, hi: int, pref, tags, seps, origin: str, left) -> None:
        found = _under(page, lo, hi, pref, tags)
        if found is None or any(n in taken for n in range(found[0], found[1] + 1)):
            return
        a, b, top = found
        out.append(Section(a, b, cut(page, a, b, top, seps), origin, left, b + 1 if b + 1 < total else None, frozenset(seps)))
        taken.update(range(a, b + 1))

    for r in sorted(rules, key=lambda r: r["order"]):
        starts = [n for n in range(total) if page.clean[n] in r["left"]] if r["left"] else [-1]
        for n in starts:
            lo = hi = n + 1
            while hi < total and not is_end(hi):
                hi += 1
            if hi > lo:
                add(lo, hi - 1, r["pref"], None, r["seps"], "rule", n if n >= 0 else None)
    for f, (mark, right) in zip(families, family_marks):
        for n in range(total):
            if page.lines[n].attrs != mark or n in taken:
                continue
            lo = hi = n + 1
            while hi < total and not is_end(hi) and page.lines[hi].attrs not in right:
                hi += 1
            if hi > lo:
                add(lo, hi - 1, f["pref"], f["tags"], f["seps"], "family", n)
    return sorted(out, key=lambda s: s.lo)
