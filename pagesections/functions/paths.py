"""Tag paths: text form, compact form, compatibility and distance (plain and as Column expressions)."""

from __future__ import annotations

import re

from pyspark.sql import Column, functions as F

_node = re.compile(r"<([^<>]+)>\s*([CS])")


def parse_path(text: str) -> list[tuple[str, str]]:
    """[(tag, direction)] of '<HTML>C<HEAD>S...'."""
    return [(t.upper(), d) for t, d in _node.findall(text)]


def format_path(nodes) -> str:
    return "".join(f"<{t}>{d}" for t, d in nodes)


def compact(nodes, tail: bool = False) -> tuple:
    """((tag, sibling steps before it), ...) of the nodes the path goes down from; steps after the last of these count
    only with ``tail``, as those of a nameless node."""
    out, skip = [], 0
    for tag, way in nodes:
        if way == "S":
            skip += 1
        else:
            out.append((tag, skip))
            skip = 0
    return (*out, ("", skip)) if tail else tuple(out)


def compatible(a, b) -> bool:
    return [t for t, _ in a] == [t for t, _ in b]


def path_distance(a, b) -> float | None:
    """Difference of sibling steps over the longer total; None for incompatible paths, 0 if neither has such steps."""
    if not compatible(a, b):
        return None
    x, y = [s for _, s in a], [s for _, s in b]
    longer = max(sum(x), sum(y))
    return sum(abs(p - q) for p, q in zip(x, y)) / longer if longer else 0.0


def tag_path(text: Column) -> Column:
    """array<struct<tag, dir>> of a path's text form."""
    parts = F.regexp_extract_all(text, F.lit(r"<([^<>]+)>\s*[CS]"), 1)
    ways = F.regexp_extract_all(text, F.lit(r"<[^<>]+>\s*([CS])"), 1)
    return F.zip_with(parts, ways, lambda t, d: F.struct(F.upper(t).alias("tag"), d.alias("dir")))


def compact_col(path: Column) -> Column:
    """array<struct<tag, skip>> of a tag_path column."""
    empty = F.struct(F.array().cast("array<struct<tag:string,skip:int>>").alias("nodes"), F.lit(0).alias("skip"))

    def step(s, n):
        down = F.struct(F.concat(s["nodes"], F.array(F.struct(n["tag"].alias("tag"), s["skip"].alias("skip")))).alias("nodes"), F.lit(0).alias("skip"))
        return F.when(n["dir"] == "C", down).otherwise(F.struct(s["nodes"].alias("nodes"), (s["skip"] + 1).alias("skip")))

    return F.aggregate(path, empty, step, lambda s: s["nodes"])


def signature(path: Column) -> Column:
    """What compatible paths have in common, and nothing else: a key to join on."""
    return F.concat_ws("/", F.transform(path, lambda n: n["tag"]))


def skips(path: Column) -> Column:
    return F.transform(path, lambda n: n["skip"].cast("int"))


def skip_distance(a: Column, b: Column) -> Column:
    """path_distance of compatible paths, from their arrays of sibling steps."""
    total = lambda x: F.aggregate(x, F.lit(0).cast("int"), lambda s, v: s + v)
    longer = F.greatest(total(a), total(b))
    differ = total(F.zip_with(a, b, lambda x, y: F.abs(x - y).cast("int")))
    return F.when(longer > 0, differ / longer).otherwise(F.lit(0.0))


def path_distance_col(a: Column, b: Column) -> Column:
    return F.when(signature(a) == signature(b), skip_distance(skips(a), skips(b)))
