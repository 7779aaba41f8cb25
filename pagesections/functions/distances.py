"""Distances of lines, blocks and records, and what a section's partition is worth: as Columns and in plain Python.

In Columns a line is a struct (type int, x int, attrs array<string>) and a record an array of lines.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, functions as F

from ..config import Config
from ..sources.html import HEADING, IMAGE, IMAGE_TEXT, LINK, MIXED, TEXT
from .treedist import edit_distance, forest_distance

#: Line types that differ by half; others differ wholly.
RELATED = {(TEXT, MIXED), (LINK, MIXED), (IMAGE, IMAGE_TEXT), (TEXT, IMAGE_TEXT), (TEXT, HEADING)}
HALF = RELATED | {(b, a) for a, b in RELATED}


# -- plain Python -----------------------------------------------------------------------------------------------------


def type_distance(a: int, b: int) -> float:
    return 0.0 if a == b else 0.5 if (a, b) in HALF else 1.0


def position_distance(a: int, b: int, k: float = 0.127) -> float:
    return min(1.0, k * math.log1p(abs(a - b)))


def attr_distance(a, b) -> float:
    a, b = set(a), set(b)
    return 1 - len(a & b) / max(len(a), len(b)) if a or b else 0.0


def line_distance(a, b, c: Config = Config()) -> float:
    """a, b: (type, x, attrs)."""
    return c.u[0] * type_distance(a[0], b[0]) + c.u[1] * position_distance(a[1], b[1], c.k) + c.u[2] * attr_distance(a[2], b[2])


def _mean_pairs(items, distance) -> float:
    n = len(items)
    return sum(distance(items[i], items[j]) for i in range(n) for j in range(i + 1, n)) / (n * (n - 1) / 2) if n > 1 else 0.0


def diversity(lines, c: Config = Config()) -> float:
    """Mean distance of a record's lines, by counts of its different lines."""
    n = len(lines)
    if n < 2:
        return c.singleton_diversity
    count: dict = {}
    for x in lines:
        key = (x[0], x[1], tuple(x[2]))
        count[key] = count.get(key, 0) + 1
    kinds = list(count)
    total = sum(count[a] * count[b] * line_distance(a, b, c) for i, a in enumerate(kinds) for b in kinds[i + 1 :])
    return total / (n * (n - 1) / 2)


def block_features(lines) -> tuple:
    """(type codes, shape relative to the left edge, left edge, attributes of the lines)."""
    left = min(x[1] for x in lines)
    return tuple(x[0] for x in lines), tuple(x[1] - left for x in lines), left, tuple(tuple(x[2]) for x in lines)


def block_distances(a, b, c: Config = Config(), graded: bool = False) -> tuple[float, float, float, float]:
    """Type, shape, position and attribute distance of two blocks' features."""
    n = max(len(a[0]), len(b[0]))
    sub = attr_distance if graded else None
    return edit_distance(a[0], b[0]) / n, edit_distance(a[1], b[1]) / n, position_distance(a[2], b[2], c.k), edit_distance(a[3], b[3], sub) / n


def record_distance(a, b, c: Config = Config()) -> float:
    """a, b: (forest, features)."""
    forest = forest_distance(a[0], b[0], c.tree) if c.v[0] else 0.0
    rest = block_distances(a[1], b[1], c, c.attr_graded) if any(c.v[1:]) else (0, 0, 0, 0)
    return c.v[0] * forest + sum(w * d for w, d in zip(c.v[1:], rest))


def inter_record(records, distance) -> float:
    return _mean_pairs(records, distance)


def cohesion(diversities, inter: float) -> float:
    return sum(diversities) / len(diversities) / (1 + inter) if diversities else 0.0


# -- Columns ----------------------------------------------------------------------------------------------------------


def line_type_distance(a: Column, b: Column) -> Column:
    half = F.lit(False)
    for x, y in sorted(HALF):
        half = half | ((a == x) & (b == y))
    return F.when(a == b, F.lit(0.0)).when(half, F.lit(0.5)).otherwise(F.lit(1.0))


def line_pos_distance(a: Column, b: Column, k: float = 0.127) -> Column:
    return F.least(F.lit(1.0), F.lit(k) * F.log1p(F.abs(a - b).cast("double")))


def line_attr_distance(a: Column, b: Column) -> Column:
    most = F.greatest(F.size(F.array_distinct(a)), F.size(F.array_distinct(b)))
    return F.when(most > 0, 1 - F.size(F.array_intersect(a, b)) / most).otherwise(F.lit(0.0))


def line_distance_col(a: Column, b: Column, c: Config = Config()) -> Column:
    return F.lit(c.u[0]) * line_type_distance(a["type"], b["type"]) + F.lit(c.u[1]) * line_pos_distance(a["x"], b["x"], c.k) + F.lit(c.u[2]) * line_attr_distance(a["attrs"], b["attrs"])


def _sum(xs: Column) -> Column:
    return F.aggregate(xs, F.lit(0.0), lambda s, v: s + v)


def _pairs(xs: Column, distance) -> Column:
    """Mean of ``distance`` over pairs of the array's items; 0 for fewer than two."""
    n = F.size(xs)
    rows = F.transform(xs, lambda a, i: _sum(F.transform(F.slice(xs, i + 2, n), lambda b: distance(a, b))))
    return F.when(n > 1, _sum(rows) / (n * (n - 1) / 2)).otherwise(F.lit(0.0))


def record_diversity(record: Column, c: Config = Config()) -> Column:
    return F.when(F.size(record) > 1, _pairs(record, lambda a, b: line_distance_col(a, b, c))).otherwise(F.lit(c.singleton_diversity))


def record_features(record: Column) -> Column:
    """What block distances need of a record: struct (n, types, left, shape, sets); take it once a record, as its own
    column, where records are compared pairwise."""
    left = F.array_min(F.transform(record, lambda x: x["x"]))
    return F.struct(
        F.size(record).alias("n"), F.concat_ws("", F.transform(record, lambda x: x["type"].cast("string"))).alias("types"), left.alias("left"),
        F.transform(record, lambda x: x["x"] - left).alias("shape"), F.transform(record, lambda x: F.array_join(F.array_sort(F.array_distinct(x["attrs"])), "\1")).alias("sets"),
    )


def _longer(a: Column, b: Column) -> Column:
    return F.greatest(a["n"], b["n"])


def _let(value: Column, body) -> Column:
    """``body`` of a value that is computed once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def _coded(xs: Column, values: Column) -> Column:
    """An array as text: each value is the character of its place in ``values``."""
    place = lambda v: F.lpad(F.hex(0x10000 + F.array_position(values, v)), 8, "0")
    return F.decode(F.unhex(F.concat_ws("", F.transform(xs, place))), "UTF-32")


def _sequence_distance(a: Column, b: Column, n: Column) -> Column:
    """Edit distance of two arrays over ``n``; each value of the two gets a character of its own."""
    return _let(F.array_distinct(F.concat(a, b)), lambda values: F.levenshtein(_coded(a, values), _coded(b, values))) / n


def _types(a: Column, b: Column) -> Column:
    return F.levenshtein(a["types"], b["types"]) / _longer(a, b)


def _shapes(a: Column, b: Column) -> Column:
    return _sequence_distance(a["shape"], b["shape"], _longer(a, b))


def _sets(a: Column, b: Column) -> Column:
    return _sequence_distance(a["sets"], b["sets"], _longer(a, b))


def block_type_distance(a: Column, b: Column) -> Column:
    return _types(record_features(a), record_features(b))


def block_shape_distance(a: Column, b: Column) -> Column:
    """Edit distance of left edges relative to the block's."""
    return _shapes(record_features(a), record_features(b))


def block_pos_distance(a: Column, b: Column, k: float = 0.127) -> Column:
    return line_pos_distance(record_features(a)["left"], record_features(b)["left"], k)


def block_attr_distance(a: Column, b: Column) -> Column:
    """Edit distance of the lines' attribute sets."""
    return _sets(record_features(a), record_features(b))


def _weighted(parts: list, c: Config, forest: Column | None) -> Column:
    """The weighted sum of the parts; without a forest distance its weight goes to the other four in proportion."""
    weights = list(c.v[1:])
    if forest is None:
        weights = [w / sum(weights) for w in weights]
    else:
        parts, weights = [forest, *parts], list(c.v)
    return sum((F.lit(w) * p for w, p in zip(weights[1:], parts[1:])), F.lit(weights[0]) * parts[0])


def features_distance(a: Column, b: Column, c: Config = Config(), forest: Column | None = None) -> Column:
    """Record distance by record_features."""
    return _weighted([_types(a, b), _shapes(a, b), line_pos_distance(a["left"], b["left"], c.k), _sets(a, b)], c, forest)


def record_distance_col(a: Column, b: Column, c: Config = Config(), forest: Column | None = None) -> Column:
    return features_distance(record_features(a), record_features(b), c, forest)


def inter_features(features: Column, c: Config = Config()) -> Column:
    """Mean distance over pairs of an array of record_features.  Shapes and sets become texts by what the whole section
    has, once a record, so that a pair is three native edit distances."""

    def text(f, shapes, sets):
        return F.struct(f["n"].alias("n"), f["types"].alias("types"), f["left"].alias("left"), _coded(f["shape"], shapes).alias("shape"), _coded(f["sets"], sets).alias("sets"))

    def distance(a, b):
        edits = lambda k: F.levenshtein(a[k], b[k]) / _longer(a, b)
        return _weighted([edits("types"), edits("shape"), line_pos_distance(a["left"], b["left"], c.k), edits("sets")], c, None)

    every = lambda k: F.array_distinct(F.flatten(F.transform(features, lambda f: f[k])))
    return _let(every("shape"), lambda shapes: _let(every("sets"), lambda sets: _let(F.transform(features, lambda f: text(f, shapes, sets)), lambda xs: _pairs(xs, distance))))


def inter_record_distance(records: Column, c: Config = Config()) -> Column:
    return inter_features(F.transform(records, record_features), c)


def mean_diversity_col(records: Column, c: Config = Config()) -> Column:
    return _sum(F.transform(records, lambda r: record_diversity(r, c))) / F.size(records)


def cohesion_col(records: Column, c: Config = Config()) -> Column:
    return mean_diversity_col(records, c) / (1 + inter_record_distance(records, c))


def avg_distance_to(record: Column, group: Column, c: Config = Config()) -> Column:
    return _sum(F.transform(group, lambda g: record_distance_col(record, g, c))) / F.size(group)
