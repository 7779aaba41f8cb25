"""Tree and forest distances as Column functions over trees in JSON: ["tag", child, child, ...]; forests are lists of these.

Kernels run in Arrow batches, and the edit distances keep what they found for pairs of trees within a worker.  The
lower bound stays in the JVM."""

from __future__ import annotations

import json

from pyspark.sql import Column, functions as F

from . import treedist as T


def to_tree(x) -> tuple:
    return x[0], tuple(map(to_tree, x[1:]))


def tree_distance_col(a: Column, b: Column, variant: str = "ordered", bound: float | None = None) -> Column:
    """Null for null trees.  With ``bound``, pairs whose lower bound is above it are 1 without a look at the trees."""

    @F.arrow_udf("double")
    def run(x, y):
        import pyarrow as pa

        out = [None if p is None or q is None else T.tree_distance(to_tree(json.loads(p)), to_tree(json.loads(q)), variant) for p, q in zip(x.to_pylist(), y.to_pylist())]
        return pa.array(out, pa.float64())

    if bound is None:
        return run(a, b)
    far = tree_lower_bound_col(a, b) > bound
    return F.when(far, F.lit(1.0)).otherwise(run(F.when(~far, a), F.when(~far, b)))


def forest_distance_col(a: Column, b: Column, variant: str = "ordered") -> Column:
    @F.arrow_udf("double")
    def run(x, y):
        import pyarrow as pa

        trees = lambda s: tuple(to_tree(t) for t in json.loads(s))
        out = []
        for p, q in zip(x.to_pylist(), y.to_pylist()):
            if p is None or q is None:
                out.append(None)
            else:
                f, g = trees(p), trees(q)
                out.append(T.forest_distance(f, g, variant) if f or g else 0.0)
        return pa.array(out, pa.float64())

    return run(a, b)


def _tags(a: Column) -> Column:
    """The tags in preorder, one character each (of 20,000 by hash)."""
    each = F.regexp_extract_all(a, F.lit(r'"([^"]*)"'), 1)
    char = lambda t: F.decode(F.unhex(F.lpad(F.hex(0x4E00 + F.pmod(F.hash(t), F.lit(20000))), 4, "0")), "UTF-16BE")
    return F.concat_ws("", F.transform(each, char))


def tree_lower_bound_col(a: Column, b: Column) -> Column:
    """Never above the ordered tree distance (equal characters for different tags only lower it)."""
    x, y = _tags(a), _tags(b)
    return F.least(F.lit(1.0), F.levenshtein(x, y) / F.greatest(F.length(x), F.length(y)))
