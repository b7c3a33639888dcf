"""Vector measures as column expressions: cosine, extended Jaccard, overlap on binary (feature sets), dense and sparse vectors.

Binary vectors are never built: for sorted feature sets x and y the inner product is the size of their intersection.
Vectors of norm zero give 0.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

KINDS = ("cosine", "extended_jaccard", "overlap")


def _from_products(kind: str, dot: Column, xx: Column, yy: Column) -> Column:
    """The measure from the inner product and the two squared Euclidean norms."""
    below = {"cosine": F.sqrt(xx) * F.sqrt(yy), "extended_jaccard": xx + yy - dot, "overlap": F.least(xx, yy)}[kind]
    return F.coalesce(F.try_divide(dot, below), F.lit(0.0))


def binary(kind: str, x: Column, y: Column) -> Column:
    size = lambda c: F.size(c).cast("double")
    return _from_products(kind, size(F.array_intersect(x, y)), size(x), size(y))


def dot(x: Column, y: Column) -> Column:
    return F.aggregate(F.zip_with(x, y, lambda a, b: a.cast("double") * b.cast("double")), F.lit(0.0), lambda s, v: s + v)


def dense(kind: str, x: Column, y: Column, xx: Column | None = None, yy: Column | None = None) -> Column:
    """``xx``, ``yy``: squared norms where they are stored, so that they are not recomputed per pair."""
    return _from_products(kind, dot(x, y), dot(x, x) if xx is None else xx, dot(y, y) if yy is None else yy)


def sparse(kind: str, product: Column, xx: Column, yy: Column) -> Column:
    """From the summed products of shared terms and the squared norms of both documents."""
    return _from_products(kind, product, xx, yy)


def l1_norm(x: Column) -> Column:
    return F.aggregate(x, F.lit(0.0), lambda s, v: s + F.abs(v.cast("double")))


def l2_norm(x: Column) -> Column:
    return F.sqrt(dot(x, x))


def to_binary(fx: Column, fy: Column) -> tuple[Column, Column]:
    """Both sides as 0/1 vectors over the sorted union of the features (for display and checks)."""
    axis = F.array_sort(F.array_union(fx, fy))
    flag = lambda f: F.transform(axis, lambda a: F.array_contains(f, a).cast("double"))
    return flag(fx), flag(fy)


def term_dot(x: Column, y: Column) -> Column:
    """Inner product of two lists of (term, weight), each term once per list: one sort of both, then equal neighbours are multiplied."""
    start = F.struct(F.lit("").alias("t"), F.lit(0.0).alias("w"), F.lit(0.0).alias("s"))
    step = lambda a, e: F.struct(e["term"].alias("t"), e["weight"].alias("w"), (a["s"] + F.when(a["t"] == e["term"], a["w"] * e["weight"]).otherwise(0.0)).alias("s"))
    return F.aggregate(F.array_sort(F.concat(x, y)), start, step, lambda a: a["s"])
