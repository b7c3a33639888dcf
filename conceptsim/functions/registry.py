"""The measure registry: names, stable numbers, ranges, and what each measure needs to be joined."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import sequence, taxonomy, vector


@dataclass(frozen=True)
class Measure:
    """``fn(x, y, ctx)``: x and y give the columns of the inputs in ``needs``; ctx has the common ancestor and the settings."""

    name: str
    number: int
    family: str
    fn: Callable[[Inputs, Inputs, Context], Column]
    needs: tuple[str, ...]
    low: float | None
    high: float | None
    symmetric: bool
    description: str


@dataclass(frozen=True)
class Inputs:
    profile: Column
    features: Column | None = None
    path: Column | None = None
    terms: Column | None = None
    norm: Column | None = None


@dataclass(frozen=True)
class Context:
    mrca: Column | None
    longest: int
    costs: sequence.Costs = sequence.Costs()
    root_depth: int = 1
    proper: bool = False


_MEASURES: dict[str, Measure] = {}


def register_measure(name: str, fn, needs: tuple[str, ...] = ("profile",), range: tuple[float | None, float | None] = (0.0, 1.0), symmetric: bool = True, family: str = "user", description: str = "", number: int | None = None) -> Measure:
    """Add a measure; a name is taken once. Numbers of built-in measures never change."""
    if name in _MEASURES:
        raise ValueError(f"measure {name} exists")
    m = Measure(name, number if number is not None else 1000 + sum(x.number >= 1000 for x in _MEASURES.values()), family, fn, tuple(needs), *range, symmetric, description)
    _MEASURES[name] = m
    return m


def unregister_measure(name: str) -> None:
    _MEASURES.pop(name, None)


def measure(which: str | int) -> Measure:
    """By name or number; unknown ones fail here, before any plan is made."""
    for m in _MEASURES.values():
        if which in (m.name, m.number):
            return m
    raise KeyError(f"unknown measure {which!r}; known: {', '.join(_MEASURES)}")


def measure_id(name: str) -> int:
    return measure(name).number


def measures(spark: SparkSession) -> DataFrame:
    rows = [(m.name, m.number, m.family, m.low, m.high, m.symmetric, ",".join(m.needs), m.description) for m in _MEASURES.values()]
    return spark.createDataFrame(rows, "name string, number int, family string, low double, high double, symmetric boolean, needs string, description string")


def combine(name: str, weights: dict[str, float], how: str = "mean", scale: dict[str, float] | None = None) -> Measure:
    """Weighted mean, minimum or maximum of registered measures. ``scale`` divides a part first (for unbounded ones such as resnik)."""
    parts = [(measure(k), w, (scale or {}).get(k, 1.0)) for k, w in weights.items()]
    if how not in ("mean", "min", "max") or not parts or sum(weights.values()) <= 0:
        raise ValueError("how must be mean, min or max, with positive weights")

    def fn(x: Inputs, y: Inputs, ctx: Context) -> Column:
        values = [m.fn(x, y, ctx) / F.lit(s) for m, _, s in parts]
        if how == "mean":
            total = F.lit(0.0)
            for v, (_, w, _) in zip(values, parts, strict=True):
                total = total + v * F.lit(float(w))
            return total / F.lit(float(sum(weights.values())))
        return values[0] if len(values) == 1 else (F.least if how == "min" else F.greatest)(*values)

    needs = tuple(dict.fromkeys(n for m, _, _ in parts for n in m.needs))
    return register_measure(name, fn, needs, (0.0, 1.0), all(m.symmetric for m, _, _ in parts), "combination", f"{how} of {', '.join(weights)}")


def _length(ctx: Context) -> Column:
    return taxonomy.path_len(ctx.mrca)


register_measure("conceptual", lambda x, y, c: taxonomy.conceptual(c.mrca, c.root_depth), ("profile", "mrca"), (0.0, 1.0), True, "distance", "twice the ancestor's depth over that plus both distances", 1)
register_measure("sequence", lambda x, y, c: sequence.seq_similarity(x.path, y.path, c.costs), ("path",), (0.0, 1.0), True, "string", "edit distance of the strings of concepts from the root", 2)
register_measure("lin", lambda x, y, c: taxonomy.lin(x.profile, y.profile, c.mrca), ("profile", "mrca"), (0.0, 1.0), True, "information", "shared information over the information of both", 3)
register_measure("resnik", lambda x, y, c: taxonomy.resnik(x.profile, y.profile, c.proper), ("profile",), (0.0, None), True, "information", "largest information content of a common subsumer", 4)
register_measure("inverse_path", lambda x, y, c: taxonomy.inverse_path(_length(c)), ("profile", "mrca"), (0.0, 1.0), True, "distance", "one over one plus the path length", 5)
register_measure("edge", lambda x, y, c: taxonomy.edge_similarity(_length(c), c.longest), ("profile", "mrca"), (0.0, 1.0), True, "distance", "share of the longest possible path not used", 6)


def _text(kind: str):
    def fn(x: Inputs, y: Inputs, ctx: Context) -> Column:
        return vector.sparse(kind, vector.term_dot(x.terms, y.terms), x.norm, y.norm)

    return fn


register_measure("tfidf", _text("cosine"), ("terms",), (0.0, 1.0), True, "text", "cosine of TF-IDF vectors of the descriptions", 7)
register_measure("tfidf_jaccard", _text("extended_jaccard"), ("terms",), (0.0, 1.0), True, "text", "extended Jaccard of TF-IDF vectors", 8)
register_measure("tfidf_overlap", _text("overlap"), ("terms",), (0.0, None), True, "text", "overlap of TF-IDF vectors", 9)
for _n, _kind in enumerate(vector.KINDS):
    register_measure(f"features_{_kind}", lambda x, y, c, k=_kind: vector.binary(k, x.features, y.features), ("features",), (0.0, 1.0), True, "vector", f"{_kind} of binary feature vectors", 10 + _n)
