"""Distance-based and information-theoretic measures over profiles.

A profile is a struct (ontology, concept, depth, ic, up) where ``up`` maps every ancestor below the artificial root (the concept itself included) to
(dist, depth, ic). The artificial root is never stored: it is common to all pairs, at distance depth(x) + depth(y), with depth 0 and no
information, and is added by arithmetic. Under isolated ontologies (``cross=False``) pairs without a shared ancestor are NULL.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..model import ROOT

RULES = ("min_path", "deepest", "max_ic")


def mrca(x: Column, y: Column, rule: str = "min_path", proper_ancestor: bool = False, cross: bool = True) -> Column:
    """struct(anc, n1, n2, depth, ic) of the most recent common ancestor; ties by depth, then by key."""
    if rule not in RULES:
        raise ValueError(f"unknown rule {rule}")
    ux, uy = x["up"], y["up"]
    shared = F.array_intersect(F.map_keys(ux), F.map_keys(uy))
    if proper_ancestor:
        shared = F.filter(shared, lambda k: (ux[k]["dist"] > 0) & (uy[k]["dist"] > 0))

    def entry(k: Column) -> Column:
        total, deep, ic = (ux[k]["dist"] + uy[k]["dist"]).cast("double"), -ux[k]["depth"].cast("double"), -ux[k]["ic"]
        order = {"min_path": (total, deep), "deepest": (deep, total), "max_ic": (ic, total)}[rule]
        return F.struct(order[0].alias("a"), order[1].alias("b"), k.alias("anc"), ux[k]["dist"].alias("n1"), uy[k]["dist"].alias("n2"), ux[k]["depth"].alias("depth"), ux[k]["ic"].alias("ic"))

    best = F.array_min(F.transform(shared, entry))
    found = F.struct(best["anc"].alias("anc"), best["n1"].alias("n1"), best["n2"].alias("n2"), best["depth"].alias("depth"), best["ic"].alias("ic"))
    root = F.struct(F.lit(ROOT).alias("anc"), x["depth"].alias("n1"), y["depth"].alias("n2"), F.lit(0).alias("depth"), F.lit(0.0).alias("ic"))
    return F.when(F.size(shared) > 0, found).when(F.lit(cross), root)


def path_len(m: Column) -> Column:
    """Edges on the shortest path through a common ancestor, from the result of ``mrca``."""
    return m["n1"] + m["n2"]


def edge_similarity(length: Column, longest: int | Column) -> Column:
    full = 2 * (F.lit(longest) if isinstance(longest, int) else longest)
    return (full - length).cast("double") / full


def conceptual(m: Column, root_depth: int = 1) -> Column:
    """Twice the ancestor's depth over that plus both distances; the root counts as depth ``root_depth``."""
    n3 = 2.0 * (m["depth"] + root_depth)
    return F.coalesce(F.try_divide(n3, m["n1"] + m["n2"] + n3), F.when(m.isNotNull(), F.lit(1.0)))


def inverse_path(length: Column) -> Column:
    return 1.0 / (1 + length)


def resnik(x: Column, y: Column, proper_ancestor: bool = False) -> Column:
    """Largest information content among common subsumers (``proper_ancestor``: other than x and y); 0 if only the artificial root is one."""
    shared = F.array_intersect(F.map_keys(x["up"]), F.map_keys(y["up"]))
    if proper_ancestor:
        shared = F.filter(shared, lambda k: (x["up"][k]["dist"] > 0) & (y["up"][k]["dist"] > 0))
    return F.coalesce(F.array_max(F.transform(shared, lambda k: x["up"][k]["ic"])), F.lit(0.0))


def lin(x: Column, y: Column, m: Column) -> Column:
    """Twice the ancestor's information over that of both; 0/0 is 1 for equal concepts, else 0."""
    return F.coalesce(F.try_divide(2 * m["ic"], x["ic"] + y["ic"]), F.when(x["concept"] == y["concept"], 1.0).otherwise(0.0))
