"""Hierarchy primitives: closure with shortest distances, depth, longest path, subtrees, paths, profiles, unrestricted paths.

Joins run on the closure without the artificial root: that key would hold all concepts. Its share is arithmetic.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import ROOT
from . import unify as U
from .scratch import cut, small


def closure(concepts: DataFrame, isa: DataFrame, max_depth: int | None = None) -> DataFrame:
    """(ontology, concept, ancestor, dist): reflexive, shortest distances. Semi-naive: a round extends only the newest rows."""
    edges = isa.select("ontology", F.col("child").alias("ancestor"), "parent").where(F.col("parent") != ROOT)
    front = concepts.select("ontology", "concept", F.col("concept").alias("ancestor"), F.lit(0).alias("dist"))
    front = cut(front)
    fronts, level = [front], 0  # each round stores its own rows only
    while max_depth is None or level < max_depth:
        level += 1
        step = front.join(edges, ["ontology", "ancestor"]).select("ontology", "concept", F.col("parent").alias("ancestor")).distinct()
        front = cut(step.join(reduce(DataFrame.unionByName, fronts), ["ontology", "concept", "ancestor"], "left_anti").withColumn("dist", F.lit(level)))
        if front.isEmpty():
            break
        fronts.append(front)
    return reduce(DataFrame.unionByName, fronts)


def closure_by_doubling(concepts: DataFrame, isa: DataFrame) -> DataFrame:
    """The same by squaring: about log2(depth) rounds, for deep hierarchies."""
    edges = isa.where(F.col("parent") != ROOT).select("ontology", F.col("child").alias("concept"), F.col("parent").alias("ancestor"), F.lit(1).alias("dist"))
    reach = cut(concepts.select("ontology", "concept", F.col("concept").alias("ancestor"), F.lit(0).alias("dist")).unionByName(edges).groupBy("ontology", "concept", "ancestor").agg(F.min("dist").alias("dist")))
    size, before = reach.agg(F.count(F.lit(1)), F.sum("dist")).first(), None
    while size != before:
        up = reach.select("ontology", F.col("concept").alias("ancestor"), F.col("ancestor").alias("top"), F.col("dist").alias("more"))
        reach = cut(reach.join(up, ["ontology", "ancestor"]).groupBy("ontology", "concept", F.col("top").alias("ancestor")).agg(F.min(F.col("dist") + F.col("more")).alias("dist")))
        before, size = size, reach.agg(F.count(F.lit(1)), F.sum("dist")).first()
    return reach


def depths(clo: DataFrame, concepts: DataFrame, isa: DataFrame, mode: str = "super_root") -> DataFrame:
    """(ontology, concept, depth): edges to the unified root (1 for the roots of ontologies; 0 where they are merged)."""
    tops = U.roots(concepts, isa).select("ontology", F.col("concept").alias("ancestor"))
    return clo.join(small(tops), ["ontology", "ancestor"]).groupBy("ontology", "concept").agg((F.min("dist") + (0 if mode == "merged_root" else 1)).alias("depth"))


def levels(isa: DataFrame, limit: int = 10_000) -> DataFrame:
    """(concept, level): the numbers of edges of all paths from the artificial root (or, without one, from the tops) to a concept; a cycle exceeds ``limit`` and fails."""
    edges = cut(isa.select("child", "parent").distinct())
    front, level = edges.where(F.col("parent") == ROOT).select(F.col("child").alias("concept")).distinct(), 1
    if front.isEmpty():
        front, level = edges.select(F.col("parent").alias("concept")).distinct().join(edges.select(F.col("child").alias("concept")), "concept", "left_anti"), 0
    found = [front.withColumn("level", F.lit(level))]
    while True:
        front = cut(front.withColumnRenamed("concept", "parent").join(edges, "parent").select(F.col("child").alias("concept")).distinct())
        if front.isEmpty():
            return reduce(DataFrame.unionByName, found)
        level += 1
        if level > limit:
            raise ValueError("the is-a graph has a cycle")
        found.append(front.withColumn("level", F.lit(level)))


def max_depth(isa: DataFrame, limit: int = 10_000) -> int:
    """Edges on the longest path from the artificial root to a leaf; a cycle exceeds ``limit`` and fails."""
    return levels(isa, limit).agg(F.max("level")).first()[0] or 0


def subtree(clo: DataFrame, ontology: str, concept: str, include_root: bool = True) -> DataFrame:
    """(ontology, concept) at or below a concept."""
    rows = clo.where((F.col("ontology") == ontology) & (F.col("ancestor") == concept))
    return (rows if include_root else rows.where("dist > 0")).select("ontology", "concept")


def root_paths(concepts: DataFrame, isa: DataFrame, depth: DataFrame, longest: int) -> DataFrame:
    """(ontology, concept, path): keys from the ontology's root down to the concept, by the least deep parent (ties: key)."""
    d = depth.select("ontology", F.col("concept").alias("parent"), "depth")
    best = isa.where(F.col("parent") != ROOT).join(d, ["ontology", "parent"]).groupBy("ontology", F.col("child").alias("concept")).agg(F.min(F.struct("depth", "parent"))["parent"].alias("parent"))
    front = U.roots(concepts, isa).select("ontology", "concept", F.array("concept").alias("path"))
    done = front = cut(front)
    for _ in range(longest):
        above = front.select("ontology", F.col("concept").alias("parent"), "path")
        front = cut(best.join(above, ["ontology", "parent"]).select("ontology", "concept", F.concat("path", F.array("concept")).alias("path")))
        if front.isEmpty():
            break
        done = done.unionByName(front)
    return done


def path_between(paths: DataFrame, x: tuple[str, str], y: tuple[str, str]) -> DataFrame:
    """One row: the keys on the way from x up to the last shared step of both root paths and down to y."""
    one = lambda k, c: paths.where((F.col("ontology") == k[0]) & (F.col("concept") == k[1])).select(F.col("path").alias(c))
    both = one(x, "a").crossJoin(one(y, "b"))  # one row each
    n = F.size(F.array_intersect("a", "b"))
    tail = F.expr("slice(b, n + 1, size(b))")
    top = F.when(F.col("n") > 0, F.expr("array(a[n - 1])")).otherwise(F.array(F.lit(ROOT)))
    return both.withColumn("n", n).select(F.concat(F.reverse(F.expr("slice(a, n + 1, size(a))")), top, tail).alias("path"))


def profiles(clo: DataFrame, depth: DataFrame, ic: DataFrame, mode: str = "super_root", tops: DataFrame | None = None) -> DataFrame:
    """(ontology, concept, p): p holds depth, information content and the map of ancestors. One shuffle by concept, then row-local."""
    info = depth.join(ic, ["ontology", "concept"], "left").select("ontology", "concept", "depth", F.coalesce("ic", F.lit(0.0)).alias("ic"))
    up = clo.join(info.select("ontology", F.col("concept").alias("ancestor"), F.col("depth").alias("d"), F.col("ic").alias("i")), ["ontology", "ancestor"])
    if mode == "merged_root":
        up = up.where("d > 0")
    maps = up.groupBy("ontology", "concept").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("ancestor", F.struct("dist", F.col("d").alias("depth"), F.col("i").alias("ic")))))).alias("up"))
    rows = info.join(maps, ["ontology", "concept"], "left").withColumn("up", F.coalesce("up", F.expr("cast(map() AS map<string, struct<dist:int, depth:int, ic:double>>)")))
    return rows.select("ontology", "concept", F.struct("ontology", "concept", "depth", "ic", "up").alias("p"))


def any_paths(pairs: DataFrame, isa: DataFrame, bound: str) -> DataFrame:
    """``pairs`` (x, y, and an upper bound column) with ``any_len``: the shortest path over is-a edges in either direction.

    A breadth-first frontier per pair, joined with the edges round by round; a pair leaves once it meets y or its bound is reached.
    """
    both = isa.select(F.col("child").alias("at"), F.col("parent").alias("to")).unionByName(isa.select(F.col("parent").alias("at"), F.col("child").alias("to"))).distinct()
    front = seen = cut(pairs.select("x", "y", F.col(bound).alias("b"), F.col("x").alias("at")).distinct())
    found = [front.where("x = y").select("x", "y", F.lit(0).alias("any_len"))]
    level = 0
    front = front.where("x <> y")
    while True:
        level += 1
        live = front.where(F.col("b") > level)
        if live.isEmpty():
            break
        step = live.join(both, "at").select("x", "y", "b", F.col("to").alias("at")).distinct()
        step = cut(step.join(seen, ["x", "y", "at"], "left_anti"))
        hit = step.where("at = y").select("x", "y", F.lit(level).alias("any_len"))
        found.append(hit)
        front = step.join(hit, ["x", "y"], "left_anti")
        seen = cut(seen.unionByName(step))
    got = reduce(DataFrame.unionByName, found).groupBy("x", "y").agg(F.min("any_len").alias("any_len"))
    return pairs.join(got, ["x", "y"], "left").withColumn("any_len", F.coalesce("any_len", F.col(bound)))
