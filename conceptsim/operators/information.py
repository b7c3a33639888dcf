"""Probability of encountering a concept, and its information content."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

SCOPES = ("unified", "ontology")


def info_content(p: Column) -> Column:
    """-log2 p; 0 at p = 1 (not -0), NULL at p = 0."""
    return F.when(p > 0, F.abs(F.log2(p)))


def _normalised(counts: DataFrame, total: Column, scope: str) -> DataFrame:
    """counts: (ontology, concept, n)."""
    if scope not in SCOPES:
        raise ValueError(f"scope must be one of {SCOPES}")
    p = F.try_divide(F.col("n").cast("double"), total.cast("double"))
    return counts.select("ontology", "concept", "n", F.coalesce(p, F.lit(0.0)).alias("p")).withColumn("ic", info_content(F.col("p")))


def prob_subclass(clo: DataFrame, scope: str = "unified") -> DataFrame:
    """p = concepts at or below / all concepts (with the artificial root for the unified scope)."""
    counts = clo.groupBy("ontology", F.col("ancestor").alias("concept")).agg(F.count(F.lit(1)).alias("n"))
    own = clo.where("dist = 0")
    if scope == "ontology":
        total = own.groupBy("ontology").agg(F.count(F.lit(1)).alias("total"))
        return _normalised(counts.join(F.broadcast(total), "ontology"), F.col("total"), scope)
    total = own.agg((F.count(F.lit(1)) + 1).alias("total"))
    return _normalised(counts.crossJoin(F.broadcast(total)), F.col("total"), scope)  # one row


def instance_counts(instances: DataFrame) -> DataFrame:
    """(ontology, concept, own): the corpus is reduced to its leaf concepts by partial aggregation before any join."""
    return instances.groupBy("ontology", "concept").agg(F.count(F.lit(1)).alias("own"))


def prob_instance(clo: DataFrame, own: DataFrame, smooth: float = 0.0, scope: str = "unified") -> DataFrame:
    """p = instances of a concept or of any descendant / all instances. ``smooth`` pseudo-instances per concept are added before the
    roll-up, so p never grows downwards. DAG-safe: (concept, ancestor) is distinct, so nothing counts twice."""
    leaf = clo.where("dist = 0").select("ontology", "concept").join(own, ["ontology", "concept"], "left").select("ontology", "concept", (F.coalesce("own", F.lit(0)) + F.lit(smooth)).alias("own"))
    counts = clo.join(leaf, ["ontology", "concept"]).groupBy("ontology", F.col("ancestor").alias("concept")).agg(F.sum("own").alias("n"))
    by = Window.partitionBy("ontology") if scope == "ontology" else Window.partitionBy(F.lit(1))
    total = leaf.groupBy("ontology").agg(F.sum("own").alias("t")).withColumn("total", F.sum("t").over(by)).drop("t")  # a row per ontology
    return _normalised(counts.join(F.broadcast(total), "ontology"), F.col("total"), scope)
