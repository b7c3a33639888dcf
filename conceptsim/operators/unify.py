"""One tree over all ontologies: an artificial super root, merged roots (the rejected alternative), or none."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import ROOT

MODES = ("super_root", "merged_root", "none")


def roots(concepts: DataFrame, isa: DataFrame) -> DataFrame:
    """(ontology, concept) without a super concept."""
    return concepts.select("ontology", "concept").join(isa.select("ontology", F.col("child").alias("concept")).distinct(), ["ontology", "concept"], "left_anti")


def leaves(concepts: DataFrame, isa: DataFrame) -> DataFrame:
    return concepts.select("ontology", "concept").join(isa.select("ontology", F.col("parent").alias("concept")).distinct(), ["ontology", "concept"], "left_anti")


def unify(concepts: DataFrame, isa: DataFrame, mode: str = "super_root") -> DataFrame:
    """is-a edges of the unified tree."""
    if mode not in MODES:
        raise ValueError(f"mode must be one of {MODES}")
    if mode == "none":
        return isa
    top = roots(concepts, isa)
    if mode == "super_root":
        return isa.unionByName(top.select(F.lit("*").alias("ontology"), F.col("concept").alias("child"), F.lit(ROOT).alias("parent")))
    gone = top.select("ontology", F.col("concept").alias("parent"), F.lit(True).alias("is_root"))
    return isa.join(gone, ["ontology", "parent"], "left").select("ontology", "child", F.when(F.col("is_root"), F.lit(ROOT)).otherwise(F.col("parent")).alias("parent"))
