"""Adapter of any hierarchy given as (child, parent) rows, such as a word-sense graph or a CSV or JSON file."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import OntologyTables
from .common import about


def edge_list(df: DataFrame, child: str, parent: str, ontology: str, label: str | None = None) -> OntologyTables:
    spark = df.sparkSession
    isa = df.where(F.col(child).isNotNull() & F.col(parent).isNotNull()).select(F.lit(ontology).alias("ontology"), F.col(child).cast("string").alias("child"), F.col(parent).cast("string").alias("parent")).distinct()
    names = isa.select(F.explode(F.array("child", "parent")).alias("concept")).distinct()
    labels = df.select(F.col(child).cast("string").alias("concept"), F.col(label).cast("string").alias("label")).dropDuplicates(["concept"]) if label else names.select("concept", F.col("concept").alias("label"))
    empty = F.lit(None).cast("string")
    concepts = names.join(labels, "concept", "left").select(F.lit(ontology).alias("ontology"), "concept", F.coalesce("label", "concept").alias("label"), empty.alias("documentation"), empty.alias("definition"), F.lit("concept").alias("kind"))
    return OntologyTables(concepts, isa, about(spark, ontology, "edges", "an edge list", "memory:")).checked()
