"""Adapter of frame-style concept definitions: ``(defconcept Student (?x Person) :documentation "...")``.

Files are split by Spark's text source at each definition, so a file of any size is read in parallel. Parents are the sorts of the
variables in the head of a definition, that is before its first keyword; a definition may have several or none.
"""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..model import OntologyTables
from .common import about

_OPEN = "(defconcept"


def read(spark: SparkSession, path: str, ontology: str) -> OntologyTables:
    rows = spark.read.option("lineSep", _OPEN).text(path).select(F.regexp_replace("value", r"(?m);[^\n]*$", "").alias("v"))
    name = F.regexp_extract("v", r"^\s+([^\s():;]+)", 1)
    head = F.regexp_extract("v", r"^\s+[^\s():;]+([^:]*)", 1)
    parents = F.regexp_extract_all(head, F.lit(r"\(\s*\?\w+\s+([^\s()]+)\s*\)"), F.lit(1))
    said = F.regexp_extract("v", r'(?s):documentation\s+"((?:[^"\\]|\\.)*)"', 1)
    found = rows.select(name.alias("concept"), parents.alias("up"), F.nullif(said, F.lit("")).alias("documentation")).where("concept <> ''")
    isa = found.select("concept", F.explode("up").alias("parent")).select(F.lit(ontology).alias("ontology"), F.col("concept").alias("child"), "parent").distinct()
    named = found.groupBy("concept").agg(F.max("documentation").alias("documentation"))
    extra = isa.select(F.col("parent").alias("concept")).distinct().join(named, "concept", "left_anti").select("concept", F.lit(None).cast("string").alias("documentation"))
    concepts = named.unionByName(extra).select(F.lit(ontology).alias("ontology"), "concept", F.col("concept").alias("label"), "documentation", F.lit(None).cast("string").alias("definition"), F.lit("concept").alias("kind"))
    return OntologyTables(concepts, isa, about(spark, ontology, "frames", "concept definitions of a frame language", path)).checked()
