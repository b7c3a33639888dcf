"""Adapter of classes in RDF/XML (OWL, or RDF Schema with another row tag), read by Spark's own XML source."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..model import OntologyTables
from .common import about

_LINK = "struct<`_rdf:resource`:string, `owl:Class`:struct<`_rdf:ID`:string, `_rdf:about`:string>>"
_CLASS = f"`_rdf:ID` string, `_rdf:about` string, `rdfs:label` string, `rdfs:comment` string, `rdfs:subClassOf` array<{_LINK}>"


def read(spark: SparkSession, path: str, ontology: str, tag: str = "owl:Class") -> OntologyTables:
    rows = spark.read.format("xml").option("rowTag", tag).schema(_CLASS).load(path)
    local = lambda c: F.regexp_extract(c, r"([^#/]+)$", 1)
    name = local(F.coalesce(F.col("`_rdf:ID`"), F.col("`_rdf:about`")))
    classes = rows.select(name.alias("concept"), F.col("`rdfs:label`").alias("label"), F.col("`rdfs:comment`").alias("comment"), F.col("`rdfs:subClassOf`").alias("up")).where("concept is not null and concept <> ''")
    up = F.explode("up")
    isa = classes.select("concept", up.alias("p")).select("concept", local(F.coalesce(F.col("p.`_rdf:resource`"), F.col("p.`owl:Class`.`_rdf:ID`"), F.col("p.`owl:Class`.`_rdf:about`"))).alias("parent")).where("parent is not null and parent <> ''")
    isa = isa.select(F.lit(ontology).alias("ontology"), F.col("concept").alias("child"), "parent").distinct()
    named = classes.groupBy("concept").agg(F.max("label").alias("label"), F.max("comment").alias("documentation"))
    extra = isa.select(F.col("parent").alias("concept")).distinct().join(named, "concept", "left_anti").select("concept", F.lit(None).cast("string").alias("label"), F.lit(None).cast("string").alias("documentation"))
    concepts = named.unionByName(extra).select(F.lit(ontology).alias("ontology"), "concept", F.coalesce("label", "concept").alias("label"), "documentation", F.lit(None).cast("string").alias("definition"), F.lit("class").alias("kind"))
    return OntologyTables(concepts, isa, about(spark, ontology, "owl" if tag == "owl:Class" else "rdfs", "classes of an RDF/XML file", path)).checked()
