"""Adapter of the document corpus: language, feed (language and source), document; descriptions are the texts."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..model import OntologyTables
from .common import about, attributes_of, edge, key, node, table, top


def feeds(spark: SparkSession, sf_dir: str) -> OntologyTables:
    o, c = "corpus", F.col
    docs = table(spark, sf_dir, "documents")
    d = docs.select("doc_id", "lang", "source")
    feed, lang, doc = key("feed", c("lang"), F.lit("/"), c("source")), key("lang", c("lang")), key("doc", c("doc_id"))
    concepts = top(spark, o).unionByName(node(d, o, lang, c("lang"), "lang").distinct()).unionByName(node(d, o, feed, F.concat_ws("/", "lang", "source"), "feed").distinct()).unionByName(node(d, o, doc, F.concat_ws(" ", F.lit("document"), c("doc_id").cast("string")), "doc"))
    isa = edge(d, o, lang, F.lit("corpus:thing")).unionByName(edge(d, o, feed, lang)).unionByName(edge(d, o, doc, feed))
    texts = docs.select(F.lit(o).alias("ontology"), doc.alias("concept"), "text")
    # identical texts are equivalent concepts: each document is paired with the smallest of its text
    first = docs.groupBy(F.sha2("text", 256).alias("h")).agg(F.min("doc_id").alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1")
    pairs = docs.select("doc_id", F.sha2("text", 256).alias("h")).join(first, "h").where("doc_id > first")
    pairs = pairs.select(F.lit(o).alias("ontology_a"), key("doc", c("first")).alias("concept_a"), F.lit(o).alias("ontology_b"), doc.alias("concept_b"), F.lit("equivalent").alias("relation"))
    return OntologyTables(concepts, isa, about(spark, o, "text", "documents under language and feed", "table:documents"), pairs, attributes_of(spark, o, "doc:*", docs), descriptions=texts).checked()
