"""Adapter of the URL hierarchy: top-level domain, domain, host, section, page."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import OntologyTables
from .common import about, attributes_of, edge, key, node, table, top


def parts_of(pages: DataFrame) -> DataFrame:
    host = F.regexp_extract("url", r"^https?://([^/?#]+)", 1)
    return pages.select("page_id", "url", host.alias("host"), F.regexp_extract("url", r"^https?://[^/?#]+/([^/?#]+)/", 1).alias("section")).withColumn("tld", F.regexp_extract("host", r"([^.]+)$", 1)).withColumn("dom", F.regexp_extract("host", r"([^.]+\.[^.]+)$", 1))


def site_tree(spark: SparkSession, sf_dir: str) -> OntologyTables:
    o, c = "web", F.col
    pages = table(spark, sf_dir, "pages")
    p = parts_of(pages.select("page_id", "url"))
    section = key("section", c("host"), F.lit("/"), c("section"))
    chain = [("tld", key("tld", c("tld")), c("tld")), ("dom", key("dom", c("dom")), c("dom")), ("host", key("host", c("host")), c("host")), ("section", section, c("section")), ("page", key("page", c("page_id")), c("url"))]
    concepts, isa, above = top(spark, o), None, F.lit("web:thing")
    for kind, k, label in chain:
        concepts = concepts.unionByName(node(p, o, k, label, kind).distinct())
        step = edge(p, o, k, above)
        isa, above = step if isa is None else isa.unionByName(step), k
    return OntologyTables(concepts, isa, about(spark, o, "url", "pages under their addresses", "table:pages"), attributes=attributes_of(spark, o, "page:*", pages)).checked()
