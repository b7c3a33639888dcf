"""Adapters of the star schema: ``geo`` (places and parties) and ``catalog`` (parts under type, brand and name: a DAG)."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..model import OntologyTables, schema_of
from .common import about, attributes_of, edge, key, node, table, top

#: Known antonyms; the pairs of ``catalog`` are those of which both words begin part names.
ANTONYMS = [("hot", "cold"), ("large", "small"), ("new", "old")]


def geo(spark: SparkSession, sf_dir: str, leaves: bool = True) -> OntologyTables:
    o, c = "geo", F.col
    region, nation = table(spark, sf_dir, "region"), table(spark, sf_dir, "nation")
    concepts = top(spark, o).unionByName(node(region, o, key("region", c("r_regionkey")), c("r_name"), "region")).unionByName(node(nation, o, key("nation", c("n_nationkey")), c("n_name"), "nation"))
    isa = edge(region, o, key("region", c("r_regionkey")), F.lit("geo:thing")).unionByName(edge(nation, o, key("nation", c("n_nationkey")), key("region", c("n_regionkey"))))
    attributes = attributes_of(spark, o, "region:*", region).unionByName(attributes_of(spark, o, "nation:*", nation))
    if leaves:
        customer, supplier = table(spark, sf_dir, "customer"), table(spark, sf_dir, "supplier")
        concepts = concepts.unionByName(node(customer, o, key("customer", c("c_custkey")), c("c_name"), "customer", definition=c("c_mktsegment"))).unionByName(node(supplier, o, key("supplier", c("s_suppkey")), c("s_name"), "supplier"))
        isa = isa.unionByName(edge(customer, o, key("customer", c("c_custkey")), key("nation", c("c_nationkey")))).unionByName(edge(supplier, o, key("supplier", c("s_suppkey")), key("nation", c("s_nationkey"))))
        attributes = attributes.unionByName(attributes_of(spark, o, "customer:*", customer)).unionByName(attributes_of(spark, o, "supplier:*", supplier))
    relationships = spark.createDataFrame([(o, "places_order", "a customer places an order", None, 2, ["customer:*", "order:*"]), (o, "supplies", "a supplier supplies a part in an order", None, 3, ["order:*", "part:*", "supplier:*"])], schema_of("relationships"))
    return OntologyTables(concepts, isa, about(spark, o, "relational", "regions, nations, customers, suppliers", "table:region"), attributes=attributes, relationships=relationships).checked()


def catalog(spark: SparkSession, sf_dir: str) -> OntologyTables:
    o, c = "catalog", F.col
    part = table(spark, sf_dir, "part").select("p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice")
    noun = F.element_at(F.split("p_name", " "), -1)
    groups = [("type", c("p_type")), ("brand", c("p_brand")), ("noun", noun), ("name", c("p_name"))]
    concepts, isa = top(spark, o), None
    for kind, col in groups:
        distinct = part.select(col.alias("v")).distinct()
        concepts = concepts.unionByName(node(distinct, o, key(kind, c("v")), c("v"), kind))
    concepts = concepts.unionByName(node(part, o, key("part", c("p_partkey")), c("p_name"), "part", documentation=F.concat_ws(" ", "p_name", "p_type", "p_brand")))
    isa = edge(part, o, key("part", c("p_partkey")), key("type", c("p_type")))
    for kind, col in (("brand", c("p_brand")), ("name", c("p_name"))):
        isa = isa.unionByName(edge(part, o, key("part", c("p_partkey")), key(kind, col)))
    isa = isa.unionByName(edge(part, o, key("name", c("p_name")), key("noun", noun)))
    for kind, col in groups[:3]:
        isa = isa.unionByName(edge(part, o, key(kind, col), F.lit("catalog:thing")))
    line = table(spark, sf_dir, "lineitem")
    instances = line.select(
        F.lit(o).alias("ontology"), F.concat_ws("/", F.lit("line"), c("l_orderkey").cast("string"), c("l_linenumber").cast("string")).alias("instance"), key("part", c("l_partkey")).alias("concept"),
        F.create_map(F.lit("quantity"), c("l_quantity").cast("string"), F.lit("shipdate"), F.to_date("l_shipdate").cast("string")).alias("values"),
        F.array(F.struct(F.lit("supplied_by").alias("relationship"), key("supplier", c("l_suppkey")).alias("target"))).alias("links"),
    )
    words = part.select(F.split("p_name", " ")[0].alias("w")).distinct()
    known = spark.createDataFrame(ANTONYMS, "a string, b string").join(words.toDF("a"), "a").join(words.toDF("b"), "b")
    pairs = known.select(F.lit(o).alias("ontology_a"), key("adjective", c("a")).alias("concept_a"), F.lit(o).alias("ontology_b"), key("adjective", c("b")).alias("concept_b"), F.lit("antonym").alias("relation"))
    methods = spark.createDataFrame([(o, "part:*", "price_of", "retail price for a quantity", "quantity * p_retailprice", [("quantity", "double")], "double")], schema_of("methods"))
    return OntologyTables(concepts, isa, about(spark, o, "relational", "parts under type, brand and name", "table:part"), pairs, attributes_of(spark, o, "part:*", part), methods, instances=instances).checked()
