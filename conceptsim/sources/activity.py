"""Adapter of the event stream's vocabulary: event type, type and property key; events are instances."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..model import OntologyTables
from .common import about, attributes_of, edge, key, node, table, top


def kinds(spark: SparkSession, sf_dir: str) -> OntologyTables:
    o, c = "behaviour", F.col
    events = table(spark, sf_dir, "events")
    e = events.select("event_id", "event_type", F.get_json_object("props", "$.k").alias("k"))
    leaf, kind = key("key", c("event_type"), F.lit("/"), c("k")), key("kind", c("event_type"))
    concepts = top(spark, o).unionByName(node(e, o, kind, c("event_type"), "kind").distinct()).unionByName(node(e, o, leaf, F.concat_ws(" ", "event_type", "k"), "key").distinct())
    isa = edge(e, o, kind, F.lit("behaviour:thing")).unionByName(edge(e, o, leaf, kind))
    none = F.from_json(F.lit("[]"), "array<struct<relationship:string,target:string>>")
    instances = e.select(F.lit(o).alias("ontology"), key("event", c("event_id")).alias("instance"), leaf.alias("concept"), F.create_map(F.lit("k"), c("k")).alias("values"), none.alias("links"))
    return OntologyTables(concepts, isa, about(spark, o, "json", "kinds of events", "table:events"), attributes=attributes_of(spark, o, "event:*", events), instances=instances).checked()
