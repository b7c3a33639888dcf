"""From resources to comparable objects: feature sets and strings of concepts."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def feature_sets(rows: DataFrame, key: list[str], feature: Column) -> DataFrame:
    """(key..., features): sorted distinct features of long rows."""
    return rows.select(*key, feature.alias("f")).where("f is not null").groupBy(*key).agg(F.array_sort(F.collect_set("f")).alias("features"))


def part_features(part: DataFrame) -> DataFrame:
    """(p_partkey, features): brand, type, size, adjective, noun of a part, row-local."""
    word = F.split("p_name", " ")
    f = F.array(F.concat(F.lit("brand="), "p_brand"), F.concat(F.lit("type="), "p_type"), F.concat(F.lit("size="), F.col("p_size").cast("string")), F.concat(F.lit("adjective="), word[0]), F.concat(F.lit("noun="), F.element_at(word, -1)))
    return part.select("p_partkey", F.array_sort(F.array_distinct(f)).alias("features"))


def page_features(pages: DataFrame) -> DataFrame:
    """(page_id, features): link targets and element names of a page."""
    links = F.expr(r"""transform(regexp_extract_all(html, 'href="/([^"]*)"', 1), x -> concat('link=', x))""")
    tags = F.expr("transform(regexp_extract_all(html, '<([a-z0-9]+)', 1), x -> concat('tag=', x))")
    return pages.select("page_id", F.array_sort(F.array_distinct(F.concat(links, tags))).alias("features"))


def event_strings(events: DataFrame, key: str, symbol: Column, *order: str) -> DataFrame:
    """(key, seq): the symbols of each key in order; one shuffle by key, sorted inside the array."""
    got = events.select(key, F.struct(*order, symbol.alias("s")).alias("e")).groupBy(key).agg(F.array_sort(F.collect_list("e")).alias("es"))
    return got.select(key, F.transform("es", lambda e: e["s"]).alias("seq"))


def walk_strings(properties: DataFrame, depth: int = 2) -> DataFrame:
    """(resource, seq): labels met when walking property edges (resource, property, target, label) from a resource.

    Breadth first, ordered by level, property, label; a target is visited once.
    """
    edges = properties.select(F.col("resource").alias("at"), "property", F.col("target").alias("to"), "label")
    front = properties.select("resource").distinct().select("resource", F.col("resource").alias("at"))
    seen, out = front, None
    for level in range(1, depth + 1):
        step = front.join(edges, "at").select("resource", F.lit(level).alias("level"), "property", "label", "to")
        step = step.join(seen.withColumnRenamed("at", "to"), ["resource", "to"], "left_anti")
        out = step if out is None else out.unionByName(step)
        front = step.select("resource", F.col("to").alias("at")).where("at is not null").distinct()
        seen = seen.unionByName(front).distinct()
    return out.groupBy("resource").agg(F.array_sort(F.collect_list(F.struct("level", "property", "label"))).alias("v")).select("resource", F.transform("v", lambda v: v["label"]).alias("seq"))
