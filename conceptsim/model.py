"""The language-neutral meta model: canonical tables, keys, schema checks."""

from __future__ import annotations

from dataclasses import dataclass, fields
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

#: The artificial root of the unified tree.
ROOT = "*root*"

SCHEMAS = {
    "ontologies": "ontology string, language string, author string, modified timestamp, documentation string, version string, copyright string, uri string",
    "concepts": "ontology string, concept string, label string, documentation string, definition string, kind string",
    "isa": "ontology string, child string, parent string",
    "concept_pairs": "ontology_a string, concept_a string, ontology_b string, concept_b string, relation string",
    "attributes": "ontology string, concept string, attribute string, data_type string, documentation string, definition string",
    "methods": "ontology string, concept string, method string, documentation string, definition string, parameters array<struct<name:string,data_type:string>>, return_type string",
    "relationships": "ontology string, relationship string, documentation string, definition string, arity int, concepts array<string>",
    "instances": "ontology string, instance string, concept string, values map<string,string>, links array<struct<relationship:string,target:string>>",
    "descriptions": "ontology string, concept string, text string",
}


def schema_of(name: str) -> T.StructType:
    return T.StructType.fromDDL(SCHEMAS[name])


def assert_schema(df: DataFrame, name: str) -> DataFrame:
    """``df`` with exactly the canonical columns; a missing column or a wrong type fails when the plan is made."""
    want, have = schema_of(name), {f.name: f.dataType for f in df.schema}
    for f in want:
        if f.name not in have:
            raise ValueError(f"{name}: column {f.name} is missing")
        if have[f.name].simpleString() != f.dataType.simpleString():
            raise TypeError(f"{name}: column {f.name} is {have[f.name].simpleString()}, not {f.dataType.simpleString()}")
    return df.select(*want.names)


@dataclass
class OntologyTables:
    """What an adapter returns. Tables that a source lacks are None."""

    concepts: DataFrame
    isa: DataFrame
    ontologies: DataFrame | None = None
    concept_pairs: DataFrame | None = None
    attributes: DataFrame | None = None
    methods: DataFrame | None = None
    relationships: DataFrame | None = None
    instances: DataFrame | None = None
    descriptions: DataFrame | None = None

    def checked(self) -> OntologyTables:
        for f in fields(self):
            if (df := getattr(self, f.name)) is not None:
                setattr(self, f.name, assert_schema(df, f.name))
        return self


def union(spark: SparkSession, name: str, parts: list[DataFrame | None]) -> DataFrame:
    have = [p for p in parts if p is not None]
    return reduce(DataFrame.unionByName, have) if have else spark.createDataFrame([], schema_of(name))


