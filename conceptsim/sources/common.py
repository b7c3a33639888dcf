"""Pieces that the adapters share."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import schema_of


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def node(df: DataFrame, ontology: str, key: Column, label: Column, kind: str, documentation: Column | None = None, definition: Column | None = None) -> DataFrame:
    empty = F.lit(None).cast("string")
    return df.select(F.lit(ontology).alias("ontology"), key.alias("concept"), label.cast("string").alias("label"), (documentation if documentation is not None else empty).alias("documentation"), (definition if definition is not None else empty).alias("definition"), F.lit(kind).alias("kind"))


def edge(df: DataFrame, ontology: str, child: Column, parent: Column) -> DataFrame:
    return df.select(F.lit(ontology).alias("ontology"), child.alias("child"), parent.alias("parent")).distinct()


def key(prefix: str, *cols: Column) -> Column:
    return F.concat(F.lit(prefix + ":"), *[c.cast("string") for c in cols])


def top(spark: SparkSession, ontology: str) -> DataFrame:
    """The root concept of an ontology."""
    return node(spark.range(1), ontology, F.lit(f"{ontology}:thing"), F.lit("thing"), "root")


def about(spark: SparkSession, ontology: str, language: str, documentation: str, uri: str) -> DataFrame:
    return spark.range(1).select(F.lit(ontology).alias("ontology"), F.lit(language).alias("language"), F.lit("generated").alias("author"), F.to_timestamp(F.lit("2024-01-31 00:00:00")).alias("modified"), F.lit(documentation).alias("documentation"), F.lit("1").alias("version"), F.lit("none").alias("copyright"), F.lit(uri).alias("uri"))


def attributes_of(spark: SparkSession, ontology: str, concept: str, df: DataFrame, skip: tuple[str, ...] = ()) -> DataFrame:
    """Attributes inferred from the schema of the rows that make up a concept's extent."""
    rows = [(ontology, concept, f.name, f.dataType.simpleString(), None, None) for f in df.schema if f.name not in skip]
    return spark.createDataFrame(rows, schema_of("attributes"))
