"""Adapter of a lexical ontology in the public line format of word-sense databases (one synonym set a line).

A line holds: offset, file number, part of speech, number of words in hex, then (word, id) pairs, the number of pointers, pointers (symbol, offset, part of speech,
source and target), and a gloss after ``|``. Pointers ``@`` and ``@i`` are super concepts, ``!`` antonyms. Licence lines begin with two blanks.
"""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..model import OntologyTables
from .common import about


def read(spark: SparkSession, path: str, ontology: str) -> OntologyTables:
    lines = spark.read.text(path).where("value rlike '^[0-9]{8} '")
    part = F.split(F.trim(F.split("value", r"\|", 2)[0]), r"\s+")
    rows = lines.select(part.alias("f"), F.trim(F.get(F.split("value", r"\|", 2), F.lit(1))).alias("gloss")).withColumn("words", F.expr("try_cast(conv(f[3], 16, 10) AS int)"))
    rows = rows.withColumn("pointers", F.expr("try_cast(f[4 + 2 * words] AS int)")).withColumn("p", F.expr("CASE WHEN pointers > 0 THEN transform(sequence(0, pointers - 1), i -> struct(f[5 + 2 * words + 4 * i] AS symbol, f[5 + 2 * words + 4 * i + 1] AS target)) END"))
    rows = rows.select(F.col("f")[0].alias("concept"), F.expr("concat_ws(', ', transform(sequence(0, greatest(words, 1) - 1), i -> replace(f[4 + 2 * i], '_', ' ')))").alias("label"), "gloss", "p")
    concepts = rows.select(F.lit(ontology).alias("ontology"), "concept", "label", F.col("gloss").alias("documentation"), F.lit(None).cast("string").alias("definition"), F.lit("sense").alias("kind")).dropDuplicates(["concept"])
    links = rows.select("concept", F.explode("p").alias("p")).select("concept", "p.symbol", "p.target")
    isa = links.where("symbol in ('@', '@i')").select(F.lit(ontology).alias("ontology"), F.col("concept").alias("child"), F.col("target").alias("parent")).distinct()
    pairs = links.where("symbol = '!'").select(F.lit(ontology).alias("ontology_a"), F.col("concept").alias("concept_a"), F.lit(ontology).alias("ontology_b"), F.col("target").alias("concept_b"), F.lit("antonym").alias("relation")).distinct()
    return OntologyTables(concepts, isa, about(spark, ontology, "lexical", "synonym sets of a lexical database", path), concept_pairs=pairs).checked()
