"""Result tables and reusable layouts."""

from __future__ import annotations

from pyspark.sql import DataFrame


def write_results(rows: DataFrame, path: str, fmt: str = "parquet", mode: str = "errorifexists") -> None:
    """Similarities, one folder per target ontology, so that later reads prune whole ontologies. ``fmt``: parquet, csv or json."""
    if fmt not in ("parquet", "csv", "json"):
        raise ValueError("format must be parquet, csv or json")
    writer = rows.write.mode(mode).partitionBy("ontology").format(fmt)
    (writer.option("header", "true") if fmt == "csv" else writer).save(path)


def save_bucketed(rows: DataFrame, table: str, keys: list[str], buckets: int = 64, mode: str = "overwrite") -> DataFrame:
    """A table bucketed and sorted by ``keys``: joins on these keys read it without a shuffle."""
    rows.write.mode(mode).bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(table)
    return rows.sparkSession.table(table)
