"""The registered queries of the operators: each applies its operator, with production parameters, to a whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chroma, cuckoo, dartminhash, langid, mixing, pieces, sitetext, substring, toxicity, wavelet
from .common import table


def tokenizer_path(name: str) -> str:
    from conceptsim import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_chroma_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Recordings are rendered from ``embeddings`` (there is no audio table): class, size, steps and fingerprint of each."""
    rows = chroma.recording_classes(table(spark, sf_dir, "embeddings"), "vec_id", "embedding", chroma.rendered)
    return rows.select(F.col("id").alias("vec_id"), "class_id", "class_size", "n_steps", "fingerprint")


def op2_pfair_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents").select("doc_id", "source")).select("doc_id", "__mix.*")


def op3_dartminhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dartminhash.near_duplicates(table(spark, sf_dir, "documents"))


def op4_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring.remove_repeats(table(spark, sf_dir, "documents"), with_text=False)


def op5_language_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return langid.identify(docs, langid.train(docs))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return toxicity.score(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def op7_site_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sitetext.extract(table(spark, sf_dir, "pages"))


def op8_piece_encoding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pieces.encode_digests(table(spark, sf_dir, "documents"), tokenizer_path("piece_bpe_32k.model"))


def op9_cuckoo_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cuckoo.exact_duplicates(table(spark, sf_dir, "documents"))


def op10_wavelet_output(spark: SparkSession, sf_dir: str) -> DataFrame:
    return wavelet.read_documents(wavelet.write_shards(table(spark, sf_dir, "documents"), tokenizer_path("byte_bpe_50k.json")))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_chroma_fingerprints, op2_pfair_mixing, op3_dartminhash, op4_substring_dedup, op5_language_mixture, op6_toxicity, op7_site_text, op8_piece_encoding, op9_cuckoo_dedup, op10_wavelet_output, pipeline)}


def oracle_sql() -> dict[str, str]:
    return {"op9_cuckoo_dedup": cuckoo.ORACLE}
