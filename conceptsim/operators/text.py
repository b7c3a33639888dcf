"""Descriptions, tokens, stems, TF-IDF."""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.stem import stem_word, stem_words
from .scratch import small, written

#: Document frequencies above one that ``ranked_by_text`` sends to the tasks as arrays (12 bytes each); more are joined.
MAX_TERMS = 8_000_000

GAP = r"[^\p{L}\p{N}]+"


def describe(concepts: DataFrame, descriptions: DataFrame | None) -> DataFrame:
    """(ontology, concept, text): label, documentation and the exported text of every concept."""
    rows = concepts
    if descriptions is not None:
        rows = rows.join(descriptions, ["ontology", "concept"], "left")
    else:
        rows = rows.withColumn("text", F.lit(None).cast("string"))
    return rows.select("ontology", "concept", F.concat_ws(" ", "label", "documentation", "text").alias("text"))


def tokens(text: Column, min_len: int = 1, stop: list[str] | None = None) -> Column:
    words = F.split(F.lower(text), GAP)
    keep = lambda w: (F.length(w) >= max(min_len, 1)) & (~w.isin(stop) if stop else F.lit(True))
    return F.filter(words, keep)


def term_counts(docs: DataFrame, key: list[str], stem: bool = True, stop: list[str] | None = None) -> DataFrame:
    """(key..., term, tf). Only the distinct vocabulary is stemmed."""
    words = docs.select(*key, F.explode(tokens(F.col("text"), 1, stop)).alias("word")).groupBy(*key, "word").agg(F.count(F.lit(1)).alias("tf"))
    if not stem:
        return words.withColumnRenamed("word", "term")
    # the vocabulary is small in bytes but costly per word: a fixed number of partitions keeps AQE from folding it into one task
    wide = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    vocabulary = stem_words(words.select("word").distinct().repartition(wide, "word"), "word", "term")
    return words.join(vocabulary, "word").groupBy(*key, "term").agg(F.sum("tf").alias("tf"))


def tfidf(counts: DataFrame, key: list[str], n_docs: int, idf: str = "plain", tf: str = "raw") -> DataFrame:
    """(key..., term, tf, df, weight). ``n_docs``: documents in the corpus, empty ones included."""
    return weighted(counts, frequencies(counts), key, n_docs, idf, tf)


def frequencies(counts: DataFrame) -> DataFrame:
    """(term, df): in how many documents each term occurs."""
    return counts.groupBy("term").agg(F.count(F.lit(1)).alias("df"))


def weighted(counts: DataFrame, df: DataFrame, key: list[str], n_docs: int, idf: str = "plain", tf: str = "raw") -> DataFrame:
    """TF-IDF of some documents' counts under given document frequencies."""
    inverse = {"plain": F.log(F.lit(float(n_docs)) / F.col("df")), "smooth": F.log((F.lit(float(n_docs)) + 1) / (F.col("df") + 1))}[idf]
    amount = {"raw": F.col("tf").cast("double"), "log": 1 + F.log(F.col("tf").cast("double"))}[tf]
    return counts.join(df, "term").select(*key, "term", "tf", "df", (amount * inverse).alias("weight"))


def norms(weights: DataFrame, key: list[str]) -> DataFrame:
    """(key..., xx): squared Euclidean norm of each document."""
    return weights.groupBy(*key).agg(F.sum(F.col("weight") * F.col("weight")).alias("xx"))


def tfidf_ml(docs: DataFrame, num_features: int = 1 << 16) -> DataFrame:
    """The library's hashing vectoriser, as an alternative: (ontology, concept, features)."""
    from pyspark.ml.feature import IDF, HashingTF

    words = docs.select("ontology", "concept", tokens(F.col("text")).alias("words"))
    tf = HashingTF(inputCol="words", outputCol="raw", numFeatures=num_features).transform(words)
    return IDF(inputCol="raw", outputCol="features").fit(tf).transform(tf).select("ontology", "concept", "features")


def _term(word: str) -> int:
    return int.from_bytes(hashlib.blake2b(stem_word(word).encode(), digest_size=8).digest(), "little", signed=True)


def _counted(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    memo: dict[str, int] = {}
    for batch in batches:
        lists = batch.column("words")
        n = np.nan_to_num(lists.value_lengths().to_numpy(zero_copy_only=False)).astype(np.int64)
        flat = lists.flatten().dictionary_encode()
        if len(memo) > 1_000_000:
            memo.clear()
        ids = []
        for w in flat.dictionary.to_pylist():
            if (t := memo.get(w)) is None:
                t = memo[w] = _term(w)
            ids.append(t)
        term = np.array(ids, np.int64)[flat.indices.to_numpy()]
        doc = np.repeat(np.arange(len(n)), n)
        order = np.lexsort((term, doc))
        doc, term = doc[order], term[order]
        new = np.ones(len(doc), bool)
        new[1:] = (doc[1:] != doc[:-1]) | (term[1:] != term[:-1])
        at = np.flatnonzero(new)
        edge = pa.array(np.concatenate(([0], np.cumsum(np.bincount(doc[at], minlength=len(n))))), pa.int32())
        lists = [pa.ListArray.from_arrays(edge, pa.array(v, t)) for v, t in ((term[at], pa.int64()), (np.diff(np.append(at, len(doc))), pa.int32()))]
        yield pa.RecordBatch.from_arrays([batch.column("id"), *lists], names=["id", "terms", "tf"])


def counts_by_text(docs: DataFrame) -> DataFrame:
    """(id, terms, tf) of (id, text): the 64-bit digests of the stems of a text and their counts, a row per id. Nothing is shuffled but ids, and the texts of repeated ids."""
    docs = docs.select("id", "text")
    again = written(docs.groupBy("id").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("id"), "again")
    if not again.isEmpty():
        one = docs.join(small(again), "id", "left_semi").groupBy("id").agg(F.concat_ws(" ", F.collect_list("text")).alias("text"))
        docs = docs.join(small(again), "id", "left_anti").union(one)
    return docs.select("id", tokens(F.col("text")).alias("words")).mapInArrow(_counted, "id string, terms array<long>, tf array<int>")


def _scores(shared, n_docs: int, k: int):
    """(q, d, s) of the documents of each batch that can be among the k best of a query."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        term, df, asked, first, who, value, names = shared.value
        for whole in batches:
            for low in range(0, whole.num_rows, step := max(1, 2_000_000 // max(1, len(names)))):
                batch = whole.slice(low, step)
                lists = batch.column("terms")
                n = lists.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
                t, tf = lists.flatten().to_numpy(), batch.column("tf").flatten().to_numpy()
                doc = np.repeat(np.arange(len(n)), n)
                at = np.minimum(np.searchsorted(term, t), max(0, len(term) - 1))
                w = tf * np.log(n_docs / (np.where(term[at] == t, df[at], 1) if len(term) else np.ones(len(t))))
                norm = np.bincount(doc, w * w, len(n))
                at = np.minimum(np.searchsorted(asked, t), len(asked) - 1)
                hit = np.flatnonzero((asked[at] == t) & (w != 0))
                size = first[at[hit] + 1] - first[at[hit]]
                e = np.repeat(hit, size)
                to = np.repeat(first[at[hit]], size) + np.arange(len(e)) - np.repeat(np.cumsum(size) - size, size)
                cell = doc[e] * len(names) + who[to]
                dots = np.bincount(cell, w[e] * value[to], len(n) * len(names)).reshape(len(n), -1)
                some = np.bincount(cell, minlength=len(n) * len(names)).reshape(len(n), -1) > 0
                s = np.where(some, dots / np.where(norm > 0, np.sqrt(norm), 1)[:, None], -np.inf)
                if len(n) > k:  # rounded later: near ties of the last one stay
                    some &= s >= np.partition(s, len(n) - k, 0)[len(n) - k] - 1e-5
                d, q = np.nonzero(some)
                yield pa.RecordBatch.from_arrays([pa.array(names[q], pa.string()), batch.column("id").take(pa.array(d)), pa.array(s[d, q])], names=["q", "d", "s"])

    return run


def ranked_by_text(docs: DataFrame, queries: DataFrame, k: int, digits: int = 6) -> DataFrame:
    """(q, d, r): the k documents most like each query by the cosine of TF-IDF vectors (ties: d), of (id, text) rows; both make up the corpus.

    Ids are strings; a query has another id than any document. Rows without id count in the corpus only. Products and norms are summed where a
    document lies, with the document frequencies above one; only rows that can be among the k best of a task's batch leave it.
    """
    spark = docs.sparkSession
    src = docs.select("id", "text").union(queries.select("id", "text")).withColumn("id", F.coalesce("id", F.lit("")))  # rows without id are one
    n_docs = src.count()
    counts = written(counts_by_text(src), "counts")
    df = written(counts.select(F.explode("terms").alias("term")).groupBy("term").agg(F.count(F.lit(1)).alias("df")).where("df > 1"), "df")
    mine = queries.where("id IS NOT NULL").select("id").distinct()
    rest = counts.where("id <> ''").join(small(mine), "id", "left_anti")
    own = counts.join(small(mine), "id", "left_semi").select(F.col("id").alias("q"), F.explode(F.arrays_zip("terms", "tf")).alias("e")).select("q", F.col("e.terms").alias("term"), F.col("e.tf").alias("tf"))
    weight = lambda rows: rows.withColumn("w", F.col("tf") * F.log(F.lit(float(n_docs)) / F.coalesce("df", F.lit(1)))).where("w <> 0")
    own = written(weight(own.join(df, "term", "left")).select("q", "term", "w"), "asked")
    yy = own.groupBy("q").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    if df.limit(MAX_TERMS + 1).count() <= MAX_TERMS:
        table, ask = df.toArrow(), own.toArrow()
        order, by = np.argsort(table["term"].to_numpy()), np.argsort(ask["term"].to_numpy(), kind="stable")
        asked, first = np.unique(ask["term"].to_numpy()[by], return_index=True)
        if not len(asked):
            return spark.createDataFrame([], "q string, d string, r int")
        names, who = np.unique(np.array(ask["q"].to_pylist(), object), return_inverse=True)
        shared = spark.sparkContext.broadcast((table["term"].to_numpy()[order], table["df"].to_numpy()[order], asked, np.append(first, len(by)), who[by], ask["w"].to_numpy()[by], names))
        scored = rest.mapInArrow(_scores(shared, n_docs, k), "q string, d string, s double")
    else:
        rows = rest.select("id", F.explode(F.arrays_zip("terms", "tf")).alias("e")).select("id", F.col("e.terms").alias("term"), F.col("e.tf").alias("tf"))
        rows = weight(rows.join(df, "term", "left"))
        norm = rows.groupBy("id").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("xx"))
        dots = rows.join(own.select("q", "term", F.col("w").alias("wq")), "term").groupBy("q", "id").agg(F.sum(F.col("w") * F.col("wq")).alias("s"))
        scored = dots.join(norm, "id").select("q", F.col("id").alias("d"), (F.col("s") / F.col("xx")).alias("s"))
    scored = scored.join(small(yy), "q").select("q", "d", F.round(F.col("s") / F.col("norm"), digits).alias("s"))
    return scored.withColumn("r", F.row_number().over(Window.partitionBy("q").orderBy(F.desc("s"), "d"))).where(F.col("r") <= k).select("q", "d", "r")
