"""Helpers shared by the operators: scratch folder, lineage cuts, carried columns, batch slicing, vectorised word hashing."""

from __future__ import annotations

import hashlib
import re
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Text bytes that one numpy step expands at once; the arrays made from them stay under about 40 times that.
STEP_BYTES = 1 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch(spark: SparkSession) -> str:
    """The shared folder of the session; a folder of our own only where none is set and driver and executors are one process (tests)."""
    where = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not where:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        where = "/tmp/checkpoints/conceptsim"
    if not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(where)
    return where


def cut(df: DataFrame) -> DataFrame:
    """Reliable checkpoint: the result survives lost executors and ends the lineage."""
    scratch(df.sparkSession)
    return df.checkpoint(eager=True)


def written(df: DataFrame, name: str) -> DataFrame:
    """Write a Parquet table into the shared folder and read it back: a lineage cut with columns that can be pruned."""
    spark = df.sparkSession
    path = f"{scratch(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


#: A side is broadcast by hint only if it has at most so many rows; beyond it Catalyst chooses.
BROADCAST_ROWS = 500_000


def small(df: DataFrame, counted: DataFrame) -> DataFrame:
    """``df`` with a broadcast hint if a bounded count of the rows it is made of (it stops one beyond the limit) shows that it is small."""
    return F.broadcast(df) if counted.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else df


def quoted(name: str) -> Column:
    """The column of exactly this name, whatever characters it has."""
    return F.col("`" + name.replace("`", "``") + "`")


def packed(docs: DataFrame, **keys: Column) -> DataFrame:
    """``keys`` beside one struct ``row`` that holds all columns of ``docs`` by position, so that no name of theirs can clash with ours."""
    return docs.select(F.struct(*[quoted(c).alias(f"c{i}") for i, c in enumerate(docs.columns)]).alias("row"), *[c.alias(k) for k, c in keys.items()])


def unpacked(rows: DataFrame, docs: DataFrame, *more: Column) -> DataFrame:
    """The columns of ``docs`` out of ``row``, under their own names."""
    return rows.select(*[F.col("row").getField(f"c{i}").alias(c) for i, c in enumerate(docs.columns)], *more)


def _hashable(docs: DataFrame) -> list[int]:
    return [i for i, (_, t) in enumerate(docs.dtypes) if not re.search(r"\b(map<|variant)", t)]


def row_hash(docs: DataFrame) -> Column:
    """A hash of all columns that can be hashed: a last tie-breaker, equal only for rows that are alike (or collide)."""
    return F.xxhash64(*[quoted(docs.columns[i]) for i in _hashable(docs)])


def packed_hash(docs: DataFrame) -> Column:
    """``row_hash`` out of ``row``."""
    return F.xxhash64(*[F.col("row").getField(f"c{i}") for i in _hashable(docs)])


def ascii_lower(col):
    """Lower-case A-Z only; null counts as empty."""
    return F.translate(F.coalesce(col, F.lit("")), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def slices(batch: pa.RecordBatch, text: str, step: int = STEP_BYTES) -> Iterator[pa.RecordBatch]:
    """Consecutive parts of a batch of about ``step`` text bytes each (one long text may exceed it)."""
    size = np.asarray(pc.fill_null(pc.binary_length(batch.column(text)), 0).to_numpy(zero_copy_only=False), np.int64) + 64
    group = (np.cumsum(size) - size) // step
    edges = np.flatnonzero(np.diff(group)) + 1
    for a, b in zip([0, *edges.tolist()], [*edges.tolist(), batch.num_rows], strict=True):
        if b > a:
            yield batch.slice(a, b - a)


# ---- hashing of words, all texts of a slice at once -------------------------------------------------------

_ODD = (np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F))  # fixed odd multipliers
_POW: dict[int, np.ndarray] = {}
#: Words of more bytes than this are hashed by their digest: sums of powers modulo 2**64 have known collisions from 2,048 terms on.
LONG_WORD = 256


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (xor-shift and multiply)."""
    x = np.asarray(x, np.uint64)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _powers(which: int, n: int) -> np.ndarray:
    """Powers 0..n of an odd multiplier modulo 2**64."""
    have = _POW.get(which)
    if have is not None and len(have) > n:
        return have[: n + 1]
    size = max(n, STEP_BYTES + 4096)
    up = np.full(size + 1, _ODD[which], np.uint64)
    up[0] = 1
    np.multiply.accumulate(up, out=up)
    if size <= 4 * STEP_BYTES:  # the table for one very long text is not kept
        _POW[which] = up
    return up[: n + 1]


def rolling(values: np.ndarray, starts: np.ndarray, ends: np.ndarray, which: int = 0) -> np.ndarray:
    """Hash of values[start:end] for every pair, by prefix sums of a polynomial modulo 2**64 (for stretches of under 2,048 values)."""
    n = len(values)
    up = _powers(which, n)
    prefix = np.zeros(n + 1, np.uint64)
    np.cumsum(values * up[:n], out=prefix[1:])
    level = np.uint64(pow(int(_ODD[which]), -n, 1 << 64))  # takes out what the position and the length of the slice put in
    return mix((prefix[ends] - prefix[starts]) * up[n - starts] * level + (ends - starts).astype(np.uint64))


class Words:
    """The words (runs of anything but space and \\t-\\r) of several texts.

    ``doc``: index of the text of each word; ``first``: index of the first word of each text (one entry more);
    ``hash(which)``: 64-bit hash of each word.
    """

    def __init__(self, texts: list[bytes], letters: np.ndarray | None = None):
        """``letters``: 256 booleans, the bytes that words are made of (a space must not be one)."""
        self.raw = b" ".join(texts) + b" "
        data = self.data = np.frombuffer(self.raw, np.uint8)
        word = letters[data] if letters is not None else ~((data == 32) | ((data >= 9) & (data <= 13)))
        turn = np.diff(np.concatenate(([0], word.view(np.int8))))
        self.start, self.end = np.flatnonzero(turn == 1), np.flatnonzero(turn == -1)
        at = np.cumsum([0, *(len(t) + 1 for t in texts)])
        self.first = np.searchsorted(self.start, at)
        self.doc = np.repeat(np.arange(len(texts)), np.diff(self.first))

    def hash(self, which: int = 0) -> np.ndarray:
        out = rolling(self.data.astype(np.uint64) + np.uint64(1), self.start, self.end, which)
        for i in np.flatnonzero(self.end - self.start > LONG_WORD).tolist():
            out[i] = int.from_bytes(hashlib.blake2b(self.raw[self.start[i] : self.end[i]], digest_size=8, salt=bytes([which])).digest(), "little")
        return out

    def windows(self, hashes: np.ndarray, k: int, which: int = 0) -> tuple[np.ndarray, np.ndarray]:
        """(first word, hash) of every run of k words within one text, in order."""
        n = len(hashes)
        if n < k:
            return np.zeros(0, np.int64), np.zeros(0, np.uint64)
        s = np.arange(n - k + 1)
        s = s[self.doc[s] == self.doc[s + k - 1]]
        return s, rolling(hashes, s, s + k, which)


def texts_of(batch: pa.RecordBatch, name: str) -> list[bytes]:
    return [x or b"" for x in batch.column(name).cast(pa.binary()).to_pylist()]


