"""Exact deduplication over a cuckoo-filter index (operator 9).

Method: texts are normalised (A-Z lower-cased), digested with SHA-256 in the JVM, and live digests are kept in cuckoo-filter
indexes. A filter answers "certainly absent" or "maybe present"; a maybe is verified against the stored 256-bit keys of the
digest's bucket. Filters insert and delete; an overflow doubles the filter and refills it from the stored keys.

Spark plan: (1) ``mapInArrow`` runs one index per input partition over (digest, doc_id) only, so a group of copies shrinks to one
row per partition before any shuffle; (2) those rows are dealt and sorted by digest and merged by indexes of at most ``LIVE_KEYS`` live digests; (3) the
classes are joined back to (digest, doc_id). No text is shuffled. Step 3 is an ordinary equi join, whose hot keys AQE splits.

Cases: null text counts as empty; null doc_id is smaller than any id; rows that repeat a doc_id and text are one document each,
and exactly one of them has ``kept`` (or stays: the one of the smallest row hash); an empty table gives an empty result; other columns are
ignored, or carried whatever their names (``drop_exact_duplicates``).
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import ascii_lower, packed, packed_hash, unpacked

SLOTS = 4
KICKS = 200
#: Live keys of one index; a fuller one is handed on and begun anew (first level: the second merges; second level: between two digests).
LIVE_KEYS = 200_000


class CuckooFilter:
    """Partial-key cuckoo filter: 16-bit tags, four slots a bucket, power-of-two buckets."""

    def __init__(self, buckets: int = 256):
        self.mask = buckets - 1
        self.slots: list[list[int]] = [[] for _ in range(buckets)]
        self.kicked = 0

    @staticmethod
    def _tag(key: bytes) -> int:
        return int.from_bytes(key[8:10], "little") or 1

    def home(self, key: bytes) -> int:
        return int.from_bytes(key[:8], "little") & self.mask

    def _other(self, bucket: int, tag: int) -> int:
        return bucket ^ ((tag * 0x5BD1E995) & self.mask)

    def __contains__(self, key: bytes) -> bool:
        tag, a = self._tag(key), self.home(key)
        return tag in self.slots[a] or tag in self.slots[self._other(a, tag)]

    def add(self, key: bytes) -> bool:
        """False: no room was found; the caller must rebuild, as one evicted tag has no slot."""
        tag, a = self._tag(key), self.home(key)
        for at in (a, self._other(a, tag)):
            if len(self.slots[at]) < SLOTS:
                self.slots[at].append(tag)
                return True
        at = a
        for n in range(KICKS):
            victim = (self.kicked + n) % SLOTS
            tag, self.slots[at][victim] = self.slots[at][victim], tag
            at = self._other(at, tag)
            if len(self.slots[at]) < SLOTS:
                self.slots[at].append(tag)
                self.kicked += 1
                return True
        return False

    def remove(self, key: bytes) -> bool:
        tag, a = self._tag(key), self.home(key)
        for at in (a, self._other(a, tag)):
            if tag in self.slots[at]:
                self.slots[at].remove(tag)
                return True
        return False


class CuckooIndex:
    """Live digests with a value each. The filter screens, the buckets of stored keys decide."""

    def __init__(self, buckets: int = 256):
        self.filter = CuckooFilter(buckets)
        self.content: dict[int, dict[bytes, tuple]] = {}
        self.live = self.resizes = self.false_hits = 0

    def get(self, key: bytes) -> tuple | None:
        if key not in self.filter:
            return None
        found = self.content.get(self.filter.home(key), {}).get(key)
        self.false_hits += found is None
        return found

    def insert(self, key: bytes, value: tuple) -> None:
        """Insert a key that is not live."""
        self.content.setdefault(self.filter.home(key), {})[key] = value
        self.live += 1
        if not self.filter.add(key):
            self._grow()

    def delete(self, key: bytes) -> tuple | None:
        if self.get(key) is None:
            return None
        self.filter.remove(key)
        self.live -= 1
        return self.content[self.filter.home(key)].pop(key)

    def items(self) -> Iterator[tuple[bytes, tuple]]:
        for bucket in self.content.values():
            yield from bucket.items()

    def _grow(self) -> None:
        stored, buckets = list(self.items()), 2 * (self.filter.mask + 1)
        while True:
            self.filter, self.content = CuckooFilter(buckets), {}
            self.resizes += 1
            for key, value in stored:
                self.content.setdefault(self.filter.home(key), {})[key] = value
            if all(self.filter.add(key) for key, _ in stored):
                return
            buckets *= 2


def absorb(index: CuckooIndex, key: bytes, top: int | None, size: int, n_top: int) -> None:
    """Merge (largest doc_id, rows, rows with that doc_id) of a digest; the superseded entry is deleted first."""
    old = index.get(key)
    if old is not None:
        index.delete(key)
        if old[0] == top:
            n_top += old[2]
        elif top is None or (old[0] is not None and old[0] > top):
            top, n_top = old[0], old[2]
        size += old[1]
    index.insert(key, (top, size, n_top))


_PART = "digest binary, top long, size long, n_top long"
_ARROW = pa.schema([("digest", pa.binary()), ("top", pa.int64()), ("size", pa.int64()), ("n_top", pa.int64())])


def _emit(index: CuckooIndex) -> Iterator[pa.RecordBatch]:
    rows = [(k, *v) for k, v in index.items()]
    for at in range(0, len(rows), 20_000):
        cols = list(zip(*rows[at : at + 20_000], strict=True))
        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, _ARROW, strict=True)], schema=_ARROW)


def _local(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    index = CuckooIndex()
    for b in batches:
        for key, doc in zip(b.column("digest").to_pylist(), b.column("doc_id").to_pylist(), strict=True):
            absorb(index, key, doc, 1, 1)
        if index.live >= LIVE_KEYS:
            yield from _emit(index)
            index = CuckooIndex()
    yield from _emit(index)


def _merge(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by digest, so a full index holds finished classes only once the digest changes: it is handed on and begun anew."""
    index, last = CuckooIndex(), None
    for b in batches:
        for row in zip(*(b.column(n).to_pylist() for n in _ARROW.names), strict=True):
            if row[0] != last and index.live >= LIVE_KEYS:
                yield from _emit(index)
                index = CuckooIndex()
            absorb(index, *row)
            last = row[0]
    yield from _emit(index)


def _digest() -> Column:
    """Known not to be null, so that a join on it puts no filter before it that would compute it a second time."""
    return F.coalesce(F.unhex(F.sha2(ascii_lower(F.col("text")), 256)), F.lit(b""))


def digests(docs: DataFrame) -> DataFrame:
    """(digest, doc_id) of every row."""
    return docs.select(_digest().alias("digest"), F.col("doc_id").cast("long").alias("doc_id"))


def classes(docs: DataFrame) -> DataFrame:
    """digest, top (the doc_id that stays), size, n_top (rows that have that doc_id) of every distinct normalised text."""
    parts = digests(docs).mapInArrow(_local, _PART)
    return parts.repartition("digest").sortWithinPartitions("digest").mapInArrow(_merge, _PART)


def exact_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256: one row per row of ``docs``."""
    rows = digests(docs).join(classes(docs), "digest")
    # no join key, unlike a null-safe equality: both branches are dealt by digest alone and share that exchange
    same = F.coalesce(F.col("doc_id") == F.col("top"), F.col("doc_id").isNull() & F.col("top").isNull())
    once = rows.where(~(same & (F.col("n_top") > 1))).withColumn("kept", same)
    # rows that repeat the largest doc_id of their text: one of them stays
    again = rows.where(same & (F.col("n_top") > 1)).withColumn("kept", F.row_number().over(Window.partitionBy("digest").orderBy("doc_id")) == 1)
    return once.unionByName(again).select("doc_id", F.col("top").alias("keep_id"), F.col("size").alias("group_size"), "kept", F.lower(F.hex("digest")).alias("text_sha256"))


def drop_exact_duplicates(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns whatever their names."""
    rows = packed(docs, digest=_digest(), doc=F.col("doc_id").cast("long"))
    rows = rows.join(classes(docs).select("digest", "top", "n_top"), "digest").where(F.col("doc").eqNullSafe(F.col("top")))
    w = Window.partitionBy("digest").orderBy(packed_hash(docs))  # taken after the join, so that both branches share its exchanges
    again = rows.where("n_top > 1").withColumn("nth", F.row_number().over(w)).where("nth = 1").drop("nth")
    return unpacked(rows.where("n_top = 1").unionByName(again), docs)


ORACLE = """
WITH n AS (SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS t FROM documents),
     g AS (SELECT doc_id, max(doc_id) OVER (PARTITION BY t) AS keep_id, count(*) OVER (PARTITION BY t) AS group_size, sha256(t) AS text_sha256 FROM n)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM g
"""
