"""Substring deduplication by seed and extend (operator 4).

A window is ``window`` consecutive words. A window repeats if its words also start in a document with a smaller doc_id; words that
repeating windows cover are removed.

Seeds: winnowing picks, for each window, the k-word gram with the smallest hash in it (rightmost on ties), so equal windows have
equal anchors at equal offsets. Consecutive windows with one anchor form a block; the block is the anchor extended both ways as far as the anchor
stays the choice. Joining documents on anchors (and on 128-bit hashes of whole blocks) then takes about one row per 20 words:

1. blocks that occur in several documents: every later document loses the whole block, by one equi join;
2. anchors that occur in several documents in *different* blocks (a repeat ends inside a block): only these, and only for
   the first document of each distinct block, are extended window by window and matched by 128-bit window hashes.

The union of both per document is its set of maximal repeats of at least ``window`` words. Nothing is emitted per pair of documents: a
passage shared by a thousand documents costs a thousand rows.

Cases: null and short texts lose nothing; null doc_id counts as larger than any id; rows that repeat a doc_id do not count as
smaller than each other; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Words, rolling, slices, texts_of, written

WINDOW = 50
GRAM = 8
_LAST = (1 << 63) - 1


def sliding_argmin(values: np.ndarray, width: int) -> np.ndarray:
    """Index of the smallest of values[i:i+width] for each i, the rightmost on ties, by doubling."""
    best, span = np.arange(len(values)), 1
    while span < width:
        step = min(span, width - span)
        a, b = best[: len(best) - step], best[step:]
        best = np.where(values[b] <= values[a], b, a)
        span += step
    return best


class Blocks:
    """Blocks of equal anchors of all texts of a slice: doc, first window, number of windows, anchor hash, block hashes."""

    def __init__(self, words: Words, window: int, gram: int):
        self.words, self.h1, self.h2 = words, words.hash(0), words.hash(1)
        n = len(self.h1)
        if n < window:
            self.doc = self.pos = self.n = np.zeros(0, np.int64)
            self.anchor = self.b1 = self.b2 = np.zeros(0, np.uint64)
            return
        s = np.arange(n - gram + 1)
        grams = rolling(self.h1, s, s + gram)
        seed = sliding_argmin(grams, window - gram + 1)
        p = np.arange(n - window + 1)
        p = p[words.doc[p] == words.doc[p + window - 1]]
        turn = np.ones(len(p), bool)
        turn[1:] = (p[1:] != p[:-1] + 1) | (seed[p[1:]] != seed[p[:-1]]) | (words.doc[p[1:]] != words.doc[p[:-1]])
        at = np.flatnonzero(turn)
        self.pos, self.n = p[at], np.diff(np.append(at, len(p)))
        self.doc, self.anchor = words.doc[self.pos], grams[seed[self.pos]]
        stop = self.pos + self.n - 1 + window
        self.b1, self.b2 = rolling(self.h1, self.pos, stop, 0), rolling(self.h2, self.pos, stop, 1)


def _tag(text: bytes) -> int:
    return zlib.crc32(text) & 0x7FFFFF


def _place(pos: np.ndarray, length: np.ndarray, tag: np.ndarray) -> np.ndarray:
    """word position (32 bits), length in words (8) and a tag of the text (23) in one integer."""
    return (tag.astype(np.int64) << 40) | (length.astype(np.int64) << 32) | pos.astype(np.int64)


_OCC = "b1 long, b2 long, anchor long, doc long, place long"


def _batch(cols: dict[str, np.ndarray]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c.view(np.int64) if c.dtype == np.uint64 else c.astype(np.int64)) for c in cols.values()], names=list(cols))


def _occurrences(window: int, gram: int):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text"):
                texts = texts_of(part, "text")
                words = Words(texts)
                b = Blocks(words, window, gram)
                tag = np.asarray([_tag(t) for t in texts], np.int64)
                ids = part.column("doc").to_numpy(zero_copy_only=False)
                yield _batch({"b1": b.b1, "b2": b.b2, "anchor": b.anchor, "doc": ids[b.doc], "place": _place(b.pos - words.first[b.doc], b.n + window - 1, tag[b.doc])})

    return run


def _extended(window: int, gram: int):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text"):
                texts = texts_of(part, "text")
                words = Words(texts)
                b = Blocks(words, window, gram)
                wanted = part.column("wanted")
                flat = np.asarray(wanted.flatten().to_numpy(zero_copy_only=False), np.int64)
                owner = np.repeat(np.arange(part.num_rows), np.asarray(pc.list_value_length(wanted).to_numpy(zero_copy_only=False), np.int64))
                key = np.stack((b.doc.astype(np.int64), b.b1.view(np.int64)), 1)
                both, code = np.unique(np.concatenate((key, np.stack((owner, flat), 1))), axis=0, return_inverse=True)
                hit = np.isin(code[: len(key)], code[len(key) :])
                p = np.repeat(b.pos[hit], b.n[hit]) + (np.arange(b.n[hit].sum()) - np.repeat(np.cumsum(b.n[hit]) - b.n[hit], b.n[hit]))
                d = words.doc[p]
                tag = np.asarray([_tag(t) for t in texts], np.int64)
                ids = part.column("doc").to_numpy(zero_copy_only=False)
                yield _batch({"w1": rolling(b.h1, p, p + window, 0), "w2": rolling(b.h2, p, p + window, 1), "doc": ids[d], "place": _place(p - words.first[d], np.full(len(p), window), tag[d])})

    return run


_DONE = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_removed", pa.int64()), ("kept_text", pa.string())])


def _cut(with_text: bool):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text"):
                out: list[tuple] = []
                for doc, text, places in zip(part.column("doc_id").to_pylist(), texts_of(part, "text"), part.column("places").to_pylist(), strict=True):
                    words = text.split()  # of bytes: splits at exactly the six ASCII white-space bytes
                    n = len(words)
                    if places:
                        at = np.asarray(places, np.int64)
                        at = at[(at >> 40) == _tag(text)]
                        edge = np.zeros(n + 1, np.int64)
                        np.add.at(edge, at & 0xFFFFFFFF, 1)
                        np.add.at(edge, (at & 0xFFFFFFFF) + ((at >> 32) & 0xFF), -1)
                        keep = np.cumsum(edge)[:n] == 0
                        words = [w for w, k in zip(words, keep.tolist(), strict=True) if k]
                    kept = b" ".join(words)
                    out.append((doc, n, n - len(words), kept.decode() if with_text else hashlib.sha256(kept).hexdigest()))
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), _DONE, strict=True)], schema=_DONE)

    return run


def repeats(docs: DataFrame, window: int = WINDOW, gram: int = GRAM) -> DataFrame:
    """(doc, place): the stretches to remove; ``doc`` is the doc_id, or the largest long for null."""
    if not gram < window <= 100:
        raise ValueError("the gram must be shorter than the window, and the window at most 100 words")
    texts = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(_LAST)).alias("doc"), "text").where("text is not null")
    occ = texts.mapInArrow(_occurrences(window, gram), _OCC)
    blocks = written(occ.groupBy("b1", "b2").agg(F.min("anchor").alias("anchor"), F.min("doc").alias("lo"), F.max("doc").alias("hi")), "blocks")
    # 1. whole blocks that an earlier document has
    whole = occ.select("b1", "b2", "doc", "place").join(blocks.where("lo < hi").select("b1", "b2", "lo"), ["b1", "b2"]).where("doc > lo").select("doc", "place")
    # 2. anchors of several documents in different blocks
    split = blocks.groupBy("anchor").agg(F.min("lo").alias("first"), F.max("hi").alias("last"), F.count(F.lit(1)).alias("kinds")).where("kinds > 1 and first < last").select("anchor")
    wanted = blocks.join(split, "anchor", "left_semi").groupBy(F.col("lo").alias("doc")).agg(F.collect_list("b1").alias("wanted"))
    win = texts.join(wanted, "doc").mapInArrow(_extended(window, gram), "w1 long, w2 long, doc long, place long")
    win = written(win, "windows")
    early = win.groupBy("w1", "w2").agg(F.min("doc").alias("lo"), F.max("doc").alias("hi")).where("lo < hi").select("w1", "w2", "lo")
    part = win.join(early, ["w1", "w2"]).where("doc > lo").select("doc", "place")
    return whole.unionByName(part)


def remove_repeats(docs: DataFrame, window: int = WINDOW, gram: int = GRAM, with_text: bool = True) -> DataFrame:
    """doc_id, n_words, n_removed, and kept_text (or kept_sha256) of every row."""
    gone = repeats(docs, window, gram).groupBy("doc").agg(F.collect_list("place").alias("places"))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.coalesce(F.col("doc_id").cast("long"), F.lit(_LAST)).alias("doc")).join(gone, "doc", "left")
    name = "kept_text" if with_text else "kept_sha256"
    out = rows.select("doc_id", "text", "places").mapInArrow(_cut(with_text), "doc_id long, n_words long, n_removed long, kept_text string")
    return out.withColumnRenamed("kept_text", name)
