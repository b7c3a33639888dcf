"""Near-duplicate classes by DartMinHash (operator 3).

A document is a weighted set of five-word shingles (A-Z lower-cased; shorter texts: one shingle of all words). Every element throws
darts at a plane of weight and rank: the plane is cut into cells of area one, each cell draws a Poisson(1) number of darts from hashes
of (element, strip, cell), and a dart counts for a set if it lies below the element's weight and under the rank limit
t/total weight. Each dart is hashed to one of k coordinates, which keeps its lowest rank. A set with an empty coordinate doubles its limit.
Two sets agree in a coordinate with the probability of their (weighted) Jaccard similarity.

Bands of r coordinates are joined. To stay linear, each bucket names its smallest member as hub, and a hub's group holds all
members of its buckets, so every candidate pair meets in some group. Inside a group all similarities are computed exactly from the
shingles (a matrix product over shared shingles; a shingle that occurs c times is c elements there, which makes the count of common elements the
weighted intersection) and only stars of true links leave it. A group over ``GROUP_BYTES`` is cut into blocks, and each block meets the hub.
Members travel as texts, which take about half the room of their shingles' hashes, and are shingled where they meet.

Members that this leaves outside such a group's largest component must still meet the others. If they fill at most ``DIRECT`` blocks, each of these
meets every block of the group, a bounded number of rows per member. If they are more, the members of the group get finer bands (more
coordinates each, as likely to find a pair at the threshold), and only those that share one meet: members unlike each other rarely do. Pairs inside
one component are never looked at, as they would add nothing. Components of the links are the classes.

Cases: rows of equal word sequence (compared by a 128-bit cryptographic digest) are one class from the start; texts without words are alone, as null texts are;
doc_id names a document, so rows that repeat it share their class; rows with null doc_id get a key from their text; an empty table gives an empty
result; ``drop_near_duplicates`` carries all columns whatever their names.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Words, ascii_lower, mix, packed, rolling, slices, small, texts_of, unpacked, written
from .graph import components
from .groups import across, apart, hub_first, sized

SHINGLE = 5
THRESHOLD = 0.8
BANDS = 20
ROWS = 4
GROUP_BYTES = 2 << 20
#: What a member counts for besides its shingles: two blocks together have at most 2,048 members, whose matrix has 16 MB.
MEMBER_BYTES = 2048
#: Up to so many blocks of members apart meet every block of their group; more are told apart by finer bands.
DIRECT = 8
FINE_BANDS = 40
FINE_ROWS = 6
#: Cells of the darts' plane that one numpy step expands at once.
STEP_CELLS = 400_000

_POISSON = np.cumsum([math.exp(-1) / math.factorial(n) for n in range(18)])
_U = np.uint64


def _unit(x: np.ndarray) -> np.ndarray:
    return (x >> _U(11)).astype(np.float64) * 2.0**-53


def signatures(element: np.ndarray, owner: np.ndarray, weight: np.ndarray, sets: int, k: int, limit: float = 1.0) -> np.ndarray:
    """k dart ids per set (rows of sets without elements stay 0). Elements are hashes; owners are sorted; each (owner, element) is unique."""
    out = np.zeros((sets, k), np.uint64)
    total = np.bincount(owner, weight, sets)
    t = (k * math.log(k) + 2 * k) * limit
    theta = np.divide(t, total, out=np.zeros(sets), where=total > 0)
    strips = np.where(weight > 1, np.ceil(np.log2(np.maximum(weight, 1))).astype(np.int64) + 1, 1)
    e = np.repeat(np.arange(len(element)), strips)
    strip = np.arange(len(e)) - np.repeat(np.cumsum(strips) - strips, strips)
    width, low = np.where(strip > 0, 2.0 ** (strip - 1), 1.0), np.where(strip > 0, 2.0 ** (strip - 1), 0.0)
    cells = np.ceil(theta[owner[e]] * width).astype(np.int64)
    c = np.repeat(np.arange(len(e)), cells)
    m = np.arange(len(c)) - np.repeat(np.cumsum(cells) - cells, cells)
    seed = mix(element[e[c]] ^ mix((strip[c] << 40 | m).astype(np.uint64) + _U(0x51ED27)))
    darts = np.searchsorted(_POISSON, _unit(mix(seed + _U(1))))
    d = np.repeat(np.arange(len(c)), darts)
    j = np.arange(len(d)) - np.repeat(np.cumsum(darts) - darts, darts)
    ident = mix(seed[d] + (j.astype(np.uint64) + _U(2)) * _U(0x9E3779B97F4A7C15))
    at = c[d]
    rank = (m[d] + _unit(mix(ident + _U(3)))) / width[at]
    height = low[at] + _unit(mix(ident + _U(5))) * width[at]
    who = e[at]
    ok = (height < weight[who]) & (rank <= theta[owner[who]])
    key, rank, ident = owner[who][ok] * k + (mix(ident[ok] + _U(7)) % _U(k)).astype(np.int64), rank[ok], ident[ok]
    order = np.lexsort((rank, key))
    key, ident = key[order], ident[order]
    first = np.ones(len(key), bool)
    first[1:] = key[1:] != key[:-1]
    filled = np.zeros(sets * k, bool)
    filled[key[first]] = True
    out.reshape(-1)[key[first]] = ident[first]
    short = np.flatnonzero((total > 0) & ~filled.reshape(sets, k).all(1))
    if len(short):
        again = np.full(sets, -1)
        again[short] = np.arange(len(short))
        pick = again[owner] >= 0
        out[short] = signatures(element[pick], again[owner[pick]], weight[pick], len(short), k, limit * 2)
    return out


class Shingled:
    """Distinct shingles of every text of a slice, with counts."""

    def __init__(self, texts: list[bytes], k: int = SHINGLE):
        w = Words([t.lower() for t in texts])  # bytes.lower touches A-Z only
        h = w.hash()
        self.words = np.diff(w.first)
        a, b = w.first[:-1], w.first[1:]
        s, g = w.windows(h, k)
        short = np.flatnonzero((self.words > 0) & (self.words < k))
        doc = np.concatenate((w.doc[s], short))
        value = np.concatenate((g, rolling(h, a[short], b[short])))
        order = np.lexsort((value, doc))
        doc, value = doc[order], value[order]
        new = np.ones(len(doc), bool)
        new[1:] = (doc[1:] != doc[:-1]) | (value[1:] != value[:-1])
        at = np.flatnonzero(new)
        self.doc, self.value, self.count = doc[at], value[at], np.diff(np.append(at, len(doc)))
        self.n = np.bincount(self.doc, minlength=len(texts))

    def bands(self, bands: int, rows: int, weighted: bool) -> np.ndarray:
        """Band hashes of every text, from its signature; a few texts at a time."""
        edge = np.cumsum([0, *self.n.tolist()])
        cost = np.cumsum(np.maximum(self.n, 8 * bands * rows))
        out = np.empty((len(self.n), bands), np.uint64)
        at = 0
        while at < len(self.n):
            to = max(at + 1, int(np.searchsorted(cost, (cost[at - 1] if at else 0) + STEP_CELLS, "right")))
            x, y = edge[at], edge[to]
            sig = signatures(self.value[x:y], self.doc[x:y] - at, self.count[x:y].astype(float) if weighted else np.ones(y - x), to - at, bands * rows)
            for b in range(bands):
                h = np.full(to - at, b + 1, np.uint64)
                for c in range(b * rows, (b + 1) * rows):
                    h = mix(h ^ sig[:, c]) + _U(b)
                out[at:to, b] = h
            at = to
        return out

    def elements(self, weighted: bool) -> tuple[np.ndarray, np.ndarray]:
        """(elements of all texts, their number per text): a shingle once, or as often as it occurs, each time as another element."""
        if not weighted:
            return self.value, self.n
        e = np.repeat(self.value, self.count)
        nth = np.arange(len(e)) - np.repeat(np.cumsum(self.count) - self.count, self.count)
        return np.where(nth == 0, e, mix(e ^ mix(nth.astype(np.uint64)))), self.sizes(weighted)

    def sizes(self, weighted: bool) -> np.ndarray:
        """The number of elements per text."""
        return np.bincount(self.doc, self.count, len(self.n)).astype(np.int64) if weighted else self.n


def _lists(flat: np.ndarray, sizes: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(sizes))), pa.int32()), pa.array(flat.view(np.int64)))


def _sketch(bands: int, rows: int, weighted: bool):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text"):
                texts = texts_of(part, "text")
                s = Shingled(texts)
                some = s.n > 0
                band = s.bands(bands, rows, weighted)[some].reshape(-1)
                words = [hashlib.blake2b(b" ".join(t.lower().split()), digest_size=16).digest() for t in texts]
                size = 8 * s.sizes(weighted) + MEMBER_BYTES
                yield pa.RecordBatch.from_arrays([part.column("key"), pa.array(words, pa.binary()), pa.array(s.n), pa.array(size), _lists(band, np.where(some, bands, 0))], names=["key", "words", "n", "bytes", "bands"])

    return run


def _finer(weighted: bool):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text"):
                band = Shingled(texts_of(part, "text")).bands(FINE_BANDS, FINE_ROWS, weighted)
                yield pa.RecordBatch.from_arrays([part.column("rep"), _lists(band.reshape(-1), np.full(part.num_rows, FINE_BANDS))], names=["rep", "bands"])

    return run


def links_of(members: list[int], sets: list[np.ndarray], threshold: float, side: list[int] | None = None) -> list[tuple[int, int]]:
    """Every member but the smallest of each component of the pairs with similarity of at least the threshold, with that smallest one.

    ``side``: only pairs across two blocks count.
    """
    n = len(members)
    size = np.asarray([len(s) for s in sets], np.float64)
    if n == 2:
        inter = np.full((2, 2), len(np.intersect1d(sets[0], sets[1], assume_unique=True)), np.float32)
    else:
        row = np.repeat(np.arange(n), [len(s) for s in sets])
        _, col, seen = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
        inter = np.zeros((n, n), np.float32)  # whole numbers below 2**24 are exact
        common = np.cumsum(seen > 1) - 1
        pick = seen[col] > 1
        col, row = common[col[pick]], row[pick]
        order = np.argsort(col, kind="stable")
        col, row = col[order], row[order]
        for a in range(0, int((seen > 1).sum()), 1024):
            lo, hi = np.searchsorted(col, (a, a + 1024))
            m = np.zeros((n, 1024), np.float32)
            m[row[lo:hi], col[lo:hi] - a] = 1
            inter += m @ m.T
    label = np.arange(n)
    where = np.asarray(side) if side is not None else None
    for i in range(n - 1):
        row = inter[i, i + 1 :]
        hit = (row >= threshold * (size[i] + size[i + 1 :] - row) - 1e-9) & (label[i + 1 :] != label[i])
        if where is not None:
            hit &= where[i + 1 :] != where[i]
        for j in np.unique(label[i + 1 :][hit]).tolist():
            label[label == j] = label[i]
    low: dict[int, int] = {}
    for x, m in zip(label.tolist(), members, strict=True):
        low[x] = min(m, low.get(x, m))
    return [(m, low[x]) for x, m in zip(label.tolist(), members, strict=True) if m != low[x]]


def _verify(threshold: float, weighted: bool):
    """Rows come sorted by (hub, i, j); a group may continue in the next batch."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        open_key: tuple | None = None
        rows: list[tuple] = []

        def close() -> list[tuple[int, int]]:
            if len(rows) < 2:
                return []
            two = open_key[1] != open_key[2]
            return links_of([r[0] for r in rows], [r[2] for r in rows], threshold, [r[1] for r in rows] if two else None)

        for batch in batches:
            found: list[tuple[int, int]] = []
            for part in slices(batch, "text"):
                cols = [part.column(n).to_pylist() for n in ("hub", "i", "j", "rep", "own")]
                flat, sizes = Shingled(texts_of(part, "text")).elements(weighted)
                for hub, i, j, rep, own, to, size in zip(*cols, np.cumsum(sizes).tolist(), sizes.tolist(), strict=True):
                    if (hub, i, j) != open_key:
                        found += close()
                        open_key, rows = (hub, i, j), []
                    if size:  # a row without words may repeat a member's doc_id
                        rows.append((rep, own, flat[to - size : to].copy()))
            if found:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*found, strict=True)], names=["u", "v"])
        if found := close():
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*found, strict=True)], names=["u", "v"])

    return run


def _key() -> Column:
    return F.coalesce(F.col("doc_id").cast("long"), -1 - F.xxhash64(ascii_lower(F.col("text"))).bitwiseAND(F.lit((1 << 62) - 1)))


def _links(dealt: DataFrame, threshold: float, weighted: bool) -> DataFrame:
    """(u, v): true links among the members (hub, rep, text, own) that meet in a block (i = j) or in a pair of blocks."""
    groups = dealt.select("hub", "rep", "text", "own", "i", "j").repartition("hub", "i", "j").sortWithinPartitions("hub", "i", "j", "rep")
    return groups.mapInArrow(_verify(threshold, weighted), "u long, v long")


def near_classes(docs: DataFrame, threshold: float = THRESHOLD, bands: int = BANDS, rows: int = ROWS, weighted: bool = True) -> DataFrame:
    """key, rep (smallest key of equal word sequences), class_id (smallest key of the class) of every key of ``docs``.

    ``weighted``: a shingle weighs as much as it occurs; else every distinct shingle weighs one.
    """
    texts = docs.select(_key().alias("key"), "text")
    sketch = written(texts.mapInArrow(_sketch(bands, rows, weighted), "key long, words binary, n long, bytes long, bands array<long>"), "sketch")
    empty = F.col("n") == 0
    rep = sketch.where(~empty).groupBy("words").agg(F.min("key").alias("rep"), F.min_by("bands", "key").alias("bands"))
    rep = written(rep, "rep")
    flat = rep.select("rep", F.explode("bands").alias("band"))
    hubs = flat.groupBy("band").agg(F.min("rep").alias("hub"), F.max("rep").alias("last")).where("hub < last").select("band", "hub")
    member = written(flat.join(hubs, "band").select("hub", "rep").distinct(), "member")
    # members with their sizes are stored: what follows reads them several times, and no join by text is run again for it
    member = written(member.join(sketch.where(~empty).groupBy(F.col("key").alias("rep")).agg(F.sum("bytes").alias("bytes")), "rep"), "weighed")
    member = written(sized(member, GROUP_BYTES), "sized")
    # each member's text is stored once with the groups it goes to, so that it is moved to them without another join
    groups = member.groupBy(F.col("rep").alias("key")).agg(F.collect_list(F.struct("hub", "blocks")).alias("groups"))
    held = written(texts.join(small(groups, member), "key").select(F.col("key").alias("rep"), "text", "groups"), "held")
    roots = components(_links(hub_first(held.select("rep", "text", F.inline("groups"))), threshold, weighted))
    # groups of several blocks: what is not yet tied to the group's largest component meets what it may be like
    wide = member.where("blocks > 1").join(roots.select(F.col("node").alias("rep"), "root"), "rep", "left").select("hub", "rep", "bytes", F.coalesce("root", "rep").alias("root"))
    wide = written(wide, "wide")
    part = written(apart(wide, GROUP_BYTES), "apart")
    if not part.isEmpty():
        held = held.where(F.exists("groups", lambda g: g.blocks > 1)).select("rep", "text")
        dealt = across(wide, part.where(f"apart <= {DIRECT}"))
        many = part.where(f"apart > {DIRECT}").select("hub")
        if not many.isEmpty():
            mixed = wide.join(many, "hub", "left_semi")
            finer = written(held.join(mixed.select("rep").distinct(), "rep", "left_semi").mapInArrow(_finer(weighted), "rep long, bands array<long>"), "finer")
            fine = mixed.join(finer, "rep").select("hub", "rep", "bytes", "root", F.explode("bands").alias("band"))
            fine = fine.select(F.xxhash64("hub", "band").alias("hub"), "rep", "bytes", "root").distinct()
            dealt = dealt.unionByName(across(fine, apart(fine, GROUP_BYTES)))
        more = _links(dealt.join(held, "rep"), threshold, weighted)
        roots = components(roots.select(F.col("node").alias("u"), F.col("root").alias("v")).unionByName(more))
    known = sketch.where(~empty).join(rep.select("words", "rep"), "words").select("key", "rep").join(roots.select(F.col("node").alias("rep"), "root"), "rep", "left")
    out = known.select("key", "rep", F.coalesce("root", "rep").alias("class_id"))
    return out.unionByName(sketch.where(empty).select("key", F.col("key").alias("rep"), F.col("key").alias("class_id"))).groupBy("key").agg(F.min("rep").alias("rep"), F.min("class_id").alias("class_id"))


def near_duplicates(docs: DataFrame, **options) -> DataFrame:
    """doc_id, class_id, class_size, kept: one row per row of ``docs``; the smallest key of a class is the one that stays."""
    cls = near_classes(docs, **options)
    size = cls.groupBy("class_id").agg(F.count(F.lit(1)).alias("class_size"))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), _key().alias("key"))
    out = rows.join(cls, "key").join(size, "class_id")
    return out.select("doc_id", "class_id", "class_size", (F.col("key") == F.col("class_id")).alias("kept"))


def drop_near_duplicates(docs: DataFrame, **options) -> DataFrame:
    """One document of each class, with all columns of ``docs`` (rows that repeat its doc_id stay with it)."""
    stay = near_classes(docs, **options).where("key = class_id").select("key")
    return unpacked(packed(docs, key=_key()).join(stay, "key", "left_semi"), docs)
