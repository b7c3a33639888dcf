"""SentencePiece BPE encoding and decoding by vectorised merge rounds (operator 8).

A text becomes ``▁`` + text with spaces as ``▁`` (the model normalises nothing else; this is checked on loading). No piece joins a non-``▁`` to a
following ``▁``, so a text falls into segments ``▁*[^▁]+`` that are encoded once each. All new segments of a slice are laid out as
flat symbol arrays; a round looks up the rank of every adjacent pair, takes the minimum of each segment, merges its leftmost
non-overlapping occurrences at once and compacts the arrays; segments without a mergeable pair leave. Where a merge could enable
a pair of better or equal rank, only the leftmost occurrence is merged in that round, so the order is the
library's. Segments over ``LONG`` symbols (such as long runs of spaces) use a heap of pairs, O(n log n). Characters outside the vocabulary become
their UTF-8 byte pieces; an end id closes each text.

Cases: null text is empty and encodes to the end id alone; every row gives a row, repeated or not; an empty table gives
an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import heapq
import re
from collections.abc import Iterable, Iterator
from itertools import chain, filterfalse

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import slices

SPACE = "▁"
LONG = 2048
#: Distinct segments that a worker remembers; beyond it only those in use stay (speed only, never results).
REMEMBERED = 300_000
_NONE = np.int32(2**31 - 1)


class PieceModel:
    _made: dict[str, PieceModel] = {}

    def __init__(self, path: str):
        import sentencepiece

        lib = sentencepiece.SentencePieceProcessor(model_file=path)
        if lib.encode("a  b\tﬁ ", out_type=str) != lib.encode("a  b\tﬁ ", out_type=str, add_eos=False) or lib.decode(lib.encode(" a  b\tﬁ ")) != " a  b\tﬁ ":
            raise ValueError("the model normalises text; only identity normalisation is supported")
        n = self.size = lib.get_piece_size()
        self.eos = lib.eos_id()
        self.text = [lib.id_to_piece(i) for i in range(n)]
        plain = [not (lib.is_control(i) or lib.is_unknown(i) or lib.is_byte(i) or lib.is_unused(i)) for i in range(n)]
        self.byte = {int(self.text[i][3:5], 16): i for i in range(n) if lib.is_byte(i)}
        ids = {self.text[i]: i for i in range(n) if plain[i]}
        if any(SPACE in p.lstrip(SPACE) for p in ids):
            raise ValueError("a piece crosses a word boundary")
        chars = sorted({c for p in ids for c in p} - ids.keys())
        self.symbol = ids | {c: n + k for k, c in enumerate(chars)}
        score = np.asarray([lib.get_score(i) for i in range(n)])
        rank = np.unique(-score, return_inverse=True)[1].astype(np.int32)
        pairs = sorted({(self.symbol[p[:c]], self.symbol[p[c:]], i) for p, i in ids.items() for c in range(1, len(p)) if p[:c] in self.symbol and p[c:] in self.symbol})
        left, right, merged = (np.asarray(x, np.int64) for x in zip(*pairs, strict=True))
        self.span = n + len(chars) + 1
        self.key, self.merged, self.rank = left * self.span + right, merged.astype(np.int32), rank[merged]
        whole = np.full(self.span, _NONE, np.int32)
        whole[:n] = rank
        self.hasty = np.zeros(self.span, bool)  # symbols after whose making a pair of no worse rank can exist
        for side in (left, right):
            self.hasty[side[self.rank <= whole[side]]] = True
        code = max((ord(c) for c in self.symbol if len(c) == 1), default=0) + 1
        self.first = np.full(code, -1, np.int32)
        for c, i in self.symbol.items():
            if len(c) == 1:
                self.first[ord(c)] = i
        self.lookup = dict(zip(self.key.tolist(), zip(self.rank.tolist(), self.merged.tolist(), strict=True), strict=True))
        self.known: dict[str, tuple[str, int, str]] = {}
        self.digits, self.shown = [str(i) for i in range(n)], [t.replace(SPACE, " ") for t in self.text]
        self.low = max([2, *self.byte.values()])  # ids up to here need more than a look at their text
        spans = {p[i : i + 2] for p in ids for i in range(len(p) - 1)}
        self.marks = frozenset(m for m in ".,;:!?" if m in ids and not any(b[1] == m and b[0].isalpha() for b in spans))
        self.split = re.compile(f"{SPACE}*[^{SPACE}]+|{SPACE}+").findall

    def _segments(self, text: str) -> list[str]:
        """Segments without the ``▁`` that each begins with."""
        words = text.split(" ")
        if "" in words or SPACE in text:
            return [s[1:] for s in self.split(SPACE + text.replace(" ", SPACE))] if text else []
        return words

    @classmethod
    def of(cls, path: str) -> PieceModel:
        if path not in cls._made:
            cls._made[path] = cls(path)
        return cls._made[path]

    def _spell(self, symbols: Iterable[int], points: Iterable[int]) -> list[int]:
        """Ids of symbols; those outside the vocabulary as byte pieces."""
        out: list[int] = []
        for s, p in zip(symbols, points, strict=True):
            if 0 <= s < self.size:
                out.append(s)
            else:
                out += [self.byte[b] for b in chr(p).encode()]
        return out

    def _heap(self, segment: str) -> list[int]:
        points = [ord(c) for c in segment]
        sym = [self.symbol.get(c, -1) for c in segment]
        nxt, prv = [*range(1, len(sym)), -1], [-1, *range(len(sym) - 1)]
        alive, heap = [True] * len(sym), []

        def push(i: int) -> None:
            j = nxt[i] if i >= 0 else -1
            if j >= 0 and sym[i] >= 0 and sym[j] >= 0 and (hit := self.lookup.get(sym[i] * self.span + sym[j])):
                heapq.heappush(heap, (hit[0], i, j, sym[i], sym[j], hit[1]))

        for i in range(len(sym)):
            push(i)
        while heap:
            _, i, j, a, b, m = heapq.heappop(heap)
            if not (alive[i] and alive[j] and nxt[i] == j and sym[i] == a and sym[j] == b):
                continue
            sym[i], alive[j], nxt[i] = m, False, nxt[j]
            if nxt[j] >= 0:
                prv[nxt[j]] = i
            push(prv[i])
            push(i)
        return self._spell([s for s, ok in zip(sym, alive, strict=True) if ok], [p for p, ok in zip(points, alive, strict=True) if ok])

    def encode_segments(self, segments: list[str]) -> list[list[int]]:
        out: list[list[int]] = [self._heap(s) if len(s) > LONG else [] for s in segments]
        todo = [i for i, s in enumerate(segments) if 0 < len(s) <= LONG]
        if not todo:
            return out
        point = np.frombuffer("".join(segments[i] for i in todo).encode("utf-32-le"), np.uint32).astype(np.int64)
        seg = np.repeat(np.asarray(todo), [len(segments[i]) for i in todo])
        sym = np.where(point < len(self.first), self.first[np.minimum(point, len(self.first) - 1)], -1).astype(np.int64)

        def ranks(i: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            """Rank of the pair at each position with the next one, and the symbol it makes."""
            j = np.minimum(i + 1, len(seg) - 1)
            ok = (j > i) & (seg[j] == seg[i]) & (sym[i] >= 0) & (sym[j] >= 0)
            pair = np.where(ok, sym[i] * self.span + sym[j], -1)
            at = np.minimum(np.searchsorted(self.key, pair), len(self.key) - 1)
            return np.where(self.key[at] == pair, self.rank[at], _NONE), self.merged[at]

        rank, makes = ranks(np.arange(len(seg)))
        while len(seg):
            starts = np.flatnonzero(np.concatenate(([True], seg[1:] != seg[:-1])))
            sizes = np.diff(np.append(starts, len(seg)))
            best = np.minimum.reduceat(rank, starts)
            ended = best == _NONE
            if ended.any():
                gone = np.repeat(ended, sizes)
                s, w = sym[gone], starts[ended]
                edge = np.cumsum(sizes[ended]) - sizes[ended]
                plain = (~np.logical_or.reduceat((s < 0) | (s >= self.size), edge)).tolist()
                flat, points, edges = s.tolist(), None if all(plain) else point[gone].tolist(), [*edge.tolist(), len(s)]
                for k, i in enumerate(seg[w].tolist()):
                    x, y = edges[k], edges[k + 1]
                    out[i] = flat[x:y] if plain[k] else self._spell(flat[x:y], points[x:y])
                stay = ~gone
                seg, sym, point, rank, makes = seg[stay], sym[stay], point[stay], rank[stay], makes[stay]
                best, sizes = best[~ended], sizes[~ended]
                if not len(seg):
                    break
            where = np.flatnonzero(rank == np.repeat(best, sizes))
            # of consecutive hits, every second one overlaps the one before it
            run = np.concatenate(([True], where[1:] != where[:-1] + 1))
            odd = (np.arange(len(where)) - np.flatnonzero(run)[np.cumsum(run) - 1]) % 2 == 1
            where = where[~odd]
            made, owner = makes[where], seg[where]
            if self.hasty[made].any():  # such a segment merges only its leftmost pair now
                lead = np.concatenate(([True], owner[1:] != owner[:-1]))
                slow = np.isin(owner, owner[self.hasty[made]])
                where, made = where[lead | ~slow], made[lead | ~slow]
            sym[where] = made
            keep = np.ones(len(seg), bool)
            keep[where + 1] = False
            where = (np.cumsum(keep) - 1)[where]
            seg, sym, point, rank, makes = seg[keep], sym[keep], point[keep], rank[keep], makes[keep]
            # only pairs next to a merged symbol are new
            touched = np.zeros(len(seg), bool)
            touched[where] = touched[np.maximum(where - 1, 0)] = True
            touched = np.flatnonzero(touched)
            rank[touched], makes[touched] = ranks(touched)
        return out

    def pieces_text(self, ids: list[int]) -> str:
        """Text of ids without the rule for the first piece; runs of byte pieces are UTF-8."""
        out, raw = [], bytearray()
        for i in ids:
            p = self.text[i]
            if len(p) == 6 and p.startswith("<0x") and self.byte.get(int(p[3:5], 16)) == i:
                raw.append(int(p[3:5], 16))
                continue
            if raw:
                out.append(raw.decode("utf-8", "replace"))
                raw = bytearray()
            if i > 2:
                out.append(p)
        if raw:
            out.append(raw.decode("utf-8", "replace"))
        return "".join(out).replace(SPACE, " ")

    def decode(self, ids: list[int]) -> str:
        text = self.pieces_text(ids)
        return text[1:] if ids and self.text[ids[0]].startswith(SPACE) else text

    def encode_many(self, texts: list[str]) -> list[list[tuple[str, int, str]]]:
        """Per text its segments as (ids in decimal, their number, decoded text)."""
        parts = [self._segments(t) for t in texts]
        new = set(filterfalse(self.known.__contains__, chain.from_iterable(parts)))
        if len(self.known) + len(new) > REMEMBERED:  # what the texts at hand use stays
            used = set(chain.from_iterable(parts))
            self.known = {s: self.known[s] for s in used - new}
        # a final mark is encoded apart from the word before it, as no piece spans that place
        cores = {w: w[:-1] if w[-1:] in self.marks and w[-2:-1].isalpha() else w for w in new}
        todo = list(set(filterfalse(self.known.__contains__, cores.values())))
        digits, shown, low = self.digits, self.shown, self.low
        for seg, ids in zip(todo, self.encode_segments([SPACE + s for s in todo]), strict=True):
            plain = min(ids) > low
            self.known[seg] = (" ".join([digits[i] for i in ids]), len(ids), "".join([shown[i] for i in ids]) if plain else self.pieces_text(ids))
        for w, core in cores.items():
            if w is not core:
                (a, n, text), m = self.known[core], w[-1]
                self.known[w] = (f"{a} {digits[self.symbol[m]]}", n + 1, text + m)
        get = self.known.__getitem__
        return [list(map(get, p)) for p in parts]

    def encode(self, text: str) -> list[int]:
        return [int(i) for s in self.encode_many([text])[0] for i in s[0].split()] + [self.eos]


_OUT = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])
_FULL = pa.schema([("doc_id", pa.int64()), ("ids", pa.list_(pa.int32())), ("decoded", pa.string())])


def _run(path: str, digest: bool, carry: tuple[str, ...] = ()):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, end = PieceModel.of(path), str(PieceModel.of(path).eos)
        schema = _OUT if digest else _FULL
        for batch in batches:
            for part in slices(batch, "text"):
                rows = []
                for doc, segs in zip(part.column("doc_id").to_pylist(), model.encode_many([t or "" for t in part.column("text").to_pylist()]), strict=True):
                    ids = " ".join([*(s[0] for s in segs), end])
                    text = "".join([s[2] for s in segs])[1:]  # the first piece begins with the added space
                    if digest:
                        rows.append((doc, sum([s[1] for s in segs]) + 1, hashlib.sha256(ids.encode()).hexdigest(), hashlib.sha256(text.encode()).hexdigest()))
                    else:
                        rows.append((doc, np.fromstring(ids, np.int32, sep=" "), text))
                if rows:
                    made = [pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)]
                    yield pa.RecordBatch.from_arrays([*made, *(part.column(c) for c in carry)], names=[*schema.names, *carry])

    return run


def encode_documents(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, ids (with the end id), decoded text."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_run(path, False), "doc_id long, ids array<int>, decoded string")


def encode_digests(docs: DataFrame, path: str, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256, then the columns ``carry``: digests taken where the ids are made, so that they need not be moved."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", *carry)
    more = "".join(f", {f.name} {f.dataType.simpleString()}" for f in rows.schema[2:])
    return rows.mapInArrow(_run(path, True, carry), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + more)
