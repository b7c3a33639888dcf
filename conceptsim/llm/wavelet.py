"""Token-ID output as wavelet matrices (operator 10).

Every text is encoded with the byte-level BPE file, an end id is appended, and the ids of consecutive documents (ascending
doc_id) form shards. A shard is stored as a wavelet matrix: one bit-plane per id bit, each stably sorted by the bits above it, with
a rank directory, so that ``access``, ``rank`` (count of an id before a position) and ``select`` (n-th occurrence) work on the
stored form without decoding it.

Format of a shard blob (little-endian): magic ``WMX1``, uint32 planes, uint64 length, then per plane: uint64 zeros, the
packed bits (64-bit words, LSB first), one uint32 rank per 512 bits. The number of planes follows from the vocabulary (up to 32). Blobs are rows of a
zstd Parquet table in the shared folder, each with its documents' ids and end offsets; one row is one shard.

Encoding: the borders of all pre-tokens of a slice are found in numpy from the classes of its bytes; a pre-token of up to 16 bytes is its
own exact key of two 64-bit words in an open-addressing table, so only pre-tokens not seen before go to the tokenizers library's model, one by one.
Texts with characters outside ``PLAIN`` go to the library whole. A long text is worked off in pieces cut where white space begins.

Spark plan: range-partition by (doc_id, hash of text), sort within partitions, encode and pack in one ``mapInArrow`` pass, write; read back, decode,
checksum. Starts come from two small prefix sums (over partitions, over the shards of a partition).

Cases: null text is empty (the end id only); null doc_id sorts first; rows that repeat a doc_id are consecutive documents in the order of their
texts' hashes (a null doc_id or one that many rows repeat may span partitions); an empty table writes no shard; other columns are ignored.
"""

from __future__ import annotations

import struct
import unicodedata
import zlib
from bisect import bisect_right
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import STEP_BYTES, mix, slices, texts_of, written

MAGIC = b"WMX1"
END_ID = 0
SHARD_TOKENS = 1 << 20
BLOCK = 512
#: Distinct pre-tokens that a worker remembers between slices (speed only, never results).
REMEMBERED = 700_000

# The code points whose class in the pre-tokenizer's pattern is the same in all Unicode versions at hand, the endings
# that the pattern splits off after an apostrophe, and the one special token of the vocabulary file.
PLAIN = [(9, 10), (13, 13), (0x20, 0x7E), (0xA1, 0xB1), (0xB4, 0xB8), (0xBA, 0xBB), (0xBF, 0x24F), (0x2013, 0x2026), (0x20AC, 0x20AC)]
ENDINGS = ["s", "t", "m", "d", "re", "ve", "ll"]
SPECIAL = "<|endoftext|>"

_BLANK, _WHITE, _LETTER, _DIGIT, _OTHER = 1, 2, 3, 4, 5


def _class_of(code: int) -> int:
    if code == 0x20:
        return _BLANK
    if code in (9, 10, 13):
        return _WHITE
    return {"L": _LETTER, "N": _DIGIT}.get(unicodedata.category(chr(code))[0], _OTHER)


def _class_tables() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Classes of one-byte, two-byte (C2-C9) and three-byte (E2) characters; 0: not plain."""
    one, two, three = np.zeros(256, np.uint8), np.zeros(8 * 64, np.uint8), np.zeros(4096, np.uint8)
    for lo, hi in PLAIN:
        for code in range(lo, hi + 1):
            if code < 0x80:
                one[code] = _class_of(code)
            elif code < 0x800:
                two[code - 0x80] = _class_of(code)
            else:
                three[code - 0x2000] = _class_of(code)
    return one, two, three


_ONE, _TWO, _THREE = _class_tables()


def byte_classes(data: np.ndarray) -> np.ndarray:
    """Class of the character that each byte belongs to (0 where it is not plain). Two bytes must follow the last text."""
    kind = _ONE[data]
    lead = np.flatnonzero((data >= 0xC2) & (data <= 0xC9))
    if len(lead):
        nxt = data[lead + 1]
        got = np.where(nxt >> 6 == 2, _TWO[(data[lead].astype(np.int64) - 0xC2) * 64 + (nxt & 63)], 0)
        kind[lead] = kind[lead + 1] = got
    lead = np.flatnonzero(data == 0xE2)
    if len(lead):
        x, y = data[lead + 1], data[lead + 2]
        got = np.where((x >> 6 == 2) & (y >> 6 == 2), _THREE[(x & 63).astype(np.int64) << 6 | (y & 63)], 0)
        kind[lead] = kind[lead + 1] = kind[lead + 2] = got
    return kind


def pretokens(data: np.ndarray, kind: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Starts of the pre-tokens of the texts that begin at ``first`` (ends: the next start, or the end of the data).

    A pre-token is a run of one class with the blank before it; of white space before a run all but the last character is one pre-token,
    and that last one stands alone unless it is a blank. An apostrophe that begins a run splits off one of ``ENDINGS``.
    """
    n = len(kind)
    if not n:
        return np.zeros(0, np.int64)
    group = np.where(kind <= _WHITE, np.uint8(_BLANK), kind)
    begins = np.zeros(n + 1, bool)
    begins[first] = True
    begins[n] = True
    edge = begins.copy()
    edge[1:n] |= group[1:] != group[:-1]
    run = np.flatnonzero(edge[:n])
    stop = np.append(run[1:], n)
    white = group[run] == _BLANK
    mark = np.zeros(n + 1, bool)
    mark[run] = True
    held = stop[white & ~begins[stop]]  # white space with a run after it: the last character goes with the run or stands alone
    mark[held - 1] = True
    mark[held[kind[held - 1] == _BLANK]] = False
    quote = np.flatnonzero(data[:n] == 39)
    if len(quote):
        quote = quote[mark[quote] & ~(kind[quote] <= _WHITE)]  # begins a pre-token without a blank
        tail = np.zeros((3, len(quote)), np.uint8)
        for k in (1, 2):
            at = np.minimum(quote + k, n - 1)
            inside = (quote + k < n) & (tail[0] == 0) & ~begins[np.minimum(quote + k, n)]
            tail[k] = np.where(inside, data[at], 0)
            tail[0] |= ~inside
        size = np.zeros(len(quote), np.int64)
        for e in ENDINGS:
            hit = (size == 0) & (tail[1] == ord(e[0])) & (len(e) == 1 or tail[2] == ord(e[-1]))
            size[hit] = len(e)
        quote, size = quote[size > 0], size[size > 0]
        mark[quote + 1] = False
        mark[quote + 1 + size] = True
        mark[n] = False
    return np.flatnonzero(mark[:n])


class WaveletMatrix:
    """Immutable sequence of unsigned ids as succinct bit-planes."""

    def __init__(self, n: int, zeros: list[int], planes: list[np.ndarray], ranks: list[np.ndarray]):
        self.n, self.zeros, self.planes, self.ranks = n, zeros, planes, ranks

    @classmethod
    def build(cls, ids: np.ndarray, bits: int | None = None) -> WaveletMatrix:
        seq = np.asarray(ids)
        seq = seq if seq.dtype == np.uint16 else seq.astype(np.uint32)
        bits = bits or max(1, int(seq.max(initial=0)).bit_length())
        zeros, planes, ranks = [], [], []
        for b in range(bits - 1, -1, -1):
            one = (seq & seq.dtype.type(1 << b)) != 0
            packed = np.zeros(-(-len(seq) // BLOCK) * BLOCK // 8, np.uint8)
            packed[: -(-len(seq) // 8)] = np.packbits(one, bitorder="little")
            planes.append(packed.view(np.uint64))
            ranks.append(np.concatenate(([0], np.cumsum(np.bitwise_count(planes[-1]).reshape(-1, BLOCK // 64).sum(1, dtype=np.uint32)))).astype(np.uint32))
            zeros.append(len(seq) - int(ranks[-1][-1]))
            seq = np.concatenate((np.compress(~one, seq), np.compress(one, seq)))
        return cls(len(ids), zeros, planes, ranks)

    def to_bytes(self) -> bytes:
        out = [MAGIC, struct.pack("<IQ", len(self.planes), self.n)]
        for z, p, r in zip(self.zeros, self.planes, self.ranks, strict=True):
            out += [struct.pack("<Q", z), p.tobytes(), r.tobytes()]
        return b"".join(out)

    @classmethod
    def from_bytes(cls, blob: bytes) -> WaveletMatrix:
        if blob[:4] != MAGIC:
            raise ValueError("not a wavelet matrix")
        (bits, n), at = struct.unpack_from("<IQ", blob, 4), 16
        blocks = -(-n // BLOCK)
        zeros, planes, ranks = [], [], []
        for _ in range(bits):
            zeros.append(struct.unpack_from("<Q", blob, at)[0])
            planes.append(np.frombuffer(blob, np.uint64, blocks * BLOCK // 64, at + 8))
            ranks.append(np.frombuffer(blob, np.uint32, blocks + 1, at + 8 + blocks * BLOCK // 8))
            at += 8 + blocks * BLOCK // 8 + 4 * (blocks + 1)
        return cls(n, zeros, planes, ranks)

    def _bits(self, level: int) -> np.ndarray:
        return np.unpackbits(self.planes[level].view(np.uint8), bitorder="little")[: self.n]

    def decode(self) -> np.ndarray:
        """All ids: the stable sorts are undone from the lowest plane to the highest."""
        kind = np.uint16 if len(self.planes) <= 16 else np.uint32
        seq = np.zeros(self.n, kind)
        for level in range(len(self.planes) - 1, -1, -1):
            one = self._bits(level).view(bool)
            z, out = self.zeros[level], np.empty(self.n, kind)
            out[np.flatnonzero(~one)] = seq[:z]
            out[np.flatnonzero(one)] = seq[z:] | kind(1 << (len(self.planes) - 1 - level))
            seq = out
        return seq

    def _rank1(self, level: int, i: int) -> int:
        block, word = i // BLOCK, i // 64
        n = int(self.ranks[level][block]) + sum(int(w).bit_count() for w in self.planes[level][block * (BLOCK // 64) : word])
        return n + ((int(self.planes[level][word]) & ((1 << (i % 64)) - 1)).bit_count() if i % 64 else 0)

    def access(self, i: int) -> int:
        if not 0 <= i < self.n:
            raise IndexError(i)
        value = 0
        for level in range(len(self.planes)):
            one = int(self.planes[level][i // 64]) >> (i % 64) & 1
            ones = self._rank1(level, i)
            i, value = (self.zeros[level] + ones if one else i - ones), value << 1 | one
        return value

    def _span(self, value: int, upto: int) -> tuple[int, int]:
        a, b = 0, min(max(upto, 0), self.n)
        if value < 0 or value >> len(self.planes):
            return 0, 0
        for level in range(len(self.planes)):
            ra, rb = self._rank1(level, a), self._rank1(level, b)
            one = value >> (len(self.planes) - 1 - level) & 1
            a, b = (self.zeros[level] + ra, self.zeros[level] + rb) if one else (a - ra, b - rb)
        return a, b

    def rank(self, value: int, upto: int) -> int:
        """How often ``value`` occurs before position ``upto``."""
        a, b = self._span(value, upto)
        return b - a

    def count(self, value: int) -> int:
        return self.rank(value, self.n)

    def select(self, value: int, k: int) -> int:
        """Position of the k-th occurrence (from 0) of ``value``; -1 if there are fewer."""
        if k < 0 or k >= self.count(value):
            return -1
        at = self._span(value, 0)[0] + k  # its place below the last plane; upwards plane by plane
        for level in range(len(self.planes) - 1, -1, -1):
            one = value >> (len(self.planes) - 1 - level) & 1
            at = self._find(level, one, at - self.zeros[level] if one else at)
        return at

    def _find(self, level: int, one: int, k: int) -> int:
        """Position of the k-th set (or clear) bit of a plane: rank directory, then words, then bits."""
        ranks = self.ranks[level]
        seen = (lambda b: int(ranks[b])) if one else (lambda b: b * BLOCK - int(ranks[b]))
        block = bisect_right(range(len(ranks)), k, key=seen) - 1
        k -= seen(block)
        word = block * (BLOCK // 64)
        while True:
            bits = int(self.planes[level][word]) if one else ~int(self.planes[level][word]) & (1 << 64) - 1
            if k < (c := bits.bit_count()):
                break
            k, word = k - c, word + 1
        for _ in range(k):
            bits &= bits - 1
        return word * 64 + (bits & -bits).bit_length() - 1

    def occurrences(self, value: int) -> list[int]:
        return [self.select(value, k) for k in range(self.count(value))]


class Memory:
    """Ids of pre-tokens of up to 16 bytes: an open-addressing table over their exact bytes (two words and the length)."""

    def __init__(self, slots: int = 1 << 16):
        self.live, self.used = 0, 0
        self.store = np.zeros(1 << 16, np.uint32)
        self._room(slots)

    def _room(self, slots: int) -> None:
        self.mask = slots - 1
        self.low, self.high, self.size = np.zeros(slots, np.uint64), np.zeros(slots, np.uint64), np.zeros(slots, np.uint8)
        self.at, self.count = np.zeros(slots, np.uint32), np.zeros(slots, np.uint8)

    @staticmethod
    def _home(low: np.ndarray, high: np.ndarray, size: np.ndarray) -> np.ndarray:
        return mix(low ^ mix(high + size.astype(np.uint64)))

    def find(self, low: np.ndarray, high: np.ndarray, size: np.ndarray) -> np.ndarray:
        """Slot of each key, -1 where it is not known."""
        slot = (self._home(low, high, size) & np.uint64(self.mask)).astype(np.int64)
        out, left = np.full(len(slot), -1), np.arange(len(slot))
        while len(left):
            s = slot[left]
            here = self.size[s]
            hit = (here == size[left]) & (self.low[s] == low[left]) & (self.high[s] == high[left])
            out[left[hit]] = s[hit]
            left = left[~hit & (here != 0)]
            slot[left] = (slot[left] + 1) & self.mask
        return out

    def _place(self, low: np.ndarray, high: np.ndarray, size: np.ndarray, at: np.ndarray, count: np.ndarray) -> None:
        slot = (self._home(low, high, size) & np.uint64(self.mask)).astype(np.int64)
        left = np.arange(len(slot))
        while len(left):
            free = left[self.size[slot[left]] == 0]
            s, pick = np.unique(slot[free], return_index=True)
            won = free[pick]
            self.low[s], self.high[s], self.size[s], self.at[s], self.count[s] = low[won], high[won], size[won], at[won], count[won]
            rest = np.ones(len(slot), bool)
            rest[won] = False
            left = left[rest[left]]
            slot[left] = (slot[left] + 1) & self.mask

    def add(self, low: np.ndarray, high: np.ndarray, size: np.ndarray, ids: list[list[int]]) -> None:
        """Keys that are neither known nor repeated."""
        count = np.asarray([len(x) for x in ids], np.uint8)
        flat = np.asarray([i for x in ids for i in x], np.uint32)
        if self.used + len(flat) > len(self.store):
            self.store = np.concatenate((self.store[: self.used], np.zeros(max(len(flat), self.used) + (1 << 16), np.uint32)))
        self.store[self.used : self.used + len(flat)] = flat
        at = (self.used + np.cumsum(count, dtype=np.int64) - count).astype(np.uint32)
        self.used += len(flat)
        self.live += len(ids)
        if 2 * self.live > self.mask:
            old, full = (self.low, self.high, self.size, self.at, self.count), self.size > 0
            self._room(1 << (2 * self.live).bit_length())
            self._place(*(x[full] for x in old))
        self._place(low, high, size, at, count)


class ByteEncoder:
    """The tokenizers library's model, asked once for each distinct pre-token of plain texts; other texts go to the library whole."""

    _made: dict[str, ByteEncoder] = {}

    def __init__(self, path: str):
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.model = self.library.model
        self.bits = max(1, (self.library.get_vocab_size() - 1).bit_length())
        self.kind = np.uint16 if self.bits <= 16 else np.uint32
        printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
        hidden = [b for b in range(256) if b not in printable]
        self.letters = {b: chr(b) for b in printable} | {b: chr(256 + k) for k, b in enumerate(hidden)}  # the byte-level alphabet
        self.memory = Memory()

    @classmethod
    def of(cls, path: str) -> ByteEncoder:
        if path not in cls._made:
            cls._made[path] = cls(path)
        return cls._made[path]

    def _ask(self, pretoken: bytes) -> list[int]:
        return [t.id for t in self.model.tokenize(pretoken.decode("latin-1").translate(self.letters))]

    def _plain(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(ids of all texts one after the other, number of ids of each text, texts that are not plain; those have no ids)."""
        raw = b"".join(texts)
        n = len(raw)
        first = np.cumsum([0, *(len(t) for t in texts)])
        data = np.frombuffer(raw + bytes(16), np.uint8)
        kind = byte_classes(data[: n + 2])[:n]
        odd = np.zeros(len(texts), bool)
        odd[np.searchsorted(first, np.flatnonzero(kind == 0), "right") - 1] = True
        if SPECIAL.encode() in raw:
            odd |= np.asarray([SPECIAL.encode() in t for t in texts], bool)
        start = pretokens(data, kind, first[:-1][first[:-1] < n])
        end = np.append(start[1:], n)
        owner = np.searchsorted(first, start, "right") - 1
        if odd.any():
            keep = ~odd[owner]
            start, end, owner = start[keep], end[keep], owner[keep]
        size = end - start
        ids_at, count = np.zeros(len(start), np.int64), np.zeros(len(start), np.int64)
        if self.memory.live > REMEMBERED:
            self.memory = Memory()
        memory = self.memory
        short = np.flatnonzero(size <= 16)
        words = np.ndarray((n + 8,), "<u8", data, strides=(1,))  # the eight bytes from each place on
        full = np.uint64(2**64 - 1)
        bits = 8 * np.clip(size[short], 0, 16)
        low = words[start[short]] & np.where(bits >= 64, full, (np.uint64(1) << np.minimum(bits, 63).astype(np.uint64)) - np.uint64(1))
        high = np.zeros(len(short), np.uint64)
        far = np.flatnonzero(bits > 64)
        rest = bits[far] - 64
        high[far] = words[start[short][far] + 8] & np.where(rest >= 64, full, (np.uint64(1) << np.minimum(rest, 63).astype(np.uint64)) - np.uint64(1))
        length = size[short].astype(np.uint8)
        slot = memory.find(low, high, length)
        miss = np.flatnonzero(slot < 0)
        if len(miss):
            new: dict[bytes, int] = {}
            for k, x, y in zip(miss.tolist(), start[short][miss].tolist(), end[short][miss].tolist(), strict=True):
                new.setdefault(raw[x:y], k)
            at = np.fromiter(new.values(), np.int64, len(new))
            slots = memory.mask
            memory.add(low[at], high[at], length[at], [self._ask(u) for u in new])
            again = miss if memory.mask == slots else np.arange(len(slot))  # a larger table has new places
            slot[again] = memory.find(low[again], high[again], length[again])
        ids_at[short], count[short] = memory.at[slot], memory.count[slot]
        store, extra = memory.store, memory.used
        long = np.flatnonzero(size > 16)
        if len(long):
            seen: dict[bytes, tuple[int, int]] = {}
            more: list[int] = []
            for k, x, y in zip(long.tolist(), start[long].tolist(), end[long].tolist(), strict=True):
                u = raw[x:y]
                if u not in seen:
                    got = self._ask(u)
                    seen[u] = (extra + len(more), len(got))
                    more += got
                ids_at[k], count[k] = seen[u]
            store = np.concatenate((store[:extra], np.asarray(more, np.uint32)))
        before = np.cumsum(count) - count
        ids = store[np.repeat(ids_at - before, count) + np.arange(int(count.sum()))]
        return ids, np.bincount(owner, count, len(texts)).astype(np.int64), odd

    def encode(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts one after the other, number of ids of each text)."""
        parts: list[np.ndarray] = []
        counts = np.zeros(len(texts), np.int64)
        step: list[int] = []
        held = 0

        def whole(text: bytes) -> np.ndarray:
            return np.asarray(self.library.encode(text.decode("utf-8", "replace"), add_special_tokens=False).ids, np.uint32)

        def close() -> None:
            ids, count, odd = self._plain([texts[i] for i in step])
            if odd.any():
                cut = np.split(ids, np.cumsum(count)[:-1])
                for k in np.flatnonzero(odd).tolist():
                    cut[k] = whole(texts[step[k]])
                    count[k] = len(cut[k])
                parts.extend(cut)
            else:
                parts.append(ids)
            counts[step] = count

        for i, t in enumerate(texts):
            if len(t) > STEP_BYTES:
                if step:
                    close()
                    step, held = [], 0
                got = []
                for piece in pieces_of(t):
                    ids, _, odd = self._plain([piece])
                    if odd[0]:
                        got = [whole(t)]
                        break
                    got.append(ids)
                parts.extend(got)
                counts[i] = sum(len(x) for x in got)
                continue
            step.append(i)
            held += len(t)
            if held >= STEP_BYTES:
                close()
                step, held = [], 0
        if step:
            close()
        return np.concatenate([np.zeros(0, np.uint32), *parts]), counts


def pieces_of(text: bytes, step: int = STEP_BYTES) -> Iterator[bytes]:
    """Parts of a long text, cut before a blank that follows a character above the blank: pre-tokens never span such a place."""
    at = 0
    while len(text) - at > step:
        cut = text.find(b" ", at + step)
        while cut >= 0 and text[cut - 1] <= 32:
            cut = text.find(b" ", cut + 1)
        if cut < 0:
            break
        yield text[at:cut]
        at = cut
    yield text[at:]


_SHARD = "part int, seq int, docs array<long>, ends array<long>, blob binary, n long"
_SHARD_ARROW = pa.schema([("part", pa.int32()), ("seq", pa.int32()), ("docs", pa.list_(pa.int64())), ("ends", pa.list_(pa.int64())), ("blob", pa.binary()), ("n", pa.int64())])


def _packer(path: str, shard_tokens: int):
    def pack(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, part, seq = ByteEncoder.of(path), TaskContext.get().partitionId(), 0
        docs: list[int | None] = []
        sizes: list[int] = []
        ids: list[np.ndarray] = []
        held = 0

        def flush() -> pa.RecordBatch:
            ends = np.cumsum(sizes)
            blob = WaveletMatrix.build(np.concatenate(ids), encoder.bits).to_bytes()
            return pa.RecordBatch.from_pydict({"part": [part], "seq": [seq], "docs": [docs], "ends": [ends.tolist()], "blob": [blob], "n": [int(ends[-1])]}, schema=_SHARD_ARROW)

        for batch in batches:
            for part_of in slices(batch, "text"):
                flat, count = encoder.encode(texts_of(part_of, "text"))
                closed = np.full(len(flat) + len(count), END_ID, encoder.kind)  # every document with its end id
                closed[np.arange(len(flat)) + np.repeat(np.arange(len(count)), count)] = flat
                edge = [0, *np.cumsum(count + 1).tolist()]
                names, at = part_of.column("doc_id").to_pylist(), 0
                for k in range(len(names)):
                    held += edge[k + 1] - edge[k]
                    if held >= shard_tokens or k == len(names) - 1:
                        docs, sizes = docs + names[at : k + 1], sizes + np.diff(edge[at : k + 2]).tolist()
                        ids.append(closed[edge[at] : edge[k + 1]])
                        at = k + 1
                    if held >= shard_tokens:
                        yield flush()
                        docs, sizes, ids, held, seq = [], [], [], 0, seq + 1
        if docs:
            yield flush()

    return pack


def write_shards(docs: DataFrame, path: str, shard_tokens: int = SHARD_TOKENS) -> DataFrame:
    """Encode, pack and write; returns the table as read back (part, seq, docs, ends, blob, n)."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).withColumn("h", F.xxhash64("text"))
    ordered = rows.repartitionByRange("doc_id", "h").sortWithinPartitions("doc_id", "h", "text").select("doc_id", "text")
    return written(ordered.mapInArrow(_packer(path, shard_tokens), _SHARD), "wavelet")


_DOC = "doc_id long, part int, seq int, off long, n_tokens long, ids_crc32 long"
_DOC_ARROW = pa.schema([("doc_id", pa.int64()), ("part", pa.int32()), ("seq", pa.int32()), ("off", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64())])


def _unpack(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for i in range(batch.num_rows):
            row = batch.slice(i, 1).to_pydict()
            ids = WaveletMatrix.from_bytes(row["blob"][0]).decode().astype("<u4")
            ends = row["ends"][0]
            offs = [0, *ends[:-1]]
            k = len(ends)
            yield pa.RecordBatch.from_arrays([pa.array(row["docs"][0], pa.int64()), pa.array(row["part"] * k, pa.int32()), pa.array(row["seq"] * k, pa.int32()), pa.array(offs, pa.int64()), pa.array([b - a for a, b in zip(offs, ends, strict=True)], pa.int64()), pa.array([zlib.crc32(ids[a:b]) for a, b in zip(offs, ends, strict=True)], pa.int64())], schema=_DOC_ARROW)


def read_documents(shards: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document in the shards, from the stored planes."""
    sizes = shards.select("part", "seq", "n")
    before = Window.partitionBy("part").orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)
    parts = sizes.groupBy("part").agg(F.sum("n").alias("m"))  # one row per task that wrote
    parts = parts.select("part", F.coalesce(F.sum("m").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("base"))
    base = sizes.withColumn("inside", F.coalesce(F.sum("n").over(before), F.lit(0))).join(parts, "part").select("part", "seq", (F.col("base") + F.col("inside")).alias("base"))
    rows = shards.select("part", "seq", "docs", "ends", "blob").mapInArrow(_unpack, _DOC)
    return rows.join(base, ["part", "seq"]).select("doc_id", (F.col("base") + F.col("off")).alias("start"), "n_tokens", "ids_crc32")
