"""Chroma audio fingerprints and their alignment (operator 1).

Fingerprint: 16-bit mono PCM is cut into overlapping frames; each frame's spectrum is folded onto the twelve pitch classes and normalised.
Over the time x pitch-class image, sixteen rectangle filters are evaluated with an integral image at every time step; each gives two bits (a
Gray code of its quantised log ratio), so a step is one 32-bit integer.

Alignment: recordings of equal fingerprints are one class from the start. Pairs of integers ``GAP`` steps apart are seeds. Each seed names its
smallest recording as hub; the votes of the others per time offset to the hub are the offset histograms (a Spark aggregate), whose best bin places a
recording in the hub's group. Within a group all pairs are compared by the share of differing bits over their overlap, and a spanning
forest of the links (bit error <= ``MAX_ERROR``) leaves it; components are the classes. Rows stay linear in the number of seeds. A group over
``GROUP_BYTES`` is cut into blocks that each meet the hub; only recordings which that leaves outside the group's largest component meet the rest, in
pairs of blocks.

Cases: null or too short audio has no steps and is alone; rows that repeat an id are one recording; null ids are left out of
groups and get themselves (null) as class; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import mix, written
from .graph import components
from .groups import across, apart, hub_first, sized

RATE = 8000
FRAME = 2048
HOP = 512
GAP = 6
MAX_ERROR = 0.2
MIN_OVERLAP = 16
GROUP_BYTES = 1 << 20
#: Cells of the matrix in which a block's recordings are laid out; where lengths differ so much that it would be larger, pairs are compared one by one.
GRID_CELLS = 1 << 22
#: Frames whose spectra are made at once (about 25 kB each).
FRAMES = 1024
WIDTH = 8  # time steps that a filter spans
# Fixed values: (kind, first pitch class, height) of each filter. Kinds: 0 mean, 1 upper against lower half, 2 earlier
# against later half, 3 diagonal quarters, 4 middle third against the outer ones in pitch, 5 the same in time.
FILTERS = [(0, 4, 3), (4, 4, 6), (1, 0, 4), (3, 8, 2), (3, 4, 4), (2, 5, 3), (1, 7, 4), (5, 0, 3), (2, 2, 4), (4, 0, 6), (1, 4, 6), (2, 8, 4), (3, 0, 6), (5, 6, 4), (1, 8, 2), (2, 0, 2)]
CUTS = (-0.25, 0.0, 0.25)
GRAY = (0, 1, 3, 2)


def _bins(rate: int) -> tuple[np.ndarray, np.ndarray]:
    f = np.fft.rfftfreq(FRAME, 1 / rate)
    use = np.flatnonzero((f >= 110) & (f <= 3520))
    note = np.round(12 * np.log2(f[use] / 440.0)).astype(int) % 12
    fold = np.zeros((len(use), 12), np.float32)
    fold[np.arange(len(use)), note] = 1
    return use, fold


_USE, _FOLD12 = _bins(RATE)
_WINDOW = np.hanning(FRAME).astype(np.float32)


def chroma(samples: np.ndarray) -> np.ndarray:
    """Normalised pitch-class energies, frames x 12."""
    if len(samples) < FRAME:
        return np.zeros((0, 12), np.float32)
    view = np.lib.stride_tricks.sliding_window_view(samples, FRAME)[::HOP]
    c = np.empty((len(view), 12), np.float32)
    for at in range(0, len(view), FRAMES):  # a long recording's spectra are never held at once
        power = np.abs(np.fft.rfft(view[at : at + FRAMES] * _WINDOW, axis=1)[:, _USE]).astype(np.float32) ** 2
        c[at : at + FRAMES] = power @ _FOLD12
    norm = np.linalg.norm(c, axis=1, keepdims=True)
    return np.divide(c, norm, out=np.zeros_like(c), where=norm > 1e-3)


def fingerprint(samples: np.ndarray) -> np.ndarray:
    """One uint32 per time step."""
    c = chroma(samples)
    n = len(c) - WIDTH + 1
    if n <= 0:
        return np.zeros(0, np.uint32)
    table = np.zeros((len(c) + 1, 13), np.float64)
    table[1:, 1:] = c.cumsum(0).cumsum(1)

    def area(t0: int, t1: int, p0: int, p1: int) -> np.ndarray:
        return table[t1 : t1 + n, p1] - table[t0 : t0 + n, p1] - table[t1 : t1 + n, p0] + table[t0 : t0 + n, p0]

    half = WIDTH // 2
    out = np.zeros(n, np.uint32)
    for kind, y, h in FILTERS:
        whole, mid = area(0, WIDTH, y, y + h), y + h // 2
        if kind == 0:
            a, b = whole, area(0, WIDTH, 0, 12) * h / 12
        elif kind == 1:
            a = area(0, WIDTH, mid, y + h)
            b = whole - a
        elif kind == 2:
            a = area(0, half, y, y + h)
            b = whole - a
        elif kind == 3:
            a = area(0, half, y, mid) + area(half, WIDTH, mid, y + h)
            b = whole - a
        elif kind == 4:
            a = area(0, WIDTH, y + h // 3, y + h - h // 3)
            b = whole - a
        else:
            a = area(WIDTH // 4, WIDTH - WIDTH // 4, y, y + h)
            b = whole - a
        level = np.searchsorted(CUTS, np.log((a + 0.1) / (np.maximum(b, 0) + 0.1)))
        out = out << np.uint32(2) | np.asarray(GRAY, np.uint32)[level]
    return out


def bit_error(a: np.ndarray, b: np.ndarray, offset: int) -> tuple[float, int]:
    """(share of differing bits, overlap in steps) with step t of ``a`` against step t + offset of ``b``."""
    lo, hi = max(0, -offset), min(len(a), len(b) - offset)
    if hi <= lo:
        return 1.0, 0
    return float(np.bitwise_count(a[lo:hi] ^ b[lo + offset : hi + offset]).sum() / (32 * (hi - lo))), hi - lo


def pcm(value: bytes | None) -> np.ndarray:
    """Samples of raw little-endian 16-bit mono PCM, or of a RIFF/WAVE file of that format."""
    if not value:
        return np.zeros(0, np.int16)
    if value[:4] == b"RIFF" and (at := value.find(b"data", 12)) > 0:
        size = int.from_bytes(value[at + 4 : at + 8], "little")
        value = value[at + 8 : at + 8 + size]
    return np.frombuffer(value[: len(value) // 2 * 2], "<i2")


def rendered(vector: list[float] | None) -> np.ndarray:
    """A recording made from a vector: one note of ``HOP`` samples per number, over two octaves from 220 Hz."""
    if not vector:
        return np.zeros(0, np.int16)
    v = np.nan_to_num(np.asarray([0.0 if x is None else x for x in vector], np.float64))
    semitone = np.clip(np.floor((v + 0.4) / 0.8 * 24), 0, 24)
    phase = np.cumsum(np.repeat(2 * np.pi * 220 * 2 ** (semitone / 12) / RATE, HOP))
    return (8000 * (np.sin(phase) + 0.5 * np.sin(2 * phase))).astype(np.int16)


def _prints(decode: Callable):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, media = batch.column("id"), batch.column("media")
            for at in range(0, batch.num_rows, 256):
                prints = [fingerprint(decode(x)) for x in media.slice(at, 256).to_pylist()]
                h = [mix(np.asarray([np.bitwise_xor.reduce(mix(p.astype(np.uint64) * np.uint64(k) + mix(np.arange(len(p)) + 1)), initial=np.uint64(len(p))) for p in prints], np.uint64)).view(np.int64) for k in (3, 5)]
                yield pa.RecordBatch.from_arrays([ids.slice(at, 256), pa.array(h[0], pa.int64()), pa.array(h[1], pa.int64()), pa.array([p.view(np.int32) for p in prints], pa.list_(pa.int32()))], names=["id", "f1", "f2", "print"])

    return run


def fingerprints(df: DataFrame, id_col: str, media_col: str, decode: Callable = pcm) -> DataFrame:
    """id, f1, f2 (hashes of the fingerprint), print (array of packed integers)."""
    return df.select(F.col(id_col).cast("long").alias("id"), F.col(media_col).alias("media")).mapInArrow(_prints(decode), "id long, f1 long, f2 long, print array<int>")


def group_links(ids: list[int], shift: list[int], prints: list[np.ndarray], max_error: float, min_overlap: int, side: list[int] | None = None) -> list[tuple[int, int]]:
    """A spanning forest of the pairs whose bit error is small, each placed at its own offset to the hub."""
    n = len(ids)
    low = min(-s for s in shift)
    width = max(len(p) - s for p, s in zip(prints, shift, strict=True)) - low
    dense = n * width <= GRID_CELLS
    if dense:
        grid, used = np.zeros((n, width), np.uint32), np.zeros((n, width), bool)
        for i, (p, s) in enumerate(zip(prints, shift, strict=True)):
            grid[i, -s - low : len(p) - s - low], used[i, -s - low : len(p) - s - low] = p, True
    root = list(range(n))

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = x = root[root[x]]
        return x

    out = []
    for i in range(n - 1):
        if dense:
            both = used[i] & used[i + 1 :]
            wrong = (np.bitwise_count(grid[i] ^ grid[i + 1 :]) * both).sum(1, dtype=np.int64)
            overlap = both.sum(1)
        else:
            share, overlap = np.asarray([bit_error(prints[i], prints[j], shift[j] - shift[i]) for j in range(i + 1, n)]).T
            wrong = np.round(share * 32 * overlap)
        for j in (np.flatnonzero((overlap >= min_overlap) & (wrong <= max_error * 32 * overlap)) + i + 1).tolist():
            if side is not None and side[i] == side[j]:
                continue
            a, b = find(i), find(j)
            if a != b:
                root[max(a, b)] = min(a, b)
                out.append((max(ids[i], ids[j]), min(ids[i], ids[j])))
    return out


def _verify(max_error: float, min_overlap: int):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key: tuple | None = None
        rows: list[tuple] = []

        def close() -> list[tuple[int, int]]:
            if len(rows) < 2:
                return []
            return group_links([r[0] for r in rows], [r[2] for r in rows], [r[3] for r in rows], max_error, min_overlap, [r[1] for r in rows] if key[1] != key[2] else None)

        for batch in batches:
            found: list[tuple[int, int]] = []
            p = batch.column("print")
            for x, row in enumerate(zip(*(batch.column(c).to_pylist() for c in ("hub", "i", "j", "rep", "own", "delta")), strict=True)):
                if row[:3] != key:
                    found += close()
                    key, rows = row[:3], []
                rows.append((*row[3:], p[x].values.to_numpy().view(np.uint32)))
            if found:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*found, strict=True)], names=["u", "v"])
        if found := close():
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*found, strict=True)], names=["u", "v"])

    return run


def _links(dealt: DataFrame, rep: DataFrame, max_error: float, min_overlap: int) -> DataFrame:
    """(u, v): links among the members (hub, rep, delta, own) that meet in a block (i = j) or in a pair of blocks."""
    groups = dealt.select("hub", "rep", "delta", "own", "i", "j").join(rep.select("rep", "print"), "rep").repartition("hub", "i", "j").sortWithinPartitions("hub", "i", "j", "rep")
    return groups.mapInArrow(_verify(max_error, min_overlap), "u long, v long")


def recording_classes(df: DataFrame, id_col: str, media_col: str, decode: Callable = pcm, max_error: float = MAX_ERROR, min_overlap: int = MIN_OVERLAP) -> DataFrame:
    """id, class_id (smallest id of the class), class_size, n_steps, fingerprint (hash): one row per row."""
    prints = written(fingerprints(df, id_col, media_col, decode), "prints")
    real = prints.where("id is not null and size(print) > 0")
    rep = written(real.groupBy("f1", "f2").agg(F.min("id").alias("rep"), F.min_by("print", "id").alias("print")), "print-rep")
    seeds = rep.select("rep", F.posexplode(F.expr(f"transform(slice(print, 1, greatest(size(print) - {GAP}, 0)), (x, i) -> xxhash64(x, print[i + {GAP}]))")).alias("t", "seed"))
    seeds = seeds.groupBy("seed", "rep").agg(F.min("t").alias("t"))
    hubs = seeds.groupBy("seed").agg(F.min(F.struct("rep", "t")).alias("h"), F.max("rep").alias("last")).where("h.rep < last").select("seed", F.col("h.rep").alias("hub"), F.col("h.t").alias("t0"))
    votes = seeds.join(hubs, "seed").groupBy("hub", "rep", (F.col("t") - F.col("t0")).alias("delta")).agg(F.count(F.lit(1)).alias("votes"))
    member = votes.groupBy("hub", "rep").agg(F.max_by("delta", F.struct("votes", F.negative(F.abs("delta")), "delta")).alias("delta"))
    member = sized(written(member.join(rep.select("rep", (4 * F.size("print")).alias("bytes")), "rep"), "audio-member"), GROUP_BYTES)
    roots = components(_links(hub_first(member), rep, max_error, min_overlap))
    # groups of several blocks: what is not yet tied to the group's largest component meets the rest
    wide = member.where("blocks > 1").join(roots.select(F.col("node").alias("rep"), "root"), "rep", "left").withColumn("root", F.coalesce("root", "rep"))
    part = written(apart(wide, GROUP_BYTES), "audio-apart")
    if not part.isEmpty():
        more = _links(across(wide, part), rep, max_error, min_overlap)
        roots = components(roots.select(F.col("node").alias("u"), F.col("root").alias("v")).unionByName(more))
    known = real.join(rep.select("f1", "f2", "rep"), ["f1", "f2"]).join(roots.select(F.col("node").alias("rep"), "root"), "rep", "left")
    code = F.concat(F.lpad(F.hex("f1"), 16, "0"), F.lpad(F.hex("f2"), 16, "0")).alias("fingerprint")
    rows = known.select("id", F.coalesce("root", "rep").alias("class_id"), F.size("print").alias("n_steps"), code)
    size = rows.groupBy("class_id").agg(F.count(F.lit(1)).alias("class_size"))
    alone = prints.where("id is null or size(print) = 0").select("id", F.col("id").alias("class_id"), F.lit(1).cast("long").alias("class_size"), F.size("print").alias("n_steps"), code)
    return rows.join(size, "class_id").select(*alone.columns).unionByName(alone)
