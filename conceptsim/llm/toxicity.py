"""Toxicity scores from gradient-boosted trees over dense features, with isotonic calibration (operator 6).

Training uses a bounded sample of labelled rows (``MAX_TRAIN`` documents, lowest hashes of doc_id first; a documented parameter), dealt
into three parts by hash: one learns the lexicon (words and word beginnings far likelier in toxic documents; near-alike texts count once), one grows the
trees, one fits the isotonic calibration. The features of a text are: lexicon density, hits, distinct hits, hits in disguise (digits and
signs read as letters), densest 50-word stretch, summed log-odds, second-person words near a hit, capitals, all-capital
words, exclamation and question marks, punctuation, signs, digits, obfuscated words, length.

Scoring is one ``mapInArrow`` pass in which all words of a slice are hashed and looked up at once.

Cases: null text counts as empty and is scored like any text; without labels of both kinds every score is the share of
toxic labels (0 without labels); repeated labels of a doc_id count as their largest; of rows that repeat a doc_id one text is learned
from (smallest hash); rows with null doc_id are scored, never learned from; an empty table gives an empty result; all columns may be carried along (``drop_toxic``).
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Words, mix, rolling, slices, texts_of, written

MAX_TRAIN = 24_000
MAX_LEXICON = 4096
THRESHOLD = 0.3
STRETCH = 50
NEAR = 5
# Second-person words of the languages at hand.
SECOND_PERSON = "you your yours yourself u ur tu te toi ton ta tes vous votre vos du dich dir dein deine deinen ihr euch euer sie ihnen usted ustedes ti tus vosotros os"
# Signs read as letters in disguised words.
DISGUISE = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a", "$": "s", "!": "i"}
NAMES = ["density", "hits", "kinds", "disguised", "stretch", "log_odds", "second_person", "capitals", "shouted", "calls", "punctuation", "signs", "digits", "obfuscated", "length"]

_LETTER = np.zeros(256, bool)
_LETTER[[*range(65, 91), *range(97, 123), *range(128, 256)]] = True
_DIGIT = np.zeros(256, bool)
_DIGIT[48:58] = True
_MASK = _LETTER.copy()
_MASK[[ord(c) for c in DISGUISE]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_PLAIN = _LOWER.copy()
for _c, _p in DISGUISE.items():
    _PLAIN[ord(_c)] = ord(_p)
_SIGN = np.zeros(256, bool)
_SIGN[[ord(c) for c in "#$%&*@^~_=+<>|\\"]] = True
_POINT = np.zeros(256, bool)
_POINT[[ord(c) for c in ".,;:!?'\"()-"]] = True
_CALL = np.zeros(256, bool)
_CALL[[ord(c) for c in "!?"]] = True
#: Lexicon keys: whole words (0) and beginnings of so many bytes.
KINDS = (0, 4, 5, 6)


def _keys(words: Words, data: np.ndarray, kind: int) -> np.ndarray:
    end = words.end if kind == 0 else np.minimum(words.start + kind, words.end)
    return mix(rolling(data.astype(np.uint64) + np.uint64(1), words.start, end, 0) ^ np.uint64(kind * 2 + 1))


def _second_person() -> np.ndarray:
    w = Words([SECOND_PERSON.encode()])
    return np.sort(_keys(w, w.data, 0))


def _found(sorted_keys: np.ndarray, keys: np.ndarray) -> np.ndarray:
    """Index of each key in the sorted keys, -1 where absent."""
    if not len(sorted_keys):
        return np.full(len(keys), -1)
    at = np.minimum(np.searchsorted(sorted_keys, keys), len(sorted_keys) - 1)
    return np.where(sorted_keys[at] == keys, at, -1)


@dataclass
class Lexicon:
    keys: np.ndarray = field(default_factory=lambda: np.zeros(0, np.uint64))
    odds: np.ndarray = field(default_factory=lambda: np.zeros(0))

    def lookup(self, words: Words, data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(entry or -1, log-odds) of each word, the strongest over all kinds of key."""
        entry, odds = np.full(len(words.start), -1), np.zeros(len(words.start))
        for kind in KINDS:
            at = _found(self.keys, _keys(words, data, kind))
            if kind:
                at[words.end - words.start < kind] = -1
            value = np.where(at >= 0, self.odds[at] if len(self.odds) else 0.0, 0.0)
            better = value > odds
            entry[better], odds[better] = at[better], value[better]
        return entry, odds


def features(texts: list[bytes], lexicon: Lexicon, second: np.ndarray) -> np.ndarray:
    n = len(texts)
    w = Words(texts, _LETTER)
    lower = _LOWER[w.data]
    size = np.asarray([len(t) for t in texts], np.float64)
    at = np.concatenate(([0], np.cumsum(size + 1))).astype(np.int64)

    def share(flag: np.ndarray) -> np.ndarray:
        c = np.concatenate(([0], np.cumsum(flag[w.data])))
        return (c[at[1:] - 1] - c[at[:-1]]) / np.maximum(size, 1)

    count = np.diff(w.first).astype(np.float64)
    per = np.maximum(count, 1)
    total = lambda x: np.bincount(w.doc, x, n)
    entry, odds = lexicon.lookup(w, lower)
    hit = entry >= 0
    hits = total(hit)
    kinds = np.bincount(np.unique(w.doc[hit].astype(np.int64) << 32 | entry[hit]) >> 32, minlength=n) if hit.any() else np.zeros(n)
    masked = Words(texts, _MASK)
    plain = _PLAIN[masked.data]
    odd = np.add.reduceat(np.concatenate(((_MASK & ~_LETTER)[masked.data[:-1]], [False])), masked.start) if len(masked.start) else np.zeros(0)
    letters = np.add.reduceat(np.concatenate((_LETTER[masked.data[:-1]], [False])), masked.start) if len(masked.start) else np.zeros(0)
    # signs after the last letter are only attached, not inside; a disguise needs a letter as its last byte
    inside = (odd > 0) & (letters > 0) & _LETTER[masked.data[np.maximum(masked.end - 1, 0)]] if len(masked.start) else np.zeros(0, bool)
    disguised = np.zeros(n)
    if inside.any():
        at2, _ = lexicon.lookup(masked, plain)
        disguised = np.bincount(masked.doc[(at2 >= 0) & inside], minlength=n).astype(float)
    ch = np.concatenate(([0], np.cumsum(hit)))
    i = np.arange(len(hit))
    stretch = np.zeros(n)
    if len(i):
        np.maximum.at(stretch, w.doc, ch[np.minimum(i + STRETCH, w.first[w.doc + 1])] - ch[i])
    near = (ch[np.minimum(i + NEAR + 1, w.first[w.doc + 1])] - ch[np.maximum(i - NEAR, w.first[w.doc])]) > 0 if len(i) else np.zeros(0, bool)
    you = (_found(second, _keys(w, lower, 0)) >= 0) & near
    upper = np.zeros(256, bool)
    upper[65:91] = True
    big = np.add.reduceat(np.concatenate((upper[w.data[:-1]], [False])), w.start) if len(w.start) else np.zeros(0)
    shouted = (big >= 2) & (big == w.end - w.start)
    return np.stack([1000 * hits / per, np.log1p(hits), np.log1p(kinds), np.log1p(disguised), stretch, total(odds) / np.sqrt(per), 1000 * total(you) / per, share(upper), total(shouted) / per, share(_CALL), share(_POINT), share(_SIGN), share(_DIGIT), np.bincount(masked.doc[inside], minlength=n) / per if len(masked.start) else np.zeros(n), np.log1p(count)], 1)


class Trees:
    """Boosted regression trees for the logistic loss, on binned features, grown level by level."""

    def __init__(self, rounds: int = 60, depth: int = 3, rate: float = 0.2, bins: int = 48, least: int = 8):
        self.rounds, self.depth, self.rate, self.bins, self.least = rounds, depth, rate, bins, least
        self.base, self.trees = 0.0, []

    def fit(self, x: np.ndarray, y: np.ndarray) -> Trees:
        n, f = x.shape
        p = np.clip(y.mean(), 1e-4, 1 - 1e-4)
        self.base = float(np.log(p / (1 - p)))
        edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, self.bins + 1)[1:-1])) for j in range(f)]
        code = np.stack([np.searchsorted(edges[j], x[:, j], side="left") for j in range(f)], 1)
        margin = np.full(n, self.base)
        for _ in range(self.rounds):
            prob = 1 / (1 + np.exp(-margin))
            g, h = y - prob, prob * (1 - prob)
            node = np.zeros(n, np.int64)
            tree: list[tuple[np.ndarray, np.ndarray]] = []
            for level in range(self.depth):
                width = 1 << level
                best = np.full(width, 1e-6)
                feat, cut = np.full(width, -1), np.full(width, np.inf)
                for j in range(f):
                    k = len(edges[j]) + 1
                    if k < 2:
                        continue
                    slot = node * k + code[:, j]
                    sg, sh, sn = (np.bincount(slot, v, width * k).reshape(width, k).cumsum(1) for v in (g, h, None))
                    tg, th, tn = sg[:, -1:], sh[:, -1:], sn[:, -1:]
                    gain = (sg**2 / (sh + 1) + (tg - sg) ** 2 / (th - sh + 1) - tg**2 / (th + 1))[:, :-1]
                    gain[(sn[:, :-1] < self.least) | ((tn - sn)[:, :-1] < self.least)] = 0
                    at = gain.argmax(1)
                    top = gain[np.arange(width), at]
                    win = top > best
                    best[win], feat[win], cut[win] = top[win], j, edges[j][at[win]]
                tree.append((feat, cut))
                node = node * 2 + self._right(x, feat, cut, node)
            leaves = 1 << self.depth
            value = self.rate * np.bincount(node, g, leaves) / (np.bincount(node, h, leaves) + 1)
            margin += value[node]
            self.trees.append((tree, value))
        return self

    @staticmethod
    def _right(x: np.ndarray, feat: np.ndarray, cut: np.ndarray, node: np.ndarray) -> np.ndarray:
        return (x[np.arange(len(x)), np.maximum(feat[node], 0)] > cut[node]).astype(np.int64)

    def margin(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.base)
        for tree, value in self.trees:
            node = np.zeros(len(x), np.int64)
            for feat, cut in tree:
                node = node * 2 + self._right(x, feat, cut, node)
            out += value[node]
        return out


def isotonic(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pool adjacent violators: ascending positions and non-decreasing values."""
    order = np.argsort(x, kind="stable")
    blocks: list[list[float]] = []
    for a, b in zip(x[order].tolist(), y[order].tolist(), strict=True):
        blocks.append([b, 1.0, a, a])
        while len(blocks) > 1 and (blocks[-2][0] >= blocks[-1][0] or blocks[-2][3] == blocks[-1][2]):
            v, w, _, hi = blocks.pop()
            u = blocks[-1]
            blocks[-1] = [(u[0] * u[1] + v * w) / (u[1] + w), u[1] + w, u[2], hi]
    return np.asarray([q for b in blocks for q in (b[2], b[3])]), np.asarray([b[0] for b in blocks for _ in range(2)])


@dataclass
class Model:
    prior: float = 0.0
    lexicon: Lexicon = field(default_factory=Lexicon)
    trees: Trees | None = None
    curve: tuple[np.ndarray, np.ndarray] | None = None
    second: np.ndarray = field(default_factory=_second_person)

    def score(self, texts: list[bytes]) -> np.ndarray:
        if self.trees is None:
            return np.full(len(texts), self.prior)
        m = self.trees.margin(features(texts, self.lexicon, self.second))
        flat = 1 / (1 + np.exp(-m))
        if self.curve is None:
            return flat
        return 0.98 * np.interp(m, *self.curve) + 0.02 * flat  # the small part orders texts on one step of the curve


def _token_counts(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in slices(batch, "text"):
            texts, toxic = texts_of(part, "text"), np.asarray(part.column("toxic").to_numpy(zero_copy_only=False), np.int64)
            w = Words(texts, _LETTER)
            data, keys = _LOWER[w.data], []
            for kind in KINDS:
                fit = w.end - w.start >= kind
                keys.append(np.unique(np.stack((_keys(w, data, kind)[fit], w.doc[fit].astype(np.uint64)), 1), axis=0))
            both = np.concatenate(keys)
            uniq, at = np.unique(both[:, 0], return_inverse=True)
            y = toxic[both[:, 1].astype(np.int64)]
            yield pa.RecordBatch.from_arrays([pa.array(uniq.view(np.int64)), pa.array(np.bincount(at, y, len(uniq)).astype(np.int64)), pa.array(np.bincount(at, minlength=len(uniq)).astype(np.int64))], names=["token", "bad", "n"])


def _rows_of_features(model: Model):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text"):
                x = features(texts_of(part, "text"), model.lexicon, model.second)
                yield pa.RecordBatch.from_arrays([part.column("toxic").cast(pa.int32()), part.column("fold").cast(pa.int32()), pa.array(list(x), pa.list_(pa.float64()))], names=["toxic", "fold", "x"])

    return run


def train(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_TRAIN) -> Model:
    """Learn from labelled rows whose crc32(doc_id) mod 4 is not 2."""
    ok = labels.where("toxic is not null and doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg((F.max("toxic") > 0).cast("int").alias("toxic"))
    ok = ok.where(F.crc32(F.col("doc_id").cast("string")) % 4 != 2).orderBy(F.xxhash64("doc_id", F.lit(11)), "doc_id").limit(max_rows)
    fold = F.pmod(F.xxhash64("doc_id", F.lit(13)), F.lit(5)).cast("int").alias("fold")
    # at most max_rows pairs of numbers are broadcast; one text of each doc_id is stored, so that the sample is bounded and every step below sees the same rows
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(ok), "doc_id")
    rows = rows.groupBy("doc_id").agg(F.min(F.struct(F.xxhash64("text").alias("h"), "text", "toxic")).alias("r")).select("r.text", "r.toxic", fold)
    rows = written(rows, "labelled")
    n, bad = rows.agg(F.count(F.lit(1)), F.coalesce(F.sum("toxic"), F.lit(0))).first()
    model = Model(prior=bad / n if n else 0.0)
    if n < 20 or not 0 < bad < n:
        return model
    # of texts that begin or end alike one stays: the one of the smallest hash, then the smallest text, whatever the partitions
    some = rows.where("fold < 2").select("text", "toxic")
    for end in (F.substring("text", 1, 48), F.expr("right(text, 48)")):
        some = some.groupBy(F.xxhash64(end).alias("end")).agg(F.min(F.struct(F.xxhash64("text").alias("h"), "text", "toxic")).alias("r")).select("r.text", "r.toxic")
    some = written(some, "lexicon-texts")
    m, mb = some.agg(F.count(F.lit(1)), F.coalesce(F.sum("toxic"), F.lit(0))).first()
    least = max(3, mb // 100)
    base = (mb + 1) / (m - mb + 1)
    tokens = some.select("text", "toxic").mapInArrow(_token_counts, "token long, bad long, n long").groupBy("token").agg(F.sum("bad").alias("bad"), F.sum("n").alias("n"))
    odds = F.log((F.col("bad") + 0.5) / (F.col("n") - F.col("bad") + 0.5) / F.lit(base))
    lex = tokens.where((F.col("bad") >= least) & (F.col("bad") >= 0.5 * F.col("n"))).select("token", odds.alias("o"), "bad").orderBy(F.desc(F.col("o") * F.sqrt("bad")), "token").limit(MAX_LEXICON).collect()
    keys = np.asarray([r.token for r in lex], np.int64).view(np.uint64)
    order = np.argsort(keys)
    model.lexicon = Lexicon(keys[order], np.asarray([r.o for r in lex], np.float64)[order])
    got = rows.mapInArrow(_rows_of_features(model), "toxic int, fold int, x array<double>").collect()
    got.sort(key=lambda r: (r.fold, r.toxic, r.x))
    x, y, k = np.asarray([r.x for r in got]), np.asarray([r.toxic for r in got], float), np.asarray([r.fold for r in got])
    grow, fit = ((k == 2) | (k == 3), k == 4) if n >= 400 else (k >= 0, k < 0)
    if not 0 < y[grow].sum() < grow.sum():
        grow, fit = k >= 0, k < 0
    model.trees = Trees().fit(x[grow], y[grow])
    if fit.sum() >= 50 and 0 < y[fit].sum() < fit.sum():
        model.curve = isotonic(model.trees.margin(x[fit]), y[fit])
    return model


def _scored(model: Model):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text"):
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(model.score(texts_of(part, "text")))], names=["doc_id", "score"])

    return run


def _kept(model: Model, text: str, threshold: float):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, text):
                yield part.filter(pa.array(model.score(texts_of(part, text)) < threshold))

    return run


def score(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, held_out, score, predicted of every row."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_scored(model), "doc_id long, score double")
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 4 == 2, F.lit(False))
    return rows.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def drop_toxic(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs`` whose score is below the threshold, with all their columns whatever their names."""
    rows = docs.toDF(*[f"c{i}" for i in range(len(docs.columns))])
    return rows.mapInArrow(_kept(model, f"c{docs.columns.index('text')}", threshold), rows.schema).toDF(*docs.columns)
