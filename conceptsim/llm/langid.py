"""Language identification as a mixture of languages (operator 5).

Each language has a multinomial over hashed byte n-grams (n = 2 to 4, lower-cased, everything but letters read as a gap), counted over all training rows.
A document's n-grams are taken as drawn from a mixture of languages; expectation-maximisation estimates the proportions. The set of languages
takes in the likeliest languages one by one, as many as there are, while the penalised likelihood (BIC on an effective sample size, as n-grams overlap)
improves.

Spark plan: counting is one ``mapInArrow`` pass that emits each partition's non-zero counts, summed by Spark; the model (languages x
``BUCKETS`` numbers, bounded) is sent to the tasks of one scoring pass. All documents of a slice go through EM together.

Cases: null text and texts without a letter are ``und`` with score 0; without training rows all are ``und``; rows with null lang or
null doc_id are scored, not learned from; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import STEP_BYTES, slices, texts_of

BITS = 16
BUCKETS = 1 << BITS
ROUNDS = 6
MAX_LANGUAGES = 256
#: n-grams that count as one independent observation in the penalty
OVERLAP = 6.0
PENALTY = 2.0
UND = "und"

_FOLD = np.zeros(256, np.uint8)
_FOLD[97:123] = np.arange(97, 123)
_FOLD[65:91] = np.arange(97, 123)
_FOLD[128:] = np.arange(128, 256)
_ANY_LETTER = regex.compile(r"\p{L}")


def grams(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(document, bucket, count), sorted by document and bucket. A gap stands before and after each text, so no gram spans two."""
    data = _FOLD[np.frombuffer(b"\0" + b"\0\0".join(texts) + b"\0\0\0\0\0", np.uint8)]
    doc = np.repeat(np.arange(len(texts)), [len(t) + 2 for t in texts])
    a = data.astype(np.uint32)
    n = len(doc)
    parts = []
    code = a[:n].copy()
    for k in (2, 3, 4):
        code = code * np.uint32(257) + a[k - 1 : k - 1 + n]
        # grams of letters with at most a gap at either end
        ok = (a[:n] | a[k - 1 : k - 1 + n]) > 0
        for j in range(1, k - 1):
            ok &= a[j : j + n] > 0
        h = (code[ok] ^ np.uint32(k * 0x3C6EF372 & 0xFFFFFFFF)) * np.uint32(0x9E3779B1)
        h ^= h >> np.uint32(15)
        parts.append(doc[ok] << BITS | (h * np.uint32(0x85EBCA77) >> np.uint32(32 - BITS)).astype(np.int64))
    key = np.concatenate(parts)
    key.sort()
    first = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1]))) if len(key) else np.zeros(0, np.int64)
    return key[first] >> BITS, key[first] & (BUCKETS - 1), np.diff(np.append(first, len(key)))


@dataclass
class LanguageModel:
    names: list[str]
    likelihood: np.ndarray  # BUCKETS x languages

    @classmethod
    def of(cls, counts: dict[str, np.ndarray]) -> LanguageModel:
        names = sorted(counts)
        c = np.stack([counts[x] for x in names], 1).astype(np.float64) if names else np.zeros((BUCKETS, 0))
        return cls(names, ((c + 0.5) / (c.sum(0) + 0.5 * BUCKETS)).astype(np.float32))

    def _em(self, doc: np.ndarray, p: np.ndarray, count: np.ndarray, pi: np.ndarray, rounds: int) -> tuple[np.ndarray, np.ndarray]:
        starts = np.flatnonzero(np.concatenate(([True], doc[1:] != doc[:-1])))
        who = doc[starts]
        total = np.add.reduceat(count, starts)
        for _ in range(rounds):
            r = p * pi[doc]
            r *= (count / np.maximum(r.sum(1), 1e-30))[:, None]
            pi = pi.copy()
            pi[who] = np.add.reduceat(r, starts, axis=0) / total[:, None]
        like = np.zeros(len(pi))
        like[who] = np.add.reduceat(count * np.log(np.maximum((p * pi[doc]).sum(1), 1e-30)), starts)
        return pi, like

    def mixtures(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Proportions per text and language (0 outside the selected set), and the size of the set (0: nothing to go by)."""
        n, k = len(texts), len(self.names)
        doc, bucket, count = grams(texts)
        best, size = np.zeros((n, k)), np.zeros(n, np.int64)
        if not len(doc) or not k:
            return best, size
        count = count.astype(np.float32)
        p = self.likelihood[bucket]
        full, _ = self._em(doc, p, count, np.full((n, k), 1 / k, np.float32), ROUNDS)
        order = np.argsort(-full, 1, kind="stable")
        weight = np.bincount(doc, count, n) / OVERLAP
        score = np.full(n, np.inf)
        some = weight > 0
        open_ = some.copy()  # texts whose set still grows
        for s in range(1, k + 1):
            at = np.flatnonzero(open_)
            if not len(at):
                break
            mine = open_[doc]
            d = (np.cumsum(open_) - 1)[doc[mine]]
            pi = np.zeros((len(at), k), np.float32)
            rows = np.arange(len(at))[:, None]
            pi[rows, order[at, :s]] = np.maximum(full[at[:, None], order[at, :s]], 1e-6)
            pi /= pi.sum(1, keepdims=True)
            pi, like = self._em(d, p[mine], count[mine], pi, 2 if s > 1 else 0)
            bic = -2 * like / OVERLAP + PENALTY * (s - 1) * np.log(np.maximum(weight[at], 2))
            win = bic < score[at]
            best[at[win]], score[at[win]], size[at[win]] = pi[win], bic[win], s
            open_[at[~win]] = False
        return best, size

    def predict(self, texts: list[bytes]) -> tuple[list[str], np.ndarray, list[list[str]]]:
        best, size = self.mixtures(texts)
        top = best.argmax(1) if len(self.names) else np.zeros(len(texts), int)
        lang, score, sets = [], np.zeros(len(texts)), []
        for i, t in enumerate(texts):
            if not size[i] or not _ANY_LETTER.search(t.decode("utf-8", "replace")):
                lang.append(UND)
                sets.append([])
            else:
                lang.append(self.names[top[i]])
                score[i] = min(1.0, float(best[i, top[i]]))
                sets.append([self.names[j] for j in np.flatnonzero(best[i] > 0)])
        return lang, score, sets


def _counts(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: dict[str, np.ndarray] = {}
    for batch in batches:
        for part in slices(batch, "text"):
            doc, bucket, count = grams(texts_of(part, "text"))
            langs = np.asarray(part.column("lang").to_pylist(), object)
            for name in set(langs.tolist()):
                pick = langs[doc] == name
                held[name] = held.get(name, 0) + np.bincount(bucket[pick], count[pick], BUCKETS)
    for name, c in held.items():
        at = np.flatnonzero(c)
        yield pa.RecordBatch.from_arrays([pa.array([name] * len(at)), pa.array(at.astype(np.int32)), pa.array(c[at].astype(np.int64))], names=["lang", "bucket", "n"])


def train(docs: DataFrame) -> LanguageModel:
    """Counts over all rows with a lang whose crc32(doc_id) mod 5 is not 0."""
    rows = docs.where("lang is not null and text is not null").where(F.crc32(F.col("doc_id").cast("long").cast("string")) % 5 != 0).select("lang", "text")
    sums = rows.mapInArrow(_counts, "lang string, bucket int, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n"))
    got = sums.toArrow()  # languages x BUCKETS at most
    names, bucket, n = got.column("lang").to_pylist(), got.column("bucket").to_numpy(), got.column("n").to_numpy()
    langs = np.asarray(names, object)
    if len(set(names)) > MAX_LANGUAGES:
        raise ValueError(f"more than {MAX_LANGUAGES} languages")
    return LanguageModel.of({x: np.bincount(bucket[langs == x], n[langs == x], BUCKETS) for x in set(names)})


def _scorer(model: LanguageModel):
    step = STEP_BYTES * 8 // max(8, len(model.names))  # n-grams times languages stay bounded

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text", step):
                lang, score, sets = model.predict(texts_of(part, "text"))
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(lang, pa.string()), pa.array(score), pa.array(sets, pa.list_(pa.string()))], names=["doc_id", "lang_pred", "score", "languages"])

    return run


def identify(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """doc_id, held_out, lang_pred, score, languages (the selected set) of every row."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_scorer(model), "doc_id long, lang_pred string, score double, languages array<string>")
    return rows.select("doc_id", F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, F.lit(False)).alias("held_out"), "lang_pred", "score", "languages")
