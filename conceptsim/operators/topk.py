"""Batch top-k: broadcast cross, climb-and-bound, posting lists, locality-sensitive hashing, sequences."""

from __future__ import annotations

import functools
import hashlib
import math
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import sequence, vector
from ..model import ROOT
from .scratch import cut, small, written
from .service import DIGITS, KEY, Engine, ranked

BOUNDED = ("resnik", "lin", "conceptual", "inverse_path", "edge")
_Q = ["query_ontology", "query_concept"]
#: Distinct symbols that ``sequence_join`` can encode (it checks).
MAX_SYMBOLS = 5_000
#: Features of a set that ``set_top_k`` compares by its subsets, of which there are at most 70 of one size.
SMALL_SET = 8
#: Classes of equal sequences in a block of ``sequence_links``, two of which meet in one task; long ones are fewer (at least 256) by the symbols of a block.
BLOCK, SYMBOLS = 4096, 2**18
#: Tasks that pairs of blocks are dealt to.
MAX_TASKS = 10_000
#: ``edit_distances``: sequences whose pairs lie side by side in words, bits of a table of symbols against places, and words of an antidiagonal at once.
LANES, TABLE_BITS, CELLS = 1024, 2**29, 2**15


def top_k_join(engine: Engine, queries: DataFrame, targets: DataFrame, k: int, measure: str, strategy: str = "broadcast") -> DataFrame:
    """k most similar targets of every query (ontology, concept); the query itself is left out."""
    if k <= 0:
        raise ValueError("k must be positive")
    q = queries.select(F.col("ontology").alias("query_ontology"), F.col("concept").alias("query_concept"))
    if strategy == "broadcast":
        pairs = targets.select(*KEY).crossJoin(small(q, 2_000))
        return ranked(engine.score(_others(pairs), [measure]), k)
    if strategy == "climb":
        return climb(engine, q, targets, k, measure)
    raise ValueError("strategy must be broadcast or climb (see posting_top_k and lsh_top_k for sets and texts)")


def _others(pairs: DataFrame) -> DataFrame:
    return pairs.where(~((F.col("query_ontology") == F.col("ontology")) & (F.col("query_concept") == F.col("concept"))))


def _bound(measure: str, dist: Column, depth: Column, ic: Column, own: Column, longest: int) -> Column:
    """The best score of a target that meets the query first at an ancestor with these figures."""
    return {
        "resnik": lambda: ic,
        "lin": lambda: F.coalesce(F.try_divide(2 * ic, own + ic), F.lit(1.0)),
        "conceptual": lambda: 2.0 * (depth + 1) / (dist + 2.0 * (depth + 1)),
        "inverse_path": lambda: 1.0 / (1 + dist),
        "edge": lambda: (2.0 * longest - dist) / (2.0 * longest),
    }[measure]()


def climb(engine: Engine, q: DataFrame, targets: DataFrame, k: int, measure: str, observe: dict | None = None) -> DataFrame:
    """Visit each query's ancestors by falling bound, score their unseen descendants, stop a query once its k-th score exceeds the next bound.

    ``observe`` receives the number of pairs scored.
    """
    if measure not in BOUNDED:
        raise ValueError(f"no bound is known for {measure}")
    kb = engine.kb
    longest = kb.longest()
    prof = kb.profiles().select(F.col("ontology").alias("query_ontology"), F.col("concept").alias("query_concept"), "p")
    own = q.join(prof, _Q)
    up = own.select(*_Q, F.col("p.ic").alias("own"), F.explode("p.up").alias("anc", "a")).select(*_Q, "own", "anc", F.col("a.dist").alias("dist"), F.col("a.depth").alias("depth"), F.col("a.ic").alias("ic"))
    root = own.select(*_Q, F.col("p.ic").alias("own"), F.lit(ROOT).alias("anc"), F.col("p.depth").alias("dist"), F.lit(0).alias("depth"), F.lit(0.0).alias("ic"))
    steps = up.unionByName(root).withColumn("bound", _bound(measure, F.col("dist"), F.col("depth"), F.col("ic"), F.col("own"), longest))
    order = Window.partitionBy(*_Q).orderBy(F.desc("bound"), (F.col("anc") == ROOT), "dist", "anc")
    steps = steps.withColumn("step", F.row_number().over(order))
    steps = cut(steps.withColumn("next", F.lead("bound").over(order)).select(*_Q, "anc", "step", "next"))
    last = steps.agg(F.max("step")).first()[0] or 0
    below = kb.closure().select(F.col("ontology").alias("__o"), "ontology", "concept", F.col("ancestor").alias("anc")).join(targets.select(*KEY), KEY, "left_semi")
    best = seen = None
    live = q
    for step in range(1, last + 1):
        now = steps.where(F.col("step") == step).join(live, _Q, "left_semi")
        inner = now.where(F.col("anc") != ROOT).select(*_Q, "anc", F.col("query_ontology").alias("__o")).join(below, ["__o", "anc"]).select(*_Q, *KEY)
        rest = targets.select(*KEY).crossJoin(small(now.where(F.col("anc") == ROOT).select(*_Q), 2_000))
        pairs = _others(inner.unionByName(rest)).distinct()
        pairs = cut(pairs if seen is None else pairs.join(seen, [*_Q, *KEY], "left_anti"))
        if observe is not None:
            observe["scored"] = observe.get("scored", 0) + pairs.count()
        got = engine.score(pairs, [measure])
        best = cut(ranked(got if best is None else best.drop("rank").unionByName(got), k))
        seen = pairs if seen is None else seen.unionByName(pairs)
        state = live.join(best.groupBy(*_Q).agg(F.count(F.lit(1)).alias("n"), F.min("similarity").alias("kth")), _Q, "left").join(now.select(*_Q, "next"), _Q, "left")
        live = cut(state.where(F.col("next").isNotNull() & ((F.coalesce("n", F.lit(0)) < k) | (F.round("kth", DIGITS) <= F.round("next", DIGITS)))).select(*_Q))
        if live.isEmpty():
            break
    return best


def posting_top_k(weights: DataFrame, key: str, k: int, kind: str = "cosine", queries: DataFrame | None = None, weight: Column | None = None) -> DataFrame:
    """(query, key, similarity, rank) for long rows (key, term[, weight]): join on terms, sum products, divide by norms. Exact for all pairs
    that share a term; partial sums run before the shuffle; AQE splits the rows of very frequent terms. Weight 1 if none is given."""
    rows = weights.select(F.col(key).alias("k"), "term", (weight if weight is not None else F.lit(1.0)).alias("w")).where("w <> 0")
    norm = rows.groupBy("k").agg(F.sum(F.col("w") * F.col("w")).alias("xx"))
    q = rows if queries is None else rows.join(small(queries.select(F.col(key).alias("k"))), "k", "left_semi")
    dots = q.select(F.col("k").alias("q"), "term", F.col("w").alias("wq")).join(rows, "term").where("q <> k").groupBy("q", "k").agg(F.sum(F.col("wq") * F.col("w")).alias("dot"))
    scored = dots.join(norm, "k").join(norm.select(F.col("k").alias("q"), F.col("xx").alias("yy")), "q").select(F.col("q").alias("query"), F.col("k").alias(key), vector.sparse(kind, F.col("dot"), F.col("xx"), F.col("yy")).alias("similarity"))
    w = Window.partitionBy("query").orderBy(F.desc(F.round("similarity", DIGITS)), key)
    return scored.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def set_top_k(sets: DataFrame, key: str, features: str, k: int, kind: str, queries: DataFrame | None = None) -> DataFrame:
    """(query, key, similarity, rank) of feature sets for the rows of ``queries`` (key), or for all: as ``posting_top_k``, but rows of equal sets are one class.

    Sets of at most ``SMALL_SET`` features meet by the subsets they share (``_by_subsets``); a larger one is joined with the others on terms. The k + 1 best
    classes of a query's class (ties: smallest key) hold its k best rows and itself, as each class before a row's own has a row that goes before it. Exact.
    """
    data = sets.select(F.col(key).alias("k"), F.array_sort(F.array_distinct(features)).alias("f")).where("size(f) > 0")
    first = Window.partitionBy("f").orderBy("k")
    kept = data.withColumn("n", F.row_number().over(first)).where(F.col("n") <= k + 1)
    # terms carry their lengths: no two lists of them are the same text; null is in no other set
    named = F.transform(F.filter("f", lambda x: x.isNotNull()), lambda x: F.concat(F.length(x.cast("string")).cast("string"), F.lit(":"), x.cast("string")))
    classes = written(kept.groupBy("f").agg(F.min("k").alias("c"), F.collect_list("k").alias("members")).select("c", "f", "members", F.size("f").cast("double").alias("xx"), named.alias("t")), "classes")
    ask = data if queries is None else data.join(small(queries.select(F.col(key).alias("k")).distinct()), "k", "left_semi")
    asked = written(ask.join(classes.select("f", "c"), "f").select(F.col("k").alias("query"), F.col("c").alias("q")), "asked")
    both = classes.select("c", "xx", "t")
    ours = both if queries is None else both.join(small(asked.select(F.col("q").alias("c")).distinct()), "c", "left_semi")
    ours = ours.select(F.col("c").alias("q"), F.col("xx").alias("yy"), "t")
    few = F.size("t") <= SMALL_SET
    near = _by_subsets(both.where(few), ours.where(few), k, kind)
    if not both.where(~few).isEmpty():
        large, rest = (ours.where(x).select("q", "yy", F.explode("t").alias("term")) for x in (~few, few))
        terms = lambda df: df.select("c", "xx", F.explode("t").alias("term"))
        met = large.join(terms(both), "term").unionByName(rest.join(terms(both.where(~few)), "term"))
        dots = met.groupBy("q", "yy", "c", "xx").agg(F.count(F.lit(1)).cast("double").alias("dot"))
        scored = dots.select("q", "c", vector.sparse(kind, F.col("dot"), F.col("xx"), F.col("yy")).alias("similarity"))
        near = _nearest(near.unionByName(scored), k)
    return _spread(near, classes, asked, key, k)


def _subsets(size: int) -> Column:
    """The subsets of ``size`` of the terms t, each as one text."""
    masks = F.filter(F.sequence(F.lit(1), F.pow(F.lit(2), F.size("t")).cast("int") - 1), lambda m: F.bit_count(m) == size)
    return F.explode(F.transform(masks, lambda m: F.concat_ws("", F.filter("t", lambda _, i: F.getbit(m, i) == 1))))


def _by_subsets(classes: DataFrame, ours: DataFrame, k: int, kind: str) -> DataFrame:
    """(q, c, similarity): the k + 1 best of ``classes`` (c, xx, t) for each of ``ours`` (q, yy, t), by the terms t; itself counts.

    One round per number of shared terms, falling. Of the classes of one size that hold a subset only the k + 1 smallest keys can be among the best of a set that
    holds it too: they share as much with it as any further one that shares no more than the subset. A set is done once its k + 1 classes beat all that share fewer terms.
    """
    of = lambda dot, xx: vector.sparse(kind, F.lit(float(dot)), xx, F.col("yy"))
    loss = lambda s: -F.round(s, DIGITS)
    span = classes.agg(F.min(F.size("t")), F.max(F.size("t")), F.min("xx"), F.max("xx")).first()
    top = span[1] or 0
    alone = F.size("t") > 0
    if len({*span}) == 1:  # other sets of the only size share fewer terms: the first round would find each itself
        itself = vector.sparse(kind, F.size("t").cast("double"), F.col("yy"), F.col("yy"))
        state, top = ours.withColumn("best", F.array(F.struct(loss(itself).alias("loss"), F.col("q").alias("c"), itself.alias("similarity")))), top - 1
    else:
        c = ours.schema["q"].dataType.simpleString()
        state = ours.withColumn("best", F.expr(f"cast(array() AS array<struct<loss:double,c:{c},similarity:double>>)"))
    state, done = state.where(alone), []
    for size in range(top, 0, -1):
        mine = state.where(F.size("t") >= size).select("q", _subsets(size).alias("sub"))
        their = classes.where(F.size("t") >= size).select("c", "xx", _subsets(size).alias("sub"))
        if done:
            their = their.join(small(mine.select("sub").distinct()), "sub", "left_semi")
        least = Window.partitionBy("sub", "xx").orderBy("c")
        their = their.withColumn("n", F.row_number().over(least)).where(F.col("n") <= k + 1).groupBy("sub", "xx").agg(F.collect_list("c").alias("cs"))
        met = mine.join(their, "sub").groupBy("q", "xx").agg(F.array_distinct(F.flatten(F.collect_list("cs"))).alias("cs"))
        met = met.groupBy("q").agg(F.collect_list(F.struct("xx", F.slice(F.array_sort("cs"), 1, 2 * k + 2).alias("cs"))).alias("met"))
        fresh = lambda g: F.transform(F.array_except(g["cs"], F.transform("best", lambda b: b["c"])), lambda c: F.struct(loss(of(size, g["xx"])).alias("loss"), c.alias("c"), of(size, g["xx"]).alias("similarity")))  # noqa: E731, B023
        best = F.slice(F.array_sort(F.concat("best", F.flatten(F.transform("met", fresh)))), 1, k + 1)
        state = state.join(met, "q", "left").withColumn("best", F.when(F.col("met").isNull(), F.col("best")).otherwise(best)).drop("met")
        beaten = (F.size("best") > k) & (F.try_element_at("best", F.lit(-1))["loss"] < loss(of(size - 1, F.lit(max(float(size - 1), span[2])))))
        state = written(state.withColumn("open", ~F.coalesce(beaten, F.lit(False))), "subsets")
        done.append(state.where("not open").select("q", "best"))
        state = state.where("open").drop("open")
        if state.isEmpty():
            break
    done.append(state.select("q", "best"))
    found = functools.reduce(DataFrame.unionByName, done)
    return found.select("q", F.explode("best").alias("b")).select("q", "b.c", "b.similarity")


def _best(by: str, last: str):
    return Window.partitionBy(by).orderBy(F.desc(F.round("similarity", DIGITS)), last)


def _nearest(scored: DataFrame, k: int) -> DataFrame:
    """The k + 1 best classes c of each class q."""
    return scored.withColumn("rank", F.row_number().over(_best("q", "c"))).where(F.col("rank") <= k + 1).drop("rank")


def _spread(near: DataFrame, classes: DataFrame, asked: DataFrame, key: str, k: int) -> DataFrame:
    """(query, key, similarity, rank) from the k + 1 best classes (q, c, similarity), their first ``members`` and the queries ``asked`` (query, q) of each class."""
    rows = near.join(classes.select("c", "members"), "c").select("q", "similarity", F.explode("members").alias("k"))
    rows = rows.withColumn("rank", F.row_number().over(_best("q", "k"))).where(F.col("rank") <= k + 1)
    best = rows.groupBy("q").agg(F.array_sort(F.collect_list(F.struct("rank", "k", "similarity"))).alias("best"))
    others = F.slice(F.filter("best", lambda b: b["k"] != F.col("query")), 1, k)
    out = asked.join(best, "q").select("query", F.posexplode(others).alias("at", "b"))
    return out.select("query", F.col("b.k").alias(key), "b.similarity", (F.col("at") + 1).alias("rank"))


def _minima(bands: int, rows: int):
    """(k, same, bands): a digest of the set, and the band hashes of its minimum hashes; a few sets at a time."""
    draw = np.random.default_rng(7).integers(1, 2**63, (2, bands * rows), dtype=np.int64).astype(np.uint64)
    flip, odd = draw[0], draw[1] * np.uint64(2) + np.uint64(1)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for low in range(0, whole.num_rows, 512):
                batch = whole.slice(low, 512)
                lists = batch.column("h")
                n = lists.value_lengths().to_numpy(zero_copy_only=False)
                h, edge = lists.flatten().to_numpy().astype(np.int64).view(np.uint64), np.concatenate(([0], np.cumsum(n)))
                same = [hashlib.blake2b(h[x:y].tobytes(), digest_size=16).digest() for x, y in zip(edge, edge[1:], strict=False)]
                out = np.zeros((len(n), bands), np.uint64)
                for i in range(bands * rows):
                    low_hash = np.minimum.reduceat((h ^ flip[i]) * odd[i], edge[:-1])
                    at = i // rows
                    out[:, at] = ((out[:, at] ^ (low_hash ^ (low_hash >> np.uint64(29)))) + np.uint64(at + 1)) * np.uint64(0x9E3779B97F4A7C15)
                flat = pa.ListArray.from_arrays(pa.array(np.arange(len(n) + 1) * bands, pa.int32()), pa.array(out.reshape(-1).view(np.int64)))
                yield pa.RecordBatch.from_arrays([batch.column("k"), pa.array(same, pa.binary()), flat], names=["k", "same", "bands"])

    return run


def lsh_top_k(sets: DataFrame, key: str, features: str, k: int, threshold: float = 0.5, bands: int | None = None, rows: int | None = None, queries: DataFrame | None = None) -> DataFrame:
    """Approximate: sets that agree in a band of minimum hashes, then their exact extended Jaccard. (query, key, similarity, rank) for the rows
    of ``queries`` (key), or for all.

    ``rows`` per band: by default twice as many as let 24 bands find a pair at the threshold with a probability of 0.99, and as many ``bands``
    as then miss no more pairs than those 24: sets unlike each other rarely meet. Rows of equal sets are one class; features are told apart by 64-bit hashes.
    """
    few = bands or 24
    r = rows or max(1, max((x for x in range(1, 9) if 1 - (1 - threshold**x) ** few >= 0.99), default=1))
    if bands is None and rows is None and threshold < 1:
        miss = few * math.log1p(-(threshold**r))
        r *= 2
        few = math.ceil(miss / math.log1p(-(threshold**r)))
    data = sets.where(F.size(features) > 0).select(F.col(key).alias("k"), F.array_sort(F.array_distinct(F.transform(features, lambda x: F.xxhash64(x)))).alias("h"))
    kind = data.schema["k"].dataType.simpleString()
    sketch = written(data.mapInArrow(_minima(few, r), f"k {kind}, same binary, bands array<long>"), "sketch")
    first = Window.partitionBy("same").orderBy("k")
    kept = sketch.select("k", "same").withColumn("n", F.row_number().over(first)).where(F.col("n") <= k + 1)
    classes = written(kept.groupBy("same").agg(F.min("k").alias("c"), F.collect_list("k").alias("members")), "classes")
    ask = sketch.select("k", "same")
    ask = ask if queries is None else ask.join(small(queries.select(F.col(key).alias("k")).distinct()), "k", "left_semi")
    asked = written(ask.join(classes.select("same", "c"), "same").select(F.col("k").alias("query"), F.col("c").alias("q")), "asked")
    q = asked.select("q").distinct()
    flat = sketch.join(classes.select(F.col("c").alias("k")), "k", "left_semi").select(F.col("k").alias("c"), F.explode("bands").alias("band"))
    pairs = flat.join(small(q.withColumnRenamed("q", "c")), "c", "left_semi").select(F.col("c").alias("q"), "band").join(flat, "band").where("q <> c").select("q", "c").distinct()
    pairs = written(pairs, "pairs")
    used = written(data.join(small(pairs.select(F.explode(F.array("q", "c")).alias("k")).distinct()), "k", "left_semi").dropDuplicates(["k"]), "used")
    both = pairs.join(used.select(F.col("k").alias("q"), F.col("h").alias("x")), "q").join(used.select(F.col("k").alias("c"), F.col("h").alias("y")), "c")
    near = both.select("q", "c", vector.binary("extended_jaccard", F.col("x"), F.col("y")).alias("similarity")).where(F.col("similarity") >= threshold)
    near = near.unionByName(q.select("q", F.col("q").alias("c"), F.lit(1.0).alias("similarity")))
    return _spread(_nearest(near, k), classes, asked, key, k)


def dense_top_k(vectors: DataFrame, key: str, column: str, query, k: int, kind: str = "cosine") -> DataFrame:
    """One query vector, broadcast, against all; squared norms are computed once per vector."""
    v = vectors.select(key, F.col(column).cast("array<double>").alias("v")).withColumn("xx", vector.dot(F.col("v"), F.col("v")))
    one = v.where(F.col(key) == query).select(F.col("v").alias("q"), F.col("xx").alias("qq"))
    s = v.where(F.col(key) != query).crossJoin(F.broadcast(one)).select(key, vector.dense(kind, F.col("v"), F.col("q"), F.col("xx"), F.col("qq")).alias("similarity"))
    return s.orderBy(F.desc(F.round("similarity", DIGITS)), key).limit(k)


def sequence_join(seqs: DataFrame, key: str, threshold: float) -> DataFrame:
    """Pairs (a, b) with sequence similarity >= threshold: length filter and bag distance first, edit distance on the rest.

    Sequences are dealt to bands of equal length ranges, so a sequence meets only those whose length allows the threshold.
    """
    symbols = [r.s for r in seqs.select(F.explode("seq").alias("s")).distinct().limit(MAX_SYMBOLS + 1).collect()]
    if len(symbols) > MAX_SYMBOLS:
        raise ValueError(f"more than {MAX_SYMBOLS} distinct symbols")
    axis = F.array(*[F.lit(x) for x in sorted(symbols)]) if symbols else F.array(F.lit(""))
    n = F.size("seq")
    # every sequence is encoded once, not once per pair
    bag = F.map_from_entries(F.transform(F.array_distinct("seq"), lambda s: F.struct(s, F.size(F.filter("seq", lambda t: t == s)))))
    rows = seqs.where(n > 0).select(F.col(key).alias("k"), sequence.as_text(F.col("seq"), axis).alias("txt"), n.alias("n"), bag.alias("bag"))
    step = F.lit(1.0 / max(threshold, 0.05))
    band = lambda c: F.floor(F.log(c.cast("double")) / F.log(step) + 1e-9).cast("int")
    rows = rows.withColumn("band", band(F.col("n"))) if threshold < 1 else rows.withColumn("band", F.col("n"))
    a = rows.select(F.col("k").alias("a"), F.col("txt").alias("sa"), F.col("n").alias("na"), F.col("bag").alias("ba"), F.explode(F.array(F.col("band") - 1, F.col("band"), F.col("band") + 1)).alias("band"))
    b = rows.select(F.col("k").alias("b"), F.col("txt").alias("sb"), F.col("n").alias("nb"), F.col("bag").alias("bb"), "band")
    worst = F.greatest("na", "nb")
    common = F.aggregate(F.map_keys("ba"), F.lit(0), lambda s, t: s + F.least(F.coalesce(F.try_element_at("ba", t), F.lit(0)), F.coalesce(F.try_element_at("bb", t), F.lit(0))))
    room = (1 - threshold) * worst + 1e-9
    pairs = a.join(b, "band").where("a < b").where((F.abs(F.col("na") - F.col("nb")) <= room) & ((worst - common) <= room))
    return pairs.select("a", "b", (1.0 - F.levenshtein("sa", "sb") / F.greatest("na", "nb")).alias("similarity")).where(F.col("similarity") >= threshold - 1e-12)


def _counts(rows: np.ndarray, dtype) -> np.ndarray:
    """How many of the rows (first axis) have each bit: full adders take three rows of one weight to one, and one of twice the weight."""
    total = np.zeros((*rows.shape[1:-1], rows.shape[-1] * 64), dtype)
    weight = 0
    while len(rows):
        carries = []
        while len(rows) > 1:
            n = max(1, len(rows) // 3)
            a, b, c = rows[:n], rows[n : 2 * n], rows[2 * n : 3 * n]
            x = a ^ b
            carries.append((a & b) | (x & c) if len(c) else a & b)
            rows = np.concatenate((x ^ c if len(c) else x, rows[3 * n :]))
        bits = np.unpackbits(np.ascontiguousarray(rows[0]).view(np.uint8), axis=-1, bitorder="little")
        total += bits.astype(dtype, copy=False) << weight
        rows, weight = np.concatenate(carries) if carries else rows[:0], weight + 1
    return total


def _words(bits: np.ndarray) -> np.ndarray:
    """Machine words of the bits of the first axis (a multiple of 64 of them): as the last axis."""
    return np.ascontiguousarray(np.packbits(bits, axis=0, bitorder="little").T).view(np.uint64)


def edit_distances(x: list[np.ndarray], y: list[np.ndarray], threshold: float = 0.0) -> np.ndarray:
    """Unit-cost edit distances of every x with every y (arrays of symbol codes from 0). Exact where one minus distance over the longer length is at least
    ``threshold``; elsewhere at least the distance.

    A bit of a machine word is a pair: 64 x, ordered by length, meet one y, and some y of like lengths are taken at once. The dynamic program runs over its antidiagonals and keeps differences of neighbours
    only: v and h, down and to the right, as the bits "not -1" and "not +1". A cell's step d from its upper left neighbour is 1 unless the symbols agree or a
    difference that comes in is -1; the outgoing ones are d - h and d - v. Diagonals that no pair within the threshold can reach are left out. The distance is the
    difference of the lengths plus the steps on the last cell's diagonal.
    """
    m, n = (np.array([len(s) for s in z], dtype=np.int64) for z in (x, y))
    out = np.maximum(m[:, None], n[None])
    xs, ys = (np.argsort(size, kind="stable") for size in (m, n))
    xs, ys = xs[m[xs] > 0], ys[n[ys] > 0]
    if not len(xs) or not len(ys):
        return out
    symbols = np.unique(np.concatenate([x[i] for i in xs]))

    def coded(s: np.ndarray) -> np.ndarray:
        at = np.minimum(np.searchsorted(symbols, s), len(symbols) - 1)
        return np.where(symbols[at] == s, at, len(symbols))

    text = {int(i): coded(y[i]) for i in ys}
    for low in range(0, len(xs), LANES):
        own = xs[low : low + LANES]
        lanes = np.full((-(-len(own) // 64) * 64, int(m[own[-1]])), -1)
        for row, i in zip(lanes, own, strict=False):
            row[: m[i]] = coded(x[i])
        whole = (len(symbols) + 1) * lanes.size <= TABLE_BITS
        if whole:
            table = np.stack([_words(lanes != s) for s in range(len(symbols) + 1)])
        else:  # many symbols: a plane of words per bit of the codes
            table = np.stack([_words((lanes >> b & 1) == 1) for b in range(len(symbols).bit_length())])
        sizes, kind = np.unique(m[own], return_inverse=True)
        masks = np.stack([_words(np.append(kind, np.full(len(lanes) - len(own), -1)) == i) for i in range(len(sizes))])
        at = 0
        while at < len(ys):
            first = int(n[ys[at]])
            cells = max(32, int((1 - threshold) * max(lanes.shape[1], first)) // 2)
            like = int(np.searchsorted(n[ys], first + first // 32, "right"))
            some = ys[at : min(like, at + max(1, CELLS * 64 // (cells * len(lanes))))]
            at += len(some)
            _meet(out, own, sizes, kind, masks, table, whole, some, [text[int(i)] for i in some], threshold)
    return out


def _meet(out: np.ndarray, own: np.ndarray, sizes: np.ndarray, kind: np.ndarray, masks: np.ndarray, table: np.ndarray, whole: bool, some: np.ndarray, texts: list[np.ndarray], threshold: float) -> None:
    """Distances of the x ``own`` and the y ``some`` (``texts``), both ascending by length; lane i of the ``masks`` has the length ``sizes[kind[i]]``."""
    lengths, begin, which = np.unique([len(t) for t in texts], return_index=True, return_inverse=True)
    shift = lengths[:, None] - sizes  # the last cell's diagonal
    room = np.floor((1 - threshold + 1e-12) * np.maximum(sizes, lengths[:, None]) + 1e-9).astype(int) - abs(shift)
    live = room >= 0
    if not live.any():
        return
    low, high = int((np.minimum(shift, 0) - room // 2)[live].min()), int((np.maximum(shift, 0) + room // 2)[live].max())
    m, n, wide = int(sizes[live.any(0)].max()), int(lengths[-1]), table.shape[2]
    last = []  # last diagonals: of one sign at a time, as each step is then another row
    for u, (c, to) in enumerate(zip(begin, [*begin[1:], len(texts)], strict=True)):
        signs = (np.flatnonzero(live[u] & (shift[u] >= 0)), np.flatnonzero(live[u] & (shift[u] < 0)))
        last += [(slice(c, to), shift[u, at], sizes[at], int(lengths[u]), masks[at]) for at in signs if len(at)]
    codes = np.zeros((n, len(texts)), np.int64)
    for c, t in enumerate(texts):
        codes[n - len(t) :, c] = t[::-1]  # columns run backwards: an antidiagonal is a slice
    flat, at_row = table.reshape(-1, wide), np.arange(m)[:, None]
    base = codes * table.shape[1] if whole else [np.where(codes >> b & 1, ~np.uint64(0), np.uint64(0))[:, :, None] for b in range(len(table))]
    shape = (len(texts), wide)
    va, ha = np.full((m + 1, *shape), ~np.uint64(0)), np.full((n, *shape), ~np.uint64(0))
    vr, hr = np.zeros((2, m + 1, *shape), np.uint64), np.zeros((2, n, *shape), np.uint64)
    diagonal = np.zeros((min(m, n), *shape), np.uint64)
    d_all, t_all = (np.empty((min((high - low) // 2 + 2, m, n), *shape), np.uint64) for _ in range(2))
    for s in range(2, m + n + 1):
        a, b = max(1, s - n, -((high - s) // 2)), min(m, s - 1, (s - low) // 2)
        if a > b:
            continue
        v, h, now = slice(a, b + 1), slice(n - s + a, n - s + b + 1), s & 1
        v0, v1, h0, h1, d, t = va[v], vr[now, v], ha[h], hr[now, h], d_all[: b - a + 1], t_all[: b - a + 1]
        if whole:
            np.take(flat, base[h] + at_row[a - 1 : b], axis=0, out=d, mode="clip")
        else:
            d[...] = 0
            for plane, bits in zip(table, base, strict=True):
                d |= np.bitwise_xor(plane[a - 1 : b, None], bits[h], out=t)
        np.bitwise_and(d, v0, d)
        np.bitwise_and(d, h0, d)
        np.bitwise_and(d, h1, t)
        np.bitwise_xor(t, h0, vr[1 - now, v])
        np.bitwise_and(d, v1, t)
        np.bitwise_xor(t, v0, hr[1 - now, h])
        np.bitwise_or(d, v1, h0)
        np.bitwise_or(d, h1, v0)
        for c, to, size, most, mask in last:
            if len(sizes) == 1:
                i, odd = divmod(s - int(to[0]), 2)
                if not odd and a <= i <= min(b, int(size[0])) and s - i <= most:
                    diagonal[min(i, s - i) - 1, c] = d[i - a, c]
                continue
            i = (s - to) >> 1
            at = np.flatnonzero(((s - to) & 1 == 0) & (i >= max(a, s - most)) & (i <= np.minimum(b, size)))
            if len(at):
                diagonal[np.minimum(i, s - i)[at] - 1, c] |= d[i[at] - a, c] & mask[at, None]
    steps = _counts(diagonal, np.uint8 if len(diagonal) < 256 else np.int64)[:, : len(own)]
    cells = np.ix_(own, some)
    out[cells] = np.where(live[which][:, kind], steps + abs(shift[which][:, kind]), out[cells].T).T


def _packed(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(c, size, n, symbols, codes) of classes (c, size, seq): the symbols of a sequence once, and their places in one, two or four bytes each."""
    for batch in batches:
        lists = batch.column("seq")
        column = lists.flatten().dictionary_encode()
        known, codes = column.dictionary, column.indices.fill_null(len(column.dictionary)).to_numpy()
        known = pa.concat_arrays([known, pa.nulls(1, known.type)])
        n = lists.value_lengths().to_numpy()
        own = [np.unique(c, return_inverse=True) for c in np.split(codes, np.cumsum(n)[:-1])]
        small_as = lambda u, at: at.astype(np.min_scalar_type(max(len(u) - 1, 0))).tobytes()
        ends = np.concatenate(([0], np.cumsum([len(u) for u, _ in own])))
        symbols = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), known.take(pa.array(np.concatenate([u for u, _ in own]) if own else [], pa.int64())))
        yield pa.RecordBatch.from_arrays([batch.column("c"), batch.column("size"), pa.array(n, pa.int32()), symbols, pa.array([small_as(u, at) for u, at in own], pa.binary())], names=["c", "size", "n", "symbols", "codes"])


def _linked(threshold: float) -> Callable[[pa.Table], pa.Table]:
    """(c, links) of the classes of one block, or of two blocks that meet (then only pairs across them)."""

    def run(group: pa.Table) -> pa.Table:
        c, size, side, n = (group.column(i).to_numpy() for i in ("c", "size", "side", "n"))
        lists = group.column("symbols").combine_chunks()
        column = lists.flatten().dictionary_encode()
        codes = column.indices.fill_null(len(column.dictionary)).to_numpy().astype(np.int64)
        symbols = np.split(codes, np.cumsum(lists.value_lengths().to_numpy())[:-1])
        seqs = [u[np.frombuffer(raw.as_py(), np.min_scalar_type(len(u) - 1))] for u, raw in zip(symbols, group.column("codes"), strict=True)]
        by_length = np.argsort(n, kind="stable")
        a = by_length[side[by_length] == side.min()]
        b = a if side.min() == side.max() else by_length[side[by_length] != side.min()]
        links = np.zeros(len(c), np.int64)
        for low in range(0, len(a), LANES):
            some = a[low : low + LANES]
            worst = np.maximum(n[some][:, None], n[b][None])
            near = 1 - edit_distances([seqs[i] for i in some], [seqs[i] for i in b], threshold) / worst >= threshold - 1e-12
            links[some] += near @ size[b]
            if b is not a:
                links[b] += size[some] @ near
        if b is a:
            links -= size  # itself: counted by the caller
        return pa.table({"c": c, "links": links})

    return run


def sequence_links(seqs: DataFrame, key: str, threshold: float) -> DataFrame:
    """(key, class_id, class_size, links): the smallest key of equal sequences, how many they are, and how many other rows have a sequence similarity of
    at least the threshold.

    Only classes are compared, all with all whose lengths allow the threshold: classes are dealt to bands of equal length ranges, bands to blocks, and each
    block meets those of its own and the next band, with the symbols as bytes. Empty sequences are alike.
    """
    rows = seqs.select(F.col(key).alias("k"), "seq")
    classes = written(rows.groupBy("seq").agg(F.min("k").alias("c"), F.count(F.lit(1)).alias("size")), "classes")
    n = F.size("seq")
    if threshold >= 1:
        found = None
    else:
        step = math.log(1 / threshold) if threshold > 0 else math.inf
        kinds = {f: classes.schema[f].dataType.simpleString() for f in ("c", "seq")}
        some = classes.where(n > 0).select("c", "size", "seq").mapInArrow(_packed, f"c {kinds['c']}, size long, n int, symbols {kinds['seq']}, codes binary")
        band = F.floor(F.log(F.col("n").cast("double")) / F.lit(step) + 1e-9).cast("int")
        some = some.withColumn("band", band)
        by_length = F.least(F.sum("n") / SYMBOLS, F.count(F.lit(1)) / 256)
        lengths = classes.select(n.alias("n")).where("n > 0").withColumn("band", band)
        blocks = written(lengths.groupBy("band").agg(F.ceil(F.greatest(F.count(F.lit(1)) / BLOCK, by_length)).cast("int").alias("blocks")), "blocks")
        many = {r.band: r.blocks for r in blocks.collect()}
        tasks = sum(b * (b + 1) // 2 + b * many.get(at + 1, 0) for at, b in many.items())
        near = blocks.select("band", "blocks").join(blocks.select((F.col("band") - 1).alias("band"), F.col("blocks").alias("above")), "band", "left").join(blocks.select((F.col("band") + 1).alias("band"), F.col("blocks").alias("below")), "band", "left")
        some = some.join(small(near), "band").withColumn("own", F.pmod(F.xxhash64("c"), "blocks").cast("int"))
        to = lambda count, low, i, high, j, side: F.when(F.col(count) > 0, F.transform(F.sequence(F.lit(0), F.col(count) - 1), lambda o: F.struct(low.alias("low"), i(o).alias("i"), high.alias("high"), j(o).alias("j"), side(o).alias("side"))))
        own, band = F.col("own"), F.col("band")
        same = to("blocks", band, lambda o: F.least(own, o), band, lambda o: F.greatest(own, o), lambda o: own)
        above = to("above", band, lambda o: own, band + 1, lambda o: o, lambda o: F.lit(-1))
        below = to("below", band - 1, lambda o: o, band, lambda o: own, lambda o: F.lit(-2))
        none = F.expr("cast(array() AS array<struct<low:int, i:int, high:int, j:int, side:int>>)")
        packed = ("c", "size", "n", "symbols", "codes")
        dealt = some.select(*packed, F.explode(F.concat(same, F.coalesce(above, none), F.coalesce(below, none))).alias("m")).select(*packed, "m.*")
        met = ("low", "i", "high", "j")
        found = dealt.repartition(max(1, min(tasks, MAX_TASKS)), *met).groupBy(*met).applyInArrow(_linked(threshold), "c long, links long").groupBy("c").agg(F.sum("links").alias("more"))
    out = rows.join(classes, rows.seq.eqNullSafe(classes.seq)).select("k", "c", "size")
    out = out.withColumn("more", F.lit(0)) if found is None else out.join(found, "c", "left")
    return out.select(F.col("k").alias(key), F.col("c").alias("class_id"), F.col("size").alias("class_size"), (F.col("size") - 1 + F.coalesce("more", F.lit(0))).cast("long").alias("links"))
