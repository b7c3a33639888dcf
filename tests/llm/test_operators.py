"""Each operator against a brute-force form, with nulls, empty and long texts, ties, repeats, empty tables and clashing columns."""

import collections
import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from conceptsim.llm import chroma, common, cuckoo, dartminhash, graph, langid, mixing, pieces, sitetext, substring, toxicity, wavelet
from conceptsim.llm.common import written
from conceptsim.llm.queries import tokenizer_path

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, block string, key long, hash int"


def words(rng, n, vocabulary=400):
    return [f"w{rng.randrange(vocabulary)}" for _ in range(n)]


@pytest.fixture(scope="module")
def rows():
    rng = random.Random(5)
    base = words(rng, 120)
    shared = words(rng, 70)
    out = []
    for i in range(12):  # near copies of one text
        w = list(base)
        w[10 * i] = f"x{i}"
        out.append(" ".join(w))
    out += [" ".join(base).upper()] * 2 + ["Same Text here"] * 3 + ["same text HERE", "one two", "one two", "", None, " \t\n ", "é" * 3000]
    for _ in range(6):  # a passage that many documents share
        out.append(" ".join(words(rng, 60) + shared[rng.randrange(10) :] + words(rng, 40)))
    out.append(" ".join(words(rng, 20000, 5000)))
    out += [" ".join(words(rng, rng.randrange(1, 90))) for _ in range(20)]
    got = [(i, t, "en", ["a", "b", None, "a"][i % 4], len(t or ""), "x", i, 1) for i, t in enumerate(out)]
    return got + [got[3], (None, "no id here", None, None, 1, None, None, None), (99, None, None, "", None, None, None, None)]


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def low(t):
    return re.sub("[A-Z]", lambda m: m[0].lower(), t or "")


# ---- exact dedup ---------------------------------------------------------------------------------------------------


def test_cuckoo_second_level_hands_on_full_indexes(monkeypatch):
    """Classes are whole although an index never holds more than a few digests."""
    rng = random.Random(3)
    rows = sorted((hashlib.sha256(bytes([rng.randrange(40)])).digest(), rng.randrange(500), rng.randrange(1, 4), 1) for _ in range(300))
    monkeypatch.setattr(cuckoo, "LIVE_KEYS", 3)
    cols = [list(c) for c in zip(*rows, strict=True)]
    parts = [cuckoo.pa.RecordBatch.from_arrays([cuckoo.pa.array(c[a : a + 7], f.type) for c, f in zip(cols, cuckoo._ARROW, strict=True)], schema=cuckoo._ARROW) for a in range(0, 300, 7)]
    got = list(cuckoo._merge(iter(parts)))
    assert max(b.num_rows for b in got) <= 3
    want = {}
    for key, top, size, n in rows:
        old = want.get(key, (-1, 0, 0))
        want[key] = (max(top, old[0]), size + old[1], n + old[2] if top == old[0] else n if top > old[0] else old[2])
    flat = [tuple(r.values()) for b in got for r in b.to_pylist()]
    assert len(flat) == len(want) and {r[0]: r[1:] for r in flat} == want


def test_cuckoo_index_inserts_deletes_and_grows():
    index, live = cuckoo.CuckooIndex(2), {}
    rng = random.Random(1)
    for n in range(4000):
        k = hashlib.sha256(str(rng.randrange(1500)).encode()).digest()
        if k in live and rng.random() < 0.5:
            assert index.delete(k) == (live.pop(k),)
        elif k in live:
            assert index.get(k) == (live[k],)
        else:
            index.insert(k, (n,))
            live[k] = n
    assert dict(index.items()) == {k: (v,) for k, v in live.items()} and index.live == len(live) and index.resizes
    assert index.get(b"\1" * 32) is None and index.delete(b"\1" * 32) is None


def test_exact_duplicates(docs, rows, empty):
    got = cuckoo.exact_duplicates(docs).collect()
    assert len(got) == len(rows)
    groups = collections.defaultdict(list)
    for r in rows:
        groups[low(r[1])].append(r[0])
    by = {hashlib.sha256(t.encode()).hexdigest(): ids for t, ids in groups.items()}
    kept = collections.Counter()
    for r in got:
        ids = by[r.text_sha256]
        assert r.group_size == len(ids) and r.keep_id == max((i for i in ids if i is not None), default=None)
        assert not r.kept or r.doc_id == r.keep_id
        kept[r.text_sha256] += r.kept
    assert set(kept) == set(by) and set(kept.values()) == {1}
    stay = cuckoo.drop_exact_duplicates(docs)
    assert stay.columns == docs.columns and stay.count() == len(by)
    assert cuckoo.exact_duplicates(empty).count() == cuckoo.drop_exact_duplicates(empty).count() == 0


# ---- near dedup -------------------------------------------------------------------------------------------------------


def shingles(t, weighted=True):
    """Five-word shingles; with weights the n-th occurrence of one is an element of its own."""
    w, seen, out = (t or "").encode().lower().split(), collections.Counter(), set()
    for i in range(max(1, len(w) - 4) if w else 0):
        g = tuple(w[i : i + 5])
        out.add((g, seen[g] if weighted else 0))
        seen[g] += 1
    return frozenset(out)


def near_classes_of(ids, texts, weighted=True, threshold=0.8):
    sets, root = [shingles(t, weighted) for t in texts], {i: i for i in ids}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, a in enumerate(sets):
        for j in range(i):
            b = sets[j]
            if a and b and len(a & b) >= threshold * len(a | b):
                x, y = find(ids[i]), find(ids[j])
                root[max(x, y)] = min(x, y)
    return {i: find(i) for i in root}


def test_near_duplicates_against_all_pairs(docs, rows, empty):
    ids = [r for r in rows if r[0] is not None]
    want = near_classes_of([r[0] for r in ids], [r[1] for r in ids])
    got = dartminhash.near_duplicates(docs).collect()
    assert len(got) == len(rows)
    assert {r.doc_id: r.class_id for r in got if r.doc_id is not None} == want
    stay = dartminhash.drop_near_duplicates(docs)
    assert stay.columns == docs.columns and {r.doc_id for r in stay.collect() if r.doc_id is not None} == set(want.values())
    assert dartminhash.near_duplicates(empty).count() == 0


@pytest.mark.parametrize("weighted", [False, True])
def test_weights_decide(spark, weighted):
    rng = random.Random(11)
    line, rest = words(rng, 12, 10_000), words(rng, 90, 10_000)
    texts = [" ".join(line * n + rest) for n in (1, 2, 3, 8, 16, 17, 18, 40)]
    want = near_classes_of(list(range(8)), texts, weighted)
    assert (len(set(want.values())) > 1) == weighted
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert {r.doc_id: r.class_id for r in dartminhash.near_duplicates(df, weighted=weighted).collect()} == want


def test_texts_whose_power_sums_collide_stay_apart(spark):
    order = [bin(i).count("1") % 2 for i in range(4096)]  # such sequences have equal polynomials modulo 2**64
    texts = [" ".join("ab"[x ^ flip] for x in order) + f" end{flip} of the text {flip}" for flip in (0, 1)]
    long = ["".join("ab"[x ^ flip] for x in order) for flip in (0, 1)]
    df = spark.createDataFrame(list(enumerate(texts + long)), "doc_id long, text string")
    got = {r.doc_id: (r.rep, r.class_id) for r in dartminhash.near_classes(df.withColumnRenamed("doc_id", "doc_id")).withColumnRenamed("key", "doc_id").collect()}
    assert [got[i][0] for i in range(4)] == [0, 1, 2, 3] and got[2][1] != got[3][1]


def test_members_unlike_each_other_cost_rows_in_proportion(spark, monkeypatch):
    rng = random.Random(3)
    passage = words(rng, 60, 10_000)  # shared by all, a third of each text
    texts = [" ".join(words(rng, 60, 10_000) + passage + words(rng, 60, 10_000)) for _ in range(240)]
    texts += [" ".join([*t.split()[:-1], "twin"]) for t in texts[::8]]
    monkeypatch.setattr(dartminhash, "GROUP_BYTES", 12_000)
    monkeypatch.setattr(dartminhash, "DIRECT", 2)
    dealt, real = [], dartminhash._links
    monkeypatch.setattr(dartminhash, "_links", lambda rows, *a: (dealt.append((rows.count(), rows.select("rep").distinct().count())), real(rows, *a))[1])
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r.class_id for r in dartminhash.near_duplicates(df).collect()}
    assert got == near_classes_of(list(range(len(texts))), texts) and len(dealt) == 2
    assert dealt[1][0] <= 2 * dartminhash.FINE_BANDS * dealt[1][1]


@pytest.mark.parametrize("weighted", [False, True])
def test_signatures_estimate_similarity(weighted):
    rng = np.random.default_rng(3)
    universe = rng.integers(1, 2**63, 400).astype(np.uint64)
    a, b = rng.integers(0, 5, 400) * (rng.random(400) < 0.7), None
    b = np.where(rng.random(400) < 0.2, rng.integers(0, 5, 400), a)
    if not weighted:
        a, b = np.minimum(a, 1), np.minimum(b, 1)
    want = np.minimum(a, b).sum() / np.maximum(a, b).sum()
    pick = lambda w: np.flatnonzero(w)
    element = np.concatenate((universe[pick(a)], universe[pick(b)]))
    owner = np.repeat([0, 1], [len(pick(a)), len(pick(b))])
    sig = dartminhash.signatures(element, owner, np.concatenate((a[pick(a)], b[pick(b)])).astype(float), 2, 2048)
    assert (sig != 0).all() and abs((sig[0] == sig[1]).mean() - want) < 0.05


def test_links_across_blocks():
    sets = [np.arange(10, dtype=np.int64), np.arange(1, 11, dtype=np.int64), np.arange(50, 60, dtype=np.int64)]
    assert dartminhash.links_of([5, 3, 9], sets, 0.8) == [(5, 3)]
    assert dartminhash.links_of([5, 3, 9], sets, 0.8, [0, 0, 1]) == []
    chain = [np.arange(i, i + 10, dtype=np.int64) for i in range(5)]
    assert sorted(dartminhash.links_of([8, 7, 2, 6, 9], chain, 0.8)) == [(6, 2), (7, 2), (8, 2), (9, 2)]


def test_large_groups_are_dealt_in_blocks(docs, rows, monkeypatch):
    whole = sorted(map(tuple, dartminhash.near_duplicates(docs).collect()), key=str)
    monkeypatch.setattr(dartminhash, "GROUP_BYTES", 2000)
    assert sorted(map(tuple, dartminhash.near_duplicates(docs).collect()), key=str) == whole


def _drifting(rng):
    """A chain (each text is like its neighbours only), many copies of its start, pairs less like it, and texts alone."""
    text, out = words(rng, 150, 10_000), []
    for step in range(12):
        out.append(" ".join(text))
        text = text[:]
        text[12 * step] = f"new{step}"
        text[12 * step + 1] = f"more{step}"
    for i in range(40):
        w = out[0].split()
        w[3 * i] = f"copy{i}"
        out.append(" ".join(w))
    for i in range(5):  # candidates that are not alike enough, in twos
        w = out[0].split()
        for j in range(7):
            w[20 * j + i] = f"far{i}.{j}"
        out += [" ".join(w), " ".join([*w[:-1], f"twin{i}"])]
    return out + [" ".join(words(rng, 100, 10_000)) for _ in range(5)]


def test_members_apart_from_the_hub_meet_the_whole_group(spark, monkeypatch):
    texts = _drifting(random.Random(8))
    sets, found = [shingles(t) for t in texts], near_classes_of(list(range(len(texts))), texts)
    root = [found[i] for i in range(len(texts))]
    assert any(len(sets[0] & sets[i]) < 0.8 * len(sets[0] | sets[i]) and root[i] == 0 for i in range(12))
    dealt, real = [], dartminhash._links
    monkeypatch.setattr(dartminhash, "_links", lambda rows, *a: (dealt.append(rows.count()), real(rows, *a))[1])
    for size in (2 << 20, 6000, 600):  # one block, several, about one member each
        monkeypatch.setattr(dartminhash, "GROUP_BYTES", size)
        got = dartminhash.near_duplicates(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)).collect()
        assert {r.doc_id: r.class_id for r in got} == dict(enumerate(root))
    assert dealt[1] <= 3 * dealt[0] and len(dealt) > 3  # blocks cost no row per pair of blocks; some members were apart


def test_alike_copies_are_not_dealt_in_pairs_of_blocks(spark, monkeypatch):
    base, dealt, real = words(random.Random(4), 300, 10_000), [], dartminhash._links
    copies = [(i, " ".join([*base[:i], f"c{i}", *base[i + 1 :]])) for i in range(200)]
    monkeypatch.setattr(dartminhash, "_links", lambda rows, *a: (dealt.append((rows.count(), rows.groupBy("hub").count().count())), real(rows, *a))[1])
    monkeypatch.setattr(dartminhash, "GROUP_BYTES", 24_000)
    got = dartminhash.near_duplicates(spark.createDataFrame(copies, "doc_id long, text string")).collect()
    assert {r.class_id for r in got} == {0} and len(dealt) == 1
    assert dealt[0][0] <= dealt[0][1] * (200 + 20)


def test_members_are_joined_with_their_sizes_once(spark, monkeypatch):
    base, seen = words(random.Random(4), 300, 10_000), []
    copies = [(i, " ".join([*base[:i], f"c{i}", *base[i + 1 :]])) for i in range(60)] + [(60, " ".join([*base[:60], *words(random.Random(5), 60, 10_000), *base[120:]]))]
    monkeypatch.setattr(dartminhash, "GROUP_BYTES", 24_000)
    for name in ("hub_first", "apart", "across"):
        real = getattr(dartminhash, name)
        monkeypatch.setattr(dartminhash, name, lambda members, *a, f=real, n=name: (seen.append((n, members._jdf.queryExecution().optimizedPlan().toString())), f(members, *a))[1])
    got = {r.doc_id: r.class_id for r in dartminhash.near_duplicates(spark.createDataFrame(copies, "doc_id long, text string")).collect()}
    assert got == near_classes_of([i for i, _ in copies], [t for _, t in copies])
    assert {n for n, _ in seen} >= {"hub_first", "apart"} and not [n for n, plan in seen if "Join" in plan]


def _shuffled(spark):
    """Bytes that the session's tasks have written for shuffles so far."""
    sc = spark.sparkContext._jsc.sc()
    sc.listenerBus().waitUntilEmpty(30_000)
    return sc.statusStore().executorList(False).apply(0).totalShuffleWrite()


@pytest.mark.parametrize("limit", [500_000, 0])  # the members' groups are broadcast, or joined by a shuffle of the texts
def test_members_move_as_texts_and_once(spark, monkeypatch, limit):
    rng, texts = random.Random(6), []
    for i in range(300):
        w = words(rng, 600, 100_000)
        texts += [" ".join(w), " ".join([*w[:300], f"new{i}", *w[301:]])]
    docs = written(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3), "docs")
    monkeypatch.setattr(common, "BROADCAST_ROWS", limit)
    kept, before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold"), _shuffled(spark)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        got = {r.doc_id: r.class_id for r in dartminhash.near_duplicates(docs).collect()}
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", kept)
    assert got == {i: i - i % 2 for i in range(600)}
    assert _shuffled(spark) - before < (1.1 if limit else 1.6) * sum(map(len, texts))  # shingles' hashes, joined and dealt, took 2.9


def test_empty_texts_that_repeat_members_ids_link_nothing(spark):
    base = words(random.Random(12), 300, 10_000)
    less = [f"n{i}" if i % 75 < 8 else w for i, w in enumerate(base)]  # enough in common to meet, not to be near copies
    a, b = shingles(" ".join(base)), shingles(" ".join(less))
    assert 0.65 < len(a & b) / len(a | b) < 0.79
    df = spark.createDataFrame([(1, " ".join(base)), (1, ""), (2, " ".join(less)), (2, None)], "doc_id long, text string")
    assert sorted((r.doc_id, r.class_id) for r in dartminhash.near_duplicates(df).collect()) == [(1, 1), (1, 1), (2, 2), (2, 2)]


def test_components(spark):
    rng = random.Random(2)
    pairs = [(i, i + 1) for i in range(60) if i % 20 != 19] + [(rng.randrange(100, 160), rng.randrange(100, 160)) for _ in range(45)] + [(7, 7)]
    root = {}

    def find(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for a, b in pairs:
        if a != b:
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    got = {r.node: r.root for r in graph.components(spark.createDataFrame(pairs, "u long, v long")).collect()}
    assert got == {x: find(x) for x in root}
    assert graph.components(spark.createDataFrame([], "u long, v long")).count() == 0


# ---- substrings ---------------------------------------------------------------------------------------------------------


def test_substring_against_all_windows(docs, rows, empty):
    split = lambda t: re.findall(r"[^\x20\x09-\x0D]+", t or "")
    order = lambda d: (1 << 63) if d is None else d
    first = {}
    for r in rows:
        w = split(r[1])
        for i in range(len(w) - 49):
            k = tuple(w[i : i + 50])
            first[k] = min(first.get(k, 1 << 64), order(r[0]))
    want = []
    for r in rows:
        w = split(r[1])
        gone = [False] * len(w)
        for i in range(len(w) - 49):
            if first[tuple(w[i : i + 50])] < order(r[0]):
                gone[i : i + 50] = [True] * 50
        kept = " ".join(x for x, g in zip(w, gone, strict=True) if not g)
        want.append((r[0], len(w), sum(gone), hashlib.sha256(kept.encode()).hexdigest()))
    assert sum(x[2] for x in want) > 500
    assert sorted(map(tuple, substring.remove_repeats(docs, with_text=False).collect()), key=str) == sorted(want, key=str)
    assert substring.remove_repeats(empty).count() == 0


def test_sliding_argmin():
    v = np.random.default_rng(0).integers(0, 9, 200)
    for k in (1, 2, 7, 43):
        assert substring.sliding_argmin(v, k).tolist() == [max(j for j in range(i, i + k) if v[j] == v[i : i + k].min()) for i in range(len(v) - k + 1)]


# ---- mixing ------------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("options", [{}, {"weights": {"a": 3.0, "b": 1.0}, "block": 2, "period": 10}, {"weights": {}, "block": 1, "period": 7}])
def test_mixing_windows_and_deviation(spark, docs, rows, empty, options):
    got = mixing.mix(docs, **options)
    assert got.columns == [*docs.columns, "__mix"]
    m = [r.m for r in got.select(F.col("__mix").alias("m")).collect()]
    block = options.get("block", mixing.BLOCK)
    slots = sorted({(x.slot, x.source, x.block, x.release, x.deadline) for x in m})
    assert len(m) == len(rows) and [s[0] for s in slots] == list(range(len(slots)))
    assert all(s[3] <= s[0] < s[4] for s in slots) and len({x.position for x in m}) == len(m)
    assert max(collections.Counter((x.source, x.block) for x in m).values()) <= block
    src = {s.name: s for s in mixing.source_table(docs, options.get("weights"), block, options.get("period", mixing.PERIOD), mixing.POWER).collect()}
    total = sum(s.quota for s in src.values())
    full = min(s.blocks // s.quota for s in src.values()) * total
    seen = collections.Counter()
    for at, name, *_ in slots[:full]:
        seen[name] += 1
        assert all(abs(seen[n] - (at + 1) * s.quota / total) < 1 for n, s in src.items())
    ordered = mixing.mixed_order(docs, **options)
    assert ordered.columns == docs.columns and ordered.count() == len(rows)
    assert mixing.mix(empty, **options).count() == 0
    plan = got._jdf.queryExecution().toString()
    assert not re.search("Python|Pandas|Arrow", plan)


# ---- carried columns -------------------------------------------------------------------------------------------------------------


CLASHES = ["__name", "__rn", "__k", "__key", "__digest", "__top", "__mix", "__salt", "row", "c0", "name", "tie", "a.b", "with `tick`", "key", "digest", "doc"]


def test_columns_of_any_name_are_carried(spark, sf):
    import corpus_pipeline as p

    rng = random.Random(1)
    base = [(i, t, "en", rng.choice(["x", "y", None]), 1, *(f"{i}.{n}" for n in CLASHES)) for i, t in enumerate(["one text", "ONE text", None, "", "two words here", "a b c d e f g"] * 4)]
    from pyspark.sql import types as T

    schema = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("source", T.StringType()), T.StructField("n_chars", T.IntegerType()), *(T.StructField(n, T.StringType()) for n in CLASHES)])
    docs = spark.createDataFrame(base, schema)
    model = toxicity.train(spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet"))
    for run in (cuckoo.drop_exact_duplicates, dartminhash.drop_near_duplicates, mixing.mixed_order, mixing.mix, lambda d: toxicity.drop_toxic(d, model)):
        got = run(docs)
        assert got.columns[: len(docs.columns)] == docs.columns
        rows = got.collect()
        assert rows and all(tuple(r)[5 : 5 + len(CLASHES)] == tuple(f"{r[0]}.{n}" for n in CLASHES) for r in rows)
    assert mixing.mix(docs).columns[-1] == "__mix_" and p.STAGES[3][1](spark, docs, sf).columns == docs.columns


def test_mixing_is_the_same_for_any_partitioning(spark):
    rows = [(i % 50 if i % 7 else None, f"text {i}", "abc"[i % 3]) for i in range(300)]
    got = []
    for parts in (1, 5):
        df = spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(parts)
        got.append(sorted((r["__mix"].position, r.doc_id, r.text) for r in mixing.mix(df).collect()))
    assert got[0] == got[1]


def test_schedule_joined_by_shuffle(docs, monkeypatch):
    whole = sorted(map(str, mixing.mix(docs).collect()))
    monkeypatch.setattr(mixing, "BROADCAST_SLOTS", 0)
    assert sorted(map(str, mixing.mix(docs).collect())) == whole


def test_schedule_against_plain_edf(spark):
    """An independent slot-by-slot earliest-deadline-first run over all periods."""
    rng = random.Random(2)
    counts = {"a": 41, "b": 17, "c": 5, "d": 1}
    rows = [(i, s) for i, s in enumerate(s for s, n in counts.items() for _ in range(n))]
    rng.shuffle(rows)
    weights, period = {"a": 4.0, "b": 2.0, "c": 3.0, "d": 1.0}, 10
    quota = {s: max(1, round(w / 10 * period)) for s, w in weights.items()}
    want, m = [], 0
    while any(n > m * quota[s] for s, n in counts.items()):
        c = {s: min(quota[s], max(0, n - m * quota[s])) for s, n in counts.items()}
        length, nxt, base = sum(c.values()), dict.fromkeys(c, 0), len(want)
        for t in range(length):
            ready = [(-(-(nxt[s] + 1) * length // c[s]), s) for s in sorted(c) if nxt[s] < c[s] and nxt[s] * length // c[s] <= t]
            _, s = min(ready)
            want.append((base + t, s, m * quota[s] + nxt[s]))
            nxt[s] += 1
        m += 1
    got = mixing.mix(spark.createDataFrame(rows, "doc_id long, source string"), weights, block=1, period=period).collect()
    assert sorted((r["__mix"].slot, r["__mix"].source, r["__mix"].block) for r in got) == want


@pytest.mark.parametrize("lookup", [1 << 16, 4])
def test_mixing_more_sources_than_slots_of_a_period(spark, monkeypatch, lookup):
    """Two large sources and 1,500 of one block per period, of many sizes: every slot is used, in its window, with a deviation under one block."""
    monkeypatch.setattr(mixing, "LOOKUP", lookup)
    rng = random.Random(6)
    counts = {f"s{i}": rng.choice([1, 1, 1, 2, 3, 5, 30]) for i in range(1500)} | {"big": 900, "large": 260}
    rows = [(i, s) for i, s in enumerate(s for s, n in counts.items() for _ in range(n))]
    weights = {"big": 30.0, "large": 10.0}
    got = [r["__mix"] for r in mixing.mix(spark.createDataFrame(rows, "doc_id long, source string"), weights, block=1, period=40).collect()]
    slots = sorted((x.slot, x.source, x.block, x.release, x.deadline) for x in got)
    assert [x[0] for x in slots] == list(range(len(rows))) and all(x[3] <= x[0] < x[4] for x in slots)
    assert len({(x[1], x[2]) for x in slots}) == len(rows)
    quota = {s: {"big": 30, "large": 10}.get(s, 1) for s in counts}
    first = sum(min(quota[s], n) for s, n in counts.items())
    seen = collections.Counter()
    for at, name, *_ in slots[:first]:
        seen[name] += 1
        assert all(abs(seen[s] - (at + 1) * quota[s] / first) < 1 for s in ("big", "large", "s0", "s1"))
    assert all(seen[s] == min(quota[s], n) for s, n in counts.items())


# ---- language, toxicity ----------------------------------------------------------------------------------------------------------


def test_language_mixture(spark, sf, empty):
    docs = spark.read.parquet(f"{sf}/../sf0.01/documents.parquet")
    model = langid.train(docs)
    got = langid.identify(docs, model).join(docs.select("doc_id", "lang"), "doc_id").collect()
    held = [r for r in got if r.held_out]
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in got)
    assert sum(r.lang == r.lang_pred for r in held) / len(held) > 0.97
    lang, score, sets = model.predict([b"", b"123 ... !!", "§ ½".encode()])
    assert lang == ["und"] * 3 and score.tolist() == [0, 0, 0] and sets == [[], [], []]
    text = {r.lang: r.text for r in docs.where("length(text) > 3000").collect()}
    best, size = model.mixtures([(text["de"][:2000] + " " + text["fr"][:2000]).encode()])
    assert size[0] >= 2 and {model.names[i] for i in np.argsort(-best[0])[:2]} == {"de", "fr"}
    none = langid.train(empty)
    assert langid.identify(empty, none).count() == 0 and none.predict([b"some words"])[0] == ["und"]


def test_toxicity(spark, sf, docs, rows, empty):
    big, labels = spark.read.parquet(f"{sf}/../sf0.1/documents.parquet"), spark.read.parquet(f"{sf}/../sf0.1/labels.parquet")
    model = toxicity.train(big, labels)
    got = [r for r in toxicity.score(big, model).join(labels.select("doc_id", "toxic"), "doc_id").collect() if r.held_out]
    insults = {r.doc_id for r in big.where("lower(text) rlike '(idiot|moron|stupid|pathetic|worthless|scum)'").select("doc_id").collect()}
    assert all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.3) for r in got)
    marked = [r for r in got if r.doc_id in insults and r.toxic]
    clean = [r for r in got if not r.toxic]
    assert sum(r.predicted for r in marked) / len(marked) > 0.7 and sum(r.predicted for r in clean) / len(clean) < 0.05
    same = toxicity.train(big, labels)
    assert model.score([b"you idiot", b"", b"plain words here"]).tolist() == same.score([b"you idiot", b"", b"plain words here"]).tolist()
    assert toxicity.score(docs, model).count() == len(rows)
    kept = toxicity.drop_toxic(docs, model)
    assert kept.columns == docs.columns
    blank = toxicity.train(empty, spark.createDataFrame([], "doc_id long, toxic int"))
    assert blank.score([b"x"]).tolist() == [0.0] and toxicity.score(empty, blank).count() == 0


def test_toxicity_is_the_same_for_any_partitioning(spark, sf):
    docs, labels = spark.read.parquet(f"{sf}/../sf0.01/documents.parquet"), spark.read.parquet(f"{sf}/../sf0.01/labels.parquet")
    texts = [r.text.encode() for r in docs.limit(80).collect()] + [b"", b"you idiot"]
    models = [toxicity.train(d, m) for d, m in ((docs, labels), (docs.repartition(7), labels.repartition(3)), (docs.orderBy("source").coalesce(1), labels.orderBy(F.desc("doc_id"))))]
    assert len(models[0].lexicon.keys) > 3 and len({m.lexicon.keys.tobytes() + m.lexicon.odds.tobytes() for m in models}) == 1
    assert len({m.score(texts).tobytes() for m in models}) == 1


def test_toxicity_sample_is_bounded_when_ids_repeat(spark, sf):
    docs, labels = spark.read.parquet(f"{sf}/../sf0.01/documents.parquet"), spark.read.parquet(f"{sf}/../sf0.01/labels.parquet")
    hot = docs.where("doc_id = 1").select("doc_id", F.explode(F.sequence(F.lit(1), F.lit(3000))).alias("n"), "text")
    many = docs.select("doc_id", "text").unionByName(hot.select("doc_id", "text"))
    a, b = toxicity.train(docs, labels), toxicity.train(many, labels)
    assert a.prior == b.prior and a.score([b"you idiot", b"plain words"]).tolist() == b.score([b"you idiot", b"plain words"]).tolist()


def test_toxicity_features_by_hand():
    """The dense features of one text at a time, in plain Python."""
    entries = {"scum": 2.0, "idiot": 1.5, "worthless": 3.0}
    w = toxicity.Words([" ".join(entries).encode()])
    keys = toxicity._keys(w, w.data, 0)
    order = np.argsort(keys)
    lexicon = toxicity.Lexicon(keys[order], np.asarray(list(entries.values()))[order])
    second = toxicity._second_person()
    rng = random.Random(5)
    parts = ["scum", "Idiot", "WORTHLESS", "sc0m", "1diot", "w0rthless", "you", "YOU", "dich", "plain", "Word", "été", "42", "!!", "a@b", "ok.", "#tag"]
    texts = ["", "!!!", *(" ".join(rng.choice(parts) for _ in range(rng.randrange(1, 140))) for _ in range(60))]
    got = toxicity.features([t.encode() for t in texts], lexicon, second)
    masks = "".join(toxicity.DISGUISE)
    for t, row in zip(texts, got, strict=True):
        f = dict(zip(toxicity.NAMES, row, strict=True))
        plain = re.findall(r"[A-Za-z\x80-\U0010ffff]+", t)
        masked = re.findall(rf"[A-Za-z\x80-\U0010ffff{re.escape(masks)}]+", t)
        ascii_low = [low(x) for x in plain]
        hit = [x in entries for x in ascii_low]
        odd = [m for m in masked if any(c in masks for c in m) and any(c not in masks for c in m) and m[-1] not in masks]
        unmask = ["".join(toxicity.DISGUISE.get(c, c) for c in low(m)) for m in odd]
        n, size = max(1, len(plain)), max(1, len(t.encode()))
        near = [i for i, x in enumerate(ascii_low) if x in toxicity.SECOND_PERSON.split() and any(hit[max(0, i - 5) : i + 6])]
        want = {
            "density": 1000 * sum(hit) / n, "hits": np.log1p(sum(hit)), "kinds": np.log1p(len({x for x, h in zip(ascii_low, hit, strict=True) if h})), "disguised": np.log1p(sum(u in entries for u in unmask)),
            "stretch": max([0, *(sum(hit[i : i + 50]) for i in range(len(hit)))]), "log_odds": sum(entries.get(x, 0) for x in ascii_low) / n**0.5, "second_person": 1000 * len(near) / n,
            "capitals": len(re.findall("[A-Z]", t)) / size, "shouted": sum(len(x) > 1 and bool(re.fullmatch("[A-Z]+", x)) for x in plain) / n, "calls": len(re.findall("[!?]", t)) / size,
            "digits": len(re.findall("[0-9]", t)) / size, "obfuscated": len(odd) / n, "length": np.log1p(len(plain)),
        }
        assert all(abs(f[k] - v) < 1e-9 for k, v in want.items()), (t, {k: (f[k], v) for k, v in want.items() if abs(f[k] - v) >= 1e-9})


def test_first_tree_against_all_splits():
    """The root split of the first tree is the best of all features and cuts, and its leaves are Newton steps."""
    rng = np.random.default_rng(4)
    x = rng.integers(0, 12, (200, 4)).astype(float)
    y = ((x[:, 2] > 6) ^ (rng.random(200) < 0.1)).astype(float)
    t = toxicity.Trees(rounds=1, depth=1, rate=1.0).fit(x, y)
    p = y.mean()
    g, h = y - p, np.full(200, p * (1 - p))
    gain = lambda m: g[m].sum() ** 2 / (h[m].sum() + 1)
    best = max((gain(x[:, j] <= c) + gain(x[:, j] > c), -j, -c) for j in range(4) for c in np.unique(x[:, j])[:-1] if min((x[:, j] <= c).sum(), (x[:, j] > c).sum()) >= t.least)
    (feat, cut), value = t.trees[0][0][0], t.trees[0][1]
    assert (feat[0], cut[0]) == (-best[1], -best[2])
    left = x[:, feat[0]] <= cut[0]
    assert np.allclose(value, [g[left].sum() / (h[left].sum() + 1), g[~left].sum() / (h[~left].sum() + 1)])
    margin = t.margin(x)
    assert np.allclose(margin, t.base + np.where(left, value[0], value[1]))


def test_isotonic_and_trees():
    x, y = toxicity.isotonic(np.array([1.0, 2, 3, 4, 5, 5]), np.array([0.0, 1, 0, 1, 1, 0]))
    assert (np.diff(y) >= 0).all() and (np.diff(x) >= 0).all() and np.interp(2.5, x, y) == 0.5
    rng = np.random.default_rng(1)
    data = rng.random((600, 3))
    label = ((data[:, 0] > 0.6) ^ (data[:, 1] > 0.5)).astype(float)
    assert ((toxicity.Trees().fit(data, label).margin(data) > 0) == label).mean() > 0.97


def test_language_mixture_against_plain_em(spark, sf):
    """Counts, likelihoods, EM and the growing set, one text and one n-gram at a time."""
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    model = langid.train(docs)
    counts = collections.defaultdict(lambda: np.zeros(langid.BUCKETS))
    for r in docs.collect():
        if r.lang is not None and r.text is not None and zlib.crc32(str(r.doc_id).encode()) % 5:
            _, bucket, count = langid.grams([r.text.encode()])
            np.add.at(counts[r.lang], bucket, count)
    like = np.stack([(counts[x] + 0.5) / (counts[x].sum() + 0.5 * langid.BUCKETS) for x in sorted(counts)], 1)
    assert model.names == sorted(counts) and np.allclose(model.likelihood, like, rtol=1e-5)
    texts = [r.text.encode()[:1500] for r in docs.limit(25).collect()]
    texts += [texts[0][:700] + b" " + texts[i][:700] for i in range(1, 12)] + [b"", b"x", b"\xc3\xa9"]
    best, size = model.mixtures(texts)
    for i, t in enumerate(texts):  # a text's n-grams are its own
        assert [x.tolist() for x in langid.grams([t])[1:]] == [x[langid.grams(texts)[0] == i].tolist() for x in langid.grams(texts)[1:]]
    for i, t in enumerate(texts):
        _, bucket, count = langid.grams([t])
        if not len(bucket):
            assert size[i] == 0
            continue

        def em(pi, rounds):
            for _ in range(rounds):
                new = np.zeros(len(pi))
                for b, c in zip(bucket, count, strict=True):
                    r = pi * model.likelihood[b]
                    new += c * r / r.sum()
                pi = new / count.sum()
            return pi, sum(c * np.log((pi * model.likelihood[b]).sum()) for b, c in zip(bucket, count, strict=True))

        k = len(model.names)
        full, _ = em(np.full(k, 1 / k), langid.ROUNDS)
        order, n, score = np.argsort(-full), count.sum() / langid.OVERLAP, np.inf
        for s in range(1, k + 1):
            pi = np.where(np.isin(np.arange(k), order[:s]), np.maximum(full, 1e-6), 0)
            pi, ll = em(pi / pi.sum(), 2 if s > 1 else 0)
            bic = -2 * ll / langid.OVERLAP + langid.PENALTY * (s - 1) * np.log(max(n, 2))
            if bic >= score:
                break
            score, want, chosen = bic, pi, s
        assert chosen == size[i] and np.allclose(best[i], want, atol=2e-3)


# ---- html ----------------------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize(
    "page, text",
    [
        (None, ""),
        ("", ""),
        ("just text", "just text"),
        ("<body><nav><a>menu</a></nav><article><h1>T &amp; U</h1><p><b>a\n  b<br>c<p>d</p><aside>x</aside></article><footer>f</footer>", "T & U\n\na b c\n\nd"),
        ("<html><head><title>t</title><style>p{}</style></head><body><div class='ad big'>buy</div><p>one</p>two<script>x='</p>'</script><div id=cookie-notice>ok</div></body></html>", "one\n\ntwo"),
        ("<main><header>h</header><p>kept</p></main><div class=comments><p>no</p></div>", "h\n\nkept"),
        ("<header>site</header><p>x &lt;y&gt; &#233;</p><form><p>q</p></form><!-- <p>c</p> -->", "x <y> é"),
        ("<article><p>a</p><article class=comment><p>reader</p></article></article><article><p>b</p></article>", "a\n\nb"),
        ("<article><p>a</p><div class='related-work'><p>b</p></div><div class='search-results'>c</div><p><label>d</label> e</p><div class='site-footer'>f</div><div id=commentList>g</div></article>", "a\n\nb\n\nc\n\nd e"),
        ("<label>Menu</label><div class='ad1'>x</div><div class='adroit'>y</div>", "y"),
        ("<ul><li>1<li>2</ul><table><tr><td>c<td>d</table>", "1\n\n2\n\nc\n\nd"),
    ],
)
def test_main_text(page, text):
    assert sitetext.main_text(page or "") == text


def test_templates(spark):
    boiler = "<div class='box'><p>Our site, our rules</p></div>"
    rows = [(i, f"http://h.example/{i}", f"<body>{boiler}<div><p>story {i}</p></div></body>") for i in range(20)]
    rows += [(100 + i, f"http://other.example/{i}", f"<body>{boiler}<div><p>tale {i}</p></div></body>") for i in range(3)] + [(200, None, None), (0, rows[0][1], rows[0][2])]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("host", F.lit("clash"))
    got = {r.page_id: r for r in sitetext.extract(pages).collect()}
    assert got[5].text == "story 5" and got[101].text == "Our site, our rules\n\ntale 1"
    assert got[200].text == "" and all(r.n_chars == len(r.text) for r in got.values()) and sitetext.extract(pages).count() == len(rows)
    same = spark.createDataFrame([(i, "http://h/x", "<article><p>shared</p></article>") for i in range(15)], "page_id long, url string, html string")
    assert {r.text for r in sitetext.extract(same).collect()} == {"shared"}
    assert sitetext.extract(same.limit(0)).count() == 0


def _furnished():
    """Pages of two hosts whose furniture bears no telling name, inside and outside of articles; one host's pages are copies of each other."""
    out = []
    for i in range(24):
        promo = "<div><span>More</span> from us this week</div>" if i % 8 else ""
        out.append((i, f"https://A.example/{i}", f"<body><div><p>Top line</p></div><article><h1>T{i}</h1><p>Story number {i} with words.</p>{promo}<p>The same closing words.</p></article><section><p>Bottom line</p></section></body>"))
        out.append((100 + i, f"https://b.example/{i}", f"<body><div>Head of b</div><div><p>tale {i}</p></div></body>"))
        out.append((200 + i, "https://c.example/x", "<article><div><p>all alike</p></div></article>"))
    return out


def test_template_deletion_alone_changes_pages(spark, monkeypatch):
    rows = _furnished()
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3)
    got = {r.page_id: r.text for r in sitetext.extract(pages).collect()}
    plain = {i: sitetext.main_text(h) for i, _, h in rows}
    for i in range(24):
        assert got[i] == f"T{i}\n\nStory number {i} with words.\n\nThe same closing words."
        assert got[100 + i] == f"tale {i}" and got[200 + i] == "all alike" == plain[200 + i]
    assert sum(got[i] != plain[i] for i in range(24)) == 21 and all(got[100 + i] != plain[100 + i] for i in range(24))
    monkeypatch.setattr(sitetext, "BROADCAST_HASHES", 0)
    assert {r.page_id: r.text for r in sitetext.extract(pages).collect()} == got


def test_templates_against_plain_counts(spark):
    """Subtrees written out as text and counted per host in plain Python."""
    rows = _furnished()

    def shown(e):
        return f"{e.tag}|{e.key}(" + ",".join(shown(k) if isinstance(k, sitetext.Element) else "'" + " ".join(k.split()) for k in e.kids if isinstance(k, sitetext.Element) or k.split()) + ")"

    def holds(e):
        return bool(e.kind) or any(holds(k) for k in e.kids if isinstance(k, sitetext.Element))

    def visit(e, within, found):
        if not holds(e) and (e.tag in sitetext.WRAPS if within else e.tag not in sitetext._NEVER):
            found.add((shown(e), within))
        for k in e.kids:
            if isinstance(k, sitetext.Element):
                visit(k, within or bool(e.kind), found)
        return found

    pages, counts = collections.Counter(), collections.Counter()
    for _, url, source in rows:
        host = url.lower().split("/")[2]
        pages[host] += 1
        counts.update((host, *x) for x in visit(sitetext.parse(source), False, set()))
    want = collections.Counter((h, w) for (h, _, w), n in counts.items() if n >= 10 and n >= pages[h] * (0.5 if w else 0.1))
    df = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3)
    got = collections.Counter((r.host, t.within) for r in sitetext.templates(df).collect() for t in r.template)
    assert got == want and len(got) == 4


# ---- token output ---------------------------------------------------------------------------------------------------------------------


TEXTS = ["", None, " ", "  a  b ", "Hello  world\n\tx é ﬁ Å ½", "▁a", "<s> </s> <unk> <0x41>", "日本語 😀", " " * 3000 + "x", "ab" * 300, "a<|endoftext|>b", "it's we'll 12²3 _c", "trail ", "\n\n b\n"]


def random_texts(n):
    rng = random.Random(4)
    return ["".join(rng.choice("abcdefghino  rst'eéö.,;!\n▁日😀_01²<|>") for _ in range(rng.randrange(60))) for _ in range(n)]


def test_pieces_equal_the_library(spark, sf, docs, rows, empty):
    import sentencepiece

    path = tokenizer_path("piece_bpe_32k.model")
    lib, model = sentencepiece.SentencePieceProcessor(model_file=path), pieces.PieceModel.of(path)
    texts = TEXTS + random_texts(1500) + [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").limit(60).collect()]
    for t in texts:
        ids = lib.encode(t or "", add_eos=True)
        assert model.encode(t or "") == ids and model.decode(ids) == lib.decode(ids)
    got = sorted(map(tuple, pieces.encode_digests(docs, path).collect()), key=str)
    sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
    want = [(r[0], len(ids), sha(" ".join(map(str, ids))), sha(lib.decode(ids))) for r in rows for ids in [lib.encode(r[1] or "", add_eos=True)]]
    assert got == sorted(want, key=str) and pieces.encode_digests(empty, path).count() == 0
    assert {r.decoded for r in pieces.encode_documents(docs, path).collect()} == {lib.decode(lib.encode(r[1] or "")) for r in rows}


def test_pieces_memory_is_only_memory(monkeypatch):
    model = pieces.PieceModel.of(tokenizer_path("piece_bpe_32k.model"))
    texts = random_texts(200)
    want = [model.encode(t) for t in texts]
    monkeypatch.setattr(pieces, "REMEMBERED", 5)
    assert [model.encode(t) for t in texts] == want


def test_wavelet_shards_round_trip(docs, rows, empty):
    from tokenizers import Tokenizer

    path = tokenizer_path("byte_bpe_50k.json")
    lib, enc = Tokenizer.from_file(path), wavelet.ByteEncoder.of(path)
    texts = [t or "" for t in TEXTS] + random_texts(1500)
    marks = ["'s", "'re", "''", "'", "s", " ", "  ", "\n", "\t", "é", "—", "1", "_", "'ll", "l"]
    rng = random.Random(6)
    texts += ["".join(rng.choice(marks) for _ in range(rng.randrange(25))) for _ in range(4000)]
    texts += [" ".join(texts) + "x  " * 400_000, " ".join(words(rng, 250_000, 10**6)), "日" + "a b" * 500_000]
    ids, count = enc.encode([t.encode() for t in texts])
    for t, x in zip(texts, np.split(ids, np.cumsum(count)[:-1]), strict=True):
        assert x.tolist() == lib.encode(t, add_special_tokens=False).ids
    got = wavelet.read_documents(wavelet.write_shards(docs, path, shard_tokens=700)).orderBy("start").collect()
    start, want = 0, []
    for r in sorted(rows, key=lambda r: -1 if r[0] is None else r[0]):
        ids = np.asarray([*lib.encode(r[1] or "", add_special_tokens=False).ids, 0], "<u4")
        want.append((r[0], start, len(ids), zlib.crc32(ids)))
        start += len(ids)
    assert list(map(tuple, got)) == want
    assert wavelet.read_documents(wavelet.write_shards(empty, path)).count() == 0


def test_wavelet_order_of_repeated_and_null_ids(spark):
    path = tokenizer_path("byte_bpe_50k.json")
    rows = [(1, f"text {i} " * (i % 5 + 1)) for i in range(40)] + [(None, f"none {i}") for i in range(40)] + [(0, "x"), (2, None)]
    got = []
    for parts in (1, 3, 7):
        df = spark.createDataFrame(random.Random(parts).sample(rows, len(rows)), "doc_id long, text string").repartition(parts)
        got.append([tuple(r) for r in wavelet.read_documents(wavelet.write_shards(df, path)).orderBy("start").collect()])
    assert got[0] == got[1] == got[2] and len(got[0]) == len(rows)
    assert [r[0] for r in got[0]] == sorted((r[0] for r in rows), key=lambda d: -1 if d is None else d)


def test_memory_of_pretokens_is_only_memory(monkeypatch):
    enc = wavelet.ByteEncoder(tokenizer_path("byte_bpe_50k.json"))
    texts = [t.encode() for t in random_texts(300)]
    want = [enc.encode([t])[0].tolist() for t in texts]
    monkeypatch.setattr(wavelet, "REMEMBERED", 5)
    monkeypatch.setattr(wavelet, "STEP_BYTES", 100)
    enc.memory = wavelet.Memory(4)
    assert [enc.encode([t])[0].tolist() for t in texts] == want


@pytest.mark.parametrize("n, top", [(0, 1), (1, 1), (513, 2), (5000, 60000), (700, 1 << 20)])
def test_wavelet_matrix(n, top):
    x = np.random.default_rng(n).integers(0, top, n)
    x[::3] = 0
    m = wavelet.WaveletMatrix.from_bytes(wavelet.WaveletMatrix.build(x).to_bytes())
    assert m.decode().tolist() == x.tolist()
    for i in range(0, n, 97):
        assert m.access(i) == x[i] and m.rank(int(x[i]), i) == (x[:i] == x[i]).sum()
    assert m.count(0) == (x == 0).sum() and m.count(1 << 22) == 0
    at = np.flatnonzero(x == 0)
    assert [m.select(0, k) for k in range(0, len(at), 50)] == at[::50].tolist() and m.select(0, len(at)) == -1
    for v in {int(v) for v in x[:: max(1, n // 20)]}:
        assert m.occurrences(v) == np.flatnonzero(x == v).tolist()


# ---- audio -------------------------------------------------------------------------------------------------------------------------------


def tune(seed, notes=90):
    rng = np.random.default_rng(seed)
    pitch = 220 * 2 ** (rng.integers(0, 25, notes) / 12)
    return (8000 * np.sin(np.cumsum(np.repeat(2 * np.pi * pitch / chroma.RATE, chroma.HOP)))).astype("<i2")


def test_audio_classes_against_all_pairs(spark):
    rng = np.random.default_rng(9)
    a, b = tune(1), tune(2)
    noisy = (a + rng.normal(0, 150, len(a))).astype("<i2")
    wav = b"RIFF\0\0\0\0WAVEfmt " + b"\0" * 20 + b"data" + (len(b) * 2).to_bytes(4, "little") + b.tobytes()
    media = {0: a, 1: noisy, 2: a[20 * chroma.HOP :], 3: b, 5: tune(3), 6: a}
    rows = [(k, v.tobytes()) for k, v in media.items()] + [(4, wav), (7, None), (8, b"\0\1"), (6, a.tobytes()), (None, a.tobytes())]
    df = spark.createDataFrame(rows, "id long, audio binary").withColumn("rep", F.lit(1))
    got = chroma.recording_classes(df, "id", "audio").collect()
    assert len(got) == len(rows)
    cls = {r.id: r.class_id for r in got if r.id is not None}
    assert cls == {0: 0, 1: 0, 2: 0, 6: 0, 3: 3, 4: 3, 5: 5, 7: 7, 8: 8}
    prints = {k: chroma.fingerprint(v) for k, v in media.items()}
    best = lambda x, y: min((chroma.bit_error(prints[x], prints[y], o)[0] for o in range(-60, 61) if chroma.bit_error(prints[x], prints[y], o)[1] >= 16), default=1)
    assert best(0, 2) < 0.1 and best(0, 1) <= 0.2 and best(0, 3) > 0.2 and best(3, 5) > 0.2
    assert chroma.recording_classes(df.limit(0), "id", "audio").count() == 0


def test_audio_blocks_meet_the_hub_first(spark, monkeypatch):
    """Small blocks give the classes of one block, and recordings alike are dealt about once each."""
    rng = np.random.default_rng(4)
    base = [tune(s) for s in (1, 2)]
    joined = np.concatenate([base[0][: 60 * chroma.HOP], base[1][: 60 * chroma.HOP]])  # shares seeds with both
    media = [(b + rng.normal(0, 60, len(b))).astype("<i2") for b in base for _ in range(25)] + [joined, tune(3), np.concatenate([tune(8, 40), base[0][: 30 * chroma.HOP]])]
    df = spark.createDataFrame([(i, m.tobytes()) for i, m in enumerate(media)], "id long, audio binary")
    got, rows = [], []
    links = chroma._links
    monkeypatch.setattr(chroma, "_links", lambda dealt, *a: (rows.append(dealt.groupBy("hub").count().agg(F.max("count")).first()[0]), links(dealt, *a))[1])
    for unit, cells in ((1 << 20, 1 << 22), (1200, 1 << 22), (1200, 0)):
        monkeypatch.setattr(chroma, "GROUP_BYTES", unit)
        monkeypatch.setattr(chroma, "GRID_CELLS", cells)  # not passed on to workers that already run; group_links is compared below
        got.append(sorted((r.id, r.class_id) for r in chroma.recording_classes(df, "id", "audio").collect()))
    assert got[0] == got[1] == got[2] and len({c for _, c in got[0]}) < 8
    assert max(rows) < 6 * len(media)
    prints, shift = [chroma.fingerprint(m) for m in media[:6] + media[-3:]], [0, 0, 3, 0, 0, 0, 1, 0, 5]
    dense = chroma.group_links(list(range(9)), shift, prints, 0.3, 16)
    monkeypatch.setattr(chroma, "GRID_CELLS", 1 << 22)
    assert dense and chroma.group_links(list(range(9)), shift, prints, 0.3, 16) == dense
    monkeypatch.setattr(chroma, "FRAMES", 7)
    assert all(np.bitwise_count(chroma.fingerprint(m) ^ p).sum() <= 2 for m, p in zip(media, prints[:6], strict=False))


# ---- pipeline -----------------------------------------------------------------------------------------------------------------------------


def test_pipeline_stages(spark, sf):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    assert [n for n, _ in p.STAGES] == ["toxicity", "exact_dedup", "near_dedup", "mixing", "encoding"]
    seen, now = {}, docs
    for name, stage in p.STAGES:
        out = stage(spark, now, sf)
        if name != "encoding":
            assert out.columns == docs.columns
        now = written(out, f"test-{name}")
        seen[name] = {r.doc_id for r in now.collect()}
        if name == "mixing":
            order = {r["__mix"].position: r.doc_id for r in mixing.mix(now).collect()}
    texts = {r.doc_id: r.text for r in docs.collect()}
    assert len({low(texts[i]) for i in seen["exact_dedup"]}) == len(seen["exact_dedup"]) == len({low(texts[i]) for i in seen["toxicity"]})
    assert seen["near_dedup"] <= seen["exact_dedup"] and seen["mixing"] == seen["near_dedup"] == seen["encoding"]
    assert [r.doc_id for r in now.orderBy("position").collect()] == [order[k] for k in sorted(order)]  # the mixture reaches the result
    assert [r.position for r in now.orderBy("position").collect()] == list(range(len(order)))
    scores = {r.doc_id: r.score for r in toxicity.score(docs, toxicity.train(docs, spark.read.parquet(f"{sf}/labels.parquet"))).collect()}
    assert seen["toxicity"] == {i for i, x in scores.items() if x < toxicity.THRESHOLD}
    left = [i for i in texts if i in seen["exact_dedup"]]
    assert seen["near_dedup"] == set(near_classes_of(left, [texts[i] for i in left]).values())
    assert {r.doc_id for r in p.run(spark, sf).collect()} == seen["encoding"]


def test_templates_beyond_the_broadcast_bound(spark, monkeypatch):
    rows = [(i, f"http://h.example/{i}", f"<body><div><p>rules of the site</p></div><div><p>story {i}</p></div></body>") for i in range(30)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    whole = sorted(map(tuple, sitetext.extract(pages).collect()))
    monkeypatch.setattr(sitetext, "BROADCAST_HASHES", 0)
    assert sorted(map(tuple, sitetext.extract(pages).collect())) == whole and whole[3][2] == "story 3"
