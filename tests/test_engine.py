"""Golden values, services, strategies against brute force, adapters, validation, streaming."""

import os
import random

import pytest
from pyspark.sql import functions as F

from conceptsim.operators import hierarchy as H
from conceptsim.operators import information as I
from conceptsim.operators import topk
from conceptsim.operators.access import Kb, load_ontology, register_adapter
from conceptsim.operators.service import Engine, as_text
from conceptsim.plans import workloads as W
from conceptsim.sources.edge_list import edge_list
from conceptsim.streaming import activity as stream

GOLDEN = {  # sf0.01: conceptual, inverse path, edge, resnik, lin
    ("geo", "nation:0"): (1, 1, 1, 6.635624, 1),
    ("geo", "nation:5"): (0.75, 1 / 3, 0.833333, 4.240940, 0.627612),
    ("geo", "nation:1"): (0.5, 0.2, 0.666667, 1.822064, 0.275099),
    ("catalog", "part:0"): (0.25, 0.142857, 0.5, 0, 0),
    ("web", "page:3"): (0.181818, 0.1, 0.25, 0, 0),
    ("corpus", "doc:1"): (0.222222, 0.125, 0.416667, 0, 0),
}


def test_golden_values(spark):
    e = W.engine_of(spark, "/root/testdata/sf0.01")
    rows = e.similarity_to(("geo", "nation:0"), list(W.FIVE_MEASURES), list(GOLDEN), wide=True).collect()
    got = {(r.ontology, r.concept): (r.conceptual, r.inverse_path, r.edge, r.resnik, r.lin) for r in rows}
    assert got.keys() == GOLDEN.keys()
    for k, want in GOLDEN.items():
        assert got[k] == pytest.approx(want, abs=2e-6)


@pytest.fixture(scope="module")
def engine(spark, sf):
    return W.engine_of(spark, sf)


def test_services(engine):
    assert engine.similarity_value(("geo", "nation:0"), ("geo", "nation:5"), "conceptual") == pytest.approx(0.75)
    assert engine.similarity_value("nation:0", "nation:5", "inverse_path") > engine.similarity_value("nation:0", "nation:1", "inverse_path")
    top = engine.most_similar("nation:0", 3, ["lin", "conceptual"]).collect()
    assert len(top) == 6 and {r["rank"] for r in top} == {1, 2, 3}
    assert engine.most_similar("nation:0", 50, "lin", concepts=["nation:5", "nation:5", "nation:1"]).count() == 2
    assert engine.most_similar("nation:0", 1, "lin", include_self=True).first().concept == "nation:0"
    low = engine.most_dissimilar("nation:0", 4, "resnik").collect()
    assert all(r.similarity == 0 for r in low)
    for bad in (lambda: engine.most_similar("nation:0", 0, "lin"), lambda: engine.targets([("geo", "nation:0")], ("geo", "region:0"))):
        with pytest.raises(ValueError):
            bad()
    with pytest.raises(KeyError):
        engine.similarity("nowhere", "nation:0", "lin")
    with pytest.raises(ValueError):
        engine.all_pairs(engine.targets(), "lin", limit=10)
    assert "geo:" in as_text(engine.most_similar("nation:0", 2, "lin")).first().text


def test_plans(engine):
    one = engine.most_similar("nation:0", 10, "lin")
    text = one._jdf.queryExecution().executedPlan().toString()
    assert "TakeOrderedAndProject" in text and "CartesianProduct" not in text
    many = engine.most_similar("nation:0", 10, ["lin", "resnik"])._jdf.queryExecution().executedPlan().toString()
    assert "WindowGroupLimit" in many


def test_charts(engine, tmp_path):
    chart = engine.top_k_plot("nation:0", 5, "lin")
    files = chart.write(str(tmp_path / "bars"))
    assert len(files) == 4 and (tmp_path / "bars.dat").read_text().count("\n") == 5 and "<svg" in chart.svg() and "#" in chart.text()
    assert engine.similarity_plot("nation:0", "nation:5", ["lin", "resnik"]).rows.count() == 2


@pytest.mark.parametrize("measure", topk.BOUNDED)
def test_climb_equals_brute_force(engine, measure):
    q = engine.kb.concepts().where("kind in ('region', 'type', 'lang') or concept in ('nation:3', 'part:7', 'page:2')")
    t = engine.kb.concepts().where("ontology in ('geo', 'catalog', 'web')")
    seen = {}
    rows = lambda df: sorted((r.query_concept, r["rank"], r.concept, round(r.similarity, 6)) for r in df.collect())
    q1 = q.select(F.col("ontology").alias("query_ontology"), F.col("concept").alias("query_concept"))
    assert rows(topk.climb(engine, q1, t, 5, measure, seen)) == rows(topk.top_k_join(engine, q, t, 5, measure, "broadcast"))
    assert 0 < seen["scored"] <= q.count() * t.count()


def test_sequence_join_and_lsh(spark):
    df = spark.createDataFrame([(0, list("abcabc")), (1, list("abcab")), (2, list("zzzz")), (3, list("abcabd")), (4, [])], "k int, seq array<string>")
    got = {(r.a, r.b): round(r.similarity, 6) for r in topk.sequence_join(df, "k", 0.8).collect()}
    assert got == {(0, 1): round(5 / 6, 6), (0, 3): round(5 / 6, 6), (1, 3): round(5 / 6, 6)}
    sets = spark.createDataFrame([(i, [f"w{j}" for j in range(i // 2 * 10, i // 2 * 10 + 20)]) for i in range(12)], "k int, f array<string>")
    near = topk.lsh_top_k(sets, "k", "f", 1, 0.9).collect()
    assert len(near) >= 10 and all(r.similarity == 1 and r["query"] // 2 == r.k // 2 for r in near)


def edges(spark, pairs, name="toy"):
    return edge_list(spark.createDataFrame(pairs, "c string, p string"), "c", "p", name)


def test_dag_variants(spark):
    t = edges(spark, [("a", "r"), ("b", "r"), ("x", "a"), ("x", "b"), ("y", "b"), ("y", "a"), ("z", "y")])
    kb = Kb(spark, [t])
    assert kb.longest() == 4
    twice = H.closure_by_doubling(kb.concepts(), kb.isa())
    assert sorted(map(tuple, twice.collect())) == sorted(map(tuple, kb.closure().collect()))
    ic = {r.concept: r.n for r in I.prob_subclass(kb.closure()).collect()}
    assert ic == {"r": 6, "a": 4, "b": 4, "x": 1, "y": 2, "z": 1}
    own = spark.createDataFrame([("toy", "x", 3), ("toy", "z", 1)], "ontology string, concept string, own long")
    p = {r.concept: r.p for r in I.prob_instance(kb.closure(), own).collect()}
    assert p == {"r": 1.0, "a": 1.0, "b": 1.0, "x": 0.75, "y": 0.25, "z": 0.25}
    assert all(v > 0 for v in (r.p for r in I.prob_instance(kb.closure(), own, 1.0).collect()))
    e = Engine(kb)
    assert e.similarity_value("x", "y", "inverse_path") == pytest.approx(1 / 3)
    pairs = spark.createDataFrame([("a", "b", 2), ("x", "z", 3), ("a", "z", 2)], "x string, y string, bound int")
    assert {(r.x, r.y): r.any_len for r in H.any_paths(pairs, kb.isa(), "bound").collect()} == {("a", "b"): 2, ("x", "z"): 3, ("a", "z"): 2}


def test_validation(spark):
    kb = Kb(spark, [edges(spark, [("a", "b"), ("b", "c"), ("c", "a"), ("d", "a")])])
    found = {(r.problem, r.item) for r in kb.validate().collect()}
    assert {("cycle", x) for x in "abc"} <= found
    with pytest.raises(ValueError):
        H.max_depth(kb.isa().unionByName(spark.createDataFrame([("*", "a", "*root*")], kb.isa().schema)), limit=8)


def test_root_modes(spark, sf):
    rows = {(r.x, r.y): r for r in W.QUERIES["w_root_compare"](spark, sf).collect()}
    assert (rows["region:0", "region:1"].len_super, rows["region:0", "region:1"].len_merged) == (2, 2)
    tie = rows["lang:en", "region:0"]
    assert (tie.len_super, tie.len_merged, tie.false_tie) == (4, 2, True)
    kb = Kb.open(spark, sf, ("geo", "corpus"), "none")
    assert Engine(kb).similarity_value(("geo", "region:0"), ("corpus", "lang:en"), "conceptual") is None


def test_owl_and_adapters(spark, tmp_path):
    (tmp_path / "o.owl").write_text("""<rdf:RDF xmlns:rdf="r" xmlns:rdfs="s" xmlns:owl="o"><owl:Class rdf:ID="Person"><rdfs:label>person</rdfs:label></owl:Class>
    <owl:Class rdf:ID="Student"><rdfs:subClassOf rdf:resource="#Person"/></owl:Class><owl:Class rdf:ID="Tutor"><rdfs:subClassOf rdf:resource="#Student"/><rdfs:subClassOf rdf:resource="#Employee"/></owl:Class></rdf:RDF>""")
    t = load_ontology(spark, "owl", str(tmp_path / "o.owl"), ontology="uni")
    assert {(r.child, r.parent) for r in t.isa.collect()} == {("Student", "Person"), ("Tutor", "Student"), ("Tutor", "Employee")}
    assert {r.concept for r in t.concepts.collect()} == {"Person", "Student", "Tutor", "Employee"}
    kb = Kb(spark, [t, edges(spark, [("Person", "Thing")], "other")])
    with pytest.raises(KeyError):
        kb.resolve("Person")
    assert kb.resolve("Student") == ("uni", "Student")
    assert "person [Person]" in kb.show_tree("uni", "Person", 2)
    with pytest.raises(ValueError):
        register_adapter("geo", None)
    with pytest.raises(KeyError):
        load_ontology(spark, "nope")


def test_streaming_equals_batch(spark, sf):
    events = spark.read.parquet(f"{sf}/events.parquet")
    full = {tuple(r) for r in stream.run_available(stream.instance_counts(stream.event_stream(spark, sf))).collect()}
    assert sum(n for _, _, n in full) == events.count()
    closed = {tuple(r) for r in stream.run_available(stream.instance_counts(stream.once(stream.event_stream(spark, sf)), delay=None), "append").collect()}
    assert closed and closed <= full
    users = stream.run_available(stream.user_strings(stream.event_stream(spark, sf)), "update", ["user_id"]).collect()
    batch = {r.user_id: "".join(r.seq) for r in W.event_seqs(spark, sf).collect()}
    assert {r.user_id: r.string for r in users} == batch


@pytest.mark.parametrize("name", ["w_top10_lin", "w_measure_table", "h_closure", "t_tfidf", "f_topk_climb", "w_survey", "op_asof_event"])
def test_against_the_other_engine(spark, sf, name):
    import duckdb

    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = W.QUERIES[name](spark, sf)
    cols = sorted(df.columns)
    fix = lambda v: round(v, 6) + 0.0 if isinstance(v, float) else v
    got = sorted((tuple(fix(r[c]) for c in cols) for r in df.collect()), key=str)
    rel = con.sql(W.ORACLES[name])
    at = [rel.columns.index(c) for c in cols]
    assert got == sorted((tuple(fix(r[i]) for i in at) for r in rel.fetchall()), key=str)


def test_sinks(spark, engine, tmp_path):
    from conceptsim.operators import sinks

    rows = engine.most_similar("nation:0", 5, "lin")
    for fmt in ("parquet", "csv", "json"):
        sinks.write_results(rows, str(tmp_path / fmt), fmt)
        back = spark.read.format(fmt).option("header", "true").load(str(tmp_path / fmt))
        assert back.where("ontology = 'geo'").count() == rows.where("ontology = 'geo'").count()
    with pytest.raises(ValueError):
        sinks.write_results(rows, str(tmp_path / "x"), "xls")


def test_lsh_recall_against_all_pairs(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    sets = {r.doc_id: frozenset(r.text.lower().split()) for r in docs.where("text is not null").collect()}
    rng = random.Random(3)
    for i in list(sets)[:60]:  # versions of a text at many similarities
        w = sorted(sets[i])
        sets[10_000 + i] = frozenset(w[: len(w) - rng.randrange(0, max(1, len(w) // 2))])
    df = spark.createDataFrame([(k, list(v)) for k, v in sets.items()], "k long, f array<string>")
    want = {(a, b) for a in sets for b in sets if a != b and sets[a] and sets[b] and len(sets[a] & sets[b]) >= 0.6 * len(sets[a] | sets[b])}
    got = {(r["query"], r.k) for r in topk.lsh_top_k(df, "k", "f", 1000, 0.6).collect()}
    assert len(want) > 60 and got <= want and len(got) >= 0.95 * len(want)


def test_language_readers(spark, tmp_path):
    (tmp_path / "f.plm").write_text('(defmodule "X")\n(defconcept Person (?p Agent) :documentation "a \\"human\\" being")\n;; (defrelation r)\n(defconcept\n  Student (?x Person)\n  :=> (and (age ?x ?y)))\n(defconcept Tutor ((?x Student) (?x Employee)))\n(defconcept Alone)\n')
    t = load_ontology(spark, "frames", str(tmp_path / "f.plm"), ontology="f")
    assert {(r.child, r.parent) for r in t.isa.collect()} == {("Person", "Agent"), ("Student", "Person"), ("Tutor", "Student"), ("Tutor", "Employee")}
    assert {r.concept: r.documentation for r in t.concepts.collect()} == {"Person": 'a \\"human\\" being', "Student": None, "Tutor": None, "Alone": None, "Agent": None, "Employee": None}
    (tmp_path / "data.noun").write_text("\n".join(W._SENSES) + "\n")
    lex = load_ontology(spark, "lexical", str(tmp_path / "data.noun"), ontology="w")
    kb = Kb(spark, [lex])
    assert {r.concept for r in kb.antonyms("w", "05200169").collect()} == {"05015117"}
    e = Engine(kb)
    assert e.similarity_value(("w", "01503061"), ("w", "02062744"), "inverse_path") == pytest.approx(0.5)
    assert kb.concepts().where("concept = '00015388'").first().label.startswith("animal, animate being")


def test_late_rows_are_counted_and_updates_replace(spark, tmp_path):
    base = "2024-01-0"
    for i, rows in enumerate([[(1, f"{base}5 10:00:00"), (2, f"{base}5 11:00:00")], [(3, f"{base}5 12:00:00"), (4, f"{base}8 00:00:00")], [(5, f"{base}1 00:00:00"), (6, f"{base}8 01:00:00")]]):
        df = spark.createDataFrame([(n, t, 7, "view", 1.0, '{"k": 3}') for n, t in rows], "event_id long, ts string, user_id long, event_type string, value double, props string")
        df.withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.mode("append").parquet(str(tmp_path / "events.parquet"))
        os.utime(next(p for p in sorted((tmp_path / "events.parquet").glob("*.parquet"), key=os.path.getmtime)[-1:]), (1_700_000_000 + i, 1_700_000_000 + i))
    report = {}
    got = stream.run_available(stream.instance_counts(stream.event_stream(spark, str(tmp_path), 1)), "update", ["start", "concept"], report)
    assert report["late"] == 1 and {(str(r.start)[:10], r.n) for r in got.collect()} == {("2024-01-05", 3), ("2024-01-08", 2)}


def test_many_symbols_fall_back_to_the_fold(spark, monkeypatch):
    from conceptsim.functions import sequence

    df = spark.createDataFrame([(list("kitten"), list("sitting")), ([], list("ab")), (list("abc"), list("abc"))], "x array<string>, y array<string>")
    plain = [r[0] for r in df.select(sequence.seq_edit(F.col("x"), F.col("y"))).collect()]
    monkeypatch.setattr(sequence, "LAST_POINT", sequence.FIRST_POINT)
    assert [r[0] for r in df.select(sequence.seq_edit(F.col("x"), F.col("y"))).collect()] == plain == [3.0, 2.0, 0.0]


def test_passages_are_found_by_seeds(spark):
    docs = spark.createDataFrame([(0, "a b c d e f g h i"), (1, "xa b c d e f g hx"), (2, "a  b c d e f g h"), (3, "zz short one zz"), (4, None)], "doc_id long, text string")
    bench = spark.createDataFrame([(0, "a b c d e f g h"), (1, "short one"), (2, None)], "item_id long, text string")
    assert sorted(map(tuple, W.holders(docs, bench).collect())) == [(0, 0), (0, 1), (1, 3)]


def test_set_top_k_joins_classes_of_equal_sets(spark):
    rng = random.Random(6)
    kinds = [tuple(sorted(rng.sample("abcdefgh", rng.randrange(1, 5)))) for _ in range(9)]
    sets = {i: kinds[i % 9] for i in range(120)} | {120: ()}
    df = spark.createDataFrame([(i, list(f)) for i, f in sets.items()], "k long, f array<string>").repartition(3)
    seen = topk.set_top_k(df, "k", "f", 4, "extended_jaccard", df.where("k % 20 = 0"))
    got = sorted((r["query"], r["rank"], r.k, round(r.similarity, 6)) for r in seen.collect())
    want = []
    for q in range(0, 120, 20):
        like = {i: len(set(f) & set(sets[q])) / len(set(f) | set(sets[q])) for i, f in sets.items() if i != q}
        want += [(q, n, i, round(like[i], 6)) for n, i in enumerate(sorted((i for i in like if like[i] > 0), key=lambda i: (-round(like[i], 6), i))[:4], 1)]
    assert got == sorted(want)
    copies = df.select((F.col("k") + 1000).alias("k"), "f").union(df)
    rows = lambda d: topk.set_top_k(d, "k", "f", 4, "extended_jaccard", d.where("k % 20 = 0")).count()
    assert rows(copies) == 2 * rows(df)


def test_posting_top_k_asks_for_every_part(spark, sf):
    seen = W.QUERIES["f_topk_posting"](spark, sf)
    parts = [r[0] for r in spark.read.parquet(f"{sf}/part.parquet").select("p_partkey").collect()]
    assert sorted(r[0] for r in seen.select("query").distinct().collect()) == sorted(parts)
    test_against_the_other_engine(spark, sf, "f_topk_posting")


@pytest.mark.parametrize("kind", ["extended_jaccard", "cosine", "overlap"])
@pytest.mark.parametrize("small_set", [8, 3, 0])
def test_set_top_k_of_mixed_sizes_against_all_pairs(spark, monkeypatch, kind, small_set):
    monkeypatch.setattr(topk, "SMALL_SET", small_set)
    rng = random.Random(small_set)
    sets = {i: frozenset(rng.sample(["a", "b", "ab", "1:a", "c", "d", "", "é"], rng.randrange(1, 7))) for i in range(150)} | {150: frozenset([None]), 151: frozenset([None, "a"])}
    df = spark.createDataFrame([(i, list(f)) for i, f in sets.items()], "k long, f array<string>").repartition(3)
    got = sorted((r["query"], r["rank"], r.k, round(r.similarity, 6)) for r in topk.set_top_k(df, "k", "f", 5, kind).collect())

    def like(x, y):
        n = len((x & y) - {None})
        return n / {"extended_jaccard": len(x) + len(y) - n, "cosine": (len(x) * len(y)) ** 0.5, "overlap": min(len(x), len(y))}[kind]

    want = []
    for q, x in sets.items():
        near = [(-round(like(x, y), 6), i) for i, y in sets.items() if i != q and like(x, y) > 0]
        want += [(q, n, i, -s) for n, (s, i) in enumerate(sorted(near)[:5], 1)]
    assert got == sorted(want)


def test_small_sets_meet_by_subsets(spark, monkeypatch):
    """All sets share a term: the pairs that share it only are not made, and no set needs a round for fewer terms than its best classes share."""
    rounds, tables, write = [], [], topk.written
    monkeypatch.setattr(topk, "written", lambda df, name: tables.append((name, write(df, name))) or tables[-1][1])
    subsets = topk._subsets
    monkeypatch.setattr(topk, "_subsets", lambda size: rounds.append(size) or subsets(size))
    sets = [["all", f"x{i}", f"y{j}"] for i in range(12) for j in range(12)]
    df = spark.createDataFrame(list(enumerate(sets)), "k long, f array<string>")
    rows = topk.set_top_k(df, "k", "f", 10, "extended_jaccard").collect()
    assert len(rows) == 1440 and {r.similarity for r in rows} == {0.5}
    assert set(rounds) == {2} and [t.count() for name, t in tables if name == "subsets"] == [144]


def test_sequence_links_against_all_pairs(spark, monkeypatch):
    def edit(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            last, row[0] = row[0], i
            for j, y in enumerate(b, 1):
                last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
        return row[-1]

    rng = random.Random(2)
    texts = ["".join(rng.choices("abc", k=rng.choice([1, 2, 5, 30, 63, 64, 65, 130]))) for _ in range(40)]
    texts += ["".join(c for c in t if rng.random() < 0.8) for t in texts[:20]] + texts[:10] + ["", ""]
    x = [topk.np.array([ord(c) - 97 for c in t], dtype=int) for t in texts]
    assert topk.edit_distances(x, x[::-1]).tolist() == [[edit(a, b) for b in texts[::-1]] for a in texts]
    df = spark.createDataFrame([(i, list(t)) for i, t in enumerate(texts)], "k long, seq array<string>")
    monkeypatch.setattr(topk, "BLOCK", 7)
    for t in (0.3, 0.6, 1.0):
        like = lambda a, b, t=t: 1 - edit(a, b) / max(len(a), len(b), 1) >= t - 1e-12
        want = [(i, texts.index(a), texts.count(a), sum(like(a, b) for b in texts) - 1) for i, a in enumerate(texts)]
        assert sorted(map(tuple, topk.sequence_links(df, "k", t).collect())) == want


@pytest.mark.parametrize("bits", [2**29, 0])
def test_edit_distances_within_a_threshold(monkeypatch, bits):
    """Pairs lie side by side in words: any lengths, alphabets and places in a word; exact within the threshold and never too small."""
    monkeypatch.setattr(topk, "TABLE_BITS", bits)
    monkeypatch.setattr(topk, "LANES", 128)
    monkeypatch.setattr(topk, "CELLS", 2**8)

    def edit(a, b):
        row = topk.np.arange(len(b) + 1)
        for i, x in enumerate(a, 1):
            last, row = row, topk.np.minimum(row + 1, topk.np.concatenate(([i], row[:-1] + (b != x))))
            row[0] = i
            row = topk.np.minimum.accumulate(row - topk.np.arange(len(row))) + topk.np.arange(len(row))
        return int(row[-1])

    rng = topk.np.random.default_rng(4)
    x = [rng.integers(0, k, n) for k in (1, 3, 300) for n in [0, 1, 2, 17, 40, 40, 41, 63, 64, 65, 130, 300]] + [rng.integers(0, 5, 66) for _ in range(150)]
    y = [a[rng.random(len(a)) < 0.7] for a in x[::2]] + [rng.integers(0, 5, n) for n in (66, 66, 70, 280)] + [topk.np.array([], int)]
    want = topk.np.array([[edit(a, b) for b in y] for a in x])
    worst = topk.np.maximum(1, [[max(len(a), len(b)) for b in y] for a in x])
    assert (topk.edit_distances(x, y) == want).all() and (topk.edit_distances(y, x) == want.T).all()
    for t in (0.2, 0.5, 0.9, 1.0):
        got, near = topk.edit_distances(x, y, t), 1 - want / worst >= t - 1e-12
        assert (got[near] == want[near]).all() and (got >= want).all()
        assert ((1 - got / worst >= t - 1e-12) == near).all()


def test_sequence_links_of_long_symbols_and_many_blocks(spark, monkeypatch):
    monkeypatch.setattr(topk, "SYMBOLS", 300)
    rng = random.Random(3)
    words = ["", "a", "ab", "b", "é,", None, *(f"s{i}" for i in range(300))]
    seqs = [rng.choices(words[: rng.choice([3, 6, 306])], k=rng.choice([1, 3, 8, 9, 30])) for _ in range(140)] + [[f"s{i}" for i in range(300)], [f"s{i}" for i in range(299)]]
    df = spark.createDataFrame(list(enumerate(seqs)), "k long, seq array<string>")
    place = {w: i for i, w in enumerate(words)}
    like = topk.edit_distances(*[[topk.np.array([place[w] for w in s]) for s in seqs]] * 2) / topk.np.array([[max(len(a), len(b)) for b in seqs] for a in seqs])
    want = [(i, seqs.index(s), seqs.count(s), int((1 - like[i] >= 0.4 - 1e-12).sum()) - 1) for i, s in enumerate(seqs)]
    assert sorted(map(tuple, topk.sequence_links(df, "k", 0.4).collect())) == want


#: Queries whose result must come from rows of given tables (at least one input file of the final plan), as their SQL says.
FROM_TABLES = ("f_measures", "h_max_depth", "kb_antonyms", "kb_attributes", "kb_methods", "kb_ontologies", "kb_read_lexical", "kb_relationships", "m_binary_toy")


@pytest.mark.parametrize("name", FROM_TABLES)
def test_results_are_read_from_tables(spark, sf, name):
    assert W.QUERIES[name](spark, sf).inputFiles()
    test_against_the_other_engine(spark, sf, name)


def test_ranking_by_text_counts_where_the_texts_lie(spark, sf, monkeypatch):
    from conceptsim.functions.stem import porter_stem, stem_word
    from conceptsim.operators import text as X

    vocabulary = spark.read.parquet(f"{sf}/documents.parquet").select(F.explode(F.array_distinct(X.tokens(F.col("text")))).alias("word")).distinct()
    vocabulary = vocabulary.union(spark.createDataFrame([(w,) for w in "agreed feed hopping filing relational conditional vileli adoption controll rate cease skies plastered triplicate aed ties sky".split()], "word string"))
    assert [r for r in vocabulary.select("word", porter_stem("word").alias("stem")).collect() if stem_word(r.word) != r.stem] == []
    texts = [("d1", "hot water and cold water"), ("d2", "cold stones, old stones"), ("d2", "water"), ("d3", ""), ("d4", None), (None, "cold"), ("d5", "hot hot sand")]
    docs = spark.createDataFrame(texts, "id string, text string")
    asks = spark.createDataFrame([("b1", "cold waters"), ("b2", "nothing known"), (None, "sand")], "id string, text string")
    src = docs.union(asks)
    of, norm = {}, {}
    for r in X.tfidf(X.term_counts(src, ["id"]), ["id"], src.count()).where("weight <> 0 AND id IS NOT NULL").collect():
        of.setdefault(r.id, {})[r.term] = r.weight
        norm[r.id] = norm.get(r.id, 0) + r.weight**2
    want = []
    for q in ("b1", "b2"):
        both = [(-round(sum(v * of[d].get(t, 0) for t, v in of[q].items()) / (norm[q] * norm[d]) ** 0.5, 6), d) for d in of if d[0] == "d" and set(of[d]) & set(of[q])]
        want += [(q, d, n) for n, (_, d) in enumerate(sorted(both)[:2], 1)]
    for terms in (X.MAX_TERMS, 0):
        monkeypatch.setattr(X, "MAX_TERMS", terms)
        assert sorted(map(tuple, X.ranked_by_text(docs, asks, 2).collect())) == sorted(want) and len(want) == 2
    assert "Exchange" not in X.counts_by_text(docs.where("id = 'd1'"))._jdf.queryExecution().executedPlan().toString()


def test_lsh_queries_and_copies(spark):
    rng = random.Random(9)
    base = [rng.sample(range(5000), 60) for _ in range(30)]
    sets = {i: frozenset(base[i % 30]) if i < 90 else frozenset(base[i % 30][: rng.randrange(45, 60)]) for i in range(150)}
    df = spark.createDataFrame([(i, [f"w{x}" for x in s]) for i, s in sets.items()], "k long, f array<string>").repartition(3)
    got = {}
    for r in topk.lsh_top_k(df, "k", "f", 4, 0.6, queries=df.where("k % 20 = 0")).collect():
        got.setdefault(r["query"], {})[r["rank"]] = (r.k, round(r.similarity, 6))
    for q in range(0, 150, 20):
        like = {i: round(len(s & sets[q]) / len(s | sets[q]), 6) for i, s in sets.items() if i != q}
        best = sorted((i for i in like if like[i] >= 0.6), key=lambda i: (-like[i], i))[:4]
        assert got[q] == {n: (i, like[i]) for n, i in enumerate(best, 1)}
    assert set(got) == set(range(0, 150, 20))


def test_lexical_lines_are_made_from_all_parts(spark, sf):
    rows = W.QUERIES["kb_read_lexical"](spark, sf).collect()
    parts = spark.read.parquet(f"{sf}/part.parquet").count()
    assert sum(r.relation == "isa" and r.a.startswith("part ") for r in rows) == parts and ("antonym", "hot", "cold") in {(r.relation, r.a.split()[0], r.b.split()[0]) for r in rows}
