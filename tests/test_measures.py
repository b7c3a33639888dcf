"""Published arithmetic, toys, golden values and properties of the measures."""

import pytest
from pyspark.sql import functions as F

from conceptsim.functions import sequence, stem, taxonomy, vector
from conceptsim.functions import registry as R


def one(spark, col):
    return spark.range(1).select(col.alias("v")).first().v


def arr(*xs):
    return F.array(*[F.lit(x) for x in xs])


def meet(n1, n2, depth=0, ic=0.0):
    return F.struct(F.lit("a").alias("anc"), F.lit(n1).alias("n1"), F.lit(n2).alias("n2"), F.lit(depth).alias("depth"), F.lit(ic).alias("ic"))


@pytest.mark.parametrize("length, conceptual, inverse", [(16, 0.1111, 0.0588), (15, 0.1176, 0.0625), (18, 0.1, 0.0526), (20, 0.0909, 0.0476)])
def test_published_cross_ontology_values(spark, length, conceptual, inverse):
    m = meet(length - 3, 3)
    assert round(one(spark, taxonomy.conceptual(m)), 4) == conceptual
    assert round(one(spark, taxonomy.inverse_path(taxonomy.path_len(m))), 4) == inverse
    assert one(spark, taxonomy.conceptual(m, root_depth=0)) == 0


def test_binary_toy(spark):
    x, y = arr("name", "type"), arr("age", "type")
    assert one(spark, vector.binary("cosine", x, y)) == pytest.approx(0.5)
    assert one(spark, vector.binary("extended_jaccard", x, y)) == pytest.approx(1 / 3)
    assert one(spark, vector.binary("overlap", x, y)) == 0.5
    bx, by = vector.to_binary(x, y)
    assert one(spark, bx) == [0.0, 1.0, 1.0] and one(spark, by) == [1.0, 0.0, 1.0]
    for kind in vector.KINDS:
        assert one(spark, vector.dense(kind, bx, by)) == pytest.approx(one(spark, vector.binary(kind, x, y)))
        assert one(spark, vector.binary(kind, F.array().cast("array<string>"), y)) == 0


def brute(x, y, ins, dele, rep):
    d = [[i * dele + j * ins if not i * j else 0 for j in range(len(y) + 1)] for i in range(len(x) + 1)]
    for i in range(1, len(x) + 1):
        for j in range(1, len(y) + 1):
            d[i][j] = min(d[i - 1][j] + dele, d[i][j - 1] + ins, d[i - 1][j - 1] + (0 if x[i - 1] == y[j - 1] else rep))
    return d[-1][-1]


@pytest.mark.parametrize("x, y", [("abcab", "bcb"), ("", "ab"), ("ab", ""), ("kitten", "sitting"), ("aaa", "aaa")])
@pytest.mark.parametrize("costs", [(1, 1, 1), (1, 2, 2.5), (1, 1, 2), (0.5, 1, 1)])
def test_edit_cost_against_brute_force(spark, x, y, costs):
    cx, cy = (arr(*s) if s else F.array().cast("array<string>") for s in (x, y))
    c = sequence.Costs(*costs)
    assert one(spark, sequence.seq_edit_cost(cx, cy, c)) == pytest.approx(brute(x, y, *costs))
    s, d = one(spark, sequence.seq_similarity(cx, cy, c)), one(spark, sequence.sequence_distance(cx, cy, c))
    assert s + d == pytest.approx(1) and -1e-9 <= d <= 1 + 1e-9


def test_empty_sequences_and_costs(spark):
    e = F.array().cast("array<string>")
    assert one(spark, sequence.seq_similarity(e, e)) == 1
    with pytest.raises(ValueError):
        sequence.Costs(1, 1, 3)


def test_stemmer_rules(spark):
    want = "caresses>caress ponies>poni ties>ti caress>caress cats>cat feed>feed agreed>agre plastered>plaster bled>bled motoring>motor sing>sing conflated>conflat troubled>troubl sized>size hopping>hop tanned>tan falling>fall hissing>hiss fizzed>fizz failing>fail filing>file happy>happi sky>sky relational>relat conditional>condit rational>ration valenci>valenc digitizer>digit conformabli>conform radicalli>radic differentli>differ vileli>vile analogousli>analog vietnamization>vietnam predication>predic operator>oper feudalism>feudal decisiveness>decis hopefulness>hope callousness>callous formaliti>formal sensitiviti>sensit sensibiliti>sensibl triplicate>triplic formative>form formalize>formal electriciti>electr electrical>electr hopeful>hope goodness>good revival>reviv allowance>allow inference>infer airliner>airlin gyroscopic>gyroscop adjustable>adjust defensible>defens irritant>irrit replacement>replac adjustment>adjust dependent>depend adoption>adopt homologou>homolog communism>commun activate>activ angulariti>angular homologous>homolog effective>effect bowdlerize>bowdler probate>probat rate>rate cease>ceas controll>control roll>roll at>at"
    pairs = [p.split(">") for p in want.split()]
    df = spark.createDataFrame([(a,) for a, _ in pairs], "word string")
    got = {r.word: r.s for r in stem.stem_words(df, "word", "s").collect()}
    assert got == dict(pairs)


def test_registry():
    assert R.measure("lin").number == R.measure_id("lin") == 3 and R.measure(3).name == "lin"
    with pytest.raises(KeyError):
        R.measure("none")
    with pytest.raises(ValueError):
        R.register_measure("lin", None)
