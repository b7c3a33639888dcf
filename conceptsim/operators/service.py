"""Service layer: pairwise, one-against-set, most and least similar, batches; one or several measures; numbers, text or chart data."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import registry as R
from ..functions import taxonomy
from ..functions.sequence import Costs
from ..plans.chart import ChartData
from . import hierarchy as H
from .access import Kb
from .scratch import small

KEY = ["ontology", "concept"]
#: Scores are compared after rounding to this many digits, so that ties are ties on every engine.
DIGITS = 6
#: ``all_pairs`` refuses sets beyond this size; ``top_k_join`` serves them.
ALL_PAIRS_LIMIT = 5_000


class Engine:
    def __init__(self, kb: Kb, features: DataFrame | None = None, profiles: DataFrame | None = None, costs: Costs = Costs(), root_depth: int = 1, rule: str = "min_path", proper_ancestor: bool = False):
        """``features``: (ontology, concept, features) for the binary measures. ``profiles``: profiles with another information content."""
        self.kb, self.features, self._profiles = kb, features, profiles
        self.costs, self.root_depth, self.rule, self.proper = costs, root_depth, rule, proper_ancestor

    # ---- inputs: only what the measures need is joined --------------------------------------------------
    def inputs(self, needs: set[str], keys: DataFrame | None = None) -> DataFrame:
        """``keys``: the concepts that will be asked for, where they are few; term vectors are then made for these only."""
        df = self.kb.concepts().select(*KEY)
        if needs & {"profile", "mrca"}:
            df = df.join(self._profiles if self._profiles is not None else self.kb.profiles(), KEY)
        if "path" in needs:
            df = df.join(self.kb.root_paths(), KEY, "left")
        if "terms" in needs:
            df = df.join(self.kb.term_vectors(keys), KEY, "left")
        if "features" in needs:
            if self.features is None:
                raise ValueError("this measure needs feature sets")
            df = df.join(self.features, KEY, "left")
        have = [c for c in ("p", "path", "terms", "norm", "features") if c in df.columns]
        return df.select(*KEY, F.struct(*have).alias("v"))

    def _scored(self, both: DataFrame, chosen: list[R.Measure]) -> list[Column]:
        """Columns named like the measures, over structs x and y; the common ancestor is one column that all of them read."""

        def side(c: str) -> R.Inputs:
            names = both.schema[c].dataType.names
            get = lambda n: F.col(c)[n] if n in names else None
            return R.Inputs(get("p"), get("features"), get("path"), get("terms"), get("norm"))

        ctx = R.Context(F.col("__m") if "__m" in both.columns else None, self.kb.longest() if any(m.name == "edge" or m.family in ("combination", "user") for m in chosen) else 0, self.costs, self.root_depth, self.proper)
        return [m.fn(side("x"), side("y"), ctx).cast("double").alias(m.name) for m in chosen]

    def _with_mrca(self, both: DataFrame, chosen: list[R.Measure]) -> DataFrame:
        if not any("mrca" in m.needs for m in chosen):
            return both
        return both.withColumn("__m", taxonomy.mrca(F.col("x")["p"], F.col("y")["p"], self.rule, self.proper, self.kb.mode != "none"))

    def score(self, pairs: DataFrame, measures: list[str | int], wide: bool = False) -> DataFrame:
        """``pairs``: (query_ontology, query_concept, ontology, concept). Two equi joins on the keys, then row-local arithmetic."""
        chosen = [R.measure(m) for m in measures]
        data = self.inputs({n for m in chosen for n in m.needs})
        x = data.select(F.col("ontology").alias("query_ontology"), F.col("concept").alias("query_concept"), F.col("v").alias("x"))
        both = pairs.join(x, ["query_ontology", "query_concept"]).join(data.withColumnRenamed("v", "y"), KEY)
        return self._finish(both, chosen, wide)

    def _finish(self, both: DataFrame, chosen: list[R.Measure], wide: bool) -> DataFrame:
        both = self._with_mrca(both, chosen)
        cols = ["query_ontology", "query_concept", *KEY]
        out = both.select(*cols, *self._scored(both, chosen))
        if wide:
            return out
        each = F.explode(F.array(*[F.struct(F.lit(m.name).alias("measure"), F.col(m.name).alias("similarity")) for m in chosen]))
        return out.select(*cols, each.alias("r")).select(*cols, "r.measure", "r.similarity")

    def _against(self, x: tuple[str, str], targets: DataFrame, measures: list[str | int], wide: bool = False, few: bool = False) -> DataFrame:
        """One query row, broadcast, against a set of targets. ``few``: the targets are a list or a subtree, not everything."""
        chosen = [R.measure(m) for m in measures]
        keys = targets.select(*KEY).union(self.kb.spark.createDataFrame([x], "ontology string, concept string")).distinct() if few else None
        data = self.inputs({n for m in chosen for n in m.needs}, keys)
        one = data.where((F.col("ontology") == x[0]) & (F.col("concept") == x[1])).select(F.col("ontology").alias("query_ontology"), F.col("concept").alias("query_concept"), F.col("v").alias("x"))
        both = data.join(targets.select(*KEY).distinct(), KEY, "left_semi").withColumnRenamed("v", "y").crossJoin(F.broadcast(one))
        return self._finish(both, chosen, wide)

    def targets(self, concepts: list | None = None, subtree: tuple[str, str] | None = None) -> DataFrame:
        """The set to search: a free list (duplicates collapse, unknown names fail), a subtree, or everything."""
        if concepts is not None and subtree is not None:
            raise ValueError("give a list or a subtree, not both")
        if concepts is not None:
            return self.kb.spark.createDataFrame(list(dict.fromkeys(self.kb.resolve(c) for c in concepts)), "ontology string, concept string")
        if subtree is not None:
            return H.subtree(self.kb.closure(), *self.kb.resolve(subtree))
        return self.kb.concepts().select(*KEY)

    # ---- services -------------------------------------------------------------------------------------------
    def similarity(self, x, y, measures, wide: bool = False) -> DataFrame:
        measures = [measures] if isinstance(measures, (str, int)) else list(measures)
        return self._against(self.kb.resolve(x), self.targets([y]), measures, wide, True)

    def similarity_value(self, x, y, measure: str | int) -> float:
        return self.similarity(x, y, measure).first().similarity

    def similarity_to(self, x, measures, concepts: list | None = None, subtree=None, wide: bool = False) -> DataFrame:
        measures = [measures] if isinstance(measures, (str, int)) else list(measures)
        return self._against(self.kb.resolve(x), self.targets(concepts, subtree), measures, wide, concepts is not None or subtree is not None)

    def _extreme(self, x, k: int, measures, concepts, subtree, include_self: bool, best: bool) -> DataFrame:
        if k <= 0:
            raise ValueError("k must be positive")
        x = self.kb.resolve(x)
        rows = self.similarity_to(x, measures, concepts, subtree)
        if not include_self:
            rows = rows.where(~((F.col("ontology") == x[0]) & (F.col("concept") == x[1])))
        return ranked(rows, k, best, one=isinstance(measures, (str, int)) or len(measures) == 1)

    def most_similar(self, x, k: int, measures, concepts: list | None = None, subtree=None, include_self: bool = False) -> DataFrame:
        return self._extreme(x, k, measures, concepts, subtree, include_self, True)

    def most_dissimilar(self, x, k: int, measures, concepts: list | None = None, subtree=None, include_self: bool = False) -> DataFrame:
        return self._extreme(x, k, measures, concepts, subtree, include_self, False)

    def similarity_pairs(self, pairs: DataFrame, measures, wide: bool = False) -> DataFrame:
        return self.score(pairs, [measures] if isinstance(measures, (str, int)) else list(measures), wide)

    def all_pairs(self, targets: DataFrame, measures, x_lt_y: bool = True, limit: int = ALL_PAIRS_LIMIT) -> DataFrame:
        """The brute-force matrix, for small sets only."""
        n = targets.limit(limit + 1).count()
        if n > limit:
            raise ValueError(f"more than {limit} concepts: use top_k_join")
        t = targets.select(*KEY)
        q = t.select(F.col("ontology").alias("query_ontology"), F.col("concept").alias("query_concept"))
        less = F.struct("query_ontology", "query_concept") < F.struct("ontology", "concept")
        return self.similarity_pairs(t.join(small(q), less if x_lt_y else F.lit(True)), measures)

    def similarity_plot(self, x, y, measures) -> ChartData:
        return ChartData(self.similarity(x, y, measures).select(F.col("measure").alias("name"), F.col("similarity").alias("value")).orderBy("name"), f"{y} compared with {x}")

    def top_k_plot(self, x, k: int, measure) -> ChartData:
        rows = self.most_similar(x, k, measure)
        return ChartData(rows.orderBy("rank").select(F.concat_ws(":", "ontology", "concept").alias("name"), F.col("similarity").alias("value")), f"{k} most similar to {x} by {measure}")


def ranked(rows: DataFrame, k: int, best: bool = True, one: bool = False, by: tuple[str, ...] = ("query_ontology", "query_concept", "measure")) -> DataFrame:
    """Top or bottom k; ties by key. ``one``: a single query and measure, so a top-k scan serves and no shuffle by query is needed."""
    score = F.round("similarity", DIGITS)
    order = [(F.desc_nulls_last if best else F.asc_nulls_last)("__s"), "ontology", "concept"]
    rows = rows.withColumn("__s", score)
    if one:
        rows = rows.orderBy(*order).limit(k)
    w = Window.partitionBy(*by).orderBy(*order)
    return rows.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).drop("__s")


def rank_fusion(rows: DataFrame, constant: int = 60) -> DataFrame:
    """(query..., ontology, concept, score): sum over measures of 1/(constant + rank)."""
    w = Window.partitionBy("query_ontology", "query_concept", "measure").orderBy(F.desc(F.round("similarity", DIGITS)), "ontology", "concept")
    return rows.withColumn("r", F.row_number().over(w)).groupBy("query_ontology", "query_concept", *KEY).agg(F.sum(1.0 / (constant + F.col("r"))).alias("score"))


def as_text(rows: DataFrame, names_only: bool = False) -> DataFrame:
    """(query_concept, measure, text): a readable list per query and measure, best first."""
    item = F.struct("rank", F.concat(F.col("ontology"), F.lit(":"), F.col("concept"), F.lit("") if names_only else F.concat(F.lit("="), F.format_number("similarity", 4))).alias("t"))
    got = rows.groupBy("query_concept", "measure").agg(F.array_sort(F.collect_list(item)).alias("a"))
    return got.select("query_concept", "measure", F.concat_ws(", ", F.transform("a", lambda x: x["t"])).alias("text"))
