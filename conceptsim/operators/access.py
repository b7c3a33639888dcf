"""Access layer: the adapter registry and the knowledge base over all loaded ontologies."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import SCHEMAS, OntologyTables, union
from ..sources import activity, corpus, star, web
from ..sources.edge_list import edge_list
from ..sources import frames, owl, wordnet
from . import hierarchy as H
from . import information as I
from . import text as X
from . import unify as U
from .scratch import small, written

_ADAPTERS: dict[str, Callable[..., OntologyTables]] = {
    "geo": star.geo,
    "catalog": star.catalog,
    "web": web.site_tree,
    "corpus": corpus.feeds,
    "behaviour": activity.kinds,
    "owl": owl.read,
    "rdfs": lambda spark, path, ontology: owl.read(spark, path, ontology, "rdfs:Class"),
    "frames": frames.read,
    "lexical": wordnet.read,
    "edges": lambda spark, df, **o: edge_list(df, **o),
}
FIVE = ("geo", "catalog", "web", "corpus", "behaviour")


def register_adapter(name: str, fn: Callable[..., OntologyTables]) -> None:
    if name in _ADAPTERS:
        raise ValueError(f"adapter {name} exists")
    _ADAPTERS[name] = fn


def load_ontology(spark: SparkSession, adapter: str, *args, **options) -> OntologyTables:
    if adapter not in _ADAPTERS:
        raise KeyError(f"unknown adapter {adapter!r}; known: {', '.join(_ADAPTERS)}")
    return _ADAPTERS[adapter](spark, *args, **options).checked()


class Kb:
    """Several ontologies behind one meta model. Concepts are always named with their ontology."""

    def __init__(self, spark: SparkSession, loaded: list[OntologyTables], mode: str = "super_root"):
        self.spark, self.mode = spark, mode
        for name in SCHEMAS:
            setattr(self, f"_{name}", union(spark, name, [getattr(t, name) for t in loaded]))
        # every derivation scans these two; they are stored once instead of being rebuilt from the sources per round
        self._concepts, self._isa = written(self._concepts, "concepts"), written(self._isa, "isa")
        self._made: dict[str, object] = {}

    @classmethod
    def open(cls, spark: SparkSession, sf_dir: str, ontologies: tuple[str, ...] = FIVE, mode: str = "super_root") -> Kb:
        return cls(spark, [load_ontology(spark, o, sf_dir) for o in ontologies], mode)

    def _once(self, name: str, make: Callable[[], object]):
        if name not in self._made:
            self._made[name] = make()
        return self._made[name]

    # ---- lookups -------------------------------------------------------------------------------------
    def metadata(self, ontology: str | None = None) -> DataFrame:
        return self._ontologies if ontology is None else self._ontologies.where(F.col("ontology") == ontology)

    def concepts(self) -> DataFrame:
        return self._concepts

    def isa(self) -> DataFrame:
        return self._isa

    def unified(self, mode: str | None = None) -> DataFrame:
        return U.unify(self._concepts, self._isa, mode or self.mode)

    def roots(self) -> DataFrame:
        return U.roots(self._concepts, self._isa)

    def leaves(self) -> DataFrame:
        return U.leaves(self._concepts, self._isa)

    def exists(self, ontology: str, concept: str) -> bool:
        return not self._concepts.where((F.col("ontology") == ontology) & (F.col("concept") == concept)).isEmpty()

    def resolve(self, concept: str | tuple[str, str]) -> tuple[str, str]:
        """(ontology, concept) of a name; a bare name must be unambiguous, unknown names fail."""
        if isinstance(concept, tuple):
            if not self.exists(*concept):
                raise KeyError(f"unknown concept {concept}")
            return concept
        got = self._concepts.where(F.col("concept") == concept).select("ontology").distinct().limit(2).collect()
        if len(got) != 1:
            raise KeyError(f"concept {concept!r} is {'unknown' if not got else 'ambiguous: name its ontology'}")
        return got[0].ontology, concept

    def parents(self, ontology: str, concept: str) -> DataFrame:
        return self._isa.where((F.col("ontology") == ontology) & (F.col("child") == concept)).select("ontology", F.col("parent").alias("concept"))

    def children(self, ontology: str, concept: str) -> DataFrame:
        return self._isa.where((F.col("ontology") == ontology) & (F.col("parent") == concept)).select("ontology", F.col("child").alias("concept"))

    def ancestors(self, ontology: str, concept: str) -> DataFrame:
        return self.closure().where((F.col("ontology") == ontology) & (F.col("concept") == concept) & (F.col("dist") > 0)).select("ontology", F.col("ancestor").alias("concept"), "dist")

    def descendants(self, ontology: str, concept: str) -> DataFrame:
        return self.closure().where((F.col("ontology") == ontology) & (F.col("ancestor") == concept) & (F.col("dist") > 0)).select("ontology", "concept", "dist")

    def coordinate(self, ontology: str, concept: str, mode: str = "level") -> DataFrame:
        """Concepts of one ontology at the same depth (``level``) or with a common parent (``sibling``), without the concept."""
        if mode == "sibling":
            up = self.parents(ontology, concept).select("ontology", F.col("concept").alias("parent"))
            got = self._isa.join(F.broadcast(up), ["ontology", "parent"]).select("ontology", F.col("child").alias("concept")).distinct()
        elif mode == "level":
            d = self.depths()
            own = d.where((F.col("ontology") == ontology) & (F.col("concept") == concept)).select("ontology", "depth")
            got = d.join(F.broadcast(own), ["ontology", "depth"]).select("ontology", "concept")
        else:
            raise ValueError("mode must be level or sibling")
        return got.where(F.col("concept") != concept)

    def _related(self, relation: str, ontology: str, concept: str) -> DataFrame:
        p = self._concept_pairs.where(F.col("relation") == relation)
        both = p.select("ontology_a", "concept_a", "ontology_b", "concept_b").union(p.select("ontology_b", "concept_b", "ontology_a", "concept_a"))
        return both.where((F.col("ontology_a") == ontology) & (F.col("concept_a") == concept)).select(F.col("ontology_b").alias("ontology"), F.col("concept_b").alias("concept")).distinct()

    def equivalents(self, ontology: str, concept: str) -> DataFrame:
        """Concepts paired as equivalent, directly or through a shared partner."""
        one = self._related("equivalent", ontology, concept)
        p = self._concept_pairs.where("relation = 'equivalent'")
        both = p.select("ontology_a", "concept_a", "ontology_b", "concept_b").union(p.select("ontology_b", "concept_b", "ontology_a", "concept_a"))
        two = both.join(F.broadcast(one.select(F.col("ontology").alias("ontology_a"), F.col("concept").alias("concept_a"))), ["ontology_a", "concept_a"]).select(F.col("ontology_b").alias("ontology"), F.col("concept_b").alias("concept"))
        return one.union(two).distinct().where(~((F.col("ontology") == ontology) & (F.col("concept") == concept)))

    def antonyms(self, ontology: str, concept: str) -> DataFrame:
        return self._related("antonym", ontology, concept)

    def attributes(self, ontology: str, kind: str) -> DataFrame:
        return self._attributes.where((F.col("ontology") == ontology) & (F.col("concept") == f"{kind}:*"))

    def methods(self, ontology: str, kind: str) -> DataFrame:
        return self._methods.where((F.col("ontology") == ontology) & (F.col("concept") == f"{kind}:*"))

    def relationships(self, ontology: str) -> DataFrame:
        return self._relationships.where(F.col("ontology") == ontology)

    def instances(self, ontology: str, concept: str, indirect: bool = False) -> DataFrame:
        rows = self._instances.where(F.col("ontology") == ontology)
        if not indirect:
            return rows.where(F.col("concept") == concept)
        return rows.join(H.subtree(self.closure(), ontology, concept), ["ontology", "concept"], "left_semi")

    # ---- derived, computed once --------------------------------------------------------------------------
    def closure(self) -> DataFrame:
        return self._once("closure", lambda: written(H.closure(self._concepts, self._isa), "closure"))

    def depths(self) -> DataFrame:
        return self._once("depths", lambda: written(H.depths(self.closure(), self._concepts, self._isa, self.mode), "depths"))

    def levels(self) -> DataFrame:
        return self._once("levels", lambda: written(H.levels(self.unified()), "levels"))

    def longest(self) -> int:
        return self._once("longest", lambda: self.levels().agg(F.max("level")).first()[0] or 0)

    def root_paths(self) -> DataFrame:
        return self._once("paths", lambda: written(H.root_paths(self._concepts, self._isa, self.depths(), self.longest()), "paths"))

    def information(self) -> DataFrame:
        return self._once("ic", lambda: I.prob_subclass(self.closure()))

    def profiles(self, ic: DataFrame | None = None) -> DataFrame:
        if ic is not None:
            return H.profiles(self.closure(), self.depths(), ic.select("ontology", "concept", "ic"), self.mode)
        return self._once("profiles", lambda: written(H.profiles(self.closure(), self.depths(), self.information().select("ontology", "concept", "ic"), self.mode), "profiles"))

    def described(self) -> DataFrame:
        return X.describe(self._concepts, self._descriptions)

    def term_counts(self) -> DataFrame:
        """(ontology, concept, term, tf): the corpus is read and stemmed once."""
        return self._once("counts", lambda: written(X.term_counts(self.described(), ["ontology", "concept"]), "counts"))

    def term_weights(self, keys: DataFrame | None = None) -> DataFrame:
        """TF-IDF rows of all concepts, or of ``keys`` (ontology, concept); document frequencies are always those of the whole corpus."""
        key = ["ontology", "concept"]
        n = self._once("n", self._concepts.count)
        df = self._once("df", lambda: written(X.frequencies(self.term_counts()), "df"))
        rows = self.term_counts() if keys is None else self.term_counts().join(small(keys), key, "left_semi")
        return X.weighted(rows, df, key, n)

    def term_vectors(self, keys: DataFrame | None = None) -> DataFrame:
        """(ontology, concept, terms, norm): terms is an array of (term, weight)."""
        made = lambda: self.term_weights(keys).groupBy("ontology", "concept").agg(F.collect_list(F.struct("term", "weight")).alias("terms"), F.sum(F.col("weight") * F.col("weight")).alias("norm"))
        return self._once("vectors", lambda: written(made(), "vectors")) if keys is None else made()

    # ---- queries, checks, display -------------------------------------------------------------------------
    def register_views(self) -> None:
        for name in SCHEMAS:
            getattr(self, f"_{name}").createOrReplaceTempView(name)
        self.closure().createOrReplaceTempView("closure")
        self.depths().createOrReplaceTempView("depths")

    def sql(self, text: str) -> DataFrame:
        """A declarative query over metadata and data (views ontologies, concepts, isa, closure, depths, ...)."""
        self.register_views()
        return self.spark.sql(text)

    def validate(self) -> DataFrame:
        """(problem, ontology, item): dangling edges, duplicate keys, cycles, arities that differ from the related concepts."""
        known = self._concepts.select("ontology", "concept")
        row = lambda df, what, o, i: df.select(F.lit(what).alias("problem"), F.col(o).alias("ontology"), F.col(i).alias("item"))
        out = row(self._isa.join(known, (self._isa.ontology == known.ontology) & (self._isa.parent == known.concept), "left_anti"), "dangling parent", "ontology", "parent")
        out = out.union(row(self._isa.join(known, (self._isa.ontology == known.ontology) & (self._isa.child == known.concept), "left_anti"), "dangling child", "ontology", "child"))
        out = out.union(row(known.groupBy("ontology", "concept").count().where("count > 1"), "duplicate key", "ontology", "concept"))
        back = self._isa.select("ontology", F.col("child").alias("ancestor"), F.col("parent").alias("concept"))
        out = out.union(row(self.closure().join(back, ["ontology", "ancestor", "concept"], "left_semi"), "cycle", "ontology", "concept"))
        return out.union(row(self._relationships.where("arity <> size(concepts)"), "arity", "ontology", "relationship")).distinct()

    def tree_rows(self, ontology: str, concept: str, depth: int) -> DataFrame:
        """(path, level, concept, label) of the hierarchy below a concept, in display order when sorted by path."""
        below = self.closure().where((F.col("ontology") == ontology) & (F.col("ancestor") == concept) & (F.col("dist") <= depth)).select("ontology", "concept", F.col("dist").alias("level"))
        return below.join(self.root_paths(), ["ontology", "concept"]).join(self._concepts.select("ontology", "concept", "label"), ["ontology", "concept"]).select(F.concat_ws(" / ", "path").alias("path"), "level", "concept", "label")

    def show_tree(self, ontology: str, concept: str, depth: int = 2, limit: int = 10_000) -> str:
        """At most ``limit`` lines; a last line says so if there are more."""
        rows = self.tree_rows(ontology, concept, depth).orderBy("path").limit(limit + 1).collect()
        lines = ["  " * r.level + f"{r.label} [{r.concept}]" for r in rows[:limit]]
        return "\n".join(lines + ["... more"] * (len(rows) > limit))

    def survey(self) -> DataFrame:
        """(ontology, component, n) with the total over all ontologies (NULL) by grouping sets."""
        parts = {"concepts": self._concepts, "isa": self._isa, "attributes": self._attributes, "methods": self._methods, "relationships": self._relationships, "instances": self._instances}
        rows = None
        for name, df in parts.items():
            one = df.groupBy("ontology").agg(F.count(F.lit(1)).alias("c")).select("ontology", F.lit(name).alias("component"), "c")
            rows = one if rows is None else rows.union(one)
        return rows.groupingSets([["ontology", "component"], ["component"]], "ontology", "component").agg(F.sum("c").alias("n"))
