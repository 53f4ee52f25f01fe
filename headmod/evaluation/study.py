"""The experiments: a knowledge base of the training months, all methods on the test months, and their variations."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from headmod.baselines import roles
from headmod.detect.pair import detect_pair
from headmod.evaluation.labels import labelled_queries
from headmod.evaluation.measures import judged, rates
from headmod.patterns.instances import training_pairs
from headmod.patterns.lift import score_patterns_factorised, top_patterns
from headmod.sources.folders import dropped, stored
from headmod.sources.isa import lexicon, star_isa
from headmod.sources.query_log import sales_log, table
from headmod.taxonomy.conceptualize import conceptualize
from headmod.taxonomy.typicality import concept_entropy, self_concepts, typicality

METHODS = ("entity_role", "entity_pair", "concept_role", "concept_pair")
MIN_FREQ = 2


@dataclass
class Base:
    """What the methods learn from: taxonomy, concepts, training pairs, patterns, and tables that measures share."""

    isa: DataFrame
    typ: DataFrame
    selves: DataFrame
    concepts: DataFrame
    pairs: DataFrame
    patterns: DataFrame
    log: DataFrame
    extra: dict = field(default_factory=dict)

    def keep(self, name: str, make) -> DataFrame | tuple:
        """A table (or tuple of tables) that several measures read, written to the shared folder once."""
        if name not in self.extra:
            made = make()
            self.extra[name] = tuple(stored(d, name) for d in made) if isinstance(made, tuple) else stored(made, name)
        return self.extra[name]

    def tables(self) -> list[DataFrame]:
        return [self.isa, self.concepts, self.pairs, self.patterns, *(x for v in self.extra.values() for x in (v if isinstance(v, tuple) else (v,)))]


#: Bases and logs of this session by folder and options. They are files of the shared folder, so nothing stays in memory.
_BASES: dict = {}
_LOGS: dict = {}


def _remember(kept: dict, key: tuple, make):
    for old in [k for k in kept if k[0] != key[0]]:  # of a session that has ended
        del kept[old]
    if key not in kept:
        kept[key] = make()
    return kept[key]


def bases() -> list[Base]:
    return list(_BASES.values())


def forget() -> None:
    """Delete the tables of every base and log; what was not collected yet can no longer be read."""
    for b in _BASES.values():
        for d in b.tables():
            dropped(d)
    for log in _LOGS.values():
        dropped(log)
    _BASES.clear()
    _LOGS.clear()


def shared_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The templated log, written once for the base tables that are made of it."""
    return _remember(_LOGS, (spark.sparkContext.applicationId, sf_dir), lambda: stored(sales_log(spark, sf_dir), "log"))


def unseen_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Names that training leaves out: a fifth of them, by their smallest part key."""
    part = table(spark, sf_dir, "part").groupBy(F.lower("p_name").alias("term")).agg(F.min("p_partkey").alias("k"))
    return part.where("k % 5 = 0").select("term")


def without_terms(pairs: DataFrame, terms: DataFrame) -> DataFrame:
    gone = lambda c: terms.select(F.col("term").alias(c))
    return pairs.join(gone("head"), "head", "left_anti").join(gone("modifier"), "modifier", "left_anti")


def knowledge(spark: SparkSession, sf_dir: str, k: int = 10, mode: str = "joint", hold_out: bool = True, min_freq: int = MIN_FREQ, pure: tuple[str, ...] = ()) -> Base:
    """What the methods learn from: pairs mined from the texts of the training months (noise, unknown terms and rare inner
    directions removed; pure modifiers too, where they are given), lifted to patterns.

    Its tables are written to the shared folder, since every method and measure reads them.
    """

    def make() -> Base:
        isa = stored(star_isa(spark, sf_dir), "isa")
        typ = typicality(isa)
        selves = self_concepts(isa, concept_entropy(typ))
        concepts = stored(conceptualize(typ, k, mode, selves), "concepts")
        log = shared_log(spark, sf_dir)
        pairs = training_pairs(log, lexicon(isa), min_freq, list(pure))
        if hold_out:
            pairs = without_terms(pairs, unseen_names(spark, sf_dir))
        pairs = stored(pairs, "pairs")
        return Base(isa, typ, selves, concepts, pairs, stored(score_patterns_factorised(pairs, concepts), "patterns"), log)

    key = (spark.sparkContext.applicationId, sf_dir, k, mode, hold_out, min_freq, pure)
    return _remember(_BASES, key, make)


def run_method(method: str, base: Base, pairs: DataFrame, size: int | None = None) -> DataFrame:
    """a, b, head by one method, its dictionary cut to a size."""
    if method == "entity_role":
        return roles.entity_role_detect(pairs, roles.entity_role_train(base.pairs, size))
    if method == "entity_pair":
        return roles.entity_pair_detect(pairs, roles.entity_pair_train(base.pairs, size))
    if method == "concept_role":
        return roles.concept_role_detect(pairs, base.concepts, roles.concept_role_train(base.pairs, base.concepts, size))
    patterns = base.patterns if size is None else top_patterns(base.patterns, size)
    return detect_pair(pairs, base.concepts, patterns).select("a", "b", "head")


def outcomes(base: Base, methods=METHODS, size: int | None = None, truth: DataFrame | None = None) -> DataFrame:
    """Test rows of every method with their outcome."""
    truth = base.keep("truth", lambda: labelled_queries(base.log)) if truth is None else truth
    pairs, out = truth.select("a", "b").distinct(), None
    for m in methods:
        rows = judged(run_method(m, base, pairs, size), truth).withColumn("method", F.lit(m))
        out = rows if out is None else out.unionByName(rows)
    return out


def compare_methods(base: Base, *by: str, weight: str = "traffic") -> DataFrame:
    return rates(outcomes(base), "method", *by, weight=weight)


def size_sweep(base: Base, sizes=(5, 10, 50, 100, None), methods=METHODS) -> DataFrame:
    """Rates of every method at each dictionary size (null: all)."""
    out = None
    for s in sizes:
        rows = rates(outcomes(base, methods, s), "method").withColumn("size", F.lit(s).cast("long"))
        out = rows if out is None else out.unionByName(rows)
    return out


def cross_validate(base: Base, folds: int = 5, methods=("entity_role", "concept_pair"), min_freq: int = MIN_FREQ) -> DataFrame:
    """Mean rates of methods whose training leaves out the pairs under test, by folds of pairs.

    A pair's fold is a rank over its canonical names' lengths and characters, so that other engines agree.
    """
    code = lambda c: F.length(c) * 7 + F.ascii(F.substring(c, 1, 1)) + F.ascii(F.substring(c, -1, 1)) * 3
    fold = lambda a, b: F.pmod(code(a) * 5 + code(b), F.lit(folds))
    truth = labelled_queries(base.log).withColumn("fold", fold("a", "b"))
    every = base.pairs.withColumn("fold", fold(F.least("head", "modifier"), F.greatest("head", "modifier")))
    out = None
    for i in range(folds):
        own = every.where(F.col("fold") != i).drop("fold")
        part = Base(base.isa, base.typ, base.selves, base.concepts, own, score_patterns_factorised(own, base.concepts), base.log)
        rows = rates(outcomes(part, methods, truth=truth.where(F.col("fold") == i)), "method")
        out = rows if out is None else out.unionByName(rows)
    return out.groupBy("method").agg(F.avg("accuracy").alias("accuracy"), F.avg("not_identifiable").alias("not_identifiable"), F.count("*").alias("folds"))
