"""A monotone black-box matcher as a formula: the minimal score levels that it accepts."""

from __future__ import annotations

from collections.abc import Callable
from itertools import product

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..formula import Formula


def vectors_by_sum(levels: dict[str, int], total: int) -> list[tuple[int, ...]]:
    return [v for v in product(*(range(m + 1) for m in levels.values())) if sum(v) == total]


def blackbox_to_formula(decide: Callable[[list[tuple[int, ...]]], list[bool]], levels: dict[str, int]) -> tuple[Formula, list[tuple[int, ...]]]:
    """Search level vectors from single predicates up and keep minimal accepting ones.

    levels: attribute -> its highest level. decide is asked once for each sum of levels. A vector above an
    accepted one is never asked (the matcher is taken to be monotone). A literal is <attribute>_<level>. A matcher
    that accepts no vector is a rule without clauses.
    """
    names, minimal = list(levels), []
    for total in range(1, sum(levels.values()) + 1):
        ask = [v for v in vectors_by_sum(levels, total) if not any(all(a <= b for a, b in zip(m, v)) for m in minimal)]
        if not ask:
            break
        minimal += [v for v, ok in zip(ask, decide(ask)) if ok]
    clauses = [frozenset(f"{n}_{k}" for n, k in zip(names, v) if k) for v in minimal]
    return Formula(frozenset(clauses)), minimal


def monotonicity_violations(spark: SparkSession, names: list[str], decided: list[tuple[tuple[int, ...], bool]]) -> DataFrame:
    """(below, above): level vectors v <= w of which v is accepted and w is not. The lattice is small: levels are few."""
    lattice = spark.createDataFrame([(*v, bool(ok)) for v, ok in decided], ", ".join([*(f"`{n}` int" for n in names), "ok boolean"]))
    x, y = lattice.where("ok").alias("x"), lattice.where("NOT ok").alias("y")
    below = F.lit(True)
    for n in names:
        below = below & (F.col(f"x.`{n}`") <= F.col(f"y.`{n}`"))
    vec = lambda s: F.array(*[F.col(f"{s}.`{n}`") for n in names])
    return x.join(y, below).select(vec("x").alias("below"), vec("y").alias("above"))


def train_forest(pairs: DataFrame, features: list[str], label: str = "label", trees: int = 100, seed: int = 1):
    """A forest of trees over random subsets of the features; a pipeline model that adds a 0/1 prediction."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import RandomForestClassifier
    from pyspark.ml.feature import VectorAssembler

    rf = RandomForestClassifier(labelCol=label, featuresCol="features", numTrees=trees, maxDepth=4, featureSubsetStrategy="sqrt", seed=seed)
    return Pipeline(stages=[VectorAssembler(inputCols=features, outputCol="features"), rf]).fit(pairs)


def forest_decider(spark: SparkSession, model, names: list[str]) -> Callable:
    """A decide function for blackbox_to_formula: one transform for all vectors of a sum."""

    def decide(vectors):
        df = spark.createDataFrame([(i, *map(float, v)) for i, v in enumerate(vectors)], ", ".join(["i int", *(f"`{n}` double" for n in names)]))
        got = {r["i"]: r["prediction"] > 0.5 for r in model.transform(df).select("i", "prediction").collect()}
        return [got[i] for i in range(len(vectors))]

    return decide
