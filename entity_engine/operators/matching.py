"""Match predicates and merge functions on pairs of records, as columns wherever possible.

A predicate is a function of two column makers: ``p(a, b)`` where ``a("name")`` is the column of the first record.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from entity_engine.functions.tokens import jaccard

Side = Callable[[str], Column]


def side(prefix: str) -> Side:
    return lambda name: F.col(f"{prefix}{name}")


def normalised(c: Column) -> Column:
    return F.trim(F.regexp_replace(F.lower(c), r"\s+", " "))


@dataclass(frozen=True)
class ExactKeys:
    """All columns equal, apart from case and blanks; ``null_safe``: two nulls are equal too."""

    columns: tuple[str, ...]
    null_safe: bool = False

    def __call__(self, a: Side, b: Side) -> Column:
        out = F.lit(True)
        for c in self.columns:
            x, y = normalised(a(c)), normalised(b(c))
            out = out & (x.eqNullSafe(y) if self.null_safe else F.coalesce(x == y, F.lit(False)))
        return out


@dataclass(frozen=True)
class JaccardAtLeast:
    column: str = "words"
    theta: float = 0.8

    def __call__(self, a: Side, b: Side) -> Column:
        return jaccard(a(self.column), b(self.column)) >= self.theta


@dataclass(frozen=True)
class ContainmentAtLeast:
    """The share of the smaller set that the larger one holds."""

    column: str = "words"
    theta: float = 0.8

    def __call__(self, a: Side, b: Side) -> Column:
        least = F.least(F.size(a(self.column)), F.size(b(self.column)))
        return (least > 0) & (F.size(F.array_intersect(a(self.column), b(self.column))) >= self.theta * least)


@dataclass(frozen=True)
class OverlapAtLeast:
    column: str = "words"
    count: int = 3

    def __call__(self, a: Side, b: Side) -> Column:
        return F.size(F.array_intersect(a(self.column), b(self.column))) >= self.count


@dataclass(frozen=True)
class EditWithin:
    """Edit distance of at most k, for typing errors."""

    column: str
    k: int = 2

    def __call__(self, a: Side, b: Side) -> Column:
        return F.coalesce(F.levenshtein(normalised(a(self.column)), normalised(b(self.column))) <= self.k, F.lit(False))


@dataclass(frozen=True)
class UnorderedEqual:
    """Two columns equal in either order, as first and last names that were swapped."""

    columns: tuple[str, str]

    def __call__(self, a: Side, b: Side) -> Column:
        x, y = self.columns
        both = F.array_sort(F.array(normalised(a(x)), normalised(a(y)))) == F.array_sort(F.array(normalised(b(x)), normalised(b(y))))
        known = a(x).isNotNull() & a(y).isNotNull() & b(x).isNotNull() & b(y).isNotNull()
        return known & both


@dataclass(frozen=True)
class Rules:
    """At least ``k_of`` of the rules hold; a rule on a missing value abstains."""

    rules: tuple
    k_of: int = 2

    def __call__(self, a: Side, b: Side) -> Column:
        votes = F.lit(0)
        for rule in self.rules:
            votes = votes + F.coalesce(rule(a, b).cast("int"), F.lit(0))
        return votes >= self.k_of


@dataclass(frozen=True)
class ScoreModel:
    """A logistic classifier on pair features, folded into one column."""

    features: tuple[Callable[[Side, Side], Column], ...]
    coefficients: tuple[float, ...]
    intercept: float
    cutoff: float = 0.5

    def score(self, a: Side, b: Side) -> Column:
        z = F.lit(self.intercept)
        for f, c in zip(self.features, self.coefficients, strict=True):
            z = z + F.coalesce(f(a, b).cast("double"), F.lit(0.0)) * c
        return 1 / (1 + F.exp(-z))

    def __call__(self, a: Side, b: Side) -> Column:
        return self.score(a, b) >= self.cutoff


def train_match_model(pairs: DataFrame, features: tuple, truth: str = "truth", cutoff: float = 0.5, weight: str | None = None) -> ScoreModel:
    """A ScoreModel by logistic regression on ``pairs`` (columns a_*, b_* and a 0/1 column), trained by Spark ML. ``weight``: how many pairs a row stands for."""
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import VectorAssembler

    a, b = side("a_"), side("b_")
    names = [f"f{i}" for i in range(len(features))]
    rows = pairs.select(F.col(truth).cast("double").alias("label"), *[F.coalesce(f(a, b).cast("double"), F.lit(0.0)).alias(n) for f, n in zip(features, names, strict=True)])
    if weight is None:
        fitted = LogisticRegression(maxIter=50, regParam=1e-3).fit(VectorAssembler(inputCols=names, outputCol="features").transform(rows))
        return ScoreModel(features, tuple(float(x) for x in np.asarray(fitted.coefficients)), float(fitted.intercept), cutoff)
    # Spark's own scaling takes weights for reliabilities; here they are repetitions, and features are scaled by the deviation of the repeated rows
    rows = pairs.select(F.col(weight).cast("double").alias("n"), F.col(truth).cast("double").alias("label"), *[F.coalesce(f(a, b).cast("double"), F.lit(0.0)).alias(n) for f, n in zip(features, names, strict=True)])
    n = F.col("n")
    means = rows.agg(F.sum(n), *[F.sum(n * F.col(c)) / F.sum(n) for c in names]).first()
    spread = rows.agg(*[F.sum(n * (F.col(c) - F.lit(m)) ** 2) for c, m in zip(names, means[1:], strict=True)]).first()
    scale = [float(np.sqrt(x / (means[0] - 1))) if x > 0 else 1.0 for x in spread]
    scaled = rows.select("label", "n", *[(F.col(c) / F.lit(x)).alias(c) for c, x in zip(names, scale, strict=True)])
    fitted = LogisticRegression(maxIter=50, regParam=1e-3, standardization=False, weightCol="n").fit(VectorAssembler(inputCols=names, outputCol="features").transform(scaled))
    return ScoreModel(features, tuple(float(x) / d for x, d in zip(np.asarray(fitted.coefficients), scale, strict=True)), float(fitted.intercept), cutoff)


def matched_by(pairs: DataFrame, records: DataFrame, match: Callable[[Side, Side], Column]) -> DataFrame:
    """(lo, hi) of the pairs on which ``match`` holds; ``records`` (rid and the columns it reads). The lower record's columns go to the higher one."""
    lo = records.select(F.col("rid").alias("lo"), *[F.col(c).alias(f"a_{c}") for c in records.columns if c != "rid"])
    hi = records.select(F.col("rid").alias("hi"), *[F.col(c).alias(f"b_{c}") for c in records.columns if c != "rid"])
    return pairs.select("lo", "hi").join(lo, "lo").join(hi, "hi").filter(match(side("a_"), side("b_"))).select("lo", "hi")


def lifted(pairs: DataFrame, fused: DataFrame, records: DataFrame, match: Callable[[Side, Side], Column]) -> DataFrame:
    """(lo, hi) of fused records (rid, contents) that share a base record or hold two base records on which ``match`` holds."""
    a, b = fused.select(F.col("rid").alias("lo"), F.col("contents").alias("ca")), fused.select(F.col("rid").alias("hi"), F.col("contents").alias("cb"))
    met = pairs.select("lo", "hi").join(a, "lo").join(b, "hi")
    shared = met.filter(F.arrays_overlap("ca", "cb")).select("lo", "hi")
    each = met.select("lo", "hi", F.explode("ca").alias("x"), "cb").select("lo", "hi", "x", F.explode("cb").alias("y")).filter("x <> y")
    base = matched_by(each.select(F.least("x", "y").alias("lo"), F.greatest("x", "y").alias("hi")).distinct(), records, match)
    base = base.select(F.col("lo").alias("p"), F.col("hi").alias("q"))
    hit = each.select("lo", "hi", F.least("x", "y").alias("p"), F.greatest("x", "y").alias("q")).join(base, ["p", "q"], "left_semi")
    return shared.union(hit.select("lo", "hi")).distinct()


def any_pair(bases_a: Column, bases_b: Column, theta: float) -> Column:
    """The Jaccard rule lifted to fused records: any base record of one matches any of the other."""
    return F.exists(bases_a, lambda x: F.exists(bases_b, lambda y: jaccard(x, y) >= theta))


def union_values(column: str) -> Column:
    """Merge: all different values, sorted."""
    return F.array_sort(F.collect_set(column))


def longest(column: str) -> Column:
    """Merge: the longest value; of equally long ones the least."""
    return F.min_by(column, F.struct(-F.length(column), F.col(column)))


def prefer_source(column: str, source: str, order: tuple[str, ...]) -> Column:
    """Merge: the value of the source that stands first in ``order``."""
    rank = F.lit(len(order))
    for i, s in reversed(list(enumerate(order))):
        rank = F.when(F.col(source) == s, F.lit(i)).otherwise(rank)
    return F.min_by(column, F.when(F.col(column).isNotNull(), F.struct(rank, F.col(column))))


def newest(column: str, when: str) -> Column:
    return F.max_by(column, F.struct(F.col(when), F.col(column)))
