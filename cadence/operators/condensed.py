"""Condensed and derived results of a set of patterns (pattern: sorted array of codes, reg, cnt)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def subsets_one_less(patterns: DataFrame) -> DataFrame:
    """(pattern, sub): each pattern with its subsets of one item less."""
    return patterns.where(F.size("pattern") > 1).select("pattern", "reg", "cnt", F.explode(F.transform(F.sequence(F.lit(1), F.size("pattern")), lambda k: F.concat(F.slice("pattern", F.lit(1), k - 1), F.slice("pattern", k + 1, F.size("pattern"))))).alias("sub"))


def check_closure(patterns: DataFrame) -> DataFrame:
    """Subsets of regular patterns that are missing: none, as regularity never falls when items are added."""
    return subsets_one_less(patterns).select(F.col("sub").alias("pattern")).distinct().join(patterns.select("pattern"), "pattern", "left_anti")


def maximal(patterns: DataFrame) -> DataFrame:
    """Patterns without a regular superset; as all subsets are regular too, supersets of one more item tell."""
    return patterns.join(subsets_one_less(patterns).select(F.col("sub").alias("pattern")).distinct(), "pattern", "left_anti")


def closed(patterns: DataFrame) -> DataFrame:
    """Patterns without a superset of the same number of positions."""
    more = subsets_one_less(patterns).select(F.col("sub").alias("pattern"), "cnt").distinct()
    return patterns.join(more, ["pattern", "cnt"], "left_anti")


def top_k_steady(patterns: DataFrame, k: int, by: str | None = None) -> DataFrame:
    """The k of smallest regularity, ties in pattern order; with `by`, of each value of it."""
    if by is None:
        return patterns.orderBy("reg", "pattern").limit(k)
    w = Window.partitionBy(by).orderBy("reg", "pattern")
    return patterns.withColumn("__r", F.row_number().over(w)).where(F.col("__r") <= k).drop("__r")


def rules(patterns: DataFrame, min_confidence: float) -> DataFrame:
    """(antecedent, consequent, confidence) with one item on the right."""
    pairs = subsets_one_less(patterns)
    base = patterns.select(F.col("pattern").alias("sub"), F.col("cnt").alias("sub_cnt"))
    made = pairs.join(base, "sub").select(F.col("sub").alias("antecedent"), F.array_except("pattern", "sub").alias("consequent"), "cnt", "sub_cnt")
    return made.where(F.col("cnt") >= min_confidence * F.col("sub_cnt"))
