"""Precision, recall and F of boundaries, tokens and lexicons."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .tokens import pieces, spans


def prf(df: DataFrame, correct: str = "correct", output: str = "output", gold: str = "gold") -> DataFrame:
    """Adds precision, recall and their harmonic mean; what is undefined is 0."""
    ratio = lambda a, b: F.coalesce(F.try_divide(F.col(a).cast("double"), F.col(b).cast("double")), F.lit(0.0))
    d = df.withColumn("precision", ratio(correct, output)).withColumn("recall", ratio(correct, gold))
    f = F.coalesce(F.try_divide(2 * F.col("precision") * F.col("recall"), F.col("precision") + F.col("recall")), F.lit(0.0))
    return d.withColumn("f", f)


def f_value(precision: float, recall: float) -> float:
    return 2 * precision * recall / (precision + recall) if precision + recall else 0.0


def _free(gaps: str, count_fixed: bool) -> Column:
    return F.col(gaps) if count_fixed else F.array_except(gaps, "fixed")


def _sums(segmented: DataFrame, unit: str, correct: Column, output: Column, gold: Column, keys: tuple) -> DataFrame:
    by = ["corpus", *keys]
    w = F.col("weight")
    g = segmented.groupBy(*by).agg(F.sum(correct * w).cast("bigint").alias("correct"), F.sum(output * w).cast("bigint").alias("output"), F.sum(gold * w).cast("bigint").alias("gold"))
    return prf(g.withColumn("unit", F.lit(unit))).select(*by, "unit", "correct", "output", "gold", "precision", "recall", "f")


def boundary(segmented: DataFrame, *keys: str, count_fixed: bool = False) -> DataFrame:
    """Each cut for itself; known breaks count on neither side unless asked for."""
    c, g = _free("cuts", count_fixed), _free("gold", count_fixed)
    return _sums(segmented, "boundary", F.size(F.array_intersect(c, g)), F.size(c), F.size(g), keys)


def token(segmented: DataFrame, *keys: str) -> DataFrame:
    """Both ends right and no cut inside: equal spans."""
    t = F.col("text")
    a, b = spans(t, F.col("cuts")), spans(t, F.col("gold"))
    return _sums(segmented, "token", F.size(F.array_intersect(a, b)), F.size("cuts") + 1, F.size("gold") + 1, keys)


def lexicon(segmented: DataFrame, *keys: str) -> DataFrame:
    """Distinct words against distinct true words."""
    by = ["corpus", *keys]
    mine = segmented.select(*by, F.explode(pieces(F.col("text"), F.col("cuts"))).alias("word")).distinct().withColumn("o", F.lit(1))
    true = segmented.select(*by, F.explode(pieces(F.col("text"), F.col("gold"))).alias("word")).distinct().withColumn("g", F.lit(1))
    both = mine.join(true, [*by, "word"], "full")
    g = both.groupBy(*by).agg(F.count(F.when(F.col("o").isNotNull() & F.col("g").isNotNull(), 1)).alias("correct"), F.count("o").alias("output"), F.count("g").alias("gold"))
    return prf(g.withColumn("unit", F.lit("lexicon"))).select(*by, "unit", "correct", "output", "gold", "precision", "recall", "f")


def all_units(segmented: DataFrame, *keys: str) -> DataFrame:
    return boundary(segmented, *keys).unionByName(token(segmented, *keys)).unionByName(lexicon(segmented, *keys))
