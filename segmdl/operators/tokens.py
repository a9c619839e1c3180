"""From cuts to tokens and lexicons."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BASE = ["corpus", "seq_id", "text", "fixed", "gold", "weight"]


def pieces(text: Column, cuts: Column) -> Column:
    """The tokens between cuts, as an array."""
    starts = F.concat(F.array(F.lit(0)), cuts)
    ends = F.concat(cuts, F.array(F.length(text)))
    return F.zip_with(starts, ends, lambda a, b: F.substring(text, a + 1, b - a))


def spans(text: Column, cuts: Column) -> Column:
    """The tokens' (start, end), as an array of structs."""
    return F.zip_with(F.concat(F.array(F.lit(0)), cuts), F.concat(cuts, F.array(F.length(text))), lambda a, b: F.struct(a.alias("s"), b.alias("e")))


def with_fixed(cuts: Column, fixed: Column) -> Column:
    """Known breaks are cuts in every hypothesis."""
    return F.array_sort(F.array_union(cuts, fixed))


def cut_where(scored: DataFrame, beta: Column) -> Column:
    """Gaps whose score is strictly above beta, and the known breaks."""
    above = F.filter(F.transform(F.col("scores"), lambda h, i: F.when(h > beta, (i + 1).cast("int"))), lambda g: g.isNotNull())
    return with_fixed(above, F.col("fixed"))


def cut_at(scored: DataFrame, beta_q: int | Column) -> DataFrame:
    """Fixed-threshold chunking of packed scores."""
    beta = F.lit(beta_q) if isinstance(beta_q, int) else beta_q
    return scored.select(*BASE, cut_where(scored, beta).alias("cuts"))


def tokens_from_cuts(segmented: DataFrame) -> DataFrame:
    """One row a token: corpus, seq_id, i, start, end, token, weight."""
    rows = segmented.select("corpus", "seq_id", "weight", "text", F.posexplode(spans(F.col("text"), F.col("cuts"))).alias("i", "x"))
    return rows.select("corpus", "seq_id", "i", F.col("x.s").alias("start"), F.col("x.e").alias("end"), F.substring(F.col("text"), F.col("x.s") + 1, F.col("x.e") - F.col("x.s")).alias("token"), "weight")


def lexicon(segmented: DataFrame, *keys: str) -> DataFrame:
    """corpus (and further keys), word, cnt; tokens are summed before they are shuffled."""
    by = ["corpus", *keys]
    return segmented.select(*by, F.explode(pieces(F.col("text"), F.col("cuts"))).alias("word"), "weight").groupBy(*by, "word").agg(F.sum("weight").alias("cnt"))


def gold_segmented(sequences: DataFrame) -> DataFrame:
    """The true segmentation as a hypothesis."""
    return sequences.select(*BASE, F.col("gold").alias("cuts"))
