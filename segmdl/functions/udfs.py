"""Functions for SQL users: segmentation with a frozen lexicon, entropy as an aggregate, table functions for grams and tokens."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.bayes import viterbi

#: Words that a frozen lexicon may broadcast; a larger one is pruned by its caller.
MOST_WORDS = 5_000_000


def lexicon_bits(counts: dict[str, int]) -> dict[str, float]:
    total = sum(counts.values())
    return {w: math.log2(total / c) for w, c in counts.items()}


def segment_with_lexicon(spark: SparkSession, counts: dict[str, int], unknown: float = 40.0):
    """A pandas UDF text -> tokens: the cheapest way to write the text in words of the lexicon."""
    if len(counts) > MOST_WORDS:
        raise ValueError(f"{len(counts)} words are too many to broadcast")
    shared = spark.sparkContext.broadcast((lexicon_bits(counts), max(map(len, counts), default=1)))

    @F.pandas_udf(T.ArrayType(T.StringType()))
    def segment(texts: pd.Series) -> pd.Series:
        bits, longest = shared.value
        out = []
        for t in texts:
            if t is None:
                out.append(None)
                continue
            ends = [0, *viterbi(t, bits, longest, set(), unknown), len(t)]
            out.append([t[a:b] for a, b in zip(ends, ends[1:], strict=False)] if t else [])
        return pd.Series(out, index=texts.index, dtype=object)

    return segment


@F.pandas_udf(T.DoubleType())
def entropy_bits(cnt: pd.Series) -> float:
    """Entropy in bits of a group's counts, as an aggregate."""
    total = float(cnt.sum())
    return math.log2(total) - float(sum(c * math.log2(c) for c in cnt if c > 0)) / total if total > 0 else 0.0


@F.udtf(returnType=T.StructType([T.StructField("gap", T.IntegerType()), *[T.StructField(c, T.StringType()) for c in ("side", "ctx", "sym")]]))
class NgramsOf:
    """(gap, side, ctx, sym) of order n: what stands before the gap with the character behind it, and the reverse."""

    def eval(self, text: str, n: int):
        if text is None:
            return
        for k in range(1, len(text)):
            if k >= n:
                yield k, "F", text[k - n : k], text[k]
            if len(text) - k >= n:
                yield k, "B", text[k : k + n], text[k - 1]


@F.udtf(returnType=T.StructType([T.StructField("i", T.IntegerType()), T.StructField("token", T.StringType()), T.StructField("start", T.IntegerType()), T.StructField("end", T.IntegerType())]))
class TokensOf:
    """(i, token, start, end) of a text between cuts."""

    def eval(self, text: str, cuts: list):
        if text is None:
            return
        ends = [0, *(cuts or []), len(text)]
        for i, (a, b) in enumerate(zip(ends, ends[1:], strict=False)):
            yield i, text[a:b], a, b


def register_all(spark: SparkSession) -> None:
    """ngrams_of, tokens_of, entropy_bits, and the plain SQL functions flog and f_score."""
    spark.udtf.register("ngrams_of", NgramsOf)
    spark.udtf.register("tokens_of", TokensOf)
    spark.udf.register("entropy_bits", entropy_bits)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION flog(x DOUBLE) RETURNS DOUBLE RETURN CASE WHEN x > 0 THEN x * log2(x) ELSE 0 END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION f_score(p DOUBLE, r DOUBLE) RETURNS DOUBLE RETURN CASE WHEN p + r > 0 THEN 2 * p * r / (p + r) ELSE 0 END")
