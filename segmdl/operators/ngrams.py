"""n-gram counts of all orders in one scan.

A context of n characters with the character next to it is a gram of n + 1 characters, whichever side the character is on. So grams are
counted once, for all lengths together, and both sides are views of the same table.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import entropy


def count_grams(sequences: DataFrame, lengths: list[int]) -> DataFrame:
    """corpus, len, gram, cnt of all grams of the lengths. A gram belongs to the sequence in which its last character lies.

    A batch of text is one array of characters, and a gram a number in base of its alphabet: only different grams leave a batch."""
    if sequences.isStreaming:
        return _exploded(sequences, lengths)

    def run(batches):
        for whole in batches:
            for b in entropy.one_corpus(whole):
                before, own = (pc.utf8_length(b.column(c)).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("left_halo", "text"))
                text = "".join(x for row in zip(b.column("left_halo").to_pylist(), b.column("text").to_pylist(), strict=True) for x in row)
                letters, codes = np.unique(entropy.codes_of(text), return_inverse=True)
                ends = np.cumsum(before + own)
                row = np.repeat(np.arange(len(own)), before + own)  # of each character
                first, end = (ends - own)[row], ends[row]
                weight = b.column("weight").to_numpy(zero_copy_only=False).astype(np.int64)
                for n in lengths:
                    place = np.arange(len(text))
                    start = place[(place + n <= end) & (place + n > first)]
                    if not len(start):
                        continue
                    at, cnt = _counted(text, codes, len(letters), start, n, weight[row[start]])
                    grams = [text[p : p + n] for p in at.tolist()]
                    yield pa.RecordBatch.from_arrays([pa.repeat(b.column("corpus")[0], len(grams)), pa.repeat(pa.scalar(n, pa.int32()), len(grams)), pa.array(grams, pa.string()), pa.array(cnt, pa.int64())], names=["corpus", "len", "gram", "cnt"])

    grams = sequences.select("corpus", "weight", "left_halo", "text").mapInArrow(run, "corpus string, len int, gram string, cnt bigint")
    return grams.groupBy("corpus", "len", "gram").agg(F.sum("cnt").alias("cnt"))


def _counted(text: str, codes: np.ndarray, base: int, start: np.ndarray, n: int, weight: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A place of each different gram that starts at one of the places, and the sum of its weights."""
    if base**n < entropy.NUMBERS:
        number = np.zeros(len(start), np.int64)
        for i in range(n):
            number = number * base + codes[start + i]
    else:
        known: dict = {}
        number = np.fromiter((known.setdefault(text[p : p + n], len(known)) for p in start.tolist()), np.int64, len(start))
    if base**n > entropy.PLACES:
        _, number = np.unique(number, return_inverse=True)
    most = int(number.max()) + 1
    cnt, at = np.zeros(most, np.int64), np.full(most, -1, np.int64)
    np.add.at(cnt, number, weight)
    at[number] = start
    there = at >= 0
    return at[there], cnt[there]


def _exploded(sequences: DataFrame, lengths: list[int]) -> DataFrame:
    """The same on a stream, by plain expressions."""
    text = F.concat("left_halo", "text")
    s = sequences.select("corpus", "weight", text.alias("t"), F.length("left_halo").alias("h"))

    def of(n: int):
        first = F.greatest(F.lit(1), F.col("h") + 1 - (n - 1))  # the first start whose gram ends in the sequence
        places = F.when(F.length("t") - (n - 1) >= first, F.sequence(first, F.length("t") - (n - 1))).otherwise(F.array().cast("array<int>"))
        return F.transform(places, lambda p: F.struct(F.lit(n).alias("len"), F.substring(F.col("t"), p, F.lit(n)).alias("gram")))

    grams = s.select("corpus", "weight", F.explode(F.concat(*[of(n) for n in lengths])).alias("x"))
    return grams.groupBy("corpus", F.col("x.len").alias("len"), F.col("x.gram").alias("gram")).agg(F.sum("weight").alias("cnt"))


def sides(grams: DataFrame) -> DataFrame:
    """corpus, n, side, ctx, sym, cnt: F has the context before the symbol, B after it."""
    n = F.col("len") - 1
    f = F.struct(F.lit("F").alias("side"), F.substring(F.col("gram"), F.lit(1), n).alias("ctx"), F.substring(F.col("gram"), F.col("len"), F.lit(1)).alias("sym"))
    b = F.struct(F.lit("B").alias("side"), F.substring(F.col("gram"), F.lit(2), n).alias("ctx"), F.substring(F.col("gram"), F.lit(1), F.lit(1)).alias("sym"))
    return grams.select("corpus", n.alias("n"), F.inline(F.array(f, b)), "cnt").select("corpus", "n", "side", "ctx", "sym", "cnt")


def count_all(sequences: DataFrame, n_max: int) -> DataFrame:
    """All orders 1..n_max and both sides from one scan."""
    return sides(count_grams(sequences, list(range(2, n_max + 2))))


def count_contexts(sequences: DataFrame, n: int, side: str | None = None) -> DataFrame:
    """One order, one side or both."""
    out = sides(count_grams(sequences, [n + 1]))
    return out if side is None else out.where(F.col("side") == side)
