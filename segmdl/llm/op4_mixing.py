"""Mixing sources to target weights by hash thresholds, without sorting documents.

Every document has a fixed hash. A source takes all its documents a whole number of times and those below a hash threshold once
more, so smaller budgets are subsets of larger ones. Thresholds come from histograms: words are summed by source and hash bucket,
the bucket in which the budget ends is split by further bits, and only that bucket is looked at again, until it holds one hash.
The boundary hash is taken if that comes nearer to the budget.

Null text has no words; null is a source of its own, the last; a source without words gets 0; rows of equal doc_id share a hash
and so a fate; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch, clean_columns, fresh, word_count

BITS, STEPS = 56, (12, 16, 16, 12)


def document_hash(doc_id, seed: str) -> F.Column:
    """56 bits of an MD5, the same in any engine and on any partitioning."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(seed), F.coalesce(doc_id.cast("string"), F.lit("")))), 1, 14), 16, 10).cast("long")


def capped_targets(sources: DataFrame, weights: tuple, cap: int) -> DataFrame:
    """sources (source, source_size) with target: shares by weight of all words, none above cap times its size.

    The repeated sharing of the excess ends at one level: each gets the lesser of its cap and level times its weight. With the
    sources in order of cap over weight the capped ones are a prefix, so the level follows from running sums.
    One row a source is all that this sees."""
    place = F.row_number().over(Window.orderBy(F.col("source").isNull(), F.encode(F.col("source"), "utf-8"))) - 1
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (place % len(weights) + 1).cast("int"))
    s = sources.withColumn("w", weight).withColumn("most", F.col("source_size") * float(cap))
    order = Window.orderBy(F.col("most") / F.col("w"), F.col("source").isNull(), "source")
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy()
    s = s.withColumn("total", F.sum("source_size").over(whole)).withColumn("all_w", F.sum("w").over(whole))
    s = s.withColumn("full", F.coalesce(F.sum("most").over(before), F.lit(0.0))).withColumn("used", F.coalesce(F.sum("w").over(before), F.lit(0.0)))
    # The level if this one and all after it are below their caps; the first for which that holds is the right one.
    s = s.withColumn("level", (F.col("total") - F.col("full")) / (F.col("all_w") - F.col("used")))
    fits = F.when(F.col("most") >= F.col("level") * F.col("w"), F.col("level"))
    s = s.withColumn("level", F.max(fits).over(whole))  # levels only fall after the first that fits
    return s.select("source", "source_size", F.least("most", F.col("level") * F.col("w")).alias("target"))


def thresholds(sized: DataFrame, targets: DataFrame, scratch: Scratch) -> DataFrame:
    """(source, times, limit): documents with a hash below limit are taken times + 1, the others times."""
    t = targets.where("source_size > 0").select(
        F.col("source").alias("src"),
        F.floor(F.col("target") / F.col("source_size")).alias("times"),
        (F.col("target") - F.floor(F.col("target") / F.col("source_size")) * F.col("source_size")).alias("budget"),
    )
    state = t.select("src", "times", "budget", F.lit(0).cast("long").alias("low"), F.lit(0.0).alias("below"))
    done = 0
    for k, bits in enumerate(STEPS):
        done += bits
        width = 1 << (BITS - done)
        span = 1 << (BITS - done + bits)
        a = sized.where("size > 0")
        # Only the boundary bucket of the round before is read on.
        near = a.join(state, a["source"].eqNullSafe(state["src"])).where((F.col("h") >= F.col("low")) & (F.col("h") < F.col("low") + span))
        bucket = F.floor((F.col("h") - F.col("low")) / width)
        sums = near.groupBy("src", "times", "budget", "low", "below", bucket.alias("b")).agg(F.sum("size").alias("n"))
        run = Window.partitionBy("src").orderBy("b").rowsBetween(Window.unboundedPreceding, Window.currentRow)
        # The bucket that holds the budget's end; the last one if the budget takes all.
        sums = sums.withColumn("upto", F.col("below") + F.sum("n").over(run))
        last = F.max("b").over(Window.partitionBy("src"))
        sums = sums.withColumn("hit", (F.col("upto") > F.col("budget")) | (F.col("b") == last))
        first = sums.where("hit").groupBy("src", "times", "budget", "low", "below").agg(F.min_by(F.struct("b", "n", "upto"), "b").alias("x"))
        state = scratch.save(
            first.select("src", "times", "budget", (F.col("low") + F.col("x.b") * width).cast("long").alias("low"), (F.col("x.upto") - F.col("x.n")).cast("double").alias("below"), F.col("x.n").alias("n")),
            f"level-{k}",
        )
    nearer = F.col("budget") - F.col("below") > F.col("below") + F.col("n") - F.col("budget")
    return state.select("src", "times", (F.col("low") + F.when(nearer, 1).otherwise(0)).alias("limit"))


def source_limits(docs: DataFrame, weights: tuple, cap: int, seed: str, scratch: Scratch) -> tuple[DataFrame, DataFrame]:
    """doc_id, source, size, h of every row; and src, source_size, target, times, limit of every source."""
    rows = clean_columns(docs, "doc_id", "text", "source")
    sized = scratch.save(rows.select("doc_id", "source", word_count(F.col("text")).alias("size"), document_hash(F.col("doc_id"), seed).alias("h")), "sizes")
    targets = scratch.save(capped_targets(sized.groupBy("source").agg(F.sum("size").alias("source_size")), weights, cap), "targets")
    limits = thresholds(sized, targets, scratch)
    per = targets.join(limits, targets["source"].eqNullSafe(limits["src"]), "left").select(F.col("source").alias("src"), "source_size", F.coalesce("target", F.lit(0.0)).alias("target"), F.coalesce("times", F.lit(0)).cast("int").alias("times"), F.coalesce("limit", F.lit(0)).alias("limit"))
    return sized, scratch.save(per, "limits")


def mix_counts(docs: DataFrame, weights: tuple = (5, 2, 1), cap: int = 3, seed: str = "mix") -> DataFrame:
    """doc_id, size, source_size, target, taken of every row of docs (doc_id, text, source)."""
    sized, per = source_limits(docs, weights, cap, seed, Scratch(docs.sparkSession, "mixing"))
    taken = F.col("size") * (F.col("times") + F.when(F.col("h") < F.col("limit"), 1).otherwise(0))
    return sized.join(per, sized["source"].eqNullSafe(per["src"])).select("doc_id", "size", "source_size", "target", taken.cast("long").alias("taken"))


def mixed_rows(docs: DataFrame, weights: tuple = (5, 2, 1), cap: int = 3, seed: str = "mix") -> DataFrame:
    """docs with every row as often as the mix takes it; rows without words are not taken. Only the table of sources is joined."""
    _, per = source_limits(docs, weights, cap, seed, Scratch(docs.sparkSession, "mixing"))
    src, whole, limit, n = fresh(docs, "src", "times", "limit", "n")
    per = per.select(F.col("src").alias(src), F.col("times").alias(whole), F.col("limit").alias(limit))
    times = F.when(word_count(docs["text"]) > 0, F.col(whole) + F.when(document_hash(docs["doc_id"], seed) < F.col(limit), 1).otherwise(0)).otherwise(0)
    rows = docs.join(per, docs["source"].eqNullSafe(per[src])).withColumn(n, times).where(F.col(n) > 0)
    (k,) = fresh(rows, "k")
    return rows.select(*[F.col(f"`{c}`") for c in docs.columns], F.explode(F.sequence(F.lit(1), F.col(n))).alias(k)).drop(k)
