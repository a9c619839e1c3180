"""What the method is compared with: entropy rises, random and extreme starts, exhaustive search, other chunkers."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.tables import broadcast_if_small, keep, merged
from . import entropy, mdl, tokens
from .entropy import SCALE


def rise_table(table: DataFrame) -> DataFrame:
    """corpus, n, side, ctx, rise_q: how much more uncertain a context is than the same one before its character nearest to the gap."""
    n = F.col("n") - 1
    inner = F.when(F.col("side") == "F", F.substring(F.col("ctx"), F.lit(1), n)).otherwise(F.substring(F.col("ctx"), F.lit(2), n))
    child = table.where("n > 1").select("corpus", n.alias("pn"), "side", inner.alias("pctx"), "n", "ctx", "h_q")
    parent = table.select("corpus", F.col("n").alias("pn"), "side", F.col("ctx").alias("pctx"), F.col("h_q").alias("p_q"))
    return child.join(merged(parent), ["corpus", "pn", "side", "pctx"]).select("corpus", "n", "side", "ctx", (F.col("h_q") - F.col("p_q")).alias("rise_q"))


def gap_rises(sequences: DataFrame, table: DataFrame, n_max: int) -> DataFrame:
    """corpus, seq_id, gap, f_q, b_q: the greatest rise over orders 2..n_max on either side; null where none fits."""
    gaps = entropy.gap_contexts(sequences, list(range(2, n_max + 1)))
    hit = gaps.join(broadcast_if_small(keep(rise_table(table), "rise_table")), ["corpus", "n", "side", "ctx"])
    return hit.groupBy("corpus", "seq_id", "gap").agg(F.max(F.when(F.col("side") == "F", F.col("rise_q"))).alias("f_q"), F.max(F.when(F.col("side") == "B", F.col("rise_q"))).alias("b_q"))


def packed_rises(sequences: DataFrame, table: DataFrame, n_max: int, limit: int | None = None) -> DataFrame:
    """sequences with scores array<bigint>: of each gap the greatest rise over orders 2..n_max and both sides, entropy.NOTHING where none fits. Breaks of both directions merged are the
    gaps above a threshold. A table of a checked size is held by every task; a longer one is joined."""
    limit = entropy.MODEL_CHARS if limit is None else limit
    rises = keep(rise_table(table).where(F.col("n") <= n_max).withColumnRenamed("rise_q", "h_q"), "rise_table")
    if (rises.agg(F.sum(F.length("ctx") + 8)).first()[0] or 0) <= limit:
        return entropy.packed(sequences, rises, list(range(2, n_max + 1)), "FB", greatest=True)
    found = gap_rises(sequences, table, n_max).select("corpus", "seq_id", "gap", F.greatest("f_q", "b_q").alias("h_q"))  # greatest leaves nulls out
    every = sequences.where(F.length("text") > 1).select("corpus", "seq_id", F.explode(F.sequence(F.lit(1), F.length("text") - 1)).alias("gap"))
    gaps = every.join(merged(found), ["corpus", "seq_id", "gap"], "left").withColumn("h_q", F.coalesce("h_q", F.lit(entropy.NOTHING)))
    return entropy.pack_scores(sequences, gaps)


def tune_packed(rises: DataFrame, alphas: list[float]) -> DataFrame:
    """What tune_alpha gives, from packed rises: one scan for all thresholds."""
    from .evaluate import prf

    tries = [round(a * SCALE) for a in alphas]
    names = ["corpus", "alpha_q", "correct", "output", "gold"]

    def run(batches):
        for whole in batches:
            for b in entropy.one_corpus(whole):
                scores, gold = b.column("scores"), b.column("gold")
                n, k = (pc.fill_null(pc.list_value_length(x), 0).to_numpy(zero_copy_only=False).astype(np.int64) for x in (scores, gold))
                flat, true = (pc.list_flatten(x).to_numpy(zero_copy_only=False).astype(np.int64) for x in (scores, gold))
                weight = b.column("weight").to_numpy(zero_copy_only=False).astype(np.int64)
                mine, at = np.repeat(weight, n), np.repeat(np.cumsum(n) - n, k) + true - 1
                own = np.repeat(weight, k)
                rows = [(int(own[flat[at] > a].sum()), int(mine[flat > a].sum()), int(own.sum())) for a in tries]
                yield pa.RecordBatch.from_arrays([pa.repeat(b.column("corpus")[0], len(rows)), pa.array(tries, pa.int64()), *[pa.array(x, pa.int64()) for x in zip(*rows, strict=True)]], names=names)

    found = rises.select("corpus", "text", "gold", "weight", "scores").mapInArrow(run, "corpus string, alpha_q bigint, correct bigint, output bigint, gold bigint")
    return prf(found.groupBy("corpus", "alpha_q").agg(*[F.sum(c).alias(c) for c in names[2:]]).where("output > 0"))


def rise_condition(alpha_q: Column, combine: str = "union") -> Column:
    """Breaks of both directions are found apart and merged after."""
    f, b = (F.coalesce(F.col(c) > alpha_q, F.lit(False)) for c in ("f_q", "b_q"))
    return (f | b) if combine == "union" else (f & b)


def _with_cuts(sequences: DataFrame, gaps: DataFrame, *keys: str) -> DataFrame:
    """Sequences (for each value of further keys in gaps) with cuts from rows (corpus, seq_id, gap)."""
    c = gaps.groupBy("corpus", *keys, "seq_id").agg(F.array_sort(F.collect_list("gap")).alias("_cuts"))
    if keys:
        every = gaps.select(*keys).distinct()
        sequences = sequences.crossJoin(F.broadcast(every))  # a grid of parameters, a few rows
    s = sequences.join(merged(c), ["corpus", *keys, "seq_id"], "left")
    return s.select(*keys, *tokens.BASE, tokens.with_fixed(F.coalesce("_cuts", F.array().cast("array<int>")), F.col("fixed")).alias("cuts"))


def entropy_rise(sequences: DataFrame, table: DataFrame, n_max: int, alpha: float, combine: str = "union") -> DataFrame:
    """The entropy-rise heuristic with one threshold for all orders."""
    rises = gap_rises(sequences, table, n_max)
    return _with_cuts(sequences, rises.where(rise_condition(F.lit(round(alpha * SCALE)), combine)).select("corpus", "seq_id", "gap"))


def tune_alpha(sequences: DataFrame, table: DataFrame, n_max: int, alphas: list[float], combine: str = "union") -> DataFrame:
    """corpus, alpha_q, boundary P, R, F of each threshold: what tuning by hand looks at."""
    from .evaluate import prf

    true = sequences.select("corpus", "seq_id", F.explode("gold").alias("gap"), F.lit(1).alias("hit"))
    rises = gap_rises(sequences, table, n_max).join(merged(sequences.select("corpus", "seq_id", "weight")), ["corpus", "seq_id"]).join(merged(true), ["corpus", "seq_id", "gap"], "left")
    grid = sequences.sparkSession.createDataFrame([(round(a * SCALE),) for a in alphas], "alpha_q bigint")
    hit = rises.crossJoin(F.broadcast(grid)).where(rise_condition(F.col("alpha_q"), combine))
    g = hit.groupBy("corpus", "alpha_q").agg(F.sum(F.when(F.col("hit") == 1, F.col("weight")).otherwise(0)).alias("correct"), F.sum("weight").alias("output"))
    gold = sequences.groupBy("corpus").agg(F.sum(F.size("gold") * F.col("weight")).alias("gold"))
    return prf(g.join(gold, "corpus"))


def seeded_number(seed: int, seq_id: Column, gap: Column) -> Column:
    """32 bits of an MD5 of seed, sequence and gap."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(str(seed)), seq_id.cast("string"), gap.cast("string"))), 1, 8), 16, 10).cast("bigint")


def random_cuts(sequences: DataFrame, ratio: float, seed: int = 1) -> DataFrame:
    """Each gap a cut with this probability, the same ones on any partitioning."""
    gaps = F.when(F.length("text") > 1, F.sequence(F.lit(1), F.length("text") - 1)).otherwise(F.array().cast("array<int>"))
    limit = int(ratio * 2**32)
    cuts = F.filter(gaps, lambda g: seeded_number(seed, F.col("seq_id"), g) < limit)
    return sequences.select(*tokens.BASE, tokens.with_fixed(cuts, F.col("fixed")).alias("cuts"))


def no_cuts(sequences: DataFrame) -> DataFrame:
    return sequences.select(*tokens.BASE, F.col("fixed").alias("cuts"))


def all_cuts(sequences: DataFrame) -> DataFrame:
    gaps = F.when(F.length("text") > 1, F.sequence(F.lit(1), F.length("text") - 1)).otherwise(F.array().cast("array<int>"))
    return sequences.select(*tokens.BASE, gaps.alias("cuts"))


def gold(sequences: DataFrame) -> DataFrame:
    return tokens.gold_segmented(sequences)


def cut_at_multi(sequences: DataFrame, table: DataFrame, thresholds: dict[int, int]) -> DataFrame:
    """A threshold for each order: cut where any order's two-sided score is above its own."""
    hits = None
    for n, beta in thresholds.items():
        g = entropy.score_gaps(sequences, table, "single", n).where(F.col("h_q") > beta).select("corpus", "seq_id", "gap")
        hits = g if hits is None else hits.unionByName(g)
    return _with_cuts(sequences, hits.distinct())


def transitional_cuts(sequences: DataFrame, bigrams: DataFrame, limit: float | None = None) -> DataFrame:
    """Cuts where the probability of the next character given the last is below a limit, or a local minimum."""
    p = entropy.transitional(bigrams.where("n = 1 and side = 'F'")).select("corpus", "ctx", "sym", "p")
    s = sequences.where(F.length("text") > 1).select("corpus", "seq_id", "text", F.explode(F.sequence(F.lit(1), F.length("text") - 1)).alias("gap"))
    s = s.withColumn("ctx", F.substring(F.col("text"), F.col("gap"), F.lit(1))).withColumn("sym", F.substring(F.col("text"), F.col("gap") + 1, F.lit(1)))
    s = s.join(broadcast_if_small(keep(p, "transitional")), ["corpus", "ctx", "sym"])
    if limit is not None:
        cut = s.where(F.col("p") < limit)
    else:
        from pyspark.sql import Window

        w = Window.partitionBy("corpus", "seq_id").orderBy("gap")
        s = s.withColumn("b", F.lag("p").over(w)).withColumn("a", F.lead("p").over(w))
        cut = s.where((F.coalesce("b", F.lit(2.0)) > F.col("p")) & (F.coalesce("a", F.lit(2.0)) > F.col("p")))
    return _with_cuts(sequences, cut.select("corpus", "seq_id", "gap"))


def variety_cuts(sequences: DataFrame, ngrams: DataFrame, n_max: int) -> DataFrame:
    """Cuts where the number of different continuations rises over that of the context one character shorter."""
    v = entropy.branch_count(ngrams).select("corpus", "n", "side", "ctx", F.col("branches").alias("h_q"))
    gaps = entropy.gap_contexts(sequences, list(range(2, n_max + 1)))
    hit = gaps.join(broadcast_if_small(keep(rise_table(v).where("rise_q > 0"), "rise_table")), ["corpus", "n", "side", "ctx"])
    return _with_cuts(sequences, hit.select("corpus", "seq_id", "gap").distinct())


def exhaustive(sequences: DataFrame, max_gaps: int = 16) -> DataFrame:
    """corpus, mask, dl_code of every cut set of a small corpus: bit i of mask is the i-th gap in order of (seq_id, gap).

    Refuses more gaps than 2**max_gaps hypotheses pay for."""
    from pyspark.sql import Window

    w = Window.partitionBy("corpus").orderBy("seq_id").rowsBetween(Window.unboundedPreceding, -1)
    s = sequences.withColumn("first", F.coalesce(F.sum(F.length("text") - 1).over(w), F.lit(0)))
    sizes = s.groupBy("corpus").agg(F.sum(F.length("text") - 1).alias("gaps")).collect()
    if any(r["gaps"] > max_gaps for r in sizes):
        raise ValueError(f"more than {max_gaps} gaps: {[(r['corpus'], r['gaps']) for r in sizes]}")
    masks = s.join(s.sparkSession.createDataFrame([(r["corpus"], r["gaps"]) for r in sizes], "corpus string, gaps bigint"), "corpus")
    masks = masks.withColumn("mask", F.explode(F.sequence(F.lit(0), F.expr("cast(shiftleft(1L, cast(gaps as int)) - 1 as int)"))))
    gaps = F.when(F.length("text") > 1, F.sequence(F.lit(1), F.length("text") - 1)).otherwise(F.array().cast("array<int>"))
    cuts = F.filter(gaps, lambda g: F.pmod(F.floor(F.col("mask") / F.pow(F.lit(2.0), F.col("first") + g - 1)), F.lit(2)) == 1)
    h = masks.select("corpus", "mask", "seq_id", "text", "fixed", "gold", "weight", tokens.with_fixed(cuts, F.col("fixed")).alias("cuts"))
    return mdl.description_length(tokens.lexicon(h, "mask"), "mask").select("corpus", "mask", "n_tokens", "n_types", "dl_code")
