"""Multi-party perspective rotation of dialogues, in DataFrame operations only.

For every participant the dialogue is rendered with that speaker as the assistant and all others as named users; the loss mask
covers the assistant's content. A rendering is kept as one row a turn with its place in the whole, so that no dialogue has
to fit in one row or task: running lengths are summed within blocks of a range partitioning and then over the blocks.

System turns stay system turns and are no perspective of their own; a null role is a participant named ''; null text is empty;
a null turn comes first; rows that tie in turn stand in order of role and text; a dialogue of system turns only gives no rows; an empty table gives none.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch, clean_columns


def head(own, role, system) -> F.Column:
    """What stands before a turn's content."""
    return F.when(system, F.lit("<|system|>\n")).when(own, F.lit("<|assistant|>\n")).otherwise(F.concat(F.lit("<|user "), role, F.lit("|>\n")))


TAIL = "<|end|>\n"


def rotate(turns: DataFrame, system_roles: tuple = ("system",)) -> DataFrame:
    """One row for each conversation, perspective and turn: seq (from 0), role, rendered segment, start and length of the
    segment in the whole rendering, mask_start and mask_length of the trained characters (length 0: none), in code points."""
    scratch = Scratch(turns.sparkSession, "chat")
    t = clean_columns(turns, "conv_id", "turn", "role", "text").select("conv_id", "turn", F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    is_system = F.col("role").isin(*system_roles) if system_roles else F.lit(False)
    # Blocks: a long dialogue spreads over many of them, and rows that tie stay together.
    blocks = scratch.save(t.repartitionByRange("conv_id", "turn").withColumn("block", F.spark_partition_id()), "blocks")
    order = [F.col("turn").asc_nulls_first(), "role", "text"]
    blocks = scratch.save(blocks.withColumn("in_block", F.row_number().over(Window.partitionBy("conv_id", "block").orderBy(*order)) - 1), "ordered")
    speakers = blocks.where(~is_system).select("conv_id", F.col("role").alias("perspective")).distinct()
    rows = blocks.alias("b").join(speakers.alias("s"), F.col("b.conv_id").eqNullSafe(F.col("s.conv_id"))).select("b.*", "s.perspective")
    own = (F.col("role") == F.col("perspective")) & ~is_system
    before = head(own, F.col("role"), is_system)
    rows = rows.withColumn("own", own).withColumn("head_length", F.length(before).cast("long")).withColumn("segment", F.concat(before, "text", F.lit(TAIL)))
    rows = rows.withColumn("length", F.length("segment").cast("long"))
    key = ["conv_id", "perspective", "block"]
    totals = rows.groupBy(*key).agg(F.sum("length").alias("all"), F.count("*").alias("n"))
    earlier = Window.partitionBy("conv_id", "perspective").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    base = totals.select(*[F.col(k).alias(f"t_{k}") for k in key], F.coalesce(F.sum("all").over(earlier), F.lit(0)).alias("base"), F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("base_n"))
    inside = Window.partitionBy(*key).orderBy("in_block").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("in_start", F.coalesce(F.sum("length").over(inside), F.lit(0)))
    same = F.col("conv_id").eqNullSafe(F.col("t_conv_id")) & (F.col("perspective") == F.col("t_perspective")) & (F.col("block") == F.col("t_block"))
    start = F.col("base") + F.col("in_start")
    return rows.join(base, same).select(
        "conv_id", "perspective", (F.col("base_n") + F.col("in_block")).cast("long").alias("seq"), "turn", "role", "segment",
        start.cast("long").alias("start"), "length",
        F.when(F.col("own"), start + F.col("head_length")).otherwise(F.lit(0)).cast("long").alias("mask_start"),
        F.when(F.col("own"), F.col("length") - F.col("head_length")).otherwise(F.lit(0)).cast("long").alias("mask_length"),
    )


def assemble(rotated: DataFrame) -> DataFrame:
    """Whole renderings with their mask spans, for dialogues that fit in a row: conv_id, perspective, rendered, spans."""
    whole = F.array_sort(F.collect_list(F.struct("seq", "segment", "mask_start", "mask_length"))).alias("x")
    rows = rotated.groupBy("conv_id", "perspective").agg(whole)
    spans = F.transform(F.filter("x", lambda s: s["mask_length"] > 0), lambda s: F.struct(s["mask_start"].alias("start"), s["mask_length"].alias("length")))
    return rows.select("conv_id", "perspective", F.concat_ws("", F.transform("x", lambda s: s["segment"])).alias("rendered"), spans.alias("spans"))
