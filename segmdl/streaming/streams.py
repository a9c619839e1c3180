"""Incremental counts, windowed lexicons, and scoring of streams with a frozen model."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators import ngrams
from ..sources.corpora import no_gaps


def as_sequences(stream: DataFrame, id: str, text: str, corpus: str = "stream") -> DataFrame:
    """A stream of unbroken texts with the columns that counting needs."""
    return stream.select(F.lit(corpus).alias("corpus"), F.col(id).cast("bigint").alias("seq_id"), F.col(text).alias("text"), no_gaps().alias("fixed"), no_gaps().alias("gold"), F.lit(1).cast("bigint").alias("weight"), F.lit("").alias("left_halo"), F.lit("").alias("right_halo"))


def ngram_counts(stream: DataFrame, n: int) -> DataFrame:
    """Running counts of all grams up to order n (update or complete mode): counts add up, so a stream equals a batch."""
    return ngrams.count_grams(stream, list(range(2, n + 2)))


def utc(events: DataFrame, column: str = "ts") -> DataFrame:
    """A time stamp with zone, which watermarks need; the session's zone is UTC."""
    return events.withColumn(column, F.col(column).cast("timestamp"))


def windowed_lexicon(stream: DataFrame, size: str, slide: str | None = None, gap: str | None = None, late: str = "1 hour", time: str = "ts", word: str = "event_type") -> DataFrame:
    """Word counts by tumbling or sliding windows, or by sessions with a gap; rows later than the watermark are dropped."""
    w = F.session_window(time, gap) if gap else F.window(time, size, slide) if slide else F.window(time, size)
    keys = [w.alias("w"), F.col(word).alias("word")]
    g = stream.withWatermark(time, late).groupBy(*keys).agg(F.count("*").alias("cnt"))
    return g.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "word", "cnt")


def segment(stream: DataFrame, segment_udf, text: str = "text") -> DataFrame:
    """Tokens by a frozen lexicon: stateless, one row in and out."""
    return stream.withColumn("tokens", segment_udf(F.col(text)))


def deduplicated(stream: DataFrame, id: str = "event_id", time: str = "ts", late: str = "1 hour") -> DataFrame:
    return stream.withWatermark(time, late).dropDuplicatesWithinWatermark([id])


def followed_by(stream: DataFrame, first: str, then: str, within: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Stream-stream interval join: an event of one type and another of the same user within a time after it."""
    a = stream.where(F.col("event_type") == first).select(F.col("event_id").alias("first_id"), F.col("user_id").alias("u"), F.col("ts").alias("t")).withWatermark("t", late)
    b = stream.where(F.col("event_type") == then).select(F.col("event_id").alias("then_id"), "user_id", "ts").withWatermark("ts", late)
    cond = (F.col("u") == F.col("user_id")) & (F.col("ts") > F.col("t")) & (F.col("ts") <= F.col("t") + F.expr(f"interval {within}"))
    return a.join(b, cond).select("user_id", "first_id", "then_id")


def user_sequences(stream: DataFrame, keep: int = 3, timeout: str = "none") -> DataFrame:
    """Each user's new symbols with the last `keep` symbols before them: open sequences keep just a halo as state."""

    def step(key, frames, state: GroupState):
        halo, count = state.get if state.exists else ("", 0)
        new = pd.concat(list(frames)).sort_values(["ts", "event_id"])["event_type"].tolist()
        text = "".join(new)
        yield pd.DataFrame({"user_id": [key[0]], "halo": [halo], "text": [text], "n": [count + len(new)]})
        state.update(((halo + text)[-keep:], count + len(new)))

    s = stream.select("user_id", "event_id", "ts", "event_type").groupBy("user_id")
    return s.applyInPandasWithState(step, "user_id bigint, halo string, text string, n bigint", "halo string, n bigint", "append", GroupStateTimeout.NoTimeout)


def refit(stream: DataFrame, counts_path: str, n: int = 2):
    """A foreachBatch writer that adds each batch's counts to a table by writing them as one more part; readers sum."""

    def each(batch: DataFrame, number: int) -> None:
        ngrams.count_grams(batch, list(range(2, n + 2))).withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{counts_path}/batch={number}")

    return stream.writeStream.foreachBatch(each)


def run_to_end(result: DataFrame, name: str, mode: str, checkpoint: str) -> DataFrame:
    """Everything that is available now: appended rows as files beside the checkpoint, so that they don't pass through the driver; complete tables of counts in memory."""
    if mode == "append":
        out = f"{checkpoint}-rows"
        q = result.writeStream.format("parquet").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).option("path", out).trigger(availableNow=True).start()
        q.awaitTermination()
        return result.sparkSession.read.schema(result.schema).parquet(out)
    q = result.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return result.sparkSession.table(name)
