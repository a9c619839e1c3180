"""Streams run to their end, against the same in batch SQL; and the functions for SQL users."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from ..functions import udfs
from ..operators import entropy, ngrams, tokens
from ..sources.tables import shared_dir, table
from ..streaming import streams
from . import corpus_defs as C
from .registry import query


def source(spark, sf, name="events"):
    """The table as a file stream."""
    path = f"{sf}/{name}.parquet"
    static = spark.read.parquet(path)
    return spark.readStream.schema(static.schema).option("pathGlobFilter", "*.parquet").parquet(folder(spark, static, path))


def folder(spark, static, path: str) -> str:
    """File streams read folders: a single file is copied into one."""
    hadoop = spark._jvm.org.apache.hadoop.fs.Path(path)
    if hadoop.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(hadoop).isDirectory():
        return path
    out = f"{shared_dir(spark)}/segmdl-stream-{uuid.uuid4().hex}"
    static.coalesce(2).write.parquet(out)
    return out


def finish(spark, df, mode="complete"):
    name = "s" + uuid.uuid4().hex
    return streams.run_to_end(df, name, mode, f"{shared_dir(spark)}/segmdl-check-{name}")


@query("stream_counts_final", "SELECT len, gram, count(*) AS cnt FROM (SELECT len, substr(event_type, p, len) AS gram FROM (SELECT event_type, len, unnest(range(1, length(event_type) - len + 2)) AS p FROM events, (SELECT unnest([2, 3])::INT AS len))) GROUP BY ALL")
def stream_counts_final(spark, sf):
    s = streams.as_sequences(source(spark, sf), "event_id", "event_type")
    return finish(spark, streams.ngram_counts(s, 2)).select("len", "gram", "cnt")


@query("stream_tumbling", "SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, event_type AS word, count(*) AS cnt FROM events GROUP BY ALL")
def stream_tumbling(spark, sf):
    s = streams.windowed_lexicon(streams.utc(source(spark, sf)), "1 day")
    return finish(spark, s).select(F.col("start").cast("timestamp_ntz").alias("start"), "word", "cnt")


@query("stream_sliding", "SELECT b - INTERVAL 12 HOUR * k AS start, event_type AS word, count(*) AS cnt FROM (SELECT time_bucket(INTERVAL 12 HOUR, ts) AS b, event_type, unnest([0, 1]) AS k FROM events) GROUP BY ALL")
def stream_sliding(spark, sf):
    s = streams.windowed_lexicon(streams.utc(source(spark, sf)), "1 day", "12 hours")
    return finish(spark, s).select(F.col("start").cast("timestamp_ntz").alias("start"), "word", "cnt")


@query("stream_session", """WITH e AS (SELECT ts, event_type AS word, CASE WHEN ts >= lag(ts) OVER (PARTITION BY event_type ORDER BY ts) + INTERVAL 30 MINUTE THEN 1 ELSE 0 END AS new FROM events),
g AS (SELECT *, sum(new) OVER (PARTITION BY word ORDER BY ts RANGE UNBOUNDED PRECEDING) AS s FROM e) SELECT min(ts) AS start, word, count(*) AS cnt FROM g GROUP BY word, s""")
def stream_session(spark, sf):
    s = streams.windowed_lexicon(streams.utc(source(spark, sf)), "", gap="30 minutes", late="30 days")
    return finish(spark, s).select(F.col("start").cast("timestamp_ntz").alias("start"), "word", "cnt")


@query("stream_dedupe", "SELECT DISTINCT event_id FROM events")
def stream_dedupe(spark, sf):
    e = streams.utc(source(spark, sf))
    return finish(spark, streams.deduplicated(e.union(streams.utc(source(spark, sf))), late="3650 days").select("event_id"), "append")


@query("stream_followed_by", "SELECT e.user_id, e.event_id AS first_id, c.event_id AS then_id FROM events e JOIN events c ON e.user_id = c.user_id AND c.ts > e.ts AND c.ts <= e.ts + INTERVAL 1 HOUR WHERE e.event_type = 'error' AND c.event_type = 'click'")
def stream_followed_by(spark, sf):
    return finish(spark, streams.followed_by(streams.utc(source(spark, sf)), "error", "click", late="3650 days"), "append")


@query("stream_user_sequences", "SELECT user_id, count(*) AS n, string_agg(event_type, '' ORDER BY ts, event_id) AS text FROM events GROUP BY user_id")
def stream_user_sequences(spark, sf):
    static = table(spark, sf, "events")
    path = f"{shared_dir(spark)}/segmdl-stream-{uuid.uuid4().hex}"
    static.coalesce(1).write.parquet(path)
    s = spark.readStream.schema(static.schema).parquet(path)
    return finish(spark, streams.user_sequences(s), "append").select("user_id", "n", "text")


# --- functions for SQL users ------------------------------------------------------------------------------------


@query("udtf_ngrams", "SELECT p_partkey, g::INT AS gap, side, CASE WHEN side = 'F' THEN substr(p_name, g - 1, 2) ELSE substr(p_name, g + 1, 2) END AS ctx, CASE WHEN side = 'F' THEN substr(p_name, g + 1, 1) ELSE substr(p_name, g, 1) END AS sym FROM (SELECT p_partkey, p_name, unnest(range(1, length(p_name))) AS g FROM part), (SELECT unnest(['F', 'B']) AS side) WHERE (side = 'F' AND g >= 2) OR (side = 'B' AND length(p_name) - g >= 2)")
def udtf_ngrams(spark, sf):
    udfs.register_all(spark)
    table(spark, sf, "part").createOrReplaceTempView("segmdl_part")
    return spark.sql("SELECT p_partkey, g.gap, g.side, g.ctx, g.sym FROM segmdl_part, LATERAL ngrams_of(p_name, 2) g")


@query("udtf_tokens", "SELECT p_partkey, 0 AS i, substr(p_name, 1, 3) AS token FROM part UNION ALL SELECT p_partkey, 1, substr(p_name, 4) FROM part")
def udtf_tokens(spark, sf):
    udfs.register_all(spark)
    table(spark, sf, "part").createOrReplaceTempView("segmdl_part")
    return spark.sql("SELECT p_partkey, t.i, t.token FROM segmdl_part, LATERAL tokens_of(p_name, array(3)) t")


@query("udaf_entropy", "SELECT lang, round(log2(sum(n)) - sum(n * log2(n)) / sum(n), 6) AS h FROM (SELECT lang, source, count(*) AS n FROM documents GROUP BY ALL) GROUP BY lang")
def udaf_entropy(spark, sf):
    g = table(spark, sf, "documents").groupBy("lang", "source").agg(F.count("*").alias("n"))
    return g.groupBy("lang").agg(udfs.entropy_bits(F.col("n").cast("double")).alias("h")).select("lang", F.round("h", 6).alias("h"))


@query("sql_ngrams", f"WITH {C.seqs_sql('part_all')}, {C.ngrams_sql(2, 2)}, {C.ENTROPY_SQL} SELECT side, ctx, h_q FROM ent")
def sql_ngrams(spark, sf):
    """Counts and entropies in plain SQL over sequences."""
    udfs.register_all(spark)
    ngrams.count_all(C.part_all(spark, sf), 2).where("n = 2").createOrReplaceTempView("segmdl_ngrams")
    return spark.sql("SELECT side, ctx, CAST(round((log2(sum(cnt)) - sum(flog(cnt)) / sum(cnt)) * 1000000) AS BIGINT) AS h_q FROM segmdl_ngrams GROUP BY side, ctx")


@query("udf_segment", "SELECT p_partkey, string_split(lower(p_name), ' ') AS tokens FROM part")
def udf_segment(spark, sf):
    """Names segmented again with the gold lexicon, from unbroken text."""
    s = C.part_all(spark, sf)
    counts = {r["word"]: r["cnt"] for r in tokens.lexicon(tokens.gold_segmented(s)).collect()}
    seg = udfs.segment_with_lexicon(spark, counts)
    return s.select(F.col("seq_id").alias("p_partkey"), seg("text").alias("tokens"))


@query("model_roundtrip", f"WITH {C.scored_ctes('part_all', [2])} SELECT corpus, seq_id, list(h_q ORDER BY gap) AS scores FROM sc GROUP BY ALL")
def model_roundtrip(spark, sf):
    """A model written, read, and used to score."""
    from ..plans.model import Model

    s = C.part_all(spark, sf)
    path = f"{shared_dir(spark)}/segmdl-model-{uuid.uuid4().hex}"
    Model("single", {"part_all": 2}, {"part_all": 0}, entropy.branching(ngrams.count_all(s, 2)), tokens.lexicon(tokens.gold_segmented(s))).save(path)
    m = Model.load(spark, path)
    return entropy.score_sequences(s, m.entropy, m.mode, m.order["part_all"]).select("corpus", "seq_id", "scores")
