"""Corpora as sequences: unbroken text, with the true breaks aside.

Gap k (1 <= k < length) lies between characters k and k + 1. gold holds the gaps where a blank stood, fixed the gaps that are known
breaks. Sequences are independent; a chain (nothing known) is laid out in chunks that see their neighbours through halos.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

EMPTY = "array<int>"
HALO = 8


def no_gaps() -> Column:
    return F.array().cast(EMPTY)


def running_ends(words: Column) -> Column:
    """Ends of all words but the last, in characters."""
    start = F.struct(F.lit(0).alias("at"), no_gaps().alias("ends"))
    step = lambda a, w: F.struct((a["at"] + F.length(w)).alias("at"), F.array_append(a["ends"], a["at"] + F.length(w)).alias("ends"))
    ends = F.aggregate(words, start, step)["ends"]
    return F.when(F.size(words) > 1, F.slice(ends, 1, F.size(words) - 1)).otherwise(no_gaps())


def from_words(rows: DataFrame) -> DataFrame:
    """rows (corpus, seq_id, words) to sequences; rows without characters are dropped."""
    words = F.filter("words", lambda w: w != "")
    r = rows.select("corpus", F.col("seq_id").cast("bigint").alias("seq_id"), words.alias("words")).where(F.size("words") > 0)
    return r.select("corpus", "seq_id", F.concat_ws("", "words").alias("text"), no_gaps().alias("fixed"), running_ends(F.col("words")).alias("gold"), F.lit(1).cast("bigint").alias("weight"), F.lit("").alias("left_halo"), F.lit("").alias("right_halo"))


def from_text(df: DataFrame, id: str, text: str, corpus: Column | str, breaks: str = "row", case: str = "keep", letters_only: bool = False, chunk: int = 1 << 12) -> DataFrame:
    """Sequences from blank-separated text. breaks: a known break at each row, at each line too, or none (one chain).

    Null and blank texts are dropped. Line ids are id * 2**20 + line number."""
    name = F.lit(corpus) if isinstance(corpus, str) else corpus
    raw = F.col(text) if case == "keep" else F.lower(F.col(text))
    if letters_only:
        raw = F.regexp_replace(raw, r"[^\p{L}\s]", "")
    rows = df.where(F.col(text).isNotNull()).select(name.alias("corpus"), F.col(id).cast("bigint").alias("seq_id"), raw.alias("raw"))
    if breaks == "line":
        rows = rows.select("corpus", "seq_id", F.posexplode(F.split("raw", "\n")).alias("line", "raw")).select("corpus", (F.col("seq_id") * 1048576 + F.col("line")).alias("seq_id"), "raw")
    out = from_words(rows.select("corpus", "seq_id", F.split("raw", r"\s+").alias("words")))
    return chain(out, chunk) if breaks == "none" else out


def chain(sequences: DataFrame, chunk: int = 1 << 12) -> DataFrame:
    """The sequences of a corpus run together in order of seq_id, with no known break, in chunks of about so many characters.

    Counting and scoring see across chunk edges through halos; tokens end there, once in so many characters."""
    order = Window.partitionBy("corpus").orderBy("seq_id")
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    s = sequences.withColumn("at", F.coalesce(F.sum(F.length("text")).over(before), F.lit(0))).withColumn("part", F.floor(F.col("at") / chunk).cast("bigint"))
    s = s.withColumn("from", F.col("at") - F.min("at").over(Window.partitionBy("corpus", "part")))
    # Ends of words as gaps of the chunk; the edge between two rows is the end of a word as well.
    ends = F.transform(F.concat("gold", F.array(F.length("text"))), lambda g: (g + F.col("from")).cast("int"))
    rows = F.array_sort(F.collect_list(F.struct("seq_id", "text", ends.alias("ends"))))  # bounded by chunk
    c = s.groupBy("corpus", "part").agg(rows.alias("rows"))
    c = c.select("corpus", F.col("part").alias("seq_id"), F.concat_ws("", F.transform("rows", lambda r: r["text"])).alias("text"), F.flatten(F.transform("rows", lambda r: r["ends"])).alias("ends"))
    w = Window.partitionBy("corpus").orderBy("seq_id")
    # The last end is the chunk's own; a comparison with its length would count the whole text again for every word.
    return c.select(
        "corpus", "seq_id", "text", no_gaps().alias("fixed"), F.slice("ends", 1, F.size("ends") - 1).alias("gold"), F.lit(1).cast("bigint").alias("weight"),
        F.coalesce(F.expr(f"right(lag(text) over (partition by corpus order by seq_id), {HALO})"), F.lit("")).alias("left_halo"),
        F.coalesce(F.substring(F.lead("text").over(w), 1, HALO), F.lit("")).alias("right_halo"),
    )


def union(frames: list[DataFrame]) -> DataFrame:
    """Several corpora as one table."""
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def merge_known(sequences: DataFrame, key: Column) -> DataFrame:
    """Sequences of one key run together with the edges as fixed breaks: known breaks inside a longer text."""
    rows = F.array_sort(F.collect_list(F.struct("seq_id", "text", "gold")))
    g = sequences.groupBy("corpus", key.alias("k")).agg(rows.alias("rows")).select("corpus", F.col("k").alias("seq_id"), "rows")
    lengths = F.transform("rows", lambda r: r["text"])
    g = g.select("corpus", "seq_id", F.concat_ws("", lengths).alias("text"), "rows", running_ends(F.transform("rows", lambda r: r["text"])).alias("edges"))
    starts = F.concat(F.array(F.lit(0)), "edges")
    inner = F.flatten(F.transform("rows", lambda r, i: F.transform(r["gold"], lambda x: (x + F.get(starts, i)).cast("int"))))
    return g.select("corpus", "seq_id", "text", F.col("edges").alias("fixed"), F.array_sort(F.concat(inner, "edges")).alias("gold"), F.lit(1).cast("bigint").alias("weight"), F.lit("").alias("left_halo"), F.lit("").alias("right_halo"))


def from_html(pages: DataFrame, id: str = "page_id", html: str = "html", corpus: str = "pages") -> DataFrame:
    """Text of pages without script, style, comments, tags and character references; one sequence a page, gold unknown to nobody but blanks."""
    t = F.col(html)
    for pattern, by in ((r"(?is)<script.*?</script>|<style.*?</style>|<!--.*?-->", " "), (r"(?s)<[^>]*>", " "), (r"&[#A-Za-z0-9]+;", " ")):
        t = F.regexp_replace(t, pattern, by)
    return from_text(pages.select(F.col(id).alias("id"), t.alias("t")), "id", "t", corpus)


def from_symbols(df: DataFrame, key: str, order: list[str], symbol: Column, corpus: str, where_null: str = "") -> DataFrame:
    """One sequence for each key: its symbols in order run together; the edges of symbols are gold, blanks inside them go."""
    clean = F.regexp_replace(F.coalesce(symbol, F.lit(where_null)), r"\s+", "")
    rows = F.array_sort(F.collect_list(F.struct(*order, clean.alias("symbol"))))
    return from_words(df.groupBy(key).agg(rows.alias("r")).select(F.lit(corpus).alias("corpus"), F.col(key).alias("seq_id"), F.transform("r", lambda x: x["symbol"]).alias("words")))


def dedupe(sequences: DataFrame) -> DataFrame:
    """Equal sequences once, with their number as weight: counts, code lengths and accuracy stay exact."""
    same = ["corpus", "text", "fixed", "gold", "left_halo", "right_halo"]
    g = sequences.groupBy(*same).agg(F.sum("weight").alias("weight"), F.min("seq_id").alias("seq_id"))
    return g.select(*sequences.columns)


def prefix(sequences: DataFrame, chars: int) -> DataFrame:
    """The first sequences of each corpus that together have so many characters, the last one included."""
    before = Window.partitionBy("corpus").orderBy("seq_id").rowsBetween(Window.unboundedPreceding, -1)
    s = sequences.withColumn("_at", F.coalesce(F.sum(F.length("text")).over(before), F.lit(0)))
    return s.where(F.col("_at") < chars).drop("_at")


def sample_rows(df: DataFrame, id: str, k: int, seed: int = 1) -> DataFrame:
    """k rows by the order of a seeded hash: a top-k, repeatable on any partitioning."""
    return df.orderBy(F.md5(F.concat_ws("|", F.lit(str(seed)), F.col(id).cast("string"))), id).limit(k)


def gold_words(sequences: DataFrame) -> DataFrame:
    """(corpus, word, weight): the true tokens."""
    from ..operators.tokens import pieces

    return sequences.select("corpus", F.explode(pieces(F.col("text"), F.col("gold"))).alias("word"), "weight")


def statistics(sequences: DataFrame) -> DataFrame:
    """corpus, n_seqs, n_bytes, n_chars, n_tokens, n_types of the true segmentation."""
    size = sequences.groupBy("corpus").agg(
        F.sum("weight").alias("n_seqs"), F.sum(F.octet_length("text") * F.col("weight")).alias("n_bytes"), F.sum(F.length("text") * F.col("weight")).alias("n_chars"), F.sum((F.size("gold") + 1) * F.col("weight")).alias("n_tokens")
    )
    types = gold_words(sequences).groupBy("corpus").agg(F.count_distinct("word").alias("n_types"))
    return size.join(types, "corpus").select("corpus", "n_seqs", "n_bytes", "n_chars", "n_tokens", "n_types")


def alphabet(sequences: DataFrame) -> DataFrame:
    """corpus, symbol, n."""
    return sequences.select("corpus", F.explode(F.split("text", "")).alias("symbol"), "weight").where("symbol <> ''").groupBy("corpus", "symbol").agg(F.sum("weight").alias("n"))
