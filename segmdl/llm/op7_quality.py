"""Quality rules with adaptive thresholds, in DataFrame operations only.

Each rule's statistic is a small integer, so an exact histogram of it is a quantile sketch: a fixed number of bins, merged by
adding counts. Sketches are kept by language and source; a group with few documents borrows its language's sketch, or that of
all, which are sums of the groups' sketches. A document is kept if the base rules pass and each statistic is within so many lower
half-spreads of its group's median; the spread below the median is used since junk lies above it. Fixed cutoffs are only the least widths.

Null text has no words and fails the base; null language or source is a group of its own; equal rows get equal verdicts;
an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch, clean_columns

SYMBOLS = "#*$%&|<>"
#: Statistic -> (upper bound of its bins, least spread). Per-mille of symbols among characters of words, per-mille of repeated
#: lines, tenths of the mean word length.
RULES = {"symbols": (1000, 10), "lines": (1000, 30), "length": (1000, 5)}
SPREADS, LEAST_DOCS, MIN_WORDS, REPEAT_PERCENT = 6, 200, 10, 20


def _blank(text) -> F.Column:
    return F.translate(text, "\t\n\x0b\x0c\r", "     ")


def base_statistics(docs: DataFrame) -> DataFrame:
    """doc_id, lang, source, n_words, word_chars, n_symbols, n_lines, n_dup_lines, n_repeat_words; one narrow pass in the JVM."""
    d = clean_columns(docs, "doc_id", "text", "lang", "source")
    d = d.select("doc_id", F.col("lang").cast("string").alias("lang"), F.col("source").cast("string").alias("source"), F.coalesce("text", F.lit("")).alias("text"))
    lines = F.filter(F.split("text", "\n"), lambda x: F.trim(_blank(x)) != "")
    d = d.select(
        "doc_id", "lang", "source",
        F.filter(F.split(_blank(F.col("text")), " "), lambda x: x != "").alias("words"),
        F.length(F.translate("text", " \t\n\x0b\x0c\r", "")).cast("long").alias("word_chars"),
        (F.length("text") - F.length(F.translate("text", SYMBOLS, ""))).cast("long").alias("n_symbols"),
        lines.alias("lines"),
    )
    d = d.select("doc_id", "lang", "source", F.size("words").alias("n"), F.transform("words", lambda w: F.xxhash64(w)).alias("w"), "word_chars", "n_symbols", F.size("lines").cast("long").alias("n_lines"), (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"))
    at = lambda i, k: F.get("w", i + F.lit(k))
    windows = F.when(F.col("n") >= 5, F.transform(F.sequence(F.lit(0), F.col("n") - 5), lambda i: F.xxhash64(*[at(i, k) for k in range(5)])))
    d = d.select("*", F.coalesce(windows, F.array().cast("array<bigint>")).alias("h")).drop("w")
    # Most texts repeat no window; only the others are sorted.
    repeats = F.size(F.array_distinct("h")) < F.size("h")
    pairs = F.array_sort(F.transform("h", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    d = d.select("*", F.when(repeats, pairs).alias("s")).drop("h")
    same = lambda k, x: F.coalesce(F.get("s", k)["h"] == x["h"], F.lit(False))
    marked = F.transform("s", lambda x, k: F.when(same(k - 1, x) | same(k + 1, x), x["i"]).otherwise(F.lit(-1)))
    d = d.select("*", F.array_sort(F.filter(marked, lambda p: p >= 0)).alias("p")).drop("s")
    # A window covers five words, or as many as lie before the next repeated one.
    covered = F.aggregate(F.transform("p", lambda p, k: F.least(F.lit(5), F.coalesce(F.get("p", k + 1) - p, F.lit(5)))), F.lit(0), lambda a, x: a + x)
    return d.select("doc_id", "lang", "source", F.col("n").cast("long").alias("n_words"), "word_chars", "n_symbols", "n_lines", "n_dup_lines", F.coalesce(covered, F.lit(0)).cast("long").alias("n_repeat_words"))


def _statistics() -> dict[str, F.Column]:
    part = lambda a, b, k: F.when(F.col(b) > 0, F.floor(F.col(a) * k / F.col(b))).otherwise(F.lit(0))
    raw = {"symbols": part("n_symbols", "word_chars", 1000), "lines": part("n_dup_lines", "n_lines", 1000), "length": part("word_chars", "n_words", 10)}
    return {k: F.least(v, F.lit(RULES[k][0])).cast("long") for k, v in raw.items()}


def sketches(base: DataFrame) -> DataFrame:
    """(lang, source, rule, bin, n): at most 1,001 bins for a group and rule; partial counts are merged by addition."""
    stats = F.explode(F.array(*[F.struct(F.lit(k).alias("rule"), v.alias("bin")) for k, v in _statistics().items()])).alias("x")
    return base.where("not base_failed").select("lang", "source", stats).groupBy("lang", "source", "x.rule", "x.bin").agg(F.count("*").alias("n"))


def quantile_table(sketch: DataFrame, keys: list[str]) -> DataFrame:
    """keys, rule, docs, q25, q50 from merged sketches: the least bin that so many documents do not exceed."""
    merged = sketch.groupBy(*keys, "rule", "bin").agg(F.sum("n").alias("n"))
    w = Window.partitionBy(*keys, "rule")
    up = F.sum("n").over(w.orderBy("bin").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    run = merged.withColumn("up", up).withColumn("docs", F.sum("n").over(w))
    low = lambda num, den: F.min(F.when(F.col("up") * den >= F.col("docs") * num, F.col("bin")))
    return run.groupBy(*keys, "rule").agg(F.max("docs").alias("docs"), low(1, 4).alias("q25"), low(1, 2).alias("q50"))


def adaptive_limits(sketch: DataFrame, least_docs: int = LEAST_DOCS, spreads: int = SPREADS) -> DataFrame:
    """One row for each (lang, source): lower and upper limit of every rule."""
    groups = sketch.select("lang", "source").distinct()
    own = quantile_table(sketch, ["lang", "source"])
    by_lang = quantile_table(sketch, ["lang"])
    every = quantile_table(sketch, [])
    out = groups.select(F.col("lang").alias("g_lang"), F.col("source").alias("g_source"))
    rules = every.select("rule", F.col("q25").alias("a25"), F.col("q50").alias("a50"))
    out = out.crossJoin(rules)  # three rows: the rules
    o = own.select(F.col("lang").alias("o_lang"), F.col("source").alias("o_source"), F.col("rule").alias("o_rule"), F.col("docs").alias("o_docs"), F.col("q25").alias("o25"), F.col("q50").alias("o50"))
    b = by_lang.select(F.col("lang").alias("b_lang"), F.col("rule").alias("b_rule"), F.col("docs").alias("b_docs"), F.col("q25").alias("b25"), F.col("q50").alias("b50"))
    out = out.join(o, F.col("g_lang").eqNullSafe(F.col("o_lang")) & F.col("g_source").eqNullSafe(F.col("o_source")) & (F.col("rule") == F.col("o_rule")), "left")
    out = out.join(b, F.col("g_lang").eqNullSafe(F.col("b_lang")) & (F.col("rule") == F.col("b_rule")), "left")
    pick = lambda q: F.when(F.col("o_docs") >= least_docs, F.col(f"o{q}")).when(F.col("b_docs") >= least_docs, F.col(f"b{q}")).otherwise(F.col(f"a{q}"))
    out = out.select("g_lang", "g_source", "rule", pick("25").alias("q25"), pick("50").alias("q50"))
    least = F.create_map(*[F.lit(x) for k, (_, s) in RULES.items() for x in (k, s)])
    spread = F.greatest(F.col("q50") - F.col("q25"), F.element_at(least, F.col("rule"))) * spreads
    out = out.select("g_lang", "g_source", "rule", (F.col("q50") - spread).alias("low"), (F.col("q50") + spread).alias("high"))
    return out.groupBy("g_lang", "g_source").agg(*[F.max(F.when(F.col("rule") == k, F.col(side))).alias(f"{k}_{side}") for k in RULES for side in ("low", "high")])


def quality_rules(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, the base statistics, base_failed, kept and the statistics with their limits, for every row of docs."""
    scratch = Scratch(docs.sparkSession, "quality")
    failed = (F.col("n_words") < MIN_WORDS) | (F.col("n_repeat_words") * 100 > F.col("n_words") * REPEAT_PERCENT)
    base = scratch.save(base_statistics(docs).withColumn("base_failed", failed), "base")
    limits = adaptive_limits(scratch.save(sketches(base), "sketches"))
    joined = base.join(limits, base["lang"].eqNullSafe(limits["g_lang"]) & base["source"].eqNullSafe(limits["g_source"]), "left")
    inside = F.lit(True)
    for k, v in _statistics().items():
        inside = inside & F.coalesce(v.between(F.col(f"{k}_low"), F.col(f"{k}_high")), F.lit(True))
    return joined.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", (~F.col("base_failed") & inside).alias("kept"))
