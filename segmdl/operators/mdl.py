"""Code lengths: bits of the text in words of the lexicon, and bits of the lexicon in characters."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .entropy import flog


def text_bits(lexicon: DataFrame, *keys: str) -> DataFrame:
    """corpus, n_tokens, n_types, n_chars, text_bits: tokens by a code of their frequencies.

    The text's size in characters follows from the lexicon, as each token is as long as its type."""
    by = ["corpus", *keys]
    g = lexicon.groupBy(*by).agg(F.sum("cnt").alias("n_tokens"), F.count("*").alias("n_types"), F.sum(F.col("cnt") * F.length("word")).alias("n_chars"), F.sum(flog(F.col("cnt"))).alias("s"))
    return g.select(*by, "n_tokens", "n_types", "n_chars", (flog(F.col("n_tokens")) - F.col("s")).alias("text_bits"))


def lexicon_chars(lexicon: DataFrame, *keys: str, word_end: bool = False) -> DataFrame:
    """corpus, symbol, k: characters over types, not tokens."""
    by = ["corpus", *keys]
    word = F.concat("word", F.lit("\u0003")) if word_end else F.col("word")
    return lexicon.select(*by, F.explode(F.split(word, "")).alias("symbol")).where("symbol <> ''").groupBy(*by, "symbol").agg(F.count("*").alias("k"))


def lexicon_bits(lexicon: DataFrame, *keys: str, word_end: bool = False) -> DataFrame:
    """corpus, lex_chars, n_syms, lex_bits: types spelled by a code of the lexicon's own character frequencies."""
    by = ["corpus", *keys]
    c = lexicon_chars(lexicon, *keys, word_end=word_end)
    g = c.groupBy(*by).agg(F.sum("k").alias("lex_chars"), F.count("*").alias("n_syms"), F.sum(flog(F.col("k"))).alias("s"))
    return g.select(*by, "lex_chars", "n_syms", (flog(F.col("lex_chars")) - F.col("s")).alias("lex_bits"))


def param_bits(parameters: Column, size: Column) -> Column:
    """Half a logarithm of the data's size for each free parameter."""
    return (parameters - 1) / 2 * F.log2(size)


def description_length(lexicon: DataFrame, *keys: str, word_end: bool = False) -> DataFrame:
    """corpus, n_tokens, n_types, lex_chars, n_syms, text_bits, lex_bits, param_bits, dl_code, dl_full."""
    by = ["corpus", *keys]
    d = text_bits(lexicon, *keys).join(lexicon_bits(lexicon, *keys, word_end=word_end), by)
    params = param_bits(F.col("n_types"), F.col("n_chars")) + param_bits(F.col("n_syms"), F.col("lex_chars"))
    code = F.col("text_bits") + F.col("lex_bits")
    return d.select(*by, "n_tokens", "n_types", "lex_chars", "n_syms", "text_bits", "lex_bits", params.alias("param_bits"), code.alias("dl_code"), (code + params).alias("dl_full"))


#: What is made as short as possible: the two codes, also with the cost of their parameters, or with the lexicon at a constant number of bits a character.
OBJECTIVES = ("code", "full", "constant_char")


def char_bits_of(sequences: DataFrame, objective: str) -> dict[str, float]:
    """By corpus the constant of the objective that has one: the entropy of the corpus's own characters."""
    if objective not in OBJECTIVES:
        raise ValueError(f"objective {objective!r} is none of {', '.join(OBJECTIVES)}")
    return {r["corpus"]: r["h"] for r in char_entropy(sequences).collect()} if objective == "constant_char" else {}


def per_corpus(numbers: dict[str, float]) -> Column:
    """A number for each corpus as a column; 0 where there is none."""
    pairs = [F.lit(x) for c, h in numbers.items() for x in (c, float(h))]
    return F.coalesce(F.element_at(F.create_map(*pairs), F.col("corpus")), F.lit(0.0)) if pairs else F.lit(0.0)


def objective_bits(d: DataFrame, objective: str, char_bits: dict[str, float]) -> Column:
    """Of description_length's columns the objective."""
    if objective == "constant_char":
        return F.col("text_bits") + F.col("lex_chars") * per_corpus(char_bits)
    return F.col("dl_full" if objective == "full" else "dl_code")


def alphabet_bits(sequences: DataFrame) -> DataFrame:
    """corpus, n_symbols: the character set, the same for every hypothesis and so left out of the objective."""
    return sequences.select("corpus", F.explode(F.split("text", "")).alias("c")).where("c <> ''").groupBy("corpus").agg(F.count_distinct("c").alias("n_symbols"))


def char_entropy(sequences: DataFrame) -> DataFrame:
    """corpus, h: bits a character of the corpus itself, order 0."""
    from ..sources.corpora import alphabet

    g = alphabet(sequences).groupBy("corpus").agg(F.sum("n").alias("t"), F.sum(flog(F.col("n"))).alias("s"))
    return g.select("corpus", (F.log2("t") - F.col("s") / F.col("t")).alias("h"))


def lexicon_bits_constant(lexicon: DataFrame, sequences: DataFrame) -> DataFrame:
    """corpus, lex_chars, h, lex_bits: the lexicon's length times one constant a character."""
    n = lexicon.groupBy("corpus").agg(F.sum(F.length("word")).cast("bigint").alias("lex_chars"))
    return n.join(char_entropy(sequences), "corpus").select("corpus", "lex_chars", "h", (F.col("lex_chars") * F.col("h")).alias("lex_bits"))


def type_cost(lexicon: DataFrame) -> DataFrame:
    """corpus, word, cnt, len, code_bits, spell_bits, cost: what each type contributes to the whole."""
    chars = lexicon_chars(lexicon)
    all_k = chars.groupBy("corpus").agg(F.sum("k").alias("kk"))
    letter = chars.join(all_k, "corpus").select("corpus", "symbol", F.log2(F.col("kk") / F.col("k")).alias("bits"))
    spelled = lexicon.select("corpus", "word", F.explode(F.split("word", "")).alias("symbol")).where("symbol <> ''").join(letter, ["corpus", "symbol"]).groupBy("corpus", "word").agg(F.sum("bits").alias("spell_bits"))
    n = lexicon.groupBy("corpus").agg(F.sum("cnt").alias("n"))
    code = F.col("cnt") * F.log2(F.col("n") / F.col("cnt"))
    d = lexicon.join(spelled, ["corpus", "word"]).join(n, "corpus")
    return d.select("corpus", "word", "cnt", F.length("word").alias("len"), code.alias("code_bits"), "spell_bits", (code + F.col("spell_bits")).alias("cost"))


def reference_dl(sequences: DataFrame) -> DataFrame:
    """Code length of the true segmentation."""
    from .tokens import gold_segmented, lexicon

    return description_length(lexicon(gold_segmented(sequences)))


def rates(dl: DataFrame, n_chars: Column) -> DataFrame:
    """Bits a token and a character, and the ratio to one byte a character."""
    return dl.select("*", (F.col("dl_code") / F.col("n_tokens")).alias("bits_per_token"), (F.col("dl_code") / n_chars).alias("bits_per_char"), (F.col("dl_code") / (n_chars * 8)).alias("ratio"))


def perplexity(lexicon: DataFrame) -> DataFrame:
    """corpus, per_word, per_char: of the tokens under their own frequencies."""
    d = text_bits(lexicon)
    return d.select("corpus", F.pow(F.lit(2.0), F.col("text_bits") / F.col("n_tokens")).alias("per_word"), F.pow(F.lit(2.0), F.col("text_bits") / F.col("n_chars")).alias("per_char"))


def log_posterior(dl_bits: float) -> float:
    """Natural logarithm of the posterior, up to a constant, that the code length stands for."""
    return -dl_bits * math.log(2)


def edit_delta(n: Column, kk: Column, cnt_w: Column, cnt_l: Column, cnt_r: Column, occ: Column, word: Column, left: Column, right: Column, letters: Column, join: bool = False, objective: str = "code", char_bits: Column | None = None, types: Column | None = None, chars: Column | None = None) -> Column:
    """Change of the objective when occ occurrences of word become left and right (or the reverse, join): closed form, no recount.

    n, kk: tokens and lexicon characters now; counts are 0 for absent types; letters: map of the lexicon's character counts. char_bits is for the objective with
    a constant; types and chars (of the text) for the one with parameters."""
    sign = -1 if join else 1
    twin = left == right
    change_l = F.when(twin, 2 * occ).otherwise(occ) * sign
    new_w, new_l, new_r = cnt_w - occ * sign, cnt_l + change_l, cnt_r + occ * sign
    text = flog(n + occ * sign) - flog(n) - (flog(new_w) - flog(cnt_w)) - (flog(new_l) - flog(cnt_l)) - F.when(twin, F.lit(0.0)).otherwise(flog(new_r) - flog(cnt_r))
    # A type's letters enter or leave the lexicon with it.
    step = lambda old, new: F.when((old > 0) & (new <= 0), -1).when((old <= 0) & (new > 0), 1).otherwise(0)
    in_w, in_l, in_r = step(cnt_w, new_w), step(cnt_l, new_l), F.when(twin, F.lit(0)).otherwise(step(cnt_r, new_r))
    many = lambda s, c: F.length(s) - F.length(F.replace(s, c, F.lit("")))
    moved = lambda c: in_w * many(word, c) + in_l * many(left, c) + in_r * many(right, c)
    have = lambda c: F.coalesce(F.element_at(letters, c), F.lit(0))
    per_letter = F.aggregate(F.array_distinct(F.filter(F.split(word, ""), lambda c: c != "")), F.lit(0.0), lambda a, c: a + flog((have(c) + moved(c)).cast("double")) - flog(have(c).cast("double")))
    grown = in_w * F.length(word) + in_l * F.length(left) + in_r * F.length(right)
    if objective == "constant_char":
        return text + grown * char_bits
    lex = F.when((in_w == 0) & (in_l == 0) & (in_r == 0), F.lit(0.0)).otherwise(flog((kk + grown).cast("double")) - flog(kk.cast("double")) - per_letter)
    if objective == "full":
        born = lambda c: F.when((have(c) > 0) & (have(c) + moved(c) <= 0), -1).when((have(c) <= 0) & (have(c) + moved(c) > 0), 1).otherwise(0)
        syms = F.aggregate(F.array_distinct(F.filter(F.split(word, ""), lambda c: c != "")), F.lit(0), lambda a, c: a + born(c))
        have_syms, one = F.size(letters), F.lit(1)
        of_text = (in_w + in_l + in_r) / 2 * F.log2(F.greatest(one, chars))
        of_lexicon = (have_syms + syms - 1) / 2 * F.log2(F.greatest(one, kk + grown)) - (have_syms - 1) / 2 * F.log2(F.greatest(one, kk))
        return text + lex + of_text + of_lexicon
    return text + lex
