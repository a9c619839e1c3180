"""Queries of the methods themselves: corpora, counts, entropies, thresholds, code lengths, accuracy, refinement, baselines."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import baselines, bayes, bulk, entropy, evaluate, mdl, ngrams, refine, search, tokens
from ..sources import corpora
from ..sources.tables import keep, table
from . import corpus_defs as C
from .registry import query

ROUND = 6
SEQ_COLS = ["corpus", "seq_id", "text", "gold"]


def rounded(df: DataFrame, *names: str) -> DataFrame:
    return df.select(*[F.round(c, ROUND).alias(c) if c in names else F.col(c) for c in df.columns])


def r6(*names: str) -> str:
    return ", ".join(f"round({n}, {ROUND}) AS {n}" for n in names)


def scored(spark, sf, make, mode="single", n=2):
    s = make(spark, sf)
    return search.score(s, mode, n)


# --- corpora ----------------------------------------------------------------------------------------------------

for _name, _make, _raw in (
    ("seq_part_name", C.part_all, "part_all"), ("seq_part_desc", C.part_desc, "part_desc"), ("seq_events_user", C.events_user, "events"), ("seq_orders_prio", C.orders_prio, "orders"),
    ("seq_conv_known", C.conv_known, "conv_B"), ("seq_docs_lang", C.docs_lang, "docs"), ("seq_benchmark", C.bench_small, "benchmark"),
):
    query(_name, f"WITH {C.seqs_sql(_raw)} SELECT corpus, seq_id, text, gold FROM seqs")(lambda spark, sf, m=_make: m(spark, sf).select(*SEQ_COLS))


@query("seq_docs_original_case", f"WITH {C.seqs_sql('docs_kept')} SELECT corpus, seq_id, text, gold FROM seqs")
def seq_docs_original_case(spark, sf):
    return C.docs_lang(spark, sf, case="keep").select(*SEQ_COLS)


@query("seq_pages_text", f"WITH {C.seqs_sql('pages')} SELECT corpus, seq_id, text FROM seqs")
def seq_pages_text(spark, sf):
    return corpora.from_html(table(spark, sf, "pages")).select("corpus", "seq_id", "text")


@query("seq_conv_chain", f"WITH {C.seqs_sql('conv_B')} SELECT 'conv_N' AS corpus, string_agg(text, '' ORDER BY seq_id) AS text, (sum(len(gold) + 1) - 1)::BIGINT AS n_gold FROM seqs")
def seq_conv_chain(spark, sf):
    return C.conv_chain(spark, sf, 1 << 30).select("corpus", "text", F.size("gold").cast("bigint").alias("n_gold"))


@query("seq_conv_merged", f"WITH {C.seqs_sql('conv_B')} SELECT corpus, (seq_id // 1073741824)::BIGINT AS seq_id, string_agg(text, '' ORDER BY seq_id) AS text, (count(*) - 1)::INT AS n_fixed, (sum(len(gold) + 1) - 1)::BIGINT AS n_gold FROM seqs GROUP BY corpus, seq_id // 1073741824")
def seq_conv_merged(spark, sf):
    s = corpora.merge_known(C.conv_known(spark, sf), F.floor(F.col("seq_id") / 1073741824))
    return s.select("corpus", "seq_id", "text", F.size("fixed").alias("n_fixed"), F.size("gold").cast("bigint").alias("n_gold"))


@query("corpus_stats", f"""WITH {C.seqs_sql('docs')}, words AS (SELECT corpus, unnest(w) AS word FROM clean),
t AS (SELECT corpus, count(DISTINCT word) AS n_types FROM words GROUP BY corpus)
SELECT s.corpus, count(*) AS n_seqs, sum(strlen(text))::BIGINT AS n_bytes, sum(length(text))::BIGINT AS n_chars, sum(len(gold) + 1)::BIGINT AS n_tokens, any_value(n_types) AS n_types FROM seqs s JOIN t USING (corpus) GROUP BY s.corpus""")
def corpus_stats(spark, sf):
    return corpora.statistics(C.docs_lang(spark, sf))


@query("corpus_prefix", f"WITH {C.seqs_sql('docs')}, p AS (SELECT corpus, seq_id, text, coalesce(sum(length(text)) OVER (PARTITION BY corpus ORDER BY seq_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS place FROM seqs) SELECT corpus, seq_id, length(text)::INT AS n FROM p WHERE place < 5000")
def corpus_prefix(spark, sf):
    return corpora.prefix(C.docs_lang(spark, sf), 5000).select("corpus", "seq_id", F.length("text").alias("n"))


@query("corpus_sample", "SELECT doc_id FROM documents ORDER BY md5('1|' || doc_id), doc_id LIMIT 50")
def corpus_sample(spark, sf):
    return corpora.sample_rows(table(spark, sf, "documents"), "doc_id", 50).select("doc_id")


@query("corpus_dedupe", f"WITH {C.seqs_sql('docs')} SELECT corpus, text, count(*) AS weight, min(seq_id) AS seq_id FROM seqs GROUP BY corpus, text, gold")
def corpus_dedupe(spark, sf):
    return corpora.dedupe(C.docs_lang(spark, sf)).select("corpus", "text", "weight", "seq_id")


@query("alphabet", f"WITH {C.seqs_sql('docs')} SELECT corpus, symbol, count(*) AS n FROM (SELECT corpus, unnest(string_split(text, '')) AS symbol FROM seqs) WHERE symbol <> '' GROUP BY ALL")
def alphabet(spark, sf):
    return corpora.alphabet(C.docs_lang(spark, sf))


# --- counts -----------------------------------------------------------------------------------------------------

NG = ["corpus", "n", "side", "ctx", "sym", "cnt"]
for _n in (1, 2, 3):
    for _side, _tag in (("F", "fwd"), ("B", "bwd")):
        query(f"ngrams_{_tag}_n{_n}", f"WITH {C.seqs_sql('docs')}, {C.ngrams_sql(_n, _n)} SELECT corpus, n, side, ctx, sym, cnt FROM ng WHERE side = '{_side}'")(
            lambda spark, sf, n=_n, side=_side: ngrams.count_contexts(C.docs_lang(spark, sf), n, side).select(*NG)
        )


@query("ngrams_all_orders", f"WITH {C.seqs_sql('events')}, {C.ngrams_sql(4)} SELECT corpus, n, side, ctx, sym, cnt FROM ng")
def ngrams_all_orders(spark, sf):
    return ngrams.count_all(C.events_user(spark, sf), 4).select(*NG)


_CHAIN = "seqs AS (SELECT 'conv_N' AS corpus, 0 AS seq_id, string_agg(text, '' ORDER BY seq_id) AS text FROM lines)"


@query("ngrams_known_breaks_vs_chain", f"""WITH {C.seqs_sql('conv_B').replace('seqs AS', 'lines AS')}, {_CHAIN}, {C.ngrams_sql(2)},
k AS (SELECT len, gram, count(*) AS c FROM (SELECT len, substr(text, p, len) AS gram FROM (SELECT text, len, unnest(range(1, length(text) - len + 2)) AS p FROM lines, (SELECT unnest([2, 3])::INT AS len))) GROUP BY ALL)
SELECT len, gram, coalesce(k.c, 0)::BIGINT AS known, coalesce(cnt, 0)::BIGINT AS chain FROM grams FULL JOIN k USING (len, gram)""")
def ngrams_known_breaks_vs_chain(spark, sf):
    a = ngrams.count_grams(C.conv_known(spark, sf), [2, 3]).select("len", "gram", F.col("cnt").alias("known"))
    b = ngrams.count_grams(C.conv_chain(spark, sf, 4096), [2, 3]).select("len", "gram", F.col("cnt").alias("chain"))
    zero = F.lit(0).cast("bigint")
    return b.join(a, ["len", "gram"], "full").select("len", "gram", F.coalesce("known", zero).alias("known"), F.coalesce("chain", zero).alias("chain"))


@query("ngrams_weighted", f"WITH {C.seqs_sql('docs')}, {C.ngrams_sql(2, 2)} SELECT corpus, len, gram, cnt FROM grams")
def ngrams_weighted(spark, sf):
    return ngrams.count_grams(corpora.dedupe(C.docs_lang(spark, sf)), [3])


# --- entropies and scores ---------------------------------------------------------------------------------------

for _side, _tag in (("F", "fwd"), ("B", "bwd")):
    query(f"entropy_{_tag}", f"WITH {C.seqs_sql('docs')}, {C.ngrams_sql(2)}, {C.ENTROPY_SQL} SELECT corpus, n, ctx, total, branches, h_q FROM ent WHERE side = '{_side}'")(
        lambda spark, sf, side=_side: entropy.branching(ngrams.count_all(C.docs_lang(spark, sf), 2)).where(F.col("side") == side).select("corpus", "n", "ctx", "total", "branches", "h_q")
    )

GS = ["corpus", "seq_id", "gap", "h_q"]


def _gap_scores(spark, sf, make, mode, n):
    s = make(spark, sf)
    return entropy.score_gaps(s, entropy.branching(ngrams.count_all(s, n)), mode, n).select(*GS)


for _name, _mode, _n, _orders, _sides in (("entropy_single_two_sided", "single", 2, [2], "FB"), ("entropy_sum_orders", "sum", 3, [1, 2, 3], "FB"), ("entropy_forward_only", "forward", 2, [2], "F"), ("entropy_backward_only", "backward", 2, [2], "B")):
    query(_name, f"WITH {C.scored_ctes('events', _orders, _sides)} SELECT corpus, seq_id, gap, h_q FROM sc")(lambda spark, sf, m=_mode, n=_n: _gap_scores(spark, sf, C.events_user, m, n))


@query("packed_scores", f"WITH {C.scored_ctes('conv_B', [1, 2, 3])} SELECT corpus, seq_id, list(h_q ORDER BY gap) AS scores FROM sc GROUP BY ALL")
def packed_scores(spark, sf):
    """The Arrow kernel against the joins' definition."""
    return scored(spark, sf, C.conv_known, "sum", 3).where(F.size("scores") > 0).select("corpus", "seq_id", "scores")


@query("window_scores", f"""WITH {C.scored_ctes('part_desc', [1, 2])}, x AS (SELECT sc.corpus, substr(text, greatest(1, gap - 1), least(2, gap)) AS l, substr(text, gap + 1, 2) AS r, h_q FROM sc JOIN seqs USING (corpus, seq_id))
SELECT corpus, l AS "left", r AS "right", count(*) AS cnt, any_value(h_q) AS h_q FROM x GROUP BY corpus, l, r""")
def window_scores(spark, sf):
    s = C.part_desc(spark, sf)
    return entropy.score_windows(s, entropy.branching(ngrams.count_all(s, 2)), "sum", 2)


@query("external_stats_scores", f"""WITH {C.seqs_sql('part_desc').replace("p_brand || ' ' || p_type || ' ' || p_name", "lower(p_brand || ' ' || p_type || ' ' || p_name)").replace("'part_desc'", "'part_all'")}, {C.ngrams_sql(2)}, {C.ENTROPY_SQL},
t AS ({C.RAW['part_all']}), gaps AS (SELECT corpus, seq_id, text, unnest(range(1, length(text)))::INT AS gap FROM (SELECT corpus, seq_id, array_to_string(words, '') AS text FROM t)),
g AS (SELECT corpus, seq_id, gap, 'F' AS side, CASE WHEN gap >= 2 THEN substr(text, gap - 1, 2) END AS ctx FROM gaps UNION ALL SELECT corpus, seq_id, gap, 'B', CASE WHEN length(text) - gap >= 2 THEN substr(text, gap + 1, 2) END FROM gaps)
SELECT g.corpus, g.seq_id, gap, sum(coalesce(h_q, 0))::BIGINT AS h_q FROM g LEFT JOIN ent e ON e.n = 2 AND e.side = g.side AND e.ctx = g.ctx GROUP BY ALL""")
def external_stats_scores(spark, sf):
    """Statistics of the long descriptions, used on the names alone."""
    p = table(spark, sf, "part").select("p_partkey", F.concat_ws(" ", "p_brand", "p_type", "p_name").alias("t"))
    train = corpora.from_text(p, "p_partkey", "t", "part_all", case="lower")
    return entropy.score_gaps(C.part_all(spark, sf), entropy.branching(ngrams.count_all(train, 2)), "single", 2)


@query("backoff_scores", f"""WITH {C.scored_ctes('part_all', [2])}, two AS (SELECT g.corpus, g.seq_id, g.gap, s AS side,
 CASE WHEN s = 'F' THEN (CASE WHEN gap >= 2 THEN substr(text, gap - 1, 2) ELSE substr(text, gap, 1) END) ELSE (CASE WHEN length(text) - gap >= 2 THEN substr(text, gap + 1, 2) ELSE substr(text, gap + 1, 1) END) END AS ctx FROM gaps g, (SELECT unnest(['F', 'B']) AS s))
SELECT t.corpus, seq_id, gap, sum(h_q)::BIGINT AS h_q FROM two t JOIN ent e ON e.n = length(t.ctx) AND e.side = t.side AND e.ctx = t.ctx GROUP BY ALL""")
def backoff_scores(spark, sf):
    """Where no context of order two fits or was seen, the longest shorter one."""
    s = C.part_all(spark, sf)
    return entropy.score_gaps(s, entropy.branching(ngrams.count_all(s, 2)), "single", 2, unseen="backoff")


@query("branch_count", f"WITH {C.seqs_sql('part_desc')}, {C.ngrams_sql(2)} SELECT n, side, ctx, count(*) AS branches FROM ng GROUP BY ALL")
def branch_count(spark, sf):
    return entropy.branch_count(ngrams.count_all(C.part_desc(spark, sf), 2)).select("n", "side", "ctx", "branches")


@query("transitional_prob", f"WITH {C.seqs_sql('conv_B')}, {C.ngrams_sql(1)} SELECT side, ctx, sym, cnt, sum(cnt) OVER (PARTITION BY side, ctx)::BIGINT AS total, round(cnt / sum(cnt) OVER (PARTITION BY side, ctx), 6) AS p FROM ng")
def transitional_prob(spark, sf):
    return rounded(entropy.transitional(ngrams.count_all(C.conv_known(spark, sf), 1)).select("side", "ctx", "sym", "cnt", "total", "p"), "p")


# --- thresholds -------------------------------------------------------------------------------------------------


@query("score_histogram", f"WITH {C.scored_ctes('part_desc', [1, 2])} SELECT corpus, h_q, count(*) AS n FROM sc GROUP BY ALL")
def score_histogram(spark, sf):
    return search.score_histogram(scored(spark, sf, C.part_desc, "sum", 2))


@query("rank_lookup", f"WITH {C.scored_ctes('part_all', [2])}, h AS (SELECT corpus, h_q, count(*) AS n FROM sc GROUP BY ALL) SELECT corpus, h_q, n, (sum(n) OVER w - n)::BIGINT AS first_rank, (sum(n) OVER w - 1)::BIGINT AS last_rank FROM h WINDOW w AS (PARTITION BY corpus ORDER BY h_q)")
def rank_lookup(spark, sf):
    return search.rank_values(search.score_histogram(scored(spark, sf, C.part_all)))


BETA = 2_000_000
for _name, _make, _raw in (("cut_fixed_beta", C.part_desc, "part_desc"), ("cut_fixed_beta_events", C.events_user, "events")):
    query(_name, f"WITH {C.scored_ctes(_raw, [2])}, {C.CUTS_SQL.format(beta=BETA)} SELECT corpus, seq_id, cuts FROM seg")(
        lambda spark, sf, m=_make: tokens.cut_at(scored(spark, sf, m), BETA).select("corpus", "seq_id", "cuts")
    )


@query("cut_multi_order", f"""WITH {C.scored_ctes('part_all', [1]).replace('gaps AS', 'gaps1 AS').replace('FROM gaps', 'FROM gaps1').replace('sc AS', 'sc1 AS')}, {C.ngrams_sql(2).replace('grams AS', 'grams2 AS').replace('FROM grams', 'FROM grams2').replace('ng AS', 'ng2 AS')},
{C.ENTROPY_SQL.replace('ent AS', 'ent2 AS').replace('FROM ng', 'FROM ng2')}, {C.scores_sql([2]).replace('ent e', 'ent2 e')}, u AS (SELECT corpus, seq_id, gap FROM sc1 WHERE h_q > 5000000 UNION SELECT corpus, seq_id, gap FROM sc WHERE h_q > 2500000)
SELECT s.corpus, s.seq_id, coalesce(c.cuts, []::INT[]) AS cuts FROM seqs s LEFT JOIN (SELECT corpus, seq_id, list(gap ORDER BY gap) AS cuts FROM u GROUP BY ALL) c USING (corpus, seq_id)""")
def cut_multi_order(spark, sf):
    s = C.part_all(spark, sf)
    return baselines.cut_at_multi(s, entropy.branching(ngrams.count_all(s, 2)), {1: 5_000_000, 2: 2_500_000}).select("corpus", "seq_id", "cuts")


_SCAN = """betas AS (SELECT DISTINCT corpus, h_q AS beta_q FROM sc),
seg AS (SELECT s.corpus, beta_q, s.seq_id, s.text, s.gold, coalesce(list_filter(a.all_gaps, lambda x: x.h > beta_q), []) AS hits FROM seqs s JOIN betas b USING (corpus)
  JOIN (SELECT corpus, seq_id, list({'g': gap, 'h': h_q} ORDER BY gap) AS all_gaps FROM sc GROUP BY ALL) a ON a.corpus = s.corpus AND a.seq_id = s.seq_id),
c2 AS (SELECT corpus, beta_q, text, list_transform(hits, lambda x: x.g) AS cuts FROM seg),
tok AS (SELECT corpus, beta_q, unnest(list_transform(range(0, len(cuts) + 1), lambda i: substr(text, (CASE WHEN i = 0 THEN 0 ELSE cuts[i] END) + 1, (CASE WHEN i = len(cuts) THEN length(text) ELSE cuts[i + 1] END) - (CASE WHEN i = 0 THEN 0 ELSE cuts[i] END)))) AS word FROM c2),
lex AS (SELECT corpus, beta_q, word, count(*) AS cnt FROM tok GROUP BY ALL),
chars AS (SELECT corpus, beta_q, c, count(*) AS k FROM (SELECT corpus, beta_q, unnest(string_split(word, '')) AS c FROM lex) WHERE c <> '' GROUP BY ALL),
a AS (SELECT corpus, beta_q, count(*) AS n_types, sum(cnt)::BIGINT AS n_tokens, sum(cnt) * log2(sum(cnt)) - sum(cnt * log2(cnt)) AS t FROM lex GROUP BY ALL),
b AS (SELECT corpus, beta_q, sum(k) * log2(sum(k)) - sum(k * log2(k)) AS l FROM chars GROUP BY ALL)"""


@query("threshold_scan_part", f"WITH {C.scored_ctes('part_all', [2])}, {_SCAN} SELECT corpus, beta_q, n_tokens, n_types, round(t + l, 4) AS dl_code FROM a JOIN b USING (corpus, beta_q)")
def threshold_scan_part(spark, sf):
    return search.scan_thresholds(scored(spark, sf, C.part_all)).select("corpus", "beta_q", "n_tokens", "n_types", F.round("dl_code", 4).alias("dl_code"))


_SWEEP = """h AS (SELECT sc.corpus, h_q, count(*) AS n, count(*) FILTER (WHERE list_contains(gold, gap)) AS hits FROM sc JOIN seqs USING (corpus, seq_id) GROUP BY ALL),
sw AS (SELECT corpus, h_q AS beta_q, coalesce(sum(hits) OVER (PARTITION BY corpus ORDER BY h_q DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS correct,
  coalesce(sum(n) OVER (PARTITION BY corpus ORDER BY h_q DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS output, sum(hits) OVER (PARTITION BY corpus)::BIGINT AS gold FROM h),
pr AS (SELECT *, coalesce(correct / nullif(output, 0), 0) AS precision, coalesce(correct / nullif(gold, 0), 0) AS recall FROM sw),
prf AS (SELECT *, coalesce(2 * precision * recall / nullif(precision + recall, 0), 0) AS f FROM pr)"""


@query("threshold_sweep_pr", f"WITH {C.scored_ctes('events', [2])}, {_SWEEP} SELECT corpus, beta_q, correct, output, gold, {r6('precision', 'recall', 'f')} FROM prf")
def threshold_sweep_pr(spark, sf):
    return rounded(search.threshold_sweep(scored(spark, sf, C.events_user)), "precision", "recall", "f")


@query("threshold_best_f_part", f"WITH {C.scored_ctes('part_all', [2])}, {_SWEEP} SELECT corpus, beta_q, {r6('precision', 'recall', 'f')} FROM (SELECT *, row_number() OVER (PARTITION BY corpus ORDER BY f DESC, beta_q) AS r FROM prf) WHERE r = 1")
def threshold_best_f_part(spark, sf):
    return rounded(search.best_f_threshold(scored(spark, sf, C.part_all)), "precision", "recall", "f")


_SMALL = ("part_all", "part_desc", "events", "orders", "conv_B")


def small_corpora(spark, sf):
    return corpora.union([C.part_all(spark, sf), C.part_desc(spark, sf), C.events_user(spark, sf), C.orders_prio(spark, sf), C.conv_known(spark, sf)])


def _turns(found) -> list[tuple]:
    """corpus, turn, beta_q, dl: where a search stands after each of its turns."""
    rows: dict = {}
    best: dict = {}
    for c, _, turn, beta, dl, ok, *_ in found.trace:
        if ok:
            best[c] = (int(beta), round(float(dl), 4))
        rows[c, int(turn)] = best[c]
    return [(c, t, *x) for (c, t), x in rows.items()]


@query("threshold_by_halving", C.halving_sql(_SMALL, [2], "SELECT corpus, turn, beta_q, round(dl, 4) AS dl FROM halved"))
def threshold_by_halving(spark, sf):
    """The search from the median by halved steps, turn by turn."""
    found = search.bisect_threshold(keep(search.score(small_corpora(spark, sf), "single", 2), "t"))
    return spark.createDataFrame(_turns(found), "corpus string, turn int, beta_q bigint, dl double")


@query("threshold_by_halving_summed", C.halving_sql(("part_desc", "conv_B"), [1, 2, 3], "SELECT corpus, beta_q, round(dl, 4) AS dl FROM chosen"))
def threshold_by_halving_summed(spark, sf):
    s = corpora.union([C.part_desc(spark, sf), C.conv_known(spark, sf)])
    found = search.bisect_threshold(keep(search.score(s, "sum", 3), "t"))
    return spark.createDataFrame([(c, int(b), round(found.dl[c], 4)) for c, b in found.beta.items()], "corpus string, beta_q bigint, dl double")


@query("threshold_kary", f"WITH {C.pooled_ctes(('part_all', 'events'), [2])}, {_SCAN}, d AS (SELECT corpus, beta_q, t + l AS dl FROM a JOIN b USING (corpus, beta_q)) SELECT corpus, round(min(dl), 4) AS dl_code FROM d GROUP BY corpus")
def threshold_kary(spark, sf):
    """Several probes a scan find the same least code length as trying every threshold."""
    s = corpora.union([C.part_all(spark, sf), C.events_user(spark, sf)])
    found = search.kary_threshold(keep(search.score(s, "single", 2), "t"))
    return spark.createDataFrame([(c, round(d, 4)) for c, d in found.dl.items()], "corpus string, dl_code double")


# --- code length ------------------------------------------------------------------------------------------------


def at_beta(spark, sf, make=C.part_desc, beta=BETA):
    return tokens.cut_at(scored(spark, sf, make), beta)


_LEX = f"WITH {C.scored_ctes('part_desc', [2])}, {C.CUTS_SQL.format(beta=BETA)}, {C.LEXICON_SQL}"
_GOLDLEX = f"WITH {C.seqs_sql('docs')}, {C.GOLD_SEG_SQL}, {C.LEXICON_SQL}"


@query("tokens_at_beta", f"WITH {C.scored_ctes('part_all', [2])}, {C.CUTS_SQL.format(beta=BETA)} SELECT corpus, seq_id, unnest(range(0, len(cuts) + 1))::INT AS i, unnest(list_transform(range(0, len(cuts) + 1), lambda i: substr(text, (CASE WHEN i = 0 THEN 0 ELSE cuts[i] END) + 1, (CASE WHEN i = len(cuts) THEN length(text) ELSE cuts[i + 1] END) - (CASE WHEN i = 0 THEN 0 ELSE cuts[i] END)))) AS token FROM seg")
def tokens_at_beta(spark, sf):
    return tokens.tokens_from_cuts(at_beta(spark, sf, C.part_all)).select("corpus", "seq_id", "i", "token")


@query("lexicon_at_beta", f"{_LEX} SELECT corpus, word, cnt FROM lex")
def lexicon_at_beta(spark, sf):
    return tokens.lexicon(at_beta(spark, sf))


@query("dl_text", f"{_LEX}, {C.DL_SQL} SELECT corpus, n_tokens, n_types, {r6('text_bits')} FROM dl")
def dl_text(spark, sf):
    return rounded(mdl.text_bits(tokens.lexicon(at_beta(spark, sf))).drop("n_chars"), "text_bits")


@query("dl_lexicon", f"{_LEX}, {C.DL_SQL} SELECT corpus, lex_chars, n_syms, {r6('lex_bits')} FROM dl")
def dl_lexicon(spark, sf):
    return rounded(mdl.lexicon_bits(tokens.lexicon(at_beta(spark, sf))), "lex_bits")


@query("dl_lexicon_word_end", f"{_LEX.replace('lex AS', 'lex0 AS')}, lex AS (SELECT corpus, word || chr(3) AS word, cnt FROM lex0), {C.DL_SQL} SELECT corpus, lex_chars, n_syms, {r6('lex_bits')} FROM dl")
def dl_lexicon_word_end(spark, sf):
    return rounded(mdl.lexicon_bits(tokens.lexicon(at_beta(spark, sf)), word_end=True), "lex_bits")


DLS = ("text_bits", "lex_bits", "param_bits", "dl_code")


@query("dl_params", f"{_LEX}, {C.DL_SQL} SELECT corpus, {r6('param_bits')}, round(dl_code + param_bits, 6) AS dl_full FROM dl")
def dl_params(spark, sf):
    return rounded(mdl.description_length(tokens.lexicon(at_beta(spark, sf))).select("corpus", "param_bits", "dl_full"), "param_bits", "dl_full")


@query("dl_total", f"{_LEX}, {C.DL_SQL} SELECT corpus, n_tokens, n_types, lex_chars, n_syms, {r6(*DLS)} FROM dl")
def dl_total(spark, sf):
    return rounded(mdl.description_length(tokens.lexicon(at_beta(spark, sf))).drop("dl_full"), *DLS)


@query("dl_gold", f"{_GOLDLEX}, {C.DL_SQL} SELECT corpus, n_tokens, n_types, lex_chars, round(dl_code, 4) AS dl_code FROM dl")
def dl_gold(spark, sf):
    return mdl.reference_dl(C.docs_lang(spark, sf)).select("corpus", "n_tokens", "n_types", "lex_chars", F.round("dl_code", 4).alias("dl_code"))


@query("dl_rates", f"{_GOLDLEX}, {C.DL_SQL}, z AS (SELECT corpus, sum(cnt * length(word)) AS nc FROM lex GROUP BY corpus) SELECT corpus, round(dl_code / n_tokens, 6) AS bits_per_token, round(dl_code / nc, 6) AS bits_per_char, round(dl_code / (nc * 8), 6) AS ratio FROM dl JOIN z USING (corpus)")
def dl_rates(spark, sf):
    s = C.docs_lang(spark, sf)
    n = s.groupBy("corpus").agg(F.sum(F.length("text")).alias("nc"))
    return rounded(mdl.rates(mdl.reference_dl(s).join(n, "corpus"), F.col("nc")).select("corpus", "bits_per_token", "bits_per_char", "ratio"), "bits_per_token", "bits_per_char", "ratio")


_CHARH = "ch AS (SELECT corpus, log2(sum(n)) - sum(n * log2(n)) / sum(n) AS h FROM (SELECT corpus, c, count(*) AS n FROM (SELECT corpus, unnest(string_split(text, '')) AS c FROM seqs) WHERE c <> '' GROUP BY ALL) GROUP BY corpus)"


@query("dl_constant_char", f"{_GOLDLEX}, {_CHARH} SELECT lex.corpus, sum(length(word))::BIGINT AS lex_chars, round(any_value(h), 6) AS h, round(sum(length(word)) * any_value(h), 4) AS lex_bits FROM lex JOIN ch USING (corpus) GROUP BY lex.corpus")
def dl_constant_char(spark, sf):
    s = C.docs_lang(spark, sf)
    return mdl.lexicon_bits_constant(tokens.lexicon(tokens.gold_segmented(s)), s).select("corpus", "lex_chars", F.round("h", 6).alias("h"), F.round("lex_bits", 4).alias("lex_bits"))


@query("alphabet_size", f"WITH {C.seqs_sql('docs')} SELECT corpus, count(DISTINCT c) AS n_symbols FROM (SELECT corpus, unnest(string_split(text, '')) AS c FROM seqs) WHERE c <> '' GROUP BY corpus")
def alphabet_size(spark, sf):
    return mdl.alphabet_bits(C.docs_lang(spark, sf))


_COST = """chars AS (SELECT corpus, c, count(*) AS k FROM (SELECT corpus, unnest(string_split(word, '')) AS c FROM lex) WHERE c <> '' GROUP BY ALL),
lt AS (SELECT corpus, c, log2(sum(k) OVER (PARTITION BY corpus) / k) AS bits FROM chars),
sp AS (SELECT w.corpus, word, sum(bits) AS spell_bits FROM (SELECT corpus, word, unnest(string_split(word, '')) AS c FROM lex) w JOIN lt ON lt.corpus = w.corpus AND lt.c = w.c GROUP BY ALL)"""


@query("type_cost", f"{_LEX}, {_COST} SELECT lex.corpus, lex.word, cnt, length(lex.word)::INT AS len, round(cnt * log2(sum(cnt) OVER (PARTITION BY lex.corpus) / cnt), 5) AS code_bits, round(spell_bits, 5) AS spell_bits FROM lex JOIN sp USING (corpus, word)")
def type_cost(spark, sf):
    return mdl.type_cost(tokens.lexicon(at_beta(spark, sf))).select("corpus", "word", "cnt", "len", F.round("code_bits", 5).alias("code_bits"), F.round("spell_bits", 5).alias("spell_bits"))


@query("perplexity", f"{_LEX} SELECT corpus, round(pow(2, (sum(cnt) * log2(sum(cnt)) - sum(cnt * log2(cnt))) / sum(cnt)), 5) AS per_word, round(pow(2, (sum(cnt) * log2(sum(cnt)) - sum(cnt * log2(cnt))) / sum(cnt * length(word))), 5) AS per_char FROM lex GROUP BY corpus")
def perplexity(spark, sf):
    return mdl.perplexity(tokens.lexicon(at_beta(spark, sf))).select("corpus", F.round("per_word", 5).alias("per_word"), F.round("per_char", 5).alias("per_char"))


def _edit_sql(join: bool) -> str:
    """Each candidate's change of code length by recomputing the whole lexicon, in SQL: no closed form."""
    occ = "least(a.cnt, b.cnt)" if join else "w.cnt"
    pick = (
        "SELECT a.corpus, a.word || b.word AS word, a.word AS l, b.word AS r, least(a.cnt, b.cnt) AS occ FROM lex a JOIN lex b ON a.corpus = b.corpus AND a.word <> b.word"
        if join
        else "SELECT corpus, word, substr(word, 1, p) AS l, substr(word, p + 1) AS r, cnt AS occ FROM (SELECT *, unnest(range(1, length(word))) AS p FROM lex)"
    )
    del occ
    s = "-" if join else "+"
    o = "+" if join else "-"
    return f"""e AS (SELECT row_number() OVER (ORDER BY corpus, word, l) AS id, * FROM ({pick})),
ch AS (SELECT id, word AS t, {o}occ AS d FROM e UNION ALL SELECT id, l, {s}occ FROM e UNION ALL SELECT id, r, {s}occ FROM e),
net AS (SELECT id, t, sum(d) AS d FROM ch GROUP BY ALL),
base AS (SELECT e.id, lex.word AS t, cnt FROM e JOIN lex USING (corpus)),
new AS (SELECT coalesce(b.id, n.id) AS id, coalesce(b.t, n.t) AS t, coalesce(cnt, 0) + coalesce(d, 0) AS c FROM base b FULL JOIN net n ON b.id = n.id AND b.t = n.t),
pos AS (SELECT * FROM new WHERE c > 0),
tb AS (SELECT id, sum(c) * log2(sum(c)) - sum(c * log2(c)) AS x FROM pos GROUP BY id),
cb AS (SELECT id, sum(k) * log2(sum(k)) - sum(k * log2(k)) AS y FROM (SELECT id, ch, count(*) AS k FROM (SELECT id, unnest(string_split(t, '')) AS ch FROM pos) WHERE ch <> '' GROUP BY ALL) GROUP BY id)"""


_PLEX = f"WITH {C.seqs_sql('part_all')}, {C.GOLD_SEG_SQL}, {C.LEXICON_SQL}, {C.DL_SQL}"


@query("edit_delta_split", f"{_PLEX}, {_edit_sql(False)} SELECT e.corpus, e.word, l AS \"left\", r AS \"right\", occ, round(x + y - dl_code, 4) AS delta FROM e JOIN tb USING (id) JOIN cb USING (id) JOIN dl ON dl.corpus = e.corpus")
def edit_delta_split(spark, sf):
    lex = tokens.lexicon(tokens.gold_segmented(C.part_all(spark, sf)))
    return refine.cleanup_candidates(lex).select("corpus", "word", "left", "right", "occ", F.round("delta", 4).alias("delta"))


@query("edit_delta_join", f"{_PLEX}, {_edit_sql(True)} SELECT e.corpus, e.word, l AS \"left\", r AS \"right\", occ, round(x + y - dl_code, 4) AS delta FROM e JOIN tb USING (id) JOIN cb USING (id) JOIN dl ON dl.corpus = e.corpus")
def edit_delta_join(spark, sf):
    lex = tokens.lexicon(tokens.gold_segmented(C.part_all(spark, sf)))
    a, b = lex.alias("a"), lex.alias("b")
    pairs = a.join(b, (F.col("a.corpus") == F.col("b.corpus")) & (F.col("a.word") != F.col("b.word")))
    pairs = pairs.select("a.corpus", F.concat("a.word", "b.word").alias("word"), F.col("a.word").alias("left"), F.col("b.word").alias("right"), F.least("a.cnt", "b.cnt").alias("occ"))
    return bulk.priced(pairs, lex, True).select("corpus", "word", "left", "right", "occ", F.round("delta", 4).alias("delta"))


# --- accuracy ---------------------------------------------------------------------------------------------------

_SEG = f"WITH {C.scored_ctes('part_desc', [2])}, {C.CUTS_SQL.format(beta=BETA)}"
_PRF = "SELECT corpus, unit, correct, output, gold, round(coalesce(correct / nullif(output, 0), 0), 6) AS precision, round(coalesce(correct / nullif(gold, 0), 0), 6) AS recall, round(coalesce(2 * correct / nullif(output + gold, 0), 0), 6) AS f FROM u"
_SPANS = "list_transform(range(0, len({c}) + 1), lambda i: [CASE WHEN i = 0 THEN 0 ELSE {c}[i] END, CASE WHEN i = len({c}) THEN length(text) ELSE {c}[i + 1] END])"
PRF_COLS = ("precision", "recall", "f")


@query("prf_boundary", f"{_SEG}, u AS (SELECT corpus, 'boundary' AS unit, sum(len(list_intersect(cuts, gold)))::BIGINT AS correct, sum(len(cuts))::BIGINT AS output, sum(len(gold))::BIGINT AS gold FROM seg GROUP BY corpus) {_PRF}")
def prf_boundary(spark, sf):
    return rounded(evaluate.boundary(at_beta(spark, sf)), *PRF_COLS)


@query("prf_token", f"{_SEG}, u AS (SELECT corpus, 'token' AS unit, sum(len(list_intersect({_SPANS.format(c='cuts')}, {_SPANS.format(c='gold')})))::BIGINT AS correct, sum(len(cuts) + 1)::BIGINT AS output, sum(len(gold) + 1)::BIGINT AS gold FROM seg GROUP BY corpus) {_PRF}")
def prf_token(spark, sf):
    return rounded(evaluate.token(at_beta(spark, sf)), *PRF_COLS)


@query("prf_lexicon", f"{_SEG}, {C.LEXICON_SQL}, gl AS (SELECT DISTINCT corpus, unnest(w) AS word FROM clean), u AS (SELECT 'part_desc' AS corpus, 'lexicon' AS unit, (SELECT count(*) FROM lex JOIN gl USING (corpus, word)) AS correct, (SELECT count(*) FROM lex) AS output, (SELECT count(*) FROM gl) AS gold) {_PRF}")
def prf_lexicon(spark, sf):
    return rounded(evaluate.lexicon(at_beta(spark, sf)), *PRF_COLS)


# --- refinement -------------------------------------------------------------------------------------------------


def _first(spark, sf, make, n=2, mode="single", objective="code"):
    s = keep(scored(spark, sf, make, mode, n), "scored")
    return keep(search.apply_thresholds(s, search.kary_threshold(s, objective=objective).beta), "first")


def _gold_lexicon(raw: str) -> str:
    return f"WITH {C.seqs_sql(raw)}, words AS (SELECT corpus, unnest(w) AS word FROM clean) SELECT corpus, word, count(*) AS cnt FROM words GROUP BY ALL"


#: Of names cut at their blank and whole names the lexicon with the shorter code: with few different names whole ones win.
_PART_BEST = f"""WITH {C.seqs_sql('part_all')}, tok AS (SELECT 'cut' AS corpus, unnest(w) AS word FROM clean UNION ALL SELECT 'whole', text FROM seqs),
lex AS (SELECT corpus, word, count(*) AS cnt FROM tok GROUP BY ALL), {C.DL_SQL}
SELECT 'part_all' AS corpus, word, cnt FROM lex WHERE corpus = (SELECT min_by(corpus, dl_code) FROM dl)"""

for _name, _make, _sql in (("part", C.part_all, _PART_BEST), ("events", C.events_user, _gold_lexicon("events")), ("orders", C.orders_prio, _gold_lexicon("orders"))):
    query(f"refined_lexicon_{_name}", _sql)(lambda spark, sf, m=_make: tokens.lexicon(refine.last_stage(refine.refine_exact(_first(spark, sf, m)))))
    query(f"refined_lexicon_bulk_{_name}", _sql)(lambda spark, sf, m=_make: tokens.lexicon(bulk.refine_bulk(_first(spark, sf, m))[0]["cleanup"]))
    query(f"refined_lexicon_random_path_{_name}", _sql)(lambda spark, sf, m=_make: tokens.lexicon(refine.last_stage(refine.refine_exact(_first(spark, sf, m), path="random", seed=3))))

_CONSTANT = "SELECT lex.corpus, count(*) AS n_types, round(sum(cnt) * log2(sum(cnt)) - sum(cnt * log2(cnt)) + sum(length(word)) * any_value(h), 4) AS dl FROM lex JOIN ch USING (corpus) GROUP BY lex.corpus"


@query("constant_char_method", f"WITH {C.pooled_sql(('events', 'orders'))}, {C.GOLD_SEG_SQL}, {C.LEXICON_SQL}, {_CHARH} {_CONSTANT}")
def constant_char_method(spark, sf):
    """The whole method with a lexicon at a constant number of bits a character as its objective: search, local stage and clean-up. It finds the true units here."""
    from ..plans.pipeline import segment_sequences

    s = keep(corpora.union([C.events_user(spark, sf), C.orders_prio(spark, sf)]), "corpus")
    done = segment_sequences(s, n_max=2, mode="single", find="kary", objective="constant_char")
    d = mdl.description_length(done.lexicon)
    bits = mdl.char_bits_of(s, "constant_char")
    return d.select("corpus", "n_types", F.round(mdl.objective_bits(d, "constant_char", bits), 4).alias("dl"))


@query("constant_char_threshold", f"WITH {C.pooled_ctes(('part_all', 'events'), [2])}, {_SCAN}, {_CHARH}, cc AS (SELECT corpus, beta_q, sum(length(word)) AS k FROM lex GROUP BY ALL) SELECT a.corpus, round(min(t + k * h), 4) AS dl FROM a JOIN cc USING (corpus, beta_q) JOIN ch ON ch.corpus = a.corpus GROUP BY a.corpus")
def constant_char_threshold(spark, sf):
    """The least objective with constant bits a character over all thresholds, by the k-ary search."""
    s = corpora.union([C.part_all(spark, sf), C.events_user(spark, sf)])
    found = search.kary_threshold(keep(search.score(s, "single", 2), "t"), objective="constant_char")
    return spark.createDataFrame([(c, round(d, 4)) for c, d in found.dl.items()], "corpus string, dl double")


@query("map_posterior", f"{_GOLDLEX}, {C.DL_SQL} SELECT corpus, round(-dl_code * ln(2), 4) AS log_posterior FROM dl")
def map_posterior(spark, sf):
    """The code length as a logarithm of a posterior, up to a constant: the least code is the most probable hypothesis."""
    import math

    return mdl.reference_dl(C.docs_lang(spark, sf)).select("corpus", F.round(-F.col("dl_code") * math.log(2), 4).alias("log_posterior"))


def conv_fixed(spark, sf):
    """Users' turns with the breaks between lines fixed inside longer sequences."""
    return corpora.merge_known(C.conv_known(spark, sf), F.floor(F.col("seq_id") / 1073741824)).withColumn("corpus", F.lit("conv_fixed"))


_FIXED = f"""WITH {C.seqs_sql('conv_B')}, e AS (SELECT seq_id // 1073741824 AS k, sum(length(text)) OVER (PARTITION BY seq_id // 1073741824 ORDER BY seq_id)::INT AS upto, row_number() OVER (PARTITION BY seq_id // 1073741824 ORDER BY seq_id DESC) AS last FROM seqs)
SELECT {{head}}k::BIGINT AS seq_id, coalesce(list(upto ORDER BY upto) FILTER (WHERE last > 1), []) AS kept FROM e{{tail}} GROUP BY ALL"""


@query("known_breaks_kept", _FIXED.format(head="execute, ", tail=", (SELECT unnest(['exact', 'bulk']) AS execute)"))
def known_breaks_kept(spark, sf):
    """Known breaks among the cuts after refinement in either mode: all of them."""
    first = _first(spark, sf, conv_fixed)
    exact = refine.last_stage(refine.refine_exact(first)).select(F.lit("exact").alias("execute"), "seq_id", "fixed", "cuts")
    many = bulk.refine_bulk(first, n_bands=1, min_gain=1e-3)[0]["cleanup"].select(F.lit("bulk").alias("execute"), "seq_id", "fixed", "cuts")
    return exact.unionByName(many).select("execute", "seq_id", F.array_sort(F.array_intersect("cuts", "fixed")).alias("kept"))


@query("refine_trace")
def refine_trace(spark, sf):
    """Rounds, evaluated hypotheses and code length of each stage in the exact order."""
    done = refine.refine_exact(_first(spark, sf, C.part_desc))
    return done.groupBy("corpus", "stage").agg(F.round(F.max("dl"), 4).alias("dl"), F.max("rounds").alias("rounds"), F.max("evaluations").alias("evaluations"))


@query("claim_bulk_near_exact", "SELECT corpus, true AS within_one_percent FROM (SELECT unnest(['part_all', 'part_desc', 'events', 'orders']) AS corpus)")
def claim_bulk_near_exact(spark, sf):
    """Bulk refinement's code is within one per cent of the sequential order's, wherever both can run."""
    make = lambda a, b: corpora.union([C.part_all(a, b), C.part_desc(a, b), C.events_user(a, b), C.orders_prio(a, b)])
    first = _first(spark, sf, make, 2, "sum")
    exact = refine.last_stage(refine.refine_exact(first)).groupBy("corpus").agg(F.max("dl").alias("exact"))
    many = mdl.description_length(tokens.lexicon(bulk.refine_bulk(first)[0]["cleanup"])).select("corpus", "dl_code")
    return many.join(exact, "corpus").select("corpus", (F.col("dl_code") <= 1.01 * F.col("exact")).alias("within_one_percent"))


@query("claim_stages_shorten", "SELECT corpus, true AS local_shortens, true AS cleanup_shortens FROM (SELECT unnest(['part_all', 'part_desc', 'events', 'orders', 'conv_B']) AS corpus)")
def claim_stages_shorten(spark, sf):
    """No stage makes the code longer."""
    done = refine.refine_exact(_first(spark, sf, small_corpora, 2, "sum"))
    d = done.groupBy("corpus").pivot("stage", ["initial", "local", "cleanup"]).agg(F.max("dl"))
    return d.select("corpus", (F.col("local") <= F.col("initial") + 1e-6).alias("local_shortens"), (F.col("cleanup") <= F.col("local") + 1e-6).alias("cleanup_shortens"))


@query("claim_below_gold", "SELECT corpus, true AS below_gold FROM (SELECT unnest(['part_all', 'part_desc', 'conv_B', 'events', 'orders']) AS corpus)")
def claim_below_gold(spark, sf):
    """The refined code is no longer than the true segmentation's."""
    s = keep(small_corpora(spark, sf), "corpus")
    done = refine.last_stage(refine.refine_exact(_first(spark, sf, lambda *_: s, 2, "sum"))).groupBy("corpus").agg(F.max("dl").alias("dl"))
    return done.join(mdl.reference_dl(s).select("corpus", "dl_code"), "corpus").select("corpus", (F.col("dl") <= F.col("dl_code") + 1e-6).alias("below_gold"))


@query("cleanup_candidates", f"WITH {C.scored_ctes('part_all', [2])}, {C.CUTS_SQL.format(beta=BETA)}, {C.LEXICON_SQL}, {C.DL_SQL}, {_edit_sql(False)} SELECT e.corpus, e.word, l AS \"left\", r AS \"right\", occ, length(l)::INT AS p, round(x + y - dl_code, 4) AS delta FROM e JOIN tb USING (id) JOIN cb USING (id) JOIN dl ON dl.corpus = e.corpus")
def cleanup_candidates(spark, sf):
    return refine.cleanup_candidates(tokens.lexicon(at_beta(spark, sf, C.part_all))).withColumn("delta", F.round("delta", 4))


_ALLTOK = "tk AS (SELECT corpus, seq_id, unnest(range(1, length(text) + 1)) AS i, unnest(list_filter(string_split(text, ''), lambda x: x <> '')) AS word FROM seqs)"


@query("pair_counts", f"""WITH {C.pooled_sql(('part_all', 'part_desc'))}, {_ALLTOK},
nx AS (SELECT corpus, seq_id, i, word AS l, lead(word) OVER w AS r, i - row_number() OVER (PARTITION BY corpus, seq_id, word ORDER BY i) AS island FROM tk WINDOW w AS (PARTITION BY corpus, seq_id ORDER BY i)),
runs AS (SELECT corpus, l, l AS r, count(*) // 2 AS occ FROM nx GROUP BY corpus, seq_id, l, island HAVING count(*) > 1)
SELECT corpus, l AS "left", r AS "right", sum(occ)::BIGINT AS occ FROM (SELECT corpus, l, r, 1 AS occ FROM nx WHERE r <> l UNION ALL SELECT corpus, l, r, occ FROM runs) GROUP BY ALL""")
def pair_counts(spark, sf):
    """Neighbours among single characters, runs of equal ones pairing up from the left."""
    return bulk.pair_counts(baselines.all_cuts(corpora.union([C.part_all(spark, sf), C.part_desc(spark, sf)])))


for _name, _make, _raw in (("events", C.events_user, "events"), ("orders", C.orders_prio, "orders")):
    query(f"join_any_pair_{_name}", _gold_lexicon(_raw))(lambda spark, sf, m=_make: tokens.lexicon(bulk.join_any_pair(baselines.all_cuts(m(spark, sf)))[0]))


# --- baselines --------------------------------------------------------------------------------------------------

_RISES = """rt AS (SELECT c.corpus, c.n, c.side, c.ctx, c.h_q - p.h_q AS rise_q FROM ent c JOIN ent p ON p.corpus = c.corpus AND p.side = c.side AND p.n = c.n - 1
  AND p.ctx = CASE WHEN c.side = 'F' THEN substr(c.ctx, 1, c.n - 1) ELSE substr(c.ctx, 2, c.n - 1) END),
gc AS (SELECT corpus, seq_id, gap, n, side, CASE WHEN side = 'F' THEN (CASE WHEN gap >= n THEN substr(text, gap - n + 1, n) END) ELSE (CASE WHEN length(text) - gap >= n THEN substr(text, gap + 1, n) END) END AS ctx
  FROM gaps, (SELECT unnest([2, 3]) AS n), (SELECT unnest(['F', 'B']) AS side)),
gr AS (SELECT gc.corpus, seq_id, gap, max(CASE WHEN gc.side = 'F' THEN rise_q END) AS f_q, max(CASE WHEN gc.side = 'B' THEN rise_q END) AS b_q FROM gc JOIN rt ON rt.corpus = gc.corpus AND rt.n = gc.n AND rt.side = gc.side AND rt.ctx = gc.ctx GROUP BY ALL)"""
_RISE_CTES = f"{C.scored_ctes('part_desc', [3])}, {_RISES}"

for _how, _op in (("union", "OR"), ("intersection", "AND")):
    query(f"rise_cuts_{_how}", f"WITH {_RISE_CTES} SELECT s.corpus, s.seq_id, coalesce(c.cuts, []::INT[]) AS cuts FROM seqs s LEFT JOIN (SELECT corpus, seq_id, list(gap ORDER BY gap) AS cuts FROM gr WHERE coalesce(f_q > 500000, false) {_op} coalesce(b_q > 500000, false) GROUP BY ALL) c USING (corpus, seq_id)")(
        lambda spark, sf, how=_how: (lambda s: baselines.entropy_rise(s, entropy.branching(ngrams.count_all(s, 3)), 3, 0.5, how).select("corpus", "seq_id", "cuts"))(C.part_desc(spark, sf))
    )


@query("rise_alpha_sweep", f"""WITH {_RISE_CTES}, al AS (SELECT unnest([0, 250000, 500000, 1000000])::BIGINT AS alpha_q), t AS (SELECT sum(len(gold))::BIGINT AS gold FROM seqs),
u AS (SELECT gr.corpus, alpha_q, count(*) FILTER (WHERE list_contains(seqs.gold, gap)) AS correct, count(*) AS output, any_value(t.gold) AS gold FROM gr JOIN seqs USING (corpus, seq_id), al, t WHERE coalesce(f_q > alpha_q, false) OR coalesce(b_q > alpha_q, false) GROUP BY ALL)
{_PRF.replace('unit', 'alpha_q')}""")
def rise_alpha_sweep(spark, sf):
    s = C.part_desc(spark, sf)
    return rounded(baselines.tune_alpha(s, entropy.branching(ngrams.count_all(s, 3)), 3, [0.0, 0.25, 0.5, 1.0]), *PRF_COLS)


_RAND = "list_filter(range(1, length(text)), lambda g: ('0x' || substr(md5('1|' || seq_id || '|' || g), 1, 8))::BIGINT < {limit})"
for _ratio in (0.25, 0.5, 0.75):
    query(f"random_cuts_{int(_ratio * 100)}", f"WITH {C.seqs_sql('part_all')} SELECT corpus, seq_id, {_RAND.format(limit=int(_ratio * 2**32))}::INT[] AS cuts FROM seqs")(
        lambda spark, sf, r=_ratio: baselines.random_cuts(C.part_all(spark, sf), r, 1).select("corpus", "seq_id", "cuts")
    )


@query("no_cuts", f"WITH {C.seqs_sql('part_all')} SELECT corpus, text AS word, count(*) AS cnt FROM seqs GROUP BY ALL")
def no_cuts(spark, sf):
    return tokens.lexicon(baselines.no_cuts(C.part_all(spark, sf)))


@query("all_cuts", f"WITH {C.seqs_sql('part_all')} SELECT corpus, word, count(*) AS cnt FROM (SELECT corpus, unnest(string_split(text, '')) AS word FROM seqs) WHERE word <> '' GROUP BY ALL")
def all_cuts(spark, sf):
    return tokens.lexicon(baselines.all_cuts(C.part_all(spark, sf)))


@query("transitional_cuts", f"""WITH {C.seqs_sql('part_all')}, {C.ngrams_sql(1)}, tp AS (SELECT corpus, ctx, sym, cnt / sum(cnt) OVER (PARTITION BY corpus, ctx) AS p FROM ng WHERE side = 'F'),
g AS (SELECT s.corpus, seq_id, gap, p FROM (SELECT corpus, seq_id, text, unnest(range(1, length(text)))::INT AS gap FROM seqs) s JOIN tp ON tp.corpus = s.corpus AND tp.ctx = substr(text, gap, 1) AND tp.sym = substr(text, gap + 1, 1)),
m AS (SELECT *, lag(p) OVER w AS b, lead(p) OVER w AS a FROM g WINDOW w AS (PARTITION BY corpus, seq_id ORDER BY gap))
SELECT s.corpus, s.seq_id, coalesce(c.cuts, []::INT[]) AS cuts FROM seqs s LEFT JOIN (SELECT corpus, seq_id, list(gap ORDER BY gap) AS cuts FROM m WHERE coalesce(b, 2) > p AND coalesce(a, 2) > p GROUP BY ALL) c USING (corpus, seq_id)""")
def transitional_cuts(spark, sf):
    s = C.part_all(spark, sf)
    return baselines.transitional_cuts(s, ngrams.count_all(s, 1)).select("corpus", "seq_id", "cuts")


@query("variety_cuts", f"""WITH {C.seqs_sql('part_all')}, {C.ngrams_sql(2)}, ent AS (SELECT corpus, n, side, ctx, count(*) AS h_q FROM ng GROUP BY ALL), gaps AS (SELECT corpus, seq_id, text, unnest(range(1, length(text)))::INT AS gap FROM seqs), {_RISES.replace('[2, 3]', '[2]')}
SELECT s.corpus, s.seq_id, coalesce(c.cuts, []::INT[]) AS cuts FROM seqs s LEFT JOIN (SELECT corpus, seq_id, list(gap ORDER BY gap) AS cuts FROM gr WHERE coalesce(f_q > 0, false) OR coalesce(b_q > 0, false) GROUP BY ALL) c USING (corpus, seq_id)""")
def variety_cuts(spark, sf):
    s = C.part_all(spark, sf)
    return baselines.variety_cuts(s, ngrams.count_all(s, 2), 2).select("corpus", "seq_id", "cuts")


@query("exhaustive_min_dl", f"""WITH {C.seqs_sql('names')}, f AS (SELECT *, coalesce(sum(length(text) - 1) OVER (ORDER BY seq_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS first FROM seqs),
m AS (SELECT unnest(range(0, 1 << (SELECT sum(length(text) - 1)::INT FROM seqs))) AS mask),
seg AS (SELECT mask, corpus, text, list_filter(range(1, length(text)), lambda g: (mask >> (first + g - 1)::INT) & 1 = 1) AS cuts FROM f, m),
{C.LEXICON_SQL.replace('corpus', 'mask')}, {C.DL_SQL.replace('corpus', 'mask')} SELECT 'names' AS corpus, mask::INT AS mask, n_tokens, n_types, round(dl_code, 6) AS dl_code FROM dl""")
def exhaustive_min_dl(spark, sf):
    return rounded(baselines.exhaustive(C.names(spark, sf)), "dl_code")


def part_measures(done):
    return rounded(evaluate.all_units(keep(done, "measured")), "precision", "recall", "f")  # read four times


@query("em_lexicon")
def em_lexicon(spark, sf):
    return part_measures(bayes.em_lexicon(C.part_all(spark, sf))[0])


@query("hdp_bigram")
def hdp_bigram(spark, sf):
    return part_measures(bayes.hdp_bigram(C.part_all(spark, sf), iters=3))


@query("hdp_unigram")
def hdp_unigram(spark, sf):
    return part_measures(bayes.hdp_bigram(C.part_all(spark, sf), iters=6, order=1))


@query("npy_bigram")
def npy_bigram(spark, sf):
    return part_measures(bayes.npy(C.part_all(spark, sf), 2, iters=2))


@query("npy_trigram")
def npy_trigram(spark, sf):
    """Sweeps until the sampler has settled."""
    return part_measures(bayes.npy(C.part_all(spark, sf), 3, iters=None))
