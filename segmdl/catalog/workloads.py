"""The experiment workloads on the given tables."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import baselines, mdl, search, tokens
from ..plans import experiments as X
from ..sources import corpora
from ..sources.tables import keep, table
from . import corpus_defs as C
from .core import _RISES, _SCAN, _SMALL, _SWEEP, conv_fixed, r6, rounded, scored, small_corpora
from .registry import query


def genre(spark, sf, source: str, lang: str = "en", corpus: str | None = None):
    """One source of the documents: a domain."""
    d = table(spark, sf, "documents").where((F.col("source") == source) & (F.col("lang") == lang))
    return corpora.from_text(d, "doc_id", "text", corpus or f"docs_{lang}_{source}", breaks="line", case="lower")


_BY_SOURCE = C.RAW["docs"].replace("'docs_' || lang", "'docs_' || source").replace("SELECT lang, doc_id", "SELECT source, doc_id")


@query("w_corpus_stats", f"""WITH raw AS ({C.RAW['docs']} UNION ALL {_BY_SOURCE}), clean AS (SELECT corpus, seq_id, list_filter(words, lambda x: x <> '') AS w FROM raw),
s AS (SELECT corpus, w, array_to_string(w, '') AS text FROM clean WHERE len(w) > 0), t AS (SELECT corpus, count(DISTINCT x) AS n_types FROM (SELECT corpus, unnest(w) AS x FROM s) GROUP BY corpus)
SELECT s.corpus, count(*) AS n_seqs, sum(strlen(text))::BIGINT AS n_bytes, sum(length(text))::BIGINT AS n_chars, sum(len(w))::BIGINT AS n_tokens, any_value(n_types) AS n_types FROM s JOIN t USING (corpus) GROUP BY s.corpus""")
def w_corpus_stats(spark, sf):
    d = table(spark, sf, "documents")
    by_source = corpora.from_text(d, "doc_id", "text", F.concat(F.lit("docs_"), F.col("source")), breaks="line", case="lower")
    return corpora.statistics(C.docs_lang(spark, sf).unionByName(by_source))


for _n in (1, 2, 3):
    query(f"dl_by_order_part_n{_n}", f"WITH {C.scored_ctes('part_all', [_n])}, {_SCAN} SELECT corpus, {_n} AS n, round(min(t + l), 4) AS dl FROM a JOIN b USING (corpus, beta_q) GROUP BY corpus")(
        lambda spark, sf, n=_n: search.scan_thresholds(scored(spark, sf, C.part_all, "single", n)).groupBy("corpus").agg(F.lit(n).alias("n"), F.round(F.min("dl_code"), 4).alias("dl"))
    )


def _by_order(corpora_: tuple) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({C.halving_sql(corpora_, [n], f'SELECT corpus, {n} AS n, beta_q, round(dl, 4) AS dl FROM chosen')})" for n in (1, 2, 3, 4))


@query("w_dl_by_order", _by_order(_SMALL))
def w_dl_by_order(spark, sf):
    """Code length of the halving search's hypothesis by order."""
    return X.dl_by_order(keep(small_corpora(spark, sf), "corpus"), [1, 2, 3, 4])


_AT_CHOSEN = """SELECT s.corpus, '{method}' AS method, s.seq_id, s.text, s.gold, coalesce(c.cuts, []::INT[]) AS cuts FROM seqs s
  LEFT JOIN (SELECT sc.corpus, seq_id, list(gap ORDER BY gap) AS cuts FROM sc JOIN chosen USING (corpus) WHERE h_q > beta_q GROUP BY ALL) c USING (corpus, seq_id)"""


def _phase_one(corpora_: tuple, n: int = 2, n_max: int = 3, alphas: tuple = (-500_000, 0, 500_000, 1_000_000, 1_500_000)) -> str:
    """Measures of the rise baseline with its best threshold and of both entropy modes by the halving search."""
    rise = f"""WITH {C.pooled_ctes(corpora_, [n_max])}, {_RISES}, al AS (SELECT unnest({list(alphas)})::BIGINT AS alpha_q), tg AS (SELECT corpus, sum(len(gold)) AS g FROM seqs GROUP BY corpus),
ru AS (SELECT gr.corpus, alpha_q, count(*) FILTER (WHERE list_contains(s.gold, gap)) AS correct, count(*) AS output FROM gr JOIN seqs s USING (corpus, seq_id), al WHERE coalesce(f_q > alpha_q, false) OR coalesce(b_q > alpha_q, false) GROUP BY ALL),
rf AS (SELECT corpus, alpha_q, round(coalesce(2 * correct / nullif(output + g, 0), 0), 9) AS f FROM ru JOIN tg USING (corpus)),
rb AS (SELECT corpus, arg_max(alpha_q, struct_pack(f := f, a := -alpha_q)) AS alpha_q FROM rf GROUP BY corpus)
SELECT s.corpus, 'rise' AS method, s.seq_id, s.text, s.gold, coalesce(c.cuts, []::INT[]) AS cuts FROM seqs s
  LEFT JOIN (SELECT corpus, seq_id, list(gap ORDER BY gap) AS cuts FROM gr JOIN rb USING (corpus) WHERE coalesce(f_q > alpha_q, false) OR coalesce(b_q > alpha_q, false) GROUP BY ALL) c USING (corpus, seq_id)"""
    single = C.halving_sql(corpora_, [n], _AT_CHOSEN.format(method="single"))
    summed = C.halving_sql(corpora_, list(range(1, n_max + 1)), _AT_CHOSEN.format(method="sum"))
    return f"WITH segs AS MATERIALIZED (SELECT * FROM ({rise}) UNION ALL SELECT * FROM ({single}) UNION ALL SELECT * FROM ({summed})), {C.MEASURED_SQL} SELECT * FROM measured"


@query("w_phase1_table", _phase_one(_SMALL))
def w_phase1_table(spark, sf):
    return X.phase_one(keep(small_corpora(spark, sf), "corpus"), 2, 3, [-0.5, 0.0, 0.5, 1.0, 1.5])[0]


@query("w_phase1_docs", _phase_one(("docs",)))
def w_phase1_docs(spark, sf):
    return X.phase_one(keep(C.docs_lang(spark, sf), "corpus"), 2, 3, [-0.5, 0.0, 0.5, 1.0, 1.5])[0]


@query("w_phase1_times")
def w_phase1_times(spark, sf):
    """The same three methods' wall time in ms, statistics included, over all small corpora."""
    _, millis = X.phase_one(keep(small_corpora(spark, sf), "corpus"), 2, 3, [-0.5, 0.0, 0.5, 1.0, 1.5])
    return spark.createDataFrame(list(millis.items()), "method string, millis bigint")


def natural(spark, sf):
    """Corpora that one task can refine in the sequential order."""
    return keep(corpora.union([small_corpora(spark, sf), C.conv_chain(spark, sf)]), "corpus")


def large(spark, sf):
    """Documents by language, and pages (whose blanks count as breaks, too)."""
    return keep(corpora.union([C.docs_lang(spark, sf), corpora.from_html(table(spark, sf, "pages"))]), "corpus")


#: Bulk refinement of large corpora ends when a round gains less than this share of the code.
LARGE = {"execute": "bulk", "n_bands": 1, "min_gain": 1e-3}


@query("w_full_table")
def w_full_table(spark, sf):
    """The whole method in the sequential order on corpora of moderate size, to a standstill."""
    return X.full_table(natural(spark, sf), n_max=2)


@query("w_high_orders")
def w_high_orders(spark, sf):
    """The whole method with five and six summed orders."""
    s = keep(corpora.union([C.part_desc(spark, sf), C.conv_known(spark, sf)]), "corpus")
    rows = [X.full_table(s, n_max=n).withColumn("n_max", F.lit(n)) for n in (5, 6)]
    return rows[0].unionByName(rows[1])


@query("w_dl_vs_gold")
def w_dl_vs_gold(spark, sf):
    return X.full_table(natural(spark, sf), n_max=3).select("corpus", "dl_code", "dl_gold", "dl_ratio")


@query("w_gold_dl", f"WITH {C.pooled_sql((*_SMALL, 'docs'))}, {C.GOLD_SEG_SQL}, {C.LEXICON_SQL}, {C.DL_SQL} SELECT corpus, n_types, round(dl_code, 4) AS dl_gold FROM dl")
def w_gold_dl(spark, sf):
    """The true segmentation's side of the comparison, for all corpora."""
    every = corpora.union([small_corpora(spark, sf), C.docs_lang(spark, sf)])
    return mdl.reference_dl(every).select("corpus", "n_types", F.round("dl_code", 4).alias("dl_gold"))


@query("w_by_stage")
def w_by_stage(spark, sf):
    return X.by_stage(natural(spark, sf), n_max=2)


@query("w_full_table_large")
def w_full_table_large(spark, sf):
    """The whole method in bulk on all documents and pages, by stage: the last one is the result."""
    return X.by_stage(large(spark, sf), n_max=3, **LARGE)


def _starts() -> str:
    """The random and the extreme starts, measured."""
    cuts = "list_filter(range(1, length(text)), lambda g: ('0x' || substr(md5('1|' || seq_id || '|' || g), 1, 8))::BIGINT < {limit})::INT[]"
    parts = [f"SELECT corpus, 'start {r}' AS method, seq_id, text, gold, {cuts.format(limit=int(r * 2**32))} AS cuts FROM seqs" for r in (0.0, 0.25, 0.5, 0.75, 1.0)]
    return f"WITH {C.pooled_sql(('part_all', 'conv_B'))}, segs AS MATERIALIZED ({' UNION ALL '.join(parts)}), {C.MEASURED_SQL} SELECT * FROM measured"


@query("w_random_starts", _starts())
def w_random_starts(spark, sf):
    """The starts alone: what refinement begins with."""
    s = keep(corpora.union([C.part_all(spark, sf), C.conv_known(spark, sf)]), "corpus")
    starts = [(0.0, baselines.no_cuts(s)), *[(r, baselines.random_cuts(s, r, 1)) for r in (0.25, 0.5, 0.75)], (1.0, baselines.all_cuts(s))]
    return X.measured([(f"start {r}", x) for r, x in starts])


@query("w_random_init")
def w_random_init(spark, sf):
    return X.random_init(keep(corpora.union([C.part_all(spark, sf), C.conv_known(spark, sf)]), "corpus"))


@query("w_random_init_chain")
def w_random_init_chain(spark, sf):
    """With nothing known but chunk edges; the extreme starts are left to corpora with breaks."""
    return X.random_init(keep(C.conv_chain(spark, sf, 512), "corpus"), (0.25, 0.5, 0.75))


@query("w_random_path")
def w_random_path(spark, sf):
    return X.random_path(keep(C.conv_chain(spark, sf).unionByName(C.part_desc(spark, sf)), "corpus"))


@query("w_learning_curve")
def w_learning_curve(spark, sf):
    """Nested beginnings of three corpora, up to the whole of the two smaller ones."""
    s = keep(corpora.union([C.conv_known(spark, sf), C.part_desc(spark, sf), C.docs_lang(spark, sf, ("en",))]), "corpus")
    return X.learning_curve(s, [1_000, 5_000, 20_000, 50_000, 200_000], 2)


@query("w_external_stats")
def w_external_stats(spark, sf):
    test = keep(genre(spark, sf, "src0", corpus="test"), "corpus")
    same = lambda df: df.withColumn("corpus", F.lit("test"))
    return X.external_statistics(test, {"own": test, "language": same(C.docs_lang(spark, sf, ("en",))), "pages": same(corpora.from_html(table(spark, sf, "pages")))}, 3)


GENRES = ("src1", "src2", "src3", "src4")


@query("w_domain_matrix")
def w_domain_matrix(spark, sf):
    """Four sources, each with statistics of its own, of each source, of all English documents, and of another vocabulary."""
    test = keep(corpora.union([genre(spark, sf, n, corpus=n) for n in GENRES]), "corpus")
    for_all = lambda df: corpora.union([df.withColumn("corpus", F.lit(n)) for n in GENRES])
    trainings = {"own": test, **{n: for_all(genre(spark, sf, n)) for n in GENRES}}
    trainings |= {"all": for_all(C.docs_lang(spark, sf, ("en",))), "part": for_all(C.part_desc(spark, sf))}
    return X.external_statistics(test, trainings, 3)


@query("w_known_breaks")
def w_known_breaks(spark, sf):
    return X.full_table(keep(corpora.union([C.conv_known(spark, sf), C.conv_chain(spark, sf), conv_fixed(spark, sf)]), "corpus"), n_max=2)


@query("w_case_folding")
def w_case_folding(spark, sf):
    """All English documents as they are and in lower case."""
    o, low = (C.docs_lang(spark, sf, ("en",), case).withColumn("corpus", F.lit(f"en_{case}")) for case in ("keep", "lower"))
    return X.full_table(keep(o.unionByName(low), "corpus"), n_max=3, **LARGE)


@query("w_bayes_table")
def w_bayes_table(spark, sf):
    return X.bayes_table(keep(C.part_all(spark, sf), "corpus"))


_SEARCHES = f"""WITH RECURSIVE {C.pooled_ctes(('part_all', 'events'), [2])},
{C.HALVING_SQL}, {_SCAN}, dd AS (SELECT corpus, beta_q, t + l AS dl FROM a JOIN b USING (corpus, beta_q)), {_SWEEP},
picks AS (SELECT corpus, 'bisect' AS search, beta_q FROM chosen
  UNION ALL SELECT corpus, 'exhaustive', arg_min(beta_q, struct_pack(d := round(dl, 5), b := beta_q)) FROM dd GROUP BY corpus
  UNION ALL SELECT corpus, 'best F', arg_max(beta_q, struct_pack(f := round(f, 9), b := -beta_q)) FROM prf GROUP BY corpus)
SELECT corpus, search, beta_q, round(dl, 4) AS dl, round(f, 6) AS f FROM picks JOIN dd USING (corpus, beta_q) JOIN prf USING (corpus, beta_q)"""


@query("w_threshold_search", _SEARCHES)
def w_threshold_search(spark, sf):
    """The halving search against every threshold and against the best F."""
    rows = X.threshold_quality(keep(corpora.union([C.part_all(spark, sf), C.events_user(spark, sf)]), "corpus"), variants=False)
    return rows.where("search in ('bisect', 'exhaustive', 'best F')").drop("evaluations")


@query("w_threshold_evaluations")
def w_threshold_evaluations(spark, sf):
    """How many hypotheses each search tries, the variants too."""
    return X.threshold_quality(keep(corpora.union([C.part_all(spark, sf), C.events_user(spark, sf)]), "corpus"))


@query("w_threshold_sweep", f"WITH {C.scored_ctes('part_all', [2])}, {_SWEEP} SELECT corpus, beta_q, correct, output, gold, {r6('precision', 'recall', 'f')} FROM prf")
def w_threshold_sweep(spark, sf):
    return rounded(search.threshold_sweep(scored(spark, sf, C.part_all)), "precision", "recall", "f")


@query("w_event_units", "SELECT event_type AS word, count(*) AS cnt FROM events GROUP BY event_type")
def w_event_units(spark, sf):
    """The units of event streams, found from their run-together names."""
    return tokens.lexicon(X.full(keep(C.events_user(spark, sf), "corpus"), n_max=2, mode="single").segmented).select("word", "cnt")


_RANKS = f"""WITH {C.pooled_ctes(('part_all', 'events'), [2])}, {_SCAN}, dd AS (SELECT corpus, beta_q, round(t + l, 6) AS dl FROM a JOIN b USING (corpus, beta_q)), {_SWEEP},
j AS (SELECT corpus, percent_rank() OVER (PARTITION BY corpus ORDER BY dl) AS x, percent_rank() OVER (PARTITION BY corpus ORDER BY round(f, 9)) AS y FROM dd JOIN prf USING (corpus, beta_q))
SELECT corpus, round(corr(x, y), 6) AS rank_corr, count(*) AS thresholds FROM j GROUP BY corpus"""


@query("w_dl_f_correlation", _RANKS)
def w_dl_f_correlation(spark, sf):
    return X.dl_f_correlation(keep(scored(spark, sf, lambda a, b: corpora.union([C.part_all(a, b), C.events_user(a, b)])), "scored"))


@query("w_run_times")
def w_run_times(spark, sf):
    """Means of ten runs, refinement included."""
    return X.run_times(keep(C.part_all(spark, sf), "corpus"), 2, 10, "exact", "single")


@query("w_scale_up")
def w_scale_up(spark, sf):
    """Characters a second of each stage, the whole method in bulk; the bench has the same for all documents."""
    return X.run_times(keep(C.conv_known(spark, sf), "corpus"), 3, 1, "bulk")


_ORDERS = " UNION ALL ".join(f"SELECT * FROM ({C.halving_sql(('part_desc',), list(range(1, n + 1)), f'SELECT corpus, {n} AS n, beta_q, round(dl, 4) AS value FROM chosen')})" for n in (1, 2, 3))


@query("w_order_choice", f"WITH o AS ({_ORDERS}) SELECT corpus, 'code length' AS \"by\", n, beta_q, value FROM o ORDER BY value, n LIMIT 1")
def w_order_choice(spark, sf):
    """The order by code length alone."""
    free = search.choose_order(keep(C.part_desc(spark, sf), "corpus"), [1, 2, 3], "sum")
    return spark.createDataFrame([(c, "code length", rows[0][0], int(rows[0][1]), round(float(rows[0][2]), 4)) for c, rows in free.items()], "corpus string, by string, n int, beta_q bigint, value double")


def _sampled(n: int) -> str:
    sample = C.scored_ctes("part_desc", list(range(1, n + 1))).replace("seqs AS (", "every AS (", 1).replace("\ngrams AS", "\n seqs AS (SELECT * FROM every ORDER BY md5('1|' || seq_id), seq_id LIMIT 100),\ngrams AS", 1)
    return f"SELECT * FROM (WITH {sample}, {_SWEEP} SELECT corpus, {n} AS n, beta_q, f FROM prf ORDER BY round(f, 9) DESC, beta_q LIMIT 1)"


@query("w_order_choice_by_sample", f"WITH o AS ({' UNION ALL '.join(_sampled(n) for n in (1, 2, 3))}) SELECT corpus, 'sample' AS \"by\", n, beta_q, round(f, 4) AS value FROM o ORDER BY round(f, 9) DESC, n LIMIT 1")
def w_order_choice_by_sample(spark, sf):
    """The order by the accuracy on an annotated sample of a hundred sequences."""
    told = search.choose_order_supervised(keep(corpora.sample_rows(C.part_desc(spark, sf), "seq_id", 100), "sample"), [1, 2, 3], "sum")
    return spark.createDataFrame([(c, "sample", rows[0][0], int(rows[0][1]), round(float(rows[0][2]), 4)) for c, rows in told.items()], "corpus string, by string, n int, beta_q bigint, value double")
