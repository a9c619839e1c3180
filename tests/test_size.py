"""What kept queries from larger tables: joins that go through the driver, sizes that were refused, work that grew with the square."""


import pytest

from segmdl.catalog import corpus_defs as C
from segmdl.operators import baselines, bulk, search, tokens
from segmdl.sources import tables


def joins(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_tables_that_look_small_are_not_broadcast(spark, sf, monkeypatch):
    s = C.part_all(spark, sf)
    lex = tokens.lexicon(tokens.gold_segmented(s))
    pairs = bulk.pair_counts(baselines.all_cuts(s))
    assert "Broadcast" not in joins(bulk.join_candidates(pairs, lex))
    assert "Broadcast" in joins(lex.join(tables.broadcast_if_small(lex), ["corpus", "word"]))
    monkeypatch.setattr(tables, "BROADCAST_ROWS", 1)
    assert "Broadcast" not in joins(lex.join(tables.broadcast_if_small(lex), ["corpus", "word"]))


def test_cuts_meet_sequences_by_sorting(spark, sf):
    s = C.part_desc(spark, sf)
    gaps = s.selectExpr("corpus", "seq_id", "1 AS gap")
    assert "Broadcast" not in joins(baselines._with_cuts(s, gaps))


def test_baseline_cuts_broadcast_nothing_of_any_size(spark, tiny, monkeypatch):
    """transitional_cuts, variety_cuts: with tables that count as long, no join of the plans goes through the driver."""
    from segmdl.catalog import core
    from segmdl.operators import entropy, ngrams

    monkeypatch.setattr(tables, "BROADCAST_ROWS", 1)
    assert "Broadcast" not in joins(entropy.transitional(ngrams.count_all(C.part_all(spark, tiny), 1)))
    for query in (core.transitional_cuts, core.variety_cuts):
        assert "Broadcast" not in joins(query(spark, tiny))


def test_long_orders_are_not_broadcast(spark, sf, monkeypatch):
    from segmdl.catalog import relational

    monkeypatch.setattr(tables, "BROADCAST_ROWS", 100)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = joins(relational._joined(spark, sf, "broadcast"))
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert plan.count("BroadcastHashJoin") == 1  # nations


def test_appended_rows_of_a_stream_are_files(spark, tiny):
    from segmdl.catalog import streams

    assert streams.stream_dedupe(spark, tiny).inputFiles()


def test_all_thresholds_in_one_pass():
    import itertools
    import random

    rng = random.Random(4)
    for _ in range(200):
        text = "".join(rng.choice("ab") for _ in range(rng.randint(1, 9)))
        scores = [rng.randint(0, 4) for _ in text[1:]]
        fixed = [k for k in range(1, len(text)) if rng.random() < 0.2]
        got = search.token_spans(text, scores, fixed)
        for beta in range(-1, 6):
            cuts = [0, *[k for k in range(1, len(text)) if k in fixed or scores[k - 1] > beta], len(text)]
            assert sorted(w for w, low, high in got if low <= beta < high) == sorted(text[i:j] for i, j in itertools.pairwise(cuts))
        assert len(got) <= 2 * len(text)


def test_exact_order_takes_any_size():
    from segmdl.operators import refine
    from segmdl.operators.kernel import Kernel, paths

    assert refine.EXACT_MAX_CHARS is None
    texts = ["abcabdabcabd" * 3, "abdabc"]
    scores = [[(i * 7) % 5 for i in range(len(t) - 1)] for t in texts]
    k, plain = (Kernel(texts, [[], []], [[], []]) for _ in range(2))
    down, up = paths(scores, k.starts)
    assert down.dtype.itemsize == 4 and up.dtype.itemsize == 4
    for _ in range(3):  # what is refused stays refused until an edit: as if each gap were priced
        for k1 in down.tolist():
            plain.split_pass([k1])
        for k1 in up.tolist():
            plain.join_pass([k1])
    k.local(down, up, 3)
    assert k.cut == plain.cut and abs(k.dl() - plain.dl()) < 1e-9


def test_chain_does_not_count_its_text_for_every_word(spark, tiny):
    assert "filter(ends" not in joins(C.conv_chain(spark, tiny))


def test_samplers_refuse_only_what_a_caller_forbids():
    import inspect

    from segmdl.operators import bayes

    assert inspect.signature(bayes.word_model).parameters["max_chars"].default is None


def long_corpus(spark, name: str = "long", rows: int = 51):
    """Sequences of 100,000 equal characters, all cut, with one known break each: nothing to gain, and with 51 of them more characters than one task once took."""
    some = spark.range(rows).selectExpr(f"'{name}' AS corpus", "id AS seq_id", "repeat('a', 100000) AS text", "array(50000) AS fixed", "array(7) AS gold", "1L AS weight")
    return some.selectExpr("*", "transform(sequence(1, 99999), x -> cast(x % 5 AS bigint)) AS scores", "sequence(1, 99999) AS cuts")


@pytest.mark.parametrize("how", [{}, {"path": "random"}, {"objective": "constant_char"}], ids=["refined_lexicon_orders", "refined_lexicon_random_path_orders", "constant_char_method"])
def test_queries_in_sequential_order_take_long_corpora(spark, how):
    from segmdl.operators import refine

    done = refine.refine_exact(long_corpus(spark), stages=("local",), **how).where("stage = 'local'")
    assert done.selectExpr("count(*)", "min(size(cuts))", "max(dl)").first()[:] == (51, 99_999, 0.0)


def test_stages_of_long_corpora(spark):
    """claim_stages_shorten: the objective of every stage of every corpus, long or short."""
    from segmdl.operators import refine

    done = refine.refine_exact(long_corpus(spark).unionByName(long_corpus(spark, "short", 1)))
    got = {(r["corpus"], r["stage"]): (r["n"], r["dl"]) for r in done.groupBy("corpus", "stage").agg({"dl": "max", "seq_id": "count"}).toDF("corpus", "stage", "dl", "n").collect()}
    assert got == {(c, s): (n, 0.0) for c, n in (("long", 51), ("short", 1)) for s in refine.STAGES}


def test_bulk_and_exact_of_a_long_corpus(spark):
    """claim_bulk_near_exact: both orders of refinement take it."""
    from segmdl.operators import mdl, refine

    first = spark.range(51_000).selectExpr("'long' AS corpus", "id AS seq_id", "repeat('a', 100) AS text", "array(50) AS fixed", "array(50) AS gold", "1L AS weight", "array_repeat(0L, 99) AS scores", "array(50) AS cuts")
    exact = refine.last_stage(refine.refine_exact(first, stages=("cleanup",))).agg({"dl": "max"}).first()[0]
    many = mdl.description_length(tokens.lexicon(bulk.refine_bulk(first, stages=("cleanup",))[0]["cleanup"])).first()["dl_code"]
    assert many <= 1.01 * exact + 1e-6


def test_known_breaks_of_a_long_corpus_stay(spark):
    from segmdl.operators import refine

    done = refine.last_stage(refine.refine_exact(long_corpus(spark), stages=("local",)), "local")
    assert done.where("array_contains(cuts, 50000)").count() == 51


def test_copies_count_once_in_bulk(spark, sf, monkeypatch):
    """claim_bulk_near_exact: steps read each different sequence once, and every copy gets the same cuts as if it were alone."""
    s = search.score(C.part_all(spark, sf), "single", 2)
    first = tables.keep(search.apply_thresholds(s, search.kary_threshold(s).beta), "first")
    state = bulk.State(first, "code", {})
    assert state.now.count() == first.select("text", "cuts").distinct().count() < first.count()
    rows = lambda df: sorted((r["seq_id"], r["text"], *r["cuts"]) for r in df.collect())
    assert rows(state.whole()) == rows(first)
    done = bulk.refine_bulk(first, n_bands=1, max_rounds=1)[0]["cleanup"]
    assert done.count() == first.count() and done.select("text", "cuts").distinct().count() == done.select("text").distinct().count()


def test_tasks_in_sequential_order_keep_no_scores():
    """refined_lexicon_orders: a corpus of two million characters takes bytes a character, not objects; gaps of equal keys stand in order of place both ways."""
    import numpy as np

    from segmdl.operators.kernel import Kernel, Path, paths, ranked, sorted_paths

    n = np.full(20, 99_999)
    batches = [(n, *ranked(np.arange(n.sum()) % 7)) for _ in range(1)]
    assert batches[0][2].dtype.itemsize == 2
    k = Kernel.of("ab" * 1_000_000, n + 1, [], [])
    down, up = sorted_paths(batches, k.starts)
    assert isinstance(down, Path) and down.at is up.at and down.at.itemsize == 4 and batches == [None]
    keys = [[(i * j) % 3 << 20 for j in range(9)] for i in range(4)]
    starts = [0, 10, 20, 30]
    flat = [(h, 10 * i + j + 1) for i, x in enumerate(keys) for j, h in enumerate(x)]
    down, up = paths(keys, starts)
    assert up.tolist() == [g for _, g in sorted(flat)] and down.tolist() == [g for _, g in sorted(flat, key=lambda x: (-x[0], x[1]))]
    assert [b.tolist() for b in down.blocks(2)] and [g for b in down.blocks(2) for g in b.tolist()] == down.tolist()


def test_steps_of_few_edits_make_no_row_a_token(spark, tiny, monkeypatch):
    """known_breaks_kept: every task goes through its texts, and finds what joins of token rows find."""
    from segmdl.catalog import core

    first = core._first(spark, tiny, core.conv_fixed)
    rows = lambda df: sorted(map(tuple, df.collect()))
    assert rows(bulk.words_of(first).select("word", "cnt")) == rows(tokens.lexicon(first).select("word", "cnt"))
    runs = baselines.all_cuts(C.part_desc(spark, tiny))
    for s in (first, runs):
        assert rows(bulk.pairs_of(s).select("left", "right", "occ")) == rows(bulk.pair_counts(s).select("left", "right", "occ"))
    cuts = lambda done: rows(done[0]["cleanup"].select("seq_id", "cuts"))
    trace = lambda done: [(*x[:4], round(x[4], 4), x[5]) for x in done[1]]
    how = {"n_bands": 1, "max_rounds": 1}
    with monkeypatch.context() as m:
        m.setattr(bulk, "EDITS", -1)
        joined = bulk.refine_bulk(first, **how)
    with monkeypatch.context() as m:
        for name in ("token_rows", "pair_rows"):
            m.setattr(bulk, name, None)
        few = bulk.refine_bulk(first, **how)
    assert trace(few) == trace(joined) and cuts(few) == cuts(joined)


def test_batches_in_sequential_order_are_ranked_in_parts(monkeypatch):
    """known_breaks_kept: what sorting scores takes at a time does not grow with a batch."""
    import pyarrow as pa

    from segmdl.operators import refine

    monkeypatch.setattr(refine, "PART_CHARS", 1000)
    whole = pa.RecordBatch.from_pydict({"text": ["a" * 100] * 95})
    got = list(refine.parts([whole]))
    assert max(map(len, got)) == 10 and sum(map(len, got)) == 95
    assert [len(b) for b in refine.parts([pa.RecordBatch.from_pydict({"text": ["", "a" * 5000]})])] == [1, 1]


def test_trigram_query_sweeps_until_settled(monkeypatch):
    """npy_trigram: no number of sweeps is given."""
    from segmdl.catalog import core
    from segmdl.operators import bayes

    seen = []
    monkeypatch.setattr(C, "part_all", lambda *_: None)
    monkeypatch.setattr(core, "part_measures", lambda done: done)
    monkeypatch.setattr(bayes, "word_model", lambda s, order, chars, d, strength, p_stop, iters, **_: seen.append((order, iters)))
    core.npy_trigram(None, None)
    assert seen == [(3, None)]
    rising, level = [-1000.0 + 50 * k for k in range(10)], [-1000.0, -900.0, *[-500.0] * 10]
    assert not bayes.settled(rising) and not bayes.settled(level[2:11]) and bayes.settled(level)


def test_sampler_sweeps_once_for_all_measures(spark, tiny, monkeypatch):
    """hdp_bigram, npy_bigram: the segmentation that three measures read is a table, not a sampler run for each."""
    from segmdl.catalog import core

    for query in (core.hdp_bigram, core.npy_bigram):
        plan = joins(query(spark, tiny))
        assert "FlatMapGroups" not in plan and "part" in plan


def test_tables_of_a_word_are_counted_by_size():
    """A word with many tables: who sits down or leaves looks at sizes, not at tables."""
    import random

    from segmdl.operators import bayes

    m = bayes.WordModel(1, bayes.CharModel(3, 0.5, 2), 0.5, [50.0], random.Random(3))
    for _ in range(5000):
        m.sentence(["ab"], 1)
    own = m.rooms[0][()].tables["ab"]
    assert len(own) > 200 and sum(own) == 5000 and len(own) == len(list(own)) and len(own.sizes) < len(own) / 2
    for _ in range(5000):
        m.sentence(["ab"], -1)
    assert not any(m.rooms)


def test_bayes_table_sweeps_until_settled(monkeypatch):
    """w_bayes_table: every sampler until it has settled, EM as often as it does by default."""
    from types import SimpleNamespace

    from segmdl.catalog import workloads
    from segmdl.plans import experiments as X

    seen = []
    monkeypatch.setattr(C, "part_all", lambda *_: None)
    monkeypatch.setattr(workloads, "keep", lambda df, name: df)
    monkeypatch.setattr(X, "keep", lambda df, name: df)
    monkeypatch.setattr(X, "full", lambda s, **_: SimpleNamespace(segmented=None))
    monkeypatch.setattr(X, "measured", lambda parts: [name for name, _ in parts])
    monkeypatch.setattr(X, "with_millis", lambda rows, millis: rows)
    monkeypatch.setattr(X.bayes, "em_lexicon", lambda s, **how: (seen.append(("em", how)), []))
    monkeypatch.setattr(X.bayes, "word_model", lambda s, order, chars, d, strength, p_stop, iters, **_: seen.append((order, iters)))
    assert workloads.w_bayes_table(None, None) == ["full", "em", "hdp2", "npy2", "npy3"]
    assert seen == [("em", {}), (2, None), (2, None), (3, None)]


def test_rises_are_not_rows_of_gaps(spark, sf, monkeypatch):
    """w_phase1_table, w_phase1_times: no gap becomes a row for the rise baseline, and its cuts and measures stay those of the joins."""
    from segmdl.operators import entropy, ngrams

    s = tables.keep(C.part_desc(spark, sf).unionByName(C.events_user(spark, sf)), "c")
    table = tables.keep(entropy.branching(ngrams.count_all(s, 3)), "t")
    rises = baselines.packed_rises(s, table, 3)
    assert "Generate" not in joins(rises) and "Join" not in joins(rises)
    rises = tables.keep(rises, "r")
    assert rises.collect() and sorted(rises.collect()) == sorted(baselines.packed_rises(s, table, 3, limit=0).collect())
    alphas = [-0.5, 0.0, 1.5, 9.0]
    assert sorted(map(tuple, baselines.tune_packed(rises, alphas).collect())) == sorted(map(tuple, baselines.tune_alpha(s, table, 3, alphas).collect()))
    cuts = search.apply_thresholds(rises, {"part_desc": 500_000, "events": 500_000}).select("corpus", "seq_id", "cuts")
    assert sorted(cuts.collect()) == sorted(baselines.entropy_rise(s, table, 3, 0.5).select("corpus", "seq_id", "cuts").collect())


def test_scores_of_large_alphabets(spark):
    """Contexts that are looked up in their order or as texts, characters that the statistics do not have, and halos."""
    from segmdl.operators import entropy, ngrams
    from segmdl.sources import corpora

    rows = [(i, " ".join(chr(0x4E00 + (i * 37 + k * k * 11) % 1500) * (1 + k % 2) for k in range(40))) for i in range(60)] + [(99, "x"), (100, "\U0001F600a\U0001F600")]
    s = corpora.from_text(spark.createDataFrame(rows, "id bigint, t string"), "id", "t", "wide")
    other = corpora.chain(s.where("seq_id % 2 = 0"), 50).withColumn("corpus", s["corpus"])
    for n in (3, 7):
        table = tables.keep(entropy.branching(ngrams.count_all(other, n)), "t")
        for x in (s, other):
            for mode in ("sum", "forward", "backward"):
                assert sorted(entropy.score_sequences(x, table, mode, n).collect()) == sorted(entropy.score_sequences(x, table, mode, n, limit=0).collect())


def test_halving_search_narrows_the_text(spark, sf, monkeypatch):
    """Fewer scans than turns, a text that gets shorter, and the thresholds, code lengths and trace of the plain search."""
    s = tables.keep(search.score(C.part_desc(spark, sf).unionByName(C.orders_prio(spark, sf)), "sum", 2), "s")
    scans, plain = [], search.code_lengths
    monkeypatch.setattr(search, "code_lengths", lambda t, *how: scans.append(t.selectExpr("sum(length(text))").first()[0]) or plain(t, *how))
    a = search.bisect_threshold(s)
    turns = max(r[2] for r in a.trace)
    assert len(scans) < turns / 2 and scans[-1] < scans[0] / 10
    monkeypatch.setattr(search, "NARROWED", {})
    b = search.bisect_threshold(s)
    assert a.beta == b.beta and [r[:4] + r[5:6] for r in a.trace] == [r[:4] + r[5:6] for r in b.trace]
    assert all(abs(x[4] - y[4]) < 1e-5 for x, y in zip(a.trace, b.trace))


def test_grams_are_counted_in_batches(spark, sf):
    """w_phase1_times: no gram becomes a row before it is counted; halos, weights and alphabets that are too large for numbers count as in the plain plan."""
    from segmdl.operators import ngrams
    from segmdl.sources import corpora

    wide = spark.createDataFrame([(i, "".join(chr(0x4E00 + (i * 7919 + k * k * 131) % 9000) for k in range(300))) for i in range(20)], "id bigint, t string")
    for s, lengths in ((C.part_desc(spark, sf), [2, 3, 4]), (C.conv_chain(spark, sf, 64), [1, 2, 9]), (corpora.dedupe(C.part_all(spark, sf)), [2, 3]), (corpora.from_text(wide, "id", "t", "wide"), [2, 6])):
        got = ngrams.count_grams(s, lengths)
        assert "Generate" not in joins(got).split("MapInArrow")[0]
        assert sorted(got.collect()) == sorted(ngrams._exploded(s, lengths).collect())
