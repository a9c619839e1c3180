"""The experiments: each returns rows of measures for methods, orders, starts, training texts or sizes."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import baselines, bayes, entropy, evaluate, mdl, ngrams, refine, search, tokens
from ..sources import corpora
from ..sources.tables import keep, merged
from .pipeline import Result, segment_sequences

def timed(fn, runs: int = 10) -> float:
    """Mean wall time in milliseconds of an action."""
    total = 0.0
    for _ in range(runs):
        began = time.time()
        fn()
        total += time.time() - began
    return total / runs * 1000


def measured(parts: list[tuple[str, DataFrame]]) -> DataFrame:
    """corpus, method, boundary, token and lexicon P, R, F, code length, gold's code length and their ratio; all methods in one plan."""
    every = None
    for name, seg in parts:
        s = seg.select(*tokens.BASE, "cuts").withColumn("method", F.lit(name))
        every = s if every is None else every.unionByName(s)
    every = keep(every, "measured")
    units = evaluate.all_units(every, "method")
    wide = units.groupBy("corpus", "method").pivot("unit", ["boundary", "token", "lexicon"]).agg(F.first("precision").alias("p"), F.first("recall").alias("r"), F.first("f").alias("f"))
    dl = mdl.description_length(tokens.lexicon(every, "method"), "method").select("corpus", "method", "n_tokens", "n_types", "dl_code")
    gold = every.join(F.broadcast(every.groupBy("corpus").agg(F.min("method").alias("method"))), ["corpus", "method"])  # one row a corpus
    ref = mdl.reference_dl(gold).select("corpus", F.col("dl_code").alias("dl_gold"))
    out = wide.join(dl, ["corpus", "method"]).join(ref, "corpus").withColumn("dl_ratio", F.col("dl_code") / F.col("dl_gold"))
    for c, kind in out.dtypes:
        if kind == "double":
            out = out.withColumn(c, F.round(c, 4 if c in ("dl_code", "dl_gold") else 6))
    return out


def with_millis(rows: DataFrame, millis: dict[str, int]) -> DataFrame:
    """Wall time in ms, statistics included, by method (one run for all corpora of the table)."""
    m = rows.sparkSession.createDataFrame(list(millis.items()), "method string, millis bigint")
    return rows.join(F.broadcast(m), "method", "left")


def full(sequences: DataFrame, **how) -> Result:
    """The whole method; exact unless the caller says bulk."""
    return segment_sequences(sequences, **{"find": "kary"} | how)


def dl_by_order(sequences: DataFrame, orders: list[int], mode: str = "single", find=search.bisect_threshold) -> DataFrame:
    """corpus, n, beta_q, dl: the first stage's code length by order."""
    rows = [(c, n, int(b), round(float(d), 4)) for c, found in search.choose_order(sequences, orders, mode, find).items() for n, b, d in found]
    return sequences.sparkSession.createDataFrame(rows, "corpus string, n int, beta_q bigint, dl double")


def phase_one(sequences: DataFrame, n: int, n_max: int, alphas: list[float]) -> tuple[DataFrame, dict[str, int]]:
    """The entropy-rise baseline with its best hand-set threshold, single order, summed orders, by the halving search; and the wall time of each in ms."""
    parts, millis = [], {}
    began = time.time()
    table = keep(entropy.branching(ngrams.count_all(sequences, n_max)), "entropy")
    rises = keep(baselines.packed_rises(sequences, table, n_max), "rises")
    # Of equal F the lowest threshold.
    best = baselines.tune_packed(rises, alphas).groupBy("corpus").agg(F.max_by("alpha_q", F.struct(F.round("f", 9), -F.col("alpha_q"))).alias("a")).collect()
    parts.append(("rise", search.apply_thresholds(rises, {r["corpus"]: r["a"] for r in best})))
    millis["rise"] = int((time.time() - began) * 1000)
    for name, mode, k in (("single", "single", n), ("sum", "sum", n_max)):
        began = time.time()
        done = segment_sequences(sequences, n_max=k, mode=mode, find="bisect", refine_by=())
        parts.append((name, done.segmented))
        millis[name] = int((time.time() - began) * 1000)
    return measured(parts), millis


def by_stage(sequences: DataFrame, **how) -> DataFrame:
    done = full(sequences, **how)
    return measured(list(done.stages.items())).withColumn("execute", F.lit(done.execute)).withColumn("converged", F.lit(done.converged))


def full_table(sequences: DataFrame, **how) -> DataFrame:
    """Measures of the whole method with its mode, whether it came to a standstill, and the wall time for all corpora of the table."""
    began = time.time()
    done = full(sequences, **how)
    ms = int((time.time() - began) * 1000)
    rows = with_millis(measured([("full", done.segmented)]), {"full": ms})
    return rows.withColumn("execute", F.lit(done.execute)).withColumn("converged", F.lit(done.converged))


def random_init(sequences: DataFrame, ratios: tuple = (0.0, 0.25, 0.5, 0.75, 1.0), seed: int = 1, n_max: int = 2) -> DataFrame:
    """Random and extreme starts with a random search path: accuracy and code length at the start and after refinement."""
    parts, millis = [], {}
    scored = keep(search.score(sequences, "sum", n_max), "scored")
    for r in ratios:
        start = baselines.no_cuts(sequences) if r == 0 else baselines.all_cuts(sequences) if r == 1 else baselines.random_cuts(sequences, r, seed)
        began = time.time()
        s = start.select("corpus", "seq_id", "cuts").join(merged(scored), ["corpus", "seq_id"]).select(*tokens.BASE, "scores", "cuts")
        end = keep(refine.refine_exact(s, path="random", seed=seed), "refined")
        parts += [(f"start {r}", start), (f"end {r}", refine.last_stage(end).drop("stage", "dl", "millis", "rounds", "evaluations"))]
        millis[f"end {r}"] = int((time.time() - began) * 1000)
    return with_millis(measured(parts), millis)


def random_path(sequences: DataFrame, seeds: tuple = (1, 2, 3), n_max: int = 2) -> DataFrame:
    """The search path by entropy and at random, from the same first hypothesis."""
    scored = keep(search.score(sequences, "sum", n_max), "scored")
    first = keep(search.apply_thresholds(scored, search.kary_threshold(scored).beta), "first")
    parts = [("entropy", refine.last_stage(refine.refine_exact(first)))]
    parts += [(f"random {s}", refine.last_stage(refine.refine_exact(first, path="random", seed=s))) for s in seeds]
    return measured(parts)


def learning_curve(sequences: DataFrame, sizes: list[int], n_max: int) -> DataFrame:
    """The whole method on nested beginnings of the corpus."""
    every = None
    for n in sizes:
        part = corpora.prefix(sequences, n).withColumn("corpus", F.concat("corpus", F.lit(f" {n}")))
        every = part if every is None else every.unionByName(part)
    return by_stage(every, n_max=n_max)


def external_statistics(test: DataFrame, trainings: dict[str, DataFrame], n_max: int, **how) -> DataFrame:
    """Accuracy by stage when the statistics come from other text; trainings are relabelled to the test's corpus."""
    parts = []
    for name, training in trainings.items():
        done = full(test, n_max=n_max, training=training, **how)
        parts += [(f"{name}: {stage}", seg) for stage, seg in done.stages.items()]
    return measured(parts)


def bayes_table(sequences: DataFrame, iters: int | None = None) -> DataFrame:
    """The method, expectation maximisation and the hierarchical models on one small corpus; the samplers, if no number of sweeps is given, until they have settled."""
    parts, millis = [], {}
    for name, fn in (
        ("full", lambda: full(sequences, n_max=2).segmented), ("em", lambda: bayes.em_lexicon(sequences)[0]), ("hdp2", lambda: bayes.hdp_bigram(sequences, iters=iters)),
        ("npy2", lambda: bayes.npy(sequences, 2, iters=iters)), ("npy3", lambda: bayes.npy(sequences, 3, iters=iters)),
    ):
        began = time.time()
        parts.append((name, keep(fn(), name)))
        millis[name] = int((time.time() - began) * 1000)
    return with_millis(measured(parts), millis)


def threshold_quality(sequences: DataFrame, mode: str = "single", n: int = 2, variants: bool = True) -> DataFrame:
    """corpus, search, beta_q, dl, f, evaluations: the searches (with or without the variants of the halving one) against every threshold, and against the best F."""
    spark = sequences.sparkSession
    scored = keep(search.score(corpora.dedupe(sequences), mode, n), "scored")
    rows = []
    f = {(r["corpus"], r["beta_q"]): r["f"] for r in search.threshold_sweep(scored).collect()}
    scan: dict = {}
    for r in search.scan_thresholds(scored).collect():
        scan.setdefault(r["corpus"], {})[r["beta_q"]] = r["dl_code"]
    ways = {"bisect": search.bisect_threshold}
    if variants:
        ways |= {"bisect literal": lambda s: search.bisect_threshold(s, probe_median=False), "k-ary": search.kary_threshold}
    for name, way in ways.items():
        found = way(scored)
        rows += [(c, name, int(b), round(found.dl[c], 4), round(f[c, b], 6), found.evaluations[c]) for c, b in found.beta.items()]
    for c, all_b in scan.items():
        b = min(all_b, key=lambda x: (all_b[x], x))
        rows.append((c, "exhaustive", int(b), round(all_b[b], 4), round(f[c, b], 6), len(all_b)))
    for r in search.best_f_threshold(scored).collect():
        rows.append((r["corpus"], "best F", int(r["beta_q"]), round(scan[r["corpus"]][r["beta_q"]], 4), round(r["f"], 6), len(scan[r["corpus"]])))
    return spark.createDataFrame(rows, "corpus string, search string, beta_q bigint, dl double, f double, evaluations int")


def dl_f_correlation(scored: DataFrame) -> DataFrame:
    """corpus, rank_corr: rank correlation of code length and F over all thresholds (negative: short codes are accurate)."""
    from pyspark.sql import Window

    j = search.scan_thresholds(scored).select("corpus", "beta_q", "dl_code").join(search.threshold_sweep(scored).select("corpus", "beta_q", "f"), ["corpus", "beta_q"])
    j = j.withColumn("dl_code", F.round("dl_code", 6)).withColumn("f", F.round("f", 9))  # equal ones tie
    r = j.withColumn("a", F.percent_rank().over(Window.partitionBy("corpus").orderBy("dl_code"))).withColumn("b", F.percent_rank().over(Window.partitionBy("corpus").orderBy("f")))
    return r.groupBy("corpus").agg(F.round(F.corr("a", "b"), 6).alias("rank_corr"), F.count("*").alias("thresholds"))


def run_times(sequences: DataFrame, n: int, runs: int = 10, execute: str = "bulk", mode: str = "sum") -> DataFrame:
    """stage, mean ms, characters a second: each stage from the text on, statistics included; the last is the whole method with refinement."""
    spark = sequences.sparkSession
    chars = sequences.agg(F.sum(F.length("text"))).first()[0] or 0
    rows = []
    for name, fn in (
        ("statistics", lambda: entropy.branching(ngrams.count_all(sequences, n)).write.format("noop").mode("overwrite").save()),
        ("scores", lambda: search.score(sequences, mode, n).write.format("noop").mode("overwrite").save()),
        ("phase 1", lambda: segment_sequences(sequences, n_max=n, mode=mode, find="kary", refine_by=())),
        ("whole method", lambda: segment_sequences(sequences, n_max=n, mode=mode, find="kary", execute=execute)),
    ):
        ms = timed(fn, runs)
        rows.append((name, round(ms, 1), round(chars / ms * 1000, 1)))
    return spark.createDataFrame(rows, "stage string, millis double, chars_per_s double")
