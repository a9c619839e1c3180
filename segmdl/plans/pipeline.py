"""The whole method: scores, threshold, local refinement, clean-up."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators import bulk, entropy, mdl, ngrams, refine, search, tokens
from ..sources.corpora import from_text
from ..sources.tables import forget, keep, merged
from .model import Model


@dataclass
class Result:
    """segmented: the last stage; stages: every stage's segmentation by name; dl and trace: (corpus, stage, ...) rows."""

    segmented: DataFrame
    stages: dict[str, DataFrame]
    order: dict[str, int]
    found: search.Found
    trace: list = field(default_factory=list)
    millis: dict[str, int] = field(default_factory=dict)
    model: Model | None = None
    execute: str = "exact"
    converged: bool = True

    @property
    def lexicon(self) -> DataFrame:
        return tokens.lexicon(self.segmented)

    @property
    def dl(self) -> DataFrame:
        return mdl.description_length(self.lexicon)


def segment_sequences(
    sequences: DataFrame, n_max: int | str = "auto", mode: str = "sum", orders: tuple = (1, 2, 3, 4), find: str = "bisect", refine_by: tuple = ("local", "cleanup"), execute: str = "exact",
    objective: str = "code", training: DataFrame | None = None, path: str = "entropy", seed: int = 1, start: DataFrame | None = None, max_rounds: int | None = None, n_bands: int = 3, min_gain: float = 1e-4,
) -> Result:
    """n_max auto: the order with the least code length of the first stage. execute: exact (the sequential order, one corpus a task) or bulk (any size); the caller
    says which, nothing is chosen by size. start: another first hypothesis (segmented), with scores from the text all the same."""
    began = time.time()
    if execute not in ("exact", "bulk"):
        raise ValueError(f"execute is exact or bulk, not {execute!r}")
    if execute == "bulk" and path != "entropy":
        raise ValueError("a random path is a path of the exact mode")
    converged = True
    searcher = {"bisect": search.bisect_threshold, "kary": search.kary_threshold}[find]
    chosen: dict[str, int] = {}
    if n_max == "auto":
        ranked = search.choose_order(sequences, list(orders), mode, searcher)
        chosen = {c: rows[0][0] for c, rows in ranked.items()}
    else:
        chosen = {r["corpus"]: int(n_max) for r in sequences.select("corpus").distinct().collect()}
    parts = []
    for n in sorted(set(chosen.values())):
        names = [c for c, k in chosen.items() if k == n]
        own = sequences.where(F.col("corpus").isin(names))
        parts.append(search.score(own, mode, n, training))
    scored = keep(refine_union(parts), "scored")
    found = searcher(scored, objective=objective)
    first = search.apply_thresholds(scored, found.beta) if start is None else start.select("corpus", "seq_id", "cuts").join(merged(scored), ["corpus", "seq_id"]).select(*tokens.BASE, "scores", "cuts")
    first = keep(first, "initial")
    stages = {"initial": first.drop("scores")}
    millis = {"initial": int((time.time() - began) * 1000)}
    trace = list(found.trace)
    last = stages["initial"]
    if refine_by:
        began = time.time()
        if execute == "exact":
            done = keep(refine.refine_exact(first, refine_by, path, seed, objective, max_rounds=max_rounds), "refined")
            for r in done.groupBy("corpus", "stage").agg(F.max("dl").alias("dl"), F.max("millis").alias("ms"), F.max("rounds").alias("k")).collect():
                trace.append((r["corpus"], r["stage"], r["k"], found.beta.get(r["corpus"], 0), r["dl"], True, r["ms"]))
                converged &= max_rounds is None or r["k"] < max_rounds
            for s in refine_by:
                stages[s] = done.where(F.col("stage") == s).select(*tokens.BASE, "cuts")
        else:
            parts, steps, ends = bulk.refine_bulk(first, refine_by, objective, n_bands, min_gain, max_rounds)
            trace += [(c, kind, k, found.beta.get(c, 0), d, ok, 0) for c, kind, k, _, d, ok in steps]
            stages |= parts
            converged = all(ok for _, ok, _ in ends.values())
        millis["refined"] = int((time.time() - began) * 1000)
        last = stages[refine_by[-1]]
    forget(scored)
    return Result(last, stages, chosen, found, trace, millis, Model(mode, chosen, found.beta, None, None), execute, converged)


def refine_union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def segment(df: DataFrame, text: str = "text", id: str = "doc_id", corpus: Column | str = "text", breaks: str = "line", case: str = "keep", **how) -> Result:
    """From a table with text to segmented sequences, lexicon, code length and trace."""
    return segment_sequences(from_text(df, id, text, corpus, breaks, case), **how)


def fit_model(sequences: DataFrame, result: Result, mode: str = "sum") -> Model:
    """The statistics and the lexicon to segment other text with."""
    top = max(result.order.values())
    return Model(mode, result.order, result.found.beta, entropy.branching(ngrams.count_all(sequences, top)), result.lexicon)
