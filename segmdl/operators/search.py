"""The initial hypothesis: a threshold on gap scores, found by code length.

Ranks are positions in the sorted scores, so a value counts as often as it occurs; a histogram with running counts stands for the sort.
All corpora of a table are searched together: one job a step evaluates every probe of every corpus.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.tables import forget, keep
from . import entropy, mdl, ngrams, tokens

#: Code lengths that differ by less are equal: sums of doubles depend on their order.
TIE = 1e-6
#: Distinct scores that come to the driver at most; above, neighbours are merged by dropping low bits.
MOST_VALUES = 1_000_000


def score_histogram(scored: DataFrame) -> DataFrame:
    """corpus, h_q, n."""
    return scored.select("corpus", F.explode("scores").alias("h_q"), "weight").groupBy("corpus", "h_q").agg(F.sum("weight").alias("n"))


def rank_values(hist: DataFrame) -> DataFrame:
    """corpus, h_q, n, first_rank, last_rank (from 0): which ranks of the sorted scores have this value."""
    w = Window.partitionBy("corpus").orderBy("h_q").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return hist.withColumn("last_rank", F.sum("n").over(w) - 1).withColumn("first_rank", F.col("last_rank") - F.col("n") + 1).select("corpus", "h_q", "n", "first_rank", "last_rank")


@dataclass
class Ranks:
    """The sorted scores of a corpus as values with running counts."""

    values: np.ndarray
    ends: np.ndarray

    @property
    def size(self) -> int:
        return int(self.ends[-1]) if len(self.ends) else 0

    def at(self, rank: int) -> int:
        rank = min(max(rank, 0), self.size - 1)
        return int(self.values[np.searchsorted(self.ends, rank, side="right")])


def collect_ranks(hist: DataFrame) -> dict[str, Ranks]:
    """Histograms on the driver; of a size that does not depend on the text's."""
    hist = keep(hist, "histogram")
    shift = 0
    while hist.select("corpus", F.shiftright("h_q", shift)).distinct().count() > MOST_VALUES:
        shift += 2
    top = hist.groupBy("corpus", F.shiftright("h_q", shift).alias("v")).agg(F.max("h_q").alias("h_q"), F.sum("n").alias("n")).orderBy("corpus", "h_q").toArrow()
    forget(hist)
    corpus = np.array(top["corpus"].to_pylist(), dtype=object)
    values, n = top["h_q"].to_numpy(), top["n"].to_numpy()
    return {c: Ranks(values[corpus == c], np.cumsum(n[corpus == c])) for c in dict.fromkeys(corpus)}


def slice_hashes(codes: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hashes of codes[start:end], equal for equal slices wherever they stand."""
    base = 0x9E3779B97F4A7C15
    up = np.full(len(codes) + 1, base, np.uint64)
    down = np.full(len(codes) + 1, pow(base, -1, 1 << 64), np.uint64)
    up[0] = down[0] = 1
    up, down = np.multiply.accumulate(up), np.multiply.accumulate(down)
    sums = np.zeros(len(codes) + 1, np.uint64)
    np.cumsum((codes.astype(np.uint64) + np.uint64(1)) * up[:-1], out=sums[1:])
    x = (sums[end] - sums[start]) * down[start] + (end - start).astype(np.uint64)
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(29))


def laid_out(b: pa.RecordBatch) -> tuple:
    """The rows of one corpus as one array of characters: text, characters, scores of the places before them, which places are known cuts, ends and weights of rows."""
    text = "".join(b.column("text").to_pylist())
    lengths = pc.utf8_length(b.column("text")).to_numpy(zero_copy_only=False).astype(np.int64)
    ends = np.cumsum(lengths)
    score = np.full(len(text) + 1, np.iinfo(np.int64).min)
    always = np.zeros(len(text) + 1, bool)
    always[0] = True
    always[ends] = True
    score[np.flatnonzero(~always)] = pc.list_flatten(b.column("scores")).to_numpy(zero_copy_only=False).astype(np.int64)
    n = pc.fill_null(pc.list_value_length(b.column("fixed")), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    always[np.repeat(ends - lengths, n) + pc.list_flatten(b.column("fixed")).to_numpy(zero_copy_only=False).astype(np.int64)] = True
    return text, entropy.codes_of(text), score, always, ends, b.column("weight").to_numpy(zero_copy_only=False).astype(np.int64)


def narrowed(scored: DataFrame, span: dict[str, tuple[int, int]]) -> DataFrame:
    """What thresholds from low to high of each corpus can tell apart: the pieces between gaps that all of them cut, equal ones once with their number as weight. Scores that none of
    them cuts are set to low. Lexicons of these thresholds are the same as from the whole text."""

    def run(batches):
        for whole in batches:
            for b in entropy.one_corpus(whole):
                corpus = b.column("corpus")[0].as_py()
                if corpus not in span:
                    continue
                low, high = span[corpus]
                text, codes, score, always, ends, weights = laid_out(b)
                score = np.maximum(score, low)
                at = np.flatnonzero(always | (score > high))
                start, end = at[:-1], at[1:]
                inner = score[:-1].copy()
                inner[start] = low  # the place before a piece is none of its gaps
                same = slice_hashes(codes, start, end) * np.uint64(0x9E3779B97F4A7C15) + slice_hashes(inner, start, end)
                _, first, inverse = np.unique(same, return_index=True, return_inverse=True)
                count = np.zeros(len(first), np.int64)
                np.add.at(count, inverse, weights[np.searchsorted(ends, start, side="right")])
                start, end = start[first], end[first]
                n = end - start - 1
                upto = np.cumsum(n)
                gaps = np.arange(upto[-1] if len(upto) else 0) + np.repeat(start + 1 - (upto - n), n)
                scores = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], upto]), pa.int32()), pa.array(score[gaps], pa.int64()))
                words = [text[i:j] for i, j in zip(start.tolist(), end.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.repeat(corpus, len(words)), pa.array(words, pa.string()), scores, pa.array(count)], names=["corpus", "text", "scores", "weight"])

    rows = scored.select("corpus", "text", "scores", "fixed", "weight").where(F.col("corpus").isin(sorted(span)))
    found = rows.mapInArrow(run, "corpus string, text string, scores array<bigint>, weight bigint").groupBy("corpus", "text", "scores").agg(F.sum("weight").alias("weight"))
    return found.withColumn("fixed", F.array().cast("array<int>"))


def probe_lexicons(scored: DataFrame, probes: list[tuple[str, int, int]]) -> DataFrame:
    """corpus, probe, word, cnt: the lexicons of several thresholds from one scan of the text. A batch is one array of characters; of its tokens only the
    different ones leave it, told apart by 64-bit hashes."""
    by: dict[str, list[tuple[int, int]]] = {}
    for corpus, probe, beta in probes:
        by.setdefault(corpus, []).append((probe, beta))

    def run(batches):
        for whole in batches:
            for b in entropy.one_corpus(whole):
                corpus = b.column("corpus")[0].as_py()
                if corpus not in by:
                    continue
                text, codes, score, always, ends, weights = laid_out(b)
                for probe, beta in by[corpus]:
                    at = np.flatnonzero(always | (score > beta))
                    start, end = at[:-1], at[1:]
                    _, first, inverse = np.unique(slice_hashes(codes, start, end), return_index=True, return_inverse=True)
                    count = np.zeros(len(first), np.int64)
                    np.add.at(count, inverse, weights[np.searchsorted(ends, start, side="right")])
                    words = [text[i:j] for i, j in zip(start[first].tolist(), end[first].tolist(), strict=True)]
                    yield pa.RecordBatch.from_arrays([pa.repeat(corpus, len(words)), pa.repeat(pa.scalar(probe, pa.int32()), len(words)), pa.array(words, pa.string()), pa.array(count)], names=["corpus", "probe", "word", "cnt"])

    rows = scored.select("corpus", "text", "scores", "fixed", "weight").where(F.col("corpus").isin(sorted(by)))
    found = rows.mapInArrow(run, "corpus string, probe int, word string, cnt bigint")
    return found.groupBy("corpus", "probe", "word").agg(F.sum("cnt").alias("cnt"))


def code_lengths(scored: DataFrame, probes: list[tuple[str, int, int]], objective: str = "code", char_bits: dict | None = None) -> dict[tuple[str, int], float]:
    """DL of each probe (corpus, number, beta_q); the text is scanned once for all of them."""
    d = mdl.description_length(probe_lexicons(scored, probes), "probe")
    d = d.select("corpus", "probe", mdl.objective_bits(d, objective, char_bits or {}).alias("dl"))
    return {(r["corpus"], r["probe"]): r["dl"] for r in d.collect()}


@dataclass
class Found:
    """beta by corpus, its DL, and what was tried."""

    beta: dict[str, int] = field(default_factory=dict)
    dl: dict[str, float] = field(default_factory=dict)
    trace: list[tuple] = field(default_factory=list)  # corpus, stage, step, beta_q, dl, accepted, millis

    @property
    def evaluations(self) -> dict[str, int]:
        out: dict[str, int] = {}
        for row in self.trace:
            out[row[0]] = out.get(row[0], 0) + 1
        return out


#: Turns of the halving search after which the text is narrowed to what the thresholds in reach can tell apart, and from then on how many turns one scan looks ahead.
NARROWED = {1: 2, 3: 3, 6: 3, 12: 4}


def bisect_threshold(scored: DataFrame, probe_median: bool = True, objective: str = "code") -> Found:
    """Halving search over ranks: from the median, one step of a quarter of the list in the direction that last helped, else in the other;
    then half the step, down to nothing. probe_median: the median is a hypothesis too; without it the first probe always wins.

    A scan also evaluates what the next turns may ask for; the search goes on and reports as if it had evaluated its own probes only."""
    bits = mdl.char_bits_of(scored, objective)
    ranks = collect_ranks(score_histogram(scored))
    found = Found()
    at = {c: r.size // 2 for c, r in ranks.items()}
    step = {c: r.size // 4 for c, r in ranks.items()}
    up = dict.fromkeys(ranks, 1)
    best = dict.fromkeys(ranks, float("inf"))
    for c, r in ranks.items():
        found.beta[c] = r.at(at[c])
    seen: dict[tuple[str, int], float] = {}
    ahead, text = 1, scored

    def evaluate(wanted: dict[str, set[int]]) -> int:
        """All thresholds not seen yet, in one scan; the time it took."""
        began = time.time()
        probes = [(c, k, b) for c, bs in wanted.items() for k, b in enumerate(sorted(x for x in bs if (c, x) not in seen))]
        if probes:
            got = code_lengths(text, probes, objective, bits)
            seen.update({(c, b): got[c, k] for c, k, b in probes})
        return int((time.time() - began) * 1000)

    def reach(c: str, turns: int) -> set[int]:
        """The thresholds of the next turns, whichever way they go."""
        places, s, out = {at[c]}, step[c], set()
        for _ in range(turns):
            if not s:
                break
            tried = {min(max(p + x, 0), ranks[c].size - 1) for p in places for x in (s, -s)}
            out |= {ranks[c].at(p) for p in tried}
            places |= tried
            s //= 2
        return out

    if probe_median and ranks:
        took = evaluate({c: {found.beta[c]} | reach(c, 1) for c in ranks})
        for c in ranks:
            best[c] = seen[c, found.beta[c]]
            found.trace.append((c, "median", 0, found.beta[c], best[c], True, took))
    turn = 0
    while any(step.values()):
        turn += 1
        live = [c for c in ranks if step[c]]
        needed = {c: {ranks[c].at(at[c] + step[c]), ranks[c].at(at[c] - step[c])} for c in live}
        took = 0
        if any((c, b) not in seen for c, bs in needed.items() for b in bs):
            took = evaluate({c: reach(c, ahead) for c in live})
        for c in live:
            for s in (1, -1):
                place = min(max(at[c] + s * up[c] * step[c], 0), ranks[c].size - 1)
                beta = ranks[c].at(place)
                d = seen[c, beta]
                better = d < best[c] - TIE
                found.trace.append((c, "bisect", turn, beta, d, better, took))
                if better:
                    best[c], at[c], found.beta[c] = d, place, beta
                    up[c] *= s
                    break
            step[c] //= 2
        if turn in NARROWED and any(step.values()):
            before, ahead = text, NARROWED[turn]
            text = keep(narrowed(text, {c: (ranks[c].at(at[c] - 2 * step[c]), ranks[c].at(at[c] + 2 * step[c])) for c in ranks if step[c]}), "narrowed")
            if before is not scored:
                forget(before)
    if text is not scored:
        forget(text)
    found.dl = best
    return found


def kary_threshold(scored: DataFrame, p: int = 24, objective: str = "code") -> Found:
    """Several thresholds a scan: evenly spaced ranks, then those between the best one's neighbours, until none is left between."""
    bits = mdl.char_bits_of(scored, objective)
    ranks = collect_ranks(score_histogram(scored))
    found = Found(dl=dict.fromkeys(ranks, float("inf")))
    span = {c: (0, r.size - 1) for c, r in ranks.items()}
    seen: dict[tuple[str, int], float] = {}
    turn = 0
    while span:
        turn += 1
        began = time.time()
        tries = {c: sorted({a + (b - a) * k // (p + 1) for k in range(0 if turn == 1 else 1, p + 2 if turn == 1 else p + 1)}) for c, (a, b) in span.items()}
        betas = {c: sorted({ranks[c].at(r) for r in rs}) for c, rs in tries.items()}
        probes = [(c, k, b) for c, bs in betas.items() for k, b in enumerate(bs) if (c, b) not in seen]
        got = code_lengths(scored, probes, objective, bits) if probes else {}
        took = int((time.time() - began) * 1000)
        for c, k, b in probes:
            seen[c, b] = got[c, k]
            better = got[c, k] < found.dl[c] - TIE
            found.trace.append((c, "kary", turn, b, got[c, k], better, took))
            if better:
                found.dl[c], found.beta[c] = got[c, k], b
        for c in list(span):
            r, (a, b) = ranks[c], span[c]
            known = sorted(v for (x, v) in seen if x == c)
            k = known.index(found.beta[c])
            low = int(np.searchsorted(r.values, known[k - 1])) if k else int(np.searchsorted(r.values, found.beta[c]))
            high = int(np.searchsorted(r.values, known[k + 1])) if k + 1 < len(known) else int(np.searchsorted(r.values, found.beta[c]))
            here = int(np.searchsorted(r.values, found.beta[c]))
            if high - here < 2 and here - low < 2 or not probes:
                del span[c]
            else:
                span[c] = (int(r.ends[low]) - 1, int(r.ends[high]) - 1)
    return found


#: Characters times thresholds that a scan of all thresholds may come to, if somebody wants to be told. None: any number.
SCAN_MOST: int | None = None
#: Below every score and above every score.
LOWEST, HIGHEST = -(1 << 62), 1 << 62


def token_spans(text: str, scores, fixed) -> list[tuple[str, int, int]]:
    """(token, low, high): every token that some threshold leaves, present at thresholds from low to below high. low is the greatest score inside, high the lesser one of
    its edges; so there are at most two for each gap, whatever the number of thresholds."""
    edge = [HIGHEST, *scores, HIGHEST]
    for k in fixed:
        edge[k] = HIGHEST
    out, stack = [], [0]  # scores on the stack fall
    for k in range(1, len(text) + 1):
        here, inner = edge[k], LOWEST
        while True:
            i = stack[-1]
            high = edge[i]
            out.append((text[i:k], inner, high if high < here else here))
            if high > here:
                break
            stack.pop()
            if high == here:
                break
            inner = high
        stack.append(k)
    return out


def scan_thresholds(scored: DataFrame) -> DataFrame:
    """corpus, beta_q, dl_code and the rest at every distinct score: the truth that searches approximate. The text is read once: tokens come with the thresholds at which
    they appear and go, and running sums over these changes are the counts at each."""
    hist = score_histogram(scored)
    if SCAN_MOST is not None:
        per = hist.groupBy("corpus").agg((F.count("*") * F.sum("n")).alias("x"))
        if (per.agg(F.sum("x")).first()[0] or 0) > SCAN_MOST:
            raise ValueError("too much text for every threshold: search instead")

    def run(batches):
        import pandas as pd

        def frame(found):
            keys = list(found)
            return pd.DataFrame({"corpus": [k[0] for k in keys], "word": [k[1] for k in keys], "low": [k[2] for k in keys], "high": [k[3] for k in keys], "n": list(found.values())})

        found: dict = {}
        for b in batches:
            for corpus, text, scores, fixed, weight in zip(b["corpus"], b["text"], b["scores"], b["fixed"], b["weight"].tolist(), strict=True):
                for x in token_spans(text, scores.tolist(), fixed.tolist()):
                    key = (corpus, *x)
                    found[key] = found.get(key, 0) + weight
                if len(found) > 100_000:
                    yield frame(found)
                    found = {}
        if found:
            yield frame(found)

    # Equal rows once; then equal spans.
    same = scored.groupBy("corpus", "text", "scores", "fixed").agg(F.sum("weight").alias("weight"))
    spans = same.mapInPandas(run, "corpus string, word string, low bigint, high bigint, n bigint").groupBy("corpus", "word", "low", "high").agg(F.sum("n").alias("n"))
    up, down = F.struct(F.col("low").alias("beta_q"), F.col("n").alias("d")), F.struct(F.col("high").alias("beta_q"), (-F.col("n")).alias("d"))
    steps = spans.select("corpus", "word", F.inline(F.array(up, down))).where(F.col("beta_q") < HIGHEST).groupBy("corpus", "word", "beta_q").agg(F.sum("d").alias("d")).where("d <> 0")
    running = lambda *by: Window.partitionBy(*by).orderBy("beta_q").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    steps = steps.withColumn("now", F.sum("d").over(running("corpus", "word"))).withColumn("old", F.col("now") - F.col("d"))
    types = (F.col("now") > 0).cast("bigint") - (F.col("old") > 0).cast("bigint")
    steps = keep(steps.select("corpus", "word", "beta_q", "d", types.alias("types"), (entropy.flog(F.col("now")) - entropy.flog(F.col("old"))).alias("s")), "steps")
    letters = steps.where("types <> 0").select("corpus", "beta_q", "types", F.explode(F.split("word", "")).alias("symbol")).where("symbol <> ''")
    letters = letters.groupBy("corpus", "symbol", "beta_q").agg(F.sum("types").alias("k")).where("k <> 0")
    letters = letters.withColumn("now", F.sum("k").over(running("corpus", "symbol"))).withColumn("old", F.col("now") - F.col("k"))
    syms = (F.col("now") > 0).cast("bigint") - (F.col("old") > 0).cast("bigint")
    none, zero = F.lit(0).cast("bigint"), F.lit(0.0)
    parts = steps.select("corpus", "beta_q", "d", "types", "s", none.alias("k"), none.alias("syms"), zero.alias("l"))
    parts = parts.unionByName(letters.select("corpus", "beta_q", none.alias("d"), none.alias("types"), zero.alias("s"), "k", syms.alias("syms"), (entropy.flog(F.col("now")) - entropy.flog(F.col("old"))).alias("l")))
    parts = parts.unionByName(hist.select("corpus", F.col("h_q").alias("beta_q"), *[none.alias(c) for c in ("d", "types")], zero.alias("s"), *[none.alias(c) for c in ("k", "syms")], zero.alias("l")))
    every = ("d", "types", "s", "k", "syms", "l")
    sums = parts.groupBy("corpus", "beta_q").agg(*[F.sum(c).alias(c) for c in every])
    sums = sums.select("corpus", "beta_q", *[F.sum(c).over(running("corpus")).alias(c) for c in every])
    size = scored.groupBy("corpus").agg(F.sum(F.length("text") * F.col("weight")).alias("n_chars"))
    d = sums.where(F.col("beta_q") > LOWEST).join(F.broadcast(size), "corpus")  # one row a corpus
    c = F.col
    text, lex = entropy.flog(c("d")) - c("s"), entropy.flog(c("k")) - c("l")
    params = mdl.param_bits(c("types"), c("n_chars")) + mdl.param_bits(c("syms"), c("k"))
    return d.select("corpus", "beta_q", c("d").alias("n_tokens"), c("types").alias("n_types"), c("k").alias("lex_chars"), c("syms").alias("n_syms"), text.alias("text_bits"), lex.alias("lex_bits"), params.alias("param_bits"), (text + lex).alias("dl_code"), (text + lex + params).alias("dl_full"))


def threshold_sweep(scored: DataFrame) -> DataFrame:
    """corpus, beta_q, correct, output, gold, precision, recall, f of boundaries at every distinct score, from one cumulative pass."""
    from .evaluate import prf

    # Scores of all gaps, of known breaks (which don't count), and of true ones: no gap meets another by a join.
    at = lambda gaps: F.transform(gaps, lambda g: F.get("scores", g - 1))
    known = F.array_distinct("fixed")
    some = lambda scores, n, hit: F.transform(scores, lambda h: F.struct(h.alias("h_q"), F.lit(n).alias("n"), F.lit(hit).alias("hit")))
    g = scored.select("corpus", "weight", F.inline(F.concat(some(F.col("scores"), 1, 0), some(at(known), -1, 0), some(at(F.array_except("gold", "fixed")), 0, 1)))).where("h_q is not null")
    h = g.groupBy("corpus", "h_q").agg(F.sum(F.col("weight") * F.col("n")).alias("n"), F.sum(F.col("weight") * F.col("hit")).alias("hits")).where("n > 0")
    above = Window.partitionBy("corpus").orderBy(F.col("h_q").desc()).rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy("corpus")
    s = h.select("corpus", F.col("h_q").alias("beta_q"), F.coalesce(F.sum("hits").over(above), F.lit(0)).alias("correct"), F.coalesce(F.sum("n").over(above), F.lit(0)).alias("output"), F.sum("hits").over(whole).alias("gold"))
    return prf(s)


def best_f_threshold(scored: DataFrame) -> DataFrame:
    """corpus, beta_q, f: the threshold with the best boundary F, the lowest of equals."""
    best = Window.partitionBy("corpus").orderBy(F.col("f").desc(), "beta_q")
    return threshold_sweep(scored).withColumn("r", F.row_number().over(best)).where("r = 1").select("corpus", "beta_q", "precision", "recall", "f")


def apply_thresholds(scored: DataFrame, beta: dict[str, int]) -> DataFrame:
    """Segmented sequences by each corpus's own threshold."""
    rows = scored.sparkSession.createDataFrame(list(beta.items()) or [("", 0)], "corpus string, beta_q bigint")
    s = scored.join(F.broadcast(rows), "corpus")
    return s.select(*tokens.BASE, "scores", tokens.cut_where(s, F.col("beta_q")).alias("cuts"))


def score(sequences: DataFrame, mode: str, n: int, training: DataFrame | None = None) -> DataFrame:
    """Packed scores, with statistics of another text if given."""
    table = entropy.branching(ngrams.count_all(training if training is not None else sequences, n))
    return entropy.score_sequences(sequences, table, mode, n)


def choose_order(sequences: DataFrame, orders: list[int], mode: str = "single", search=bisect_threshold) -> dict[str, list[tuple[int, int, float]]]:
    """By corpus: (order, threshold, DL) with the least DL first."""
    out: dict[str, list] = {}
    for n in orders:
        scored = keep(score(sequences, mode, n), "scored")
        found = search(scored)
        for c in found.beta:
            out.setdefault(c, []).append((n, found.beta[c], found.dl[c]))
        forget(scored)
    return {c: sorted(rows, key=lambda r: (r[2], r[0])) for c, rows in out.items()}


def choose_order_supervised(sample: DataFrame, orders: list[int], mode: str = "single") -> dict[str, list[tuple[int, int, float]]]:
    """By corpus: (order, threshold, boundary F) on an annotated sample, best F first."""
    out: dict[str, list] = {}
    for n in orders:
        for r in best_f_threshold(score(sample, mode, n)).collect():
            out.setdefault(r["corpus"], []).append((n, r["beta_q"], r["f"]))
    return {c: sorted(rows, key=lambda r: (-r[2], r[0])) for c, rows in out.items()}
