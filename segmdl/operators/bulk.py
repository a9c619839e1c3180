"""Refinement of corpora of any size as DataFrame plans: many edits a step, the same acceptance rules as the sequential order.

Local stage: in bands of gap scores, highest first for splits and lowest first for joins, every single occurrence may change. An edit of one occurrence is
priced by its types alone (word, place), so types are priced, not gaps; as more occurrences of an improving edit only gain more, all that are chosen in a
step change together. A token takes its best gap of the step; of joins that share a token the one with the lowest score goes first.
Clean-up: all occurrences of a type at its first improving place from the centre, and all neighbours that make up a type already there; edits that
touch a type in common wait for the better one.

Every step recomputes the true objective. Where it rose, the half of the edits with the smaller gains is taken back, down to a single one. The objective
falls with every accepted step; a stage ends when a round gains less than min_gain of it. Nothing is capped; what is on the driver are numbers by corpus.
"""

from __future__ import annotations

import time
from itertools import pairwise

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..sources.tables import broadcast_if_small, forget, keep, merged
from . import mdl, tokens

EPS = 1e-6
SEQ = ["corpus", "seq_id"]


# --- candidates -------------------------------------------------------------------------------------------------


def totals(lexicon: DataFrame) -> DataFrame:
    """corpus, n, size, types, kk, letters: tokens, characters of text, types, lexicon characters, and their counts as a map (one alphabet)."""
    chars = mdl.lexicon_chars(lexicon)
    m = chars.groupBy("corpus").agg(F.map_from_entries(F.collect_list(F.struct("symbol", "k"))).alias("letters"), F.sum("k").alias("kk"))
    t = lexicon.groupBy("corpus").agg(F.sum("cnt").alias("n"), F.count("*").alias("types"), F.sum(F.col("cnt") * F.length("word")).alias("size"))
    return t.join(m, "corpus")


def priced(edits: DataFrame, lexicon: DataFrame, join: bool, objective: str = "code", char_bits: dict | None = None) -> DataFrame:
    """edits (corpus, word, left, right, occ, ...) with the present counts of their types and the change of the objective."""
    for name in ("word", "left", "right"):
        if f"cnt_{name}" not in edits.columns:
            c = lexicon.select("corpus", F.col("word").alias(name), F.col("cnt").alias(f"cnt_{name}"))
            edits = edits.join(merged(c), ["corpus", name], "left").withColumn(f"cnt_{name}", F.coalesce(f"cnt_{name}", F.lit(0)))
    # Few bytes, but much work each: dealt out by number, as Spark would put all of them into one task.
    e = edits.repartition(edits.sparkSession.sparkContext.defaultParallelism).join(F.broadcast(totals(lexicon)), "corpus")  # one row a corpus
    c = F.col
    delta = mdl.edit_delta(c("n"), c("kk"), c("cnt_word"), c("cnt_left"), c("cnt_right"), c("occ"), c("word"), c("left"), c("right"), c("letters"), join, objective, mdl.per_corpus(char_bits or {}), c("types"), c("size"))
    return e.withColumn("delta", delta)


def split_candidates(lexicon: DataFrame) -> DataFrame:
    """corpus, word, left, right, occ, centre, p: every place of every type, for all its occurrences."""
    e = lexicon.where(F.length("word") > 1).select("corpus", "word", F.col("cnt").alias("occ"), F.col("cnt").alias("cnt_word"), F.explode(F.sequence(F.lit(1), F.length("word") - 1)).alias("p"))
    w = F.col("word")
    return e.select("corpus", "word", F.substring(w, F.lit(1), F.col("p")).alias("left"), F.substring(w, F.col("p") + 1, F.length("word")).alias("right"), "occ", "cnt_word", F.abs(2 * F.col("p") - F.length("word")).alias("centre"), "p")


def token_rows(now: DataFrame) -> DataFrame:
    """corpus, seq_id, weight, start, word, inner: tokens with the scores of the gaps inside."""
    rows = now.select(*SEQ, "weight", "text", "scores", F.explode(tokens.spans(F.col("text"), F.col("cuts"))).alias("x"))
    n = F.col("x.e") - F.col("x.s")
    return rows.select(*SEQ, "weight", F.col("x.s").alias("start"), F.substring(F.col("text"), F.col("x.s") + 1, n).alias("word"), F.when(n > 1, F.slice("scores", F.col("x.s") + 1, n - 1)).alias("inner"))


def pair_rows(now: DataFrame) -> DataFrame:
    """corpus, seq_id, weight, i, gap, left, right, taken: neighbours with no known break between; taken: in a run of equal tokens every second pair is, from the left."""
    rows = now.select(*SEQ, "weight", "text", "fixed", F.posexplode(tokens.spans(F.col("text"), F.col("cuts"))).alias("i", "x"))
    rows = rows.select(*SEQ, "weight", "i", F.col("x.e").alias("gap"), F.substring(F.col("text"), F.col("x.s") + 1, F.col("x.e") - F.col("x.s")).alias("left"), F.array_contains("fixed", F.col("x.e")).alias("held"))
    of_text = Window.partitionBy(*SEQ).orderBy("i")
    rows = rows.withColumn("right", F.lead("left").over(of_text)).where("right is not null and not held")
    # Pairs of a run stand one after the other and are all of one type.
    new = (F.col("left") != F.col("right")) | (F.coalesce(F.lag("right").over(of_text), F.lit("")) != F.col("left")) | (F.coalesce(F.lag("left").over(of_text), F.lit("")) != F.col("left")) | (F.coalesce(F.lag("i").over(of_text), F.lit(-2)) != F.col("i") - 1)
    rows = rows.withColumn("run", F.sum(F.when(new, 1).otherwise(0)).over(of_text))
    at = F.row_number().over(Window.partitionBy(*SEQ, "run").orderBy("i"))
    return rows.withColumn("taken", at % 2 == 1).select(*SEQ, "weight", "i", "gap", "left", "right", "taken")


def pair_counts(now: DataFrame) -> DataFrame:
    """corpus, left, right, occ: neighbours with no known break between; runs of one type pair up from the left."""
    return pair_rows(now).where("taken").groupBy("corpus", "left", "right").agg(F.sum("weight").alias("occ"))


def join_candidates(pairs: DataFrame, lexicon: DataFrame, any_pair: bool = False) -> DataFrame:
    """corpus, word, left, right, occ: neighbours that make up a type already there, or any pair."""
    p = pairs.select("corpus", F.concat("left", "right").alias("word"), "left", "right", "occ", F.abs(F.length("left") - F.length("right")).alias("centre"), F.length("left").alias("p"))
    return p if any_pair else p.join(merged(lexicon.select("corpus", "word")), ["corpus", "word"], "left_semi")


def apart(edits: DataFrame, join: bool) -> DataFrame:
    """Improving edits: of each type the first place from the centre. Where an edit uses a type up, it and all others on that type wait for the best of them;
    edits that only make more of one type help each other."""
    first = Window.partitionBy("corpus", "word").orderBy("centre", "p")
    e = edits.where(F.col("delta") < -EPS).withColumn("r", F.row_number().over(first)).where("r = 1")
    e = e.withColumn("id", F.struct("delta", "word", "left"))
    roles = [F.struct(F.col(c).alias("t"), F.lit((c == "word") != join).alias("used")) for c in ("word", "left", "right")]
    touched = e.select("corpus", "id", F.explode(F.array(*roles)).alias("x")).select("corpus", "id", F.col("x.t").alias("t"), F.col("x.used").alias("used"))
    least = touched.groupBy("corpus", "t").agg(F.min("id").alias("m"), F.max("used").alias("any")).where("any")
    lost = touched.join(merged(least), ["corpus", "t"]).where("id <> m").select("corpus", "id").distinct()
    return e.join(merged(lost), ["corpus", "id"], "left_anti").select("corpus", "word", "left", "right", "occ", "p", "delta")


# --- texts a batch at a time ------------------------------------------------------------------------------------

# The same tokens, neighbours and picks as token_rows and pair_rows give, without a row a token: where the edits of a step are few, every task has them and goes through its texts.

#: Sequences that are Python objects at a time, and different words or pairs that a task holds before it passes them on.
SEQUENCES, HELD = 256, 100_000
#: Edits that every task may hold; with more, tokens meet them by joins.
EDITS = 250_000


def texts_of(batches, *columns: str):
    """By some sequences of a batch: (the batch's part, rows of text, its tokens' bounds, its tokens, further columns)."""
    for whole in batches:
        for first in range(0, len(whole), SEQUENCES):
            b = whole.slice(first, SEQUENCES)
            rows = []
            for text, cuts, *more in zip(*(b.column(c).to_pylist() for c in ("text", "cuts", *columns)), strict=True):
                bounds = [0, *cuts, len(text)]
                rows.append((bounds, [text[x:y] for x, y in pairwise(bounds)], *more))
            yield b, rows


def summed(names: list[str], found):
    """Batches (names..., n) of what found gives as (key, n), summed as far as a task holds it."""

    def batch(held: dict):
        return pa.RecordBatch.from_arrays([*(pa.array(x, pa.string()) for x in zip(*held, strict=True)), pa.array(held.values(), pa.int64())], names=[*names, "n"])

    held: dict = {}
    for key, n in found:
        held[key] = held.get(key, 0) + n
        if len(held) >= HELD:
            yield batch(held)
            held = {}
    if held:
        yield batch(held)


def words_of(now: DataFrame) -> DataFrame:
    """tokens.lexicon."""

    def run(batches):
        every = (row for _, rows in texts_of(batches, "corpus", "weight") for row in rows)
        return summed(["corpus", "word"], (((c, w), n) for _, words, c, n in every for w in words))

    found = now.select("corpus", "text", "cuts", "weight").mapInArrow(run, "corpus string, word string, n bigint")
    return found.groupBy("corpus", "word").agg(F.sum("n").alias("cnt"))


def taken_pairs(bounds: list[int], words: list[str], fixed: list[int]):
    """(gap, left, right) of neighbours without a known break between; in a run of equal tokens of every second pair, from the left."""
    held, run, last = set(fixed), False, None
    for gap, (left, right) in zip(bounds[1:], pairwise(words), strict=False):
        if gap in held:
            last = None
            continue
        run = left == right == last and not run
        last = left if left == right else None
        if not run:
            yield gap, left, right


def pairs_of(now: DataFrame, low: dict | None = None, high: dict | None = None) -> DataFrame:
    """corpus, left, right, occ: pair_counts; with low and high all neighbours, taken or not, over gaps whose score lies in (low, high]."""

    def found(batches):
        if low is None:
            for _, rows in texts_of(batches, "corpus", "weight", "fixed"):
                for bounds, words, c, n, fixed in rows:
                    for _, left, right in taken_pairs(bounds, words, fixed):
                        yield (c, left, right), n
            return
        for _, rows in texts_of(batches, "corpus", "weight", "fixed", "scores"):
            for bounds, words, c, n, fixed, scores in rows:
                held, least, most = set(fixed), low.get(c, 0.0), high.get(c, 0.0)
                for gap, (left, right) in zip(bounds[1:], pairwise(words), strict=False):
                    if least < scores[gap - 1] <= most and gap not in held:
                        yield (c, left, right), n

    columns = ["corpus", "text", "cuts", "weight", "fixed", *(["scores"] if low is not None else [])]
    out = now.select(*columns).mapInArrow(lambda batches: summed(["corpus", "left", "right"], found(batches)), "corpus string, left string, right string, n bigint")
    return out.groupBy("corpus", "left", "right").agg(F.sum("n").alias("occ"))


def best_splits(low: dict, high: dict):
    """Of each token the improving gap with the highest score in (low, high], the first of equal ones; edits: by corpus and word (place, number of the edit)."""

    def pick(bounds, words, corpus, fixed, scores, edits):
        least, most, of = low.get(corpus, 0.0), high.get(corpus, 0.0), edits.get(corpus, {})
        for a, w in zip(bounds, words, strict=False):
            places = of.get(w)
            if places:
                best = max(((scores[a + p - 1], -p, k) for p, k in places if least < scores[a + p - 1] <= most), default=None)
                if best:
                    yield a - best[1], best[2]

    return pick


def all_splits(bounds, words, corpus, fixed, scores, edits):
    of = edits.get(corpus, {})
    for a, w in zip(bounds, words, strict=False):
        for p, k in of.get(w, ()):
            yield a + p, k


def lowest_joins(low: dict, high: dict):
    """Improving neighbours over gaps whose score lies in (low, high]; of those that share a token the lowest score, the first of equal ones."""

    def pick(bounds, words, corpus, fixed, scores, edits):
        held, least, most, of = set(fixed), low.get(corpus, 0.0), high.get(corpus, 0.0), edits.get(corpus, {})
        near = []
        for i, (gap, pair) in enumerate(zip(bounds[1:], pairwise(words), strict=False)):
            k = of.get(pair)
            if k is not None and gap not in held and least < scores[gap - 1] <= most:
                near.append((i, gap, scores[gap - 1], k))
        none = (-2, 0, 0, 0)
        for before, (i, gap, h, k), after in zip([none, *near], near, [*near[1:], none], strict=False):
            if (before[0] != i - 1 or before[2] > h) and (after[0] != i + 1 or after[2] >= h):
                yield gap, k

    return pick


def all_joins(bounds, words, corpus, fixed, scores, edits):
    of = edits.get(corpus, {})
    for gap, left, right in taken_pairs(bounds, words, fixed):
        k = of.get((left, right))
        if k is not None:
            yield gap, k


def changed(now: DataFrame, pick, edits: dict, join: bool) -> DataFrame:
    """now after the picks, with what was picked: gaps, and the numbers of their edits."""
    shared = now.sparkSession.sparkContext.broadcast(edits)
    names = [*tokens.BASE, "scores", "cuts"]

    def run(batches):
        for b, rows in texts_of(batches, "corpus", "fixed", "scores"):
            cuts, gaps, kinds = [], [], []
            for bounds, words, corpus, fixed, scores in rows:
                got = list(pick(bounds, words, corpus, fixed, scores, shared.value))
                gone = {g for g, _ in got}
                inner = bounds[1:-1]
                cuts.append(inner if not got else [g for g in inner if g not in gone] if join else sorted(gone.union(inner)))
                gaps.append([g for g, _ in got])
                kinds.append([k for _, k in got])
            made = [pa.array(cuts, pa.list_(pa.int32())), pa.array(gaps, pa.list_(pa.int32())), pa.array(kinds, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in names[:-1]), *made], names=[*names, "gaps", "kinds"])

    fields = [now.schema[c] for c in names]
    return now.select(*names).mapInArrow(run, T.StructType([*fields, T.StructField("gaps", T.ArrayType(T.IntegerType())), T.StructField("kinds", T.ArrayType(T.LongType()))]))


def taken_back(picked: DataFrame, stay: set, join: bool) -> DataFrame:
    """Of a table of changed() the cuts with only those edits whose numbers stay."""
    shared = picked.sparkSession.sparkContext.broadcast(stay)
    names = [*tokens.BASE, "scores", "cuts"]

    def run(batches):
        for b in batches:
            cuts = []
            for old, gaps, kinds in zip(*(b.column(c).to_pylist() for c in ("cuts", "gaps", "kinds")), strict=True):
                back = {g for g, k in zip(gaps, kinds, strict=True) if k not in shared.value}
                cuts.append(old if not back else sorted(back.union(old)) if join else [g for g in old if g not in back])
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in names[:-1]), pa.array(cuts, pa.list_(pa.int32()))], names=names)

    return picked.mapInArrow(run, T.StructType([picked.schema[c] for c in names]))


# --- steps ------------------------------------------------------------------------------------------------------


def numbered(edits: DataFrame) -> DataFrame:
    """A kept table of edits, each with a number (kind)."""
    return keep(edits.withColumn("kind", F.monotonically_increasing_id()), "edits")


def few(edits: DataFrame) -> bool:
    """Whether every task can have them: counted, not guessed."""
    return edits.count() <= EDITS


#: Share of different sequences up to which it pays to find the equal ones.
MOST_DIFFERENT = 0.9


class State:
    """The present hypothesis with its lexicon and objective by corpus; accepted steps are recorded in trace."""

    def __init__(self, segmented: DataFrame, objective: str, char_bits: dict[str, float]):
        self.objective, self.bits = objective, char_bits
        scores = F.col("scores") if "scores" in segmented.columns else F.transform(F.sequence(F.lit(1), F.greatest(F.lit(1), F.length("text") - 1)), lambda _: F.lit(0).cast("bigint"))
        self.rows = segmented.select(*tokens.BASE, scores.alias("scores"), "cuts")
        if not hasattr(segmented, "_segmdl_path"):  # a table that the caller kept is read, not written again
            self.rows = keep(self.rows, "rows")
        # Every step treats equal sequences alike: where many are equal they count once, with their number as weight, and whole() gives each its cuts.
        equal = ["corpus", "text", "fixed", "scores", "cuts"]
        rows, different = self.rows.agg(F.count("*"), F.count_distinct(F.xxhash64(*equal))).first()
        self.now, self.copies = self.rows, False
        if different <= MOST_DIFFERENT * rows:
            once = self.rows.groupBy(*equal).agg(F.min("seq_id").alias("seq_id"), F.sum("weight").alias("weight"), F.first("gold").alias("gold"))
            self.now = keep(once.select(*tokens.BASE, "scores", "cuts"), "bulk")
            self.copies = rows > self.now.count()
        if self.copies:
            of = self.now.select(*equal, F.col("seq_id").alias("of"))
            self.rows = keep(self.rows.join(broadcast_if_small(of, F.length("text")), equal).select(*tokens.BASE, "of", "scores"), "rows")
        self.lexicon = keep(words_of(self.now), "lexicon")
        self.dl = self._dl(self.lexicon)
        self.trace: list[tuple] = []  # corpus, kind, round, edits, dl, accepted

    def whole(self) -> DataFrame:
        """All sequences with their present cuts."""
        if not self.copies:
            return self.now.select(*tokens.BASE, "cuts")
        now = self.now.select("corpus", F.col("seq_id").alias("of"), "cuts")
        return self.rows.join(broadcast_if_small(now, F.size("cuts") + 1), ["corpus", "of"]).select(*tokens.BASE, "cuts")

    def _dl(self, lexicon: DataFrame) -> dict[str, float]:
        d = mdl.description_length(lexicon)
        return {r["corpus"]: r["dl"] for r in d.select("corpus", mdl.objective_bits(d, self.objective, self.bits).alias("dl")).collect()}

    def price(self, edits: DataFrame, join: bool) -> DataFrame:
        return priced(edits, self.lexicon, join, self.objective, self.bits)

    def attempt(self, picks: DataFrame, kind: str, turn: int) -> float:
        """picks (corpus, seq_id, gap, left, right, delta): gaps to cut or to join; as many of the best types of edits as lower the objective. The gain."""
        picks = keep(picks, "picks")

        def applied(trying: DataFrame, live: set) -> DataFrame:
            gaps = trying.where(F.col("corpus").isin(sorted(live))).groupBy(*SEQ).agg(F.collect_set("gap").alias("gaps"))
            joined = self.now.join(merged(gaps), SEQ, "left")
            some = F.coalesce("gaps", F.array().cast("array<int>"))
            cuts = F.array_except("cuts", some) if kind == "join" else F.array_sort(F.array_union("cuts", some))
            return keep(joined.select(*tokens.BASE, "scores", cuts.alias("cuts")), "bulk")

        gained = self._halved(picks, applied, kind, turn)
        forget(picks)
        return gained

    def attempt_few(self, edits: DataFrame, pick, kind: str, turn: int) -> float:
        """attempt where every task has all edits (a kept table corpus, left, right, delta, kind) and picks its gaps itself."""
        of: dict = {}
        for c, left, right, k in zip(*edits.select("corpus", "left", "right", "kind").toArrow().to_pydict().values(), strict=True):
            if kind == "join":
                of.setdefault(c, {})[left, right] = k
            else:
                of.setdefault(c, {}).setdefault(left + right, []).append((len(left), k))
        picked = keep(changed(self.now, pick, of, kind == "join"), "bulk")
        used = picked.select(F.explode("kinds").alias("kind")).distinct()
        tried = keep(edits.join(F.broadcast(used), "kind", "left_semi").select("corpus", "left", "right", "delta", "kind"), "tried")

        tries: list[set] = []

        def applied(trying: DataFrame, live: set) -> DataFrame:
            tries.append(live)
            if len(tries) == 1:  # nothing taken back so far
                return picked
            stay = {r["kind"] for r in trying.where(F.col("corpus").isin(sorted(live))).select("kind").collect()}
            return keep(taken_back(picked, stay, kind == "join"), "bulk")

        gained = self._halved(tried, applied, kind, turn, picked)
        forget(tried, *([] if self.now is picked else [picked]))
        return gained

    def _halved(self, picks: DataFrame, applied, kind: str, turn: int, spare: DataFrame | None = None) -> float:
        """applied: the hypothesis after some of the picks, a kept table; spare is one that later tries still need."""
        kinds = picks.select("corpus", "left", "right", "delta").distinct()
        count = {r["corpus"]: r for r in kinds.groupBy("corpus").agg(F.count("*").alias("n"), F.percentile_approx("delta", 0.5).alias("middle")).collect()}
        live, gained, trying = set(count), 0.0, picks
        while live:
            new = applied(trying, live)
            lexicon = keep(words_of(new), "lexicon")
            dl = self._dl(lexicon)
            worse = {c for c in live if dl[c] >= self.dl[c]}
            self.trace += [(c, kind, turn, count[c]["n"], dl[c], c not in worse) for c in sorted(live)]
            if not worse:
                gained += sum(self.dl[c] - d for c, d in dl.items())
                forget(self.now, self.lexicon)
                self.now, self.lexicon, self.dl = new, lexicon, dl
                break
            forget(lexicon, *([] if new is spare else [new]))
            live -= {c for c in worse if count[c]["n"] <= 1}
            limits = {c: count[c]["middle"] for c in worse & live}
            if limits:
                # Halve: by the middle gain, or, where half of them gain the same, by a hash.
                best = F.col("delta") <= mdl.per_corpus(limits)
                trying = trying.where(~F.col("corpus").isin(sorted(limits)) | best)
                after = {r["corpus"]: r for r in trying.select("corpus", "left", "right", "delta").distinct().groupBy("corpus").agg(F.count("*").alias("n"), F.percentile_approx("delta", 0.5).alias("middle")).collect()}
                stuck = {c for c in limits if after[c]["n"] >= count[c]["n"]}
                if stuck:
                    trying = trying.where(~F.col("corpus").isin(sorted(stuck)) | (F.pmod(F.xxhash64("left", "right", F.lit(turn)), F.lit(2)) == 0))
                    after = {r["corpus"]: r for r in trying.select("corpus", "left", "right", "delta").distinct().groupBy("corpus").agg(F.count("*").alias("n"), F.percentile_approx("delta", 0.5).alias("middle")).collect()}
                    live -= {c for c in stuck if c not in after or after[c]["n"] >= count[c]["n"]}
                count = {**count, **after}
        return gained

    # Single occurrences.

    def split_band(self, low: dict, high: dict, turn: int) -> float:
        """Cuts tokens at their best improving gap whose score lies in (low, high]."""
        one = self.price(split_candidates(self.lexicon).withColumn("occ", F.lit(1)), False).where(F.col("delta") < -EPS)
        one = numbered(one.select("corpus", "word", "left", "right", "p", "delta"))
        if few(one):
            gained = self.attempt_few(one, best_splits(low, high), "split", turn)
            forget(one)
            return gained
        offsets = keep(one.groupBy("corpus", "word").agg(F.collect_list(F.struct("p", "delta")).alias("places")), "offsets")
        rows = token_rows(self.now).where("inner is not null").join(broadcast_if_small(offsets, F.size("places")), ["corpus", "word"])
        here = lambda x: F.get("inner", x["p"] - 1)
        inside = F.filter("places", lambda x: (here(x) > mdl.per_corpus(low)) & (here(x) <= mdl.per_corpus(high)))
        best = F.array_max(F.transform(inside, lambda x: F.struct(here(x).alias("h"), (-x["p"]).alias("q"), x["delta"].alias("delta"))))
        rows = rows.withColumn("best", best).where("best is not null").withColumn("p", -F.col("best.q"))
        left, right = F.substring(F.col("word"), F.lit(1), F.col("p")), F.substring(F.col("word"), F.col("p") + 1, F.length("word"))
        gained = self.attempt(rows.select(*SEQ, (F.col("start") + F.col("p")).alias("gap"), left.alias("left"), right.alias("right"), F.col("best.delta").alias("delta")), "split", turn)
        forget(one, offsets)
        return gained

    def join_band(self, low: dict, high: dict, turn: int) -> float:
        """Joins improving neighbours over gaps whose score lies in (low, high]; of those that share a token the lowest score."""
        kinds = pairs_of(self.now, low, high).select("corpus", "left", "right", F.concat("left", "right").alias("word"), F.lit(1).alias("occ"))
        good = numbered(self.price(kinds, True).where(F.col("delta") < -EPS).select("corpus", "left", "right", "delta"))
        if few(good):
            gained = self.attempt_few(good, lowest_joins(low, high), "join", turn)
            forget(good)
            return gained
        scores = self.now.select(*SEQ, F.explode("cuts").alias("gap"), "scores").select(*SEQ, "gap", F.get("scores", F.col("gap") - 1).alias("h"))
        rows = pair_rows(self.now).join(merged(scores), [*SEQ, "gap"]).where((F.col("h") > mdl.per_corpus(low)) & (F.col("h") <= mdl.per_corpus(high)))
        near = rows.join(merged(good), ["corpus", "left", "right"])
        of_text = Window.partitionBy(*SEQ).orderBy("i")
        before, after = (F.when(f("i").over(of_text) == F.col("i") + k, f("h").over(of_text)) for f, k in ((F.lag, -1), (F.lead, 1)))
        near = near.withColumn("before", before).withColumn("after", after).where("(before is null or before > h) and (after is null or after >= h)")
        # Equal scores side by side: the first of them goes, the others wait.
        gained = self.attempt(near.select(*SEQ, "gap", "left", "right", "delta"), "join", turn)
        forget(good)
        return gained

    # All occurrences of a type.

    def split_types(self, turn: int) -> float:
        edits = numbered(apart(self.price(split_candidates(self.lexicon), False), False))
        if few(edits):
            gained = self.attempt_few(edits, all_splits, "split", turn)
            forget(edits)
            return gained
        rows = token_rows(self.now).join(merged(edits), ["corpus", "word"])
        gained = self.attempt(rows.select(*SEQ, (F.col("start") + F.col("p")).alias("gap"), "left", "right", "delta"), "split", turn)
        forget(edits)
        return gained

    def join_types(self, turn: int, any_pair: bool = False) -> float:
        edits = numbered(apart(self.price(join_candidates(pairs_of(self.now), self.lexicon, any_pair), True), True))
        if few(edits):
            gained = self.attempt_few(edits, all_joins, "join", turn)
            forget(edits)
            return gained
        rows = pair_rows(self.now).where("taken")
        gained = self.attempt(rows.join(merged(edits), ["corpus", "left", "right"]).select(*SEQ, "gap", "left", "right", "delta"), "join", turn)
        forget(edits)
        return gained


def bands(scored: DataFrame, count: int) -> list[tuple[dict, dict]]:
    """(low, high] by corpus, lowest scores first, with about as many gaps in each."""
    if count == 1:
        names = [r["corpus"] for r in scored.select("corpus").distinct().collect()]
        return [(dict.fromkeys(names, -1.0), dict.fromkeys(names, float(1 << 62)))]
    at = [k / count for k in range(1, count)]
    q = scored.select("corpus", F.explode("scores").alias("h")).groupBy("corpus").agg(F.percentile_approx("h", F.array(*map(F.lit, at)), 10_000).alias("q"))
    edges = {r["corpus"]: [-1.0, *(float(x) for x in r["q"][: len(at)]), float(1 << 62)] for r in q.collect()}
    return [({c: e[k] for c, e in edges.items()}, {c: e[k + 1] for c, e in edges.items()}) for k in range(count)]


def refine_bulk(
    segmented: DataFrame, stages: tuple = ("local", "cleanup"), objective: str = "code", n_bands: int = 3, min_gain: float = 1e-4, max_rounds: int | None = None, any_pair: bool = False,
) -> tuple[dict[str, DataFrame], list, dict[str, tuple[int, bool, int]]]:
    """By stage the refined sequences; the trace (corpus, kind, round, edits, dl, accepted); and by stage its rounds, whether it came to a standstill, and its ms.

    A round that gains less than min_gain of the objective is the last. max_rounds bounds them, if given; then converged says what came of it."""
    state = State(segmented, objective, mdl.char_bits_of(segmented, objective))
    out: dict[str, DataFrame] = {}
    ends: dict[str, tuple[int, bool, int]] = {}
    edges = bands(state.rows, n_bands) if "local" in stages else []
    for stage in stages:
        began, turn, converged = time.time(), 0, False
        while not converged and (max_rounds is None or turn < max_rounds):
            turn += 1
            before = sum(state.dl.values())
            if stage == "local":
                for low, high in reversed(edges):
                    state.split_band(low, high, turn)
                for low, high in edges:
                    state.join_band(low, high, turn)
            else:
                state.split_types(turn)
                state.join_types(turn, any_pair)
            converged = before - sum(state.dl.values()) <= min_gain * before
        ends[stage] = (turn, converged, int((time.time() - began) * 1000))
        out[stage] = keep(state.whole(), stage)
    forget(state.now, state.lexicon, state.rows)
    return out, state.trace, ends


def join_any_pair(segmented: DataFrame, objective: str = "code", min_gain: float = 0.0) -> tuple[DataFrame, list]:
    """All instances of any pair, from a given start until nothing gets shorter: one aggregation of neighbours a round."""
    state = State(segmented, objective, mdl.char_bits_of(segmented, objective))
    turn = 0
    while True:
        turn += 1
        before = sum(state.dl.values())
        if state.join_types(turn, True) <= min_gain * before:
            break
    return state.whole(), state.trace
