"""Branching entropies and gap scores.

Entropies are kept as integers of a millionth of a bit (h_q): ties and comparisons with a threshold are then the same on any engine. A score is
a sum over orders and sides of the entropy after the characters before the gap and before the characters behind it; an order that
reaches over the edge of a sequence, or a context never seen, adds nothing.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..sources.tables import keep, merged
from .tokens import BASE

SCALE = 1_000_000


def flog(x: Column) -> Column:
    """x log2 x, and 0 for 0."""
    return F.when(x > 0, x * F.log2(x)).otherwise(F.lit(0.0))


def branching(ngrams: DataFrame) -> DataFrame:
    """corpus, n, side, ctx, total, branches, h, h_q of each context."""
    g = ngrams.groupBy("corpus", "n", "side", "ctx").agg(F.sum("cnt").alias("total"), F.count("*").alias("branches"), F.sum(flog(F.col("cnt"))).alias("s"))
    h = F.log2("total") - F.col("s") / F.col("total")
    return g.select("corpus", "n", "side", "ctx", "total", "branches", h.alias("h"), F.round(h * SCALE).cast("bigint").alias("h_q"))


def gap_contexts(sequences: DataFrame, orders: list[int], which: str = "FB", *extra: str) -> DataFrame:
    """corpus, seq_id, gap, n, side, ctx for each gap and the sides and orders that fit: the exploded view."""
    s = sequences.select("corpus", "seq_id", *extra, F.concat("left_halo", "text", "right_halo").alias("t"), F.length("left_halo").alias("h"), F.length("text").alias("len"))
    s = s.where("len > 1").select("*", F.explode(F.sequence(F.lit(1), F.col("len") - 1)).alias("gap"))
    at = F.col("h") + F.col("gap")  # characters before the gap
    options = []
    for n in orders:
        if "F" in which:
            options.append(F.when(at >= n, F.struct(F.lit(n).alias("n"), F.lit("F").alias("side"), F.substring(F.col("t"), at - n + 1, F.lit(n)).alias("ctx"))))
        if "B" in which:
            options.append(F.when(F.length("t") - at >= n, F.struct(F.lit(n).alias("n"), F.lit("B").alias("side"), F.substring(F.col("t"), at + 1, F.lit(n)).alias("ctx"))))
    return s.select("corpus", "seq_id", *extra, "gap", F.inline(F.filter(F.array(*options), lambda o: o.isNotNull())))


def orders_of(mode: str, n: int) -> list[int]:
    return list(range(1, n + 1)) if mode == "sum" else [n]


WHICH = {"single": "FB", "sum": "FB", "forward": "F", "backward": "B"}


def score_gaps(sequences: DataFrame, table: DataFrame, mode: str = "single", n: int = 2, unseen: str = "zero") -> DataFrame:
    """corpus, seq_id, gap, h_q by joins on the contexts: the plan for tables of any size.

    mode: single order or sum of orders, both sides; forward or backward: one side of one order. unseen: zero, or backoff to the
    longest context that was seen (for statistics of another corpus)."""
    orders = list(range(1, n + 1)) if unseen == "backoff" else orders_of(mode, n)
    gaps = gap_contexts(sequences, orders, WHICH[mode])
    found = gaps.join(merged(table.select("corpus", "n", "side", "ctx", "h_q")), ["corpus", "n", "side", "ctx"], "left")
    if unseen == "backoff":
        wanted = F.array(*[F.lit(k) for k in orders_of(mode, n)])
        best = found.groupBy("corpus", "seq_id", "gap", "side").agg(F.map_from_entries(F.collect_list(F.struct("n", "h_q"))).alias("m"))
        longest = lambda k: F.coalesce(*[F.when(k >= j, F.element_at("m", F.lit(j))) for j in range(n, 0, -1)], F.lit(0))
        return best.select("corpus", "seq_id", "gap", F.aggregate(F.transform(wanted, longest), F.lit(0).cast("bigint"), lambda a, x: a + x).alias("s")).groupBy("corpus", "seq_id", "gap").agg(F.sum("s").alias("h_q"))
    score = F.sum(F.coalesce("h_q", F.lit(0).cast("bigint"))).alias("h_q")
    every = sequences.where(F.length("text") > 1).select("corpus", "seq_id", F.explode(F.sequence(F.lit(1), F.length("text") - 1)).alias("gap"))
    return every.join(merged(found.groupBy("corpus", "seq_id", "gap").agg(score)), ["corpus", "seq_id", "gap"], "left").select("corpus", "seq_id", "gap", F.coalesce("h_q", F.lit(0).cast("bigint")).alias("h_q"))


def windows(sequences: DataFrame, n: int) -> DataFrame:
    """Distinct surroundings of gaps: corpus, left, right (up to n characters each), cnt."""
    s = sequences.select("corpus", "weight", F.concat("left_halo", "text", "right_halo").alias("t"), F.length("left_halo").alias("h"), F.length("text").alias("len")).where("len > 1")
    s = s.select("*", F.explode(F.sequence(F.lit(1), F.col("len") - 1)).alias("gap"))
    at = F.col("h") + F.col("gap")
    left = F.substring(F.col("t"), F.greatest(F.lit(1), at - n + 1), F.least(F.lit(n), at))
    return s.groupBy("corpus", left.alias("left"), F.substring(F.col("t"), at + 1, F.lit(n)).alias("right")).agg(F.sum("weight").alias("cnt"))


def score_windows(sequences: DataFrame, table: DataFrame, mode: str = "sum", n: int = 3) -> DataFrame:
    """corpus, left, right, cnt, h_q: each distinct surrounding is scored once, and gives the histogram as well."""
    w = windows(sequences, n)
    orders = orders_of(mode, n)
    options = []
    for k in orders:
        if "F" in WHICH[mode]:
            options.append(F.when(F.length("left") >= k, F.struct(F.lit(k).alias("n"), F.lit("F").alias("side"), F.expr(f"right(left, {k})").alias("ctx"))))
        if "B" in WHICH[mode]:
            options.append(F.when(F.length("right") >= k, F.struct(F.lit(k).alias("n"), F.lit("B").alias("side"), F.substring(F.col("right"), F.lit(1), F.lit(k)).alias("ctx"))))
    rows = w.select("*", F.explode_outer(F.filter(F.array(*options), lambda o: o.isNotNull())).alias("x")).select("corpus", "left", "right", "cnt", "x.n", "x.side", "x.ctx")
    found = rows.join(table.select("corpus", "n", "side", "ctx", "h_q"), ["corpus", "n", "side", "ctx"], "left")
    return found.groupBy("corpus", "left", "right", "cnt").agg(F.sum(F.coalesce("h_q", F.lit(0).cast("bigint"))).alias("h_q"))


#: Characters of contexts that a broadcast model may hold; beyond it scores come from joins.
MODEL_CHARS = 40_000_000


def pack_scores(sequences: DataFrame, gaps: DataFrame) -> DataFrame:
    """Scores as one array a sequence, in order of gaps."""
    arr = gaps.groupBy("corpus", "seq_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("gap", "h_q"))), lambda x: x["h_q"]).alias("scores"))
    return sequences.join(merged(arr), ["corpus", "seq_id"], "left").select(*BASE, F.coalesce("scores", F.array().cast("array<bigint>")).alias("scores"))


def score_sequences(sequences: DataFrame, table: DataFrame, mode: str = "sum", n: int = 3, limit: int = MODEL_CHARS) -> DataFrame:
    """sequences with scores array<bigint>. A model of a checked size is broadcast and met in Arrow batches, with no row a gap;
    a larger one is joined."""
    orders = orders_of(mode, n)
    used = keep(table.where(F.col("n").isin(orders) & F.col("side").isin(*WHICH[mode])), "model")  # read twice, and counted once
    if (used.agg(F.sum(F.length("ctx") + 8)).first()[0] or 0) > limit:
        return pack_scores(sequences, score_gaps(sequences, table, mode, n))
    return packed(sequences, used, orders, WHICH[mode])


#: Entries of a table that has a place for every context; with more places than that, contexts are looked up in their order.
PLACES = 1 << 20
#: Contexts as numbers must be below.
NUMBERS = 1 << 62
#: What a gap has where no context gives a value and the greatest is taken.
NOTHING = -NUMBERS


class Lookup:
    """The values of one corpus, order and side by context: contexts are numbers in base of the corpus's alphabet, so a batch of text is looked up at once."""

    def __init__(self, keys: np.ndarray, values: np.ndarray, most: int, default: int):
        self.dense = None
        if most <= PLACES:
            self.dense = np.full(most, default, np.int64)
            self.dense[keys] = values
        else:
            order = np.argsort(keys)
            self.keys, self.values, self.default = keys[order], values[order], default

    def of(self, keys: np.ndarray) -> np.ndarray:
        if self.dense is not None:
            return self.dense[keys]
        at = np.minimum(np.searchsorted(self.keys, keys), len(self.keys) - 1)
        return np.where(self.keys[at] == keys, self.values[at], self.default)


def codes_of(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)


def packed(sequences: DataFrame, used: DataFrame, orders: list[int], which: str, greatest: bool = False) -> DataFrame:
    """sequences with scores array<bigint>: for each gap the sum (or the greatest, NOTHING without any) of the values h_q of its contexts in used (corpus, n, side, ctx, h_q), which
    every task holds. A batch is one array of characters, with no row and no Python object a gap."""
    got = used.select("corpus", "n", "side", "ctx", "h_q").toArrow()
    default = NOTHING if greatest else 0
    raw: dict = {}
    for c, k, s, ctx, h in zip(*(got[x].to_pylist() for x in ("corpus", "n", "side", "ctx", "h_q")), strict=True):
        texts, values = raw.setdefault((c, k, s), ([], []))
        texts.append(ctx)
        values.append(h)
    shared = sequences.sparkSession.sparkContext.broadcast({x: ("".join(t), np.array(v, np.int64)) for x, (t, v) in raw.items()})
    fields = [sequences.schema[c] for c in BASE] + [T.StructField("scores", T.ArrayType(T.LongType()))]
    names = [f.name for f in fields]

    def numbers(codes: np.ndarray, k: int, base: int) -> np.ndarray:
        """Of each place the k codes from there on as a number. What starts less than k before the end is cut off."""
        out = codes[: len(codes) - k + 1].copy()
        for i in range(1, k):
            out *= base
            out += codes[i : len(codes) - k + 1 + i]
        return out

    def run(batches):
        made: dict = {}

        def model(corpus: str):
            """The alphabet, and the lookups by order and side."""
            if corpus not in made:
                own = {(k, s): x for (c, k, s), x in shared.value.items() if c == corpus}
                letters = np.unique(np.concatenate([np.zeros(0, np.uint32), *[codes_of(t) for t, _ in own.values()]]))
                base = len(letters) + 1  # one more for characters that no context has
                look = {}
                for (k, s), (t, v) in own.items():
                    if base**k < NUMBERS:
                        keys = np.searchsorted(letters, codes_of(t)).astype(np.int64).reshape(-1, k)
                        number = np.zeros(len(keys), np.int64)
                        for i in range(k):
                            number = number * base + keys[:, i]
                        look[k, s] = Lookup(number, v, base**k, default)
                    else:
                        look[k, s] = dict(zip([t[i : i + k] for i in range(0, len(t), k)], v.tolist(), strict=True))
                made[corpus] = letters, base, look
            return made[corpus]

        def scored(b: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
            """Lengths and scores of a batch of one corpus."""
            letters, base, look = model(b.column("corpus")[0].as_py())
            size = {c: pc.utf8_length(b.column(c)).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("text", "left_halo", "right_halo")}
            text = "".join(x for row in zip(*(b.column(c).to_pylist() for c in ("left_halo", "text", "right_halo")), strict=True) for x in row)
            raw = codes_of(text)
            ends = np.cumsum(size["left_halo"] + size["text"] + size["right_halo"])
            begins = ends - size["left_halo"] - size["text"] - size["right_halo"]
            n = np.maximum(size["text"] - 1, 0)
            row = np.repeat(np.arange(len(n)), n)
            gap = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n) + (begins + size["left_halo"] + 1)[row]  # the place of the character behind
            low, high = begins[row], ends[row]
            codes = np.zeros(len(raw), np.int64)
            if len(letters):
                codes = np.minimum(np.searchsorted(letters, raw), len(letters) - 1)
                codes = np.where(letters[codes] == raw, codes, len(letters))
            total = np.full(len(gap), default, np.int64)
            for k in orders:
                keys = None
                for s in which:
                    f = look.get((k, s))
                    fits = gap - k >= low if s == "F" else gap + k <= high
                    if f is None or not fits.any():
                        continue
                    at = (gap - k if s == "F" else gap)[fits]
                    if isinstance(f, dict):
                        v = np.fromiter((f.get(text[p : p + k], default) for p in at.tolist()), np.int64, len(at))
                    else:
                        keys = numbers(codes, k, base) if keys is None else keys
                        v = f.of(keys[at])
                    total[fits] = np.maximum(total[fits], v) if greatest else total[fits] + v
            return n, total

        for whole in batches:
            for b in one_corpus(whole):
                n, total = scored(b)
                made_of = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(n)]), pa.int32()), pa.array(total, pa.int64()))
                yield pa.RecordBatch.from_arrays([*[b.column(c) for c in BASE], made_of], names=names)

    return sequences.mapInArrow(run, T.StructType(fields))


#: Characters that are looked up or searched at a time.
PART_CHARS = 1 << 21


def one_corpus(batch: pa.RecordBatch):
    """The rows of a batch corpus by corpus, about PART_CHARS characters at a time."""
    for c in pc.unique(batch.column("corpus")).to_pylist():
        b = batch.filter(pc.is_null(batch.column("corpus")) if c is None else pc.equal(batch.column("corpus"), c))
        rows = max(1, len(b) * PART_CHARS // max(1, pc.sum(pc.utf8_length(b.column("text"))).as_py() or 0))
        for first in range(0, len(b), rows):
            yield b.slice(first, rows)


def branch_count(ngrams: DataFrame) -> DataFrame:
    """Number of different continuations of each context (successor variety)."""
    return ngrams.groupBy("corpus", "n", "side", "ctx").agg(F.count("*").alias("branches"))


def transitional(ngrams: DataFrame) -> DataFrame:
    """Probability of each continuation given its context."""
    total = ngrams.groupBy("corpus", "n", "side", "ctx").agg(F.sum("cnt").alias("total"))
    return ngrams.join(merged(total), ["corpus", "n", "side", "ctx"]).select("corpus", "n", "side", "ctx", "sym", "cnt", "total", (F.col("cnt") / F.col("total")).alias("p"))
