"""Quality classifier by co-training a text-content view and a page-metadata view.

Each view is a naive Bayes model, so fitting it is adding counts, and a fit over all documents is one aggregation of bounded size. The text view has
binned statistics of characters, words and repetition, and the presence of hashed words and character trigrams; the metadata view has language and source
(hashed into so many slots that values do not meet) and binned sizes. Labelled documents start both models. In every round each view scores all unlabelled
documents and hands those it is sure of, with its verdict, to the other view; where both are sure and disagree nobody learns. Then each view is
calibrated, by weights for its parts' log odds, on a bounded number (fit_rows) of labelled documents, those kept out of the counts first, and
the calibrated views are combined for all documents.

Null text is empty and has a defined score; labels of one document are averaged and ties count as good; a null label is none; without labels of
both kinds every document is kept with score 0.5; equal rows get equal scores; extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import math
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, clean_columns, marked, mix, released, word_edges, word_hashes

BINS = 24
#: Slots of hashed words and trigrams, and of languages and sources.
WORD_BITS, TRIGRAM_BITS, LANG_BITS, SOURCE_BITS = 14, 11, 12, 16
#: Values of each part of a view; a document has one value of each.
PARTS = {"text": [BINS] * 16, "meta": [1 << LANG_BITS, 1 << SOURCE_BITS, *[BINS] * 6]}
#: Values of the sets of a view; a document has any number of each.
SETS = {"text": [1 << WORD_BITS, 1 << TRIGRAM_BITS], "meta": []}
VIEWS = ("text", "meta")
#: Labelled documents, by hash, on which the weights of the parts are fitted at most.
FIT_ROWS = 20_000
#: Tables of counts are summed in slices of so many numbers.
SLICE = 1 << 16
WORD = re.compile(r"[^\x20\x09-\x0D]+")
PLAIN, MARKED = re.compile(r"[^\W\d_]+[.,;:!?)\"']?"), re.compile(r"[^\w\s]{2,}$")


def step(share: float) -> int:
    """A share between 0 and 1 in bins that are finer near 0."""
    return min(BINS - 1, int(math.sqrt(max(0.0, share)) * (BINS - 1) + 0.5))


def grade(x: float, per_double: float = 2.0) -> int:
    """A size in logarithmic bins."""
    return min(BINS - 1, int(math.log2(x + 1) * per_double))


def slot(value: str | None, bits: int) -> int:
    """A hashed value; none has a slot of its own."""
    if value is None:
        return 0
    digest = hashlib.blake2b(value.encode("utf-8", "surrogatepass"), digest_size=8).digest()
    return 1 + int.from_bytes(digest, "little") % ((1 << bits) - 1)


def text_view(text: str) -> list[int]:
    """Statistics of what is written: classes of characters, words and their repetition."""
    words = WORD.findall(text)
    n, chars = max(1, len(words)), max(1, len(text))
    counts = Counter(words)
    letters = sum(map(str.isalpha, words[0])) if words else 0
    joined = "".join(words)
    size = max(1, len(joined))
    upper = len(re.findall(r"[A-ZÀ-ÖØ-Þ]", joined))
    marks = len(re.findall(r"[#*$%&|<>{}\\^~=_@\[\]]", joined))
    ends = len(re.findall(r"[.,;:!?]", joined))
    strong = joined.count("!") + joined.count("?")
    pairs = Counter(zip(words, words[1:], strict=False))
    return [
        step(upper / size), step(marks / size), step(ends / size), step(strong / size), step(len(re.findall(r"[0-9]", joined)) / size),
        step(max(counts.values(), default=0) / n), step(len(counts) / n), step((sum(pairs.values()) - len(pairs)) / n), grade(size / n, 6),
        step(sum(1 for w in words if len(w) == 1) / n), step(min(1, (chars - size) / chars)), min(BINS - 1, letters),
        step(sum(map(bool, map(PLAIN.fullmatch, words))) / n), step(sum(map(bool, map(MARKED.search, words))) / n),
        step(sum(1 for w in words if len(w) > 1 and w.isupper()) / n), step(sum(1 for w in words if not w.isalnum() and len(w) < 3 and not w[0].isalnum()) / n),
    ]


def present(hashes: np.ndarray, bits: int) -> np.ndarray:
    """The slots that occur, sorted."""
    return np.flatnonzero(np.bincount((hashes >> np.uint64(64 - bits)).astype(np.int64), minlength=1)).astype(np.uint16)


def squeezed(slots: np.ndarray, bits: int) -> bytes:
    """Slots as numbers, or as a table of bits where that is no longer."""
    if len(slots) < 1 << (bits - 4):
        return slots.tobytes()
    out = np.zeros(1 << bits, np.uint8)
    out[slots] = 1
    return np.packbits(out).tobytes()


def unsqueezed(data: bytes, bits: int) -> np.ndarray:
    return np.flatnonzero(np.unpackbits(np.frombuffer(data, np.uint8))) if len(data) == 1 << (bits - 3) else np.frombuffer(data, np.uint16)


def content_view(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Slots of the words, A-Z lower-cased, and of the trigrams of bytes inside words and over single separators."""
    raw = np.frombuffer(text.encode("utf-8", "surrogatepass").lower(), np.uint8)
    start, _ = word_edges(raw)
    if not len(start):
        return np.zeros(0, np.uint16), np.zeros(0, np.uint16)
    b = raw.astype(np.uint64)
    grams = mix(b[:-2] << np.uint64(16) | b[1:-1] << np.uint64(8) | b[2:]) if len(b) > 2 else np.zeros(0, np.uint64)
    return present(word_hashes(text), WORD_BITS), present(grams, TRIGRAM_BITS)


def meta_view(text: str, lang: str | None, source: str | None, n_chars: int | None) -> list[int]:
    """What a crawler notes of a page: language, source, size and the shape of its lines."""
    lines = text.split("\n")
    full = [x for x in lines if x.strip()]
    longest = max(map(len, lines))
    return [
        slot(lang, LANG_BITS), slot(source, SOURCE_BITS), grade(n_chars if n_chars and n_chars > 0 else len(text), 1.2), grade(len(full)),
        grade(len(text) / max(1, len(full)), 2), grade(longest, 1.5), step(1 - len(set(full)) / max(1, len(full))), step(len(text.encode("utf-8", "surrogatepass")) / max(1, len(text)) - 1),
    ]


FEATURES = "doc_id long, text array<int>, meta array<int>, words binary, trigrams binary"


def features(docs: DataFrame, labels: DataFrame | None) -> DataFrame:
    """doc_id, values of both views' parts, packed slots of the sets, label (1 good, 0 bad, null), fold (0..4) of every row."""
    d = clean_columns(docs, "doc_id", "text", "lang", "source", "n_chars").select(
        F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"), F.col("lang").cast("string").alias("lang"), F.col("source").cast("string").alias("source"), F.col("n_chars").cast("long").alias("n_chars")
    )

    def run(batches):
        for batch in (b.slice(i, 200) for b in batches for i in range(0, b.num_rows, 200)):
            rows = list(zip(*(batch.column(i).to_pylist() for i in range(1, 5)), strict=True))
            one = pa.array([text_view(r[0]) for r in rows], pa.list_(pa.int32()))
            two = pa.array([meta_view(*r) for r in rows], pa.list_(pa.int32()))
            words, grams = zip(*(content_view(r[0]) for r in rows), strict=True)
            sets = [pa.array([squeezed(x, bits) for x in s], pa.binary()) for s, bits in ((words, WORD_BITS), (grams, TRIGRAM_BITS))]
            yield pa.RecordBatch.from_arrays([batch.column(0), one, two, *sets], ["doc_id", "text", "meta", "words", "trigrams"])

    names = ["doc_id", "text", "meta", "words", "trigrams"]
    none, fold = F.lit(None).cast("int").alias("label"), F.pmod(F.xxhash64("doc_id"), F.lit(5)).cast("int").alias("fold")
    read = lambda rows: rows.select("doc_id", "text", "lang", "source", "n_chars").mapInArrow(released(run), FEATURES)
    if labels is None:
        return read(d).select(*names, none, F.lit(0).alias("fold"))
    given = clean_columns(labels, "doc_id", "quality").where("quality is not null").groupBy(F.col("doc_id").cast("long").alias("l_id")).agg(F.when(F.avg("quality") >= 0.5, 1).otherwise(0).alias("label"))
    # Only documents that may have a label travel to meet it.
    m = marked(d, d["doc_id"], given.select("l_id"))
    near = read(m.where("_hit"))
    near = near.join(given, near["doc_id"] == given["l_id"], "left").select(*names, "label", fold)
    return read(m.where("not _hit")).select(*names, none, fold).unionByName(near)


class View:
    """Rows of one view: values (rows, parts), and each set as slots with the rows' ends."""

    def __init__(self, name: str, batch):
        column = lambda n: batch.column(batch.schema.get_field_index(n))
        parts = column(name)
        self.values = parts.flatten().to_numpy(zero_copy_only=False).reshape(-1, len(PARTS[name])).astype(np.int64)
        self.sets = []
        for n, bits in (("words", WORD_BITS), ("trigrams", TRIGRAM_BITS)) if name == "text" else ():
            packed = [unsqueezed(x, bits) for x in column(n).to_pylist()]
            self.sets.append((np.concatenate([np.zeros(0, np.uint16), *packed]).astype(np.int64), np.array([len(x) for x in packed], np.int64)))


class Counts:
    """How many documents of each label (bad, good) have each value, part after part and set after set; and how many documents there are."""

    def __init__(self, name: str):
        self.sizes = PARTS[name] + SETS[name]
        self.begins = np.concatenate(([0], np.cumsum(self.sizes)))
        self.n = np.zeros((2, self.begins[-1] + 1))  # the last column counts documents

    def add(self, rows: View, told: np.ndarray) -> None:
        for y in (0, 1):
            at = told == y
            self.n[y, -1] += at.sum()
            for k in range(rows.values.shape[1]):
                self._count(y, k, rows.values[at, k])
            for k, (slots, lengths) in enumerate(rows.sets, rows.values.shape[1]):
                self._count(y, k, slots[np.repeat(at, lengths)])

    def _count(self, y: int, k: int, values: np.ndarray) -> None:
        self.n[y, self.begins[k] : self.begins[k + 1]] += np.bincount(values, minlength=self.sizes[k])


class Bayes:
    """Log odds of good against bad: of each part's value, and of each set the slots' mean times the root of their number."""

    def __init__(self, counts: Counts):
        bad, good = counts.n
        every = max(1.0, bad[-1] + good[-1])
        # One document is spread over the labels by their shares, so a value never seen speaks for neither.
        odds = np.log((good[:-1] + good[-1] / every) / max(1.0, good[-1])) - np.log((bad[:-1] + bad[-1] / every) / max(1.0, bad[-1])) if good[-1] and bad[-1] else np.zeros(counts.begins[-1])
        self.table, self.begins = np.clip(odds, -4, 4), counts.begins

    def parts(self, rows: View) -> np.ndarray:
        n = rows.values.shape[1]
        out = [self.table[self.begins[:n] + rows.values]]
        for k, (slots, lengths) in enumerate(rows.sets, n):
            odds = np.clip(self.table[self.begins[k] + slots], -1, 1)
            total = np.bincount(np.repeat(np.arange(len(lengths)), lengths), odds, len(lengths))
            out.append(np.clip(total / np.sqrt(np.maximum(lengths, 1)), -4, 4)[:, None])
        return np.concatenate(out, 1)

    def score(self, rows: View) -> np.ndarray:
        return self.parts(rows).sum(1)


def told_labels(views: dict, label: np.ndarray, fold: np.ndarray, models: dict, sure: float) -> dict[str, np.ndarray]:
    """What each view learns a row as (1, 0, or -1 for nothing): labelled rows of folds 1 to 4 as labelled, unlabelled rows as the other view says when sure."""
    told = {v: np.where(fold > 0, label, -1) for v in VIEWS}
    if models:
        says = {}
        for v in VIEWS:
            s = models[v].score(views[v])
            says[v] = np.where(s > sure, 1, np.where(s < -sure, 0, -1))
        clash = (says["text"] >= 0) & (says["meta"] >= 0) & (says["text"] != says["meta"])
        for v, other in (("text", "meta"), ("meta", "text")):
            told[v] = np.where(label < 0, np.where(clash, -1, says[other]), told[v])
    return told


def add_counts(rows: DataFrame, models: dict, sure: float) -> dict[str, Counts]:
    """Counts of both views over all rows. A task sends slices of its tables, not rows; they are added in two steps, so no task meets all of them."""

    def table(numbers, blocks):
        """Dense slices as places and counts of what is not zero."""
        data = [zlib.compress(np.flatnonzero(x).astype("<u4").tobytes() + x[x != 0].astype("<i8").tobytes(), 1) for x in blocks]
        return pa.RecordBatch.from_arrays([pa.array(numbers, pa.int32()), pa.array([zlib.crc32(x) % 16 for x in data], pa.int32()), pa.array(data, pa.binary())], ["slice", "salt", "data"])

    def dense(data):
        raw = zlib.decompress(data)
        n = len(raw) // 12
        out = np.zeros(SLICE)
        out[np.frombuffer(raw, "<u4", n)] = np.frombuffer(raw, "<i8", n, 4 * n)
        return out

    def run(batches):
        total = {v: Counts(v) for v in VIEWS}
        some = None
        for batch in batches:
            label = batch.column(batch.schema.get_field_index("label")).fill_null(-1).to_numpy(zero_copy_only=False)
            fold = batch.column(batch.schema.get_field_index("fold")).to_numpy(zero_copy_only=False)
            views = {v: View(v, batch) for v in VIEWS}
            for v, t in told_labels(views, label, fold, models, sure).items():
                total[v].add(views[v], t)
            some = True
        if some:
            flat = np.concatenate([total[v].n.ravel() for v in VIEWS])
            some = np.unique(np.flatnonzero(flat) // SLICE).tolist()
            yield table(some, [flat[i * SLICE : (i + 1) * SLICE] for i in some])

    def added(batches):
        held: dict = {}
        for batch in batches:
            for i, data in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), strict=True):
                held[i] = held.get(i, 0.0) + dense(data)
        if held:
            yield table(list(held), list(held.values()))

    schema = "slice int, salt int, data binary"
    sent = rows.select("text", "meta", "words", "trigrams", "label", "fold").mapInArrow(released(run), schema)
    got = sent.repartition("slice", "salt").mapInArrow(added, schema).repartition("slice").mapInArrow(added, schema).toArrow()  # a row a slice or so
    total = {v: Counts(v) for v in VIEWS}
    flat = np.zeros(sum(t.n.size for t in total.values()))
    for i, data in zip(got["slice"].to_pylist(), got["data"].to_pylist(), strict=True):
        part = flat[i * SLICE : (i + 1) * SLICE]
        part += dense(data)[: len(part)]
    at = 0
    for t in total.values():
        t.n = flat[at : at + t.n.size].reshape(t.n.shape).copy()
        at += t.n.size
    return total


def logistic(x: np.ndarray, y: np.ndarray, start: np.ndarray, shrink: float = 2.0) -> np.ndarray:
    """Weights (the last is the offset) of a logistic curve by Newton steps, drawn towards start."""
    x = np.column_stack((x, np.ones(len(x))))
    w, pull = start.copy(), np.append(np.full(len(start) - 1, shrink), 1e-3)
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        g = x.T @ (p - y) + pull * (w - start)
        h = (x * (p * (1 - p))[:, None]).T @ x + np.diag(pull)
        move = np.clip(np.linalg.solve(h, g), -1, 1)
        w = w - move
        if np.abs(move).max() < 1e-9:
            break
    return w


class Judge:
    """The calibrated views and their combination."""

    def __init__(self, models: dict, parts: dict, label: np.ndarray):
        """parts: of each view the log odds of the rows to fit on."""
        self.models, self.weights = models, {}
        z = []
        for v in VIEWS:
            x = parts[v]
            self.weights[v] = logistic(x, label, np.append(np.full(x.shape[1], 0.5), 0.0))
            z.append(x @ self.weights[v][:-1] + self.weights[v][-1])
        self.both = logistic(np.clip(np.stack(z, 1), -8, 8), label, np.array([0.7, 0.3, 0.0]), 0.5)

    def __call__(self, views: dict) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        z = [self.models[v].parts(views[v]) @ self.weights[v][:-1] + self.weights[v][-1] for v in VIEWS]
        return *z, np.clip(np.stack(z, 1), -8, 8) @ self.both[:-1] + self.both[-1]


def fit_sample(rows: DataFrame, most: int) -> DataFrame:
    """At most so many labelled rows by the order of a hash, those kept out of the counts first. A threshold on the hash goes before, so what is sorted is about
    twice as much at most, however many labels there are."""
    given = rows.where("label is not null")
    n = {r["out"]: r["n"] for r in given.groupBy((F.col("fold") == 0).alias("out")).agg(F.count("*").alias("n")).collect()}
    first, rest = n.get(True, 0), n.get(False, 0)
    share = lambda want, have: 1.0 if have <= 4 * want else 2 * want / have
    shares = share(most, first), share(max(0, most - first), rest) if first < most else 0.0
    at = F.xxhash64("doc_id", F.lit(7))
    place = at.cast("double") / float(1 << 64) + 0.5
    given = given.where(place <= F.when(F.col("fold") == 0, F.lit(shares[0])).otherwise(F.lit(shares[1])))
    return given.orderBy(F.col("fold") > 0, at, "doc_id").limit(most).select("text", "meta", "words", "trigrams", "label")


SCORED = "doc_id long, text_score double, meta_score double, score double"


def scored(rows: DataFrame, judge: Judge) -> DataFrame:
    def run(batches):
        for batch in batches:
            z = judge({v: View(v, batch) for v in VIEWS})
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(np.round(1 / (1 + np.exp(-np.clip(s, -30, 30))), 6)) for s in z]], ["doc_id", "text_score", "meta_score", "score"])

    return rows.select("doc_id", "text", "meta", "words", "trigrams").mapInArrow(released(run), SCORED)


def cotrained_quality(docs: DataFrame, labels: DataFrame | None, rounds: int = 3, sure: float = 6.0, threshold: float = 0.2, fit_rows: int = FIT_ROWS) -> DataFrame:
    """doc_id, text_score, meta_score, score (probability that it is good), kept for every row of docs; what is at least four times
    as likely bad as good goes."""
    scratch = Scratch(docs.sparkSession, "cotraining")
    rows = scratch.save(features(docs, labels), "features")
    counts = add_counts(rows, {}, sure)
    if min(counts["text"].n[:, -1]) == 0:
        half = F.lit(0.5)
        return rows.select("doc_id", half.alias("text_score"), half.alias("meta_score"), half.alias("score"), F.lit(True).alias("kept"))
    start = {v: c.n.copy() for v, c in counts.items()}
    for _ in range(rounds):
        counts = add_counts(rows, {v: Bayes(counts[v]) for v in VIEWS}, sure)
        for v in VIEWS:  # pseudo-labels weigh as much as the labelled at most
            extra = counts[v].n - start[v]
            for y in (0, 1):
                if extra[y, -1]:
                    extra[y] *= min(1.0, start[v][y, -1] / extra[y, -1])
            counts[v].n = start[v] + extra
    models = {v: Bayes(counts[v]) for v in VIEWS}
    held = fit_sample(rows, fit_rows).toArrow()
    label = held["label"].to_numpy().astype(float)
    some = held.to_batches(500)  # a few rows at a time: what is kept are their parts
    parts = {v: np.concatenate([models[v].parts(View(v, b)) for b in some]) for v in VIEWS}
    del held, some
    judge = Judge(models, parts, label)
    return scored(rows, judge).withColumn("kept", F.col("score") >= threshold)
