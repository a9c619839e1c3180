"""Removal of everything that a long repeated string covers, with a logarithmic family of sparse suffix arrays.

Texts are read as symbols: bytes, words (hashes of maximal runs of non-separators), or both at once; each unit has its own least length of a repeat.
A suffix array of all positions would need a row a byte. Here every stretch of `length` symbols holds at least one anchor, chosen by
content alone (the least hash among the `gram`-symbol strings in it), so equal stretches have equal anchors at equal places. An anchor stands
for a run: the stretches that chose it. A level is a sparse suffix array of anchors, in blocks by the first bits of the hash of the suffix's first `gram`
symbols and sorted by it; a record also has the hash of the run's whole context, so most matches are measured without going back to texts.

* Index family: a new batch gets a suffix array in the tasks that read its texts, and is merge-scanned against every level; the scan yields the records
  of both whose suffixes begin alike, each once in the life of the family, and leaves one mark for them. A level that is no larger than the new
  one merges with it, so a batch meets logarithmically many levels.
* What a task finds repeated among its own texts it settles itself, and sends one mark: a suffix that a third of all texts share costs a record a task.
* Runs with equal contexts are repeated as whole. Where contexts of one anchor differ, the text of each variant is taken once and its stretches are
  compared by constant-time hashes: up to GROUP variants in one task, more by the stretches' hashes, dealt over all tasks.
* Equal texts are one text with a weight. Texts are known by 96 bits of two hashes; 64-bit hashes stand for equal contexts and stretches.

Matches never cross documents; strings are judged on the input. Null text is empty; equal rows are each other's copies and lose everything they share
if it is long enough; rows without doc_id or with repeated ones are rows like others; extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, clean_columns, fresh, marked, mix, prefix_hash, range_bits, released, slice_hash, union_all, word_edges


class Unit(NamedTuple):
    """What a text is read as, the length from which a repeat counts, and the length of an anchor, in symbols."""

    kind: str
    length: int
    gram: int


BYTES, WORDS = Unit("byte", 400, 32), Unit("word", 50, 6)
#: Variants of one anchor that one task compares; more are compared by the hashes of their stretches.
GROUP = 1000
#: Records that a task gathers before it sorts and sends them.
BLOCK = 200_000
#: Input bytes, as the optimizer estimates them, for each block range of a level.
RANGE_BYTES = 2 << 20

RECORD = np.dtype([("g", "<u8"), ("h", "<u8"), ("t1", "<i8"), ("t2", "<i4"), ("first", "<i4"), ("lo", "<u2"), ("hi", "<u2"), ("unit", "u1"), ("w", "u1"), ("mark", "u1")])
SPAN = np.dtype([("t1", "<i8"), ("t2", "<i4"), ("unit", "u1"), ("start", "<i4"), ("end", "<i4")])
STRETCH = np.dtype([("s", "<u8"), ("t1", "<i8"), ("t2", "<i4"), ("at", "<i4"), ("unit", "u1"), ("w", "u1")])
#: Packed rows: what they hold, where they go, the bytes.
PACKED = "kind int, bucket int, data binary"
LEVEL, FOUND, SPANS = 0, 1, 2


# --- anchors ----------------------------------------------------------------------------------------------------


def sliding_argmin(g: np.ndarray, width: int) -> np.ndarray:
    """Place of the leftmost least of each window of so many values, by doubling."""
    at, have = np.arange(len(g)), 1
    while have < width:
        step = min(have, width - have)
        a, b = at[: len(at) - step], at[step:]
        at = np.where(g[b] < g[a], b, a)
        have += step
    return at


def anchors_of(data: np.ndarray, begin: np.ndarray, end: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, ...]:
    """(text, hash, place, first start, last start, hash of the context) of several texts that stand one after the other in data, with their begins
    and ends: the stretches that begin in first..last have their anchor at place. Places are those in data."""
    long = np.flatnonzero(end - begin >= length)
    if not len(long):
        return (np.zeros(0, np.int64), np.zeros(0, np.uint64), *[np.zeros(0, np.int64)] * 3, np.zeros(0, np.uint64))
    prefix = prefix_hash(data)
    pos = np.arange(len(data) - gram + 1)
    g = slice_hash(prefix, pos, pos + gram)
    w = length - gram + 1
    inside = np.zeros(len(g) + 1, np.int64)  # grams within a text that is long enough
    np.add.at(inside, begin[long], 1), np.add.at(inside, end[long] - gram + 1, -1)
    # Small hashes are the anchors of all stretches that hold one; only those are compared.
    s = np.flatnonzero((g < np.uint64((1 << 64) // max(2, w // 6))) & (np.cumsum(inside[:-1]) > 0))
    out_p, out_a, out_b = [], [], []
    if len(s):
        v = g[s]
        before = np.full(len(s), -1)  # last place to the left that is as small
        after = np.full(len(s), len(data) + w)  # first place to the right that is smaller
        todo = np.arange(len(s))
        j = 1
        while len(todo):
            todo = todo[(todo >= j)]
            todo = todo[s[todo] - s[todo - j] < w]
            hit = v[todo - j] <= v[todo]
            before[todo[hit]] = s[todo[hit] - j]
            todo = todo[~hit]
            j += 1
        todo, j = np.arange(len(s)), 1
        while len(todo):
            todo = todo[(todo + j < len(s))]
            todo = todo[s[todo + j] - s[todo] < w]
            hit = v[todo + j] < v[todo]
            after[todo[hit]] = s[todo[hit] + j]
            todo = todo[~hit]
            j += 1
        whose = long[np.searchsorted(begin[long], s, side="right") - 1]
        first = np.maximum(np.maximum(s - w + 1, before + 1), begin[whose])  # places in other texts bind nothing
        last = np.minimum(np.minimum(s, after - w), end[whose] - length)
        ok = first <= last
        out_p.append(s[ok]), out_a.append(first[ok]), out_b.append(last[ok])
    # Stretches without a small hash: the least of all.
    edges = np.sort(np.concatenate((begin[long] - 1, s, end[long] - gram + 1)))
    wide = np.flatnonzero(np.diff(edges) > w)
    of_text = np.searchsorted(begin[long], edges[wide] + 1, side="right") - 1
    for k in wide[edges[wide + 1] <= end[long][of_text] - gram + 1].tolist():
        low, high = edges[k] + 1, edges[k + 1]
        at = sliding_argmin(g[low:high], w) + low
        cut = np.flatnonzero(np.diff(at)) + 1
        starts = np.concatenate(([0], cut))
        ends = np.concatenate((cut, [len(at)])) - 1
        out_p.append(at[starts]), out_a.append(starts + low), out_b.append(ends + low)
    p, a, b = map(np.concatenate, (out_p, out_a, out_b))
    return long[np.searchsorted(begin[long], p, side="right") - 1], g[p], p, a, b, slice_hash(prefix, a, b + length)


def joined(raws: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Texts as one array of bytes, a line feed after each; their begins and ends."""
    end = np.cumsum([len(r) + 1 for r in raws]) - 1
    return np.frombuffer(b"\n".join([*raws, b""]), np.uint8), np.concatenate(([0], end[:-1] + 1)), end


def symbols(data: np.ndarray, begin: np.ndarray, end: np.ndarray, unit: Unit) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The bytes, or the hashes of the words, of joined texts; begins and ends in symbols."""
    if unit.kind == "byte":
        return data, begin, end
    start, stop = word_edges(data)
    words = slice_hash(prefix_hash(data), start, stop) if len(start) else np.zeros(0, np.uint64)
    return words, np.searchsorted(start, begin), np.searchsorted(start, end)


def pieces(batch, column: str = "raw", most: int = 200, size: int = 1 << 18):
    """Slices of a batch of some rows with some bytes of text; a long text has one of its own."""
    lengths = np.diff(np.frombuffer(batch.column(column).buffers()[1], np.int32)[batch.column(column).offset :][: batch.num_rows + 1])
    at = 0
    while at < batch.num_rows:
        n = max(1, min(most, int(np.searchsorted(np.cumsum(lengths[at : at + most]), size))))
        yield batch.slice(at, n)
        at += n


# --- packed rows ------------------------------------------------------------------------------------------------


def packed(kind: int, buckets, blocks: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([kind] * len(blocks), pa.int32()), pa.array(buckets, pa.int32()), pa.array([x.tobytes() for x in blocks], pa.binary())], ["kind", "bucket", "data"])


def in_ranges(x: np.ndarray, key: str, bits: int) -> tuple[list, list]:
    """Ranges of the key's first bits that occur, and the records in each, sorted by the key."""
    x = x[np.argsort(x[key], kind="stable")]
    top = (x[key] >> np.uint64(64 - bits)).astype(np.int64)
    cut = np.flatnonzero(np.diff(top)) + 1
    return top[np.concatenate(([0], cut))].tolist() if len(x) else [], np.split(x, cut) if len(x) else []


def in_chunks(x: np.ndarray, seed: int, size: int = 1 << 16) -> tuple[list, list]:
    """Chunks, with numbers below zero that deal them over all tasks."""
    blocks = [x[i : i + size] for i in range(0, len(x), size)]
    return [-1 - (seed * 31 + i * 7919) % 100_003 for i in range(len(blocks))], blocks


def same_as_last(x: np.ndarray, names) -> np.ndarray:
    """Whether a sorted record has the same names' values as the one before."""
    out = np.ones(len(x), bool)
    out[:1] = False
    for n in names:
        out[1:] &= x[n][1:] == x[n][:-1]
    return out


def merged_spans(spans: np.ndarray) -> np.ndarray:
    """Disjoint ranges of each text and unit."""
    if not len(spans):
        return spans
    x = spans[np.lexsort((spans["start"], spans["unit"], spans["t2"], spans["t1"]))]
    whose = np.cumsum(~same_as_last(x, ("t1", "t2", "unit")))
    top = np.maximum.accumulate(x["end"].astype(np.int64) + (whose << 32))  # ends of earlier texts lie below
    new = np.ones(len(x), bool)
    new[1:] = x["start"][1:].astype(np.int64) + (whose[1:] << 32) > top[:-1]
    at = np.flatnonzero(new)
    out = x[at]
    out["end"] = top[np.concatenate((at[1:], [len(x)])) - 1] & 0xFFFFFFFF
    return out


def spans_of(records: np.ndarray, units) -> np.ndarray:
    """Everything that the records' runs cover."""
    out = np.zeros(len(records), SPAN)
    for n in ("t1", "t2", "unit"):
        out[n] = records[n]
    out["start"] = records["first"]
    length = np.array([u.length for u in units])[records["unit"]]
    out["end"] = records["first"] + (records["hi"].astype(np.int64) - records["lo"]) + length
    return out


# --- the family -------------------------------------------------------------------------------------------------


def suffix_blocks(texts: DataFrame, units: tuple, bits: int) -> DataFrame:
    """Packed rows of a batch (t1, t2, raw): new level records by range; records and spans that the task settled itself."""

    def settle(r: np.ndarray, weight: np.ndarray, seed: int):
        """r: a block's records; weight: how many equal texts each stands for."""
        order = np.lexsort((r["hi"], r["lo"], r["h"], r["g"]))
        r, weight = r[order], weight[order]
        new = ~same_as_last(r, ("g", "h", "lo", "hi", "unit"))
        start = np.flatnonzero(new)
        if len(start):
            total = np.add.reduceat(weight, start)
            often = (total > 1)[np.cumsum(new) - 1]
            if often.any():
                yield packed(SPANS, *in_chunks(merged_spans(spans_of(r[often], units)), seed))
            kinds = r[start]
            kinds["w"] = np.minimum(total, 2)
            fresh_g = ~same_as_last(kinds, ("g",))
            at = np.flatnonzero(fresh_g)
            here = np.add.reduceat(kinds["w"].astype(np.int64), at) > 1
            known = here[np.cumsum(fresh_g) - 1]
            if known.any():
                yield packed(FOUND, *in_chunks(kinds[known], seed))
            marks = np.zeros(int(here.sum()), RECORD)
            marks["g"], marks["w"], marks["mark"] = kinds["g"][at][here], 2, 1
            yield packed(LEVEL, *in_ranges(np.concatenate((kinds[~known], marks)), "g", bits))

    def run(batches):
        held, whose, weights, index, count, seed = [], [], [], {}, 0, 0
        for batch in batches:
            for part in pieces(batch):
                one, two, raws = (part.column(i) for i in range(3))
                new = []
                for k, key in enumerate(zip(one.to_pylist(), two.to_pylist(), strict=True)):
                    at = index.setdefault(key, len(weights))
                    if at < len(weights):
                        weights[at] += 1
                    else:
                        weights.append(1)
                        new.append(k)
                if not new:
                    continue
                base = len(weights) - len(new)
                t1, t2 = one.to_numpy()[new], two.to_numpy()[new]
                seed = int(t1[0]) & 0xFFFF
                data = joined(raws.take(pa.array(new)).to_pylist())
                for u, unit in enumerate(units):
                    read, begin, end = symbols(*data, unit)
                    text, g, p, a, b, h = anchors_of(read, begin, end, unit.length, unit.gram)
                    if len(g):
                        r = np.zeros(len(g), RECORD)
                        r["g"] = mix(g + np.uint64(u + 1))
                        r["h"], r["t1"], r["t2"], r["first"], r["lo"], r["hi"], r["unit"] = h, t1[text], t2[text], a - begin[text], p - b, p - a, u
                        held.append(r), whose.append(text + base)
                        count += len(g)
                if count >= BLOCK:
                    yield from settle(np.concatenate(held), np.array(weights)[np.concatenate(whose)], seed)
                    held, whose, weights, index, count = [], [], [], {}, 0
        if held:
            yield from settle(np.concatenate(held), np.array(weights)[np.concatenate(whose)], seed)

    return texts.select("t1", "t2", "raw").mapInArrow(released(run), PACKED)


def merge_scan(rows: DataFrame) -> DataFrame:
    """Packed rows with a role (0 new, 1 a level that merges, 2 one that stays), range by range: the merged level, and records found for the first time."""

    def scan(parts: list, roles: list, bucket: int):
        r = np.concatenate(parts)
        role = np.repeat(roles, [len(x) for x in parts])
        order = np.argsort(r["g"], kind="stable")
        r, role = r[order], role[order]
        new = ~same_as_last(r, ("g",))
        start = np.flatnonzero(new)
        back = np.cumsum(new) - 1
        twice = np.add.reduceat(r["w"].astype(np.int64), start) > 1
        marked_before = np.add.reduceat(((r["mark"] > 0) & (role > 0)).astype(np.int64), start) > 0
        found = twice[back] & (r["mark"] == 0) & ((role == 0) | ~marked_before[back])
        if found.any():
            yield packed(FOUND, *in_chunks(r[found], bucket))
        here = np.flatnonzero(np.add.reduceat((role < 2).astype(np.int64), start) > 0)  # suffixes of the merged level
        out = r[start[here]]
        often = twice[here]
        marks = np.zeros(int(often.sum()), RECORD)
        marks["g"], marks["w"], marks["mark"] = out["g"][often], 2, 1
        out[often] = marks
        yield packed(LEVEL, [bucket], [out])

    def run(batches):
        last, parts, roles = None, [], []
        for batch in batches:
            for kind, bucket, data, role in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
                if kind != LEVEL:
                    yield packed(kind, [bucket], [np.frombuffer(data, np.uint8)])
                    continue
                if bucket != last and parts:
                    yield from scan(parts, roles, last)
                    parts, roles = [], []
                last = bucket
                parts.append(np.frombuffer(data, RECORD)), roles.append(role)
        if parts:
            yield from scan(parts, roles, last)

    return rows.select("kind", "bucket", "data", "role").repartition("bucket").sortWithinPartitions("kind", "bucket").mapInArrow(released(run), PACKED)


class SuffixFamily:
    """Levels of sparse suffix arrays of texts (t1, t2, raw), each larger than the next, and what was found in them so far."""

    def __init__(self, scratch: Scratch, units: tuple, bits: int):
        self.scratch, self.units, self.bits = scratch, units, bits
        self.levels: list[tuple[str, int]] = []  # table, batches in it
        self.names: list[str] = []

    def _read(self, name: str, kind: int) -> DataFrame:
        return self.scratch.read(name, "bucket int, data binary, kind int").where(F.col("kind") == kind).select("kind", "bucket", "data")

    def add(self, texts: DataFrame) -> None:
        """Index a batch, scan it against all levels, and merge it with those that are no larger."""
        size, kept = 1, len(self.levels)
        while kept and self.levels[kept - 1][1] <= size:
            kept -= 1
            size += self.levels[kept][1]
        rows = [suffix_blocks(texts, self.units, self.bits).withColumn("role", F.lit(0))]
        rows += [self._read(name, LEVEL).withColumn("role", F.lit(1 if k >= kept else 2)) for k, (name, _) in enumerate(self.levels)]
        name = f"batch-{len(self.names)}"
        self.scratch.save(merge_scan(union_all(rows)), name, "kind")
        for old, _ in self.levels[kept:]:
            self.scratch.drop(f"{old}/kind={LEVEL}")
        self.levels[kept:] = [(name, size)]
        self.names.append(name)

    def found(self) -> DataFrame:
        """Packed records whose suffixes begin as another's does."""
        return union_all([self._read(n, FOUND) for n in self.names])

    def settled(self) -> DataFrame:
        """Packed spans that the tasks found themselves."""
        return union_all([self._read(n, SPANS) for n in self.names])


# --- from records to spans --------------------------------------------------------------------------------------

ROW = "g long, h long, t1 long, t2 int, first int, lo int, hi int, unit int, w int"
#: Ranges [start, end, ...] of a text in a unit's symbols.
RANGES = "t1 long, t2 int, unit int, spans array<int>"


def as_rows(found: DataFrame) -> DataFrame:
    def run(batches):
        for batch in batches:
            for data in batch.column(0).to_pylist():
                x = np.frombuffer(data, RECORD)
                names = [n.split()[0] for n in ROW.split(", ")]
                kinds = [pa.int64() if n in ("g", "h", "t1") else pa.int32() for n in names]
                yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(x[n]).view(np.int64) if n in ("g", "h") else x[n].astype(np.int64), pa.int64()).cast(k) for n, k in zip(names, kinds, strict=True)], names)

    return found.select("data").mapInArrow(released(run), ROW)


def ranges_batch(x: np.ndarray) -> pa.RecordBatch:
    """A row for each text and unit of merged spans."""
    start = np.flatnonzero(~same_as_last(x, ("t1", "t2", "unit")))
    flat = np.stack((x["start"], x["end"]), 1).ravel().astype(np.int32)
    lists = pa.ListArray.from_arrays(pa.array(np.append(start, len(x)).astype(np.int32) * 2), pa.array(flat))
    return pa.RecordBatch.from_arrays([pa.array(x["t1"][start]), pa.array(x["t2"][start]), pa.array(x["unit"][start].astype(np.int32)), lists], ["t1", "t2", "unit", "spans"])


def as_ranges(spans: DataFrame) -> DataFrame:
    """Rows of packed spans: (data binary)."""

    def run(batches):
        held, size = [], 0
        for batch in batches:
            for data in batch.column(0).to_pylist():
                held.append(np.frombuffer(data, SPAN))
                size += len(held[-1])
                if size > BLOCK:
                    yield ranges_batch(merged_spans(np.concatenate(held)))
                    held, size = [], 0
        if size:
            yield ranges_batch(merged_spans(np.concatenate(held)))

    return spans.select("data").mapInArrow(released(run), RANGES)


def text_keys(text) -> list:
    """Two columns that stand for a text."""
    return [F.xxhash64(text).alias("t1"), F.hash(text).alias("t2")]


def keyed_texts(docs: DataFrame) -> DataFrame:
    d = clean_columns(docs, "text").select(F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    return d.select(*text_keys(F.col("text")), F.col("text").cast("binary").alias("raw"))


def wanted_texts(docs: DataFrame, lists: DataFrame) -> DataFrame:
    """t1, t2, raw and the other columns of lists, which has a row a text. Of equal texts a task sends one; a bit table keeps back what nobody wants."""

    def once(batches):
        seen: set = set()
        for batch in batches:
            keys = list(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True))
            new = []
            for i, k in enumerate(keys):
                if k not in seen:
                    seen.add(k)
                    new.append(i)
            if new:
                yield batch.take(pa.array(new))

    texts = keyed_texts(docs)
    near = marked(texts, texts["t1"], lists.select("t1")).where("_hit").select("t1", "t2", "raw").mapInArrow(released(once), "t1 long, t2 int, raw binary")
    return near.join(lists, ["t1", "t2"])


CONTEXT = "g long, h long, lo int, hi int, unit int, cnt long, t1 long, t2 int, first int, many boolean, context binary"


def contexts(texts: DataFrame, units: tuple) -> DataFrame:
    """The symbols round each variant that is to be compared; texts: t1, t2, raw, runs."""
    names = [n.split()[0] for n in CONTEXT.split(", ")]
    width = np.array([1 if u.kind == "byte" else 8 for u in units])
    length = np.array([u.length for u in units])

    def run(batches):
        last = None
        for batch in batches:
            for part in pieces(batch):
                keys = list(zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True))
                new = [k for k, key in enumerate(keys) if key != (keys[k - 1] if k else last)]  # copies of a text stand together
                last = keys[-1]
                if not new:
                    continue
                part = part.take(pa.array(new))
                lists = part.column(3)
                many = np.diff(lists.offsets.to_numpy())
                whose = np.repeat(np.arange(len(new)), many)
                runs = lists.flatten()
                x = {n: runs.field(k) for k, n in enumerate(("g", "unit", "lo", "hi", "h", "cnt", "first", "many"))}
                unit, first, lo, hi = (x[n].to_numpy().astype(np.int64) for n in ("unit", "first", "lo", "hi"))
                data = joined(part.column(2).to_pylist())
                read = [symbols(*data, u) for u in units]
                blobs = [np.ascontiguousarray(r).tobytes() for r, _, _ in read]
                begin = np.stack([r[1] for r in read])[unit, whose] + first
                a, b = begin * width[unit], (begin + hi - lo + length[unit]) * width[unit]
                out = pa.array([blobs[u][i:j] for u, i, j in zip(unit.tolist(), a.tolist(), b.tolist(), strict=True)], pa.binary())
                t1, t2 = part.column(0).take(pa.array(whose)), part.column(1).take(pa.array(whose))
                yield pa.RecordBatch.from_arrays([x["g"], x["h"], x["lo"], x["hi"], x["unit"], x["cnt"], t1, t2, x["first"], x["many"], out], names)

    return texts.select("t1", "t2", "raw", "runs").mapInArrow(released(run), CONTEXT)


def stretches(x: dict, units: tuple) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of runs (columns g, lo, hi, unit, context): a hash of each stretch with the anchor and its place before it, whose it is, and its place in the run."""
    n = x["hi"] - x["lo"] + 1
    whose = np.repeat(np.arange(len(n)), n)
    k = np.arange(len(whose)) - np.repeat(np.cumsum(n) - n, n)
    out = np.zeros(len(whose), np.uint64)
    for u, unit in enumerate(units):
        own = np.flatnonzero(x["unit"] == u)
        if not len(own):
            continue
        kind = np.uint8 if unit.kind == "byte" else np.uint64
        blobs = [x["context"][i] for i in own.tolist()]
        begin = np.zeros(len(n), np.int64)
        begin[own] = np.cumsum([0, *(len(c) // np.dtype(kind).itemsize for c in blobs[:-1])])
        at = np.flatnonzero(x["unit"][whose] == u)
        start = begin[whose[at]] + k[at]
        h = slice_hash(prefix_hash(np.frombuffer(b"".join(blobs), kind)), start, start + unit.length)
        place = (x["hi"][whose[at]] - k[at]).astype(np.uint64)
        out[at] = mix(h + x["g"][whose[at]] + place * np.uint64(0x9E3779B97F4A7C15))
    return out, whose, k


RUN = ("g", "h", "lo", "hi", "unit", "cnt", "t1", "t2", "first")


def run_columns(batches: list) -> dict:
    """Arrow batches of runs as arrays."""
    x = {n: np.concatenate([b.column(i).to_numpy().astype(np.int64) for b in batches]) for i, n in enumerate(RUN)}
    x["g"] = x["g"].view(np.uint64)
    x["context"] = [c for b in batches for c in b.column(len(RUN)).to_pylist()]
    return x


def flagged_spans(x: dict, whose: np.ndarray, k: np.ndarray, units: tuple) -> np.ndarray:
    """Merged spans of some stretches of runs."""
    out = np.zeros(len(whose), SPAN)
    for n in ("t1", "t2", "unit"):
        out[n] = x[n][whose]
    out["start"] = x["first"][whose] + k
    out["end"] = out["start"] + np.array([u.length for u in units])[out["unit"]]
    return merged_spans(out)


def compare_variants(variants: DataFrame, units: tuple) -> DataFrame:
    """Variants of the same anchor, in tasks that see all of an anchor's: which stretches another variant (or copy) has too."""

    def flush(batches):
        x = run_columns(batches)
        s, whose, k = stretches(x, units)
        _, inverse = np.unique(s, return_inverse=True)
        weight = np.bincount(inverse, np.minimum(x["cnt"], 2)[whose])
        hit = np.flatnonzero((weight[inverse] > 1) & (x["cnt"] == 1)[whose])  # kinds that stand several times are known to be repeated as whole
        if len(hit):
            yield ranges_batch(flagged_spans(x, whose[hit], k[hit], units))

    def run(batches):
        held, rows, last = [], 0, None
        for batch in batches:
            key = np.stack([batch.column(i).to_numpy().astype(np.int64) for i in range(5)], 1)
            new = np.ones(len(key), bool)  # copies of a text stand together
            new[1:] = (key[1:] != key[:-1]).any(1)
            new[:1] = last is None or (key[0] != last).any()
            g = key[:, 0]
            # What stands before the batch's first new anchor belongs to those before it.
            cut = int(np.argmax(g != last[0])) if last is not None and (g != last[0]).any() else len(g) if last is not None else 0
            if rows + cut >= 2000 and cut < len(g):
                yield from flush([*held, batch.filter(pa.array(new)).slice(0, int(new[:cut].sum()))])
                held, rows = [batch.slice(cut).filter(pa.array(new[cut:]))], len(g) - cut
            else:
                held.append(batch.filter(pa.array(new)))
                rows += len(g)
            last = key[-1]
        if rows:
            yield from flush(held)

    return variants.select(*RUN, "context").repartition("g").sortWithinPartitions("g", "h", "lo", "hi").mapInArrow(released(run), RANGES)


def compare_many(variants: DataFrame, units: tuple, bits: int) -> DataFrame:
    """The same for anchors with any number of variants: stretches meet by their hashes; a task settles what it has twice itself."""

    def settle(x: np.ndarray):
        """Spans of the stretches that occur twice, and what is left to ask others."""
        x = x[np.lexsort((x["at"], x["t2"], x["t1"], x["s"]))]
        x = x[~same_as_last(x, ("s", "t1", "t2", "at", "unit"))]
        new = ~same_as_last(x, ("s",))
        start = np.flatnonzero(new)
        twice = np.add.reduceat(x["w"].astype(np.int64), start) > 1
        often = twice[np.cumsum(new) - 1]
        hit = x[often & (x["w"] == 1)]
        out = np.zeros(len(hit), SPAN)
        for n in ("t1", "t2", "unit"):
            out[n] = hit[n]
        out["start"] = hit["at"]
        out["end"] = hit["at"] + np.array([u.length for u in units])[hit["unit"]]
        ask = x[start].copy()
        ask["w"][twice] = 2
        return merged_spans(out), ask

    def send(batches):
        for batch in (b.slice(i, 2000) for b in batches for i in range(0, b.num_rows, 2000)):
            x = run_columns([batch])
            s, whose, k = stretches(x, units)
            r = np.zeros(len(s), STRETCH)
            for n in ("t1", "t2", "unit"):
                r[n] = x[n][whose]
            r["s"], r["at"], r["w"] = s, x["first"][whose] + k, np.minimum(x["cnt"], 2)[whose]
            yield from out(r, int(x["t1"][0]) & 0xFFFF)

    def out(x, seed):
        spans, ask = settle(x)
        if len(spans):
            yield packed(SPANS, *in_chunks(spans, seed))
        yield packed(LEVEL, *in_ranges(ask, "s", bits))

    def meet(batches):
        last, held = None, []
        for batch in batches:
            for kind, bucket, data in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                if kind == SPANS:
                    yield ranges_batch(np.frombuffer(data, SPAN))
                    continue
                if bucket != last and held:
                    spans, held = settle(np.concatenate(held))[0], []
                    if len(spans):
                        yield ranges_batch(spans)
                last = bucket
                held.append(np.frombuffer(data, STRETCH))
        if held and len(spans := settle(np.concatenate(held))[0]):
            yield ranges_batch(spans)

    sent = variants.select(*RUN, "context").mapInArrow(released(send), PACKED)
    return sent.repartition("bucket").sortWithinPartitions("kind", "bucket").mapInArrow(released(meet), RANGES)


def repeated_spans(docs: DataFrame, scratch: Scratch, units: tuple = (BYTES,), batches: int = 3) -> DataFrame:
    """t1, t2, found: for each text with repeats an array of (unit, spans), flat ranges [start, end, ...] in the unit's symbols, not merged."""
    texts = keyed_texts(docs)
    bits = range_bits(docs, RANGE_BYTES, 6, 22)
    family = SuffixFamily(scratch, units, bits)
    for k in range(batches):
        family.add(texts.where(F.pmod(F.xxhash64("t1"), F.lit(batches)) == k))
    rows = scratch.save(as_rows(family.found()), "found")
    key = ["g", "unit", "lo", "hi", "h"]
    kinds = rows.groupBy(*key).agg(F.sum("w").alias("cnt"), *[F.first(c).alias(c) for c in ("t1", "t2", "first")])  # of one row, all three
    kinds = scratch.save(kinds, "kinds")
    whole = rows.where("w = 1").join(kinds.where("cnt > 1").select(*key), key)
    length = F.element_at(F.array(*[F.lit(u.length) for u in units]), F.col("unit") + 1)
    whole = whole.select("t1", "t2", "unit", F.array("first", F.col("first") + F.col("hi") - F.col("lo") + length).alias("spans"))
    per = kinds.groupBy("g").agg(F.count("*").alias("v"), F.min("cnt").alias("least")).where("v > 1 and least = 1").select("g", (F.col("v") > GROUP).alias("many"))
    asked = kinds.join(per, "g").groupBy("t1", "t2").agg(F.collect_list(F.struct(*key, "cnt", "first", "many")).alias("runs"))  # at most a text's own anchors
    variants = scratch.save(contexts(wanted_texts(docs, scratch.save(asked, "asked")), units), "variants")
    few = compare_variants(variants.where("not many"), units)
    many = compare_many(variants.where("many"), units, bits)
    spans = union_all([as_ranges(family.settled()), whole, few, many])
    out = scratch.save(spans.groupBy("t1", "t2").agg(F.collect_list(F.struct("unit", "spans")).alias("found")), "spans")  # at most a text's own stretches
    scratch.drop(*family.names, "found", "kinds", "asked", "variants")
    return out


def merged(flat) -> np.ndarray:
    """Disjoint sorted ranges (n, 2) of flat ones."""
    x = np.asarray(flat, np.int64).reshape(-1, 2)
    if not len(x):
        return x
    x = x[np.argsort(x[:, 0], kind="stable")]
    top = np.maximum.accumulate(x[:, 1])
    cut = np.flatnonzero(x[1:, 0] > top[:-1]) + 1
    return np.stack((x[np.concatenate(([0], cut)), 0], top[np.concatenate((cut, [len(x)])) - 1]), 1)


def ranges_in(found: list, units: tuple) -> list[np.ndarray]:
    """Merged ranges of each unit."""
    return [merged([v for x in found if x["unit"] == u for v in x["spans"]]) for u in range(len(units))]


def byte_ranges(raw: bytes, found: list, units: tuple) -> np.ndarray:
    """What all units found, in bytes; words from the first's begin to the last's end."""
    out = []
    for unit, r in zip(units, ranges_in(found, units), strict=True):
        if unit.kind != "byte" and len(r):
            start, end = word_edges(np.frombuffer(raw, np.uint8))
            r = np.stack((start[r[:, 0]], end[r[:, 1] - 1]), 1)
        out.append(r)
    return merged(np.concatenate(out))


def kept_bytes(raw: bytes, ranges: np.ndarray) -> bytes:
    at, out = 0, []
    for a, b in ranges.tolist():
        out.append(raw[at:a])
        at = b
    return b"".join(out) + raw[at:]


def whole_characters(raw: bytes, ranges: np.ndarray) -> np.ndarray:
    """The ranges cut back to whole characters: what is kept stays valid UTF-8."""
    out = []
    for a, b in ranges.tolist():
        while a < b and raw[a] & 0xC0 == 0x80:
            a += 1
        while b > a and b < len(raw) and raw[b] & 0xC0 == 0x80:
            b -= 1
        if a < b:
            out.append((a, b))
    return np.array(out, np.int64).reshape(-1, 2)


def suffix_dedup(docs: DataFrame, units: tuple = (BYTES, WORDS), batches: int = 3) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of every row of docs (doc_id, text), by the first unit, which is bytes; for a further unit of
    words n_passage_words, the words in repeated passages of its length."""
    scratch = Scratch(docs.sparkSession, "suffix")
    spans = repeated_spans(docs, scratch, units, batches)
    more = ["n_passage_words"] if len(units) > 1 else []

    def run(parts):
        for part in parts:
            rows = []
            for t1, t2, raw, found in zip(*(part.column(i).to_pylist() for i in range(4)), strict=True):
                r, *rest = ranges_in(found, units)
                count = lambda x: int((x[:, 1] - x[:, 0]).sum())
                rows.append((t1, t2, count(r), len(r), hashlib.sha256(kept_bytes(raw, r)).hexdigest(), *map(count, rest)))
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.string(), *[pa.int64()] * len(more))
            names = ["t1", "t2", "n_removed", "n_spans", "kept_sha256", *more]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names)

    schema = "t1 long, t2 int, n_removed long, n_spans long, kept_sha256 string" + "".join(f", {c} long" for c in more)
    cut = wanted_texts(docs, spans).select("t1", "t2", "raw", "found").mapInArrow(released(run), schema).dropDuplicates(["t1", "t2"])
    cut = scratch.save(cut, "cut")
    d = clean_columns(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    d = d.select("doc_id", *text_keys(F.col("text")), F.octet_length("text").cast("long").alias("n_bytes"), F.sha2("text", 256).alias("sha"))
    m = marked(d, d["t1"], cut.select("t1"))
    none = F.lit(0).cast("long")
    rest = m.where("not _hit").select("doc_id", "n_bytes", none.alias("n_removed"), none.alias("n_spans"), F.col("sha").alias("kept_sha256"), *[none.alias(c) for c in more])
    near = m.where("_hit").drop("_hit").join(cut, ["t1", "t2"], "left")
    near = near.select("doc_id", "n_bytes", *[F.coalesce(c, none).alias(c) for c in ("n_removed", "n_spans")], F.coalesce("kept_sha256", "sha").alias("kept_sha256"), *[F.coalesce(c, none).alias(c) for c in more])
    return rest.unionByName(near)


def without_repeats(docs: DataFrame, units: tuple = (BYTES, WORDS), batches: int = 3) -> DataFrame:
    """docs with what repeats in any unit taken out of text, cut back to whole characters; all other columns as they are."""
    scratch = Scratch(docs.sparkSession, "suffix")
    spans = repeated_spans(docs, scratch, units, batches)

    @F.pandas_udf("string")
    def cut(texts, found):
        import pandas as pd

        out = []
        for text, f in zip(texts, found, strict=True):
            if text is None or f is None or not len(f):
                out.append(text)
                continue
            raw = text.encode("utf-8", "surrogatepass")
            out.append(kept_bytes(raw, whole_characters(raw, byte_ranges(raw, f, units))).decode("utf-8", "surrogatepass"))
        return pd.Series(out, dtype=object)

    k1, k2, hit, found = fresh(docs, "t1", "t2", "hit", "found")
    s = spans.toDF(k1, k2, found)
    one, two = text_keys(F.coalesce(docs["text"], F.lit("")))
    m = marked(docs.withColumns({k1: one, k2: two}), F.col(k1), s.select(k1), hit)
    rest = m.where(F.col(hit)).join(s, [k1, k2], "left")
    cut = cut.asNondeterministic()  # evaluated once, not again in filters above
    done = rest.select(*[cut(F.col("text"), F.col(found)).alias("text") if c == "text" else F.col(f"`{c}`") for c in docs.columns])
    return m.where(~F.col(hit)).select(*[F.col(f"`{c}`") for c in docs.columns]).unionByName(done)
